"""Secret scans: fixed patterns, and character Markov models of random strings against ordinary identifiers.

Two first-order models over 67 characters are counted from labelled samples: random strings made from digests, and identifiers
built from the words of documents labelled as good. A token of 16 or more characters outside the pattern spans is reported as
`markov` when its mean log-likelihood ratio per transition is above a threshold. Training, scoring and positions use DataFrame
functions only; the trained table has 67 * 67 rows at most.

Defined cases: null counts as empty; ids may repeat or be null; an empty table gives an empty result; no labelled text leaves
the ordinary model at its uniform prior.
"""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import table
from .spans import pieces, placed

# The base patterns, by kind in their order.
ASSIGN = r"""(?i:(password|passwd|secret|token|api_?key))["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)"""
ACCESS = r"AKIA[A-Z0-9]{14,}"
HEX = r"[0-9a-f]{16,}"
KINDS = ("assign", "access", "hex", "markov")
LEAST_VALUE = 12
TOKEN = r"[A-Za-z0-9+/_-]{16,}={0,2}"

ALPHABET = "abcdefghijklmnopqrstuvwxyzABCDEFGHIJKLMNOPQRSTUVWXYZ0123456789+/_-="
#: Bounds of the labelled samples: random strings, and labelled documents.
RANDOM_STRINGS, LABELLED_DOCUMENTS = 6_000, 1_000
#: Least mean log-likelihood ratio per transition.
THRESHOLD = 0.75


def transitions(tokens: DataFrame) -> DataFrame:
    """[token] -> [a, b, n]: how often character b follows a, by place in ALPHABET (from 0)."""
    pairs = tokens.filter(F.length("token") > 1).select(F.explode(F.transform(F.sequence(F.lit(1), F.length("token") - 1), lambda i: F.substring(F.col("token"), i, F.lit(2)))).alias("p"))
    at = lambda k: F.instr(F.lit(ALPHABET), F.substring("p", k, 1)) - 1
    return pairs.groupBy("p").agg(F.count(F.lit(1)).alias("n")).select(at(1).alias("a"), at(2).alias("b"), "n").filter("a >= 0 AND b >= 0")


def random_tokens(spark: SparkSession, n: int = RANDOM_STRINGS) -> DataFrame:
    """Labelled random strings of four alphabets, from digests of a counter."""
    digest = F.sha2(F.col("id").cast("string"), 256)
    b64 = F.regexp_replace(F.base64(F.unhex(digest)), r"[\r\n]", "")
    kinds = F.array(b64, digest, F.upper(F.regexp_replace(b64, "[^A-Za-z0-9]", "")), F.translate(b64, "+/", "_-"))
    return spark.range(n).select(F.element_at(kinds, (F.col("id") % 4 + 1).cast("int")).alias("token"))


def ordinary_tokens(texts: DataFrame) -> DataFrame:
    """[text] -> identifiers: words, and neighbours joined in snake, kebab and camel case."""
    words = F.regexp_extract_all("text", F.lit("[A-Za-z]{2,}"), F.lit(0))
    joined = lambda sep, x, y: F.concat(x, F.lit(sep), y)
    pairs = F.zip_with("w", F.slice("w", F.lit(2), F.greatest(F.size("w"), F.lit(1))), lambda x, y: F.array(x, joined("_", x, y), joined("-", x, y), F.concat(x, F.initcap(y))))
    return texts.select(words.alias("w")).select(F.explode(F.flatten(pairs)).alias("token")).filter("token IS NOT NULL")


def train(random: DataFrame, ordinary: DataFrame, prior: float = 0.5) -> list[float]:
    """The log-likelihood ratio of each transition, row by row of the 67 x 67 table."""
    n = len(ALPHABET)
    logs = []
    for tokens in (random, ordinary):
        counts = [[prior] * n for _ in range(n)]
        for r in transitions(tokens).collect():
            counts[r.a][r.b] += r.n
        logs.append([[math.log(x / sum(row)) for x in row] for row in counts])
    return [a - b for row_a, row_b in zip(*logs) for a, b in zip(row_a, row_b)]


def mean_ratio(token: Column, model: list[float]) -> Column:
    """Mean log-likelihood ratio per transition of a token of two or more ALPHABET characters."""
    n = len(ALPHABET)
    ratios = F.split(F.lit(",".join(f"{x:.5f}" for x in model)), ",").cast("array<double>")
    place = lambda i: F.instr(F.lit(ALPHABET), F.substring(token, i, F.lit(1))) - 1
    total = F.aggregate(F.sequence(F.lit(1), F.length(token) - 1), F.lit(0.0), lambda acc, i: acc + F.coalesce(F.element_at(ratios, (place(i) * n + place(i + 1) + 1).cast("int")), F.lit(0.0)))
    return total / (F.length(token) - 1)


def found(docs: DataFrame, model: list[float], keep: list[str], text: str = "text", threshold: float = THRESHOLD) -> DataFrame:
    """The columns `keep`, and spans: array<struct<start, ord, stop, value>> sorted by start, then kind (ord: place in KINDS)."""
    out = docs.select(*(docs[c].alias(f"k{i}") for i, c in enumerate(keep)), F.coalesce(docs[text], F.lit("")).alias("t"))
    for k, pattern in enumerate((ASSIGN, ACCESS, HEX, TOKEN)):
        gaps, matches = pieces(F.col("t"), pattern)
        out = out.withColumn(f"m{k}", matches)
        if k == 0:
            out = out.withColumn("v0", F.regexp_extract_all("t", F.lit(pattern), F.lit(2)))
        out = out.withColumn(f"s{k}", F.when(F.size(f"m{k}") > 0, placed(gaps, F.col(f"m{k}"))))
    assigns = F.filter(F.zip_with("s0", "v0", lambda s, v: F.when(F.length(v) >= LEAST_VALUE, s)), lambda s: s.isNotNull())
    out = out.withColumn("s0", assigns)
    tagged = lambda k: F.coalesce(F.transform(f"s{k}", lambda s: F.struct(s["start"].alias("start"), F.lit(k).alias("ord"), s["stop"].alias("stop"), s["value"].alias("value"))), F.array().cast("array<struct<start:int,ord:int,stop:int,value:string>>"))
    out = out.withColumn("base", F.array_sort(F.concat(tagged(0), tagged(1), tagged(2))))
    clear = lambda s: ~F.exists("base", lambda b: (b["start"] < s["stop"]) & (s["start"] < b["stop"]))
    out = out.withColumn("more", F.filter(tagged(3), lambda s: (mean_ratio(s["value"], model) > threshold) & clear(s)))
    return out.select(*(F.col(f"k{i}").alias(c) for i, c in enumerate(keep)), "base", F.when(F.size("more") > 0, F.array_sort(F.concat("base", "more"))).otherwise(F.col("base")).alias("spans"))


def listed(spans: str) -> Column:
    """kind:start:end, joined by commas."""
    kinds = F.array(*map(F.lit, KINDS))
    return F.array_join(F.transform(spans, lambda s: F.concat_ws(":", F.element_at(kinds, s["ord"] + 1), s["start"], s["stop"])), ",")


def labelled_texts(docs: DataFrame, labels: DataFrame, bound: int = LABELLED_DOCUMENTS) -> DataFrame:
    """Texts of the first `bound` documents labelled as good: a bounded sample, as only a model is fitted on it."""
    good = labels.filter("quality = 1").select("doc_id").distinct().orderBy("doc_id").limit(bound)
    return docs.select("doc_id", "text").join(F.broadcast(good), "doc_id", "left_semi").select("text")


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    model = train(random_tokens(spark), ordinary_tokens(labelled_texts(docs, table(spark, sf_dir, "labels"))))
    out = found(docs, model, ["doc_id"])
    count = lambda k: F.size(F.filter("base", lambda s: s["ord"] == k)).cast("long")
    return out.select("doc_id", count(0).alias("n_assign"), count(1).alias("n_access"), count(2).alias("n_hex"), F.sha2(listed("base"), 256).alias("base_sha256"), listed("spans").alias("spans"))
