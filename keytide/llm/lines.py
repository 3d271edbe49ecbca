"""Line dedup with a fixed-depth tree of log templates.

A line is parsed into tokens; tokens with digits become a wildcard. The tree's levels are the token count and the leading tokens;
a leaf holds the rest of the line in four segments. Within a leaf, lines fall under the same template when all segments agree, or
(long lines) all but one, which is then the template's variable field. A template that stands in enough documents recurs; its first
line (smallest id, then place) stays, every other line under it is dropped.

Passages inside the remaining lines are matched word by word: every stretch of PASSAGE words that stands in two documents or more
goes but for its first place. Stretches are found by fingerprints, the least n-gram hash of each window of n-grams, so that any two
equal stretches of PASSAGE words share one; the stretches around shared fingerprints are then compared by their own hashes.

Levels, counts and first lines are plain aggregates over template keys (128 bits with the leaf): a hot template is pre-aggregated, and
no leaf is ever collected. Lines of leaves with a single line are set aside before templates are formed. One pass over the texts
yields templates and fingerprints; what is dropped is told by row (a hash of id and text) and place, so no row loses lines for another's.

Defined cases: null text stays null, empty text stays empty; lines without words are never dropped; rows that share an id are
one document, in the order of their row hashes; rows with equal id and text fare alike; null ids are one document, last; a line of which a passage is cut keeps its other words, and counts as dropped only
when none are left; a document that had words and loses all its lines is left with an empty text
(`deduplicated` removes it, and rests under a given share of a text); an empty table gives an empty result; extra columns are kept whatever their names.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator
from functools import lru_cache

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import WORD_RE, durable, mixed64, released, scratch, small_batches, table

#: Leading tokens that make a leaf, segments of the rest, and the least length of a rest with a variable field.
LEAD, SEGMENTS, LEAST_REST = 3, 4, 8
#: Documents a template must stand in: whole lines, and from LONG tokens on lines with a variable field; shorter ones with such a field; lines under SHORT tokens.
WHOLE_DOCS, MIN_DOCS, SHORT_DOCS = 2, 3, 20
SHORT, LONG = 5, 50
#: Words of a passage; words of an n-gram, and n-grams that a fingerprint is the least of.
PASSAGE, GRAM = 50, 8
WINDOW = PASSAGE - GRAM + 1
#: Share of its characters that a text must keep to stay in the pipeline: three quarters standing elsewhere make a copy.
LEAST_LEFT = 0.25
BASES = 0x9E3779B97F4A7C15, 0xD6E8FEB86659FD93
#: Passages whose hashes leave a worker together; rows whose keys are broadcast at most.
AT_ONCE, BROADCAST_ROWS = 16_384, 100_000
#: Bytes of texts that are parsed together, and bytes whose words are hashed together; the hash of a word with a digit.
TOGETHER, SPAN, WILD = 1 << 18, 1 << 16, 0xA0761D6478BD642F
BLANKS = " \t\x0b\x0c\r"
BLANK = np.isin(np.arange(256), [9, 10, 11, 12, 13, 32])
NO_ID = 2**63 - 1


def templates(words: np.ndarray, sizes: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """(leaf, whole template, number of segments, segments) of lines from the hashes of their words, which stand one after another. Short rests have no segments.

    A hash of some words is that of a sum over them, where each counts by what it is and where in its line it stands.
    """
    starts = np.cumsum(sizes) - sizes
    place = np.arange(1, len(words) + 1) - np.repeat(starts, sizes)
    tokens = np.where(words & np.uint64(1), np.uint64(WILD), words)
    sums = np.concatenate([np.zeros(1, np.uint64), np.cumsum(mixed64(tokens + place.astype(np.uint64) * np.uint64(BASES[0])))])
    n = mixed64(sizes.astype(np.uint64))
    leaf = mixed64(sums[starts + np.minimum(sizes, LEAD)] - sums[starts] + n)
    whole = mixed64(sums[starts + sizes] - sums[starts] + n * np.uint64(BASES[1]))
    many = np.flatnonzero(sizes >= LEAD + LEAST_REST)
    edges = (starts[many] + LEAD)[:, None] + (sizes[many] - LEAD)[:, None] * np.arange(SEGMENTS + 1) // SEGMENTS
    segments = mixed64(sums[edges[:, 1:]] - sums[edges[:, :-1]]).reshape(-1)
    counts = np.zeros(len(sizes), np.int32)
    counts[many] = SEGMENTS
    return leaf.view(np.int64), whole.view(np.int64), counts, segments.view(np.int64)


def parsed(words: list[bytes]) -> tuple[int, int, list[int], int]:
    """(leaf, whole template, segment hashes, token count) of a line's words."""
    leaf, whole, _, segments = templates(word_hashes(np.frombuffer(b" ".join(words), np.uint8))[1], np.array([len(words)]))
    return int(leaf[0]), int(whole[0]), segments.tolist(), len(words)


def listed(counts: list[int] | np.ndarray, values: list[int] | np.ndarray, kind: pa.DataType) -> pa.Array:
    ends = np.concatenate([np.zeros(1, np.int32), np.cumsum(np.asarray(counts, np.int32), dtype=np.int32)])
    return pa.ListArray.from_arrays(pa.array(ends, pa.int32()), pa.array(values, kind))


def keyed(docs: DataFrame, doc_id: str, text: str) -> DataFrame:
    """[id, row, t] of every row."""
    i = F.coalesce(F.col(doc_id).cast("long"), F.lit(NO_ID))
    return docs.select(i.alias("id"), F.xxhash64(i, F.col(text)).alias("row"), F.col(text).alias("t"))


def lines_of(docs: DataFrame, doc_id: str, text: str) -> DataFrame:
    """[id, row, place, leaf, whole, segments, tokens, ats, keys] of every line with words, places from 0; the last two are its fingerprints."""

    def batch(rows: list[tuple[int, int]], texts: list[bytes]) -> pa.RecordBatch:
        data = np.frombuffer(b"\n".join(texts), np.uint8)
        starts, hashes = word_hashes(data)
        begins = np.concatenate([[0], np.flatnonzero(data == 10) + 1])
        sizes = np.diff(np.searchsorted(starts, begins), append=len(starts))
        first = np.searchsorted(begins, np.cumsum([0, *(len(t) + 1 for t in texts[:-1])]))  # line of each text
        n_lines = np.diff(first, append=len(begins))
        held = np.flatnonzero(sizes)
        of, sizes = np.repeat(np.arange(len(texts)), n_lines)[held], sizes[held]
        leaf, whole, n_segments, segments = templates(hashes, sizes)
        counts = np.zeros(len(sizes), np.int32)
        ats, keys = np.zeros(0, np.int32), np.zeros(0, np.int64)
        long_ = sizes >= PASSAGE
        if long_.any():
            line, ats, keys = fingerprints(hashes[np.repeat(long_, sizes)], sizes[long_])
            counts[long_] = np.bincount(line, minlength=np.count_nonzero(long_))
        of_row = np.array(rows, np.int64)[of]
        return pa.RecordBatch.from_arrays(
            [pa.array(of_row[:, 0]), pa.array(of_row[:, 1]), pa.array((held - first[of]).astype(np.int32)), pa.array(leaf), pa.array(whole), listed(n_segments, segments, pa.int64()), pa.array(sizes.astype(np.int32)), listed(counts, ats, pa.int32()), listed(counts, keys, pa.int64())],
            names=["id", "row", "place", "leaf", "whole", "segments", "tokens", "ats", "keys"],
        )

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        rows, texts, size = [], [], 0
        for b in batches:
            for i, row, t in zip(b.column(0).to_pylist(), b.column(1).to_pylist(), b.column(2)):
                if t.is_valid:
                    rows.append((i, row))
                    texts.append(t.as_buffer().to_pybytes())
                    size += len(texts[-1])
                    if size >= TOGETHER:
                        yield batch(rows, texts)
                        rows, texts, size = [], [], 0
        if texts:
            yield batch(rows, texts)

    return keyed(docs, doc_id, text).mapInArrow(run, "id long, row long, place int, leaf long, whole long, segments array<long>, tokens int, ats array<int>, keys array<long>")


def dropped_lines(lines: DataFrame, stored: Callable[[DataFrame], DataFrame], min_docs: int = MIN_DOCS, short_docs: int = SHORT_DOCS, whole_docs: int = WHOLE_DOCS) -> DataFrame:
    """[row, place]: the lines to drop. `stored` cuts the lineage."""
    need = F.when(F.col("tokens") < SHORT, short_docs).otherwise(whole_docs)
    need_open = F.when(F.col("tokens") < LONG, min_docs).otherwise(whole_docs)
    lines = lines.select("id", "row", "place", "leaf", "whole", "segments", "tokens")
    leaves = lines.groupBy("leaf", "tokens").agg(F.count(F.lit(1)).alias("c"))
    leaves = leaves.filter(F.col("c") >= F.least(need, need_open)).select("leaf")
    # stored first, so that the join's own exchange holds the lines and a hot leaf's rows can be split over tasks
    shared = stored(lines.join(stored(leaves), "leaf", "left_semi"))
    # one key for the whole template, and one per segment left open
    opened = F.when(F.size("segments") > 0, F.transform(F.sequence(F.lit(1), F.lit(SEGMENTS)), lambda k: F.xxhash64("leaf", k, F.filter("segments", lambda _, i: i != k - 1)))).otherwise(F.array().cast("array<bigint>"))
    keys = F.array_append(F.transform(opened, lambda k: F.struct(k.alias("key"), need_open.alias("need"))), F.struct(F.col("whole").alias("key"), need.alias("need")))
    under = shared.select("id", "row", "place", "leaf", F.inline(keys))
    first = F.struct(F.col("id").alias("i"), F.col("row").alias("r"), F.col("place").alias("p"))
    recurring = under.groupBy("leaf", "key", "need").agg(F.min(F.col("id")).alias("lo"), F.max("id").alias("hi"), F.count(F.lit(1)).alias("c"), F.min(first).alias("first"))
    recurring = recurring.filter((F.col("lo") != F.col("hi")) & (F.col("c") >= F.col("need"))).select("leaf", "key", "first")
    later = (F.col("row") != F.col("first.r")) | (F.col("place") != F.col("first.p"))
    hit = stored(under.join(stored(recurring), ["leaf", "key"]).select("id", "row", "place", "leaf", "key", "need", later.alias("later")).filter("later OR need > 2"))
    # lines are not documents: an id counts once, whatever its lines and rows; two documents are told by lo and hi
    counted = hit.filter("need > 2").select("leaf", "key", "need", "id").distinct().groupBy("leaf", "key", "need").agg(F.count(F.lit(1)).alias("c"))
    enough = stored(counted.filter("c >= need").select("leaf", "key"))
    hit = hit.filter("need <= 2").unionByName(hit.filter("need > 2").join(enough, ["leaf", "key"], "left_semi"))
    return hit.filter("later").select("row", "place").distinct()


def split_words(line: str) -> list[bytes]:
    """The words of a line. As bytes: these split at exactly the blanks of WORD."""
    return line.encode("utf-8", "surrogatepass").split()


@lru_cache(1)
def byte_codes() -> np.ndarray:
    return np.array([xxhash.xxh3_64_intdigest(bytes([b])) for b in range(256)], np.uint64)


@lru_cache(4)
def powers(n: int, base: int) -> tuple[np.ndarray, np.ndarray]:
    """The first n powers of the base and of its inverse modulo 2**64."""
    return tuple(np.cumprod(np.concatenate([np.ones(1, np.uint64), np.full(n - 1, b, np.uint64)])) for b in (base, pow(base, -1, 2**64)))


def stretches(words: list[bytes], length: int, base: int = BASES[0]) -> np.ndarray:
    """A hash of every stretch of `length` words, from sums of byte codes times powers of an odd base."""
    data = np.frombuffer(b" ".join(words), np.uint8)
    up, down = powers(1 << max(12, len(data).bit_length()), base)
    sums = np.concatenate([np.zeros(1, np.uint64), np.cumsum(byte_codes()[data] * up[: len(data)])])
    gaps = np.flatnonzero(data == 32)
    starts = np.concatenate([[0], gaps + 1])[: len(words) - length + 1]
    ends = np.concatenate([gaps, [len(data)]])[length - 1 :]
    out = (sums[ends] - sums[starts]) * down[starts]
    out = (out ^ (out >> np.uint64(29))) * np.uint64(0xBF58476D1CE4E5B9)
    return (out ^ (out >> np.uint64(32))).view(np.int64)


def sliding(x: np.ndarray, width: int, least: bool) -> np.ndarray:
    """The least or greatest of every `width` neighbours, by doubling."""
    n, pick = 1, np.minimum if least else np.maximum
    while n < width:
        step = min(n, width - n)
        x, n = pick(x[:-step], x[step:]), n + step
    return x


def word_hashes(data: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(start, hash) of every word of the bytes, from sums of byte codes times powers. The lowest bit of a hash tells whether the word has a digit."""
    blank = np.ones(len(data) + 2, bool)
    blank[1:-1] = BLANK[data]
    edges = np.flatnonzero(blank[1:] != blank[:-1])
    starts, ends = edges[::2], edges[1::2]
    out = np.empty(len(starts), np.uint64)
    a = 0
    while a < len(starts):
        b = max(a + 1, int(np.searchsorted(ends, starts[a] + SPAN, "right")))  # the words that end in reach
        at, to = starts[a:b] - starts[a], ends[a:b] - starts[a]
        part = data[starts[a] : ends[b - 1]]
        if len(part) > SPAN:  # a single one beyond it
            out[a] = xxhash.xxh3_64_intdigest(part.tobytes())
        else:
            up, down = powers(SPAN, BASES[0])
            sums = np.zeros(len(part) + 1, np.uint64)
            np.cumsum(byte_codes()[part] * up[: len(part)], out=sums[1:])
            out[a:b] = mixed64((sums[to] - sums[at]) * down[at])
        a = b
    out &= np.uint64(2**64 - 2)
    digits = np.flatnonzero((data - np.uint8(48)) < 10)
    out[np.searchsorted(starts, digits, "right") - 1] |= np.uint64(1)
    return starts, out


def grams_of(words: np.ndarray) -> np.ndarray:
    """A hash of every GRAM words, from their hashes."""
    total = np.zeros(len(words) - GRAM + 1, np.uint64)
    for j in range(GRAM):
        total = total * np.uint64(BASES[0]) + words[j : j + len(total)]
    return mixed64(total).view(np.int64)


def fingerprints(words: np.ndarray, sizes: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(line, place in it, hash) of the n-grams that are least in some window inside a line, from word hashes; the lines' words stand one after another."""
    grams = grams_of(words)
    line = np.repeat(np.arange(len(sizes)), sizes)
    lowest = np.iinfo(np.int64).min
    least = np.where(line[: len(line) - PASSAGE + 1] == line[PASSAGE - 1 :], sliding(grams, WINDOW, True), lowest)
    pad = np.full(WINDOW - 1, lowest)
    at = np.flatnonzero(sliding(np.concatenate([pad, least, pad]), WINDOW, False) == grams)
    at = at[line[at] == line[at + GRAM - 1]]
    return line[at], (at - (np.cumsum(sizes) - sizes)[line[at]]).astype(np.int32), grams[at]


def passages_at(docs: DataFrame) -> DataFrame:
    """[id, row, place, ats, keys, others]: of each line the stretches of PASSAGE words that hold a given n-gram, each with two hashes, from [id, row, t, spots]."""
    names = ["id", "row", "place", "ats", "keys", "others"]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            parts, size = [], 0
            for k in range(batch.num_rows):  # one at a time: spots are many objects
                i, row, t, spots = (batch.column(c)[k].as_py() for c in range(4))
                lines, by_place = t.split("\n"), {}
                for s in spots:
                    by_place.setdefault(s["place"], []).append(s["at"])
                for place, ats in by_place.items():
                    words = split_words(lines[place])
                    one, two = (stretches(words, PASSAGE, b) for b in BASES)
                    at = np.unique(np.concatenate([np.arange(max(0, a - PASSAGE + GRAM), min(a + 1, len(one))) for a in ats]))
                    parts.append((i, row, place, at, one[at], two[at]))
                    size += len(at)
                if parts and (size >= AT_ONCE or k == batch.num_rows - 1):
                    ids, rows, places, *lists = zip(*parts)
                    counts = [len(x) for x in lists[0]]
                    flat = [listed(counts, np.concatenate(x), kind) for x, kind in zip(lists, (pa.int32(), pa.int64(), pa.int64()))]
                    yield pa.RecordBatch.from_arrays([pa.array(ids, pa.int64()), pa.array(rows, pa.int64()), pa.array(places, pa.int32()), *flat], names=names)
                    parts, size = [], 0

    return docs.select("id", "row", "t", "spots").mapInArrow(run, "id long, row long, place int, ats array<int>, keys array<long>, others array<long>")


def trimmed(text: str | None, cuts: list | None) -> tuple[str, list[int]] | None:
    """The text without the stretches [place, at], and the places of lines that lose all words."""
    if text is None or cuts is None:
        return None
    lines, by_place, gone = text.split("\n"), {}, []
    for c in cuts:
        by_place.setdefault(c["place"], []).append(c["at"])
    for place, own in by_place.items():
        line = lines[place]
        spans = [m.span() for m in WORD_RE.finditer(line)]
        out = np.zeros(len(spans), bool)
        for at in own:
            out[at : at + PASSAGE] = True
        if out.all():
            gone.append(place)
        else:
            edges = np.flatnonzero(np.diff(np.concatenate([[0], out.view(np.int8), [0]])))
            for a, b in reversed([*zip(edges[::2].tolist(), edges[1::2].tolist())]):
                after = line[spans[b - 1][1] :].lstrip(BLANKS)
                line = line[: spans[a][0]] + after if after else line[: spans[a][0]].rstrip(BLANKS)
            lines[place] = line
    return "\n".join(lines), gone


def passage_cuts(texts: DataFrame, lines: DataFrame, dropped: DataFrame, stored: Callable[[DataFrame], DataFrame]) -> DataFrame:
    """[row, cuts]: the stretches [place, at] to cut from the lines that `dropped` [row, place] leaves, of texts [id, row, t]. `stored` cuts the lineage."""
    apart = F.col("lo") != F.col("hi")
    long_ = stored(lines.filter(F.size("keys") > 0).select("id", "row", "place", "ats", "keys").join(dropped, ["row", "place"], "left_anti"))
    prints = long_.select("id", "row", "place", F.inline(F.arrays_zip(F.col("ats").alias("at"), F.col("keys").alias("key"))))
    shared = prints.groupBy("key").agg(F.min("id").alias("lo"), F.max("id").alias("hi")).filter(apart).select("key")
    spots = stored(prints.join(stored(shared), "key").groupBy("row").agg(F.collect_set(F.struct("place", "at")).alias("spots")))
    if spots.count() <= BROADCAST_ROWS:  # else all texts are shuffled
        texts = texts.join(F.broadcast(spots.select("row")), "row", "left_semi")
    found = stored(passages_at(texts.join(spots, "row")))  # in lists, which take a third of the room
    found = found.select("id", "row", "place", F.inline(F.arrays_zip(F.col("ats").alias("at"), F.col("keys").alias("key"), F.col("others").alias("other"))))
    place = F.struct(F.col("id").alias("i"), F.col("row").alias("r"), F.col("place").alias("p"), F.col("at").alias("a"))
    firsts = found.groupBy("key", "other").agg(F.min("id").alias("lo"), F.max("id").alias("hi"), F.min(place).alias("first")).filter(apart)
    later = (F.col("row") != F.col("first.r")) | (F.col("place") != F.col("first.p")) | (F.col("at") - F.col("first.a") >= PASSAGE)
    return found.join(stored(firsts.select("key", "other", "first")), ["key", "other"]).filter(later).groupBy("row").agg(F.collect_list(F.struct("place", "at")).alias("cuts"))


def rested(docs: DataFrame, doc_id: str, text: str, min_docs: int = MIN_DOCS, short_docs: int = SHORT_DOCS, whole_docs: int = WHOLE_DOCS) -> DataFrame:
    """Every row with columns c0, c1, ..., and _text (without the dropped lines and cut passages), _before and _dropped (lines)."""
    small_batches(docs.sparkSession)
    with scratch(docs.sparkSession) as stored:
        lines = stored(lines_of(docs, doc_id, text))
        dropped = stored(dropped_lines(lines, stored, min_docs, short_docs, whole_docs))
        released(docs.sparkSession)
        cuts = passage_cuts(keyed(docs, doc_id, text), lines, dropped, stored)
        places = dropped.groupBy("row").agg(F.sort_array(F.collect_list("place")).alias("places"))  # at most the lines of a text
        gone = durable(places.join(cuts, "row", "full")).toDF("_row", "_places", "_cuts")
        del lines, dropped, cuts, places
    names = docs.columns
    flat = docs.toDF(*(f"c{i}" for i in range(len(names))))
    at, body = f"c{names.index(doc_id)}", f"c{names.index(text)}"
    joined = flat.withColumn("_row", F.xxhash64(F.coalesce(F.col(at).cast("long"), F.lit(NO_ID)), F.col(body))).join(gone, "_row", "left")
    cut = F.udf(trimmed, "struct<text string, gone array<int>>")(F.when(F.col("_cuts").isNotNull(), F.col(body)), "_cuts")
    joined = joined.withColumn("_cut", cut)
    none = F.array().cast("array<int>")
    joined = joined.withColumn("_out", F.array_union(F.coalesce("_places", none), F.coalesce("_cut.gone", none)))
    lines = F.split(F.coalesce("_cut.text", body), "\n", -1)
    kept = F.array_join(F.filter(lines, lambda _, i: ~F.array_contains("_out", i)), "\n")
    out = joined.withColumn("_text", F.when(F.col("_places").isNull() & F.col("_cuts").isNull(), F.col(body)).otherwise(kept)).withColumn("_lines", F.size(lines))
    return out.select(*(f"c{i}" for i in range(len(names))), "_text", F.greatest("_lines", F.lit(0)).cast("long").alias("_before"), F.size("_out").cast("long").alias("_dropped"))


def cleaned(docs: DataFrame, doc_id: str = "doc_id", text: str = "text", **options) -> DataFrame:
    """Every row, its text without the dropped lines and cut passages, and lines_before, lines_dropped."""
    out = rested(docs, doc_id, text, **options)
    return out.select(*(F.col("_text" if n == text else f"c{i}").alias(n) for i, n in enumerate(docs.columns)), F.col("_before").alias("lines_before"), F.col("_dropped").alias("lines_dropped"))


def deduplicated(docs: DataFrame, doc_id: str = "doc_id", text: str = "text", least_left: float = 0.0, **options) -> DataFrame:
    """The rows with their remaining lines, the input's columns. Rows go of which no word remains, or less than the share `least_left`
    of the characters other than blanks: the rest of a copy, whose text stands elsewhere."""
    names = docs.columns
    out = rested(docs, doc_id, text, **options)
    body = F.col(f"c{names.index(text)}")
    size = lambda c: F.length(F.translate(c, BLANKS + "\n", ""))
    # only texts that changed are measured
    rest = out.filter(F.when(body == F.col("_text"), True).otherwise(body.isNull() | (size(F.col("_text")) > 0) & (size(F.col("_text")) >= least_left * size(body))))
    return rest.select(*(F.col("_text" if n == text else f"c{i}").alias(n) for i, n in enumerate(names)))


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    return cleaned(table(spark, sf_dir, "documents").select("doc_id", "text"))
