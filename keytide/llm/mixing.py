"""Mixing sources to target weights by systematic sampling.

Each document of a source has the same expected number of copies, target / source size. Documents of a source stand in one
order (by size class, hash bucket, size, hash); the prefix sum of expected copies plus one random offset per source is cut at
the integers, and a document is emitted once per integer it crosses. As the order is by size, the words taken differ from the
target by about the size of a large document at most. The order's ranks come from three small prefix sums (size classes of a
source, buckets of a class, rows of a bucket), so no task holds a source.

Defined cases: null or empty text has size 0; a null source is a source of its own, last; null ids are ids; repeated rows each
count; an empty table gives an empty result; extra columns are kept whatever their names.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import Window as W

from .common import WORD, durable, id_text, numbered, restored, table

#: Hash buckets of a size class; a bucket's rows are sorted in one task.
BUCKETS = 256
#: Size classes per doubling of the size.
PER_OCTAVE = 8


def water_levels(sizes: DataFrame, weights: tuple[int, ...] = (1, 2, 3), cap: int = 3) -> DataFrame:
    """[sk, source_is_null, n, s] -> the same with target: all sizes shared by weight, none above cap times its own size.

    Sorted by size / weight, the sources that reach their cap come first; the first one that does not fixes the level of the
    rest. One row per source, so one task.
    """
    by_name, by_ratio = W.orderBy("source_is_null", "sk"), W.orderBy("ratio", "sk")
    rank = F.row_number().over(by_name) - 1
    before = by_ratio.rowsBetween(W.unboundedPreceding, -1)
    big = "decimal(38,0)"
    out = (
        sizes.withColumn("w", F.element_at(F.array(*map(F.lit, weights)), (rank % len(weights) + 1).cast("int")))
        .withColumn("ratio", F.col("s") / F.col("w"))
        .withColumn("left", (F.sum("s").over(W.partitionBy()) - cap * F.coalesce(F.sum("s").over(before), F.lit(0))).cast(big))
        .withColumn("left_w", (F.sum("w").over(W.partitionBy()) - F.coalesce(F.sum("w").over(before), F.lit(0))).cast("long"))
        .withColumn("free", F.lit(cap).cast("long") * F.col("s").cast("decimal(20,0)") * F.col("left_w") > F.col("left") * F.col("w"))
        .withColumn("level", F.first(F.when(F.col("free"), F.struct("left", "left_w")), ignorenulls=True).over(by_ratio.rowsBetween(W.unboundedPreceding, W.unboundedFollowing)))
    )
    level = (F.col("level.left") * F.col("w")).cast("double") / F.col("level.left_w").cast("double")
    return out.select("sk", "n", "s", F.when(F.col("free"), level).otherwise((F.col("s") * cap).cast("double")).alias("target"))


def sized(flat: DataFrame, at: dict[str, str], names: list[str], text: str, source: str, doc_id: str, buckets: int) -> DataFrame:
    """Every row with its size, source, size class, bucket and hashes."""
    digest = F.md5(id_text(at[doc_id]))
    return (
        flat.withColumn("size", F.coalesce(F.regexp_count(F.col(at[text]), F.lit(WORD)), F.lit(0)).cast("long"))
        .withColumn("sk", F.coalesce(F.concat(F.lit("s"), F.col(at[source])), F.lit("n")))
        .withColumn("source_is_null", F.col(at[source]).isNull())
        .withColumn("cls", F.floor(PER_OCTAVE * F.log(F.col("size") + 1) / F.log(F.lit(2.0)) + 1e-9).cast("int"))
        .withColumn("bucket", (F.conv(F.substring(digest, 1, 6), 16, 10).cast("long") % buckets).cast("int"))
        .withColumn("h", digest)
        .withColumn("row_hash", F.xxhash64(*(f"c{i}" for i in range(len(names)))))
    )


def taken(rows: DataFrame, weights: tuple[int, ...] = (1, 2, 3), cap: int = 3, seed: str = "mix") -> DataFrame:
    """Rows of `sized` with s (their source's size), target and copies."""
    cells = rows.groupBy("sk", "source_is_null", "cls", "bucket").agg(F.count(F.lit(1)).alias("n"), F.sum("size").alias("s"))
    classes = cells.groupBy("sk", "source_is_null", "cls").agg(F.sum("n").alias("n"), F.sum("s").alias("s"))
    sources = classes.groupBy("sk", "source_is_null").agg(F.sum("n").alias("n"), F.sum("s").alias("s"))
    levels = water_levels(sources, weights, cap)
    ahead = lambda *by: F.coalesce(F.sum("n").over(W.partitionBy(*by[:-1]).orderBy(by[-1]).rowsBetween(W.unboundedPreceding, -1)), F.lit(0))
    starts = (
        cells.withColumn("in_class", ahead("sk", "cls", "bucket"))
        .select("sk", "cls", "bucket", "in_class")
        .join(classes.withColumn("in_source", ahead("sk", "cls")).select("sk", "cls", "in_source"), ["sk", "cls"])
        .join(levels.select("sk", "s", "target"), "sk")
        .select("sk", "cls", "bucket", (F.col("in_class") + F.col("in_source")).alias("start"), "s", "target")
    )
    offset = F.conv(F.substring(F.md5(F.concat(F.lit(f"{seed}:"), F.col("sk"))), 1, 8), 16, 10).cast("double") / float(1 << 32)
    rate = F.when(F.col("s") > 0, F.col("target") / F.col("s")).otherwise(F.lit(0.0))
    placed = rows.withColumn("rn", F.row_number().over(W.partitionBy("sk", "cls", "bucket").orderBy("size", "h", "row_hash")))
    crossed = F.floor(F.col("rate") * F.col("place") + offset) - F.floor(F.col("rate") * (F.col("place") - 1) + offset)
    return (
        placed.join(starts, ["sk", "cls", "bucket"])
        .withColumn("place", F.col("start") + F.col("rn"))
        .withColumn("rate", rate)
        .withColumn("copies", F.least(crossed, F.ceil("rate")).cast("int"))
    )


def mixed(docs: DataFrame, text: str = "text", source: str = "source", doc_id: str = "doc_id", weights: tuple[int, ...] = (1, 2, 3), cap: int = 3, seed: str = "mix", buckets: int = BUCKETS) -> DataFrame:
    """Every row, with mix_size, mix_source_size, mix_target (its source's) and mix_copies (how often the mix emits it)."""
    flat, at, names = numbered(docs)
    done = taken(sized(flat, at, names, text, source, doc_id, buckets), weights, cap, seed)
    return restored(done, names, [F.col("size").alias("mix_size"), F.col("s").alias("mix_source_size"), F.col("target").alias("mix_target"), F.col("copies").alias("mix_copies")])


def mix(docs: DataFrame, text: str = "text", source: str = "source", doc_id: str = "doc_id", weights: tuple[int, ...] = (1, 2, 3), cap: int = 3, seed: str = "mix", buckets: int = BUCKETS) -> DataFrame:
    """The mixed corpus itself: each row as often as it is taken, with the input's columns.

    Rows are ranked without their texts, which are read once more and meet only their numbers of copies: a hash table of these, no sort.
    """
    flat, at, names = numbered(docs)
    key = id_text(at[doc_id]).alias("key")
    rows = sized(flat, at, names, text, source, doc_id, buckets)
    narrow = durable(rows.select(key, "row_hash", "size", "sk", "source_is_null", "cls", "bucket", "h"))
    # equal rows are told by their number alone
    counts = durable(taken(narrow, weights, cap, seed).groupBy("key", "row_hash").agg(F.sum("copies").alias("total"), F.count(F.lit(1)).alias("n")).filter("total > 0"))
    whole = flat.withColumn("key", key).withColumn("row_hash", F.xxhash64(*(f"c{i}" for i in range(len(names)))))
    repeated = counts.filter("n > 1")

    def met(some: DataFrame, copies: Column) -> DataFrame:
        found = whole.join(some.hint("shuffle_hash"), ["key", "row_hash"])
        return restored(found.withColumn("copies", copies).filter("copies > 0").withColumn("copy", F.explode(F.sequence(F.lit(1), F.col("copies")))), names)

    out = met(counts.filter("n = 1"), F.col("total").cast("int"))
    if repeated.isEmpty():
        return out
    number = F.row_number().over(W.partitionBy("key", "row_hash").orderBy(F.lit(0)))
    share = F.expr("total div n").cast("int") + (number <= F.col("total") % F.col("n")).cast("int")
    return out.unionByName(met(repeated, share))


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = mixed(table(spark, sf_dir, "documents").select("doc_id", "text", "source"))
    return out.select("doc_id", F.col("mix_size").alias("size"), F.col("mix_source_size").alias("source_size"), F.col("mix_target").alias("target"), (F.col("mix_copies").cast("long") * F.col("mix_size")).alias("taken"))


SQL = r"""
WITH sized AS (
  SELECT doc_id, coalesce(len(regexp_extract_all(text, '[^\x20\x09-\x0D]+')), 0)::BIGINT AS size, coalesce('s' || source, 'n') AS sk, source IS NULL AS last,
         md5(coalesce('v' || doc_id::VARCHAR, 'n')) AS h FROM documents),
placed AS (
  SELECT *, floor(8 * ln(size + 1) / ln(2.0) + 1e-9)::INT AS cls, (('0x' || substr(h, 1, 6))::BIGINT % 256)::INT AS bucket FROM sized),
ranked AS (
  SELECT *, row_number() OVER (PARTITION BY sk ORDER BY cls, bucket, size, h) AS place FROM placed),
src AS (
  SELECT sk, last, sum(size)::BIGINT AS s, CASE (row_number() OVER (ORDER BY last, sk) - 1) % 3 WHEN 0 THEN 1 WHEN 1 THEN 2 ELSE 3 END AS w FROM sized GROUP BY sk, last),
ordered AS (
  SELECT *, s::DOUBLE / w AS ratio, (sum(s) OVER () - 3 * coalesce(sum(s) OVER (ORDER BY s::DOUBLE / w, sk ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0))::HUGEINT AS rest,
         (sum(w) OVER () - coalesce(sum(w) OVER (ORDER BY s::DOUBLE / w, sk ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0))::HUGEINT AS rest_w FROM src),
free AS (SELECT *, 3 * s::HUGEINT * rest_w > rest * w AS open FROM ordered),
lvl AS (SELECT rest AS l_rest, rest_w AS l_w FROM free WHERE open ORDER BY ratio, sk LIMIT 1),
goal AS (
  SELECT sk, s, CASE WHEN open THEN (l_rest * w)::DOUBLE / l_w::DOUBLE ELSE (3 * s)::DOUBLE END AS target,
         ('0x' || substr(md5('mix:' || sk), 1, 8))::BIGINT::DOUBLE / 4294967296.0 AS u FROM free LEFT JOIN lvl ON TRUE),
rated AS (SELECT *, CASE WHEN s > 0 THEN target / s ELSE 0.0 END AS rate FROM goal)
SELECT doc_id, size, s AS source_size, target,
       (least(floor(rate * place + u) - floor(rate * (place - 1) + u), ceil(rate))::BIGINT * size)::BIGINT AS taken
FROM ranked JOIN rated USING (sk)
"""
