"""Near-duplicate documents: circulant MinHash, banding, exact verification, components.

A document's set holds its distinct five-word shingles. One permutation spreads the shingles over 2**32 places, a second one,
shifted circularly once per coordinate, yields all signature coordinates; bands of coordinates give candidate buckets. Equal
sets are one node. In each bucket every node is compared with the bucket's lead (first under a seeded hash; bands share a few
seeds), and the links found are contracted to components. Nodes with a common lead that then still lie in different components
are compared with one another, in pairs of blocks and told by their differences from the lead, so no pair of a bucket stays
undecided. Every comparison is on the full sets. At the similarity of 0.75, all 32 bands of 4 coordinates miss a pair with
probability 5e-6.

Defined cases: null or empty text has no shingles and is its own component; fewer than five words are one shingle; rows are
documents, also when ids repeat; a component's id is its smallest id that is not null; an empty table gives an empty result.
Sets are told apart by 64-bit keys together with their size.
"""

from __future__ import annotations

import re
from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import Window as W

from .common import durable, id_text, mixed64, small_batches, table
from .components import components

SHINGLE, PERCENT = 5, 75
BANDS, ROWS = 32, 4
#: Seeds of the buckets' leads, and nodes of a block.
SEEDS, BLOCK = 4, 512
WORD_BYTES = re.compile(rb"[^\x20\x09-\x0D]+")
B64 = np.uint64(0x9E3779B97F4A7C15)


class Hashes(dict):
    """64-bit hashes of words, kept while few."""

    def __missing__(self, word: bytes) -> int:
        if len(self) > 150_000:
            self.clear()
        value = self[word] = xxhash.xxh3_64_intdigest(word)
        return value


def shingles(text: str | None, hashes: Hashes) -> np.ndarray:
    """The sorted distinct 64-bit hashes of the text's shingles."""
    words = WORD_BYTES.findall((text or "").encode("utf-8", "surrogatepass").lower())
    n = len(words)
    if not n:
        return np.zeros(0, np.uint64)
    h = np.fromiter(map(hashes.__getitem__, words), np.uint64, n)
    width = min(SHINGLE, n)
    total = np.full(n - width + 1, np.uint64(width), np.uint64)
    for j in range(width):
        total = total * B64 + h[j : n - width + 1 + j]
    return np.unique(mixed64(total))


def permuted(x: np.ndarray) -> np.ndarray:
    """The second permutation of the 2**32 places, in place."""
    x ^= x >> np.uint32(16)
    x *= np.uint32(0x85EBCA6B)
    x ^= x >> np.uint32(13)
    x *= np.uint32(0xC2B2AE35)
    x ^= x >> np.uint32(16)
    return x


SHIFTS = (np.arange(BANDS * ROWS, dtype=np.uint64) * np.uint64(0x9E3779B1) % np.uint64(2**32)).astype(np.uint32)[:, None]


def signature(own: np.ndarray) -> np.ndarray:
    """All coordinates: minima of the circularly shifted permutation over the set."""
    places = (own >> np.uint64(32)).astype(np.uint32)
    out = np.full(BANDS * ROWS, np.uint32(2**32 - 1), np.uint32)
    for at in range(0, len(places), 1024):
        out = np.minimum(out, permuted(places[None, at : at + 1024] + SHIFTS).min(axis=1))
    return out


def band_keys(sig: np.ndarray) -> np.ndarray:
    grid = sig.reshape(BANDS, ROWS).astype(np.uint64)
    key = np.arange(1, BANDS + 1, dtype=np.uint64)
    for j in range(ROWS):
        key = mixed64(key * B64 + grid[:, j])
    return key.view(np.int64)


def set_key(own: np.ndarray) -> int:
    return xxhash.xxh3_64_intdigest(own.tobytes() + len(own).to_bytes(8, "little")) - 2**63


def profiled(docs: DataFrame, doc_id: str, text: str) -> DataFrame:
    """[id, n, key, bands, t] of every row; key and bands are null without shingles, t is a hash of the text."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        hashes = Hashes()
        for batch in batches:
            sizes, keys, bands = [], [], []
            for t in batch.column(1):
                own = shingles(t.as_py(), hashes)
                sizes.append(len(own))
                keys.append(set_key(own) if len(own) else None)
                bands.append(band_keys(signature(own)) if len(own) else None)
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(sizes, pa.int64()), pa.array(keys, pa.int64()), pa.array(bands, pa.list_(pa.int64())), batch.column(2)], names=["id", "n", "key", "bands", "t"])

    picked = docs.select(F.col(doc_id).cast("long").alias("id"), F.col(text).alias("text"), F.xxhash64(text).alias("t"))
    return picked.mapInArrow(run, "id long, n long, key long, bands array<long>, t long")


def full_sets(docs: DataFrame, wanted: DataFrame, doc_id: str, text: str) -> DataFrame:
    """[key, own] of the wanted nodes [key, id]; own is the sorted set as bytes."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        hashes = Hashes()
        for batch in batches:
            sets = [shingles(t.as_py(), hashes) for t in batch.column(0)]
            yield pa.RecordBatch.from_arrays([pa.array([set_key(s) for s in sets], pa.int64()), pa.array([s.tobytes() for s in sets], pa.binary())], names=["key", "own"])

    rows = docs.select(id_text(doc_id).alias("i"), F.col(text).alias("t")).join(wanted.select(id_text("id").alias("i")).distinct(), "i", "left_semi")
    return rows.select("t").mapInArrow(run, "key long, own binary").join(wanted.select("key"), "key", "left_semi").dropDuplicates(["key"])


def compared(pairs: DataFrame, sets: DataFrame, percent: int = PERCENT) -> DataFrame:
    """[lead, key] -> with size (of the lead's set), linked, missing (bits of the lead's set the node lacks) and extra (its own elements)."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            sizes, good, missing, extra = [], [], [], []
            for a, b in zip(batch.column(2), batch.column(3)):
                x, y = np.frombuffer(a.as_buffer(), np.uint64), np.frombuffer(b.as_buffer(), np.uint64)
                at = np.minimum(np.searchsorted(y, x), len(y) - 1)
                shared = y[at] == x
                own = np.ones(len(y), bool)
                own[at[shared]] = False
                both = int(shared.sum())
                sizes.append(len(x))
                good.append(100 * both >= percent * (len(x) + len(y) - both))
                missing.append(np.packbits(~shared).tobytes())
                extra.append(y[own].tobytes())
            yield pa.RecordBatch.from_arrays([*batch.columns[:2], pa.array(sizes, pa.int64()), pa.array(good, pa.bool_()), pa.array(missing, pa.binary()), pa.array(extra, pa.binary())], names=["lead", "key", "size", "linked", "missing", "extra"])

    side = lambda k, own: sets.select(F.col("key").alias(k), F.col("own").alias(own))
    both = pairs.join(side("key", "y"), "key").join(side("lead", "x"), "lead")
    return both.select("lead", "key", "x", "y").mapInArrow(run, "lead long, key long, size long, linked boolean, missing binary, extra binary")


def edits(missing: list[bytes], extra: list[bytes], size: int) -> tuple[np.ndarray, list[np.ndarray]]:
    bits = np.array([np.unpackbits(np.frombuffer(m, np.uint8), count=size) for m in missing], np.float32).reshape(len(missing), size)
    return bits, [np.frombuffer(e, np.uint64) for e in extra]


def shared_extras(left: list[np.ndarray], right: list[np.ndarray]) -> np.ndarray:
    """How many own elements each left node shares with each right node."""
    out = np.zeros((len(left), len(right)), np.float32)
    one, two = (np.concatenate(side) if side else np.zeros(0, np.uint64) for side in (left, right))
    both = np.intersect1d(one, two)
    for at in range(0, len(both), 2048):
        part = both[at : at + 2048]
        grids = []
        for side in (left, right):
            grid = np.zeros((len(side), len(part)), np.float32)
            for k, own in enumerate(side):
                hit = np.searchsorted(part, own)
                hit = hit[(hit < len(part)) & (part[np.minimum(hit, len(part) - 1)] == own)]
                grid[k, hit] = 1
            grids.append(grid)
        out += grids[0] @ grids[1].T
    return out


def linked_by_edits(group: pd.DataFrame, percent: int) -> pd.DataFrame:
    """Pairs [u, v] of components that a link joins, between the asking rows and the others of one block pair.

    All rows are told by what they lack of the lead's set and what they have beyond it, so an intersection is the lead's size
    less what either lacks, plus what both lack or both have beyond.
    """
    asks, others = group[group.asks], group[~group.asks]
    if not len(asks) or not len(others):
        return pd.DataFrame({"u": [], "v": []}, dtype="int64")
    size = int(group["size"].iloc[0])
    (ma, ea), (mb, eb) = (edits(list(x.missing), list(x.extra), size) for x in (asks, others))
    na, nb = (size - m.sum(axis=1) + np.array([len(e) for e in own]) for m, own in ((ma, ea), (mb, eb)))
    lack_a, lack_b = ma.sum(axis=1), mb.sum(axis=1)
    both = size - lack_a[:, None] - lack_b[None] + ma @ mb.T + shared_extras(ea, eb)
    good = (100 * both >= percent * (na[:, None] + nb[None] - both)) & (asks.comp.to_numpy()[:, None] != others.comp.to_numpy()[None])
    rows, cols = np.nonzero(good)
    return pd.DataFrame({"u": asks.comp.to_numpy()[rows], "v": others.comp.to_numpy()[cols]}).drop_duplicates().astype("int64")


def across_components(stars: DataFrame, labels: DataFrame | None, percent: int = PERCENT) -> DataFrame:
    """[u, v]: components joined by links between nodes with a common lead; every pair across components is decided, in blocks.

    Nodes outside the lead's component ask all nodes of the lead's group. Both sides are dealt into blocks of BLOCK nodes, a
    task holds one pair of blocks, and nodes travel as their differences from the lead's set.
    """
    comp = lambda df, col, new: df.withColumn(new, F.col(col)) if labels is None else df.join(labels.select(F.col("node").alias(col), F.col("comp").alias("_c")), col, "left").withColumn(new, F.coalesce("_c", col)).drop("_c")
    marked = comp(comp(stars, "key", "comp"), "lead", "lead_comp").withColumn("asking", F.col("comp") != F.col("lead_comp"))
    counts = marked.groupBy("lead").agg(F.count(F.lit(1)).alias("n"), F.count_if("asking").alias("o")).filter("o > 0 AND n > 1")
    counts = counts.select("lead", F.ceil(F.col("n") / BLOCK).cast("int").alias("all_blocks"), F.ceil(F.col("o") / BLOCK).cast("int").alias("asking_blocks"))
    open_ = marked.join(counts, "lead").select("lead", "key", "comp", "size", "missing", "extra", "asking", "all_blocks", "asking_blocks")
    deal = lambda n: F.pmod(F.xxhash64("key"), F.col(n)).cast("int")
    every = lambda n: F.explode(F.sequence(F.lit(0), F.col(n) - 1))
    asks = open_.filter("asking").withColumn("i", deal("asking_blocks")).withColumn("j", every("all_blocks")).withColumn("asks", F.lit(True))
    others = open_.withColumn("j", deal("all_blocks")).withColumn("i", every("asking_blocks")).withColumn("asks", F.lit(False))
    pick = ("lead", "i", "j", "asks", "key", "comp", "size", "missing", "extra")
    # dealt by block pair, for a frame that is dealt by lead alone would satisfy the grouping too and leave a hot lead in one task
    dealt = asks.select(*pick).unionByName(others.select(*pick)).repartition("lead", "i", "j")
    return dealt.groupBy("lead", "i", "j").applyInPandas(lambda g: linked_by_edits(g, percent), "u long, v long")


def grouped(docs: DataFrame, doc_id: str = "doc_id", text: str = "text", percent: int = PERCENT) -> tuple[DataFrame, DataFrame]:
    """(rows, nodes): [id, n, key, t] of every row, and [key, comp, component_id] of every node (distinct set)."""
    small_batches(docs.sparkSession)
    rows = durable(profiled(docs, doc_id, text))
    nodes = rows.filter("key IS NOT NULL").groupBy("key").agg(F.min("id").alias("id"))
    members = rows.filter("key IS NOT NULL").select("key", F.explode("bands").alias("h"))
    crowds = members.groupBy("h").agg(F.min("key").alias("lo"), F.max("key").alias("hi")).filter("lo <> hi").select("h")
    # stored first, so that the join's own exchange holds the bands and those of a hot group can be split over tasks
    crowded = durable(members.join(durable(crowds), "h").distinct())
    # the bucket's lead: the first node under the bucket's seed; a bucket's key holds its band
    order = F.struct(F.xxhash64("key", F.pmod("h", F.lit(SEEDS))).alias("o"), "key")
    leads = crowded.groupBy("h").agg(F.min(order).alias("lead")).select("h", F.col("lead.key").alias("lead"))
    pairs = durable(crowded.join(durable(leads), "h").filter("key <> lead").select("lead", "key").distinct())
    wanted = crowded.select("key").distinct().join(nodes, "key")
    sets = durable(full_sets(docs, wanted, doc_id, text))
    stars = durable(compared(pairs, sets, percent))
    links = stars.filter("linked").select(F.col("lead").alias("u"), F.col("key").alias("v"))
    labels = components(links)
    joined = components(across_components(stars, labels, percent))
    final = nodes.withColumn("comp", F.col("key"))
    for step in filter(None, (labels, joined)):
        final = final.join(step.select(F.col("node").alias("comp"), F.col("comp").alias("to")), "comp", "left").select("key", "id", F.coalesce("to", "comp").alias("comp"))
    return rows.select("id", "n", "key", "t"), final.join(final.groupBy("comp").agg(F.min("id").alias("component_id")), "comp").select("key", "comp", "component_id")


def classed(docs: DataFrame, doc_id: str = "doc_id", text: str = "text", percent: int = PERCENT) -> DataFrame:
    """[doc_id, n_shingles, component_id, kept] of every row."""
    rows, nodes = grouped(docs, doc_id, text, percent)
    out = rows.join(nodes, "key", "left").withColumn("c", F.when(F.col("key").isNull(), F.col("id")).otherwise(F.col("component_id")))
    return out.select(F.col("id").alias(doc_id), F.col("n").alias("n_shingles"), F.col("c").alias("component_id"), F.col("id").eqNullSafe(F.col("c")).alias("kept"))


def deduplicated(docs: DataFrame, doc_id: str = "doc_id", text: str = "text", percent: int = PERCENT) -> DataFrame:
    """One row of each component, with the input's columns: the one with the smallest id; of several rows with that id, one."""
    rows, nodes = grouped(docs, doc_id, text, percent)
    # of each component the row with the smallest id, and among rows with that id the smallest text hash; rows without shingles are alone
    lone = rows.filter("key IS NULL").select("id", "t").distinct()
    best = rows.join(nodes, "key").groupBy("component_id", "comp").agg(F.min(F.struct(F.col("id").isNull().alias("none"), "id", "t")).alias("b")).select("b.id", "b.t")
    decided = lone.unionByName(best).select(id_text("id").alias("_key"), F.col("t").alias("_text"))
    names = docs.columns
    flat = docs.toDF(*(f"c{i}" for i in range(len(names))))
    at, body = f"c{names.index(doc_id)}", f"c{names.index(text)}"
    kept = flat.withColumn("_key", id_text(at)).withColumn("_text", F.xxhash64(body)).join(decided.distinct(), ["_key", "_text"], "left_semi")
    once = kept.withColumn("_rn", F.row_number().over(W.partitionBy("_key", "_text").orderBy("_key"))).filter("_rn = 1")
    return once.select(*(F.col(f"c{i}").alias(n) for i, n in enumerate(names)))


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    return classed(table(spark, sf_dir, "documents"))
