"""Row pairs counted by the attributes on which they agree, in numpy, without ever writing a pair.

Rows are packed into few words first: attributes with few values are numbered densely, those that no two rows share are left out, and rows
equal in the rest are one class with a number of rows on the left and on the right. `met_pairs` compares the classes of a cluster with
one another, each pair where its first shared attribute is; `group_pairs` counts pairs that agree at least on a set of attributes from the sizes of
its groups, one cluster at a time. Weights are sums of left times right over ordered pairs, a class with itself left out.

A change is counted at once: with a row's number after it less the one before as left, and their sum as right, left times right both ways is
twice the pair's number after less the one before. Pairs without a left row weigh nothing and are not compared.
"""

from __future__ import annotations

import math
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from keytide.functions.durable import durable
from keytide.operators.postings import build_postings, cluster_sizes
from keytide.plans.catalog import Catalog

#: Values of an attribute that are numbered in a list, which goes to every task.
NUMBERED = 1 << 15
#: Rows of a block: larger clusters are met by pairs of blocks, each in a group of its own.
BLOCK = 1 << 13
#: Bits that a block's number has.
BLOCK_BITS = 27
BLOCKS = (1 << BLOCK_BITS) - 1
#: Pairs compared at once; rows of a cluster that are paired by shifting; posted rows a task.
CHUNK = 1 << 16
SHIFTED = 24
TASK_ROWS = 200_000
EXACT = 1 << 53


@dataclass(frozen=True)
class Profile:
    """Of one attribute: its values, and the ordered pairs of rows that share one."""

    values: int
    near: int


@dataclass(frozen=True)
class Slot:
    """Where an attribute stands: a word of its own (bits = 64), or some bits of a shared one."""

    word: int
    shift: int
    bits: int


@dataclass
class Classes:
    """[w0, w1, ..., l, r]: classes of packed rows."""

    frame: DataFrame
    catalog: Catalog
    kept: list[int]
    slots: dict[int, Slot]
    profile: list[Profile]
    #: (attribute, packed value, rows) of clusters of more than a block.
    hot: list[tuple[int, int, int]]
    lefts: int
    rights: int
    count: int
    within: bool
    #: Rows with a left number, of all.
    share: float

    def value(self, i: int) -> Column:
        s = self.slots[i]
        word = F.col(f"w{s.word}")
        return word if s.bits == 64 else F.shiftrightunsigned(word, s.shift).bitwiseAND(F.lit((1 << s.bits) - 1).cast("long"))


def profiled(sizes: DataFrame, width: int) -> list[Profile]:
    n = F.col("size").cast("decimal(20,0)")
    found = {r.attr: Profile(int(r.values), int(r.near)) for r in sizes.groupBy("attr").agg(F.count(F.lit(1)).alias("values"), F.sum((n * (n - 1)).cast("decimal(38,0)")).alias("near")).collect()}  # one row an attribute
    return [found.get(i, Profile(0, 0)) for i in range(width)]


def classes(left: DataFrame, right: DataFrame | None, catalog: Catalog) -> Classes:
    """Of one table's rows (right is None), or of two."""
    side = lambda df, l, r: df.select(*catalog.codes, F.lit(l).cast("long").alias("l"), F.lit(r).cast("long").alias("r"))
    return numbered(side(left, 1, 1) if right is None else side(left, 1, 0).unionByName(side(right, 0, 1)), catalog, right is None)


def numbered(rows: DataFrame, catalog: Catalog, within: bool = True) -> Classes:
    """Of coded rows with their numbers l and r."""
    # row ids play no part below
    sizes = cluster_sizes(build_postings(rows.withColumn("row_id", F.lit(0)), catalog)).persist()
    try:
        of = profiled(sizes, catalog.width)
        kept = [i for i, p in enumerate(of) if p.near]
        few = [i for i in kept if of[i].values <= NUMBERED]
        wanted = F.col("attr").isin(kept) & (F.col("attr").isin(few) | (F.col("size") > BLOCK))
        listed = sizes.filter(wanted).collect()  # NUMBERED values an attribute at most, and the hot ones
    finally:
        sizes.unpersist()
    numbers = {i: np.sort(np.array([r.code for r in listed if r.attr == i], np.int64)) for i in few}
    slots: dict[int, Slot] = {}
    words = 0
    for i in kept:
        if i not in numbers:
            slots[i] = Slot(words, 0, 64)
            words += 1
    at = 63  # a shared word is never negative
    for i in numbers:
        bits = max(1, (of[i].values - 1).bit_length())
        if at + bits > 63:
            words, at = words + 1, 0
        slots[i] = Slot(words - 1, at, bits)
        at += bits
    hot = [(r.attr, int(np.searchsorted(numbers[r.attr], r.code)) if r.attr in numbers else r.code, r.size) for r in listed if r.size > BLOCK]

    def pack(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            out = [np.zeros(b.num_rows, np.int64) for _ in range(words)]
            for i, s in slots.items():
                code = b.column(f"c{i}").to_numpy()
                out[s.word] |= code if s.bits == 64 else np.searchsorted(numbers[i], code) << s.shift
            yield pa.RecordBatch.from_arrays([*map(pa.array, out), b.column("l"), b.column("r")], [*(f"w{k}" for k in range(words)), "l", "r"])

    names = [f"w{k}" for k in range(words)]
    packed = rows.mapInArrow(pack, ", ".join(f"{n} long" for n in [*names, "l", "r"]))
    n = rows.agg(F.sum("l").alias("l"), F.sum("r").alias("r"), F.count(F.lit(1)).alias("n"), F.count_if(F.col("l") != 0).alias("some"), F.approx_count_distinct(F.xxhash64(*(f"c{i}" for i in kept)) if kept else F.lit(0)).alias("d")).head()
    if n.d < 0.7 * n.n:  # otherwise counting would shuffle nearly every row
        packed = durable(packed.groupBy(*names).agg(F.sum("l").alias("l"), F.sum("r").alias("r")))
    return Classes(packed, catalog, kept, slots, of, hot, n.l or 0, n.r or 0, min(n.n, int(n.d * 1.2)), within, n.some / max(1, n.n))


class Tally:
    """Weights by agreement mask over `width` attributes, the k-th of them bit k."""

    def __init__(self, width: int, even: bool):
        self.width, self.even = width, even  # even: each class is one row on both sides
        self.bytes = next(b for b in (1, 2, 4, 8) if 8 * b >= width)
        self.dense = np.zeros(1 << 8 * self.bytes, np.int64) if self.bytes <= 2 else None
        self.sparse: dict[int, int] = {}
        self.open: list[tuple[np.ndarray, np.ndarray | None]] = []
        self.size = 0

    def masks(self, same: np.ndarray) -> np.ndarray:
        return np.packbits(same.reshape(-1), bitorder="little").view(f"<u{self.bytes}")

    def add(self, masks: np.ndarray, weights: np.ndarray | None) -> None:
        self.open.append((masks, weights))
        self.size += len(masks)
        if self.size > 1 << 20:
            self.close()

    def close(self) -> None:
        if not self.open:
            return
        masks, weights = np.concatenate([m for m, _ in self.open]), None if self.even else np.concatenate([w for _, w in self.open])
        self.open, self.size = [], 0
        if self.dense is None:
            keys, at = np.unique(masks, return_inverse=True)
            for k, w in zip(keys, exact_sums(at, weights, len(keys))):
                self.sparse[int(k)] = self.sparse.get(int(k), 0) + int(w)
        else:
            self.dense += exact_sums(masks, weights, len(self.dense))

    def result(self) -> dict[int, int]:
        self.close()
        found = self.sparse.items() if self.dense is None else ((int(k), int(self.dense[k])) for k in np.flatnonzero(self.dense))
        out: dict[int, int] = {}
        for k, w in found:  # columns that only fill a byte are equal everywhere
            out[k & ((1 << self.width) - 1)] = w
        return out


def exact_sums(at: np.ndarray, weights: np.ndarray | None, n: int) -> np.ndarray:
    """Sums of whole weights by place; ordered pairs of single rows without weights."""
    if weights is None:
        return np.bincount(at, minlength=n) * 2
    if len(weights) == 0 or int(np.abs(weights).max()) * len(weights) < EXACT:
        return np.bincount(at, weights, n).astype(np.int64)
    high, low = weights >> 30, weights & ((1 << 30) - 1)
    return (np.bincount(at, high, n).astype(np.int64) << 30) + np.bincount(at, low, n).astype(np.int64)


def both_ways(la: np.ndarray, ra: np.ndarray, lb: np.ndarray, rb: np.ndarray) -> np.ndarray:
    return la * rb + lb * ra


def compare_within(m: np.ndarray, l: np.ndarray, r: np.ndarray, sizes: np.ndarray, tally: Tally) -> None:
    """Pairs inside clusters that stand one after another, the largest first; of each, the rows with a left number come first."""
    starts = np.concatenate([[0], np.cumsum(sizes)])
    small = int(np.searchsorted(-sizes, -SHIFTED))  # clusters before it are larger
    for c in range(small):
        lo, hi = int(starts[c]), int(starts[c + 1])
        step = max(1, min(64, CHUNK // (hi - lo)))
        end = lo + int(np.count_nonzero(l[lo:hi]))
        for a in range(lo, end, step):
            b = min(end, a + step)
            masks = tally.masks(m[a:b, None, :] == m[None, a:hi, :]).reshape(b - a, hi - a)
            upper = np.triu_indices(b - a, 1)
            own, far = masks[:, : b - a][upper], masks[:, b - a :].reshape(-1)
            w = None if tally.even else both_ways(l[a:b, None], r[a:b, None], l[None, a:hi], r[None, a:hi])
            tally.add(own, None if w is None else w[:, : b - a][upper])
            tally.add(far, None if w is None else w[:, b - a :].reshape(-1))
    first, cluster = int(starts[small]), np.repeat(np.arange(len(sizes)), sizes)
    for d in range(1, SHIFTED):
        end = int(starts[np.searchsorted(-sizes, -d)])  # clusters before it are larger than d
        for a in range(first, end - d, CHUNK // 4):
            b = min(end - d, a + CHUNK // 4)
            mate = cluster[a:b] == cluster[a + d : b + d]
            masks = tally.masks(m[a:b] == m[a + d : b + d])[mate]
            tally.add(masks, None if tally.even else both_ways(l[a:b], r[a:b], l[a + d : b + d], r[a + d : b + d])[mate])


def compare_across(ma, la, ra, mb, lb, rb, tally: Tally) -> None:
    step = max(1, CHUNK // max(1, len(mb)))
    for a in range(0, len(ma), step):
        b = min(len(ma), a + step)
        masks = tally.masks(ma[a:b, None, :] == mb[None, :, :])
        tally.add(masks, None if tally.even else both_ways(la[a:b, None], ra[a:b, None], lb[None, :], rb[None, :]).reshape(-1))


def columns(batches: Iterator[pa.RecordBatch]) -> dict[str, np.ndarray]:
    """A partition's columns."""
    held = list(batches)
    return {} if not held else {n: np.concatenate([b.column(n).to_numpy() for b in held]) for n in held[0].schema.names}


def unpack(got: dict[str, np.ndarray], slot: Slot) -> np.ndarray:
    word = got[f"w{slot.word}"]
    return pd.factorize(word)[0].astype(np.int32) if slot.bits == 64 else ((word >> slot.shift) & ((1 << slot.bits) - 1)).astype(np.int32)


def result_batch(rows: list[tuple[int, int]], key: str) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([pa.array([k for k, _ in rows], pa.int64()), pa.array([str(w) for _, w in rows], pa.string())], [key, "w"])


def partitions_for(frame: DataFrame, rows: int) -> int:
    return max(int(frame.sparkSession.conf.get("spark.sql.shuffle.partitions")), -(-rows // TASK_ROWS))


def met_pairs(of: Classes, posts: list[int] | None) -> DataFrame:
    """[agree, w]: weights of the pairs of classes that share one of `posts`, or of all pairs (None), by the kept attributes they agree on.

    A pair meets in the cluster of each attribute it shares and counts in that of the first. Clusters over a block are dealt into blocks, and
    each pair of blocks is a group of its own.
    """
    every = posts is None
    order = [*([] if every else posts), *(i for i in of.kept if every or i not in posts)]
    words = [c for c in of.frame.columns if c not in ("l", "r")]
    if every:
        blocks = max(-(-of.count // BLOCK), 8 if of.count > 2048 else 1)
        posted = of.frame.withColumn("a", F.lit(-1)).withColumn("v", F.lit(0).cast("long")).withColumn("k", F.lit(blocks))
    else:
        cells = F.explode(F.array(*(F.struct(F.lit(k).alias("a"), of.value(i).alias("v")) for k, i in enumerate(posts)))).alias("x")
        posted = of.frame.select("*", cells).select(*of.frame.columns, "x.a", "x.v")
        hot = [(posts.index(i), v, -(-n // BLOCK)) for i, v, n in of.hot if i in posts]
        if hot:
            # at most rows x attributes / BLOCK of them
            posted = posted.join(F.broadcast(of.frame.sparkSession.createDataFrame(hot, "a int, v long, k int")), ["a", "v"], "left").withColumn("k", F.coalesce("k", F.lit(1)))
        else:
            posted = posted.withColumn("k", F.lit(1))
    own = F.pmod(F.xxhash64(*words, "l", "r") if words else F.lit(0), F.col("k")).cast("int")
    posted = posted.withColumn("b", own).withColumn("j", F.explode(F.sequence(F.lit(0), F.col("k") - 1)))
    posted = posted.withColumn("lo", F.least("b", "j")).withColumn("hi", F.greatest("b", "j"))
    copies = of.count * (blocks if every else len(posts))
    # where a copy belongs goes as one number; the value is in the words, so it is told from them on both sides
    place = F.expr(f"shiftleft(CAST(a + 1 AS LONG), {2 * BLOCK_BITS + 1}) | shiftleft(CAST(lo AS LONG), {BLOCK_BITS + 1}) | shiftleft(CAST(hi AS LONG), 1) | CAST(b = lo AS LONG)")
    value = F.lit(0).cast("long")
    for k, i in enumerate(posts or []):
        value = F.when(F.shiftright("place", 2 * BLOCK_BITS + 1) == k + 1, of.value(i)).otherwise(value)
    dealt = posted.select(place.alias("place"), *words, "l", "r").repartition(partitions_for(of.frame, copies), F.shiftright("place", 1), value)
    slots, within = of.slots, of.within

    def compare(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        got = columns(batches)
        if not got:
            return
        l, r = got["l"], got["r"]
        even = within and bool((l == 1).all() and (r == 1).all())
        place = got["place"]
        attr, lo_of, hi_of, first_of = (place >> 2 * BLOCK_BITS + 1) - 1, place >> BLOCK_BITS + 1 & BLOCKS, place >> 1 & BLOCKS, place & 1 == 1
        value = np.zeros(len(l), np.int64)
        for a in np.unique(attr[attr >= 0]):
            at, s = attr == a, slots[posts[a]]
            word = got[f"w{s.word}"][at]
            value[at] = word if s.bits == 64 else word >> s.shift & (1 << s.bits) - 1
        group = pd.factorize(pd.MultiIndex.from_arrays([place >> 1, value]))[0]
        pad = Tally(len(order), even).bytes * 8
        table = np.zeros((len(l), pad), np.int32)
        for k, i in enumerate(order):
            table[:, k] = unpack(got, slots[i])
        sizes = np.bincount(group)
        # singles meet nobody, nor do rows without a left number meet one another
        some = np.bincount(group, l != 0, len(sizes)) > 0
        many = np.flatnonzero((sizes[group] > 1) & some[group])
        by = many[np.lexsort((l[many] == 0, group[many], -sizes[group[many]], attr[many]))]
        a_of = attr[by]
        out: dict[int, int] = {}
        for a in np.unique(a_of):
            at = by[a_of == a]
            tally = Tally(len(order), even)
            split = lo_of[at] != hi_of[at]
            flat = at[~split]
            if len(flat):
                g = group[flat]
                edge = np.flatnonzero(np.concatenate([[True], g[1:] != g[:-1], [True]]))
                compare_within(table[flat], l[flat], r[flat], np.diff(edge), tally)
            apart = at[split]
            if len(apart):
                g = group[apart]
                edge = np.flatnonzero(np.concatenate([[True], g[1:] != g[:-1], [True]]))
                for lo, hi in zip(edge[:-1], edge[1:]):
                    part = apart[lo:hi]
                    first = first_of[part]
                    x, y = part[first], part[~first]
                    for x, y in ((x[l[x] != 0], y), (x[l[x] == 0], y[l[y] != 0])):
                        if len(x) and len(y):
                            compare_across(table[x], l[x], r[x], table[y], l[y], r[y], tally)
            before = (1 << int(a)) - 1 if a >= 0 else 0
            for m, w in tally.result().items():
                if w and not m & before:
                    out[m] = out.get(m, 0) + w
        yield result_batch([*out.items()], "m")

    found = dealt.mapInArrow(compare, "m long, w string")
    agree = F.lit(0).cast("long")
    for k, i in enumerate(order):
        agree = agree.bitwiseOR(F.when(F.col("m").bitwiseAND(F.lit(1 << k).cast("long")) != 0, F.lit(1 << i).cast("long")).otherwise(F.lit(0).cast("long")))
    return found.select(agree.alias("agree"), F.col("w").cast("decimal(38,0)").alias("w"))


def refine(group: np.ndarray, groups: int, value: np.ndarray, values: int) -> tuple[np.ndarray, int]:
    """Groups split by a further attribute, numbered densely."""
    key = group * values + value
    if groups * values <= 4 * len(key) + 1024:
        seen = np.zeros(groups * values, np.int64)
        seen[key] = 1
        number = np.cumsum(seen) - 1
        return number[key], int(number[-1]) + 1
    found, at = np.unique(key, return_inverse=True)
    return at, len(found)


def group_pairs(of: Classes, attributes: list[int]) -> list[int]:
    """For every set X of `attributes`, as bits in their order, the weight of the pairs that agree on exactly X among them, a class with
    itself counted too: a set's groups lie within the clusters of its first attribute, and inclusion and exclusion gives the rest."""
    m = len(attributes)
    at_least = np.zeros(1 << m, object)
    at_least[0] = of.lefts * of.rights
    if m:
        held: dict[int, int] = {}
        for i in attributes:
            s = of.slots[i]
            held[s.word] = held.get(s.word, 0) | ((1 << s.bits) - 1 if s.bits < 64 else -1) << s.shift
        words = [f"w{k}" for k in held]
        counts = of.frame.select(*(F.col(f"w{k}").bitwiseAND(F.lit(v).cast("long")).alias(f"w{k}") for k, v in held.items()), "l", "r").groupBy(*words).agg(F.sum("l").alias("l"), F.sum("r").alias("r"))
        order = sorted(range(m), key=lambda k: (-of.profile[attributes[k]].values, k))
        cells = F.explode(F.array(*(F.struct(F.lit(p).alias("a"), of.value(attributes[k]).alias("v")) for p, k in enumerate(order)))).alias("x")
        dealt = counts.select(*words, "l", "r", cells).select("x.a", "x.v", *words, "l", "r").repartition(partitions_for(counts, of.count * m), "a", "v")
        slots = [of.slots[attributes[k]] for k in order]

        def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            got = columns(batches)
            if not got:
                return
            out: dict[int, int] = {}
            for a in np.unique(got["a"]):
                at = got["a"] == a
                part = {n: c[at] for n, c in got.items()}
                cols = [unpack(part, s).astype(np.int64) for s in slots[a:]]
                wide = [int(c.max()) + 1 for c in cols]
                same, n = refine(np.zeros(len(cols[0]), np.int64), 1, cols[0], wide[0])
                for c, w in zip(cols[1:], wide[1:]):
                    same, n = refine(same, n, c, w)
                # the classes of this and the later attributes
                one = np.zeros(n, np.int64)
                one[same] = np.arange(len(same))
                l, r = (np.bincount(same, part[s], n).astype(np.int64) for s in ("l", "r"))
                gathered([c[one] for c in cols], wide, l, r, int(a), out)
            yield result_batch([*out.items()], "x")

        got = dealt.mapInArrow(count, "x long, w string").groupBy("x").agg(F.sum(F.col("w").cast("decimal(38,0)")).alias("w")).collect()  # 2**m rows
        for row in got:
            at_least[sum(1 << k for p, k in enumerate(order) if row.x >> p & 1)] = int(row.w)
    for i in range(m):
        for x in range(1 << m):
            if not x >> i & 1:
                at_least[x] -= at_least[x | 1 << i]
    return at_least.tolist()


def gathered(cols: list[np.ndarray], wide: list[int], l: np.ndarray, r: np.ndarray, first: int, out: dict[int, int]) -> None:
    """Adds, for every set that begins with attribute `first`, the sum of left times right over its groups."""
    alone = int((l * r).sum())
    group, n = refine(np.zeros(len(l), np.int64), 1, cols[0], wide[0])
    for x in range(1 << (len(cols) - 1)):  # a class with itself agrees on every set
        key = (x << (first + 1)) | 1 << first
        out[key] = out.get(key, 0) + alone

    def grow(x: int, after: int, group: np.ndarray, n: int, l: np.ndarray, r: np.ndarray, own: np.ndarray, rest: list[np.ndarray], more: int) -> None:
        """`rest` are the values of the attributes from `after` on, `own` what a row counted already, `more` what was left out and agrees on all of them."""
        lg = exact_sums(group, l, n)
        rg = lg if l is r else exact_sums(group, r, n)
        out[x] += int((lg * rg).sum()) - int(own.sum()) + more
        if after == len(cols):
            return
        many = np.bincount(group, minlength=n)[group] > 1
        if many.mean() < 0.7:  # singles share no further set with others, but the rows merged in one do
            more += int((l * r - own)[~many].sum())
            part = l[many]
            l, r = part, part if l is r else r[many]
            group, own, rest = group[many], own[many], [v[many] for v in rest]
            group, n = refine(np.zeros(len(group), np.int64), 1, group, n) if len(group) else (group, 0)
        size = math.prod(wide[after:])
        if n and 2 * n * size <= len(group):  # rows equal in the group and in all that may follow are merged
            key = group
            for v, w in zip(rest, wide[after:]):
                key = key * w + v
            one = np.flatnonzero(np.bincount(key, minlength=n * size))
            part = exact_sums(key, l, n * size)[one]
            l, r = part, part if l is r else exact_sums(key, r, n * size)[one]
            own = exact_sums(key, own, n * size)[one]
            group, rest, at = one // size, [], one % size
            for w in wide[:after - 1:-1]:
                rest.insert(0, at % w)
                at = at // w
        merged = bool(more) or bool((l * r != own).any())
        for b in range(after, len(cols)):
            if b == len(cols) - 1 and n * wide[b] <= 4 * len(group) + 1024:  # nothing follows, so the groups need no dense numbers
                grow(x | 1 << (first + b), b + 1, group * wide[b] + rest[-1], n * wide[b], l, r, own, [], more)
                continue
            finer, k = refine(group, n, rest[b - after], wide[b]) if len(group) else (group, 0)
            if k < len(group) or merged:
                grow(x | 1 << (first + b), b + 1, finer, k, l, r, own, rest[b - after + 1:], more)

    grow(1 << first, 1, group, n, l, l if np.array_equal(l, r) else r, l * r, cols[1:], 0)


def own_weight(of: Classes) -> DataFrame:
    """[w]: the sum of left times right of each class, with itself; within one table without each row with itself."""
    less = of.lefts if of.within else 0
    return of.frame.agg((F.coalesce(F.sum((F.col("l").cast("decimal(19,0)") * F.col("r")).cast("decimal(38,0)")), F.lit(0)) - F.lit(less)).cast("decimal(38,0)").alias("w"))
