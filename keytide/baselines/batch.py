"""Batch discovery from scratch: level-wise, row-based and hybrid; each gives [rhs, lhs_mask] of all minimal dependencies."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import Window as W

from keytide.operators import differences, hypergraph, transversal
from keytide.operators.validity import group_counts, invalid
from keytide.functions.bits import bits_of
from keytide.plans.catalog import Catalog


def frame(rows: DataFrame, found: list[tuple[int, int]]) -> DataFrame:
    return rows.sparkSession.createDataFrame(found, "rhs int, lhs_mask long")


def rowbased(rows: DataFrame, catalog: Catalog, strategy: str = "pairs") -> DataFrame:
    """All difference sets, then hitting sets from the empty set."""
    weights = differences.weighted_differences(rows, catalog, strategy)
    low = hypergraph.minimise(hypergraph.edges_all(weights.select("diff_mask"), catalog))
    graphs = rows.sparkSession.range(catalog.width).select(F.col("id").alias("rhs"))
    return hypergraph.enumerate_all(low, graphs, catalog.full).select(F.col("rhs").cast("int").alias("rhs"), F.col("hs_mask").alias("lhs_mask"))


def levelwise(rows: DataFrame, catalog: Catalog) -> DataFrame:
    """Attribute sets by size. A right side stays open at a set while none of its subsets determines it; one pass per level counts groups."""
    found: list[tuple[int, int]] = []
    counts: dict[int, int] = {}
    level = {0: catalog.full}
    while level:
        wanted = {x | extra for x, open_ in level.items() for extra in (0, *(1 << a for a in bits_of(open_)))} - counts.keys()
        todo = sorted(wanted)
        for at in range(0, len(todo), 256):
            counts |= group_counts(rows, todo[at : at + 256], catalog)
        left: dict[int, int] = {}
        for x, open_ in level.items():
            for a in bits_of(open_):
                if counts[x] == counts[x | 1 << a]:
                    found.append((a, x))
                    open_ &= ~(1 << a)
            if open_:
                left[x] = open_
        following: dict[int, int] = {}
        for x in left:
            for v in bits_of(catalog.full & ~x):
                y = x | 1 << v
                if y not in following:
                    open_ = catalog.full & ~y
                    for u in bits_of(y):
                        open_ &= left.get(y & ~(1 << u), 0)
                    following[y] = open_
        level = {y: o for y, o in following.items() if o}
    return frame(rows, found)


def sampled_masks(rows: DataFrame, catalog: Catalog, distance: int) -> DataFrame:
    """[diff_mask] of rows that stand near one another inside a cluster when the cluster is sorted by the next attribute."""
    out = None
    for i in range(catalog.width):
        near = W.partitionBy(f"c{i}").orderBy(f"c{(i + 1) % catalog.width}", f"c{(i + 2) % catalog.width}", "row_id")
        cols = [F.lag(c, distance).over(near).alias(f"p_{c}") for c in catalog.codes]
        pair = rows.select(*catalog.codes, *cols).filter(f"p_c{i} IS NOT NULL")
        mask = F.lit(0).cast("long")
        for k, c in enumerate(catalog.codes):
            mask = mask.bitwiseOR(F.when(F.col(c) != F.col(f"p_{c}"), F.lit(1 << k).cast("long")).otherwise(F.lit(0).cast("long")))
        part = pair.select(mask.alias("diff_mask")).distinct()
        out = part if out is None else out.unionByName(part)
    return out.distinct()


def candidates_until_valid(rows: DataFrame, catalog: Catalog, edges: dict[int, set[int]]) -> tuple[list[tuple[int, int]], int]:
    """Hitting sets of known constraints are candidates; an invalid one adds the constraint that a left side must leave it; until all hold."""
    known: set[tuple[int, int]] = set()
    rounds = 0
    while True:
        rounds += 1
        wanted = [(a, h) for a in range(catalog.width) for h in transversal.enumerate_minimal(edges[a], catalog.full & ~(1 << a))]
        broken = invalid(rows, [x for x in wanted if x not in known], catalog)
        known |= {x for x in wanted if x not in broken}
        if not broken:
            return wanted, rounds
        for a, h in broken:
            edges[a].add(catalog.full & ~(1 << a) & ~h)


def hybrid(rows: DataFrame, catalog: Catalog, distance: int = 2) -> DataFrame:
    """Sampled pairs give non-dependencies, their hitting sets candidates, validation the rest, with more samples where many fail."""
    masks: set[int] = set()
    for d in range(1, distance + 1):
        masks |= {r.diff_mask for r in sampled_masks(rows, catalog, d).collect()}
    masks |= {r.diff_mask for r in rows.limit(64).alias("a").join(rows.limit(64).alias("b"), F.col("a.row_id") < F.col("b.row_id")).select(differences.mask_between("a", "b", catalog).alias("diff_mask")).distinct().collect()}
    edges = {a: {m & ~(1 << a) for m in masks if m >> a & 1} for a in range(catalog.width)}
    while True:
        wanted = [(a, h) for a in range(catalog.width) for h in transversal.enumerate_minimal(edges[a], catalog.full & ~(1 << a))]
        broken = invalid(rows, wanted, catalog)
        if not broken:
            return frame(rows, wanted)
        for a, mask in witnesses(rows, catalog, sorted(broken)):
            for b in bits_of(mask):
                edges[b].add(mask & ~(1 << b))
            edges[a].add(mask & ~(1 << a))


def witnesses(rows: DataFrame, catalog: Catalog, broken: list[tuple[int, int]], at_once: int = 64) -> list[tuple[int, int]]:
    """(rhs, difference mask) of one pair that breaks each dependency."""
    out: list[tuple[int, int]] = []
    whole = F.struct(*catalog.codes)
    for at in range(0, len(broken), at_once):
        parts = None
        for a, lhs in broken[at : at + at_once]:
            groups = rows.groupBy(*(f"c{i}" for i in bits_of(lhs))) if lhs else rows.groupBy()
            one = groups.agg(F.min(F.struct(f"c{a}", whole.alias("w"))).alias("lo"), F.max(F.struct(f"c{a}", whole.alias("w"))).alias("hi")).filter(F.col(f"lo.c{a}") != F.col(f"hi.c{a}"))
            mask = F.lit(0).cast("long")
            for i, c in enumerate(catalog.codes):
                mask = mask.bitwiseOR(F.when(F.col(f"lo.w.{c}") != F.col(f"hi.w.{c}"), F.lit(1 << i).cast("long")).otherwise(F.lit(0).cast("long")))
            one = one.select(F.lit(a).alias("a"), mask.alias("m")).agg(F.first("a").alias("a"), F.min("m").alias("m"))
            parts = one if parts is None else parts.unionByName(one)
        out += [(r.a, r.m) for r in parts.collect() if r.a is not None]
    return out


METHODS = {"levelwise": levelwise, "rowbased": rowbased, "hybrid": hybrid}


def discover(rows: DataFrame, catalog: Catalog, method: str = "hybrid") -> DataFrame:
    """[rhs, lhs_mask] of coded rows by one of METHODS."""
    return METHODS[method](rows, catalog)
