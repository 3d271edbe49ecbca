"""Is a dependency valid, is it minimal, and which rows break it."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from keytide.plans.catalog import Catalog


def invalid(rows: DataFrame, dependencies: list[tuple[int, int]], catalog: Catalog, at_once: int = 256) -> set[tuple[int, int]]:
    """Those (rhs, lhs_mask) that do not hold on coded rows: X -> A holds when X has as many groups as X with A.

    All attribute sets of a batch are counted in one pass with grouping sets.
    """
    wanted = sorted({x for a, lhs in dependencies for x in (lhs, lhs | 1 << a)})
    counts: dict[int, int] = {}
    for at in range(0, len(wanted), at_once):
        counts |= group_counts(rows, wanted[at : at + at_once], catalog)
    return {(a, lhs) for a, lhs in dependencies if counts[lhs] != counts[lhs | 1 << a]}


def group_counts(rows: DataFrame, masks: list[int], catalog: Catalog) -> dict[int, int]:
    """Number of groups of each attribute set; one row per set reaches the driver."""
    if not masks:
        return {}
    sets = [[F.col(f"c{i}") for i in range(catalog.width) if m >> i & 1] for m in masks]
    used = [i for i in range(catalog.width) if any(m >> i & 1 for m in masks)]
    out = {0: 0 if rows.isEmpty() else 1} if 0 in masks else {}
    sets = [s for s in sets if s]
    if sets:
        groups = rows.groupingSets(sets, *(F.col(f"c{i}") for i in used)).agg(F.grouping_id().alias("gid"))
        for r in groups.groupBy("gid").agg(F.count(F.lit(1)).alias("n")).collect():
            out[sum(1 << i for k, i in enumerate(used) if not r.gid >> (len(used) - 1 - k) & 1)] = r.n
    return {m: out.get(m, 0) for m in masks}


def is_valid(rows: DataFrame, rhs: int, lhs: int) -> bool:
    """Stops at the first group with two values."""
    groups = rows.groupBy(*(f"c{i}" for i in range(63) if lhs >> i & 1)) if lhs else rows.groupBy()
    return groups.agg(F.min(f"c{rhs}").alias("lo"), F.max(f"c{rhs}").alias("hi")).filter("lo <> hi").isEmpty()


def is_minimal(rows: DataFrame, rhs: int, lhs: int, catalog: Catalog) -> bool:
    """No left side with one attribute less is valid; by monotony that is enough."""
    smaller = [(rhs, lhs & ~(1 << i)) for i in range(catalog.width) if lhs >> i & 1]
    return invalid(rows, smaller, catalog) == {*smaller}


def violations(df: DataFrame, lhs: list[str], rhs: str) -> DataFrame:
    """The groups that break lhs -> rhs: [*lhs, n_values, n_rows, low, high], low and high being two values that clash."""
    groups = df.groupBy(*lhs).agg(F.count_distinct(F.coalesce(F.col(rhs).cast("string"), F.lit("\0"))).alias("n_values"), F.count(F.lit(1)).alias("n_rows"), F.min(rhs).alias("low"), F.max(rhs).alias("high"))
    return groups.filter("n_values > 1")


def removal_count(df: DataFrame, lhs: list[str], rhs: str) -> DataFrame:
    """[n_rows, n_remove]: the fewest rows to remove so that lhs -> rhs holds."""
    each = df.groupBy(*lhs, rhs).agg(F.count(F.lit(1)).alias("c"))
    groups = each.groupBy(*lhs).agg(F.sum("c").alias("n"), F.max("c").alias("top"))
    return groups.agg(F.sum("n").alias("n_rows"), F.sum(F.col("n") - F.col("top")).alias("n_remove"))


def majority_repair(df: DataFrame, lhs: list[str], rhs: str) -> DataFrame:
    """[*lhs, repaired]: for each breaking group, its most frequent value (ties: the smallest)."""
    each = df.groupBy(*lhs, rhs).agg(F.count(F.lit(1)).alias("c"))
    groups = each.groupBy(*lhs).agg(F.count(F.lit(1)).alias("k"), F.min(F.struct(-F.col("c"), F.col(rhs))).alias("top"))
    return groups.filter("k > 1").select(*lhs, F.col(f"top.{rhs}").alias("repaired"))
