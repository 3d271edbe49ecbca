"""The family of attribute sets on which row pairs differ, with the number of ordered pairs of each.

Mask 0 stands for pairs of equal rows; it is kept so that the weights sum to n(n - 1), and is never an edge.
Strategies: `pairs` compares all pairs, one by one while they are few, else row by row with the groups of rows equal to it; `postings` meets
only pairs that share a value and counts the rest; `residual` does so for selective attributes and takes the coarse ones from group sizes;
`cube` derives everything from group sizes. All of them work on
classes of rows (see agreements): attributes no two rows share are left out, and rows equal in the rest are counted once.
"""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from keytide.functions.durable import durable, released, scratch
from keytide.operators.agreements import Classes, Profile, classes, group_pairs, met_pairs, numbered, own_weight, profiled
from keytide.operators.postings import build_postings, cluster_sizes
from keytide.plans.catalog import Catalog

WEIGHT = "decimal(38,0)"
#: Sets are inverted on the driver, 2**m of them.
WIDEST_CUBE = 14
#: Attributes whose agreements are counted by group sizes, at most; what a met pair costs beside a row in a set's groups.
WIDEST_COARSE = 13
PAIR_COST = 0.5
#: Pairs of classes that are compared one by one, at most; their number grows with the square of the rows.
WALKED = 1 << 30


def mask_between(left: str, right: str, catalog: Catalog, attributes: list[int] | None = None) -> Column:
    """The mask of attributes on which two coded rows differ."""
    wanted = range(catalog.width) if attributes is None else attributes
    out = F.lit(0).cast("long")
    for i in wanted:
        out = out.bitwiseOR(F.when(F.col(f"{left}.c{i}") != F.col(f"{right}.c{i}"), F.lit(1 << i).cast("long")).otherwise(F.lit(0).cast("long")))
    return out


def summed(*parts: DataFrame) -> DataFrame:
    """Weights added by mask, zeros dropped."""
    out = parts[0]
    for p in parts[1:]:
        out = out.unionByName(p)
    return out.groupBy("diff_mask").agg(F.sum("weight").cast(WEIGHT).alias("weight")).filter("weight <> 0")


def by_agreement(of: Classes, *parts: DataFrame) -> DataFrame:
    """[diff_mask, weight] from [agree, w] over the kept attributes; within one table a pair counts both ways."""
    out = parts[0]
    for p in parts[1:]:
        out = out.unionByName(p)
    full = F.lit(of.catalog.full).cast("long")
    return out.groupBy("agree").agg(F.sum("w").cast(WEIGHT).alias("weight")).filter("weight <> 0").select(full.bitwiseXOR(F.col("agree")).alias("diff_mask"), "weight")


def held(of: Classes) -> DataFrame:
    """[agree, w] of pairs inside one class."""
    return own_weight(of).select(F.lit(sum(1 << i for i in of.kept)).cast("long").alias("agree"), "w")


def from_pairs(of: Classes) -> DataFrame:
    """All pairs: beyond WALKED a row is compared at once with all rows that it equals on a set of attributes."""
    if of.count * of.count * of.share / 2 > WALKED:
        return from_residual(of)
    return by_agreement(of, met_pairs(of, None), held(of))


def from_postings(of: Classes) -> DataFrame:
    """Only pairs that share a value are met; the others are the rest."""
    near = met_pairs(of, of.kept).unionByName(held(of)) if of.kept else held(of)
    near = durable(near.groupBy("agree").agg(F.sum("w").cast(WEIGHT).alias("w")))
    every = of.lefts * of.rights - (of.lefts if of.within else 0)
    rest = near.agg((F.lit(every).cast(WEIGHT) - F.coalesce(F.sum("w"), F.lit(0))).cast(WEIGHT).alias("w")).select(F.lit(0).cast("long").alias("agree"), "w")
    return by_agreement(of, near, rest)


def from_residual(of: Classes, coarse: list[int] | None = None) -> DataFrame:
    """All pairs by the coarse attributes, from group sizes; those that share a value of the others are met and moved to their place."""
    coarse = [i for i in coarse_attributes(of.profile, of.count, of.share) if i in of.kept] if coarse is None else [i for i in coarse if i in of.kept]
    fine = sorted((i for i in of.kept if i not in coarse), key=lambda i: (-of.profile[i].values, i))
    spread = {sum(1 << i for k, i in enumerate(coarse) if x >> k & 1): w for x, w in enumerate(group_pairs(of, coarse)) if w}
    spark = of.frame.sparkSession
    released(spark)  # the shuffles of the group sizes are read no more
    parts = [spark.createDataFrame([(x, str(w)) for x, w in spread.items()], "agree long, w string").select("agree", F.col("w").cast(WEIGHT).alias("w"))]
    if of.within:  # no row is a pair with itself
        every = sum(1 << i for i in of.kept)
        parts.append(spark.createDataFrame([(every, str(-of.lefts))], "agree long, w string").select("agree", F.col("w").cast(WEIGHT).alias("w")))
    if fine:
        coarse_mask = F.lit(sum(1 << i for i in coarse)).cast("long")
        whole = own_weight(of).select(F.lit(sum(1 << i for i in of.kept)).cast("long").alias("agree"), (F.col("w") + (of.lefts if of.within else 0)).cast(WEIGHT).alias("w"))
        met = met_pairs(of, fine).unionByName(whole).groupBy("agree").agg(F.sum("w").cast(WEIGHT).alias("w"))
        moved = F.array(F.struct(F.col("agree").alias("agree"), F.col("w").alias("w")), F.struct(F.col("agree").bitwiseAND(coarse_mask).alias("agree"), (-F.col("w")).cast(WEIGHT).alias("w")))
        parts.append(met.select(F.inline(moved)))
    return by_agreement(of, *parts)


def by_pairs(rows: DataFrame, catalog: Catalog) -> DataFrame:
    return from_pairs(classes(rows, None, catalog))


def by_postings(rows: DataFrame, catalog: Catalog) -> DataFrame:
    return from_postings(classes(rows, None, catalog))


def by_cube(rows: DataFrame, catalog: Catalog) -> DataFrame:
    if catalog.width > WIDEST_CUBE:
        raise ValueError(f"a cube over {catalog.width} attributes; {WIDEST_CUBE} at most")
    of = classes(rows, None, catalog)
    return from_residual(of, of.kept)


def by_residual(rows: DataFrame, catalog: Catalog, coarse: list[int] | None = None) -> DataFrame:
    return from_residual(classes(rows, None, catalog), coarse)


def profile(rows: DataFrame, catalog: Catalog) -> list[Profile]:
    """One pass over all attributes; values are counted before anything is shuffled, so a hot one is one row a task."""
    return profiled(cluster_sizes(build_postings(rows, catalog)), catalog.width)


def coarse_attributes(of: list[Profile], n: int, share: float = 1.0) -> list[int]:
    """Attributes to count by group sizes, from the one with the most pairs on: those for which the larger cube costs less than
    meeting the pairs, of which `share` are to be met."""
    chosen: list[int] = []
    cost = 0.0
    for i in sorted(range(len(of)), key=lambda i: (-of[i].near, i)):
        if len(chosen) == WIDEST_COARSE:
            break
        after = cube_cost(sorted((max(1, of[k].values) for k in (*chosen, i)), reverse=True), n)
        if after - cost <= PAIR_COST * share * of[i].near / 2:
            chosen.append(i)
            cost = after
    return sorted(chosen)


def cube_cost(values: list[int], n: int) -> float:
    """Rows that `group_pairs` goes through for all sets of attributes with so many values, if these do not depend on one another: it leaves
    out rows alone in a group, and merges those equal in it and in all attributes that may follow."""
    following = [math.prod(values[k + 1 :]) for k in range(len(values))]

    def below(k: int, groups: int, rows: float) -> float:
        cost = 0.0
        for b in range(k + 1, len(values)):
            finer = groups * values[b]
            met = n * -math.expm1(-n / finer)
            left = min(rows, met, finer * following[b]) if met < 0.7 * n else min(rows, finer * following[b])
            cost += rows + (below(b, finer, left) if left > 1 else 0.0)
        return cost

    return sum(n + below(k, v, min(n, v * following[k])) for k, v in enumerate(values))


STRATEGIES = {"pairs": by_pairs, "postings": by_postings, "cube": by_cube, "residual": by_residual}


def weighted_differences(rows: DataFrame, catalog: Catalog, strategy: str = "residual") -> DataFrame:
    """[diff_mask, weight] of coded rows, which are read several times: what makes them, a join say, runs once."""
    with scratch(rows.sparkSession) as stored:
        return durable(STRATEGIES[strategy](stored(rows.select(*catalog.codes)), catalog).filter("weight <> 0"))


def difference_family(rows: DataFrame, catalog: Catalog) -> DataFrame:
    """[diff_mask], without weights and without the empty set."""
    return weighted_differences(rows, catalog).filter("diff_mask <> 0").select("diff_mask")


def total_weight(weights: DataFrame) -> int:
    return int(weights.agg(F.coalesce(F.sum("weight"), F.lit(0)).alias("w")).head().w)


PROBES = {"scan": from_pairs, "postings": from_postings, "residual": from_residual}


def pair_weights(left: DataFrame, right: DataFrame | None, catalog: Catalog, probe: str, each: int) -> DataFrame:
    """[diff_mask, weight] of the pairs of changed rows `left` with `right`, or among themselves; each counts `each` (2 or -2)."""
    if probe not in PROBES:
        raise ValueError(f"no probe {probe!r}")
    out = PROBES[probe](classes(left, right, catalog))
    return out.withColumn("weight", (F.col("weight") * (each // 2 if right is None else each)).cast(WEIGHT))


def change_weights(of: Classes, probe: str) -> DataFrame:
    """[diff_mask, weight]: the pairs after a change less those before, of classes of rows so numbered (see agreements)."""
    if probe not in PROBES:
        raise ValueError(f"no probe {probe!r}")
    return PROBES[probe](of)
