"""Reasoning over a set of dependencies, held as (rhs, lhs_mask) pairs: as many as the schema has, never as many as rows."""

from __future__ import annotations

from collections.abc import Iterable

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from keytide.functions.bits import bits_of
from keytide.plans.catalog import Catalog
from keytide.sources.frames import FRAMES

Dependency = tuple[int, int]


def pairs(sigma: DataFrame) -> list[Dependency]:
    return sorted((r.rhs, r.lhs_mask) for r in sigma.select("rhs", "lhs_mask").collect())


def closure(mask: int, deps: Iterable[Dependency]) -> int:
    """All attributes that the set determines."""
    deps, out, grown = [*deps], mask, True
    while grown:
        grown = False
        for a, lhs in deps:
            if lhs & out == lhs and not out >> a & 1:
                out |= 1 << a
                grown = True
    return out


def implied(dep: Dependency, deps: Iterable[Dependency]) -> bool:
    return bool(closure(dep[1], deps) >> dep[0] & 1)


def equivalent(one: Iterable[Dependency], two: Iterable[Dependency]) -> bool:
    one, two = [*one], [*two]
    return all(implied(d, two) for d in one) and all(implied(d, one) for d in two)


def reduced_cover(deps: Iterable[Dependency]) -> list[Dependency]:
    """A subset from which all others follow."""
    out = sorted(deps)
    for d in sorted(deps, key=lambda x: (-x[1].bit_count(), x)):
        rest = [x for x in out if x != d]
        if implied(d, rest):
            out = rest
    return out


def candidate_keys(deps: Iterable[Dependency], width: int) -> list[int]:
    """Minimal sets that determine everything: grown from one key by swapping in left sides."""
    deps, full = [*deps], (1 << width) - 1

    def shrunk(mask: int) -> int:
        for b in [*bits_of(mask)]:
            if closure(mask & ~(1 << b), deps) == full:
                mask &= ~(1 << b)
        return mask

    keys, todo = set(), [shrunk(full)]
    while todo:
        k = todo.pop()
        if k in keys:
            continue
        keys.add(k)
        for a, lhs in deps:
            if k >> a & 1:
                other = lhs | (k & ~(1 << a))
                if not any(x & other == x for x in keys):
                    todo.append(shrunk(other))
    return sorted(keys)


def normal_form_breaches(deps: Iterable[Dependency], width: int) -> list[Dependency]:
    """Dependencies whose left side is no superkey: where the schema could be split."""
    deps, full = [*deps], (1 << width) - 1
    return [d for d in deps if closure(d[1], deps) != full]


def needed_columns(columns: list[str], deps: Iterable[Dependency], catalog: Catalog) -> list[str]:
    """A group-by or order-by list without the columns that those before them determine."""
    deps, out, mask = [*deps], [], 0
    for c in columns:
        if not closure(mask, deps) >> catalog.names.index(c) & 1:
            out.append(c)
            mask |= catalog.mask(c)
    return out


def split_by(df: DataFrame, lhs: list[str], rhs: list[str]) -> tuple[DataFrame, DataFrame]:
    """Lossless split along lhs -> rhs: the table without rhs, and the distinct (lhs, rhs)."""
    return df.select(*(c for c in df.columns if c not in rhs)).distinct(), df.select(*lhs, *rhs).distinct()


def discovered(spark, sf_dir: str, name: str) -> tuple[list[Dependency], Catalog]:
    from keytide.plans.engine import DynamicFdEngine

    f = FRAMES[name]
    return pairs(DynamicFdEngine.from_rows(f.rows(spark, sf_dir), f.catalog).sigma), f.catalog


def keys_query(spark, sf_dir: str) -> DataFrame:
    deps, cat = discovered(spark, sf_dir, "cust5")
    return spark.createDataFrame([(k, ",".join(cat.named(k))) for k in candidate_keys(deps, cat.width)], "key_mask long, key_names string")


def group_by_query(spark, sf_dir: str) -> DataFrame:
    """A group-by over five columns, three of them following from the first, reduced to two keys."""
    deps, cat = discovered(spark, sf_dir, "nat5")
    wanted = ["n_regionkey", "r_name", "r_regionkey"]
    keys = needed_columns(wanted, deps, cat)
    df = FRAMES["nat5"].read(spark, sf_dir)
    rest = [F.first(c).alias(c) for c in wanted if c not in keys]
    return df.groupBy(*keys).agg(F.count(F.lit(1)).alias("n"), *rest).select(*wanted, "n")


def rejoined_query(spark, sf_dir: str) -> DataFrame:
    left, right = split_by(FRAMES["nat5"].read(spark, sf_dir), ["n_regionkey"], ["r_regionkey", "r_name"])
    return left.join(right, "n_regionkey").select(*FRAMES["nat5"].attributes)


def breaches_query(spark, sf_dir: str) -> DataFrame:
    deps, cat = discovered(spark, sf_dir, "nat5")
    return spark.createDataFrame([(cat.names[a], ",".join(cat.named(x))) for a, x in normal_form_breaches(deps, cat.width)], "rhs_name string, lhs_names string")


NAT_SQL = "SELECT n_nationkey, n_name, n_regionkey, r_regionkey, r_name FROM nation JOIN region ON n_regionkey = r_regionkey"
QUERIES = {
    "candidate_keys_cust5": (keys_query, "SELECT CAST(m AS BIGINT) AS key_mask, n AS key_names FROM (SELECT 1 AS m, 'c_custkey' AS n WHERE (SELECT count(DISTINCT c_custkey) = count(*) FROM customer) UNION ALL SELECT 2, 'c_name' WHERE (SELECT count(DISTINCT c_name) = count(*) FROM customer) UNION ALL SELECT 8, 'c_acctbal' WHERE (SELECT count(DISTINCT c_acctbal) = count(*) FROM customer) UNION ALL SELECT 12, 'c_nationkey,c_acctbal' WHERE (SELECT count(DISTINCT c_acctbal) < count(*) FROM customer) AND (SELECT count(*) FROM (SELECT DISTINCT c_nationkey, c_acctbal FROM customer)) = (SELECT count(*) FROM customer) UNION ALL SELECT 24, 'c_acctbal,c_mktsegment' WHERE (SELECT count(DISTINCT c_acctbal) < count(*) FROM customer) AND (SELECT count(*) FROM (SELECT DISTINCT c_mktsegment, c_acctbal FROM customer)) = (SELECT count(*) FROM customer) UNION ALL SELECT 28, 'c_nationkey,c_acctbal,c_mktsegment' WHERE (SELECT count(*) FROM (SELECT DISTINCT c_nationkey, c_acctbal FROM customer)) < (SELECT count(*) FROM customer) AND (SELECT count(*) FROM (SELECT DISTINCT c_mktsegment, c_acctbal FROM customer)) < (SELECT count(*) FROM customer) AND (SELECT count(*) FROM (SELECT DISTINCT c_nationkey, c_mktsegment, c_acctbal FROM customer)) = (SELECT count(*) FROM customer))"),
    "reduced_group_by_nat5": (group_by_query, f"SELECT n_regionkey, r_name, r_regionkey, count(*) AS n FROM ({NAT_SQL}) GROUP BY ALL"),
    "lossless_rejoin_nat5": (rejoined_query, NAT_SQL),
    "normal_form_breaches_nat5": (breaches_query, "SELECT rhs_name, lhs_names FROM (VALUES ('r_regionkey', 'n_regionkey'), ('r_name', 'n_regionkey'), ('n_regionkey', 'r_regionkey'), ('r_name', 'r_regionkey'), ('n_regionkey', 'r_name'), ('r_regionkey', 'r_name')) v(rhs_name, lhs_names)"),
}
