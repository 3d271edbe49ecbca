"""Relations as the methods see them: a fixed order of attributes, and rows of value codes."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql import Window as W

from keytide.functions.bits import WIDEST

#: Code of a missing value where missing values are equal.
NULL_CODE = 42


@dataclass(frozen=True)
class Catalog:
    """Attribute names in bit order."""

    names: tuple[str, ...]

    def __post_init__(self) -> None:
        if len(self.names) > WIDEST:
            raise ValueError(f"{len(self.names)} attributes; a mask holds {WIDEST}")
        if len({*self.names}) < len(self.names):
            raise ValueError("attribute names repeat")

    @property
    def width(self) -> int:
        return len(self.names)

    @property
    def full(self) -> int:
        return (1 << self.width) - 1

    @property
    def codes(self) -> list[str]:
        return [f"c{i}" for i in range(self.width)]

    def mask(self, names: str | list[str]) -> int:
        return sum(1 << self.names.index(n) for n in ([names] if isinstance(names, str) else names))

    def named(self, mask: int) -> list[str]:
        return [n for i, n in enumerate(self.names) if mask >> i & 1]


def comparable(df: DataFrame, name: str) -> Column:
    """The attribute in a form whose equality is that of Spark's grouping: one zero, one NaN, maps as sorted entries."""
    kind, col = df.schema[name].dataType, F.col(f"`{name}`")
    if isinstance(kind, (T.FloatType, T.DoubleType)):
        return F.when(F.isnan(col), F.lit(float("nan"))).when(col == 0, F.lit(0.0)).otherwise(col)
    if isinstance(kind, T.MapType):
        return F.array_sort(F.map_entries(col))
    return col


def coded(df: DataFrame, catalog: Catalog, key: str | None = None, nulls: str = "equal") -> DataFrame:
    """[row_id, c0, c1, ...]: 64-bit codes of the values. `audit` tells whether two values of an attribute share a code.

    Without a key, a row's id is a hash of its values and its number among equal rows, so reruns agree.
    """
    value = lambda n, c: F.when(F.col(f"`{n}`").isNotNull(), F.xxhash64(c))
    codes = [value(n, comparable(df, n)).alias(c) for n, c in zip(catalog.names, catalog.codes)]
    if key:
        rows = df.select(F.col(f"`{key}`").cast("long").alias("row_id"), *codes)
    else:
        rows = df.select(*codes)
        twin = F.row_number().over(W.partitionBy(*catalog.codes).orderBy(F.lit(0)))
        rows = rows.withColumn("twin", twin).select(F.xxhash64(*catalog.codes, "twin").alias("row_id"), *catalog.codes)
    missing = {"equal": lambda i: F.lit(NULL_CODE).cast("long"), "distinct": lambda i: F.xxhash64(F.lit("missing"), F.lit(i), "row_id")}[nulls]
    return rows.select("row_id", *(F.coalesce(c, missing(i)).alias(c) for i, c in enumerate(catalog.codes)))


def audit(df: DataFrame, catalog: Catalog) -> DataFrame:
    """[attribute, values, codes]: numbers of distinct values and codes, which must agree."""
    pairs = [(comparable(df, n), F.xxhash64(comparable(df, n))) for n in catalog.names]
    counts = df.agg(*(F.count_distinct(v).alias(f"v{i}") for i, (v, _) in enumerate(pairs)), *(F.count_distinct(F.when(v.isNotNull(), c)).alias(f"k{i}") for i, (v, c) in enumerate(pairs)))
    rows = F.array(*(F.struct(F.lit(n).alias("attribute"), F.col(f"v{i}").alias("values"), F.col(f"k{i}").alias("codes")) for i, n in enumerate(catalog.names)))
    return counts.select(F.inline(rows))
