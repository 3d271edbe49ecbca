"""SQL functions over masks, and discovery as a table in SQL."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from keytide.functions.bits import bits_of


class IterBits:
    """The set bits of a mask, one a row."""

    def eval(self, mask: int):
        for b in bits_of(mask or 0):
            yield (b,)


class IterSubsets:
    """All subsets of a mask, the empty one and itself included."""

    def eval(self, mask: int):
        mask, now = mask or 0, 0
        while True:
            yield (now,)
            if now == mask:
                return
            now = (now - mask) & mask


def register(spark: SparkSession) -> None:
    """iter_bits(mask) and iter_subsets(mask) as table functions; mask_subset(a, b), mask_size(m) and minimal_masks(m) as functions."""
    spark.udtf.register("iter_bits", F.udtf(IterBits, returnType="bit int"))
    spark.udtf.register("iter_subsets", F.udtf(IterSubsets, returnType="subset long"))

    @F.pandas_udf("array<long>")
    def minimal_masks(masks: pd.Series) -> list[int]:
        from keytide.operators.transversal import minimal_edges

        return minimal_edges(int(m) for m in masks.dropna())

    spark.udf.register("minimal_masks", minimal_masks)
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION mask_subset(a BIGINT, b BIGINT) RETURNS BOOLEAN RETURN (a & b) = a")
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION mask_size(m BIGINT) RETURNS INT RETURN bit_count(m)")


def discover_view(spark: SparkSession, table: str, view: str, key: str | None = None) -> DataFrame:
    """All minimal dependencies of a table, under a view's name."""
    from keytide.plans.engine import DynamicFdEngine

    df = spark.table(table)
    sigma = DynamicFdEngine.bootstrap(df, df.columns, key).sigma
    sigma.createOrReplaceTempView(view)
    return sigma
