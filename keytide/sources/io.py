"""Reading relations and writing dependencies."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

FORMATS = ("parquet", "orc", "csv", "json")


def read(spark: SparkSession, path: str, kind: str = "parquet", schema: T.StructType | str | None = None, columns: list[str] | None = None, where: str | None = None) -> DataFrame:
    """A relation; columns and filter reach the scan. Text formats need a schema, so that no pass is spent on guessing it."""
    if kind not in FORMATS:
        raise ValueError(f"no format {kind!r}")
    reader = spark.read.format(kind)
    if kind in ("csv", "json"):
        if schema is None:
            raise ValueError(f"{kind} needs a schema")
        reader = reader.option("header", True)
    df = (reader.schema(schema) if schema else reader).load(path)
    df = df.filter(where) if where else df
    return df.select(*columns) if columns else df


def write_sigma(sigma: DataFrame, path: str, kind: str = "parquet") -> None:
    """Dependencies by right side; text formats hold the left side as one string."""
    if kind == "parquet":
        sigma.write.mode("overwrite").partitionBy("rhs").parquet(path)
    else:
        sigma.withColumn("lhs_names", F.array_join("lhs_names", ",")).coalesce(1).write.mode("overwrite").option("header", True).format(kind).save(path)


def write_postings(postings: DataFrame, table: str, buckets: int = 64) -> None:
    """As a table bucketed by value, so that probes join it without moving it."""
    postings.write.mode("overwrite").bucketBy(buckets, "attr", "code").sortBy("attr", "code").saveAsTable(table)
