"""Position-list indexes in long form: one row per attribute value and row id, no cluster is ever collected."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from keytide.plans.catalog import Catalog


def build_postings(rows: DataFrame, catalog: Catalog, attributes: list[int] | None = None) -> DataFrame:
    """[attr, code, row_id] of coded rows, for all or some attributes."""
    wanted = range(catalog.width) if attributes is None else attributes
    cells = F.array(*(F.struct(F.lit(i).alias("attr"), F.col(f"c{i}").alias("code")) for i in wanted))
    return rows.select(F.inline(cells), "row_id")


def cluster(postings: DataFrame, attr: int, code: int) -> DataFrame:
    """Ids of the rows with this value."""
    return postings.filter((F.col("attr") == attr) & (F.col("code") == code)).select("row_id")


def cluster_sizes(postings: DataFrame) -> DataFrame:
    return postings.groupBy("attr", "code").agg(F.count(F.lit(1)).alias("size"))


def clusters_view(postings: DataFrame) -> DataFrame:
    """The index as sets of ids; for small tables only."""
    return postings.groupBy("attr", "code").agg(F.sort_array(F.collect_list("row_id")).alias("rows"))


def apply_postings(postings: DataFrame, inserted: DataFrame, deleted_ids: DataFrame) -> DataFrame:
    """The index after rows left and postings of new rows came; a cluster without rows is gone by itself."""
    return postings.join(deleted_ids, "row_id", "left_anti").select("attr", "code", "row_id").unionByName(inserted)
