"""Change feeds: what a batch of inserts and deletes really changes."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def effective_changes(inserts: DataFrame, deletes: DataFrame, present: DataFrame) -> tuple[DataFrame, DataFrame]:
    """Inserts of rows that are not there, deletes of rows that are there or are inserted by this batch (insert first)."""
    ids = present.select("row_id")
    new = inserts.dropDuplicates(["row_id"]).join(ids, "row_id", "left_anti")
    gone = deletes.select("row_id").distinct().join(ids.unionByName(new.select("row_id")), "row_id", "left_semi")
    return new, gone


def net_changes(inserts: DataFrame, deletes: DataFrame, present: DataFrame) -> tuple[DataFrame, DataFrame]:
    """After cancelling: (rows that come, ids of rows that go), disjoint.

    A row that is not there, inserted and deleted, is nothing; a row that is there and deleted goes, inserted again or not.
    """
    ids, gone = present.select("row_id"), deletes.select("row_id").distinct()
    new = inserts.dropDuplicates(["row_id"]).join(ids, "row_id", "left_anti").join(gone, "row_id", "left_anti")
    return new, gone.join(ids, "row_id", "left_semi")


def split_feed(feed: DataFrame) -> tuple[DataFrame, DataFrame]:
    """A feed [op, seq, row_id, ...] as (inserts, deletes); of several operations on one id, the set form above decides."""
    return feed.filter("op = 'I'").drop("op", "seq"), feed.filter("op = 'D'").select("row_id")


def changes_from_upserts(old: DataFrame, new: DataFrame, key: str) -> DataFrame:
    """[op, row_id, ...] turning one version of a keyed table into another; a changed row is a delete and an insert under a new id."""
    cols = [c for c in old.columns if c != key]
    with_id = lambda df: df.withColumn("row_id", F.xxhash64(*df.columns))
    a, b = with_id(old), with_id(new)
    gone = a.join(b.select("row_id"), "row_id", "left_anti").withColumn("op", F.lit("D"))
    came = b.join(a.select("row_id"), "row_id", "left_anti").withColumn("op", F.lit("I"))
    return gone.unionByName(came).select("op", "row_id", key, *cols)
