"""Continuous upkeep: a change stream keeps the dependencies current, one version per micro-batch."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming import StreamingQuery

from keytide.functions.durable import durable, shared_folder
from keytide.operators.changes import split_feed
from keytide.plans import oracles
from keytide.plans.catalog import coded
from keytide.plans.engine import DynamicFdEngine
from keytide.sources.frames import FRAMES


def maintain(feed: DataFrame, engine: DynamicFdEngine, key: str, checkpoint: str, folder: str | None = None, event_time: str | None = None, late: str = "1 day", nulls: str = "equal", patience: int | None = None) -> StreamingQuery:
    """Apply a stream [op, seq, attributes..., key] until its input is used up.

    With an event time, repeated events (same key and op) within the watermark are dropped. The micro-batch id is the version's
    batch id, so a batch that is replayed after a restart changes nothing. The set of rows has no order: a late insert is
    an insert; a delete that comes before its insert waits until the insert comes, and both cancel. Waiting deletes are part of the
    engine's saved state; with `patience` they wait for so many batches at most.
    """
    if event_time:
        feed = feed.withWatermark(event_time, late).dropDuplicatesWithinWatermark([key, "op"])

    def batch(df: DataFrame, batch_id: int) -> None:
        if any(r.batch_id == batch_id for r in engine.reports):  # replayed
            return
        rows = coded(df, engine.catalog, key, nulls).join(df.select(F.col(key).cast("long").alias("row_id"), "op").distinct(), "row_id")
        inserts, deletes = split_feed(rows.withColumn("seq", F.lit(0)))
        deletes = deletes.withColumn("since", F.lit(engine.version))
        if engine.waiting is not None:
            deletes = deletes.unionByName(engine.waiting)
        known = engine.rows.select("row_id").unionByName(inserts.select("row_id"))
        waiting = deletes.groupBy("row_id").agg(F.max("since").alias("since")).join(known, "row_id", "left_anti")
        if patience is not None:
            waiting = waiting.filter(F.col("since") + patience > engine.version)
        waiting = durable(waiting)
        engine.apply(inserts, deletes.select("row_id"), batch_id)
        engine.waiting = waiting
        if folder:
            engine.save(folder)

    return feed.writeStream.foreachBatch(batch).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()


def streamed_sigma(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Dependencies of the events table after its rows came in four micro-batches, through files in the shared folder."""
    import uuid

    frame, at = FRAMES["ev6"], f"{shared_folder(spark)}/live-{uuid.uuid4().hex}"
    events = frame.read(spark, sf_dir).withColumn("op", F.lit("I")).withColumn("seen", F.col("ts").cast("timestamp"))
    for k in range(4):
        events.filter(F.col("event_id") % 4 == k).coalesce(1).write.mode("append").parquet(f"{at}/feed")
    feed = spark.readStream.schema(events.schema).option("maxFilesPerTrigger", 1).parquet(f"{at}/feed")
    engine = DynamicFdEngine.from_rows(coded(events.limit(0), frame.catalog, "event_id"), frame.catalog, "pairs")
    maintain(feed, engine, "event_id", f"{at}/progress", event_time="seen", late="4000 days").awaitTermination()
    return engine.sigma.select("rhs", "lhs_mask", "rhs_name", F.array_join("lhs_names", ",").alias("lhs_names"))


def changes_per_window(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Events per type in windows of six hours, from a stream with a watermark."""
    import uuid

    name, at = f"windows_{uuid.uuid4().hex}", f"{shared_folder(spark)}/windows-{uuid.uuid4().hex}"
    events = spark.read.parquet(f"{sf_dir}/events.parquet")
    events.repartition(4, "event_id").write.parquet(at)  # a stream reads folders
    seen = spark.readStream.schema(events.schema).option("maxFilesPerTrigger", 2).parquet(at).withColumn("seen", F.col("ts").cast("timestamp"))
    counts = seen.withWatermark("seen", "1 day").groupBy(F.window("seen", "6 hours"), "event_type").agg(F.count(F.lit(1)).alias("n"))
    query = counts.writeStream.outputMode("complete").format("memory").queryName(name).trigger(availableNow=True).start()
    query.awaitTermination()
    return spark.table(name).select(F.date_format("window.start", "yyyy-MM-dd HH:mm").alias("start"), "event_type", "n")


QUERIES = {
    "streamed_sigma_ev6": (streamed_sigma, oracles.sigma(FRAMES["ev6"])),
    "streamed_windows_events": (changes_per_window, "SELECT strftime(time_bucket(INTERVAL 6 HOURS, ts, TIMESTAMP '1970-01-01'), '%Y-%m-%d %H:%M') AS start, event_type, count(*) AS n FROM events GROUP BY 1, 2"),
}
