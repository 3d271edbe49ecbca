"""Lineage cuts that survive lost executors."""

from __future__ import annotations

import gc
import tempfile
import uuid
from collections.abc import Callable, Iterator
from contextlib import contextmanager

from pyspark.sql import DataFrame, SparkSession


def shared_folder(spark: SparkSession) -> str:
    """The checkpoint folder the cluster names, or one of our own where none is set (tests)."""
    sc = spark.sparkContext
    if not sc._jsc.sc().getCheckpointDir().isDefined():
        sc.setCheckpointDir(spark.conf.get("spark.checkpoint.dir", None) or tempfile.mkdtemp(prefix="keytide-"))
    return sc._jsc.sc().getCheckpointDir().get()


def durable(df: DataFrame) -> DataFrame:
    shared_folder(df.sparkSession)
    return df.checkpoint(eager=True)


def released(spark: SparkSession) -> None:
    """Lets go of the shuffle files of finished steps, which Spark removes when the driver's garbage is collected."""
    gc.collect()
    spark.sparkContext._jvm.System.gc()


@contextmanager
def scratch(spark: SparkSession) -> Iterator[Callable[[DataFrame], DataFrame]]:
    """Gives a function that writes a table to the shared folder, in compressed columns, and reads it again. The tables go at the end; what
    outlives them must be durable by then."""
    folder = f"{shared_folder(spark)}/scratch-{uuid.uuid4().hex}"

    def stored(df: DataFrame) -> DataFrame:
        at = f"{folder}/{uuid.uuid4().hex}"
        df.write.option("compression", "zstd").parquet(at)
        released(spark)
        return spark.read.schema(df.schema).parquet(at)

    try:
        yield stored
    finally:
        path = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(folder)
        path.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(path, True)
        released(spark)
