"""Small helpers that the corpus operators share."""

from __future__ import annotations

import gc
import re
import tempfile
import uuid
from collections.abc import Callable, Iterator
from contextlib import contextmanager

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: A word is a maximal run of characters other than blank, tab, line feed, vertical tab, form feed, return.
WORD = r"[^\x20\x09-\x0D]+"
WORD_RE = re.compile(WORD)


#: Rows that go to a Python worker at once.
BATCH = 1_000


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def numbered(df: DataFrame) -> tuple[DataFrame, dict[str, str], list[str]]:
    """The frame with columns c0, c1, ..., so that no working column can clash with the caller's; their names by caller's name; the caller's names."""
    names = df.columns
    return df.toDF(*(f"c{i}" for i in range(len(names)))), {n: f"c{i}" for i, n in reversed(list(enumerate(names)))}, names


def restored(df: DataFrame, names: list[str], more: list[Column] | None = None) -> DataFrame:
    return df.select(*(F.col(f"c{i}").alias(n) for i, n in enumerate(names)), *(more or []))


def clear_of(names: list[str], results: list[str]) -> list[str]:
    """The names, those of result columns with the suffix `_in`, as often as it takes."""
    out: list[str] = []
    for n in names:
        while n in results or (n in out or n in names) and n != names[len(out)]:
            n += "_in"
        out.append(n)
    return out


def durable(df: DataFrame) -> DataFrame:
    """Cut the lineage with a reliable checkpoint in the folder the cluster names; a folder of our own only where none is set (tests)."""
    shared_folder(df.sparkSession)
    return df.checkpoint(eager=True)


def shared_folder(spark: SparkSession) -> str:
    """The checkpoint folder, which the driver and all executors share."""
    sc = spark.sparkContext
    if not sc._jsc.sc().getCheckpointDir().isDefined():
        sc.setCheckpointDir(spark.conf.get("spark.checkpoint.dir", None) or tempfile.mkdtemp(prefix="keytide-"))
    return sc._jsc.sc().getCheckpointDir().get()


def released(spark: SparkSession) -> None:
    """Lets go of the shuffle files of finished steps: Spark removes them when the driver's garbage is collected, which it may not do for half an hour."""
    gc.collect()
    spark.sparkContext._jvm.System.gc()


@contextmanager
def scratch(spark: SparkSession) -> Iterator[Callable[[DataFrame], DataFrame]]:
    """Gives a function that writes a table to the shared folder and reads it again. The tables go at the end; what outlives them must be durable by then."""
    folder = f"{shared_folder(spark)}/scratch-{uuid.uuid4().hex}"

    def stored(df: DataFrame) -> DataFrame:
        at = f"{folder}/{uuid.uuid4().hex}"
        df.write.option("compression", "zstd").parquet(at)
        return spark.read.schema(df.schema).parquet(at)

    try:
        yield stored
    finally:
        path = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(folder)
        path.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(path, True)
        released(spark)


def small_batches(spark: SparkSession) -> None:
    """Texts go to Python workers BATCH rows at a time from now on: of a batch, worker and executor hold copies outside the executor's heap, which stay theirs."""
    key = "spark.sql.execution.arrow.maxRecordsPerBatch"
    if not 0 < int(spark.conf.get(key)) <= BATCH:
        spark.conf.set(key, str(BATCH))


def idle_memory_released() -> None:
    """Gives back what Arrow keeps of freed memory: a worker lives on, idle, while others of its executor work."""
    pa.default_memory_pool().release_unused()


def mixed64(x: np.ndarray) -> np.ndarray:
    x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


def id_text(col: str) -> Column:
    """A non-null string form of an id column, distinct for null."""
    return F.coalesce(F.concat(F.lit("v"), F.col(col).cast("string")), F.lit("n"))
