"""A corpus pipeline: quality rules, line dedup, near-duplicate removal, mixing of sources, SentencePiece ids.

Each stage takes (spark, docs, sf_dir) and returns a DataFrame that is written as Parquet and read again as the next one's docs;
all but the last return the columns of `documents`. The stages and their defined cases are those of keytide.llm.
"""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from keytide.llm import lines, mixing, neardup, pieces, quality
from keytide.llm.common import clear_of, shared_folder


def quality_rules(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that fail the base rule or the repetition limits go."""
    return quality.accepted(docs)


def line_dedup(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Lines under a recurring template go, but for its first; so do documents of which less than a quarter remains."""
    return lines.deduplicated(docs, least_left=lines.LEAST_LEFT)


def near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group stays."""
    return neardup.deduplicated(docs)


def source_mix(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Each document as often as its source's target weight asks."""
    return mixing.mix(docs)


def piece_ids(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Each row with its SentencePiece ids and their number."""
    from keytide import _tokenizer_assets

    out = pieces.encoded(docs.toDF(*clear_of(docs.columns, ["piece_ids", "n_pieces"])), _tokenizer_assets.path("piece_bpe_32k.model"))
    return out.withColumn("n_pieces", F.when(F.col("piece_ids").isNotNull(), F.size("piece_ids").cast("long")))


STAGES = [("quality rules", quality_rules), ("line dedup", line_dedup), ("near duplicates", near_duplicates), ("source mix", source_mix), ("piece ids", piece_ids)]


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages on `documents`, each written to the shared folder and read again."""
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    folder = f"{shared_folder(spark)}/corpus-{uuid.uuid4().hex}"
    for k, (_, stage) in enumerate(STAGES):
        stage(spark, docs, sf_dir).write.parquet(f"{folder}/{k}")
        docs = spark.read.parquet(f"{folder}/{k}")
    return docs


#: SQL can express neither the rolling hashes nor MinHash nor the tokenizer; tests hold the stages against brute force.
ORACLE_SQL = None
