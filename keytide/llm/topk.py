"""Exact top-k inner products by pivot-table elimination.

Vectors become integers, floor(1024 * x). For a query q and a row x the inner product is (|q|^2 + |x|^2 - d(q, x)^2) / 2, and
for every pivot p the triangle inequality gives d(q, x) >= |d(q, p) - d(x, p)|, so the largest of these over all pivots bounds
the score from above. Rows carry their distances to the pivots (the pivot table). Each task holds one group of rows and one
block of queries; per query it evaluates rows in order of their bound, and stops once the next bound is below the tenth score.
Groups and blocks have bounded numbers of rows, so every row meets every query in blocks; each task passes on k rows a query.

Defined cases: vectors that are null, empty or hold null or non-finite components take no part; a query is compared with the
rows of its own length; rows that share a query's id are its own rows and are no candidates; queries with one id and different vectors are ranked apart, equal ones once; repeated rows each count; ties go
to the smaller id; null ids take no part. Integers too large for exact doubles are multiplied as Python integers; a score beyond a long becomes the nearest long.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import Window as W

from .common import table

SCALE, PIVOTS = 1024, 24
#: Rows of a group, queries of a block, and the least number of groups.
GROUP, BLOCK, LEAST_GROUPS = 16_384, 512, 32
#: Rows evaluated at once.
CHUNK = 256
EXACT, LONG = 2.0**53, 2**63 - 1


def quantised(df: DataFrame, vec_id: str, embedding: str) -> DataFrame:
    """[id, v, dim] of the rows that take part; v holds whole numbers as doubles."""
    x = F.col(embedding)
    finite = (F.size(x) > 0) & ~F.exists(x, lambda e: e.isNull() | F.isnan(e.cast("double")) | (F.abs(e.cast("double")) == float("inf")))
    # floor() gives a long, which ends at 2**63; beyond 2**53 a double is whole anyway
    v = F.transform(x, lambda e: F.when(F.abs(e.cast("double")) < 2.0**42, F.floor(e.cast("double") * SCALE).cast("double")).otherwise(e.cast("double") * SCALE))
    return df.filter(F.col(vec_id).isNotNull() & F.coalesce(finite, F.lit(False))).select(F.col(vec_id).cast("long").alias("id"), v.alias("v"), F.size(x).alias("dim"))


def spread(col: str, n: int) -> Column:
    return F.pmod(F.xxhash64(col), F.lit(n)).cast("int")


def choose_pivots(rows: DataFrame, n: int = PIVOTS) -> dict[int, np.ndarray]:
    """Of each length, n rows by hash: a bounded table, whatever the number of rows (lengths: at most 64, the most frequent ones)."""
    dims = [r.dim for r in rows.groupBy("dim").count().orderBy(F.desc("count"), "dim").limit(64).collect()]
    out = {}
    for d in dims:
        own = rows.filter(F.col("dim") == d).select("v", F.xxhash64("id").alias("h")).orderBy("h").limit(n).collect()
        out[d] = np.array([r.v for r in own], np.float64)
    return out


def scores(rows: np.ndarray, q: np.ndarray) -> np.ndarray:
    """Exact inner products, within the range of a long."""
    if np.abs(rows).max(initial=0) * np.abs(q).max(initial=0) * len(q) < EXACT:
        return (rows @ q).astype(np.int64)
    whole = [int(x) for x in q]
    return np.array([max(-LONG - 1, min(LONG, sum(int(a) * b for a, b in zip(row, whole)))) for row in rows], object)


def best(ids: np.ndarray, rows: np.ndarray, norms: np.ndarray, table: np.ndarray, q_id: int, q: np.ndarray, q_table: np.ndarray, k: int) -> list[tuple[int, int]]:
    """(score, id) of the k best rows: bounds first, then rows in bound order until none left can enter."""
    bound = (np.dot(q, q) + norms - np.abs(table - q_table).max(axis=1, initial=0.0) ** 2) / 2
    bound += np.abs(bound) * 1e-9 + np.abs(norms) * 1e-9 + 1e-6  # above rounding
    order = np.argsort(-bound, kind="stable")
    top: list[tuple[int, int]] = []
    for at in range(0, len(order), CHUNK):
        part = order[at : at + CHUNK]
        if len(top) == k and bound[part[0]] < top[-1][0]:
            break
        s = scores(rows[part], q)
        use = ids[part] != q_id
        if len(top) == k:
            use &= s >= top[-1][0]
        top = sorted([*top, *((int(a), int(b)) for a, b in zip(s[use], ids[part][use]))], key=lambda x: (-x[0], x[1]))[:k]
    return top


def top_k(df: DataFrame, queries: DataFrame, k: int = 10, vec_id: str = "vec_id", embedding: str = "embedding", pivots: int = PIVOTS) -> DataFrame:
    """[query_id, rank, vec_id, score]: for every row of `queries`, its k best rows of `df`."""
    rows, asked = quantised(df, vec_id, embedding), quantised(queries, vec_id, embedding)
    asked = asked.dropDuplicates(["id", "v"]).withColumn("n", F.xxhash64("id", "v"))
    tables = choose_pivots(rows, pivots)
    n, m = rows.count(), asked.count()
    groups, blocks = max(LEAST_GROUPS, -(-n // GROUP)), max(1, -(-m // BLOCK))
    left = rows.withColumn("g", spread("id", groups)).withColumn("b", F.explode(F.sequence(F.lit(0), F.lit(blocks - 1))))
    right = asked.withColumn("b", spread("id", blocks)).withColumn("g", F.explode(F.sequence(F.lit(0), F.lit(groups - 1))))

    def search(key: tuple, x: pd.DataFrame, q: pd.DataFrame) -> pd.DataFrame:
        out: list[tuple[int, int, int, int]] = []
        if len(x) and len(q):
            x = x.sort_values("id", kind="stable")
            ids, mat = x["id"].to_numpy(np.int64), np.array(x["v"].tolist(), np.float64)
            pivot = tables.get(mat.shape[1], np.zeros((0, mat.shape[1])))
            distance = lambda a: np.sqrt(np.maximum(0, ((a[:, None, :] - pivot[None]) ** 2).sum(axis=2))) if len(pivot) else np.zeros((len(a), 1))
            own = np.concatenate([distance(mat[i : i + 1024]) for i in range(0, len(mat), 1024)])
            norms = (mat**2).sum(axis=1)
            asked_v = np.array(q["v"].tolist(), np.float64)
            for q_id, n_, v, t in zip(q["id"], q["n"], asked_v, distance(asked_v)):
                out += [(int(q_id), int(n_), i, s) for s, i in best(ids, mat, norms, own, int(q_id), v, t, k)]
        return pd.DataFrame(out, columns=["query_id", "n", "vec_id", "score"]).astype("int64")

    found = left.groupBy("g", "b", "dim").cogroup(right.groupBy("g", "b", "dim")).applyInPandas(search, "query_id long, n long, vec_id long, score long")
    order = W.partitionBy("query_id", "n").orderBy(F.desc("score"), "vec_id")
    return found.withColumn("rank", F.row_number().over(order)).filter(F.col("rank") <= k).select("query_id", F.col("rank").cast("int").alias("rank"), "vec_id", "score")


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = table(spark, sf_dir, "embeddings")
    return top_k(rows, rows.filter("vec_id % 100 = 0"))


SQL = """
WITH v AS (
  SELECT vec_id, list_transform(embedding, lambda x: floor(1024 * x::DOUBLE)::BIGINT) AS v FROM embeddings
  WHERE embedding IS NOT NULL AND len(embedding) > 0 AND len(list_filter(embedding, lambda x: x IS NULL OR isnan(x) OR isinf(x))) = 0),
s AS (
  SELECT q.vec_id AS query_id, q.v, c.vec_id, list_sum(list_transform(list_zip(q.v, c.v), lambda p: p[1] * p[2]))::BIGINT AS score
  FROM (SELECT DISTINCT * FROM v WHERE vec_id % 100 = 0) q JOIN v c ON c.vec_id <> q.vec_id),
r AS (SELECT *, row_number() OVER (PARTITION BY query_id, v ORDER BY score DESC, vec_id) AS rank FROM s)
SELECT query_id, rank::INT AS rank, vec_id, score FROM r WHERE rank <= 10
"""
