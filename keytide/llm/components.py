"""Connected components by contraction, in a logarithmic number of rounds."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import durable


def components(edges: DataFrame) -> DataFrame | None:
    """[u, v] (long) -> [node, comp] for every node with an edge; comp is one node of its component. None without edges.

    Each round, every node moves to whichever of itself and its neighbours has the smallest hash, and the edges are drawn
    between the new places; edges inside one place vanish. The hash gives the nodes a random order, whatever their numbers: a
    star is one place after two rounds, and a chain loses a constant factor a round. All steps are aggregates and joins, so a
    node with very many edges is split like any key.
    """
    e = durable(edges.select(F.least("u", "v").alias("a"), F.greatest("u", "v").alias("b")).filter("a < b").distinct())
    rounds = []
    while not e.isEmpty():
        order = lambda c: F.struct(F.xxhash64(c).alias("o"), F.col(c).alias("id"))
        both = e.unionByName(e.select(F.col("b").alias("a"), F.col("a").alias("b")))
        moves = durable(both.groupBy(F.col("a").alias("node")).agg(F.min(order("b")).alias("m")).select("node", F.least(order("node"), "m")["id"].alias("to")))
        rounds.append(moves)
        moved = lambda side, new: moves.select(F.col("node").alias(side), F.col("to").alias(new))  # noqa: B023, E731
        e = durable(e.join(moved("a", "x"), "a").join(moved("b", "y"), "b").filter("x <> y").select(F.least("x", "y").alias("a"), F.greatest("x", "y").alias("b")).distinct())
    if not rounds:
        return None
    labels = rounds[0].select("node", F.col("to").alias("comp"))
    for moves in rounds[1:]:
        labels = labels.join(moves.select(F.col("node").alias("comp"), "to"), "comp", "left").select("node", F.coalesce("to", "comp").alias("comp"))
    return durable(labels) if len(rounds) > 1 else labels
