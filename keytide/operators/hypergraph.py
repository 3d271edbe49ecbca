"""Hypergraphs as DataFrames: [rhs, edge_mask], one graph per right-hand attribute (or any other integer id)."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from keytide.functions.bits import bit, names_of
from keytide.operators import transversal
from keytide.plans.catalog import Catalog


def edges_all(weights: DataFrame, catalog: Catalog) -> DataFrame:
    """Of every attribute, the difference masks that hold it, without it."""
    held = weights.filter("diff_mask <> 0").select("diff_mask", *(["weight"] if "weight" in weights.columns else []), F.explode(F.sequence(F.lit(0), F.lit(catalog.width - 1))).alias("rhs"))
    held = held.withColumn("b", bit(F.col("rhs"))).filter(F.col("diff_mask").bitwiseAND(F.col("b")) != 0)
    return held.select("rhs", F.col("diff_mask").bitwiseXOR(F.col("b")).alias("edge_mask"), *(["weight"] if "weight" in weights.columns else []))


def edges_for(weights: DataFrame, rhs: int) -> DataFrame:
    own = F.lit(1 << rhs).cast("long")
    return weights.filter(F.col("diff_mask").bitwiseAND(own) != 0).select(F.col("diff_mask").bitwiseXOR(own).alias("edge_mask"), "weight")


def edge_changes(before: DataFrame, after: DataFrame, catalog: Catalog) -> DataFrame:
    """[rhs, edge_mask, kind]: edges whose support appeared (gained) or vanished (lost)."""
    a, b = before.select("diff_mask", F.lit(1).alias("was")), after.select("diff_mask", F.lit(1).alias("now"))
    flips = a.join(b, "diff_mask", "full_outer").filter(F.col("was").isNull() | F.col("now").isNull())
    flips = flips.select("diff_mask", F.when(F.col("was").isNull(), "gained").otherwise("lost").alias("kind"))
    return edges_all(flips.select("diff_mask"), catalog).withColumn("diff_mask", F.col("edge_mask").bitwiseOR(bit(F.col("rhs")))).join(flips, "diff_mask").select("rhs", "edge_mask", "kind")


def minimise(edges: DataFrame, group: str = "rhs") -> DataFrame:
    """The inclusion-minimal edges of each graph: first within partitions, then overall, as minimal of a union is minimal of minimals."""

    def partial(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        own: dict[int, list[int]] = {}
        for f in frames:
            for g, part in f.groupby(group)["edge_mask"]:
                own[g] = transversal.minimal_edges([*own.get(g, []), *map(int, part)])
        yield pd.DataFrame([(g, e) for g, es in own.items() for e in es], columns=[group, "edge_mask"])

    def final(f: pd.DataFrame) -> pd.DataFrame:
        low = transversal.minimal_edges(map(int, f["edge_mask"]))
        return pd.DataFrame({group: f[group].iloc[0], "edge_mask": low})

    schema = f"{group} long, edge_mask long"
    return edges.select(F.col(group).cast("long"), "edge_mask").mapInPandas(partial, schema).groupBy(group).applyInPandas(final, schema)


def minimise_by_join(edges: DataFrame, group: str = "rhs") -> DataFrame:
    """The same as one anti join, for small graphs."""
    a, b = edges.select(group, "edge_mask").distinct().alias("a"), edges.select(group, "edge_mask").distinct().alias("b")
    inside = (F.col(f"a.{group}") == F.col(f"b.{group}")) & (F.col("a.edge_mask").bitwiseAND(F.col("b.edge_mask")) == F.col("b.edge_mask")) & (F.col("a.edge_mask") != F.col("b.edge_mask"))
    return a.join(b, inside, "left_anti")


def hits_all(masks: DataFrame, edges: DataFrame) -> DataFrame:
    """Those [rhs, hs_mask] that meet every edge of their graph."""
    a, b = masks.alias("a"), edges.alias("b")
    return a.join(b, (F.col("a.rhs") == F.col("b.rhs")) & (F.col("a.hs_mask").bitwiseAND(F.col("b.edge_mask")) == 0), "left_anti")


def enumerate_all(minimal: DataFrame, graphs: DataFrame, full: int, own_bit: bool = True) -> DataFrame:
    """[rhs, hs_mask] from scratch for every id in `graphs`; a graph without edges has the empty set."""

    def search(f: pd.DataFrame) -> pd.DataFrame:
        g = int(f["rhs"].iloc[0])
        edges = [int(e) for e in f["edge_mask"].dropna()]
        found = transversal.enumerate_minimal(edges, full & ~(1 << g) if own_bit else full)
        return pd.DataFrame({"rhs": g, "hs_mask": found}, dtype="int64")

    # masks pass as strings: pandas would turn a nullable long into a double
    tagged = graphs.select(F.col("rhs").cast("long"), F.lit(None).cast("string").alias("edge_mask")).unionByName(minimal.select(F.col("rhs").cast("long"), F.col("edge_mask").cast("string")))
    return tagged.groupBy("rhs").applyInPandas(search, "rhs long, hs_mask long")


def updated(state: DataFrame, full: int, order: str = "retract_first", own_bit: bool = True) -> DataFrame:
    """[rhs, kind, mask] with kinds hs, fmin, gained, lost, edge (all edges after the change) -> new hs and fmin rows, and counters.

    One task per graph; only graphs whose support changed should come here.
    """

    def run(f: pd.DataFrame) -> pd.DataFrame:
        g, of = int(f["rhs"].iloc[0]), {k: [int(x) for x in part] for k, part in f.groupby("kind")["mask"]}
        effort = transversal.Effort()
        hs, low = transversal.update(of.get("hs", []), of.get("fmin", []), of.get("gained", []), of.get("lost", []), of.get("edge", []), full & ~(1 << g) if own_bit else full, order, effort)
        rows = [(g, "hs", h) for h in hs] + [(g, "fmin", e) for e in low] + [(g, "nodes", effort.nodes), (g, "roots", effort.roots)]
        return pd.DataFrame(rows, columns=["rhs", "kind", "mask"]).astype({"rhs": "int64", "mask": "int64"})

    return state.groupBy("rhs").applyInPandas(run, "rhs long, kind string, mask long")


def as_sigma(hitting: DataFrame, catalog: Catalog) -> DataFrame:
    """[rhs, lhs_mask, rhs_name, lhs_names] from [rhs, hs_mask]."""
    names = F.array(*map(F.lit, catalog.names))
    return hitting.select(F.col("rhs").cast("int").alias("rhs"), F.col("hs_mask").alias("lhs_mask"), F.element_at(names, (F.col("rhs") + 1).cast("int")).alias("rhs_name"), names_of(F.col("hs_mask"), list(catalog.names)).alias("lhs_names"))


def sigma_change(old: DataFrame, new: DataFrame) -> DataFrame:
    """[rhs, lhs_mask, change]: dependencies added and removed."""
    key = ["rhs", "lhs_mask"]
    a, b = old.select(*key), new.select(*key)
    return b.join(a, key, "left_anti").withColumn("change", F.lit("added")).unionByName(a.join(b, key, "left_anti").withColumn("change", F.lit("removed")))
