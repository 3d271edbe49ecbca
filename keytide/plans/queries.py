"""The registered queries of the dependency engine, and their SQL."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from keytide.baselines.batch import METHODS, discover
from keytide.baselines.lattice_dynamic import LatticeDynamic
from keytide.functions.durable import durable
from keytide.operators import companions, differences, hypergraph, postings, reasoning, validity
from keytide.plans import oracles, workloads
from keytide.plans.catalog import audit
from keytide.plans.engine import DynamicFdEngine, DynamicTransversals
from keytide.sources.frames import FRAMES, RATIOS, Frame, Split
from keytide.streaming import live

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
ORACLES: dict[str, str] = {}


def add(name: str, query: Query, sql: str | None = None) -> None:
    QUERIES[name] = query
    if sql:
        ORACLES[name] = sql


def flat(sigma: DataFrame) -> DataFrame:
    return sigma.select("rhs", "lhs_mask", "rhs_name", F.array_join("lhs_names", ",").alias("lhs_names"))


def whole_weights(w: DataFrame) -> DataFrame:
    return w.select("diff_mask", F.col("weight").cast("long").alias("weight"))


def started(spark: SparkSession, sf_dir: str, frame: Frame, where: str = "TRUE", **options) -> DynamicFdEngine:
    return DynamicFdEngine.from_rows(frame.rows(spark, sf_dir, where), frame.catalog, **options)


def moved(spark: SparkSession, sf_dir: str, frame: Frame, split: Split, **options) -> DynamicFdEngine:
    """An engine that started on r and applied the split's inserts and deletes."""
    engine = started(spark, sf_dir, frame, split.start, **options)
    engine.apply(frame.rows(spark, sf_dir, split.inserted), frame.rows(spark, sf_dir, split.deleted).select("row_id"))
    return engine


def change_of(spark: SparkSession, sf_dir: str, frame: Frame, split: Split) -> DataFrame:
    engine = started(spark, sf_dir, frame, split.start)
    before = engine.sigma
    engine.apply(frame.rows(spark, sf_dir, split.inserted), frame.rows(spark, sf_dir, split.deleted).select("row_id"))
    return hypergraph.sigma_change(before, engine.sigma)


def plain(found: DataFrame, frame: Frame) -> DataFrame:
    return flat(hypergraph.as_sigma(found.select("rhs", F.col("lhs_mask").alias("hs_mask")), frame.catalog))


def lattice(spark: SparkSession, sf_dir: str, frame: Frame, split: Split) -> DataFrame:
    base = LatticeDynamic.bootstrap(frame.rows(spark, sf_dir, split.start), frame.catalog)
    base.apply(frame.rows(spark, sf_dir, split.inserted), frame.rows(spark, sf_dir, split.deleted).select("row_id"))
    return plain(base.as_frame(), frame)


def graphs_changed(spark: SparkSession, sf_dir: str, frame: Frame, gain: bool) -> DataFrame:
    """Hitting sets of a frame's edge graphs after a third of the edges (by mask) came back, or left."""
    rows = frame.rows(spark, sf_dir)
    edges = durable(hypergraph.edges_all(differences.weighted_differences(rows, frame.catalog).select("diff_mask"), frame.catalog))
    part, rest = edges.filter("edge_mask % 3 = 1"), edges.filter("edge_mask % 3 <> 1")
    graphs = spark.range(frame.catalog.width).select(F.col("id").alias("rhs"))
    none = edges.limit(0)
    t = DynamicTransversals.build(rest if gain else edges, graphs, frame.catalog.width)
    t.update(part if gain else none, none if gain else part)
    return t.hitting.select("rhs", "hs_mask")


def hitting_sql(frame: Frame, keep: str) -> str:
    m = len(frame.attributes)
    return f"""WITH {oracles.edges(frame)}, k AS (SELECT * FROM e WHERE {keep}),
h AS (SELECT a.range AS rhs, s.range AS hs_mask FROM range(0, {m}) a, range(0, {1 << m}) s WHERE NOT EXISTS (SELECT 1 FROM k WHERE k.rhs = a.range AND (k.edge_mask & s.range) = 0))
SELECT rhs, hs_mask FROM h WHERE NOT EXISTS (SELECT 1 FROM h g WHERE g.rhs = h.rhs AND g.hs_mask <> h.hs_mask AND (g.hs_mask & h.hs_mask) = g.hs_mask)"""


def register() -> None:
    for name in ("nat5", "sup4", "cust5", "part6", "part4nokey", "nulls6", "ord6", "ev6", "ev5h", "doc5", "lab6", "conv4", "pages3"):
        f = FRAMES[name]
        add(f"sigma_{name}", lambda s, d, f=f: flat(started(s, d, f).sigma), oracles.sigma(f))
    for name in ("li11", "star16"):  # their SQL is too much for whole tables; tests hold li11 against it on a small one
        add(f"sigma_{name}", lambda s, d, f=FRAMES[name]: flat(started(s, d, f).sigma))
    for name in ("nat5", "cust5", "part6"):
        f = FRAMES[name]
        for method in METHODS:
            add(f"{method}_{name}", lambda s, d, f=f, m=method: plain(discover(f.rows(s, d), f.catalog, m), f), oracles.sigma(f))
    for name in ("cust5", "part6", "part4nokey"):
        f = FRAMES[name]
        for strategy in differences.STRATEGIES:
            add(f"diffset_{strategy}_{name}", lambda s, d, f=f, k=strategy: whole_weights(differences.weighted_differences(f.rows(s, d), f.catalog, k)), oracles.masks(f))
        add(f"fmin_{name}", lambda s, d, f=f: started(s, d, f).fmin.select("rhs", "edge_mask"), oracles.fmin(f))
    for name, ratio in (("cust5", 10), ("part6", 20), ("lab6", 30), ("li11", 10), ("nat5", 30)):
        f, split = FRAMES[name], RATIOS[ratio]
        add(f"sigma_after_mixed_{name}", lambda s, d, f=f, x=split: flat(moved(s, d, f, x).sigma), None if name == "li11" else oracles.sigma(f, split.after))
        add(f"sigma_change_{name}", lambda s, d, f=f, x=split: change_of(s, d, f, x), None if name == "li11" else oracles.sigma_change(f, split.start, split.after))
    for kind, split in (("insert", Split(107, 0)), ("delete", Split(0, 120))):
        for name in ("lab6", "part6"):
            f = FRAMES[name]
            add(f"sigma_after_{kind}_{name}", lambda s, d, f=f, x=split: flat(moved(s, d, f, x).sigma), oracles.sigma(f, split.after))
    f, split = FRAMES["part6"], RATIOS[30]
    for probe in ("scan", "postings", "residual"):
        for order in ("cancel_delete_first", "insert_first"):
            add(f"diffset_after_{probe}_{order}", lambda s, d, f=f, p=probe, o=order: whole_weights(moved(s, d, f, RATIOS[30], probe=p, order=o).weights), oracles.masks(f, split.after))
    for name in ("nat5", "cust5", "lab6"):
        f = FRAMES[name]
        add(f"lattice_after_mixed_{name}", lambda s, d, f=f: lattice(s, d, f, RATIOS[20]), oracles.sigma(f, RATIOS[20].after))
    for name in ("part6", "lab6"):
        f = FRAMES[name]
        add(f"absorb_{name}", lambda s, d, f=f: graphs_changed(s, d, f, True), hitting_sql(f, "TRUE"))
        add(f"retract_{name}", lambda s, d, f=f: graphs_changed(s, d, f, False), hitting_sql(f, "edge_mask % 3 <> 1"))
    f = FRAMES["ev6"]
    add("postings_sizes_ev6", lambda s, d, f=f: postings.cluster_sizes(postings.build_postings(f.rows(s, d), f.catalog)).groupBy("attr").agg(F.count(F.lit(1)).alias("clusters"), F.max("size").alias("largest"), F.sum("size").alias("n_rows")), " UNION ALL ".join(f"SELECT {i} AS attr, count(*) AS clusters, max(n) AS largest, CAST(sum(n) AS BIGINT) AS n_rows FROM (SELECT count(*) AS n FROM events GROUP BY {n})" for i, n in enumerate(f.attributes)))
    add("code_audit_ord6", lambda s, d: audit(FRAMES["ord6"].read(s, d), FRAMES["ord6"].catalog), " UNION ALL ".join(f"SELECT '{n}' AS attribute, count(DISTINCT {n}) AS \"values\", count(DISTINCT {n}) AS codes FROM orders" for n in FRAMES["ord6"].attributes))
    add("total_weight_ord6", lambda s, d: differences.weighted_differences(FRAMES["ord6"].rows(s, d), FRAMES["ord6"].catalog).agg(F.sum("weight").cast("long").alias("total_weight")), "SELECT CAST(count(*) * (count(*) - 1) AS BIGINT) AS total_weight FROM orders")
    add("violations_lab6", lambda s, d: validity.violations(FRAMES["lab6"].read(s, d), ["lang", "quality"], "toxic"), "SELECT lang, quality, count(DISTINCT toxic) AS n_values, count(*) AS n_rows, min(toxic) AS low, max(toxic) AS high FROM labels JOIN documents USING (doc_id) GROUP BY lang, quality HAVING count(DISTINCT toxic) > 1")
    add("removal_count_part6", lambda s, d: validity.removal_count(FRAMES["part6"].read(s, d), ["p_brand"], "p_type"), "SELECT CAST(sum(n) AS BIGINT) AS n_rows, CAST(sum(n - top) AS BIGINT) AS n_remove FROM (SELECT p_brand, sum(c) AS n, max(c) AS top FROM (SELECT p_brand, p_type, count(*) AS c FROM part GROUP BY ALL) GROUP BY p_brand)")
    add("majority_repair_part6", lambda s, d: validity.majority_repair(FRAMES["part6"].read(s, d), ["p_brand"], "p_type"), "SELECT p_brand, p_type AS repaired FROM (SELECT *, row_number() OVER (PARTITION BY p_brand ORDER BY c DESC, p_type) AS k, count(*) OVER (PARTITION BY p_brand) AS n FROM (SELECT p_brand, p_type, count(*) AS c FROM part GROUP BY ALL)) WHERE k = 1 AND n > 1")
    f = FRAMES["part6"]
    add("heaviest_differences_part6", lambda s, d, f=f: whole_weights(differences.weighted_differences(f.rows(s, d), f.catalog)).orderBy(F.desc("weight"), "diff_mask").limit(5), f"SELECT * FROM ({oracles.masks(f)}) ORDER BY weight DESC, diff_mask LIMIT 5")
    f = FRAMES["lab6"]
    add("edge_changes_lab6", lambda s, d, f=f: hypergraph.edge_changes(differences.weighted_differences(f.rows(s, d, RATIOS[30].start), f.catalog), differences.weighted_differences(f.rows(s, d, RATIOS[30].after), f.catalog), f.catalog).select(F.col("rhs").cast("long").alias("rhs"), "edge_mask", "kind"), f"WITH a AS ({oracles.all_edges(f, RATIOS[30].start)}), b AS ({oracles.all_edges(f, RATIOS[30].after)}) SELECT rhs, edge_mask, 'gained' AS kind FROM (SELECT * FROM b EXCEPT SELECT * FROM a) UNION ALL SELECT rhs, edge_mask, 'lost' FROM (SELECT * FROM a EXCEPT SELECT * FROM b)")
    for name, (query, sql) in {**reasoning.QUERIES, **companions.QUERIES, **live.QUERIES}.items():
        add(name, query, sql)
    for name, query in workloads.QUERIES.items():
        add(name, query)


register()
