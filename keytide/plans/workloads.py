"""The experiments re-expressed on the given tables; each returns measured rows."""

from __future__ import annotations

import time
from collections.abc import Callable

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from keytide.baselines.batch import discover, rowbased
from keytide.baselines.lattice_dynamic import LatticeDynamic
from keytide.functions.durable import durable
from keytide.operators import differences, hypergraph, transversal
from keytide.plans.engine import DynamicFdEngine
from keytide.sources.frames import FRAMES, RATIOS, Frame, Split, embedding, star


def timed(job: Callable, runs: int = 1, limit: float = 18_000) -> tuple[float, object]:
    """Mean seconds over runs, and the last result; runs stop once their sum passes the limit."""
    total, done, out = 0.0, 0, None
    for _ in range(runs):
        began = time.perf_counter()
        out = job()
        total, done = total + time.perf_counter() - began, done + 1
        if total > limit:
            break
    return total / done, out


def pairs(df: DataFrame) -> set[tuple[int, int]]:
    return {(r.rhs, r.lhs_mask) for r in df.select("rhs", "lhs_mask").collect()}


def dynamic_against_batch(spark: SparkSession, sf_dir: str, frames: list[Frame], splits: dict[int, Split], methods: tuple[str, ...] = ("hybrid", "rowbased"), lattice: bool = True) -> DataFrame:
    """Seconds of every method, sizes of the dependency sets and of their change; all methods must agree."""
    out = []
    for f in frames:
        for ratio, split in splits.items():
            r, ins, dels = (durable(f.rows(spark, sf_dir, w)) for w in (split.start, split.inserted, split.deleted))
            engine = DynamicFdEngine.from_rows(r, f.catalog)
            n_sigma = engine.hitting.count()
            report = engine.apply(ins, dels.select("row_id"))
            want = pairs(engine.sigma)
            row = {"frame": f.name, "ratio": ratio, "rows": r.count(), "attributes": f.catalog.width, "sigma": n_sigma, "delta_sigma": report.delta_sigma, "t_diff": report.t_diff, "t_hs": report.t_hs, "dynamic_s": report.t_diff + report.t_hs, "probe": report.probe}
            for m in methods:
                row[f"{m}_s"], got = timed(lambda: pairs(discover(engine.rows, f.catalog, m)))  # noqa: B023
                row[f"{m}_agrees"] = got == want
            if lattice:
                base = LatticeDynamic.bootstrap(r, f.catalog)
                row["lattice_s"], _ = timed(lambda: base.apply(ins, dels.select("row_id")))  # noqa: B023
                row["lattice_agrees"] = {*base.sigma} == want
            out.append(row)
    return spark.createDataFrame(pd.DataFrame(out))


def exp1(spark, sf_dir):
    return dynamic_against_batch(spark, sf_dir, [FRAMES["lab6"], FRAMES["part6"]], {k: RATIOS[k] for k in (10, 30)})


def measured(spark, sf_dir, cases: list[tuple[str, float, Frame, Split]], batch: bool = True) -> DataFrame:
    """One engine run per case: total and split times, beside the row-based method on the changed table, whose difference sets come from
    counts too, as the pairs of a long table cannot be walked through."""
    out = []
    for label, value, f, split in cases:
        engine = DynamicFdEngine.from_rows(durable(f.rows(spark, sf_dir, split.start)), f.catalog)
        r = engine.apply(durable(f.rows(spark, sf_dir, split.inserted)), f.rows(spark, sf_dir, split.deleted).select("row_id"))
        row = {"vary": label, "value": float(value), "rows": engine.rows.count(), "n_ins": r.n_ins, "n_del": r.n_del, "t_diff": r.t_diff, "t_hs": r.t_hs, "sigma": r.sigma, "delta_sigma": r.delta_sigma, "nodes": r.nodes}
        if batch:
            row["batch_s"], got = timed(lambda: pairs(rowbased(engine.rows, f.catalog, "residual")))  # noqa: B023
            row["agrees"] = got == pairs(engine.sigma)
        out.append(row)
    return spark.createDataFrame(pd.DataFrame(out))


def vary_attributes(spark, sf_dir):
    return measured(spark, sf_dir, [("attributes", m, star(m), Split.of(0.2, 0.5)) for m in (8, 12, 16)])


def vary_changes(spark, sf_dir):
    return measured(spark, sf_dir, [("ratio", r, FRAMES["li11"], Split.of(r, 0.5)) for r in (0.1, 0.2, 0.4)])


def vary_rows(spark, sf_dir):
    """r grows up to nine tenths of the table; a tenth of r comes and as much goes, so that the last case deals out nearly the whole table."""
    return measured(spark, sf_dir, [("thousandths", n, FRAMES["li11"], Split(n // 10, round(1000 / 11), n)) for n in (225, 450, 900)])


def vary_lambda(spark, sf_dir):
    return measured(spark, sf_dir, [("lambda", x, star(12), Split.of(0.2, x)) for x in (0.0, 0.5, 1.0)])


def series(spark, sf_dir, sizes: tuple[int, ...] = (1, 4)) -> DataFrame:
    """The same changes in one batch and in several, one after another."""
    f, split = FRAMES["li11"], Split.of(0.2, 1 / 3)
    out = []
    for k in sizes:
        engine = DynamicFdEngine.from_rows(durable(f.rows(spark, sf_dir, split.start)), f.catalog)
        ins, dels = durable(f.rows(spark, sf_dir, split.inserted)), durable(f.rows(spark, sf_dir, split.deleted).select("row_id"))
        part = lambda df, i: df.filter(F.pmod(F.xxhash64("row_id"), F.lit(k)) == i)  # noqa: B023, E731
        reports = engine.apply_series([(part(ins, i), part(dels, i)) for i in range(k)])
        out += [{"batches": k, "batch": i, "seconds": r.t_diff + r.t_hs, "delta_sigma": r.delta_sigma, "sigma": r.sigma} for i, r in enumerate(reports)]
    return spark.createDataFrame(pd.DataFrame(out))


def auxiliary(spark, sf_dir):
    """Sizes of the kept structures."""
    frames = [FRAMES[n] for n in ("nat5", "sup4", "cust5", "part6", "lab6", "li11", "star16")] + [embedding(10)]
    out = []
    for f in frames:
        engine = DynamicFdEngine.from_rows(f.rows(spark, sf_dir), f.catalog)  # of the rows only their number is asked for later
        out.append({"frame": f.name, **engine.sizes(), "all_sets": 2 ** f.catalog.width})
    return spark.createDataFrame(pd.DataFrame(out))


def upkeep_against_enumeration(spark, sf_dir, ratios: tuple[float, ...] = (0.1, 0.3, 0.6, 1.0)) -> DataFrame:
    """Search effort and seconds of absorbing or retracting a share of the edges, beside enumeration from scratch, over every right side."""
    f = FRAMES["star16"]
    edges: dict[int, list[int]] = {}
    for r in hypergraph.edges_all(differences.weighted_differences(f.rows(spark, sf_dir), f.catalog).select("diff_mask"), f.catalog).collect():  # one small graph per attribute
        edges.setdefault(int(r.rhs), []).append(r.edge_mask)
    out = []
    for gain in (True, False):
        for ratio in ratios:
            spent = {"scratch": 0.0, "upkeep": 0.0}
            nodes = {"scratch": transversal.Effort(), "upkeep": transversal.Effort()}
            same = True
            for a, all_ in edges.items():
                every = sorted(all_, key=lambda e: (e * 2654435761) % 4294967296)
                vertices = f.catalog.full & ~(1 << a)
                cut = round(len(every) / (1 + ratio)) if gain else round(len(every) * (1 - ratio))
                kept, changed = every[:cut], every[cut:]
                before, after = (kept, every) if gain else (every, kept)
                low = transversal.minimal_edges(before)
                old = transversal.enumerate_minimal(before, vertices)
                t = time.perf_counter()
                if gain:
                    new, _ = transversal.absorb(old, low, changed, vertices, nodes["upkeep"])
                else:
                    new, _ = transversal.retract(old, low, changed, kept, vertices, nodes["upkeep"])
                spent["upkeep"] += time.perf_counter() - t
                t = time.perf_counter()
                want = transversal.enumerate_minimal(after, vertices, nodes["scratch"])
                spent["scratch"] += time.perf_counter() - t
                same &= new == want
            out.append({"kind": "absorb" if gain else "retract", "ratio": ratio, "scratch_s": spent["scratch"], "upkeep_s": spent["upkeep"], "speedup": spent["scratch"] / max(1e-9, spent["upkeep"]), "scratch_nodes": nodes["scratch"].nodes, "upkeep_nodes": nodes["upkeep"].nodes, "agrees": same})
    return spark.createDataFrame(pd.DataFrame(out))


QUERIES = {
    "exp1_dynamic_against_batch": exp1,
    "exp2_vary_attributes": vary_attributes,
    "exp2_vary_changes": vary_changes,
    "exp2_vary_rows": vary_rows,
    "exp2_vary_lambda": vary_lambda,
    "exp4_series": series,
    "exp5_auxiliary": auxiliary,
    "exp6_upkeep_against_enumeration": upkeep_against_enumeration,
}
