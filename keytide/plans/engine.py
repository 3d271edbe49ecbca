"""Dynamic discovery: all minimal dependencies of a table, kept exact while rows come and go.

State: coded rows, the weighted difference family, the minimal edges of every right-hand attribute, and the dependencies. A batch of
changes is netted, probed against the rows, and merged into the weights; attributes whose edges changed are updated, each in its own
task, from their former hitting sets. All state is DataFrames; each version is cut from its lineage in the shared folder.
"""

from __future__ import annotations

import math
import time
from dataclasses import asdict, dataclass, field

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from keytide.functions.durable import durable
from keytide.operators import agreements, changes, differences, hypergraph
from keytide.plans.catalog import Catalog, coded

#: Changed rows that are scanned at most; larger batches are probed otherwise.
BROADCAST_ROWS = 100_000
#: Pairs that are compared without asking which probe would be cheapest.
CHEAP_PAIRS = 50_000_000


@dataclass
class Report:
    """One applied batch."""

    batch_id: int
    n_ins: int
    n_del: int
    d_r: int
    gained: int
    lost: int
    fmin: int
    sigma: int
    added: int
    removed: int
    t_diff: float
    t_hs: float
    nodes: int
    roots: int
    probe: str

    @property
    def delta_sigma(self) -> int:
        return self.added + self.removed


@dataclass
class Costs:
    """Estimated row pairs of each probe."""

    scan: float
    postings: float
    residual: float

    def choose(self, broadcastable: bool) -> str:
        order = {k: v for k, v in asdict(self).items() if broadcastable or k != "scan"}
        return min(order, key=order.get)


@dataclass
class DynamicFdEngine:
    """Bootstrap once, then apply batches; `sigma` is exact after each."""

    spark: SparkSession
    catalog: Catalog
    rows: DataFrame
    weights: DataFrame
    fmin: DataFrame
    hitting: DataFrame
    order: str = "cancel_delete_first"
    probe: str = "auto"
    version: int = 0
    reports: list[Report] = field(default_factory=list)
    n_rows: int = -1
    #: Deletes [row_id, since] of a stream whose inserts have not come.
    waiting: DataFrame | None = None

    @classmethod
    def bootstrap(cls, df: DataFrame, attributes: list[str], key: str | None = None, strategy: str = "residual", nulls: str = "equal", **options) -> DynamicFdEngine:
        catalog = Catalog(tuple(attributes))
        return cls.from_rows(durable(coded(df, catalog, key, nulls)), catalog, strategy, **options)

    @classmethod
    def from_rows(cls, rows: DataFrame, catalog: Catalog, strategy: str = "residual", sigma: DataFrame | None = None, **options) -> DynamicFdEngine:
        """`sigma` [rhs, lhs_mask] may come from any batch method; otherwise the edges are at hand and are searched."""
        spark = rows.sparkSession
        weights = differences.weighted_differences(rows, catalog, strategy)
        fmin = durable(hypergraph.minimise(hypergraph.edges_all(weights.select("diff_mask"), catalog)))
        graphs = spark.range(catalog.width).select(F.col("id").alias("rhs"))
        found = hypergraph.enumerate_all(fmin, graphs, catalog.full) if sigma is None else sigma.select(F.col("rhs").cast("long").alias("rhs"), F.col("lhs_mask").alias("hs_mask"))
        return cls(spark, catalog, rows, weights, fmin, durable(found), **options)

    @property
    def sigma(self) -> DataFrame:
        return hypergraph.as_sigma(self.hitting, self.catalog)

    def encode(self, df: DataFrame, key: str | None, nulls: str = "equal") -> DataFrame:
        return coded(df, self.catalog, key, nulls)

    def costs(self, of: list[differences.Profile], n: int, n_changed: int) -> Costs:
        """From the numbers of values of the rows that the changed rows meet: those held and those of the batch."""
        coarse = differences.coarse_attributes(of, n, n_changed / max(1, n))
        met = [p.near / max(1, n) for p in of]
        groups = min(n, math.prod(max(1, of[i].values) for i in coarse))
        fine = sum(m for i, m in enumerate(met) if i not in coarse)
        return Costs(float(n_changed) * n, 1.0 * n_changed * sum(met), 1.0 * n_changed * fine + float(groups << len(coarse)) / differences.PAIR_COST)

    def difference_delta(self, new: DataFrame, gone_ids: DataFrame, probe: str, n_ins: int, n_del: int) -> tuple[DataFrame, DataFrame, str]:
        """(rows after the batch, signed weights of the pairs that came and went, the probe). Sides without pairs are not looked at."""
        c, n, n_all = self.catalog, n_ins + n_del, self.n_rows + n_ins
        if probe == "auto" and n <= BROADCAST_ROWS and n * (n + self.n_rows) <= CHEAP_PAIRS:  # a scan of few pairs, within the batch too, needs no estimate
            probe = "scan"
        number = lambda df, l, r: df.select("row_id", *c.codes, F.expr(l).cast("long").alias("l"), F.expr(r).cast("long").alias("r"))
        if self.order == "cancel_delete_first":
            held = self.rows.join(gone_ids.select("row_id", F.lit(True).alias("goes")), "row_id", "left")
            marked = durable(number(held, "IF(goes, -1, 0)", "IF(goes, 1, 2)").unionByName(number(new, "1", "1")))
            after = marked.filter("l >= 0").select("row_id", *c.codes)
            if not n:
                return after, self.weights.limit(0), "scan" if probe == "auto" else probe
            of = agreements.numbered(marked, c)
            if probe == "auto":
                probe = self.costs(of.profile, n_all, n).choose(n <= BROADCAST_ROWS)
            return after, differences.change_weights(of, probe), probe
        if probe == "auto":
            probe = self.costs(differences.profile(self.rows.unionByName(new), c), n_all, n).choose(n <= BROADCAST_ROWS)
        # the inserts are counted first, then the deletes among all rows; each in one signed pass
        wide = durable(self.rows.unionByName(new))
        came = number(self.rows, "0", "2").unionByName(number(new, "1", "1"))
        marked = durable(number(wide.join(gone_ids.select("row_id", F.lit(True).alias("goes")), "row_id", "left"), "IF(goes, -1, 0)", "IF(goes, 1, 2)"))
        after = marked.filter("l >= 0").select("row_id", *c.codes)
        parts = [differences.change_weights(agreements.numbered(x, c), probe) for k, x in ((n_ins, came), (n_del, marked)) if k]
        return after, differences.summed(self.weights.limit(0), *parts), probe

    def apply(self, inserts: DataFrame, deletes: DataFrame, batch_id: int | None = None) -> Report | None:
        """Coded inserts [row_id, c0, ...] and deletes [row_id]. A batch id that was applied is skipped."""
        batch_id = self.version + 1 if batch_id is None else batch_id
        if any(r.batch_id == batch_id for r in self.reports):
            return None
        began = time.perf_counter()
        net = changes.net_changes if self.order == "cancel_delete_first" else changes.effective_changes
        new, gone = (durable(x) for x in net(inserts.select("row_id", *self.catalog.codes), deletes, self.rows))
        n_ins, n_del = new.count(), gone.count()
        self.n_rows = self.rows.count() if self.n_rows < 0 else self.n_rows
        after_rows, delta, probe = self.difference_delta(new, gone, self.probe, n_ins, n_del)
        weights = durable(differences.summed(self.weights, delta))
        held_sets = weights.agg(F.coalesce(F.min("weight"), F.lit(0)).alias("least"), F.count_if(F.col("diff_mask") != 0).alias("n")).head()
        if held_sets.least < 0:
            raise RuntimeError("a weight fell below zero: the deletes do not match the rows")
        flips = durable(hypergraph.edge_changes(self.weights, weights, self.catalog))
        t_diff, began = time.perf_counter() - began, time.perf_counter()
        touched = flips.select("rhs").distinct()
        tag = lambda df, col, kind: df.select(F.col("rhs").cast("long").alias("rhs"), F.lit(kind).alias("kind"), F.col(col).alias("mask"))
        # all edges are needed only where a minimal one was lost, and of those only the ones above a lost one
        leavers = flips.filter("kind = 'lost'").join(self.fmin, ["rhs", "edge_mask"], "left_semi").select("rhs", F.col("edge_mask").alias("leaver"))
        every = hypergraph.edges_all(weights.select("diff_mask"), self.catalog).select(F.col("rhs").cast("long").alias("rhs"), "edge_mask")
        # one row a right side, so no edge is multiplied by the leavers; they are minimal edges, whose number does not follow the rows
        lists = leavers.groupBy(F.col("rhs").cast("long").alias("rhs")).agg(F.collect_list("leaver").alias("leavers"))
        held = every.join(lists, "rhs").filter(F.exists("leavers", lambda l: F.col("edge_mask").bitwiseAND(l) == l)).select("rhs", "edge_mask").distinct()
        state = (
            tag(self.hitting.join(touched, "rhs", "left_semi"), "hs_mask", "hs")
            .unionByName(tag(self.fmin.join(touched, "rhs", "left_semi"), "edge_mask", "fmin"))
            .unionByName(flips.select(F.col("rhs").cast("long").alias("rhs"), "kind", F.col("edge_mask").alias("mask")))
            .unionByName(tag(held, "edge_mask", "edge"))
        )
        out = durable(hypergraph.updated(state, self.catalog.full))
        hitting = durable(self.hitting.join(touched, "rhs", "left_anti").unionByName(out.filter("kind = 'hs'").select("rhs", F.col("mask").alias("hs_mask"))))
        fmin = durable(self.fmin.join(touched, "rhs", "left_anti").unionByName(out.filter("kind = 'fmin'").select("rhs", F.col("mask").alias("edge_mask"))))
        effort = {r.kind: r.n for r in out.filter("kind IN ('nodes', 'roots')").groupBy("kind").agg(F.sum("mask").alias("n")).collect()}
        old = self.sigma
        self.rows, self.weights, self.fmin, self.hitting = durable(after_rows), weights, fmin, hitting
        t_hs = time.perf_counter() - began
        self.n_rows += n_ins - n_del
        tally = hypergraph.sigma_change(old, self.sigma).select(F.col("change").alias("k")).unionAll(flips.select("kind")).unionAll(fmin.select(F.lit("fmin"))).unionAll(hitting.select(F.lit("sigma")))
        kinds = {r.k: r.n for r in tally.groupBy("k").agg(F.count(F.lit(1)).alias("n")).collect()}
        self.version += 1
        report = Report(
            batch_id, n_ins, n_del, held_sets.n, kinds.get("gained", 0), kinds.get("lost", 0), kinds.get("fmin", 0), kinds.get("sigma", 0),
            kinds.get("added", 0), kinds.get("removed", 0), t_diff, t_hs, effort.get("nodes", 0), effort.get("roots", 0), probe,
        )
        self.reports.append(report)
        return report

    def apply_series(self, batches: list[tuple[DataFrame, DataFrame]]) -> list[Report]:
        """Batches one after another; nothing is rebuilt in between."""
        return [r for inserts, deletes in batches if (r := self.apply(inserts, deletes))]

    def sizes(self) -> dict[str, int]:
        """Auxiliary structures: rows, difference sets, minimal edges, dependencies, and bytes at one bit per attribute and 8 per id."""
        n, d, f, s = self.rows.count(), self.weights.filter("diff_mask <> 0").count(), self.fmin.count(), self.hitting.count()
        width = -(-self.catalog.width // 8)
        return {"rows": n, "attributes": self.catalog.width, "d_r": d, "fmin": f, "sigma": s, "postings_bytes": 8 * n * self.catalog.width, "d_r_bytes": d * width, "fmin_bytes": f * width}

    def save(self, folder: str) -> None:
        """One version; the manifest is written last, so a version without one does not count."""
        at = f"{folder}/v={self.version}"
        for name in ("rows", "weights", "fmin", "hitting"):
            getattr(self, name).write.mode("overwrite").parquet(f"{at}/{name}")
        waiting = self.spark.createDataFrame([], "row_id long, since int") if self.waiting is None else self.waiting
        waiting.write.mode("overwrite").parquet(f"{at}/waiting")
        meta = [(self.version, ",".join(self.catalog.names), ",".join(str(r.batch_id) for r in self.reports), self.order, self.probe)]
        self.spark.createDataFrame(meta, "version long, names string, batches string, how string, probe string").coalesce(1).write.mode("overwrite").parquet(f"{folder}/manifest/v={self.version}")

    @classmethod
    def load(cls, spark: SparkSession, folder: str) -> DynamicFdEngine:
        last = spark.read.parquet(f"{folder}/manifest").orderBy(F.desc("version")).head()
        at = f"{folder}/v={last.version}"
        read = lambda name: spark.read.parquet(f"{at}/{name}")
        out = cls(spark, Catalog(tuple(last.names.split(","))), read("rows"), read("weights"), read("fmin"), read("hitting"), last.how, last.probe, last.version)
        out.waiting = read("waiting")
        out.reports = [Report(int(b), *[0] * 9, 0.0, 0.0, 0, 0, "") for b in last.batches.split(",") if b]
        return out


@dataclass
class DynamicTransversals:
    """Minimal hitting sets of any family of hypergraphs [rhs, edge_mask] over `vertices` vertices, under edge changes."""

    edges: DataFrame
    vertices: int
    fmin: DataFrame
    hitting: DataFrame

    @classmethod
    def build(cls, edges: DataFrame, graphs: DataFrame, vertices: int) -> DynamicTransversals:
        edges = durable(edges.select(F.col("rhs").cast("long").alias("rhs"), "edge_mask").distinct())
        fmin = durable(hypergraph.minimise(edges))
        return cls(edges, vertices, fmin, durable(hypergraph.enumerate_all(fmin, graphs, (1 << vertices) - 1, own_bit=False)))

    def update(self, gained: DataFrame, lost: DataFrame, order: str = "retract_first") -> None:
        key = ["rhs", "edge_mask"]
        gained = gained.select(F.col("rhs").cast("long").alias("rhs"), "edge_mask").distinct().join(self.edges, key, "left_anti")
        lost = lost.select(F.col("rhs").cast("long").alias("rhs"), "edge_mask").distinct().join(self.edges, key, "left_semi")
        after = durable(self.edges.join(lost, key, "left_anti").unionByName(gained))
        touched = gained.select("rhs").unionByName(lost.select("rhs")).distinct()
        tag = lambda df, col, kind: df.join(touched, "rhs", "left_semi").select("rhs", F.lit(kind).alias("kind"), F.col(col).alias("mask"))
        state = tag(self.hitting, "hs_mask", "hs").unionByName(tag(self.fmin, "edge_mask", "fmin")).unionByName(tag(gained, "edge_mask", "gained")).unionByName(tag(lost, "edge_mask", "lost")).unionByName(tag(after, "edge_mask", "edge"))
        out = durable(hypergraph.updated(state, (1 << self.vertices) - 1, order, own_bit=False))
        self.hitting = durable(self.hitting.join(touched, "rhs", "left_anti").unionByName(out.filter("kind = 'hs'").select("rhs", F.col("mask").alias("hs_mask"))))
        self.fmin = durable(self.fmin.join(touched, "rhs", "left_anti").unionByName(out.filter("kind = 'fmin'").select("rhs", F.col("mask").alias("edge_mask"))))
        self.edges = after
