"""Reasoning, SQL face, sources, streaming and workloads."""

import itertools

import duckdb
from pyspark.sql import functions as F

from keytide.functions import sqlface
from keytide.functions.ship import ship
from keytide.operators import differences, reasoning, validity
from keytide.plans import oracles, queries, workloads
from keytide.plans.catalog import Catalog, coded
from keytide.plans.engine import DynamicFdEngine
from keytide.sources import io
from keytide.sources.frames import DEAL, DEAL2, FRAMES, RATIOS, Split, embedding, in_longs, star
from keytide.streaming import live

SF = "/root/testdata/sf0.001"


def test_reasoning_equals_brute_force():
    deps = [(1, 0b1), (2, 0b10), (3, 0b1100), (4, 0b1000), (0, 0b10000)]

    def brute(mask):
        return max((m for m in range(32) if m & mask == mask and all(m >> a & 1 or lhs & m != lhs for a, lhs in deps)), key=lambda m: -m.bit_count())

    for mask in range(32):
        assert reasoning.closure(mask, deps) == brute(mask)
    keys = [m for m in range(32) if brute(m) == 31 and not any(brute(m & ~(1 << b)) == 31 for b in range(5) if m >> b & 1)]
    assert reasoning.candidate_keys(deps, 5) == sorted(keys)
    more = [*deps, (2, 0b1), (4, 0b1001)]
    assert reasoning.equivalent(more, reasoning.reduced_cover(more)) and len(reasoning.reduced_cover(more)) <= len(deps)
    assert reasoning.implied((2, 0b1), deps) and not reasoning.implied((0, 0b1000000), deps)
    cat = Catalog(tuple("abcde"))
    assert reasoning.needed_columns(["a", "b", "c", "d"], deps, cat) == ["a", "d"]
    assert (4, 0b1000) in reasoning.normal_form_breaches([(4, 0b1000)], 5)


def test_sql_face(spark):
    sqlface.register(spark)
    assert [r[0] for r in spark.sql("SELECT * FROM iter_bits(22)").collect()] == [1, 2, 4]
    assert sorted(r[0] for r in spark.sql("SELECT * FROM iter_subsets(5)").collect()) == [0, 1, 4, 5]
    assert spark.sql("SELECT mask_subset(5, 7), mask_subset(8, 7), mask_size(7)").head()[:] == (True, False, 3)
    ship(spark)
    assert spark.sql("SELECT minimal_masks(m) AS x FROM VALUES (7L), (3L), (4L) t(m)").head().x == [4, 3]
    spark.createDataFrame([(1, "x", 5), (2, "x", 5), (3, "y", 5)], "k int, v string, w int").createOrReplaceTempView("small")
    got = {(r.rhs_name, tuple(r.lhs_names)) for r in sqlface.discover_view(spark, "small", "small_deps").collect()}
    assert got == {("v", ("k",)), ("w", ())} and spark.table("small_deps").count() == 2


def test_formats_and_exports(spark, tmp_path):
    df = spark.read.parquet(f"{SF}/nation.parquet")
    for kind in io.FORMATS:
        df.write.option("header", True).format(kind).save(f"{tmp_path}/{kind}")
        back = io.read(spark, f"{tmp_path}/{kind}", kind, df.schema, ["n_name"], "n_regionkey = 1")
        assert back.count() == df.filter("n_regionkey = 1").count() and back.columns == ["n_name"]
    sigma = DynamicFdEngine.bootstrap(df, df.columns, "n_nationkey").sigma
    io.write_sigma(sigma, f"{tmp_path}/s")
    io.write_sigma(sigma, f"{tmp_path}/t", "json")
    assert spark.read.parquet(f"{tmp_path}/s").count() == spark.read.json(f"{tmp_path}/t").count() == sigma.count()


def test_violations_and_repair(spark):
    df = spark.createDataFrame([("a", 1), ("a", 1), ("a", 2), ("b", 3), ("c", None), ("c", 4)], "x string, y int")
    bad = {r.x: (r.n_values, r.n_rows) for r in validity.violations(df, ["x"], "y").collect()}
    assert bad == {"a": (2, 3), "c": (2, 2)}
    assert validity.removal_count(df, ["x"], "y").head()[:] == (6, 2)
    assert {r.x: r.repaired for r in validity.majority_repair(df, ["x"], "y").collect()}["a"] == 1


def test_stream_with_deletes_before_inserts_and_repeats(spark, tmp_path):
    names = ("id", "a", "b")
    cat = Catalog(names)
    schema = "id long, a int, b int, op string"
    parts = [[(1, 1, 1, "I"), (2, 1, 1, "I"), (9, 5, 5, "D")], [(3, 1, 2, "I"), (2, 1, 1, "D")], [(9, 1, 7, "I"), (3, 1, 2, "I"), (4, 2, 2, "I")]]
    for k, rows in enumerate(parts):
        spark.createDataFrame(rows, schema).coalesce(1).write.mode("append").parquet(f"{tmp_path}/feed{k}")
    empty = coded(spark.createDataFrame([], schema), cat, "id")
    engine = DynamicFdEngine.from_rows(empty, cat, "pairs")
    for k in range(3):
        feed = spark.readStream.schema(schema).parquet(f"{tmp_path}/feed{k}")
        engine.reports.clear()
        live.maintain(feed, engine, "id", f"{tmp_path}/at{k}", folder=f"{tmp_path}/state").awaitTermination()
        engine = DynamicFdEngine.load(spark, f"{tmp_path}/state")  # as after a restart
    assert {r.row_id for r in engine.rows.collect()} == {1, 3, 4}  # 9 went before it came
    assert engine.waiting.isEmpty()
    fresh = DynamicFdEngine.from_rows(engine.rows, cat, "pairs")
    pick = lambda e: {(r.rhs, r.lhs_mask) for r in e.sigma.collect()}
    assert pick(engine) == pick(fresh)
    assert pick(DynamicFdEngine.load(spark, f"{tmp_path}/state")) == pick(fresh)


def test_splits_reach_their_shares(spark):
    f = FRAMES["part6"]
    n = {w: f.rows(spark, "/root/testdata/sf0.01", w).count() for w in (RATIOS[20].start, RATIOS[20].inserted, RATIOS[20].deleted, RATIOS[20].after)}
    start, ins, dels, after = n.values()
    assert after == start + ins - dels and 0.15 < (ins + dels) / start < 0.25
    assert Split.of(0.3, 1 / 3).ins == 160


def test_methods_agree_on_the_joined_star(spark):
    out = workloads.dynamic_against_batch(spark, SF, [star(9, 60)], {20: RATIOS[20]}, ("rowbased", "hybrid", "levelwise")).collect()
    assert all(r.rowbased_agrees and r.hybrid_agrees and r.levelwise_agrees and r.lattice_agrees for r in out)


def test_upkeep_saves_work(spark):
    rows = workloads.upkeep_against_enumeration(spark, SF, (0.1, 0.6)).collect()
    assert all(r.agrees for r in rows)
    small = next(r for r in rows if r.kind == "absorb" and r.ratio == 0.1)
    assert small.upkeep_nodes < small.scratch_nodes


def test_product_of_masks_has_all_subsets():
    assert sorted(x for (x,) in sqlface.IterSubsets().eval(0b1011)) == sorted(sum(c) for n in range(4) for c in itertools.combinations((1, 2, 8), n))


def test_long_frames_are_whole_tables(spark):
    lines = spark.read.parquet(f"{SF}/lineitem.parquet").count()
    for f in (FRAMES["li11"], FRAMES["star16"], star(8), star(12)):
        assert f.read(spark, SF).count() == lines
    assert embedding(10).read(spark, SF).count() == spark.read.parquet(f"{SF}/embeddings.parquet").count()


def test_long_lines_equal_their_sql(spark):
    con = duckdb.connect()
    con.execute(f"CREATE VIEW lineitem AS SELECT * FROM '{SF}/lineitem.parquet'")
    got = {(r.rhs, r.lhs_mask) for r in queries.QUERIES["sigma_li11"](spark, SF).collect()}
    assert got == {r[:2] for r in con.execute(oracles.sigma(FRAMES["li11"])).fetchall()}


def test_lines_with_long_keys_are_dealt_without_overflow(spark, tmp_path):
    """Keys of ten times the given orders: their product with the dealing's factor is beyond a long."""
    li = FRAMES["li11"]
    lines = spark.read.parquet(f"{SF}/lineitem.parquet").limit(500)
    lines.withColumn("l_orderkey", F.col("l_orderkey") + 9_000_000).write.parquet(f"{tmp_path}/lineitem.parquet")
    keys = [(((o * 31 + p) * 31 + s) * 7 + n) for o, p, s, n in spark.read.parquet(f"{tmp_path}/lineitem.parquet").select("l_orderkey", "l_partkey", "l_suppkey", "l_linenumber").collect()]
    assert max(keys) * 2654435761 >= 1 << 63
    deal = [k * 2654435761 % 4294967296 % 1000 for k in keys]
    split = RATIOS[10]
    assert li.rows(spark, str(tmp_path), split.start).count() == sum(d < 800 for d in deal)
    assert li.rows(spark, str(tmp_path), split.inserted).count() == sum(800 <= d < 853 for d in deal)


def test_batch_beside_the_engine_walks_through_no_pairs(spark, monkeypatch):
    asked = []
    ways = {k: lambda *a, k=k, way=way: (asked.append(k), way(*a))[1] for k, way in differences.STRATEGIES.items()}
    monkeypatch.setattr(differences, "STRATEGIES", ways)
    [row] = workloads.measured(spark, SF, [("ratio", 0.2, star(8, 60), Split.of(0.2, 0.5))]).collect()
    assert row.agrees and asked == ["residual", "residual"]


def test_rows_are_dealt_in_longs_as_by_whole_numbers(spark):
    keys = [0, 1, -1, 65535, -65536, -70000, 2**31, 2**32 - 1, 2**32, 2**33 + 5, 6 * 10**10 + 12345, 2**62, 2**63 - 1, -(2**63), *range(1000, 9000, 7)]

    def dealt(product, mod):  # a remainder has the sign of what is divided
        return abs(product) % mod % 1000 * (1 if product >= 0 else -1)

    got = spark.createDataFrame([(k,) for k in keys], "_split long").select("_split", F.expr(in_longs(DEAL)).alias("a"), F.expr(in_longs(DEAL2)).alias("b"))
    assert all((r.a, r.b) == (dealt(r._split * 2654435761, 2**32), dealt(r._split * 40503 + 12345, 2**16)) for r in got.collect())
    split = RATIOS[30]
    assert all("_split >= 0" in in_longs(w) for w in (split.start, split.inserted, split.deleted, split.after))
