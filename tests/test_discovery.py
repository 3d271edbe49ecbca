"""The worked examples, and agreement of all methods with brute force and with one another."""

import itertools
import random

import pytest
from pyspark.sql import functions as F

from keytide.baselines.batch import METHODS, discover
from keytide.baselines.lattice_dynamic import LatticeDynamic
from keytide.operators import changes, differences, hypergraph, postings, transversal, validity
from keytide.plans.catalog import Catalog, audit, coded
from keytide.plans.engine import DynamicFdEngine, DynamicTransversals

SF = "/root/testdata/sf0.001"
# The example relation, its inserts.
R = [(1, 0, 0, 0, 0, 0), (2, 1, 1, 1, 0, 1), (3, 2, 2, 2, 1, 2), (4, 3, 0, 3, 0, 3), (5, 4, 2, 2, 2, 2)]
NEW = [(6, 5, 3, 3, 2, 2), (7, 6, 4, 4, 3, 1)]
COLS = "id long, A int, B int, C int, D int, E int"
CAT = Catalog(tuple("ABCDE"))


def m(word):
    return CAT.mask(list(word))


def rows_of(spark, rows):
    return coded(spark.createDataFrame(rows, COLS), CAT, "id")


def weights(df):
    return {r.diff_mask: int(r.weight) for r in df.collect()}


def sigma(df):
    return {(r.rhs, r.lhs_mask) for r in df.select("rhs", "lhs_mask").collect()}


def fds(text):
    return {("ABCDE".index(a), m(x)) for part in text.split() for x, rest in [part.split(">")] for a in rest}


def brute(table):
    """All minimal dependencies of plain rows without ids."""
    table = [*table]
    width = len(table[0]) if table else 0
    masks = {sum(1 << i for i in range(width) if a[i] != b[i]) for a, b in itertools.combinations(table, 2)}
    return {(a, h) for a in range(width) for h in transversal.enumerate_minimal([d & ~(1 << a) for d in masks if d >> a & 1], ((1 << width) - 1) & ~(1 << a))}


@pytest.mark.parametrize("strategy", [*differences.STRATEGIES])
def test_weighted_differences_of_the_example(spark, strategy):
    got = differences.weighted_differences(rows_of(spark, R), CAT, strategy)
    assert weights(got) == {m("AD"): 2, m("ACE"): 2, m("ABCE"): 4, m("ABCDE"): 12}
    assert differences.total_weight(got) == 20


def test_postings_of_the_example(spark):
    post = postings.build_postings(rows_of(spark, R), CAT)
    view = {(r.attr, tuple(r.rows)) for r in postings.clusters_view(post).collect()}
    assert {x for x in view if x[0] == 0} == {(0, (i,)) for i in range(1, 6)}
    assert {x for x in view if x[0] == 1} == {(1, (1, 4)), (1, (2,)), (1, (3, 5))}
    code = post.filter("attr = 1 AND row_id = 1").head().code
    assert {r.row_id for r in postings.cluster(post, 1, code).collect()} == {1, 4}
    after = postings.apply_postings(post, postings.build_postings(rows_of(spark, NEW), CAT), spark.createDataFrame([(1,)], "row_id long"))
    assert after.count() == 30 and after.filter("row_id = 1").isEmpty()


def test_edges_and_validity_of_the_example(spark):
    rows = rows_of(spark, R)
    w = differences.weighted_differences(rows, CAT)
    edges = {(r.rhs, r.edge_mask) for r in hypergraph.edges_all(w, CAT).collect()}
    assert {e for a, e in edges if a == 0} == {m("BCE"), m("CE"), m("D"), m("BCDE")}
    assert {r.edge_mask: int(r.weight) for r in hypergraph.edges_for(w, 4).collect()} == {m("ABC"): 4, m("AC"): 2, m("ABCD"): 12}
    low = {(r.rhs, r.edge_mask) for r in hypergraph.minimise(hypergraph.edges_all(w, CAT)).collect()}
    assert {e for a, e in low if a == 0} == {m("CE"), m("D")}
    assert low == {(r.rhs, r.edge_mask) for r in hypergraph.minimise_by_join(hypergraph.edges_all(w, CAT)).collect()}
    assert validity.is_valid(rows, 0, m("DE")) and not validity.is_valid(rows, 0, m("D")) and not validity.is_valid(rows, 0, 0)
    assert validity.is_minimal(rows, 0, m("DE"), CAT) and not validity.is_minimal(rows, 0, m("BDE"), CAT)


FULL = fds("A>BCDE C>BE E>BC CD>A DE>A")


def test_all_batch_methods_on_the_example(spark):
    for method in METHODS:
        assert sigma(discover(rows_of(spark, R), CAT, method)) == FULL == brute([r[1:] for r in R])


@pytest.mark.parametrize("order,probe", [("cancel_delete_first", "scan"), ("insert_first", "postings"), ("cancel_delete_first", "residual")])
def test_examples_of_changes(spark, order, probe):
    none, gone = spark.createDataFrame([], "row_id long"), lambda *ids: spark.createDataFrame([(i,) for i in ids], "row_id long")
    start = lambda: DynamicFdEngine.from_rows(rows_of(spark, R), CAT, order=order, probe=probe)
    e = start()
    assert sigma(e.sigma) == FULL
    e.apply(rows_of(spark, []), gone(1))
    assert weights(e.weights) == {m("AD"): 2, m("ABCE"): 2, m("ABCDE"): 8}
    assert sigma(e.sigma) == fds("A>BCDE B>CE C>BE E>BC BD>A CD>A DE>A")
    e.apply(rows_of(spark, []), gone(4, 99))
    assert weights(e.weights) == {m("AD"): 2, m("ABCDE"): 4}
    assert sigma(e.sigma) == fds("A>BCDE B>CE C>BE D>ABCE E>BC")
    e = start()
    r = e.apply(rows_of(spark, NEW), none)
    assert weights(e.weights) == {m("ABC"): 2, m("AD"): 2, m("ACE"): 2, m("ABCD"): 4, m("ABCE"): 4, m("ABDE"): 2, m("ABCDE"): 26}
    assert sigma(e.sigma) == fds("A>BCDE BC>E BE>C BDE>A CD>ABE CE>B")
    assert r.added + r.removed == len(FULL ^ sigma(e.sigma)) and r.n_ins == 2
    assert e.apply(rows_of(spark, NEW), none, batch_id=r.batch_id) is None


def random_rows(rng, n, width, values, start=0):
    return [(start + k, *(rng.randrange(values) for _ in range(width))) for k in range(n)]


def test_random_series_equals_brute_force(spark):
    """Twins, empty edges that come and go, repeated and absent ids, a table that empties and fills again."""
    rng = random.Random(4)
    names = tuple("PQRS")
    cat = Catalog(names)
    schema = "id long, " + ", ".join(f"{n} int" for n in names)
    code = lambda rows: coded(spark.createDataFrame(rows, schema), cat, "id")
    table = {r[0]: r[1:] for r in random_rows(rng, 8, 4, 3)}
    probes = ["scan", "postings", "residual"]
    e = DynamicFdEngine.from_rows(code([(k, *v) for k, v in table.items()]), cat, strategy="pairs")
    lattice = LatticeDynamic.bootstrap(e.rows, cat)
    for step in range(5):
        e.probe, e.order = probes[step % 3], ["cancel_delete_first", "insert_first"][step % 2]
        new = {r[0]: r[1:] for r in random_rows(rng, 3, 4, 3, start=10 * step + 100)}
        if step == 1:  # differs from a present row in one attribute only, and is its twin
            k, v = next(iter(table.items()))
            new |= {900: (*v[:3], 77), 901: v}
        dels = {900, 901, 5555} if step == 2 else {*table} if step == 3 else set(rng.sample(sorted(table), min(3, len(table))))
        both = {} if step in (1, 3) else {next(iter(new)): None}
        dels |= set(both)
        again = dict(list(table.items())[:1])
        gone = spark.createDataFrame([(i,) for i in dels], "row_id long")
        e.apply(code([(k, *v) for k, v in {**new, **again}.items()]), gone)
        lattice.apply(code([(k, *v) for k, v in new.items()]), gone)
        table = {k: v for k, v in {**table, **new}.items() if k not in dels}
        want = brute(table.values()) if table else {(a, 0) for a in range(4)}
        assert sigma(e.sigma) == want, step
        assert {*lattice.sigma} == want, step
        assert differences.total_weight(e.weights) == len(table) * (len(table) - 1)


def test_batch_methods_agree_on_given_tables(spark):
    for name, attrs in (("customer", ["c_nationkey", "c_acctbal", "c_mktsegment", "c_name"]), ("part", ["p_brand", "p_type", "p_size", "p_retailprice", "p_name"]), ("nation", ["n_nationkey", "n_name", "n_regionkey"])):
        df = spark.read.parquet(f"{SF}/{name}.parquet")
        cat = Catalog(tuple(attrs))
        rows = coded(df, cat).persist()
        want = brute({tuple(r) for r in df.select(*attrs).collect()})
        for method in METHODS:
            assert sigma(discover(rows, cat, method)) == want, (name, method)
        w = [weights(differences.weighted_differences(rows, cat, s)) for s in differences.STRATEGIES]
        assert all(x == w[0] for x in w)
        assert all(r.values == r.codes for r in audit(df, cat).collect())


def test_codes_follow_grouping_equality(spark):
    df = spark.createDataFrame([(1, 0.0, None, "a"), (2, -0.0, None, "a"), (3, float("nan"), "x", None), (4, float("nan"), "x", None)], "id long, f double, s string, t string")
    cat = Catalog(("f", "s", "t"))
    codes = {r.row_id: r[1:] for r in coded(df, cat, "id").collect()}
    assert codes[1] == codes[2] and codes[3] == codes[4] and codes[1][0] != codes[3][0]
    apart = {r.row_id: r[1:] for r in coded(df, cat, "id", nulls="distinct").collect()}
    assert apart[1][1] != apart[2][1]
    assert coded(df, cat).select("row_id").distinct().count() == 4


def test_change_feeds(spark):
    old = spark.createDataFrame([(1, "a"), (2, "b"), (3, "c")], "k long, v string")
    new = spark.createDataFrame([(1, "a"), (2, "B"), (4, "d")], "k long, v string")
    got = {(r.op, r.k, r.v) for r in changes.changes_from_upserts(old, new, "k").collect()}
    assert got == {("D", 2, "b"), ("D", 3, "c"), ("I", 2, "B"), ("I", 4, "d")}


def test_transversals_of_several_graphs(spark):
    edges = spark.createDataFrame([(1, 3), (1, 6), (2, 1), (2, 4)], "rhs long, edge_mask long")
    t = DynamicTransversals.build(edges, spark.createDataFrame([(1,), (2,), (3,)], "rhs long"), 4)
    pairs = lambda: {(r.rhs, r.hs_mask) for r in t.hitting.collect()}
    assert pairs() == {(1, 2), (1, 5), (2, 5), (3, 0)}
    t.update(spark.createDataFrame([(1, 8), (3, 2), (3, 2)], "rhs long, edge_mask long"), spark.createDataFrame([(2, 1), (2, 2)], "rhs long, edge_mask long"))
    assert pairs() == {(1, 10), (1, 13), (2, 4), (3, 2)}


def test_state_is_saved_and_read_again(spark, tmp_path):
    e = DynamicFdEngine.from_rows(rows_of(spark, R), CAT)
    e.apply(rows_of(spark, NEW[:1]), spark.createDataFrame([], "row_id long"), batch_id=7)
    e.save(str(tmp_path))
    again = DynamicFdEngine.load(spark, str(tmp_path))
    assert again.apply(rows_of(spark, NEW), spark.createDataFrame([], "row_id long"), batch_id=7) is None
    again.apply(rows_of(spark, NEW[1:]), spark.createDataFrame([], "row_id long"), batch_id=8)
    assert sigma(again.sigma) == brute([r[1:] for r in R + NEW])
    assert again.sizes()["rows"] == 7 and again.sizes()["d_r"] == 7
