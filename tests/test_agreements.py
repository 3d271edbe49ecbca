"""Counted classes, blocks of hot clusters, and groups, against every pair compared one by one."""

import random
from collections import Counter

import numpy as np
import pytest

from keytide.operators import agreements, differences
from keytide.plans.catalog import Catalog
from keytide.sources.frames import star


def brute(left, right, width):
    out = {}
    for i, x in enumerate(left):
        for y in left[:i] if right is None else right:
            mask = sum(1 << j for j in range(width) if x[j] != y[j])
            out[mask] = out.get(mask, 0) + 2
    return out


def got(df):
    return {r.diff_mask: int(r.weight) for r in df.collect()}


@pytest.mark.parametrize("values,block,numbered", [((2, 3, 4, 30, 1), 8, 1 << 15), ((2, 2, 3, 3, 4, 2, 2, 9, 50), 5, 4)])
def test_hot_clusters_in_blocks_and_unnumbered_values_lose_no_pair(spark, monkeypatch, values, block, numbered):
    monkeypatch.setattr(agreements, "BLOCK", block)
    monkeypatch.setattr(agreements, "NUMBERED", numbered)
    rng, width = random.Random(len(values)), len(values)
    rows = [tuple(rng.randrange(v) * 7919 - 3 for v in values) for _ in range(60)] + [(10**6 + k,) * width for k in range(3)]
    rows += rows[:5]
    catalog = Catalog(tuple("ABCDEFGHI"[:width]))
    frame = lambda rs, start=0: spark.createDataFrame([(start + k, *r) for k, r in enumerate(rs)], "row_id long, " + ", ".join(f"{c} long" for c in catalog.codes))
    for strategy in differences.STRATEGIES:
        assert got(differences.weighted_differences(frame(rows), catalog, strategy)) == brute(rows, None, width), strategy
    left, right = rows[:20], rows[20:]
    for probe in differences.PROBES:
        assert got(differences.pair_weights(frame(left), frame(right, 1000), catalog, probe, -2)) == {k: -w for k, w in brute(left, right, width).items()}, probe
        assert got(differences.pair_weights(frame([]), frame(right), catalog, probe, 2)) == {}


def test_copies_and_keys_do_not_multiply_the_pairs(spark):
    """400,000 rows, whose 80 billion pairs no strategy may walk through: a key, and 20 rows repeated."""
    rows = spark.range(400_000).selectExpr("id AS row_id", "id AS c0", "id % 4 AS c1", "id % 5 AS c2")
    catalog = Catalog(("K", "A", "B"))
    assert agreements.classes(rows, None, catalog).frame.count() == 20
    n = 400_000
    want = {1: n * (n // 20 - 1), 5: n * (n // 4 - n // 20), 3: n * (n // 5 - n // 20), 7: n * (n - n // 4 - n // 5 + n // 20)}
    for strategy in differences.STRATEGIES:
        assert got(differences.weighted_differences(rows, catalog, strategy)) == want, strategy


def test_pairs_of_many_distinct_rows_are_not_walked_through(spark, monkeypatch):
    """60,000 distinct rows, whose 1.8 billion pairs are compared with groups of rows at once."""
    met = differences.met_pairs
    monkeypatch.setattr(differences, "met_pairs", lambda of, posts: met(of, [*posts]))  # posts are None for all pairs
    n, values = 60_000, (300, 301, 7)
    rows = spark.range(n).selectExpr("id AS row_id", "id AS c0", *(f"id % {v} AS c{i + 1}" for i, v in enumerate(values)))
    catalog = Catalog(tuple("KABC"))
    plain = [tuple(k % v for v in values) for k in range(n)]
    same = {x: sum(c * c for c in Counter(tuple(r[i] for i in range(3) if x >> i & 1) for r in plain).values()) - n for x in range(8)}
    exact = {x: sum((-1) ** (y ^ x).bit_count() * w for y, w in same.items() if y & x == x) for x in same}
    want = {1 | (7 & ~x) << 1: w for x, w in exact.items() if w}
    assert got(differences.weighted_differences(rows, catalog, "pairs")) == want
    probed = differences.pair_weights(rows.filter("row_id < 40000"), rows.filter("row_id >= 40000"), catalog, "scan", 2)
    assert differences.total_weight(probed) == 2 * 40_000 * 20_000


@pytest.mark.parametrize("rows,wide", [(300, [20, 3, 2, 2]), (2000, [5, 4, 3, 3, 2]), (50, [60, 2, 2]), (500, [400, 2, 3, 2]), (1, [2, 2])])
def test_merged_rows_are_counted_in_every_group(rows, wide):
    rng = np.random.default_rng(rows)
    cols = [rng.integers(0, w, rows) for w in wide]
    for l, r in ((rng.integers(-1, 3, rows), rng.integers(0, 4, rows)), (np.ones(rows, np.int64), np.ones(rows, np.int64))):
        out = {}
        agreements.gathered(cols, wide, l, r, 1, out)
        for x in range(1 << (len(wide) - 1)):
            groups = {}
            for k in range(rows):
                sums = groups.setdefault((cols[0][k], *(c[k] for b, c in enumerate(cols[1:]) if x >> b & 1)), [0, 0])
                sums[0], sums[1] = sums[0] + l[k], sums[1] + r[k]
            assert out[x << 2 | 2] == sum(a * b for a, b in groups.values())


def test_coarse_dates_of_long_tables_are_not_met_pair_by_pair():
    """36,000,000 rows of the join, and a sixth of them: 13 attributes of few values, two of them dates."""
    for n in (36_000_000, 6_000_000):
        values = [n // 4, 7, 50, 11, 9, 3, 2, n // 40, 3, 2405, 5, 25, 5, n // 600, 25, 2499]
        assert {9, 15} <= {*differences.coarse_attributes([differences.Profile(v, n * n // v) for v in values], n)}


def test_sixteen_attributes_of_the_join_equal_all_pairs(spark):
    frame = star(16, 12)
    rows = frame.rows(spark, "/root/testdata/sf0.001")
    plain = [tuple(r[1:]) for r in rows.collect()]
    assert got(agreements_of(rows, frame)) == brute(plain, None, 16)


def agreements_of(rows, frame):
    """Dates met, the rest by groups, whatever a small table would choose."""
    coarse = [i for i, n in enumerate(frame.attributes) if n not in ("l_orderkey", "o_custkey", "l_suppkey", "l_shipdate", "o_orderdate")]
    return differences.by_residual(rows, frame.catalog, coarse)


@pytest.mark.parametrize("block", [6, 1 << 13])
def test_a_change_is_counted_in_one_pass_without_pairs_of_kept_rows(spark, monkeypatch, block):
    monkeypatch.setattr(agreements, "BLOCK", block)
    seen = []
    add = agreements.Tally.add
    monkeypatch.setattr(agreements.Tally, "add", lambda self, masks, weights: (seen.append(len(masks)), add(self, masks, weights))[1])
    rng, values = random.Random(5), (2, 3, 4, 30)
    before = [tuple(rng.randrange(v) for v in values) for _ in range(50)]
    kept, gone, new = before[:40], before[40:], before[38:44] + [tuple(rng.randrange(v) for v in values) for _ in range(6)]
    catalog = Catalog(tuple("ABCD"))
    marked = spark.createDataFrame([(*x, l, r) for part, l, r in ((kept, 0, 2), (gone, -1, 1), (new, 1, 1)) for x in part], ", ".join(f"{c} long" for c in catalog.codes) + ", l long, r long")
    was, now = brute(before, None, 4), brute(kept + new, None, 4)
    want = {m: now.get(m, 0) - was.get(m, 0) for m in {*was, *now} if now.get(m, 0) != was.get(m, 0)}
    for probe in differences.PROBES:
        assert got(differences.change_weights(agreements.numbered(marked, catalog), probe)) == want, probe
    # one row goes: it meets the others, which do not meet one another
    tally = agreements.Tally(8, False)
    n = agreements.SHIFTED + 16
    agreements.compare_within(np.zeros((n, 8), np.int32), np.array([-1] + [0] * (n - 1)), np.array([1] + [2] * (n - 1)), np.array([n]), tally)
    assert sum(seen) == n - 1 and tally.result() == {255: -2 * (n - 1)}


@pytest.mark.parametrize("strategy", ["pairs", "postings", "residual"])
def test_what_makes_the_rows_runs_once(spark, strategy):
    made = spark.sparkContext.accumulator(0)

    def counted(batches):
        for b in batches:
            made.add(b.num_rows)
            yield b

    catalog = Catalog(("a", "b", "c"))
    plain = spark.range(600).selectExpr("id AS row_id", "id DIV 2 AS c0", "id % 40 AS c1", "id % 3 AS c2")
    rows = plain.mapInArrow(counted, plain.schema)
    found = got(differences.weighted_differences(rows, catalog, strategy))
    assert made.value == 600
    want = Counter(sum((x // 2 != y // 2, 2 * (x % 40 != y % 40), 4 * (x % 3 != y % 3))) for x in range(600) for y in range(600) if x != y)
    assert found == want
