"""Operators over the whole corpus, against brute force on small tables."""

import collections
import itertools
import math
import random
import re
import tracemalloc

import numpy as np
from keytide import _tokenizer_assets
import pyarrow as pa
import pyarrow.compute as pc
import pytest
import sentencepiece
from hypothesis import given, settings
from hypothesis import strategies as st
from pyspark.sql import functions as F

import corpus_pipeline
from keytide.llm import common, components, lines, mixing, neardup, pieces, topk

SF = "/root/testdata/sf0.001"
WORDS = re.compile(r"[^\x20\x09-\x0D]+")
DOCS = "doc_id long, text string, source string, size int"


def rows_of(spark, rows, schema=DOCS):
    return spark.createDataFrame(rows, schema)


# mixing


def levels(sizes, cap=3):
    """Targets by giving out the total again and again."""
    w = {s: k % 3 + 1 for k, s in enumerate(sorted(sizes, key=lambda s: (s is None, s or "")))}
    total, goal = sum(sizes.values()), {s: 0.0 for s in sizes}
    open_ = set(sizes)
    for _ in range(len(sizes) + 1):
        left = total - sum(goal[s] for s in sizes if s not in open_)
        share = {s: left * w[s] / sum(w[x] for x in open_) for s in open_}
        full = {s for s in open_ if share[s] > cap * sizes[s]}
        goal |= {s: float(cap * sizes[s]) for s in full} | {s: share[s] for s in open_ - full}
        open_ -= full
        if not full:
            break
    return goal


def test_mix_meets_targets_and_repeats(spark):
    rng = random.Random(5)
    rows = [(i, " ".join(["w"] * rng.choice([0, 3, 9, 40, 41, 300])), rng.choice(["a", "a", "a", "a", "b", "c", None, "é"]), 0) for i in range(900)]
    rows += [(7, "same row twice", "b", 0)] * 3 + [(None, None, "c", 0), (None, "", None, 0)]
    docs = rows_of(spark, rows)
    got = mixing.mixed(docs, buckets=4).collect()
    sizes = collections.Counter()
    for _, t, s, _ in rows:
        sizes[s] += len((t or "").split())
    goal, taken = levels(sizes), collections.Counter()
    for r in got:
        assert r.mix_size == len((r.text or "").split()) and r.mix_source_size == sizes[r.source] and 0 <= r.mix_copies <= 3
        assert math.isclose(r.mix_target, goal[r.source], rel_tol=1e-9)
        taken[r.source] += r.mix_copies * r.mix_size
    assert len(got) == len(rows) and all(abs(taken[s] - goal[s]) <= 300 for s in goal)
    key = lambda rs: sorted(map(str, rs))
    assert key(got) == key(mixing.mixed(docs.repartition(5), buckets=4).collect())
    out = mixing.mix(docs, buckets=4)
    assert out.columns == docs.columns and out.count() == sum(r.mix_copies for r in got)
    assert mixing.mix(rows_of(spark, [])).count() == 0
    assert [r.mix_copies for r in mixing.mixed(rows_of(spark, [(1, None, "a", 0)])).collect()] == [0]


def test_mix_ranks_rows_without_their_texts(spark):
    rng = random.Random(6)
    rows = [(i, " ".join(["w"] * rng.choice([0, 3, 40])), rng.choice(["a", "b", "b", None]), 0) for i in range(300)]
    plan = mixing.mix(rows_of(spark, rows))._jdf.queryExecution().optimizedPlan().toString()
    assert "Window" not in plan and "row_number" not in plan
    rows += [(7, "same row many times", "a", 0)] * 41 + [(None, "without an id", None, 0)] * 5 + [(8, None, "b", 0)] * 3
    docs = rows_of(spark, rows)
    want = collections.Counter()
    for r in mixing.mixed(docs).collect():
        want[r.doc_id, r.text, r.source, r.size] += r.mix_copies
    assert collections.Counter(map(tuple, mixing.mix(docs).collect())) == +want


# line dedup


def test_line_dedup_equals_brute_force(spark):
    rng = random.Random(3)
    pool = [f"served page {k} of the site to reader number {rng.randint(0, 99)} in {rng.randint(1, 9)} ms today ok" for k in range(6)] + ["all rights reserved by us now", "next", "a b c d e f g h i j k l m n o p", "a b c d e X g h i j k l m n o p", ""]
    rows = [(i, "\n".join(rng.choice(pool) if rng.random() < 0.5 else f"own {i} {k} zz{rng.random()}" for k in range(rng.randint(1, 6))), "s", 1) for i in range(120)]
    rows += [(3, rows[3][1], "s", 1), (500, None, "s", 1), (501, "", "s", 1), (None, pool[0] + "\n" + pool[8], "s", 1)]
    rows += [(7, "next\n" + pool[2] + "\nmore of it"), (8, pool[7]), (None, "another text without id\n" + pool[6])]
    rows = [r if len(r) == 4 else (*r, "s", 1) for r in rows]
    row_keys = {r.i: r.h for r in spark.createDataFrame([(k, lines.NO_ID if r[0] is None else r[0], r[1]) for k, r in enumerate(rows)], "i int, d long, t string").select("i", F.xxhash64("d", "t").alias("h")).collect()}
    seen, drop = collections.defaultdict(set), set()
    for k, (i, text, *_) in enumerate(rows):
        for p, line in enumerate((text or "").split("\n")):
            words = ["#" if any(c in "0123456789" for c in w) else w for w in line.split()]
            at, n = (lines.NO_ID if i is None else i, row_keys[k], p), len(words)
            if words:
                seen[n, tuple(words), "whole", 20 if n < 5 else 2].add(at)
            if n >= 3 + 8:
                edges = [3 + (n - 3) * q // 4 for q in range(5)]
                for q in range(4):
                    seen[n, tuple(words[: edges[q]]), tuple(words[edges[q + 1] :]), q, 3 if n < 50 else 2].add(at)
    for key, entries in seen.items():
        if len({i for i, *_ in entries}) >= key[-1]:
            drop |= {x[1:] for x in entries if x != min(entries)}
    docs = rows_of(spark, rows)
    got = lines.cleaned(docs).collect()
    want = collections.Counter((i, None if t is None else "\n".join(x for p, x in enumerate(t.split("\n")) if (row_keys[k], p) not in drop)) for k, (i, t, *_) in enumerate(rows))
    assert collections.Counter((r.doc_id, r.text) for r in got) == want and drop
    out = lines.deduplicated(docs)
    assert out.columns == docs.columns and out.filter("doc_id >= 500").count() == 2
    assert lines.deduplicated(rows_of(spark, [])).count() == 0


def test_line_templates_generalise_fields():
    a, b = lines.parsed(b"user 17 logged in from 10.0.0.1".split()), lines.parsed(b"user 99 logged in from 8.8.8.8".split())
    assert a[:2] == b[:2] and a[:2] != lines.parsed(b"user 17 logged in from home".split())[:2]


@given(st.lists(st.one_of(st.text(alphabet="ab1é \t\n\x0b\x1c\xa0", max_size=40), st.sampled_from(["x" * 70_000, "x" * 69_999 + "7", " " * 70_000, "", "\n\n"])), max_size=5))
@settings(deadline=None, max_examples=150)
def test_words_hashed_together_are_those_of_each_line(texts):
    data = "\n".join(texts).encode()
    words = data.split()
    starts, got = lines.word_hashes(lines.np.frombuffer(data, lines.np.uint8))
    assert [data[a : a + len(w)] for a, w in zip(starts, words)] == words and len(got) == len(words)
    assert [h & 1 for h in got.tolist()] == [any(48 <= b < 58 for b in w) for w in words]
    alone = {w: lines.word_hashes(lines.np.frombuffer(w, lines.np.uint8))[1].item() for w in words}
    assert got.tolist() == [alone[w] for w in words] and len({*alone.values()}) == len(alone)


def test_lines_parsed_together_stand_where_they_stood(spark, monkeypatch):
    monkeypatch.setattr(lines, "TOGETHER", 200)
    rng, n = random.Random(12), lines.PASSAGE
    line = lambda: " ".join(f"{rng.choice('abc')}{rng.choice(['', '7'])}" for _ in range(rng.choice([0, 1, 3, 10, 11, n - 1, n, n + 9])))
    rows = [(k, rng.choice([None, "", "\n", "\n".join(line() for _ in range(rng.randint(1, 5)))])) for k in range(60)]
    got = {(r.id, r.place): r for r in lines.lines_of(rows_of(spark, rows, "doc_id long, text string"), "doc_id", "text").collect()}
    want = {(k, p): x.split() for k, t in rows for p, x in enumerate((t or "").split("\n")) if x.split()}
    assert got.keys() == want.keys()
    for at, words in want.items():
        r = got[at]
        assert (r.leaf, r.whole, r.segments, r.tokens) == lines.parsed([w.encode() for w in words])
        assert len(r.ats) == len(r.keys) and bool(r.keys) == (len(words) >= n) and all(0 <= a <= len(words) - lines.GRAM for a in r.ats)


def test_no_row_loses_lines_for_another_with_its_id(spark):
    shared = "a footer that stands in two documents"
    rows = [(1, f"one\n{shared}"), (2, f"two\n{shared}"), (2, "three\nits own line that stands nowhere else"), (None, f"four\n{shared}"), (None, "five\nanother line that stands nowhere else")]
    got = {r.text for r in lines.cleaned(rows_of(spark, rows, "doc_id long, text string")).collect()}
    assert got == {f"one\n{shared}", "two", "three\nits own line that stands nowhere else", "four", "five\nanother line that stands nowhere else"}


def test_lines_recur_in_two_distinct_documents(spark):
    twice, alike = "a footer that stands in two documents", "one two three four five six seven eight nine ten eleven"
    rows = [(1, f"{twice}\nfirst"), (2, f"{twice}\nsecond"), (3, f"{alike} x\n{alike} y\nthird"), (4, f"{alike} z\nfourth")]
    got = {r.doc_id: r.text for r in lines.cleaned(rows_of(spark, rows, "doc_id long, text string")).collect()}
    assert got == {1: f"{twice}\nfirst", 2: "second", 3: rows[2][1], 4: rows[3][1]}  # three variants in two documents are no three documents


def test_passages_inside_lines_equal_brute_force(spark):
    rng, n = random.Random(8), lines.PASSAGE
    word = lambda: f"w{rng.randint(0, 10**6)}"
    pool = [[word() for _ in range(k)] for k in (n - 1, n, n + 10, 3 * n)] + [["again"] * (2 * n + 7)]
    rows = [(i, "\n".join(" ".join([word() for _ in range(rng.randint(1, 40))] + rng.choice(pool) + [word() for _ in range(rng.randint(0, 30))]) for _ in range(3))) for i in range(12)]
    rows += [(20, " ".join(pool[3])), (21, " ".join(pool[3][:60] + ["inserted"] + pool[3][60:])), (None, " ".join(pool[2] + pool[1])), (30, None), (31, "short")]
    of = lambda i: lines.NO_ID if i is None else i
    seen = collections.defaultdict(list)
    for i, t in rows:
        for p, line in enumerate((t or "").split("\n")):
            words = line.split()
            for a in range(len(words) - n + 1):
                seen[tuple(words[a : a + n])].append((of(i), p, a))
    cut = collections.defaultdict(set)
    for at in seen.values():
        if len({i for i, *_ in at}) > 1:
            first = min(at)
            for i, p, a in at:
                if (i, p) != first[:2] or a - first[2] >= n:
                    cut[i, p] |= {*range(a, a + n)}
    got = {of(r.doc_id): r for r in lines.cleaned(rows_of(spark, rows, "doc_id long, text string"), min_docs=99, short_docs=99, whole_docs=99).collect()}
    assert cut
    for i, t in rows:
        kept = [[w for a, w in enumerate(line.split()) if a not in cut[of(i), p]] for p, line in enumerate((t or "").split("\n"))]
        want = [" ".join(k) for k, line in zip(kept, (t or "").split("\n")) if k or not line.split()]
        assert (got[of(i)].text or "") == "\n".join(want), i
        assert got[of(i)].lines_dropped == len(kept) - len(want)


def test_rows_sharing_an_id_lose_only_their_own_passages(spark):
    passage, other = " ".join(f"p{k}" for k in range(55)), " ".join(f"q{k}" for k in range(70))
    rows = [(1, "x " + passage), (2, "one two " + passage), (2, other)]
    out = lines.deduplicated(rows_of(spark, rows, "doc_id long, text string")).collect()
    assert sorted(r.text for r in out) == sorted(["x " + passage, "one two", other])


def test_rests_of_copies_go_at_a_given_share(spark):
    passage, other = " ".join(f"p{k}" for k in range(60)), " ".join(f"r{k}" for k in range(30))
    rows = [(1, passage), (2, "a b c " + passage), (3, other + " " + passage), (4, passage), (5, ""), (6, None), (7, " \n"), (8, "short\n" + other[:20])]
    docs = rows_of(spark, rows, "doc_id long, text string")
    ids = lambda **o: sorted(r.doc_id for r in lines.deduplicated(docs, **o).collect())
    assert ids() == [1, 2, 3, 5, 6, 7, 8] and ids(least_left=lines.LEAST_LEFT) == [1, 3, 5, 6, 7, 8]


# near duplicates


def test_rows_sharing_an_id_are_deduplicated_by_row(spark):
    a, b = " ".join(f"a{k}" for k in range(40)), " ".join(f"b{k}" for k in range(40))
    rows = [(3, a), (5, a), (5, b), (5, b), (None, a), (7, None), (8, "")]
    out = neardup.deduplicated(rows_of(spark, rows, "doc_id long, text string")).collect()
    assert sorted(map(tuple, out), key=str) == sorted([(3, a), (5, b), (7, None), (8, "")], key=str)


def test_blocks_of_a_hot_lead_are_dealt_apart(spark):
    stars = spark.createDataFrame([(1, k, 9, True, b"", b"") for k in range(2, 5)], "lead long, key long, size long, linked boolean, missing binary, extra binary")
    plan = neardup.across_components(stars, None)._jdf.queryExecution().executedPlan().toString().split("FlatMapGroupsInPandas")[1]
    assert re.search(r"hashpartitioning\(lead\S*, i\S*, j", plan.split("Exchange")[1])


# SentencePiece

PATH = _tokenizer_assets.path("piece_bpe_32k.model")


def test_pieces_equal_the_library_and_round_trip(spark):
    sp = sentencepiece.SentencePieceProcessor(model_file=PATH)
    odd = ["", None, "  two  blanks ", "a" * 200, "日本① é\n\n\tx", "in▁the", "the " * 900, "x" * 61 + " " + "y" * 60]
    texts = [r.text for r in spark.read.parquet(f"{SF}/documents.parquet").limit(60).collect()] + odd
    docs = rows_of(spark, [(i % 50, t, "s", i) for i, t in enumerate(texts)])
    out = pieces.encoded(docs, PATH, check="same").withColumn("back", pieces.decoded(F.col("piece_ids"), pieces.model_at(PATH))).collect()
    assert len(out) == len(texts)
    for r in out:
        t = texts[r.size]
        assert r.text == t and r.piece_ids == (None if t is None else sp.encode(t))
        assert r.back == (None if t is None else t.replace("▁", " ")) and r.same == (t is None or "▁" not in t)
    assert pieces.encoded(rows_of(spark, []), PATH).count() == 0


def test_a_worker_gives_back_what_a_block_took():
    def anon():
        with open("/proc/self/smaps_rollup") as f:
            return next(int(x.split()[1]) for x in f if x.startswith("Pss_Anon")) / 1024

    model, rng = pieces.model_at(PATH), random.Random(7)
    texts = pa.array([" ".join(str(rng.randrange(10**6)) for _ in range(1000)) for _ in range(1000)])
    pieces.ids_of(model, texts, np.zeros(0, np.int64), "merges")
    model.known.clear()
    common.idle_memory_released()
    begin = anon()
    more = [pc.binary_join_element_wise(texts, texts, str(k)) for k in range(16)]
    held = anon()
    del more
    common.idle_memory_released()
    assert held > begin + 80 and anon() < begin + 20


def test_ids_of_a_block_from_packed_cuts_are_laid_once():
    sp, model, rng = sentencepiece.SentencePieceProcessor(model_file=PATH), pieces.model_at(PATH), random.Random(5)
    ends = [p for p in model.ids if p.isascii() and p.isalpha()]
    words = ["".join(rng.choice(ends) for _ in range(3)) for _ in range(500)]
    odd = ["", None, "  two  blanks ", "a" * 200, "日本① é\n\n\tx", "in▁the", "x" * 61 + " " + "y" * 60, "①", "é,é"]
    texts = pa.array([*odd, *(" ".join(rng.choices(words, k=10_000)) for _ in range(40))])
    own = pieces.Vocabulary(model, pc.unique(model.stretches(texts).flatten()))
    packed = []
    for k, u in enumerate(own.units.take(own.asked).to_pylist()):
        if k % 3 and len(parts := model.merged(u)) < len(u):  # of a third the cuts have not come
            packed.append(k << pieces.MASK_BITS | sum(1 << p for p in itertools.accumulate(map(len, parts), initial=0)))
    tracemalloc.start()
    got = pieces.ids_of(model, texts, np.array(packed, np.int64), "merges")
    peak = tracemalloc.get_traced_memory()[1]
    tracemalloc.stop()
    assert got.to_pylist() == [None if t is None else sp.encode(t) for t in texts.to_pylist()]
    assert peak < 3 * got.flatten().nbytes
    empty = pieces.ids_of(model, pa.array([None, ""], pa.string()), np.zeros(0, np.int64), "merges")
    assert empty.to_pylist() == [None, []] and pieces.ids_of(model, pa.array([], pa.string()), np.zeros(0, np.int64), "viterbi").to_pylist() == []


@settings(max_examples=200, deadline=None)
@given(st.text(st.sampled_from("aehnrst ▁.\n日é①"), max_size=80))
def test_heap_merges_equal_the_library(text):
    sp, model = sentencepiece.SentencePieceProcessor(model_file=PATH), pieces.model_at(PATH)
    assert model.piece_ids([p for u in model.split(text) for p in model.merged(u)]) == sp.encode(text)


def test_lattice_gives_the_merges_of_all_units(spark):
    model, rng = pieces.model_at(PATH), random.Random(3)
    ends = [p for p in model.ids if p.isascii() and p.isalpha()]
    units = {"▁" * rng.randint(0, 1) + "".join(rng.choice(ends) for _ in range(rng.randint(1, 5))) for _ in range(1500)} | {"aaaaaaaa", "▁" * 9, "-" * 40}
    own = spark.createDataFrame([(u,) for u in units if 2 <= len(u) <= pieces.LONGEST], "unit string")
    got = {r.unit: r.mask for r in pieces.cuts_of(own, model, "merges").collect()}
    assert len(got) > 1000
    for u, mask in got.items():
        assert pieces.cut(u, mask) == model.merged(u)
    quick = pieces.lattice(own, pieces.piece_table(spark, model), model.longest, pieces.merge_edge()).select("unit", pieces.merges_in_order(F.col("unit"), F.col("edges")).alias("m")).collect()
    assert all(r.m & pieces.BAD or r.m == got[r.unit] for r in quick) and any(not r.m & pieces.BAD for r in quick)


def test_pieces_keep_columns_called_like_a_result(spark):
    docs = spark.createDataFrame([(1, "the end", 5, "a")], "doc_id long, text string, piece_ids int, piece_ids_in string")
    out = pieces.encoded(docs, PATH)
    assert out.columns == ["doc_id", "text", "piece_ids_in_in", "piece_ids_in", "piece_ids"]
    assert out.head()[2:4] == (5, "a")


def test_viterbi_fold_finds_the_best_path(spark):
    scores = {"a": -2.0, "b": -2.1, "c": -2.5, "ab": -3.0, "bc": -2.2, "abc": -5.1, "ca": -3.3}
    units = ["".join(u) for n in (1, 2, 3, 4, 5) for u in itertools.product("abc", repeat=n)][::7]
    table = spark.createDataFrame([*scores.items()], "piece string, score double")
    graph = pieces.lattice(spark.createDataFrame([(u,) for u in units], "unit string"), table, 3, pieces.path_edge(), shortest=1)

    def value(parts):
        return sum(scores[p] for p in parts)

    def best(u):
        return max((value([u[:k]]) + best(u[k:]) for k in range(1, len(u) + 1) if u[:k] in scores), default=0.0)

    for r in graph.select("unit", pieces.viterbi(F.col("unit"), F.col("edges")).alias("mask")).collect():
        assert math.isclose(value(pieces.cut(r.unit, r.mask)), best(r.unit))


# top-k


def test_top_k_equals_brute_force(spark):
    rng = random.Random(8)
    vec = lambda: [rng.gauss(0, 0.2) for _ in range(6)]
    rows = [(i, vec(), "x") for i in range(300)] + [(300 + i, [0.5] * 6, "x") for i in range(15)]
    rows += [(400, None, "x"), (500, [0.1, None, 0.2, 0.0, 0.0, 0.0], "x"), (600, [math.nan] * 6, "x"), (601, [math.inf] * 6, "x"), (700, [0.3] * 4, "x"), (701, [0.2] * 4, "x"), (None, vec(), "x"), (800, [], "x"), (900, [1e30] * 6, "x")]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<double>, v string")
    got = collections.defaultdict(list)
    for r in topk.top_k(df, df.filter("vec_id % 100 = 0"), pivots=5).orderBy("query_id", "rank").collect():
        got[r.query_id].append((r.vec_id, r.score))
    use = {i: [math.floor(1024 * x) for x in v] for i, v, _ in rows if i is not None and v and all(x is not None and math.isfinite(x) for x in v)}
    top = 2**63 - 1
    for q in [i for i in use if i % 100 == 0]:
        scored = sorted(((-max(-top - 1, min(top, sum(a * b for a, b in zip(use[q], v)))), i) for i, v in use.items() if i != q and len(v) == len(use[q])))[:10]
        assert got.pop(q) == [(i, -s) for s, i in scored], q
    assert not got
    assert topk.top_k(df.limit(0), df.limit(0)).count() == 0


# near duplicates


def brute_components(rows, percent=75):
    sets = []
    for _, t, *_ in rows:
        w = WORDS.findall(re.sub("[A-Z]", lambda m: m[0].lower(), t or ""))
        sets.append({tuple(w[j : j + 5]) for j in range(len(w) - 4)} if len(w) >= 5 else {tuple(w)} if w else set())
    at = list(range(len(rows)))

    def find(x):
        while at[x] != x:
            x = at[x]
        return x

    for a, b in itertools.combinations(range(len(rows)), 2):
        both = len(sets[a] & sets[b])
        if both and 100 * both >= percent * (len(sets[a]) + len(sets[b]) - both):
            at[find(a)] = find(b)
    least = collections.defaultdict(list)
    for k, r in enumerate(rows):
        least[find(k)].append(r[0])
    return [(r[0], len(sets[k]), min((i for i in least[find(k)] if i is not None), default=None)) for k, r in enumerate(rows)]


def near_rows():
    rng = random.Random(11)
    word = lambda: "".join(rng.choice("abcdefgh") for _ in range(4))
    rows = []
    for g in range(30):
        base = [word() for _ in range(rng.choice([3, 6, 40, 120]))]
        for _ in range(rng.choice([1, 2, 5])):
            own = list(base)
            for _ in range(rng.choice([0, 0, 1, 2, 4])):
                own[rng.randrange(len(own))] = word()
            rows.append((1000 - len(rows), "  ".join(own).title() if g % 2 else "\n".join(own), "s", 0))
    # a chain whose ends are not similar, a large group of near copies around one text
    chain = [word() for _ in range(100)]
    rows += [(2000 + k, " ".join(chain[k * 4 : k * 4 + 60]), "s", 0) for k in range(16)]
    for k in range(60):
        own = list(chain)
        own[rng.randrange(100)] = word()
        own[rng.randrange(100)] = word()
        rows.append((3000 + k, " ".join(own), "s", 0))
    return rows + [(5, None, "s", 0), (6, "", "s", 0), (6, "", "s", 0), (8, "one two", "s", 0), (9, "ONE two", "s", 0), (None, "one two", "s", 0), (None, None, "s", 0), (1000, rows[0][1], "s", 0)]


def test_near_duplicates_equal_brute_force(spark):
    rows = near_rows()
    docs = rows_of(spark, rows)
    got = neardup.classed(docs).collect()
    assert collections.Counter((r.doc_id, r.n_shingles, r.component_id) for r in got) == collections.Counter(brute_components(rows))
    assert all(r.kept == (r.doc_id == r.component_id) for r in got)
    out = neardup.deduplicated(docs)
    assert out.columns == docs.columns
    kept = collections.Counter(r.doc_id for r in out.collect())
    assert set(kept) == {r.component_id for r in got} and kept[1000] == 1
    assert neardup.classed(rows_of(spark, [])).count() == 0
    assert neardup.deduplicated(rows_of(spark, [(1, "a b c", "s", 0)])).count() == 1


def test_components_of_long_chains(spark):
    pairs = [(k, k + 1) for k in range(0, 60)] + [(100, 101), (101, 102), (7, 3), (200, 200)]
    got = components.components(spark.createDataFrame(pairs, "u long, v long")).collect()
    parts = collections.defaultdict(set)
    for r in got:
        parts[r.comp].add(r.node)
    assert all(c in p for c, p in parts.items())
    assert sorted(map(sorted, parts.values())) == [[*range(61)], [100, 101, 102]]


# pipeline


def test_pipeline_stages(spark):
    docs = spark.read.parquet(f"{SF}/documents.parquet")
    for _, stage in corpus_pipeline.STAGES[:-1]:
        assert stage(spark, docs, SF).columns == docs.columns
    out = corpus_pipeline.run(spark, SF)
    assert {"doc_id", "text", "piece_ids", "n_pieces"} <= set(out.columns) and out.count() > 50
    sp = sentencepiece.SentencePieceProcessor(model_file=PATH)
    assert all(r.piece_ids == sp.encode(r.text) for r in out.limit(20).collect())
