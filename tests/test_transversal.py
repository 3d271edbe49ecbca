import itertools
import random

from keytide.operators import transversal as tv


def m(word):
    return sum(1 << "ABCDEFG".index(c) for c in word)


def sets(*words):
    return sorted(map(m, words))


def brute(edges, vertices):
    hits = [s for s in range(1 << vertices) if all(s & e for e in edges)]
    return sorted(s for s in hits if not any(t != s and t & s == t for t in hits))


def test_worked_examples():
    assert tv.has_witnesses(m("AB"), sets("ABC", "AD", "BD"))
    assert tv.enumerate_minimal(sets("ABC", "AD", "BD"), m("ABCD")) == sets("AB", "AD", "BD", "CD")
    edges = sets("ABE", "CDE", "ABCE", "BCDE")
    low, every = tv.minimal_edges(edges), m("ABCDEG")
    assert sorted(low) == sets("ABE", "CDE")
    old = tv.enumerate_minimal(edges, every)
    assert old == sets("AC", "AD", "BC", "BD", "E")
    new, low = tv.absorb(old, low, sets("AE", "BE", "CE", "EG"), every)
    assert sorted(low) == sets("AE", "BE", "CE", "EG") and new == sets("ABCG", "E")
    assert [h for h in old if tv.has_witnesses(h, low)] == sets("AC", "BC", "E")
    assert tv.retract(sets("AC", "AD"), sets("A", "CD"), sets("A", "CD"), sets("AB"), m("ABCD"))[0] == sets("A", "B")
    new, low = tv.retract(sets("AB", "AE", "BC", "BD", "CE"), sets("ABC", "ACD", "BE"), sets("BE"), sets("ABC", "ACD", "BCDE"), m("ABCDE"))
    assert new == sets("C", "AB", "AD", "AE", "BD") and sorted(low) == sets("ABC", "ACD", "BCDE")


def test_ends():
    assert tv.enumerate_minimal([], 7) == [0]
    assert tv.enumerate_minimal([0, 3], 7) == []
    assert tv.absorb([0], [], [0], 7)[0] == []
    assert tv.retract([], [0], [0], [3], 7) == ([1, 2], [3])


def test_random_graphs():
    rng = random.Random(1)
    lost_empty = 0
    for _ in range(4000):
        n = rng.randint(1, 7)
        pool = [rng.randrange(0 if rng.random() < 0.15 else 1, 1 << n) for _ in range(rng.randint(0, 9))]
        edges = {e for e in pool if rng.random() < 0.7}
        gained = {e for e in pool if e not in edges} if rng.random() < 0.7 else set()
        lost = {e for e in edges if rng.random() < 0.4} if rng.random() < 0.7 else set()
        lost_empty += 0 in lost
        every, low = (1 << n) - 1, tv.minimal_edges(edges)
        old = tv.enumerate_minimal(edges, every)
        assert old == brute(edges, n)
        after = (edges | gained) - lost
        for order in ("retract_first", "absorb_first"):
            new, new_low = tv.update(old, low, gained, lost, after, every, order)
            assert new == brute(after, n) and sorted(new_low) == sorted(tv.minimal_edges(after))
        more = tv.enumerate_minimal(edges | gained, every)
        assert tv.grown_from(more, old)
        inside = rng.randrange(1 << n)
        assert tv.restricted(tv.enumerate_minimal({e for e in edges if e & inside == e}, every), old, inside) or 0 in edges
    assert lost_empty > 50


def test_effort_is_counted():
    effort = tv.Effort()
    edges = [m("".join(p)) for p in itertools.combinations("ABCDE", 2)]
    assert len(tv.enumerate_minimal(edges, 31, effort)) == 5 and effort.nodes >= 5 and effort.roots == 1
