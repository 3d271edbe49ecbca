"""Minimal hitting sets of a hypergraph, from scratch and kept current while edges come and go.

Edges and hitting sets are bit masks. During a search, the edges themselves are numbered and a set of edges is one Python
integer: `single` holds the edges that the current set meets once, `missed` those it does not meet. A vertex is needed as long as
it lies on a `single` edge, so adding a vertex is three integer operations and the minimality test one per member.
"""

from __future__ import annotations

from collections.abc import Iterable
from dataclasses import dataclass, field

from keytide.functions.bits import bits_of


@dataclass
class Effort:
    """What a search did."""

    nodes: int = 0
    roots: int = 0
    pruned: int = 0


def minimal_edges(edges: Iterable[int]) -> list[int]:
    """The inclusion-minimal edges, by size and value."""
    out: list[int] = []
    for e in sorted({*edges}, key=lambda x: (x.bit_count(), x)):
        if not any(f & e == f for f in out):
            out.append(e)
    return out


def hits_all(mask: int, edges: Iterable[int]) -> bool:
    return all(mask & e for e in edges)


def has_witnesses(mask: int, edges: Iterable[int]) -> bool:
    """Every vertex of the mask is alone with some edge."""
    alone = 0
    for e in edges:
        if (x := mask & e) and x & (x - 1) == 0:
            alone |= x
    return alone == mask


@dataclass
class Search:
    """Grows roots into all minimal hitting sets above them, over fixed edges. Roots share one table of sets already met."""

    edges: list[int]
    vertices: int
    effort: Effort = field(default_factory=Effort)

    def __post_init__(self) -> None:
        on = dict.fromkeys(bits_of(self.vertices), 0)
        for k, e in enumerate(self.edges):
            for v in bits_of(e & self.vertices):
                on[v] |= 1 << k
        self.on = on
        self.met: set[int] = set()

    def state(self, root: int) -> tuple[int, int]:
        """(single, missed) of a root."""
        once = twice = 0
        for v in bits_of(root):
            twice |= once & self.on[v]
            once |= self.on[v]
        return once & ~twice, ((1 << len(self.edges)) - 1) & ~once

    def needed(self, members: int, single: int) -> bool:
        return all(self.on[v] & single for v in bits_of(members))

    def above(self, root: int, found: set[int]) -> None:
        single, missed = self.state(root)
        self.effort.roots += 1
        if not self.needed(root, single):
            self.effort.pruned += 1
            return
        stack = [(root, single, missed, self.vertices & ~root)]
        while stack:
            now, single, missed, free = stack.pop()
            if now in self.met:
                continue
            self.met.add(now)
            self.effort.nodes += 1
            if not missed:
                found.add(now)
                continue
            # the open edge with the fewest free vertices; equal ones by mask
            turn = min((self.edges[k] & free for k in bits_of(missed)), key=lambda x: (x.bit_count(), x))
            rest = free & ~turn
            for v in bits_of(turn):
                on, grown = self.on[v], now | 1 << v
                alone = (single & ~on) | (missed & on)
                if self.needed(grown, alone):
                    stack.append((grown, alone, missed & ~on, rest))
                    rest |= 1 << v  # later siblings may take it as well
                else:
                    self.effort.pruned += 1


def enumerate_minimal(edges: Iterable[int], vertices: int, effort: Effort | None = None) -> list[int]:
    """All minimal hitting sets from scratch. No edges: the empty set; an empty edge: none."""
    search, found = Search(minimal_edges(edges), vertices, effort or Effort()), set()
    search.above(0, found)
    return sorted(found)


def absorbed(minimal: Iterable[int], gained: Iterable[int]) -> tuple[list[int], list[int]]:
    """(new minimal edges, those of them that are new) after edges are gained."""
    before = sorted({*minimal}, key=lambda x: (x.bit_count(), x))
    fresh = [e for e in minimal_edges(gained) if not any(b & e == b for b in before)]
    return [b for b in before if not any(e & b == e for e in fresh)] + fresh, fresh


def absorb(hitting: Iterable[int], minimal: Iterable[int], gained: Iterable[int], vertices: int, effort: Effort | None = None) -> tuple[list[int], list[int]]:
    """(hitting sets, minimal edges) after edges are gained. All other edges stay unread: new sets grow from old ones."""
    old = sorted({*hitting})
    after, fresh = absorbed(minimal, gained)
    if not fresh:
        return old, after
    search, found = Search(after, vertices, effort or Effort()), set()
    for h in old:
        search.above(h, found)
    return sorted(found), after


def retracted(minimal: Iterable[int], lost: Iterable[int], remaining: Iterable[int]) -> tuple[list[int], list[int]]:
    """(new minimal edges, the former ones that left). An edge comes in only if it held one that left."""
    gone = {*lost}
    left = [e for e in minimal if e in gone]
    stay = [e for e in minimal if e not in gone]
    held = [e for e in {*remaining} if any(x & e == x for x in left)]
    return minimal_edges([*stay, *held]), left


def retract(hitting: Iterable[int], minimal: Iterable[int], lost: Iterable[int], remaining: Iterable[int], vertices: int, effort: Effort | None = None) -> tuple[list[int], list[int]]:
    """(hitting sets, minimal edges) after edges are lost; `remaining` are all edges that are left.

    The vertices of the edges that left are cut out of every old set, and the cut sets grow again. If the empty edge left, there
    was no old set: the search starts from the empty set.
    """
    old = sorted({*hitting})
    after, left = retracted(minimal, lost, remaining)
    if not left:
        return old, after
    touched = 0
    for e in left:
        touched |= e
    roots = {0} if 0 in left else {h & ~touched for h in old}
    search, found = Search(after, vertices, effort or Effort()), set()
    for r in sorted(roots, key=lambda x: (x.bit_count(), x)):
        if not any(q != r and q & r == q for q in roots):  # the sets above a larger root are above the smaller one
            search.above(r, found)
    return sorted(found), after


def update(hitting: Iterable[int], minimal: Iterable[int], gained: Iterable[int], lost: Iterable[int], remaining: Iterable[int], vertices: int, order: str = "retract_first", effort: Effort | None = None) -> tuple[list[int], list[int]]:
    """Both kinds of change; `remaining` is the edge set after both, gained and lost are disjoint."""
    gained, lost, remaining = {*gained}, {*lost}, {*remaining}
    if order == "retract_first":
        hitting, minimal = retract(hitting, minimal, lost, remaining - gained, vertices, effort)
        return absorb(hitting, minimal, gained, vertices, effort)
    hitting, minimal = absorb(hitting, minimal, gained, vertices, effort)
    return retract(hitting, minimal, lost, remaining, vertices, effort)


def grown_from(after: Iterable[int], before: Iterable[int]) -> bool:
    """After edges were gained, every new set contains an old one."""
    before = [*before]
    return all(any(b & a == b for b in before) for a in after)


def restricted(part: Iterable[int], whole: Iterable[int], inside: int) -> bool:
    """The sets of the edges that lie inside a vertex set are among the whole graph's sets cut down to it."""
    cut = {w & inside for w in whole}
    return all(p in cut for p in part)
