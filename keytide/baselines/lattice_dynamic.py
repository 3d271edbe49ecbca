"""Column-based dynamic discovery: only covers of left sides are kept, and every batch validates them on the whole changed table.

The negative cover holds, of each right side, left sides known to fail. Inserts can only break dependencies: those that fail join the
negative cover, and their specialisations are tried. Deletes can only mend: each member of the negative cover is tried again, and
the candidates of what still fails are validated, more general ones with them, until all hold.
"""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import DataFrame

from keytide.baselines.batch import candidates_until_valid, frame
from keytide.operators import changes
from keytide.operators.validity import invalid
from keytide.functions.durable import durable
from keytide.plans.catalog import Catalog


@dataclass
class LatticeDynamic:
    rows: DataFrame
    catalog: Catalog
    sigma: list[tuple[int, int]] = field(default_factory=list)
    failing: dict[int, set[int]] = field(default_factory=dict)
    rounds: int = 0
    validated: int = 0

    @classmethod
    def bootstrap(cls, rows: DataFrame, catalog: Catalog) -> LatticeDynamic:
        out = cls(rows, catalog, failing={a: set() for a in range(catalog.width)})
        out.settle()
        return out

    def settle(self) -> None:
        full = self.catalog.full
        edges = {a: {full & ~(1 << a) & ~n for n in self.failing[a]} for a in range(self.catalog.width)}
        self.sigma, rounds = candidates_until_valid(self.rows, self.catalog, edges)
        self.rounds += rounds
        self.failing = {a: {full & ~(1 << a) & ~e for e in edges[a]} for a in edges}
        self.failing = {a: {n for n in ns if not any(n != o and n & o == n for o in ns)} for a, ns in self.failing.items()}

    def apply(self, inserts: DataFrame, deletes: DataFrame) -> None:
        new, gone = changes.net_changes(inserts, deletes, self.rows)
        had_deletes = not gone.isEmpty()
        self.rows = durable(self.rows.join(gone, "row_id", "left_anti").unionByName(new.select(*self.rows.columns)))
        if had_deletes:
            tried = [(a, n) for a, ns in self.failing.items() for n in ns]
            self.validated += len(tried)
            still = invalid(self.rows, tried, self.catalog)
            mended = [(a, n) for a, n in tried if (a, n) not in still]
            self.failing = {a: {n for b, n in still if b == a} for a in range(self.catalog.width)}
            # below a mended left side others may still fail
            while mended:
                below = {(a, n & ~(1 << v)) for a, n in mended for v in range(self.catalog.width) if n >> v & 1}
                below = [(a, n) for a, n in below if not any(n & o == n for o in self.failing[a])]
                self.validated += len(below)
                broken = invalid(self.rows, below, self.catalog)
                for a, n in broken:
                    self.failing[a].add(n)
                mended = [x for x in below if x not in broken]
        self.settle()

    def as_frame(self) -> DataFrame:
        return frame(self.rows, self.sigma)
