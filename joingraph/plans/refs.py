"""Which parts of a triplet an expression reads.

User functions take a `Triplet` and name columns through it (t.src.rank, t.edge.w, t.dst.age), so
the planner knows the sides and columns before any plan is built and joins only those.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column
from pyspark.sql import functions as F


class Side:
    """Columns of one part of the triplet; every use is written down."""

    def __init__(self, name: str, used: set[str]):
        self._name, self._used = name, used

    def __getitem__(self, column: str) -> Column:
        self._used.add(column)
        return F.col(f"{self._name}_{column}")

    def __getattr__(self, column: str) -> Column:
        if column.startswith("_"):
            raise AttributeError(column)
        return self[column]


class Triplet:
    def __init__(self):
        self.used: dict[str, set[str]] = {"src": set(), "edge": set(), "dst": set()}
        self.src, self.edge, self.dst = (Side(n, self.used[n]) for n in ("src", "edge", "dst"))

    @property
    def sides(self) -> tuple[bool, bool]:
        """Whether vertex attributes of the source and of the target are read; ids are on the edge."""
        return bool(self.used["src"] - {"id"}), bool(self.used["dst"] - {"id"})


Expression = Callable[[Triplet], Column]


def trace(*expressions: Expression | None) -> tuple[Triplet, list[Column | None]]:
    """The expressions over triplet columns, and what they read together."""
    t = Triplet()
    return t, [None if e is None else e(t) for e in expressions]
