"""Queries, intervals of positions and chunks, and plans."""

from __future__ import annotations

from collections.abc import Iterable
from dataclasses import dataclass, field

from ..functions import recipes
from ..functions.keys import AggKey


@dataclass(frozen=True)
class Query:
    """A statistic of one or two columns over the positions [lo, hi)."""

    cols: tuple[str, ...]
    lo: int
    hi: int
    stat: str
    query_id: int = 0

    def validate(self, columns: Iterable[str]) -> Query:
        known = set(columns)
        if missing := [c for c in self.cols if c not in known]:
            raise KeyError(f"unknown column(s) {missing}")
        if recipes.route(self.stat) == "library" and recipes.lookup(self.stat).arity != len(self.cols):
            raise ValueError(f"{self.stat} takes {recipes.lookup(self.stat).arity} column(s)")
        if self.lo < 0:
            raise ValueError("positions begin at 0")
        return self


class IntervalSet:
    """Disjoint half-open intervals of whole numbers, adjacent ones merged."""

    def __init__(self, parts: Iterable[tuple[int, int]] = ()):
        self.parts: list[tuple[int, int]] = []
        for a, b in parts:
            self.add(a, b)

    def add(self, a: int, b: int) -> None:
        if a >= b:
            return
        out, placed = [], False
        for x, y in self.parts:
            if y < a:
                out.append((x, y))
            elif b < x:
                if not placed:
                    out.append((a, b))
                    placed = True
                out.append((x, y))
            else:
                a, b = min(a, x), max(b, y)
        if not placed:
            out.append((a, b))
        self.parts = out

    def missing(self, a: int, b: int) -> list[tuple[int, int]]:
        """What of [a, b) is not in the set."""
        out = []
        for x, y in self.parts:
            if y <= a:
                continue
            if x >= b:
                break
            if x > a:
                out.append((a, x))
            a = max(a, y)
        if a < b:
            out.append((a, b))
        return out

    def remove(self, a: int, b: int) -> None:
        self.parts = [p for x, y in self.parts for p in ((x, min(y, a)), (max(x, b), y)) if p[0] < p[1]]

    def covers(self, a: int, b: int) -> bool:
        return a >= b or not self.missing(a, b)

    def size(self) -> int:
        return sum(b - a for a, b in self.parts)

    def aligned(self, unit: int) -> IntervalSet:
        """The whole multiples of unit inside."""
        return IntervalSet((-(-a // unit) * unit, b // unit * unit) for a, b in self.parts)

    def __eq__(self, other) -> bool:
        return isinstance(other, IntervalSet) and self.parts == other.parts

    def __repr__(self) -> str:
        return f"IntervalSet({self.parts})"


@dataclass(frozen=True)
class RangeSplit:
    """A range as whole chunks [first, last) and the positions left of and right of them."""

    first: int
    last: int
    rest: tuple[tuple[int, int], ...]

    @property
    def rest_rows(self) -> int:
        return sum(b - a for a, b in self.rest)


def split_range(lo: int, hi: int, width: int, rows: int, level: int = 0) -> RangeSplit:
    """Split [lo, hi) at chunk borders of `level`; ends past the last row are clipped. A short tail chunk is never whole."""
    hi = min(hi, rows)
    if lo >= hi:
        return RangeSplit(0, 0, ())
    unit = 1 << level
    w = width * unit
    first, last = -(-lo // w), hi // w
    if first >= last:
        return RangeSplit(0, 0, ((lo, hi),))
    rest = tuple(p for p in ((lo, first * w), (last * w, hi)) if p[0] < p[1])
    return RangeSplit(first * unit, last * unit, rest)


@dataclass
class Plan:
    """How a query is answered."""

    query: Query
    path: str  # library, scan
    split: RangeSplit
    keys: dict[str, AggKey] = field(default_factory=dict)
    level: int = 0
    nodes: list[tuple[int, int]] = field(default_factory=list)
    c_synth: float = 0.0
    c_scan: float = 0.0
    filled: dict[AggKey, list[tuple[int, int]]] = field(default_factory=dict)

    @property
    def filled_chunks(self) -> int:
        return sum(b - a for parts in self.filled.values() for a, b in parts)

    def base_rows(self, width: int) -> int:
        """Values read from base columns: of each column, the union of its missing chunks, and the edges."""
        per: dict[str, IntervalSet] = {}
        for key, parts in self.filled.items():
            for c in key.columns:
                for a, b in parts:
                    per.setdefault(c, IntervalSet()).add(a * width, b * width)
        for c in self.query.cols:
            for a, b in self.split.rest:
                per.setdefault(c, IntervalSet()).add(a, b)
        return sum(s.size() for s in per.values())
