"""Overlapping intervals as disjoint ones, and rows placed in them without a range join."""

from __future__ import annotations

from collections.abc import Sequence
from typing import NamedTuple

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .shared import small

#: Equal parts of the span of all intervals; each interval is joined by the parts that it touches.
BUCKETS = 1 << 14


class Segment(NamedTuple):
    """[lo, hi) and the lists of intervals that contain it."""

    lo: int
    hi: int
    owners: tuple[int, ...]


def elementary(lists: Sequence[Sequence[tuple[int, int]]]) -> list[Segment]:
    """The intervals of all lists, cut at each other's ends; those that are in no list are left out."""
    starts: dict[int, list[int]] = {}
    ends: dict[int, list[int]] = {}
    for i, parts in enumerate(lists):
        for a, b in parts:
            if a < b:
                starts.setdefault(a, []).append(i)
                ends.setdefault(b, []).append(i)
    out, held, cuts = [], {}, sorted(starts.keys() | ends.keys())
    for a, b in zip(cuts, cuts[1:], strict=False):
        for i in ends.get(a, ()):
            held[i] -= 1
            if not held[i]:
                del held[i]
        for i in starts.get(a, ()):
            held[i] = held.get(i, 0) + 1
        if held:
            out.append(Segment(a, b, tuple(sorted(held))))
    return out


def placed(df: DataFrame, at: str, segments: Sequence[Segment]) -> DataFrame:
    """The rows of df whose number `at` lies in a segment, with its place in the list (`segment`) and its owners.

    Rows and segments meet by equal parts of the span, so that a row is compared with the few segments of its part.
    """
    low = min((s.lo for s in segments), default=0)
    span = max((s.hi for s in segments), default=1) - low
    size = max(1, -(-span // BUCKETS))
    rows = [(k, s.lo, s.hi, i, list(s.owners)) for i, s in enumerate(segments) for k in range((s.lo - low) // size, (s.hi - 1 - low) // size + 1)]
    table = df.sparkSession.createDataFrame(rows, "__part long, __lo long, __hi long, segment int, owners array<int>")
    bucket = F.floor((F.col(at) - low) / size).cast("long")
    return df.join(small(table, len(rows)), (bucket == F.col("__part")) & (F.col(at) >= F.col("__lo")) & (F.col(at) < F.col("__hi"))).drop("__part", "__lo", "__hi")
