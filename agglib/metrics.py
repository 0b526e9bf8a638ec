"""Measures: access, repetition, coverage, growth, footprint, error, time."""

from __future__ import annotations

import time
from collections.abc import Sequence
from dataclasses import dataclass, field

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .operators.memory import tree_bytes
from .plans import cost
from .plans.engine import Engine
from .plans.query import IntervalSet, Query
from .workloads import as_frame


@dataclass
class Timer:
    """Seconds of each step, cumulative and as a running mean."""

    seconds: list[float] = field(default_factory=list)

    def run(self, f, *args, **kwargs):
        t = time.perf_counter()
        try:
            return f(*args, **kwargs)
        finally:
            self.seconds.append(time.perf_counter() - t)

    @property
    def total(self) -> float:
        return sum(self.seconds)

    def running(self, window: int = 100) -> list[float]:
        return [sum(self.seconds[max(0, i - window + 1) : i + 1]) / min(i + 1, window) for i in range(len(self.seconds))]


@dataclass
class Access:
    """What planning says is read: rows of base values, nodes."""

    rows: list[int] = field(default_factory=list)
    nodes: list[int] = field(default_factory=list)

    def add(self, rows: int, nodes: int) -> None:
        self.rows.append(rows)
        self.nodes.append(nodes)

    def cumulative(self) -> list[int]:
        out, total = [], 0
        for r in self.rows:
            total += r
            out.append(total)
        return out


def access_of(engine: Engine, queries: Sequence[Query], mode: str) -> Access:
    """The access of a workload, by planning alone: coverage moves on, no data is read. Use a fresh engine."""
    out = Access()
    for q in queries:
        p = engine._settle(engine.plan(q), mode)
        out.add(p.base_rows(engine.width), len(p.nodes) * len(p.keys))
    return out


def speedup(reference: Sequence[float], own: Sequence[float], at: Sequence[int] = (100, 2000)) -> dict[int, float]:
    """Cumulative reference over own after each number of queries."""
    return {n: sum(reference[:n]) / max(1e-12, sum(own[:n])) for n in at if n <= len(own)}


def repetition(spark: SparkSession, queries: Sequence[Query]) -> DataFrame:
    """(queries, repeated, seen_columns): shares of queries asked before exactly, and on a column set seen before."""
    x = as_frame(spark, queries).withColumn("key", F.concat_ws(",", F.array_sort("cols")))
    exact = Window.partitionBy("key", "lo", "hi", "stat").orderBy("query_id")
    same = Window.partitionBy("key").orderBy("query_id")
    x = x.withColumn("e", (F.row_number().over(exact) > 1).cast("long")).withColumn("s", (F.row_number().over(same) > 1).cast("long"))
    return x.agg(F.count("*").alias("queries"), F.sum("e").alias("repeated"), F.sum("s").alias("seen_columns"))


def chunk_overlap(queries: Sequence[Query], width: int) -> float:
    """Share of requested (column set, chunk) pairs that were requested before."""
    seen: dict[tuple, IntervalSet] = {}
    asked = again = 0
    for q in queries:
        s = seen.setdefault(tuple(sorted(q.cols)), IntervalSet())
        a, b = q.lo // width, -(-q.hi // width)
        new = sum(y - x for x, y in s.missing(a, b))
        asked += b - a
        again += b - a - new
        s.add(a, b)
    return again / asked if asked else 0.0


def coverage(engine: Engine) -> dict[str, float]:
    """Share of chunks that are kept, over the keys in the catalog."""
    keys = engine.catalog.keys()
    have = sum(engine.catalog.covered(k).size() for k in keys)
    return {"keys": len(keys), "chunks": have, "share": have / max(1, len(keys) * engine.full_chunks)}


def footprint(engine: Engine, keys: int | None = None, node_bytes: int = 8) -> dict[str, float]:
    """Bytes of the trees as they are, and of full trees for `keys` keys (those of the catalog)."""
    held = engine.catalog.keys()
    most = cost.library_bytes(1, node_bytes, engine.rows, engine.options.value_bytes, engine.options.chunk_bytes, keys or len(held))
    used = sum(tree_bytes(engine, k, node_bytes) for k in held)
    return {"used": used, "most": most, "share": used / most if most else 0.0}


def pages(engine: Engine, q: Query, page_rows: int) -> int:
    """Pages that the rest of a range touches, over its columns; two a column at most once the library is full."""
    p = engine.plan(q)
    return len(q.cols) * sum((b - 1) // page_rows - a // page_rows + 1 for a, b in p.split.rest)


def rel_error(got: DataFrame, want: DataFrame) -> float:
    """The largest relative difference of value by query_id."""
    both = got.select("query_id", F.col("value").alias("a")).join(want.select(F.col("query_id").alias("q"), F.col("value").alias("b")), F.col("query_id") == F.col("q"))
    row = both.agg(F.max(F.abs(F.col("a") - F.col("b")) / F.greatest(F.abs("b"), F.lit(1e-12))).alias("e")).first()
    return row.e or 0.0


def contexts(engine: Engine, stats: Sequence[str], cols: Sequence[str], tasks: Sequence[int] = (1, 2, 4)) -> dict[int, float]:
    """Seconds to build a library offline with so many tasks at once: what more hardware contexts bring."""
    out = {}
    for n in tasks:
        e = Engine(engine.base.coalesce(n), engine.rows, list(engine.specs.values()), engine.nulls, engine.options)
        timer = Timer()
        timer.run(e.build_offline, stats, cols)
        out[n] = timer.total
    return out


def growth(values: Sequence[float]) -> list[float]:
    """Ratios of neighbours."""
    return [b / a for a, b in zip(values, values[1:], strict=False)]
