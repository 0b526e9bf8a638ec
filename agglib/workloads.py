"""Query workloads: uniform and Zipf columns, random and zoom-in ranges, and the examples."""

from __future__ import annotations

import hashlib
from collections.abc import Sequence

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .plans.query import Query

#: The statistics that the workloads ask for; the last two take pairs.
STATS = ("mean", "var", "std", "cov", "corr")


def draw(seed: int, *what) -> float:
    """A uniform number in [0, 1) that depends on its arguments alone."""
    h = hashlib.blake2b(repr((seed, *what)).encode(), digest_size=8).digest()
    return int.from_bytes(h, "big") / 2**64


def ranked(cols: Sequence[str], seed: int) -> list[str]:
    """A seeded order of the columns, for Zipf ranks."""
    return sorted(cols, key=lambda c: draw(seed, "rank", c))


def zipf(cols: Sequence[str], u: float, seed: int) -> str:
    """The column at u of the distribution p(rank) ~ 1 / rank."""
    order = ranked(cols, seed)
    total = sum(1 / i for i in range(1, len(order) + 1))
    acc = 0.0
    for i, c in enumerate(order, 1):
        acc += 1 / i / total
        if u < acc:
            return c
    return order[-1]


def columns_of(stat: str, col: str, cols: Sequence[str], partner: str, seed: int, i: int) -> tuple[str, ...]:
    """One column, or a pair with a fixed partner (the next column) or a random one."""
    if stat not in ("cov", "corr"):
        return (col,)
    others = [c for c in cols if c != col]
    if partner == "fixed":
        return (col, cols[(list(cols).index(col) + 1) % len(cols)])
    return (col, others[int(draw(seed, "partner", i) * len(others))])


def zoom(lo: int, hi: int, depth: int, seed: int, path: object = 0) -> list[tuple[int, int]]:
    """The whole range, then both halves of the current range, of which a drawn one becomes current."""
    out = [(lo, hi)]
    for level in range(depth):
        if hi - lo < 2:
            break
        mid = (lo + hi) // 2
        out += [(lo, mid), (mid, hi)]
        lo, hi = (lo, mid) if draw(seed, "coin", path, level) < 0.5 else (mid, hi)
    return out


def make(kind: str, rows: int, cols: Sequence[str], n: int, seed: int = 1, partner: str = "fixed", stats: Sequence[str] = STATS) -> list[Query]:
    """n queries of workload 'U', 'Z', 'U+' or 'Z+'."""
    if kind not in ("U", "Z", "U+", "Z+"):
        raise ValueError(kind)
    pick = (lambda i: cols[int(draw(seed, "col", i) * len(cols))]) if kind[0] == "U" else (lambda i: zipf(cols, draw(seed, "col", i), seed))
    out: list[Query] = []
    if kind[-1] != "+":
        for i in range(n):
            stat, col = stats[int(draw(seed, "stat", i) * len(stats))], pick(i)
            size = max(1, int(rows * (0.05 + 0.05 * draw(seed, "size", i))))
            lo = int(draw(seed, "lo", i) * (rows - size + 1))
            out.append(Query(columns_of(stat, col, cols, partner, seed, i), lo, lo + size, stat, i))
        return out
    # Each (column, statistic) zooms on its own path. All are asked once at full range, then twice a level.
    paths = {(c, s): zoom(0, rows, 40, seed, (c, s)) for c in cols for s in stats}
    if kind[0] == "U":
        level = 0
        while len(out) < n:
            steps = [0] if level == 0 else [2 * level - 1, 2 * level]
            asked = [(c, s, k) for k in steps for c in cols for s in stats if k < len(paths[c, s])]
            if not asked:
                break
            for c, s, k in asked[: n - len(out)]:
                lo, hi = paths[c, s][k]
                out.append(Query(columns_of(s, c, cols, partner, seed, len(out)), lo, hi, s, len(out)))
            level += 1
        return out
    at = dict.fromkeys(paths, 0)
    for i in range(n):
        c, s = pick(i), stats[int(draw(seed, "stat", i) * len(stats))]
        k = min(at[c, s], len(paths[c, s]) - 1)
        at[c, s] += 1
        lo, hi = paths[c, s][k]
        out.append(Query(columns_of(s, c, cols, partner, seed, i), lo, hi, s, i))
    return out


def motivation(rows: int, x: str, y: str) -> list[Query]:
    """A series of statistics over whole columns, then the same series again."""
    series = [((x,), "mean"), ((x,), "std"), ((x,), "var"), ((x, y), "cov"), ((x, y), "corr"), ((x, y), "slope")]
    return [Query(c, 0, rows, s, i) for i, (c, s) in enumerate(series * 2)]


def hourly(events: DataFrame, ts: str = "ts", value: str = "value") -> DataFrame:
    """(hour, temp, n): means of a dense calendar of hours, NULL for hours without rows."""
    hours = events.groupBy(F.date_trunc("hour", F.col(ts).cast("timestamp")).alias("hour")).agg(F.avg(value).alias("temp"), F.count("*").alias("n"))
    span = hours.agg(F.date_trunc("day", F.min("hour")).alias("a"), F.date_trunc("day", F.max("hour")).alias("b"))
    calendar = span.select(F.explode(F.sequence("a", F.expr("b + interval 23 hours"), F.expr("interval 1 hour"))).alias("hour"))
    return calendar.join(hours, "hour", "left").select("hour", "temp", F.coalesce("n", F.lit(0)).alias("n"))


def as_frame(spark: SparkSession, queries: Sequence[Query]) -> DataFrame:
    return spark.createDataFrame([(q.query_id, list(q.cols), q.lo, q.hi, q.stat) for q in queries], "query_id long, cols array<string>, lo long, hi long, stat string")


def values_sql(queries: Sequence[Query]) -> str:
    """The list as VALUES rows (query_id, x, y, lo, hi, stat) for SQL."""
    return ", ".join(f"({q.query_id}, '{q.cols[0]}', '{q.cols[-1]}', {q.lo}, {q.hi}, '{q.stat}')" for q in queries)
