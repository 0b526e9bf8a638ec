"""What reuse is compared with: every query from base rows, and a cache of final values."""

from __future__ import annotations

import math
from collections.abc import Sequence
from dataclasses import dataclass, field

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions import recipes
from ..functions.keys import pair
from ..plans.engine import Answer, Engine
from ..plans.query import Query

BUILT_IN = {
    "mean": F.avg, "var": F.var_pop, "std": F.stddev_pop, "kurtosis": F.kurtosis, "skewness": F.skewness, "min": F.min, "max": F.max, "sum": F.sum, "var_samp": F.var_samp, "std_samp": F.stddev_samp,
    "cov": F.covar_pop, "cov_samp": F.covar_samp, "corr": F.corr, "slope": lambda x, y: F.regr_slope(y, x), "intercept": lambda x, y: F.regr_intercept(y, x), "r2": lambda x, y: F.regr_r2(y, x),
    "rms": lambda x: F.sqrt(F.avg(x * x)),
    "geomean": lambda x: F.when(F.min(x) > 0, F.exp(F.avg(F.ln(F.when(x > 0, x))))),
    "harmonic": lambda x: F.when(F.sum((x == 0).cast("int")) == 0, F.count(x) / F.sum(F.lit(1.0) / F.when(x != 0, x))),
}


def unscaled(engine: Engine, c: str) -> Column:
    return F.col(c).cast("double") / float(10 ** (engine.scales[c] or 0))


@dataclass
class ScanOnly:
    """The engine's base and built-in aggregates, nothing kept."""

    engine: Engine
    base: DataFrame | None = None
    base_rows: int = 0

    def _rows(self, q: Query) -> DataFrame:
        base = self.base if self.base is not None else self.engine.base
        return base.where((F.col("pos") >= q.lo) & (F.col("pos") < q.hi))

    def query(self, q: Query) -> Answer:
        q.validate(self.engine.specs)
        cols = [unscaled(self.engine, c) for c in q.cols]
        row = self._rows(q).agg(BUILT_IN[q.stat](*cols).alias("v"), F.count("*").alias("n")).first()
        rows = len(q.cols) * max(0, min(q.hi, self.engine.rows) - q.lo)
        self.base_rows += rows
        return Answer(q, row.v, row.n, "scan", 0, rows, 0)

    def query_batch(self, queries: Sequence[Query]) -> DataFrame:
        """(query_id, stat, value, n): each query a scan of its own, as systems without reuse do."""
        out = None
        for q in queries:
            cols = [unscaled(self.engine, c) for c in q.cols]
            one = self._rows(q).agg(BUILT_IN[q.stat](*cols).cast("double").alias("value"), F.count("*").alias("n")).select(F.lit(q.query_id).cast("long").alias("query_id"), F.lit(q.stat).alias("stat"), "value", "n")
            self.base_rows += len(q.cols) * max(0, min(q.hi, self.engine.rows) - q.lo)
            out = one if out is None else out.unionByName(one)
        return out


def cached_scan(engine: Engine) -> ScanOnly:
    """All base rows hot in memory, then scans."""
    base = engine.base.persist()
    base.count()
    return ScanOnly(engine, base)


def array_scan(engine: Engine, q: Query, mode: str = "one_pass") -> float | None:
    """The range as arrays at the driver, computed there; two_pass: mean first, deviations after."""
    rows = engine.base.where((F.col("pos") >= q.lo) & (F.col("pos") < q.hi)).select(*[unscaled(engine, c).alias(f"c{i}") for i, c in enumerate(q.cols)]).toPandas()
    x, y = rows.iloc[:, 0].to_numpy(float), rows.iloc[:, -1].to_numpy(float)
    ok = ~(np.isnan(x) | np.isnan(y))
    x, y, n = x[ok], y[ok], int(ok.sum())
    if not n:
        return None
    if mode == "two_pass":
        dx, dy = x - x.mean(), y - y.mean()
        var, cov = float((dx * dx).mean()), float((dx * dy).mean())
        vy = float((dy * dy).mean())
    else:
        var, cov = float(np.var(x)), float(np.mean(x * y) - x.mean() * y.mean())
        vy = float(np.var(y))
    table = {"mean": float(x.mean()), "var": var, "std": math.sqrt(var), "cov": cov, "corr": cov / math.sqrt(var * vy) if var > 0 and vy > 0 else None, "min": float(x.min()), "max": float(x.max()), "sum": float(x.sum()), "rms": float(np.sqrt(np.mean(x * x)))}
    return table[q.stat]


#: SQL of the statistics, with {x} and {y} for columns in their own units.
SQL = {"mean": "avg({x})", "var": "var_pop({x})", "std": "stddev_pop({x})", "cov": "covar_pop({x}, {y})", "corr": "corr({x}, {y})", "min": "min({x})", "max": "max({x})", "sum": "sum({x})", "slope": "regr_slope({y}, {x})", "kurtosis": "kurtosis({x})"}


def sql_scan(engine: Engine, queries: Sequence[Query], view: str = "agglib_base") -> DataFrame:
    """(query_id, stat, value, n) by SQL text over the base, one SELECT a query."""
    engine.base.createOrReplaceTempView(view)
    unit = lambda c: f"(CAST({c} AS DOUBLE) / {float(10 ** (engine.scales[c] or 0))}D)"
    parts = [f"SELECT CAST({q.query_id} AS BIGINT) AS query_id, '{q.stat}' AS stat, CAST({SQL[q.stat].format(x=unit(q.cols[0]), y=unit(q.cols[-1]))} AS DOUBLE) AS value, count(*) AS n FROM {view} WHERE pos >= {q.lo} AND pos < {q.hi}" for q in queries]
    return engine.spark.sql(" UNION ALL ".join(parts))


@dataclass
class ResultCache:
    """A cache of final values, hit by an identical query only."""

    engine: Engine
    values: dict = field(default_factory=dict)
    hits: int = 0
    misses: int = 0

    @staticmethod
    def key(q: Query) -> tuple:
        cols = pair(*q.cols) if q.stat in ("cov", "corr", "cov_samp", "r2", "cosine", "distance") else q.cols
        return (q.stat, cols, q.lo, q.hi)

    def hit(self, q: Query) -> bool:
        """Count q against the cache without computing it."""
        k = self.key(q)
        if k in self.values:
            self.hits += 1
            return True
        self.misses += 1
        self.values[k] = None
        return False

    def query(self, q: Query) -> float | None:
        k = self.key(q)
        if k in self.values:
            self.hits += 1
        else:
            self.misses += 1
            self.values[k] = ScanOnly(self.engine).query(q).value
        return self.values[k]


def decomposable_share() -> float:
    return recipes.routed_share()
