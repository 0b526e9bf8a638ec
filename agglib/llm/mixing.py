"""Mixing sources to target weights by the cube method (balanced sampling).

Each source's share of the mix follows from its weight by water filling: no source gives more than
`most` times its size. A source that gives r times its size gives every document floor(r) times and
a sample of its documents, with inclusion probability r - floor(r), once more. The sample is drawn
by the cube method: fractional probabilities move along the null space of the balancing
constraints (documents, words) until they are 0 or 1. That happens in blocks; what is left of
each block, two units at most, goes to the next level, until one block a source remains, whose last
units are landed where the word total deviates least.

Defined results: null text has size 0; a null source is a source of its own, last in order; rows
that agree in id, source and size are one unit and are taken alike; all decisions depend on the rows
and the seed alone, so reruns agree under any partitioning. Empty tables give empty results, extra
columns are ignored by `plan_mix`; `apply_mix` keeps them.
"""

from __future__ import annotations

from collections.abc import Sequence

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .common import WORD, materialise

EPS = 1e-9


def size_of(text: Column) -> Column:
    """Number of words; 0 for null."""
    return F.coalesce(F.regexp_count(text, F.lit(WORD)), F.lit(0)).cast("long")


def targets(sizes: DataFrame, weights: Sequence[float] = (3, 1, 2), total: float = 1.5, most: float = 2.0) -> DataFrame:
    """(source, source_size) with one row a source -> the same with weight and target.

    Weights repeat over the sources in code-point order, nulls last. The fixed point of resharing
    the excess is a common level: a source gives min(most * size, level * weight). In order of
    the level at which a source fills up, the first source that does not fill tells the level, which is the highest of those that hold.
    """
    by_name = Window.orderBy(F.col("source").asc_nulls_last())
    weight = F.element_at(F.array(*[F.lit(float(w)) for w in weights]), (F.pmod(F.row_number().over(by_name) - 1, F.lit(len(weights))) + 1).cast("int"))
    by_fill = Window.orderBy("fill", F.col("source").asc_nulls_last())
    whole = Window.partitionBy()
    before, after = by_fill.rowsBetween(Window.unboundedPreceding, -1), by_fill.rowsBetween(0, Window.unboundedFollowing)
    x = sizes.withColumn("weight", weight).withColumn("cap", F.lit(float(most)) * F.col("source_size")).withColumn("fill", F.col("cap") / F.col("weight"))
    x = x.withColumn("all_size", F.sum("source_size").over(whole))
    x = x.withColumn("level", (F.lit(float(total)) * F.col("all_size") - F.coalesce(F.sum("cap").over(before), F.lit(0.0))) / F.sum("weight").over(after))
    x = x.withColumn("level", F.max(F.when(F.col("level") <= F.col("fill"), F.col("level"))).over(whole))
    target = F.when(F.col("level").isNull(), F.col("cap")).otherwise(F.least(F.col("cap"), F.col("level") * F.col("weight")))
    return x.select("source", "source_size", "weight", target.cast("double").alias("target"))


def _flight(m: np.ndarray, s: np.ndarray, p: np.ndarray, u: np.ndarray) -> np.ndarray:
    """Move the probabilities p of units with m documents and m * s words to 0 or 1, but for two at most, keeping both totals."""
    p, active, turn = p.astype(float).copy(), [], 0
    for i in range(len(p)):
        if EPS < p[i] < 1 - EPS:
            active.append(i)
        while len(active) >= 3:
            a, b, c = active
            ma, mb, mc, sa, sb, sc = m[a], m[b], m[c], s[a], s[b], s[c]
            v = (mb * mc * (sc - sb), ma * mc * (sa - sc), ma * mb * (sb - sa))
            if not any(v):
                v = (1 / ma, -1 / mb, 0.0)
            up, down = np.inf, np.inf
            for j, d in zip(active, v, strict=True):
                if d > 0:
                    up, down = min(up, (1 - p[j]) / d), min(down, p[j] / d)
                elif d < 0:
                    up, down = min(up, p[j] / -d), min(down, (1 - p[j]) / -d)
            step = up if u[turn % len(u)] * (up + down) < down else -down
            turn += 1
            for j, d in zip(active, v, strict=True):
                p[j] += step * d
                p[j] = 0.0 if p[j] < EPS else 1.0 if p[j] > 1 - EPS else p[j]
            active = [j for j in active if 0 < p[j] < 1]
    return p


def _land(m: np.ndarray, s: np.ndarray, p: np.ndarray) -> np.ndarray:
    """Settle the last fractional units, whose number is small, one after the other, where the word total deviates least."""
    p, debt = p.copy(), 0.0
    for i in np.argsort(-s * m, kind="stable"):
        if 0 < p[i] < 1:
            take = abs(debt + (1 - p[i]) * m[i] * s[i]) <= abs(debt - p[i] * m[i] * s[i]) if s[i] else p[i] >= 0.5
            debt += ((1.0 if take else 0.0) - p[i]) * m[i] * s[i]
            p[i] = float(take)
    return p


def _block(seed: int):
    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        # Large units first, so that the fractional ones that remain are small.
        pdf = pdf.sort_values(["size", "rows", "key", "doc_id"], ascending=[False, False, True, True], kind="stable", na_position="last")
        m, s, p = (pdf[c].to_numpy(float) for c in ("rows", "size", "p"))
        u = np.random.default_rng((abs(int(pdf["key"].iloc[0])) + seed) % (1 << 63)).random(len(pdf) + 1)
        p = _flight(m, s, p, u)
        pdf["p"] = _land(m, s, p) if bool(pdf["last"].iloc[0]) else p
        return pdf

    return run


UNIT = "doc_id long, source string, size long, rows long, source_size long, target double, base long, p double, key long, units long, block long, last boolean"


def plan_mix(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", source_col: str = "source", weights: Sequence[float] = (3, 1, 2), total: float = 1.5, most: float = 2.0, seed: int = 7, block_rows: int = 1024, broadcast_sources: int = 100_000) -> DataFrame:
    """One row for each distinct (doc_id, source, size): rows, source_size, target, copies (times each row is taken)."""
    sized = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(source_col).cast("string").alias("source"), size_of(F.col(text_col)).alias("size"))
    units = materialise(sized.groupBy("doc_id", "source", "size").agg(F.count("*").alias("rows")), "mix-units")
    per_source = units.groupBy("source").agg(F.sum(F.col("size") * F.col("rows")).cast("long").alias("source_size"), F.count("*").alias("units"))
    shares = materialise(targets(per_source.select("source", "source_size"), weights, total, most).join(per_source.select(F.col("source").alias("s2"), "units"), F.col("source").eqNullSafe(F.col("s2"))).drop("s2", "weight"), "mix-shares")
    n_sources = shares.count()
    if n_sources <= broadcast_sources:
        shares = F.broadcast(shares)
    x = units.join(shares.withColumnRenamed("source", "s2"), F.col("source").eqNullSafe(F.col("s2"))).drop("s2")
    ratio = F.when(F.col("source_size") > 0, F.col("target") / F.col("source_size")).otherwise(0.0)
    x = x.withColumn("base", F.floor(ratio + EPS).cast("long")).withColumn("p", F.greatest(F.lit(0.0), ratio - F.col("base")))
    x = x.withColumn("key", F.xxhash64("doc_id", "size", F.lit(seed)))
    settled: list[DataFrame] = []
    most_units = shares.agg(F.max("units")).first()[0] or 0
    level = 0
    while True:
        n = F.greatest(F.lit(1), F.ceil(F.col("units") / float(block_rows))).cast("long")
        x = x.withColumn("block", F.pmod(F.xxhash64("key", F.lit(level)), n)).withColumn("last", n == 1).select(*[c.split()[0] for c in UNIT.split(", ")])
        moved = materialise(x.groupBy("source", "block").applyInPandas(_block(seed + level), UNIT), f"mix-level{level}")
        done = (F.col("p") <= EPS) | (F.col("p") >= 1 - EPS)
        settled.append(moved.where(done))
        if most_units <= block_rows:
            break
        blocks = -(-most_units // block_rows)
        most_units, level = 2 * blocks, level + 1
        x = moved.where(~done).withColumn("units", 2 * F.ceil(F.col("units") / float(block_rows)))
    out = settled[0]
    for part in settled[1:]:
        out = out.unionByName(part)
    return out.select("doc_id", "source", "size", "rows", "source_size", "target", (F.col("base") + F.round("p").cast("long")).alias("copies"))


def mix_report(docs: DataFrame, **options) -> DataFrame:
    """One row a document row: doc_id, source, size, source_size, target, taken."""
    plan = plan_mix(docs, **options)
    each = plan.withColumn("one", F.explode(F.array_repeat(F.lit(1), F.col("rows").cast("int"))))
    return each.select("doc_id", "source", "size", "source_size", "target", (F.col("copies") * F.col("size")).cast("long").alias("taken"))


def apply_mix(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", source_col: str = "source", **options) -> DataFrame:
    """The mixed rows themselves: each row of docs as many times as the mix takes it. Columns are those of docs."""
    plan = plan_mix(docs, id_col, text_col, source_col, **options).where("copies > 0")
    plan = plan.select(F.col("doc_id").alias("__i"), F.col("source").alias("__s"), F.col("size").alias("__n"), F.col("copies").alias("__c"))
    named = docs.select(*[F.col(f"`{c}`").alias(f"c{i}") for i, c in enumerate(docs.columns)])
    at = {c: f"c{i}" for i, c in enumerate(docs.columns)}
    keyed = named.withColumn("__k", F.col(at[id_col]).cast("long")).withColumn("__m", size_of(F.col(at[text_col])))
    same = F.col("__k").eqNullSafe(F.col("__i")) & F.col(at[source_col]).eqNullSafe(F.col("__s")) & (F.col("__m") == F.col("__n"))
    both = keyed.join(plan, same)
    both = both.withColumn("__o", F.explode(F.array_repeat(F.lit(1), F.col("__c").cast("int"))))
    return both.select(*[F.col(f"c{i}").alias(c) for i, c in enumerate(docs.columns)])
