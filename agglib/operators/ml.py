"""Learning on the library: regression of all pairs, Gaussian naive Bayes, correlation-based filtering."""

from __future__ import annotations

import math
from collections.abc import Sequence

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..functions import recipes
from ..functions.keys import AggKey, pair
from ..plans.engine import Engine
from ..plans.query import Query


def _totals(engine: Engine, cols: Sequence[str]) -> DataFrame:
    """(x, y, n, p1x, p2x, p1y, p2y, pxy) of every pair x < y by name, over all rows."""
    cols = sorted(cols)
    pairs = [(a, b) for i, a in enumerate(cols) for b in cols[i + 1 :]]
    keys = engine.keys_of(["corr"], cols, pairs)
    t = engine.totals(keys)
    scales = engine.spark.createDataFrame([(c, float(10 ** (engine.scales[c] or 0))) for c in cols], "c string, unit double")
    both = t.where(F.col("agg") == "pxy").select(F.split("obj", "~").getItem(0).alias("x"), F.split("obj", "~").getItem(1).alias("y"), F.coalesce(F.col("value").cast("double"), F.col("real")).alias("pxy"), "n")
    v = F.coalesce(F.col("value").cast("double"), F.col("real"))
    out = both
    clean = [c for c in cols if c not in engine.nulls]
    one = t.where(F.col("agg").isin("p1", "p2")).groupBy("obj").agg(F.max(F.when(F.col("agg") == "p1", v)).alias("p1"), F.max(F.when(F.col("agg") == "p2", v)).alias("p2"))
    for side in "xy":
        out = out.join(F.broadcast(one.select(F.col("obj").alias(side), F.col("p1").alias(f"u1{side}"), F.col("p2").alias(f"u2{side}"))), side, "left")
    if len(clean) < len(cols):
        own = t.where(F.col("agg").isin("p1a", "p1b", "p2a", "p2b")).groupBy("obj").agg(*[F.max(F.when(F.col("agg") == a, v)).alias(a) for a in ("p1a", "p1b", "p2a", "p2b")])
        out = out.join(own.withColumnRenamed("obj", "o"), F.concat_ws("~", "x", "y") == F.col("o"), "left").drop("o")
        pick = {"u1x": "p1a", "u2x": "p2a", "u1y": "p1b", "u2y": "p2b"}
        has_null = F.col("x").isin(sorted(engine.nulls)) | F.col("y").isin(sorted(engine.nulls))
        out = out.withColumns({k: F.when(has_null, F.col(p)).otherwise(F.col(k)) for k, p in pick.items()})
    for side in "xy":
        out = out.join(F.broadcast(scales.select(F.col("c").alias(side), F.col("unit").alias(f"w{side}"))), side)
    return out.select("x", "y", F.col("n").cast("double").alias("n"), (F.col("u1x") / F.col("wx")).alias("p1x"), (F.col("u2x") / (F.col("wx") * F.col("wx"))).alias("p2x"), (F.col("u1y") / F.col("wy")).alias("p1y"), (F.col("u2y") / (F.col("wy") * F.col("wy"))).alias("p2y"), (F.col("pxy") / (F.col("wx") * F.col("wy"))).alias("pxy"))


def _closed(stat: str) -> Column:
    r = recipes.lookup(stat)
    return r.finish(recipes.ColumnAlgebra, {s: F.col(s) for s in (*r.slots, "n")})


def regress_all_pairs(engine: Engine, cols: Sequence[str]) -> DataFrame:
    """(x, y, slope, intercept, mean_x, mean_y, r2) of y on x, in both directions of every pair, from one product sum each."""
    t = _totals(engine, cols)
    back = t.select(F.col("y").alias("x"), F.col("x").alias("y"), "n", F.col("p1y").alias("p1x"), F.col("p2y").alias("p2x"), F.col("p1x").alias("p1y"), F.col("p2x").alias("p2y"), "pxy")
    both = t.unionByName(back)
    return both.select("x", "y", _closed("slope").alias("slope"), _closed("intercept").alias("intercept"), (F.col("p1x") / F.col("n")).alias("mean_x"), (F.col("p1y") / F.col("n")).alias("mean_y"), _closed("r2").alias("r2"))


def similarity_all_pairs(engine: Engine, cols: Sequence[str]) -> DataFrame:
    """(x, y, corr) of every pair x < y by name."""
    return _totals(engine, cols).select("x", "y", _closed("corr").alias("corr"))


def neighbours(similar: DataFrame, k: int) -> DataFrame:
    """(item, neighbour, corr, rank): the k most similar columns of each, ties by name."""
    both = similar.select(F.col("x").alias("item"), F.col("y").alias("neighbour"), "corr").unionByName(similar.select(F.col("y").alias("item"), F.col("x").alias("neighbour"), "corr"))
    best = Window.partitionBy("item").orderBy(F.desc_nulls_last("corr"), "neighbour")
    return both.withColumn("rank", F.row_number().over(best)).where(F.col("rank") <= k)


def predict_cf(near: DataFrame, means: DataFrame, ratings: DataFrame) -> DataFrame:
    """(row, item, estimate): the mean of the item and the similarity-weighted deviations of its neighbours.

    near: neighbours(); means: (item, mean); ratings: (row, item, value), values that are known.
    """
    known = ratings.join(means.select(F.col("item").alias("i"), F.col("mean").alias("m")), F.col("item") == F.col("i")).select("row", F.col("item").alias("neighbour"), (F.col("value") - F.col("m")).alias("off"))
    asked = known.join(F.broadcast(near.select("item", "neighbour", "corr")), "neighbour").groupBy("row", "item").agg(F.sum(F.col("corr") * F.col("off")).alias("a"), F.sum(F.abs("corr")).alias("b"))
    return asked.join(means, "item").select("row", "item", (F.col("mean") + F.when(F.col("b") > 0, F.col("a") / F.col("b")).otherwise(0.0)).alias("estimate"))


def class_ranges(engine: Engine, label: str) -> DataFrame:
    """(class, lo, hi) of a label column whose rows are contiguous by class."""
    return engine.base.groupBy(F.col(label).alias("class")).agg(F.min("pos").alias("lo"), (F.max("pos") + 1).alias("hi"), F.count("*").alias("n"))


def train_gnb(engine: Engine, ranges: Sequence[tuple[str, int, int]], cols: Sequence[str], mode: str = "online") -> DataFrame:
    """(class, col, prior, mean, var) from class ranges (class, lo, hi), as one batch of range queries."""
    queries, names = [], []
    for name, lo, hi in ranges:
        for c in cols:
            for stat in ("mean", "var"):
                names.append((len(queries), str(name), c, (hi - lo) / engine.rows))
                queries.append(Query((c,), lo, hi, stat, len(queries)))
    got = engine.query_batch(queries, mode)
    at = engine.spark.createDataFrame(names, "q long, class string, col string, prior double")
    rows = got.join(F.broadcast(at), F.col("query_id") == F.col("q"))
    return rows.groupBy("class", "col").agg(F.max("prior").alias("prior"), F.max(F.when(F.col("stat") == "mean", F.col("value"))).alias("mean"), F.max(F.when(F.col("stat") == "var", F.col("value"))).alias("var"))


def predict_gnb(model: DataFrame, rows: DataFrame, key: str, cols: Sequence[str], floor: float = 1e-9) -> DataFrame:
    """(key, class): the class with the highest posterior; ties to the first by name.

    The model, classes x columns numbers, becomes one expression: rows are read once and not shuffled.
    """
    found = model.collect()
    least = floor * max([m["var"] for m in found if m["var"]], default=1.0)
    classes = sorted({m["class"] for m in found})
    by = {(m["class"], m["col"]): m for m in found}
    scored = []
    x = F.col("__x")
    for name in classes:
        prior = next(m["prior"] for m in found if m["class"] == name)
        own = [(by[name, c]["mean"], max(by[name, c]["var"], least)) for c in cols]
        fixed = math.log(prior) - sum(0.5 * math.log(2 * math.pi * var) for _, var in own)
        numbers = F.lit([float(v) for v, _ in own]), F.lit([0.5 / v for _, v in own])
        off = F.zip_with(F.zip_with(x, numbers[0], lambda a, m: (a - m) * (a - m)), numbers[1], lambda d, w: d * w)
        scored.append(F.lit(fixed) - F.aggregate(off, F.lit(0.0), lambda a, v: a + v))
    # Arrays, as thousands of terms would be too long for a compiled method.
    wide = rows.select(key, F.array(*[F.col(c).cast("double") for c in cols]).alias("__x"))
    best = wide.select(key, F.array(*scored).alias("scores"))
    names = F.array(*[F.lit(n) for n in classes])
    return best.select(key, F.element_at(names, F.array_position("scores", F.array_max("scores")).cast("int")).alias("class"))


def pair_keys(cols: Sequence[str]) -> list[AggKey]:
    cols = sorted(cols)
    return [AggKey(pair(a, b), "pxy") for i, a in enumerate(cols) for b in cols[i + 1 :]]
