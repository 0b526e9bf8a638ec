"""Coarser groups and moving spans from chunk leaves instead of base rows, and mean joins over dimensions."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def date_leaves(df: DataFrame, ts: str, value: str, scale: int = 2) -> DataFrame:
    """(y, m, d, n, p1, p2): one exact leaf a day."""
    v = F.floor(F.col(value) * float(10**scale) + 0.5).cast("long").cast("decimal(18,0)")
    t = F.col(ts)
    return df.groupBy(F.year(t).alias("y"), F.month(t).alias("m"), F.dayofmonth(t).alias("d")).agg(F.count(value).alias("n"), F.sum(v).cast("decimal(38,0)").alias("p1"), F.sum((v * v).cast("decimal(38,0)")).cast("decimal(38,0)").alias("p2"))


def rollup(leaves: DataFrame, by: Sequence[str]) -> DataFrame:
    """Sums over all leading parts of `by`, from leaves."""
    return leaves.rollup(*by).agg(F.sum("n").alias("n"), F.sum("p1").cast("decimal(38,0)").alias("p1"), F.sum("p2").cast("decimal(38,0)").alias("p2"))


def cube(leaves: DataFrame, by: Sequence[str]) -> DataFrame:
    """Sums over all subsets of `by`, from leaves."""
    return leaves.cube(*by).agg(F.sum("n").alias("n"), F.sum("p1").cast("decimal(38,0)").alias("p1"), F.sum("p2").cast("decimal(38,0)").alias("p2"))


def moving(leaves: DataFrame, obj: str, span: int, segment: int = 4096) -> DataFrame:
    """(node, n, mean, var): moving statistics over `span` chunks that end at each chunk.

    Windows run within segments of chunks; each segment also gets the span before it, so no window spans the table.
    """
    unit = leaves.where((F.col("obj") == obj) & (F.col("level") == 0) & F.col("agg").isin("p1", "p2"))
    v = F.coalesce(F.col("value").cast("double"), F.col("real"))
    x = unit.groupBy("node").agg(F.max(F.when(F.col("agg") == "p1", v)).alias("p1"), F.max(F.when(F.col("agg") == "p2", v)).alias("p2"), F.max("n").alias("n"))
    own = F.floor(F.col("node") / segment).cast("long")
    last = F.floor((F.col("node") + span - 1) / segment).cast("long")
    x = x.withColumn("home", own).withColumn("seg", F.explode(F.sequence(own, last)))
    w = Window.partitionBy("seg").orderBy("node").rangeBetween(-(span - 1), 0)
    y = x.select("node", "home", "seg", F.sum("n").over(w).alias("n"), F.sum("p1").over(w).alias("p1"), F.sum("p2").over(w).alias("p2")).where("home = seg")
    m = F.col("p1") / F.col("n")
    return y.select("node", "n", m.alias("mean"), F.greatest(F.lit(0.0), F.col("p2") / F.col("n") - m * m).alias("var"))


def by_dimension(facts: DataFrame, key: str, value: str, dims: Sequence[tuple[DataFrame, str, str]], group: Sequence[str], dim_rows: int = 1_000_000) -> DataFrame:
    """Mean and variance of a fact column by attributes of joined dimensions [(table, left key, right key)].

    Facts are aggregated by their key first, so the join carries one row a key.
    """
    v = F.col(value).cast("double")
    x = facts.groupBy(key).agg(F.count(value).alias("n"), F.sum(v).alias("p1"), F.sum(v * v).alias("p2"))
    for table, left, right in dims:
        small = table.limit(dim_rows + 1).count() <= dim_rows
        x = x.join(F.broadcast(table) if small else table, F.col(left) == F.col(right))
    out = x.groupBy(*group).agg(F.sum("n").alias("n"), F.sum("p1").alias("p1"), F.sum("p2").alias("p2"))
    m = F.col("p1") / F.col("n")
    return out.select(*group, "n", m.alias("mean"), F.greatest(F.lit(0.0), F.col("p2") / F.col("n") - m * m).alias("var"))
