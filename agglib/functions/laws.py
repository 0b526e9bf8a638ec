"""Checks of the law that makes reuse right: a combiner over parts equals the combiner over the whole."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from . import combiners, transforms


def check_partition(df: DataFrame, col: str, transform: str, combiner: str, part: Column, tolerance: float = 1e-9) -> DataFrame:
    """One row: combiner over the whole, over the parts' results, and whether they agree."""
    f = combiners.get(combiner)
    x = df.select(transforms.apply(transform, col).cast("double").alias("v"), part.alias("part"))
    parts = x.groupBy("part").agg(f.agg(F.col("v")).alias("v"))
    merged = parts.agg(f.combine(F.col("v")).cast("double").alias("merged"))
    whole = x.agg(f.agg(F.col("v")).cast("double").alias("whole"))
    close = F.abs(F.col("whole") - F.col("merged")) <= tolerance * F.greatest(F.lit(1.0), F.abs("whole"))
    return whole.crossJoin(F.broadcast(merged)).withColumn("ok", F.coalesce(close, F.col("whole").isNull() & F.col("merged").isNull()))
