"""Windows of events as mergeable leaves: any coarser window is a merge of finer ones."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def event_time(df: DataFrame, ts: str = "ts") -> DataFrame:
    """ts as a timestamp with zone: watermarks need one, and the tables hold times without (session zone UTC)."""
    return df.withColumn(ts, F.col(ts).cast("timestamp"))


def leaves(df: DataFrame, value: str, window: Column, late: str | None = None, ts: str = "ts", by: list[str] | None = None) -> DataFrame:
    """(start, end, by..., n, p1, p2, low, high) of each window: tumbling, sliding or session, batch or stream."""
    x = event_time(df, ts)
    if late:
        x = x.withWatermark(ts, late)
    v = F.col(value).cast("double")
    out = x.groupBy(window.alias("w"), *(by or [])).agg(F.count(value).alias("n"), F.sum(v).alias("p1"), F.sum(v * v).alias("p2"), F.min(v).alias("low"), F.max(v).alias("high"))
    return out.select(F.col("w.start").alias("start"), F.col("w.end").alias("end"), *(by or []), "n", "p1", "p2", "low", "high")


def tumbling(ts: str = "ts", size: str = "12 hours") -> Column:
    return F.window(ts, size)


def sliding(ts: str = "ts", size: str = "7 days", step: str = "1 day") -> Column:
    return F.window(ts, size, step)


def session(ts: str = "ts", gap: str = "30 minutes") -> Column:
    return F.session_window(ts, gap)


def coarser(fine: DataFrame, size: str, by: list[str] | None = None) -> DataFrame:
    """Merge leaves into windows of a multiple of their size."""
    w = F.window("start", size)
    out = fine.groupBy(w.alias("w"), *(by or [])).agg(F.sum("n").alias("n"), F.sum("p1").alias("p1"), F.sum("p2").alias("p2"), F.min("low").alias("low"), F.max("high").alias("high"))
    return out.select(F.col("w.start").alias("start"), F.col("w.end").alias("end"), *(by or []), "n", "p1", "p2", "low", "high")


def moments(merged: DataFrame) -> DataFrame:
    """merged with mean and var."""
    m = F.when(F.col("n") > 0, F.col("p1") / F.col("n"))
    return merged.withColumn("mean", m).withColumn("var", F.greatest(F.lit(0.0), F.col("p2") / F.col("n") - m * m))


def deduplicated(stream: DataFrame, keys: list[str], late: str, ts: str = "ts") -> DataFrame:
    """The first row of each key within the watermark."""
    return event_time(stream, ts).withWatermark(ts, late).dropDuplicatesWithinWatermark(keys)


def with_late(fine: DataFrame, late_rows: DataFrame, value: str, window: Column, ts: str = "ts") -> DataFrame:
    """Leaves with rows that came behind the watermark added: their own leaves merge in."""
    more = leaves(late_rows, value, window, None, ts)
    both = fine.unionByName(more)
    return both.groupBy("start", "end").agg(F.sum("n").alias("n"), F.sum("p1").alias("p1"), F.sum("p2").alias("p2"), F.min("low").alias("low"), F.max("high").alias("high"))
