"""Readers and sinks, and the declaration of numeric columns."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T


@dataclass(frozen=True)
class ColumnSpec:
    """A numeric column of the library. scale: decimal digits kept exactly, as whole numbers; None keeps doubles."""

    name: str
    expr: Column | str | None = None
    scale: int | None = None
    pivot: float = 0.0  # doubles only: subtracted before powers are taken
    nan: str = "keep"  # or 'skip': NaN counts as missing

    def column(self) -> Column:
        c = F.expr(self.expr) if isinstance(self.expr, str) else self.expr if self.expr is not None else F.col(self.name)
        if self.scale is not None:
            # floor(x + 1/2) is the same in every engine
            return F.floor(c.cast("double") * float(10**self.scale) + 0.5).cast("long").alias(self.name)
        c = c.cast("double")
        if self.nan == "skip":
            c = F.when(~F.isnan(c), c)
        return (c - F.lit(self.pivot)).alias(self.name) if self.pivot else c.alias(self.name)


def load(spark: SparkSession, path: str, kind: str = "parquet", schema: T.StructType | str | None = None, **options) -> DataFrame:
    """parquet, orc, json, csv, a table or view (kind='table'), or a table folder."""
    if kind == "table":
        return spark.table(path)
    reader = spark.read.options(**options)
    return (reader.schema(schema) if schema is not None else reader).format(kind).load(path)


def save(df: DataFrame, path: str, kind: str = "parquet", mode: str = "errorifexists", partition_by: list[str] | None = None, **options) -> None:
    writer = df.write.mode(mode).options(**options).format(kind)
    (writer.partitionBy(*partition_by) if partition_by else writer).save(path)


def numeric_specs(df: DataFrame, exact: dict[str, int] | None = None) -> list[ColumnSpec]:
    """A spec for every top-level column that numbers can stand for: numbers, decimals, booleans, timestamps, string lengths."""
    exact, out = exact or {}, []
    for f in df.schema.fields:
        t, c = f.dataType, F.col(f"`{f.name}`")
        if isinstance(t, (T.ByteType, T.ShortType, T.IntegerType, T.LongType)):
            out.append(ColumnSpec(f.name, c, exact.get(f.name, 0)))
        elif isinstance(t, T.DecimalType):
            out.append(ColumnSpec(f.name, c, exact.get(f.name, t.scale)))
        elif isinstance(t, (T.FloatType, T.DoubleType)):
            out.append(ColumnSpec(f.name, c, exact.get(f.name)))
        elif isinstance(t, T.BooleanType):
            out.append(ColumnSpec(f.name, c.cast("int"), 0))
        elif isinstance(t, (T.TimestampType, T.TimestampNTZType)):
            out.append(ColumnSpec(f.name, F.unix_micros(c.cast("timestamp")), 0))
        elif isinstance(t, T.StringType):
            out.append(ColumnSpec(f.name, F.length(c), 0))
    return out


def array_specs(col: str, size: int, prefix: str = "dim_", scale: int | None = None) -> list[ColumnSpec]:
    """A column for each place of an array column."""
    return [ColumnSpec(f"{prefix}{i:02d}", F.get(F.col(col), i), scale) for i in range(size)]


def json_spec(col: str, path: str, name: str, scale: int | None = None) -> ColumnSpec:
    """A number inside a JSON string column."""
    return ColumnSpec(name, F.get_json_object(F.col(col), path).cast("double"), scale)


def positions_by_time(base: DataFrame, times: DataFrame, time_col: str = "ts", asked: str = "at") -> DataFrame:
    """As-of join of moments to positions: for each asked time the number of rows at or before it.

    base: (pos, time_col) in order; times: (asked). Time ranges become position ranges [f(a), f(b)).
    Rows and moments are merged in one sorted pass: no pair of a row and a moment is made.
    """
    from pyspark.sql import Window

    last = base.groupBy(time_col).agg((F.max("pos") + 1).alias("end"))
    day = lambda c: F.date_trunc("day", c)
    both = last.select(F.col(time_col).alias("t"), "end", F.lit(None).cast("boolean").alias("q")).unionByName(times.select(F.col(asked).alias("t"), F.lit(None).cast("long").alias("end"), F.lit(True).alias("q")).distinct())
    both = both.withColumn("day", day(F.col("t")))
    in_day = Window.partitionBy("day").orderBy(F.col("t"), F.col("end").asc_nulls_last())
    here = both.withColumn("seen", F.max("end").over(in_day))
    # What earlier days hold: one row a day.
    days = both.groupBy("day").agg(F.max("end").alias("e")).withColumn("before", F.max("e").over(Window.orderBy("day").rowsBetween(Window.unboundedPreceding, -1)))
    out = here.where("q").join(days.select("day", "before"), "day")
    return out.select(F.col("t").alias(asked), F.coalesce("seen", "before", F.lit(0)).cast("long").alias("pos"))
