"""Dense positions from a declared total order, and the clustered copy that residual scans read."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..sources.shared import materialise

#: Rows of one partition folder of the clustered copy.
SEGMENT_ROWS = 1 << 22


def assign(df: DataFrame, order_by: Sequence[str | Column], partitions: int | None = None, keep: Sequence[Column] | None = None) -> DataFrame:
    """df, or the columns `keep` of it, with pos: 0-based, dense, in the declared order, which must be total.

    Rows are range-partitioned and sorted once; each partition's count gives its first position. Only
    one number a partition reaches the driver; no window spans partitions.
    """
    spark = df.sparkSession
    n = partitions or int(spark.conf.get("spark.sql.shuffle.partitions"))
    ranged = df.repartitionByRange(n, *order_by).sortWithinPartitions(*order_by)
    numbered = materialise(ranged.select(*(["*"] if keep is None else keep), F.monotonically_increasing_id().alias("__m")), "ordered")
    part, row = F.shiftright("__m", 33), F.col("__m").bitwiseAND((1 << 33) - 1)
    counts = sorted((r.p, r.n) for r in numbered.groupBy(part.alias("p")).agg(F.count("*").alias("n")).collect())
    first, rows = 0, []
    for p, count in counts:
        rows.append((p, first))
        first += count
    starts = spark.createDataFrame(rows, "__p long, __first long")
    return numbered.join(F.broadcast(starts), part == F.col("__p")).withColumn("pos", F.col("__first") + row).drop("__m", "__p", "__first")


def verify_dense(positioned: DataFrame) -> DataFrame:
    """One row: rows, lowest and highest position, distinct positions, ok."""
    x = positioned.agg(F.count("*").alias("rows"), F.min("pos").alias("low"), F.max("pos").alias("high"), F.countDistinct("pos").alias("positions"))
    return x.withColumn("ok", (F.col("rows") == F.col("positions")) & ((F.col("rows") == 0) | ((F.col("low") == 0) & (F.col("high") == F.col("rows") - 1))))


def cluster(positioned: DataFrame, columns: Sequence[Column], segment_rows: int = SEGMENT_ROWS) -> DataFrame:
    """The base copy: pos, columns, seg; files in folders by seg, sorted by pos, so that position ranges prune folders and row groups."""
    x = positioned.select("pos", *columns, F.floor(F.col("pos") / segment_rows).cast("long").alias("seg"))
    return materialise(x.sortWithinPartitions("seg", "pos"), "base", partition_by=["seg"])  # the order that the writer asks for, so it sorts once
