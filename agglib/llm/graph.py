"""Connected components of a distributed edge list."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import few_tasks, materialise


def components(edges: DataFrame, a: str = "a", b: str = "b") -> DataFrame:
    """(node, root) for every node of an edge; root is the smallest node of its component.

    Alternates two contractions: every node hands its larger neighbours to its smallest neighbour,
    then its smaller ones. Both need one minimum per node, which is aggregated before the shuffle;
    the edges shrink to stars around the roots, in a number of rounds that grows with the logarithm of a component.
    """
    x = edges.select(F.greatest(a, b).alias("u"), F.least(a, b).alias("v")).where("u <> v").distinct()
    x = materialise(x, "edges")
    edges = x.count()  # no round makes more than twice as many
    mark = None
    while True:
        both = x.unionByName(x.select(F.col("v").alias("u"), F.col("u").alias("v")))
        least = both.groupBy("u").agg(F.min("v").alias("m")).select(F.col("u").alias("n"), F.least("u", "m").alias("m"))
        large = both.where("v > u").join(least, F.col("u") == F.col("n")).select(F.col("v").alias("u"), F.col("m").alias("v")).where("u <> v").distinct()
        low = large.groupBy("u").agg(F.min("v").alias("m")).withColumnRenamed("u", "n")
        joined = large.join(low, F.col("u") == F.col("n"))
        small = joined.where("v <> m").select(F.col("v").alias("u"), F.col("m").alias("v")).unionByName(joined.select("u", F.col("m").alias("v"))).distinct()
        x = materialise(few_tasks(small, 2 * edges), "edges")
        now = x.agg(F.count("*"), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)"))).first()
        if now == mark:
            break
        mark = now
    return x.select(F.col("u").alias("node"), F.col("v").alias("root")).unionByName(x.select(F.col("v").alias("node"), F.col("v").alias("root")).distinct())
