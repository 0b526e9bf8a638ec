"""Aggregate trees over chunks: levels, canonical covers, layouts, wider fan-out and prefix sums."""

from __future__ import annotations

from collections.abc import Callable, Iterator

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..functions import combiners
from ..functions.keys import KINDS, combiner_of


def height_of(chunks: int, fanout: int = 2) -> int:
    """Levels above the leaves until one node covers all chunks."""
    h, span = 0, 1
    while span < chunks:
        span *= fanout
        h += 1
    return h


def merged(group: list[str], log: DataFrame) -> DataFrame:
    """Merge rows of the log by `group`, which names obj and agg among others, each aggregate by its own combiner."""
    by: dict[str, list[str]] = {}
    for agg, kind in KINDS.items():
        if kind.combiner != "sum":
            by.setdefault(kind.combiner, []).append(agg)
    aggs = [F.sum("value").cast("decimal(38,0)").alias("__v"), F.sum("real").alias("__r")]
    for name in by:
        f = combiners.get(name)
        value = f.combine(F.col("value")) if f.whole else F.max(F.lit(None).cast("decimal(38,0)"))
        aggs += [value.cast("decimal(38,0)").alias(f"__v_{name}"), f.combine(F.col("real")).cast("double").alias(f"__r_{name}")]
    x = log.groupBy(*group).agg(*aggs, F.sum("n").alias("n"), F.sum("leaves").alias("leaves"))

    def pick(side: str) -> Column:
        out = F.col(f"__{side}")
        for name, names in by.items():
            out = F.when(F.col("agg").isin(names), F.col(f"__{side}_{name}")).otherwise(out)
        return out

    return x.select(*group, pick("v").alias("value"), pick("r").alias("real"), "n", "leaves")


def lifted(rows: DataFrame, low: Column, high: Column, fanout: int = 2) -> DataFrame:
    """Each row of the log once for every level from low to high, at the node above it there."""
    x = rows.withColumn("__to", F.explode(F.sequence(low.cast("int"), high.cast("int"))))
    step = F.col("__to") - F.col("level")
    if fanout == 2:
        up = F.call_function("shiftright", F.col("node"), step)
    else:
        up = F.floor(F.col("node") / F.pow(F.lit(float(fanout)), step)).cast("long")
    return x.withColumn("node", up).withColumn("level", F.col("__to")).drop("__to")


def build_levels(leaves: DataFrame, height: int, fanout: int = 2, above: int = 0) -> DataFrame:
    """The rows of the levels from `above` to height that rows of one level contribute to. Rows of one node from several calls merge to its value.

    Each leaf is lifted to its ancestors; the sums of a partition's leaves are formed before the one
    shuffle, so few rows a node cross it.
    """
    out = merged(["obj", "agg", "level", "node"], lifted(leaves, F.lit(above), F.lit(height), fanout))
    return out.select("obj", "agg", F.col("level").cast("int").alias("level"), "node", "value", "real", "n", "leaves")


#: Levels that one pass lifts rows to, in trees higher than twice that.
STRIDE = 8


def level_parts(leaves: DataFrame, height: int, write: Callable[[DataFrame], DataFrame], low_levels: Callable[[int], DataFrame] | None = None) -> Iterator[DataFrame]:
    """The rows of all levels, in parts that are written by `write`: high trees a few levels at a time, each part from the top of the one before.

    So a leaf is lifted to STRIDE levels instead of all, and the next pass begins with 1 / 2^STRIDE of the rows.
    low_levels(top): another way to the rows of the first part, which holds most of them.
    """
    if height <= 2 * STRIDE:
        yield write(build_levels(leaves, height))
        return
    rows, low = leaves, 0
    while low < height:
        top = min(height, low + STRIDE)
        part = write(low_levels(top) if low_levels and not low else build_levels(rows, top, 2, low + 1 if low else 0))
        yield part
        rows, low = part.where(F.col("level") == top), top


def cover(first: int, last: int, min_level: int = 0, fanout: int = 2) -> list[tuple[int, int]]:
    """(level, node): the maximal nodes whose chunks make up [first, last). Both ends lie on borders of min_level."""
    out, level, span = [], min_level, fanout**min_level
    lo, hi = -(-first // span), last // span
    while lo < hi:
        while lo < hi and lo % fanout:
            out.append((level, lo))
            lo += 1
        while lo < hi and hi % fanout:
            hi -= 1
            out.append((level, hi))
        lo, hi, level = lo // fanout, hi // fanout, level + 1
    return out


def cover_rows(df: DataFrame, first: str, last: str, height: int, min_level: Column | None = None) -> DataFrame:
    """df with (level, node) of the binary cover of [first, last), one row a node.

    On level l the borders are ceil(first / 2^l) and floor(last / 2^l); an odd left border gives its own
    node and an odd right border the node before it, as long as the left lies before the right.
    """
    lowest = min_level if min_level is not None else F.lit(0)
    x = df.withColumn("level", F.explode(F.sequence(lowest, F.greatest(lowest, F.lit(height)))))
    span = F.call_function("shiftleft", F.lit(1).cast("long"), F.col("level"))
    x = x.withColumn("__l", F.call_function("shiftright", F.col(first) + span - 1, F.col("level"))).withColumn("__r", F.call_function("shiftright", F.col(last), F.col("level")))
    left = F.when((F.col("__l") % 2 == 1) & (F.col("__l") < F.col("__r")), F.col("__l"))
    right = F.when((F.col("__r") % 2 == 1) & (F.col("__l") + F.col("__l") % 2 < F.col("__r")), F.col("__r") - 1)
    x = x.withColumn("node", F.explode(F.filter(F.array(left, right), lambda v: v.isNotNull())))
    return x.drop("__l", "__r")


def layout_cost(b: int, c: int, h: int, layout: str) -> tuple[int, float]:
    """(nodes, depth) of a library with b aggregates (half of 2b slots a column), c columns and h chunks a column."""
    import math

    if layout == "single":
        return 2 * b * c * h - 1, math.log2(b * c * h)
    if layout == "per_column":
        return 2 * b * c * h - c, math.log2(b * h)
    if layout == "per_stat":
        return 2 * b * c * h - b, math.log2(c * h)
    if layout == "per_column_stat":
        return 2 * b * c * h - b * c, math.log2(h)
    raise ValueError(layout)


LAYOUTS = {"single": [], "per_column": ["obj"], "per_stat": ["agg"], "per_column_stat": ["obj", "agg"]}


def build_layout(leaves: DataFrame, layout: str) -> DataFrame:
    """Trees of another layout: (tree, level, node, leaves), leaves of a tree in the order (obj, agg, node).

    Only the shape differs from `build_levels`: a node of a mixed tree spans keys, so it counts leaves.
    """
    by = LAYOUTS[layout]
    tree = F.concat_ws("/", *by) if by else F.lit("all")
    x = leaves.select(tree.alias("tree"), "obj", "agg", "node")
    at = Window.partitionBy("tree").orderBy("obj", "agg", "node")
    x = x.withColumn("slot", F.row_number().over(at) - 1).withColumn("size", F.count("*").over(Window.partitionBy("tree")))
    height = F.ceil(F.log2(F.greatest(F.col("size"), F.lit(1)))).cast("int")
    x = x.select("tree", F.explode(F.sequence(F.lit(0), height)).alias("level"), "slot")
    return x.groupBy("tree", "level", F.call_function("shiftright", F.col("slot"), F.col("level")).alias("node")).agg(F.count("*").alias("leaves"))


def prefix(leaves: DataFrame, block: int = 4096) -> DataFrame:
    """(obj, agg, node, value, real, n): running sums before each leaf, for combiners with an inverse.

    Sums run inside blocks of leaves; the sums of whole blocks before are one row a block.
    """
    fixed = [a for a in KINDS if combiner_of(a).name != "sum"]
    x = leaves.where(~F.col("agg").isin(fixed)).withColumn("block", F.floor(F.col("node") / block).cast("long"))
    inner = Window.partitionBy("obj", "agg", "block").orderBy("node").rowsBetween(Window.unboundedPreceding, -1)
    outer = Window.partitionBy("obj", "agg").orderBy("block").rowsBetween(Window.unboundedPreceding, -1)
    zero = {"value": F.lit(0).cast("decimal(38,0)"), "real": F.lit(0.0), "n": F.lit(0).cast("long")}
    totals = x.groupBy("obj", "agg", "block").agg(*[F.sum(c).alias(c) for c in zero])
    before = totals.select("obj", "agg", "block", *[F.coalesce(F.sum(c).over(outer), z).alias(f"__{c}") for c, z in zero.items()])
    here = x.select("obj", "agg", "block", "node", *[F.coalesce(F.sum(c).over(inner), z).alias(c) for c, z in zero.items()])
    both = here.join(before, ["obj", "agg", "block"])
    return both.select("obj", "agg", "node", *[(F.col(c) + F.col(f"__{c}")).cast("decimal(38,0)" if c == "value" else "double" if c == "real" else "long").alias(c) for c in zero])
