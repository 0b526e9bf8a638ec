"""Many queries in one plan: nodes and rests as rows, joined with the library and the base once."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions import recipes, transforms
from ..functions.combiners import Combiner, get
from ..functions.keys import of_slot
from ..operators import chunks
from ..operators.tree import cover_rows
from ..sources.segments import elementary, placed
from ..sources.shared import small as broadcast_if_small
from .query import Plan

#: Rows of query nodes or rests that are broadcast; above it nodes are joined by a shuffle, and rests are cut into segments.
BROADCAST_ROWS = 500_000


def _combiner(slot: str) -> Combiner:
    return get(of_slot(slot).combiner)


def plan_rows(spark: SparkSession, plans: Sequence[Plan], columns: Sequence[str], scales: dict[str, int | None]) -> tuple[DataFrame, DataFrame]:
    """(queries, needs): query_id, stat, x and y (places among columns), scales, chunks, level, rests; and query_id, slot, obj, agg."""
    at = {c: i for i, c in enumerate(columns)}
    q_rows, n_rows = [], []
    for p in plans:
        q = p.query
        x, y = at[q.cols[0]], at[q.cols[-1]]
        q_rows.append((q.query_id, q.stat, x, y, scales[q.cols[0]] or 0, scales[q.cols[-1]] or 0, scales[q.cols[0]] is not None, scales[q.cols[-1]] is not None, p.split.first, p.split.last, p.level, [tuple(r) for r in p.split.rest]))
        n_rows += [(q.query_id, slot, key.obj, key.agg) for slot, key in p.keys.items()]
    queries = spark.createDataFrame(q_rows, "query_id long, stat string, x int, y int, sx int, sy int, ex boolean, ey boolean, first long, last long, lowest int, rest array<struct<lo:long,hi:long>>")
    needs = spark.createDataFrame(n_rows, "query_id long, slot string, obj string, agg string")
    return queries, needs


def probe_rows(queries: DataFrame, needs: DataFrame, log: DataFrame, height: int, small: bool) -> DataFrame:
    """(query_id, slot, value, real, n) from the nodes of each query."""
    nodes = cover_rows(queries.where("first < last").select("query_id", "first", "last", "lowest"), "first", "last", height, F.col("lowest"))
    wanted = nodes.select("query_id", F.col("level").cast("int").alias("level"), "node").join(F.broadcast(needs) if small else needs, "query_id")
    return log.join(F.broadcast(wanted) if small else wanted, ["obj", "agg", "level", "node"]).select("query_id", "slot", "value", "real", "n")


def rest_rows(queries: DataFrame, base: DataFrame, width: int, columns: Sequence[str], scales: dict[str, int | None], slots: Sequence[str], pairwise: bool) -> DataFrame:
    """(query_id, slot, value, real, n) from base rows of the rests, by an equi-join on chunks.

    Rests become the chunks they touch, so a range join is an equi-join and a filter.
    """
    asked = queries.select("query_id", "x", "y", "ex", "ey", "sx", "sy", F.explode("rest").alias("r"))
    asked = asked.select("query_id", "x", "y", "ex", "ey", "sx", "sy", "r.lo", "r.hi", F.explode(F.sequence(F.floor(F.col("r.lo") / width).cast("long"), F.floor((F.col("r.hi") - 1) / width).cast("long"))).alias("chunk"))
    named = {c: f"__c{i}" for i, c in enumerate(columns)}
    rows = base.select("pos", F.floor(F.col("pos") / width).cast("long").alias("chunk"), *[F.col(c).alias(n) for c, n in named.items()])
    both = rows.join(F.broadcast(asked), "chunk").where("pos >= lo AND pos < hi")
    # Only the rows of rests, few of those read, become arrays from which each query takes its columns.
    whole = F.array(*[F.col(n) if scales[c] is not None else F.lit(None).cast("long") for c, n in named.items()])
    real = F.array(*[F.col(n).cast("double") for n in named.values()])
    both = both.select("query_id", "ex", "ey", "sx", "sy", F.get(whole, F.col("x")).alias("xw"), F.get(whole, F.col("y")).alias("yw"), F.get(real, F.col("x")).alias("xr"), F.get(real, F.col("y")).alias("yr"))
    ok_x = F.col("xr").isNotNull()
    ok_xy = ok_x & F.col("yr").isNotNull()
    aggs: list[Column] = []
    for s in slots:
        kind = of_slot(s)
        names = ("x", "y") if s == "pxy" else (s[-1],)
        exact_at = F.col("ex") & F.col("ey") if s == "pxy" else F.col(f"e{names[0]}")
        # y slots, and x slots beside them, count complete pairs; for one column y is x itself
        present = ok_xy if pairwise or s == "pxy" else F.col(f"{names[0]}r").isNotNull()
        if kind.exact:
            v = transforms.apply(kind.transform, *[F.col(f"{n}w") for n in names], exact=True).cast("decimal(38,0)")
            v = F.when(exact_at & present, v)
        else:
            v = F.lit(None).cast("decimal(38,0)")
        units = [F.col(f"{n}r") if kind.exact else F.col(f"{n}r") / F.pow(F.lit(10.0), F.col(f"s{n}")) for n in names]
        d = F.when(present if not kind.exact else ~exact_at & present, transforms.apply(kind.transform, *units).cast("double"))
        f = _combiner(s)
        aggs += [(f.agg(v) if f.whole else F.max(F.lit(None).cast("decimal(38,0)"))).cast("decimal(38,0)").alias(f"v_{s}"), f.agg(d).cast("double").alias(f"r_{s}"), F.sum(present.cast("long")).alias(f"n_{s}")]
    wide = both.groupBy("query_id").agg(*aggs)
    return wide.select("query_id", F.inline(F.array(*[F.struct(F.lit(s).alias("slot"), F.col(f"v_{s}").alias("value"), F.col(f"r_{s}").alias("real"), F.col(f"n_{s}").alias("n")) for s in slots])))


def segment_rows(spark: SparkSession, plans: Sequence[Plan], base: DataFrame, scales: dict[str, int | None]) -> DataFrame:
    """(query_id, slot, value, real, n) from base rows of long rests that overlap.

    The rests cut each other into segments. A row is read and aggregated once, in its segment and for all keys, whatever the
    number of rests that it lies in; each query merges the segments of its rests.
    """
    some = [p for p in plans if p.split.rest]
    segments = elementary([p.split.rest for p in some])
    keys = list(dict.fromkeys(k for p in some for k in p.keys.values()))
    exact, units = {c for c, s in scales.items() if s is not None}, {c: s or 0 for c, s in scales.items()}
    sums = chunks.grouped_leaves(placed(base, "pos", segments).withColumn("chunk", F.col("segment").cast("long")), keys, exact, units)
    mine = [(i, p.query.query_id) for i, p in enumerate(some)]
    owned = [(i, s) for s, x in enumerate(segments) for i in x.owners]
    asks = [(p.query.query_id, slot, key.obj, key.agg) for p in some for slot, key in p.keys.items()]
    at = spark.createDataFrame(owned, "i int, node long").join(broadcast_if_small(spark.createDataFrame(mine, "i int, query_id long"), len(mine)), "i")
    at = at.join(broadcast_if_small(spark.createDataFrame(asks, "query_id long, slot string, obj string, agg string"), len(asks)), "query_id")
    return at.join(broadcast_if_small(sums, len(segments) * len(keys)), ["obj", "agg", "node"]).select("query_id", "slot", "value", "real", "n")


def finish(queries: DataFrame, rows: DataFrame, slots: Sequence[str], stats: Sequence[str]) -> DataFrame:
    """(query_id, stat, value, n): merge the rows of each query slot by slot and close each statistic."""
    aggs: list[Column] = []
    for s in slots:
        f = _combiner(s)
        mine = F.col("slot") == s
        whole = f.combine(F.when(mine, F.col("value"))) if f.whole else F.max(F.lit(None).cast("decimal(38,0)"))
        aggs += [whole.cast("decimal(38,0)").alias(f"v_{s}"), f.combine(F.when(mine, F.col("real"))).cast("double").alias(f"r_{s}"), F.sum(F.when(mine, F.col("n"))).alias(f"n_{s}")]
    wide = queries.select("query_id", "stat", "sx", "sy").join(rows.groupBy("query_id").agg(*aggs), "query_id", "left")
    # Each step a projection of its own, so that no formula repeats what it is made of.
    units = {}
    for s in slots:
        px, py = recipes.slot_power(s)
        scale = F.pow(F.lit(10.0), F.col("sx") * px + F.col("sy") * py) if of_slot(s).exact else F.lit(1.0)
        units[s] = F.coalesce(F.col(f"v_{s}").cast("double") / scale, F.col(f"r_{s}"))
    rows_n = F.lit(0).cast("long")
    for stat in stats:
        rows_n = F.when(F.col("stat") == stat, F.coalesce(F.col(f"n_{recipes.lookup(stat).slots[0]}"), F.lit(0))).otherwise(rows_n)
    wide = wide.withColumn("n", rows_n)
    # Variances and the covariance of whole numbers from whole numbers: no cancellation, and zero is zero.
    exact: dict[str, Column] = {}
    for name, (a, b, c) in recipes.SPREADS.items():
        if {a, b, c} <= set(slots):
            px, py = recipes.slot_power(a)
            unit = F.pow(F.lit(10.0), F.col("sx") * px + F.col("sy") * py)
            whole = F.try_subtract(F.try_multiply(F.col("n").cast("decimal(20,0)"), F.col(f"v_{a}")), F.try_multiply(F.col(f"v_{b}"), F.col(f"v_{c}")))
            exact[name] = F.when(F.col("n") > 0, whole.cast("double") / (F.col("n").cast("double") * F.col("n").cast("double") * unit))
    wide = wide.select("query_id", "stat", "n", *[u.alias(f"u_{s}") for s, u in units.items()], *[x.alias(f"x_{k}") for k, x in exact.items()])
    wide = wide.withColumn("nd", F.col("n").cast("double"))
    values = {s: F.col(f"u_{s}") for s in slots} | {"n": F.col("nd")}
    terms = recipes.shared_terms(recipes.ColumnAlgebra, values)
    wide = wide.withColumns({f"t_{k}": F.coalesce(F.col(f"x_{k}"), c) if k in exact else c for k, c in terms.items()})
    values |= {k: F.col(f"t_{k}") for k in terms}
    done = []
    for stat in stats:
        own = {k: c for k, c in values.items() if k in ("n", *terms) or k in recipes.lookup(stat).slots}
        closed = recipes.lookup(stat).finish(recipes.ColumnAlgebra, own).cast("double")
        done.append(F.when((F.col("stat") == stat) & ((F.col("n") > 0) | F.lit(stat == "count")), closed))
    return wide.select("query_id", "stat", F.coalesce(*done, F.lit(None).cast("double")).alias("value"), "n")


def answer(spark: SparkSession, plans: Sequence[Plan], base: DataFrame, log: DataFrame | None, width: int, height: int, columns: Sequence[str], scales: dict[str, int | None], nulls: bool) -> DataFrame:
    """(query_id, stat, value, n) of library statistics, in one plan."""
    used = list(dict.fromkeys(c for p in plans for c in p.query.cols))
    queries, needs = plan_rows(spark, plans, used, scales)
    stats = list(dict.fromkeys(p.query.stat for p in plans))
    slots = list(dict.fromkeys(s for stat in stats for s in recipes.lookup(stat).slots))
    nodes = sum(len(p.nodes) * len(p.keys) for p in plans)
    rests = [r for p in plans for r in p.split.rest]
    parts = []
    if log is not None and nodes:
        keys = {k for p in plans for k in p.keys.values()}
        mine = log.where(F.col("obj").isin(sorted({k.obj for k in keys}))) if len(keys) <= 200 else log
        parts.append(probe_rows(queries, needs, mine, height, nodes <= BROADCAST_ROWS))
    if rests:
        touched = sum((b - 1) // width - a // width + 1 for a, b in rests)
        low, high = min(a for a, _ in rests), max(b for _, b in rests)
        rows = base.where((F.col("pos") >= low) & (F.col("pos") < high)).select("pos", *used)
        if touched <= BROADCAST_ROWS:
            parts.append(rest_rows(queries, rows, width, used, scales, slots, nulls))
        else:
            parts.append(segment_rows(spark, plans, rows, scales))
    if not parts:
        empty = spark.createDataFrame([], "query_id long, slot string, value decimal(38,0), real double, n long")
        return finish(queries, empty, slots, stats)
    rows = parts[0]
    for p in parts[1:]:
        rows = rows.unionByName(p)
    return finish(queries, rows, slots, stats)
