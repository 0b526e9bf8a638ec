"""Other forms of the library that answer the same queries: wider fan-out, prefix sums, trees that hold several keys.

They are built from the leaves of the keys that queries need, and answer in one plan: covers become rows, rests are
read as in the engine.
"""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.keys import AggKey, combiner_of
from ..plans import batch
from ..plans.engine import Engine
from ..plans.query import Plan, Query
from ..sources.shared import materialise, small
from . import chunks, tree

LAYOUTS = ("single", "per_column", "per_stat", "per_column_stat")


def _plans(engine: Engine, queries: Sequence[Query]) -> list[Plan]:
    return [engine.plan(q) for q in queries]


def _leaves(engine: Engine, keys: Sequence[AggKey]) -> DataFrame:
    whole = engine.base.where(F.col("pos") < engine.full_chunks * engine.width)
    cols = sorted({c for k in keys for c in k.columns})
    return materialise(tree.merged(["obj", "agg", "level", "node"], chunks.leaves_of(whole.select("pos", *cols), keys, engine.width, engine.exact, engine.unit_scales)), "variant-leaves")


def _finish(engine: Engine, plans: list[Plan], found: DataFrame) -> DataFrame:
    """(query_id, stat, value, n): node rows (query_id, slot, value, real, n) and the rests, closed."""
    used = list(dict.fromkeys(c for p in plans for c in p.query.cols))
    queries, _ = batch.plan_rows(engine.spark, plans, used, engine.scales)
    stats = list(dict.fromkeys(p.query.stat for p in plans))
    slots = list(dict.fromkeys(s for p in plans for s in p.keys))
    rests = [r for p in plans for r in p.split.rest]
    rows = found.select("query_id", "slot", "value", "real", "n")
    if rests:
        base = engine.base.where((F.col("pos") >= min(a for a, _ in rests)) & (F.col("pos") < max(b for _, b in rests))).select("pos", *used)
        touched = sum((b - 1) // engine.width - a // engine.width + 1 for a, b in rests)
        rows = rows.unionByName(batch.rest_rows(queries, base, engine.width, used, engine.scales, slots, touched <= batch.BROADCAST_ROWS, bool(engine.nulls)))
    return batch.finish(queries, rows, slots, stats)


def _asked(engine: Engine, rows: list[tuple], schema: str) -> DataFrame:
    return small(engine.spark.createDataFrame(rows, schema), len(rows))


def by_fanout(engine: Engine, queries: Sequence[Query], fanout: int = 16) -> DataFrame:
    """Trees whose nodes have `fanout` children: fewer levels, more nodes a level in a cover."""
    plans = _plans(engine, queries)
    keys = list(dict.fromkeys(k for p in plans for k in p.keys.values()))
    nodes = tree.build_levels(_leaves(engine, keys), tree.height_of(max(1, engine.full_chunks), fanout), fanout)
    rows = [(p.query.query_id, s, k.obj, k.agg, level, node) for p in plans for s, k in p.keys.items() for level, node in tree.cover(p.split.first, p.split.last, 0, fanout)]
    asked = _asked(engine, rows, "query_id long, slot string, obj string, agg string, level int, node long")
    return _finish(engine, plans, asked.join(nodes, ["obj", "agg", "level", "node"]))


def by_prefix(engine: Engine, queries: Sequence[Query]) -> DataFrame:
    """Running sums before each chunk: two of them a key, for aggregates with an inverse."""
    plans = _plans(engine, queries)
    keys = list(dict.fromkeys(k for p in plans for k in p.keys.values()))
    if fixed := [k for k in keys if combiner_of(k.agg).inverse is None]:
        raise ValueError(f"no differences of {fixed}")
    leaves = _leaves(engine, keys)
    # One more leaf, without rows, behind the last, so that the sum before it is that of all.
    none = leaves.groupBy("obj", "agg").agg((F.max("node") + 1).alias("node")).select("obj", "agg", F.lit(0).alias("level"), "node", F.lit(None).cast("decimal(38,0)").alias("value"), F.lit(None).cast("double").alias("real"), F.lit(0).cast("long").alias("n"), F.lit(0).cast("long").alias("leaves"))
    sums = tree.prefix(leaves.unionByName(none))
    rows = [(p.query.query_id, s, k.obj, k.agg, node, sign) for p in plans if p.split.first < p.split.last for s, k in p.keys.items() for node, sign in ((p.split.first, -1), (p.split.last, 1))]
    found = _asked(engine, rows, "query_id long, slot string, obj string, agg string, node long, sign int").join(sums, ["obj", "agg", "node"])
    whole = {(k.obj, k.agg): chunks.is_exact(k, engine.exact) for k in keys}
    exact = F.concat_ws("/", "obj", "agg").isin([f"{o}/{a}" for (o, a), e in whole.items() if e])
    signed = found.select("query_id", "slot", F.when(exact, F.col("value") * F.col("sign")).cast("decimal(38,0)").alias("value"), F.when(~exact, F.col("real") * F.col("sign")).alias("real"), (F.col("n") * F.col("sign")).alias("n"))
    return _finish(engine, plans, signed)


def by_layout(engine: Engine, queries: Sequence[Query], layout: str) -> DataFrame:
    """Trees over the leaves of several keys, one key after the other: a cover inside a key's run of leaves holds that key alone."""
    if layout not in LAYOUTS:
        raise ValueError(layout)
    plans = _plans(engine, queries)
    keys = sorted(dict.fromkeys(k for p in plans for k in p.keys.values()))
    if fixed := [k for k in keys if combiner_of(k.agg).name != "sum"]:
        raise ValueError(f"trees of several keys hold sums, not {fixed}")
    by = tree.LAYOUTS[layout]
    name = lambda k: "/".join({"obj": k.obj, "agg": k.agg}[x] for x in by) or "all"
    first: dict[AggKey, int] = {}
    size: dict[str, int] = {}
    for k in keys:
        first[k] = size.get(name(k), 0)
        size[name(k)] = first[k] + engine.full_chunks
    at = _asked(engine, [(k.obj, k.agg, name(k), first[k]) for k in keys], "obj string, agg string, tree string, first long")
    # A tree is a key of its own here: obj is its name, agg says sum.
    leaves = _leaves(engine, keys).join(at, ["obj", "agg"]).select(F.col("tree").alias("obj"), F.lit("p1").alias("agg"), "level", (F.col("node") + F.col("first")).alias("node"), "value", "real", "n", "leaves")
    nodes = tree.build_levels(leaves, tree.height_of(max(size.values(), default=1)))
    rows = [(p.query.query_id, s, name(k), level, node) for p in plans for s, k in p.keys.items() if p.split.first < p.split.last for level, node in tree.cover(first[k] + p.split.first, first[k] + p.split.last)]
    asked = _asked(engine, rows, "query_id long, slot string, obj string, level int, node long")
    return _finish(engine, plans, asked.join(nodes, ["obj", "level", "node"]))
