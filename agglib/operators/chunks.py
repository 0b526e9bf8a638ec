"""Leaves: basic aggregates of fixed runs of rows, for many keys in one pass."""

from __future__ import annotations

import math
from collections.abc import Iterable, Iterator, Sequence

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions import combiners, transforms
from ..functions.keys import KINDS, AggKey
from ..sources.segments import Segment, elementary, placed
from . import arrays

#: The columns of the aggregate log: exact sums in value, floating ones in real, rows that count in n, leaves below in leaves.
LOG = "obj string, agg string, level int, node long, value decimal(38,0), real double, n long, leaves long"


def with_chunk(df: DataFrame, width: int) -> DataFrame:
    return df.withColumn("chunk", F.floor(F.col("pos") / width).cast("long"))


def is_exact(key: AggKey, exact: Iterable[str]) -> bool:
    held = set(exact)
    return KINDS[key.agg].exact and all(c in held for c in key.columns)


def counted(key: AggKey) -> Column:
    """Whether a row counts for a key: its columns are present."""
    out = F.col(key.columns[0]).isNotNull()
    for c in key.columns[1:]:
        out = out & F.col(c).isNotNull()
    return out


def transformed(key: AggKey, exact: bool, scales: dict[str, int]) -> Column:
    kind = KINDS[key.agg]
    cols = [F.col(c) for c in (key.columns if kind.bivariate else key.columns[:1])]
    if not kind.exact:  # in the columns' own units
        cols = [c.cast("double") / float(10 ** scales.get(name, 0)) for c, name in zip(cols, key.columns, strict=False)]
    return transforms.apply(kind.transform, *cols, exact=exact)


def aggregates(key: AggKey, exact: Iterable[str], scales: dict[str, int], at: Column | None = None) -> list[Column]:
    """[value, n] of a key over whatever rows are grouped; at: only rows that satisfy it."""
    whole = is_exact(key, exact)
    kind = KINDS[key.agg]
    v = transformed(key, whole, scales)
    v = F.when(at, v) if at is not None else v
    value = combiners.get(kind.combiner).agg(v.cast("decimal(38,0)") if whole else v.cast("double"))
    ok = counted(key) if at is None else counted(key) & at
    return [value.cast("decimal(38,0)") if whole else value, F.sum(ok.cast("long"))]


def build_leaves(base: DataFrame, keys: Sequence[AggKey], width: int, exact: Iterable[str], scales: dict[str, int], batch: int = 400) -> DataFrame:
    """(obj, agg, level 0, node, value, real, n, leaves) of every chunk of base and every key.

    One grouped pass over base for each `batch` of keys; partial sums meet only for chunks that a
    partition border cuts.
    """
    return grouped_leaves(with_chunk(base, width), keys, exact, scales, batch)


def grouped_leaves(rows: DataFrame, keys: Sequence[AggKey], exact: Iterable[str], scales: dict[str, int], batch: int = 400) -> DataFrame:
    """The same of rows that name their group in `chunk`."""
    exact = set(exact)
    out = None
    for b in range(0, len(keys), batch):
        some = list(keys)[b : b + batch]
        named: list[Column] = []
        for i, key in enumerate(some):
            value, n = aggregates(key, exact, scales)
            named += [value.alias(f"v{i}"), n.alias(f"n{i}")]
        wide = rows.groupBy("chunk").agg(*named)
        one = []
        for i, key in enumerate(some):
            whole = is_exact(key, exact)
            value = F.col(f"v{i}").cast("decimal(38,0)") if whole else F.lit(None).cast("decimal(38,0)")
            real = F.lit(None).cast("double") if whole else F.col(f"v{i}").cast("double")
            one.append(F.struct(F.lit(key.obj).alias("obj"), F.lit(key.agg).alias("agg"), F.lit(0).alias("level"), F.col("chunk").alias("node"), value.alias("value"), real.alias("real"), F.col(f"n{i}").alias("n"), F.lit(1).cast("long").alias("leaves")))
        long = wide.select(F.inline(F.array(*one)))
        out = long if out is None else out.unionByName(long)
    return out


#: Keys up to which the lowest levels are built with a column for each key.
WIDE_KEYS = 64


#: Transforms that are products of their columns, as many as the power of their aggregate says.
_PRODUCTS = ("x", "x2", "x3", "x4", "xy", "a", "b", "a2", "b2")


def short_keys(base: DataFrame, keys: Sequence[AggKey], exact: Iterable[str], rows: int) -> set[AggKey]:
    """The keys whose values over any so many rows of base fit 64 bits, by the largest number of each column: plain sums are exact for them."""
    held = set(exact)
    some = [k for k in keys if is_exact(k, held) and KINDS[k.agg].transform in _PRODUCTS and KINDS[k.agg].combiner in ("sum", "min", "max")]
    cols = sorted({c for k in some for c in k.columns})
    if not cols:
        return set()
    ends = base.agg(*[f(c).alias(f"{n}_{i}") for i, c in enumerate(cols) for n, f in (("low", F.min), ("high", F.max))]).first()
    largest = {c: max(abs(ends[f"low_{i}"] or 0), abs(ends[f"high_{i}"] or 0)) for i, c in enumerate(cols)}
    fits = lambda k: rows * math.prod(max(1, largest[c]) ** p for c, p in zip(k.columns, KINDS[k.agg].power, strict=False)) < 2**63
    return {k for k in some if fits(k)}


def low_levels(base: DataFrame, missing: dict[AggKey, list[tuple[int, int]]], width: int, exact: Iterable[str], scales: dict[str, int], top: int) -> DataFrame:
    """The log's rows of the levels 0 to top over the chunks that each key misses, as `build_levels` gives them of the leaves.

    Keys of whole-number columns are aggregated as arrays. For others, all keys of a node stand in one row until the end, and the
    rows below a node of level `top` meet in one partition: base rows are shuffled once, and neither leaves nor nodes after that.
    """
    exact, keys = set(exact), list(missing)
    if arrays.serves(keys, exact):
        return arrays.low_levels(base, missing, width, exact, scales, top)
    short = short_keys(base, keys, exact, width << top)
    rows = with_chunk(base, width).withColumn("block", F.call_function("shiftright", "chunk", F.lit(top))).repartition("block")
    named: list[Column] = []
    for i, key in enumerate(keys):
        value, n = aggregates(key, exact, scales)
        if key in short:
            value = combiners.get(KINDS[key.agg].combiner).agg(transformed(key, False, scales))
        named += [value.alias(f"v{i}"), n.alias(f"n{i}")]
    wide = rows.groupBy("block", "chunk").agg(*named)
    parts = list(missing.values())
    if all(p == parts[0] for p in parts):
        wide = placed(wide, "chunk", [Segment(a, b, ()) for a, b in parts[0]]).withColumns({f"l{i}": F.lit(1).cast("long") for i in range(len(keys))})
    else:
        wide = placed(wide, "chunk", elementary(parts))
        wide = wide.withColumns({f"l{i}": F.array_contains("owners", i).cast("long") for i in range(len(keys))})
        wide = wide.withColumns({f"{c}{i}": F.when(F.col(f"l{i}") == 1, F.col(f"{c}{i}")) for i in range(len(keys)) for c in "vn"})
    wide = wide.withColumn("level", F.explode(F.sequence(F.lit(0), F.lit(top)))).withColumn("node", F.call_function("shiftright", "chunk", F.col("level")))
    again, each = [], []
    for i, key in enumerate(keys):
        whole, f = is_exact(key, exact), combiners.get(KINDS[key.agg].combiner)
        again += [f.combine(F.col(f"v{i}")).cast("long" if key in short else "decimal(38,0)" if whole else "double").alias(f"v{i}"), F.sum(f"n{i}").alias(f"n{i}"), F.sum(f"l{i}").alias(f"l{i}")]
        none = F.lit(None).cast("double" if whole else "decimal(38,0)")
        value, real = (F.col(f"v{i}").cast("decimal(38,0)"), none) if whole else (none, F.col(f"v{i}"))
        each.append(F.struct(F.lit(key.obj).alias("obj"), F.lit(key.agg).alias("agg"), F.col("level"), F.col("node"), value.alias("value"), real.alias("real"), F.col(f"n{i}").alias("n"), F.col(f"l{i}").alias("leaves")))
    nodes = wide.groupBy("block", "level", "node").agg(*again)
    return nodes.select(F.inline(F.array(*each))).where("leaves > 0")


#: Pairs from which products are formed as matrices rather than as one expression each.
MANY_PAIRS = 64


def leaves_of(base: DataFrame, keys: Sequence[AggKey], width: int, exact: Iterable[str], scales: dict[str, int]) -> DataFrame:
    """Leaves of all keys: single columns and few pairs by expressions, many pairs by matrix products."""
    exact = set(exact)
    pairs = [k for k in keys if KINDS[k.agg].bivariate]
    whole = {is_exact(k, exact) for k in pairs}
    if len(pairs) <= MANY_PAIRS or len(whole) > 1:
        return build_leaves(base, keys, width, exact, scales)
    out = gram_leaves(base, pairs, width, whole.pop())
    rest = [k for k in keys if not KINDS[k.agg].bivariate]
    return out.unionByName(build_leaves(base, rest, width, exact, scales)) if rest else out


def gram_leaves(base: DataFrame, keys: Sequence[AggKey], width: int, whole: bool) -> DataFrame:
    """Leaves of bivariate keys from one matrix product a chunk: X'X for products, X'M and its like for sums of complete pairs.

    Rows come in order of position within a partition, so each run of rows of a chunk is one block; a chunk
    that a batch or partition cuts gives several rows, which merge as all rows of the log do.
    """
    cols = sorted({c for k in keys for c in k.columns})
    at = {c: i for i, c in enumerate(cols)}
    left, right = (np.array([at[k.columns[i]] for k in keys]) for i in (0, 1))
    kinds = [k.agg for k in keys]
    picks = {a: np.array([i for i, k in enumerate(kinds) if k == a]) for a in dict.fromkeys(kinds)}
    objs, aggs = pa.array([k.obj for k in keys]), pa.array(kinds)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            if not batch.num_rows:
                continue
            pos = batch.column(0).to_numpy(zero_copy_only=False).astype(np.int64)
            raw = np.stack([c.cast(pa.float64()).to_numpy(zero_copy_only=False) for c in batch.columns[1:]], axis=1)
            has = np.stack([np.asarray(c.is_valid()) for c in batch.columns[1:]], axis=1).astype(float)
            x = np.where(has > 0, raw, 0.0)
            chunk = pos // width
            cut = np.flatnonzero(np.r_[True, chunk[1:] != chunk[:-1], True])
            for a, b in zip(cut, cut[1:], strict=False):
                m, h = x[a:b], has[a:b]
                if whole and np.abs(m).max(initial=0) ** 2 * (b - a) >= 2.0**53:
                    # large whole numbers: products of Python integers
                    big = m.astype(np.int64).astype(object)
                    mm, mh, qh = big.T @ big, big.T @ h.astype(np.int64).astype(object), (big * big).T @ h.astype(np.int64).astype(object)
                else:
                    mm, mh, qh = m.T @ m, m.T @ h, (m * m).T @ h
                tables = {"pxy": mm[left, right], "p1a": mh[left, right], "p1b": mh[right, left], "p2a": qh[left, right], "p2b": qh[right, left]}
                v = np.empty(len(keys), object if mm.dtype == object else float)
                for name, rows in picks.items():
                    v[rows] = tables[name][rows]
                n = (h.T @ h)[left, right].astype(np.int64)
                none = pa.nulls(len(keys))
                value = (pa.array([int(i) for i in v], pa.decimal128(38, 0)) if v.dtype == object else pa.array(v.astype(np.int64)).cast(pa.decimal128(38, 0))) if whole else none.cast(pa.decimal128(38, 0))
                real = none.cast(pa.float64()) if whole else pa.array(v.astype(float))
                yield pa.RecordBatch.from_arrays([objs, aggs, pa.array(np.zeros(len(keys), np.int32)), pa.array(np.full(len(keys), chunk[a])), value, real, pa.array(n), pa.array(np.full(len(keys), int(pos[a] == chunk[a] * width)))], names=["obj", "agg", "level", "node", "value", "real", "n", "leaves"])

    return base.select("pos", *cols).sortWithinPartitions("pos").mapInArrow(run, LOG)


def aggregate_range(base: DataFrame, keys: Sequence[AggKey], lo: int, hi: int, exact: Iterable[str], scales: dict[str, int]) -> dict[AggKey, tuple]:
    """(value, n) of each key over [lo, hi), from base rows."""
    return aggregate_ranges(base, keys, [(lo, hi)], exact, scales)


def aggregate_ranges(base: DataFrame, keys: Sequence[AggKey], ranges: Sequence[tuple[int, int]], exact: Iterable[str], scales: dict[str, int]) -> dict[AggKey, tuple]:
    """(value, n) of each key over the rows of all ranges, which do not overlap, in one job."""
    exact = set(exact)
    cols = []
    for i, key in enumerate(keys):
        value, n = aggregates(key, exact, scales)
        cols += [value.alias(f"v{i}"), n.alias(f"n{i}")]
    within = None
    for lo, hi in ranges:
        one = (F.col("pos") >= lo) & (F.col("pos") < hi)
        within = one if within is None else within | one
    row = base.where(F.lit(False) if within is None else within).agg(*cols).first()
    return {key: (row[f"v{i}"], row[f"n{i}"] or 0) for i, key in enumerate(keys)}
