"""The lowest levels of many keys from arrays of rows: exact sums in 64-bit pieces, without a shuffle."""

from __future__ import annotations

import sys
from collections.abc import Iterable, Iterator, Sequence

import numpy as np
import pyarrow as pa
from pyspark import cloudpickle
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.keys import KINDS, AggKey

# Workers need not find this package: its functions go to them with the plan.
cloudpickle.register_pickle_by_value(sys.modules[__name__])

#: Rows that are aggregated at once; nodes that such a block cuts give several rows, which merge as all rows of the log do.
BLOCK_ROWS = 1 << 17

_SUMS = {"x": 1, "x2": 2, "x3": 3, "x4": 4, "a": 1, "b": 1, "a2": 2, "b2": 2, "xy": 2, "negative": 1, "zero": 1, "inverse": 0, "log_abs": 0}
_LEAST, _MOST = np.iinfo(np.int64).min, np.iinfo(np.int64).max


def serves(keys: Iterable[AggKey], exact: Iterable[str]) -> bool:
    """Whether all keys are of whole-number columns, and sums of built-in transforms, minima or maxima."""
    held = set(exact)
    one = lambda k: (k.combiner == "sum" and k.transform in _SUMS) or (k.combiner in ("min", "max") and k.transform == "x")
    return all(one(KINDS[k.agg]) and held.issuperset(k.columns) for k in keys)


def _size(x: np.ndarray) -> int:
    return max(abs(int(x.min())), abs(int(x.max()))) if len(x) else 0


def _pieces(parts: Sequence[tuple[int, np.ndarray, int]], rows: int) -> list[tuple[int, np.ndarray]]:
    """(shift, numbers, bound) so that sums over so many rows fit 64 bits."""
    out = []
    for shift, x, bound in parts:
        out += [(shift, x)] if bound * rows < 2**63 else [(shift + 32, x >> 32), (shift, x & 0xFFFFFFFF)]
    return out


def _power(x: np.ndarray, power: int, rows: int) -> list[tuple[int, np.ndarray]]:
    """The powers of whole numbers as (shift, numbers); Python integers where 64 bits do not hold their squares."""
    m = _size(x)
    if power == 1:
        return _pieces([(0, x, m)], rows)
    if m >= 2**31:
        return [(0, x.astype(object) ** power)]
    square = x * x
    if m**power < 2**63:
        return _pieces([(0, square if power == 2 else square * x if power == 3 else square * square, m**power)], rows)
    s = ((m * m).bit_length() + 1) // 2
    high, low, hm, lm = square >> s, square & ((1 << s) - 1), (m * m) >> s, (1 << s) - 1
    if power == 3:
        return _pieces([(s, high * x, hm * m), (0, low * x, lm * m)], rows)
    return _pieces([(2 * s, high * high, hm * hm), (s, 2 * high * low, 2 * hm * lm), (0, low * low, lm * lm)], rows)


def _product(x: np.ndarray, y: np.ndarray, rows: int) -> list[tuple[int, np.ndarray]]:
    m = _size(x) * _size(y)
    return _pieces([(0, x * y, m)], rows) if m < 2**63 else [(0, x.astype(object) * y.astype(object))]


def _decimals(pieces: Sequence[tuple[int, np.ndarray]], none: np.ndarray) -> pa.Array:
    """decimal(38, 0) of sums in pieces, NULL where none."""
    if any(x.dtype == object for _, x in pieces):
        whole = sum(x.astype(object) * (1 << shift) for shift, x in pieces)
        return pa.array([None if gone else int(v) for v, gone in zip(whole, none, strict=True)], pa.decimal128(38, 0))
    words = np.zeros((len(none), 2), np.uint64)
    for shift, x in pieces:
        low, high = x.view(np.uint64), (x >> 63).view(np.uint64)
        if shift >= 64:
            low, high = np.zeros_like(low), low << np.uint64(shift - 64)
        elif shift:
            low, high = low << np.uint64(shift), (high << np.uint64(shift)) | (low >> np.uint64(64 - shift))
        words[:, 0] += low
        words[:, 1] += high + (words[:, 0] < low)
    valid = pa.py_buffer(np.packbits(~none, bitorder="little").tobytes()) if none.any() else None
    return pa.Array.from_buffers(pa.decimal128(38, 0), len(none), [valid, pa.py_buffer(words.tobytes())])


def low_levels(base: DataFrame, missing: dict[AggKey, list[tuple[int, int]]], width: int, exact: Iterable[str], scales: dict[str, int], top: int) -> DataFrame:
    """The log's rows of the levels 0 to top over the chunks that each key misses, for keys that `serves` allows.

    Each task turns its rows, which lie in order of position, into leaves and nodes block by block: base rows are read once
    and nothing is shuffled.
    """
    keys = list(missing)
    cols = sorted({c for k in keys for c in k.columns})
    lists = list(dict.fromkeys(tuple(map(tuple, p)) for p in missing.values()))
    mine = {k: lists.index(tuple(map(tuple, p))) for k, p in missing.items()}
    counts = list(dict.fromkeys((k.columns, mine[k]) for k in keys))  # rows that count, for each object and list of chunks
    # What tasks are given is plain: (transform, combiner, columns, list of chunks, whether whole).
    plain = [(KINDS[k.agg].transform, KINDS[k.agg].combiner, k.columns, mine[k], KINDS[k.agg].exact) for k in keys]
    units = {c: float(10 ** scales.get(c, 0)) for c in cols}
    borders = [(np.array([a for a, _ in p]), np.array([b for _, b in p])) for p in lists]

    def leaves(x: dict[str, np.ndarray], has: dict[str, np.ndarray], cut: np.ndarray, owned: np.ndarray, rows: int) -> tuple[dict, dict, dict]:
        """(sums in pieces, ends, counts) of each run of rows; nothing of chunks that a key's list lacks."""
        add = lambda v: np.add.reduceat(v, cut)
        sums, ends, seen = {}, {}, {}
        for columns, p in counts:
            seen[columns, p] = add(np.logical_and.reduce([has[c] for c in columns]).astype(np.int64)) * owned[p]
        for i, (t, f, c, p, _) in enumerate(plain):
            if f != "sum":
                least, rest = (np.minimum, _MOST) if f == "min" else (np.maximum, _LEAST)
                ends[i] = np.where(owned[p], least.reduceat(np.where(has[c[0]], x[c[0]], rest), cut), rest)
                continue
            if t in ("inverse", "log_abs"):
                ok = x[c[0]] != 0  # missing numbers are 0 here
                v = np.where(ok, x[c[0]], 1) / units[c[0]]
                sums[i] = [(0, np.where(owned[p], add(np.where(ok, 1.0 / v if t == "inverse" else np.log(np.abs(v)), 0.0)), 0.0))]
                seen[i] = add(ok.astype(np.int64)) * owned[p]
                continue
            if t in ("negative", "zero"):
                parts = [(0, ((x[c[0]] < 0) if t == "negative" else (x[c[0]] == 0) & has[c[0]]).astype(np.int64))]
            elif t == "xy":
                parts = _product(x[c[0]], x[c[1]], rows)
            elif t[0] in "ab":
                v, other = (x[c[0]], has[c[1]]) if t[0] == "a" else (x[c[1]], has[c[0]])
                parts = _power(v * other, _SUMS[t], rows)
            else:
                parts = _power(x[c[0]], _SUMS[t], rows)
            sums[i] = [(shift, add(v) * owned[p]) for shift, v in parts]
        return sums, ends, seen

    def nodes(rows: pa.Table) -> pa.RecordBatch:
        pos = rows.column(0).to_numpy()
        order = np.argsort(pos, kind="stable") if (np.diff(pos) < 0).any() else slice(None)
        pos = pos[order]
        has = {c: np.asarray(rows.column(c).is_valid())[order] for c in cols}
        x = {c: rows.column(c).fill_null(0).to_numpy()[order] for c in cols}
        chunk = pos // width
        cut = np.flatnonzero(np.r_[True, chunk[1:] != chunk[:-1]])
        node = chunk[cut]
        owned = []
        for first, last in borders:
            at = np.searchsorted(first, node, "right") - 1
            owned.append((at >= 0) & (node < last[at]))
        sums, ends, seen = leaves(x, has, cut, owned, min(len(pos), width << top))
        # A chunk that a block cuts counts once, where it begins.
        count = {p: (o & (pos[cut] == node * width)).astype(np.int64) for p, o in enumerate(owned)}
        some = {p: o.astype(np.int64) for p, o in enumerate(owned)}
        levels = [(node, sums, ends, seen, count, some)]
        for _ in range(top):
            node = node >> 1
            cut = np.flatnonzero(np.r_[True, node[1:] != node[:-1]])
            node = node[cut]
            sums = {k: [(shift, np.add.reduceat(v, cut)) for shift, v in parts] for k, parts in sums.items()}
            ends = {k: (np.minimum if plain[k][1] == "min" else np.maximum).reduceat(v, cut) for k, v in ends.items()}
            seen, count, some = ({k: np.add.reduceat(v, cut) for k, v in d.items()} for d in (seen, count, some))
            levels.append((node, sums, ends, seen, count, some))
        level = np.repeat(np.arange(top + 1, dtype=np.int32), [len(x[0]) for x in levels])
        node, out = np.concatenate([x[0] for x in levels]), []
        for i, (_, _, c, p, whole) in enumerate(plain):
            joined = lambda at, name: np.concatenate([x[at][name] for x in levels])
            keep = np.flatnonzero(joined(5, p))
            n = joined(3, (c, p))[keep]
            none = (joined(3, i)[keep] if i in seen else n) == 0
            parts = [(0, joined(2, i)[keep])] if i in ends else [(shift, np.concatenate([x[1][i][j][1] for x in levels])[keep]) for j, (shift, _) in enumerate(sums[i])]
            value, real = (_decimals(parts, none), pa.nulls(len(keep), pa.float64())) if whole else (pa.nulls(len(keep), pa.decimal128(38, 0)), pa.array(parts[0][1], mask=none))
            out.append([pa.array(np.full(len(keep), i, np.int32)), pa.array(level[keep]), pa.array(node[keep]), value, real, pa.array(n), pa.array(joined(4, p)[keep])])
        return pa.RecordBatch.from_arrays([pa.concat_arrays(x) for x in zip(*out, strict=True)], names=["key", "level", "node", "value", "real", "n", "leaves"])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held, rows = [], 0
        for batch in batches:
            held.append(batch)
            rows += batch.num_rows
            if rows >= BLOCK_ROWS:
                yield nodes(pa.Table.from_batches(held).combine_chunks())
                held, rows = [], 0
        if rows:
            yield nodes(pa.Table.from_batches(held).combine_chunks())

    rows = base.select("pos", *cols).mapInArrow(run, "key int, level int, node long, value decimal(38,0), real double, n long, leaves long")
    obj, agg = (F.get(F.array(*[F.lit(k[j]) for k in keys]), F.col("key")) for j in (0, 1))
    return rows.select(obj.alias("obj"), agg.alias("agg"), "level", "node", "value", "real", "n", "leaves")
