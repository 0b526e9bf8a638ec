"""Exact top-k inner-product search: tiles of queries against shards of vectors.

Queries are packed into matrices (tiles) by the executors and written to the shared folder. The vectors are
read once: every task gathers blocks of its own vectors and multiplies each block with every tile, which it
reads from the folder; of each product the k best of each query leave the task, and these lists are merged
in two levels. The driver knows only the names of the tiles. Scores are inner products of integers, in
arithmetic modulo 2^64 where they are large, so the result is exact.

Defined results: vectors that are null, empty, or hold null or non-finite components take no part;
vectors of different lengths are not compared; a query row that is repeated with the same id and
vector is answered once, with different vectors once for each; every other row, repeated ones too,
is a candidate unless it has the query's id; rows with a null id take no part; ties go to the
smaller vec_id. Scores beyond a long wrap as sums of longs do. Extra columns are ignored. An empty table
gives an empty result.
"""

from __future__ import annotations

import uuid
from collections import OrderedDict
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .common import open_filesystem, shared_dir, trimmed

#: Integers up to this are exact as doubles, so sums below it can use floating matrix products.
EXACT = 2**53


def _vectors(batch: pa.RecordBatch, scale: float) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """(ids, matrix of floor(scale * x)) for each vector length in a batch of (id, vector) rows; unusable rows are left out."""
    ids, lists = batch.column(0), batch.column(1)
    ok = np.array(ids.is_valid()) & np.array(lists.is_valid())
    if not ok.any():
        return
    rows = np.flatnonzero(ok)
    lists = lists.take(pa.array(rows))
    ids = ids.take(pa.array(rows)).to_numpy(zero_copy_only=False).astype(np.int64)
    flat = lists.flatten().cast(pa.float64())
    values = flat.to_numpy(zero_copy_only=False)  # nulls become NaN
    lengths = lists.value_lengths().to_numpy(zero_copy_only=False).astype(np.int64)
    starts = np.cumsum(lengths) - lengths
    for d in np.unique(lengths[lengths > 0]):
        at = np.flatnonzero(lengths == d)
        with np.errstate(over="ignore", invalid="ignore"):
            matrix = np.floor(values[starts[at][:, None] + np.arange(d)] * scale)
        good = np.isfinite(matrix).all(axis=1)
        if good.any():
            yield ids[at[good]], matrix[good]


def _pack(folder: str, tile_rows: int, scale: float):
    """Write the queries of a task as tiles; (path, dim, rows) of each."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: dict[int, list] = {}
        fs, base = open_filesystem(folder)

        def out(d: int) -> pa.RecordBatch:
            ids, mats = zip(*held.pop(d), strict=True)
            ids, mat = np.concatenate(ids), np.ascontiguousarray(np.concatenate(mats))
            fs.create_dir(base, recursive=True)
            name = f"tile-{uuid.uuid4().hex}.bin"
            with fs.open_output_stream(f"{base}/{name}", compression=None) as f:
                f.write(ids.tobytes())
                f.write(mat.tobytes())
            return pa.RecordBatch.from_pydict({"name": [name], "dim": pa.array([d], pa.int32()), "n": pa.array([len(ids)], pa.int64())})

        for batch in batches:
            for ids, mat in _vectors(batch, scale):
                d = mat.shape[1]
                for i in range(0, len(ids), tile_rows):
                    held.setdefault(d, []).append((ids[i : i + tile_rows], mat[i : i + tile_rows]))
                    if sum(len(x[0]) for x in held[d]) >= tile_rows:
                        yield out(d)
        for d in list(held):
            yield out(d)

    return run


def _residues(x: np.ndarray) -> np.ndarray:
    """Whole numbers held as doubles, modulo 2^64."""
    r = np.fmod(x, 2.0**64)
    r = np.where(r >= 2.0**63, r - 2.0**64, np.where(r < -(2.0**63), r + 2.0**64, r))
    return r.astype(np.int64).view(np.uint64)


def _scores(queries: np.ndarray, vectors: np.ndarray) -> np.ndarray:
    d = queries.shape[1]
    if len(queries) and len(vectors) and np.abs(queries).max() * np.abs(vectors).max() * d < EXACT:
        return (queries @ vectors.T).astype(np.int64)
    # Large components: matrix products of 16-bit digits, each exact as a double, summed modulo 2^64.
    total = np.zeros((len(queries), len(vectors)), np.uint64)
    a, b = _residues(queries), _residues(vectors)
    digit = lambda u, i: ((u >> np.uint64(16 * i)) & np.uint64(0xFFFF)).astype(np.float64)
    for i in range(4):
        for j in range(4 - i):
            for at in range(0, d, 1 << 20):
                part = digit(a[:, at : at + (1 << 20)], i) @ digit(b[:, at : at + (1 << 20)], j).T
                total += part.astype(np.uint64) << np.uint64(16 * (i + j))
    return total.view(np.int64)


def _best(q: np.ndarray, ids: np.ndarray, scores: np.ndarray, k: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """The k best rows of each query q, by score, then smaller id."""
    order = np.lexsort((ids, -scores, q))
    q, ids, scores = q[order], ids[order], scores[order]
    first = np.flatnonzero(np.r_[True, q[1:] != q[:-1]]) if len(q) else np.zeros(0, int)
    rank = np.arange(len(q)) - np.repeat(first, np.diff(np.r_[first, len(q)]))
    keep = rank < k
    return q[keep], ids[keep], scores[keep]


class _Tiles:
    """Tiles by number, read from the shared folder; the last ones used stay, up to held_bytes."""

    def __init__(self, folder: str, names: list[tuple[str, int, int]], held_bytes: int):
        self.names, self.held_bytes, self.held = names, held_bytes, OrderedDict()
        self.fs, self.base = open_filesystem(folder)

    def get(self, t: int) -> tuple[np.ndarray, np.ndarray]:
        name, d, n = self.names[t]
        if t not in self.held:
            with self.fs.open_input_stream(f"{self.base}/{name}", compression=None) as f:
                data = f.read()
            self.held[t] = (np.frombuffer(data, np.int64, n), np.frombuffer(data, np.float64, n * d, 8 * n).reshape(n, d))
            while len(self.held) > 1 and sum(m.nbytes for _, m in self.held.values()) > self.held_bytes:
                self.held.popitem(last=False)
        self.held.move_to_end(t)
        return self.held[t]


def _nearest(q_ids: np.ndarray, q_mat: np.ndarray, ids: np.ndarray, mat: np.ndarray, k: int, block: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(query row, id, score) of the k best of each query among the vectors, a bounded number of products at a time."""
    kept = (np.zeros(0, np.int64),) * 3
    floor = np.full(len(q_ids), np.iinfo(np.int64).min)
    for i in range(0, len(ids), block):
        some = ids[i : i + block]
        s = _scores(q_mat, mat[i : i + block])
        s_ok = q_ids[:, None] != some[None, :]
        if len(some) > k + 1:
            # k + 1: the query's own row may be among them
            least = np.partition(s, len(some) - k - 1, axis=1)[:, len(some) - k - 1]
            own = (~s_ok).sum(axis=1)  # repeated rows of the query's own id
            least = np.where(own > 1, np.iinfo(np.int64).min, least)
            s_ok &= s >= np.maximum(least, floor)[:, None]
        q, c = np.nonzero(s_ok)
        kept = _best(np.r_[kept[0], q], np.r_[kept[1], some[c]], np.r_[kept[2], s[q, c]], k)
        q, _, e = kept
        last = np.flatnonzero(np.r_[q[1:] != q[:-1], True]) if len(q) else np.zeros(0, int)
        full = last[np.bincount(q, minlength=len(q_ids))[q[last]] >= k]
        floor[q[full]] = e[full]
    return kept


def _probe(folder: str, names, k: int, scale: float, block: int, shard_rows: int, held_bytes: int):
    """names: a broadcast of (name, dim, rows) of the tiles."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        tiles = _Tiles(folder, names.value, held_bytes)
        held: dict[int, list] = {}

        def out(d: int) -> Iterator[pa.RecordBatch]:
            ids, mats = zip(*held.pop(d), strict=True)
            ids, mat = np.concatenate(ids), np.concatenate(mats)
            for t, (_, dim, _) in enumerate(tiles.names):
                if dim == d:
                    q_ids, q_mat = tiles.get(t)
                    q, c, s = _nearest(q_ids, q_mat, ids, mat, k, block)
                    if len(q):
                        yield pa.RecordBatch.from_pydict({"query_id": q_ids[q], "query_row": pa.array((np.int64(t) << 32) | q, pa.int64()), "vec_id": c, "score": s})

        for batch in batches:
            for ids, mat in _vectors(batch, scale):
                d = mat.shape[1]
                held.setdefault(d, []).append((ids, mat))
                if sum(m.size for _, m in held[d]) >= shard_rows * 64:
                    yield from out(d)
        for d in list(held):
            yield from out(d)

    return run


def top_k(df: DataFrame, queries: Column, id_col: str = "vec_id", vec_col: str = "embedding", k: int = 10, scale: float = 1024.0, tile_rows: int = 4096, block: int = 2048, shard_rows: int = 1 << 16, held_mb: int = 32) -> DataFrame:
    """The k nearest rows by integer inner product for each row that satisfies `queries`.

    Returns query_id, rank (from 1), vec_id, score. The vectors are read once, however many queries there are; a
    task holds shard_rows vectors (of 64 components, fewer of longer ones), held_mb of tiles and the products of
    one tile with `block` vectors, and reads each tile once a shard.
    """
    spark = df.sparkSession
    pairs = df.select(F.col(id_col).cast("long").alias("id"), F.col(vec_col).alias("vec"))
    asked = df.where(queries).select(F.col(id_col).cast("long").alias("id"), F.col(vec_col).alias("vec")).dropDuplicates()
    folder = shared_dir(spark, "query-tiles")
    written = asked.mapInArrow(_pack(folder, tile_rows, scale), "name string, dim int, n long").collect()  # one name a tile
    names = spark.sparkContext.broadcast(sorted((r.name, r.dim, r.n) for r in written))
    found = pairs.mapInArrow(trimmed(_probe(folder, names, k, scale, block, shard_rows, held_mb << 20)), "query_id long, query_row long, vec_id long, score long")
    best = [F.desc("score"), F.asc("vec_id")]
    # First merge among the lists of neighbouring tasks, then of all: no query's lists meet in one task at once.
    some = Window.partitionBy("query_row", "slot").orderBy(*best)
    every = Window.partitionBy("query_row").orderBy(*best)
    first = found.withColumn("slot", F.spark_partition_id() % 64).withColumn("r", F.row_number().over(some)).where(F.col("r") <= k)
    return first.withColumn("rank", F.row_number().over(every)).where(F.col("rank") <= k).select("query_id", F.col("rank").cast("int").alias("rank"), "vec_id", "score")
