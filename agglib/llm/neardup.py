"""Near-duplicate documents by SetSketch registers.

A sketch has m registers. Each element of a set throws, by its own hash, a Poisson stream of points
at registers; a register keeps its earliest point, as an exponentially spaced, truncated integer.
Sketches of unions are register-wise maxima, and two registers agree with about the probability of
the sets' Jaccard similarity, so bands of registers are locality-sensitive.

Steps: sketch every document; one representative for each distinct set; bands. First every representative
is compared with one leader, the smallest one that it shares a bucket with: one comparison each, and a
family of copies of one text is joined by it, whatever its size. What is left are buckets whose members
are not all in one component: these members are put into blocks, those of a large component into blocks of
their own, and each pair of blocks that shares a bucket, but for two of one component, is a work item. In an
item pairs of different components are estimated jointly by likelihood, those that may reach the threshold are
verified on their full shingle sets, and only links that connect something new leave it; components of
the links. No pair is emitted before it is verified, a family is spread over many items, and texts
within one component are not compared again. Buckets are counted before the shuffle, and joins with
large ones are left to the splitting of skewed partitions.

Defined results: null and blank texts have no shingles and are linked with nothing, so all their rows
are kept; a null doc_id never names a component unless its whole group has none. Groups are made of
shingle sets, not of identifiers: rows with null ids are linked like others, and rows that repeat a
doc_id with other texts are judged apart. Of each group the row of the smallest doc_id is kept, null
last; ties go to the smallest hash of identifier and text, and rows equal in both are one to
`keep_one`. Extra columns are ignored. Empty tables give empty results.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import WORD, few_tasks, fresh_names, materialise, trimmed
from .graph import components
from .sets import mix, shingle_sets, word_hashes

BANDS, ROWS = 36, 5
M = BANDS * ROWS
BASE, LIMIT, RATE = 1.001, (1 << 16) - 1, 20.0
_GOLD = np.uint64(0x9E3779B97F4A7C15)


def sketch(sets: list[np.ndarray]) -> np.ndarray:
    """Registers (rows, M) of sets of 64-bit hashes; all zero for an empty set."""
    counts = np.array([len(s) for s in sets])
    least = np.full((len(sets), M), np.inf)
    if counts.sum():
        item = np.concatenate(sets)
        row = np.repeat(np.arange(len(sets)), counts)
        time, flat, step = np.zeros(len(item)), least.reshape(-1), 0
        while len(item):
            h = mix(item + np.uint64((2 * step + 1) * int(_GOLD) % 2**64))
            time = time - np.log1p(-((h >> np.uint64(11)).astype(np.float64) * 2.0**-53)) / M
            register = ((mix(h + _GOLD) >> np.uint64(32)) * np.uint64(M) >> np.uint64(32)).astype(np.int64)
            at = time < least.max(axis=1)[row]
            item, row, time, register = item[at], row[at], time[at], register[at]
            np.minimum.at(flat, row * M + register, time)
            step += 1
    with np.errstate(divide="ignore"):
        level = np.floor(1 - np.log(least / RATE) / np.log(BASE))
    return np.clip(np.where(np.isinf(least), 0, level), 0, LIMIT).astype(np.uint16)


def band_keys(registers: np.ndarray) -> np.ndarray:
    """A 64-bit bucket of each band, (rows, BANDS)."""
    r = registers.reshape(len(registers), BANDS, ROWS).astype(np.uint64)
    key = np.zeros(r.shape[:2], np.uint64) + np.arange(BANDS, dtype=np.uint64)
    for i in range(ROWS):
        key = mix(key * _GOLD + r[:, :, i] + np.uint64(1))
    return key.view(np.int64)


def likely(more: np.ndarray, fewer: np.ndarray, n_a: np.ndarray, n_b: np.ndarray, at: float) -> np.ndarray:
    """Whether the joint likelihood of the register comparisons still rises at similarity `at`.

    more, fewer: registers in which a is larger, smaller than b. With known set sizes the log likelihood
    is concave in the similarity, so a rising one has its maximum above `at`.
    """
    u, v = n_a / (n_a + n_b), n_b / (n_a + n_b)
    c, log_b = (BASE - 1) / BASE, np.log(BASE)
    p = lambda x: -np.log1p(-np.clip(x, 1e-12, 1) * c) / log_b
    slope = lambda x: c / ((1 - np.clip(x, 1e-12, 1) * c) * log_b)
    x, y = u - v * at, v - u * at
    equal = M - more - fewer
    p_x, p_y = p(x), p(y)
    d_x, d_y = -v * slope(x), -u * slope(y)
    return (more * d_x / p_x + fewer * d_y / p_y + equal * (-d_x - d_y) / np.maximum(1e-12, 1 - p_x - p_y)) >= 0


def _sketch_rows(batches: Iterator[pa.RecordBatch], size: int) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        ids, texts, keys = batch.columns
        for a, b, hashes, counts in word_hashes(texts):
            sets = shingle_sets(hashes, counts, size)
            prints = [hashlib.blake2b(s.tobytes(), digest_size=16).digest() if len(s) else None for s in sets]
            registers = [r.tobytes() for r in sketch(sets)]
            chars = [len(s) * 8 for s in sets]
            yield pa.RecordBatch.from_pydict({"doc_id": ids[a:b], "key": keys[a:b], "n_shingles": pa.array([len(s) for s in sets], pa.int64()), "fp": pa.array(prints, pa.binary()), "bytes": pa.array(chars, pa.int64()), "registers": pa.array(registers, pa.binary())})


def _band_rows(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        if not batch.num_rows:
            continue
        registers = np.frombuffer(b"".join(batch.column(2).to_pylist()), np.uint16).reshape(-1, M)
        keys = band_keys(registers)
        for i in range(0, len(keys), 2000):
            some = keys[i : i + 2000]
            yield pa.RecordBatch.from_pydict({"bucket": some.reshape(-1), "rep": np.repeat(batch.column(0).to_numpy()[i : i + 2000], BANDS), "bytes": np.repeat(batch.column(1).to_numpy()[i : i + 2000], BANDS)})


class _Forest:
    def __init__(self):
        self.up: dict[int, int] = {}

    def find(self, x: int) -> int:
        while (p := self.up.get(x, x)) != x:
            self.up[x] = self.up.get(p, p)
            x = p
        return x


def linked_pairs(rows_a: list, rows_b: list | None, size: int, percent: int, margin: float) -> list[tuple[int, int]]:
    """A spanning forest of the verified links among rows_a, or between rows_a and rows_b; rows: (id, fp, registers, text, component so far)."""

    def sets_of(rows: list) -> tuple[list, list, np.ndarray]:
        found, seen = [], set()
        for a, b, hashes, counts in word_hashes(pa.array([r[3] for r in rows], pa.string())):
            for r, s in zip(rows[a:b], shingle_sets(hashes, counts, size), strict=True):
                # the text must be the one that was sketched: keys are hashes
                if r[0] not in seen and len(s) and hashlib.blake2b(s.tobytes(), digest_size=16).digest() == r[1]:
                    seen.add(r[0])
                    found.append((r[0], s, r[2]))
        return [f[0] for f in found], [f[1] for f in found], np.frombuffer(b"".join(f[2] for f in found), np.uint16).reshape(-1, M)

    ids_a, sets_a, regs_a = sets_of(rows_a)
    ids_b, sets_b, regs_b = (ids_a, sets_a, regs_a) if rows_b is None else sets_of(rows_b)
    n_b = np.array([len(s) for s in sets_b], float)
    maybe: list[tuple[int, int, int]] = []
    for i in range(len(ids_a)):
        first = i + 1 if rows_b is None else 0
        if first >= len(ids_b):
            break
        n = float(len(sets_a[i]))
        other = np.flatnonzero(100 * np.minimum(n, n_b[first:]) >= percent * np.maximum(n, n_b[first:])) + first
        if not len(other):
            continue
        more = (regs_a[i] > regs_b[other]).sum(axis=1)
        fewer = (regs_a[i] < regs_b[other]).sum(axis=1)
        ok = likely(more, fewer, np.full(len(other), n), n_b[other], percent / 100 - margin)
        maybe += [(int(s), i, int(j)) for s, j in zip((more + fewer)[ok], other[ok], strict=True)]
    forest, out = _Forest(), []
    for r in [*rows_a, *(rows_b or [])]:
        x, y = forest.find(r[0]), forest.find(r[4])
        if x != y:
            forest.up[max(x, y)] = min(x, y)
    for _, i, j in sorted(maybe):
        x, y = forest.find(ids_a[i]), forest.find(ids_b[j])
        if x == y:
            continue
        both = len(np.intersect1d(sets_a[i], sets_b[j], assume_unique=True))
        if 100 * both >= percent * (len(sets_a[i]) + len(sets_b[j]) - both):
            forest.up[max(x, y)] = min(x, y)
            out.append((ids_a[i], ids_b[j]))
    return out


def _links(size: int, percent: int, margin: float):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        current, rows = None, ([], [])

        def out() -> Iterator[pa.RecordBatch]:
            found = linked_pairs(rows[0], rows[1] or None, size, percent, margin)
            if found:
                yield pa.RecordBatch.from_pydict({"a": pa.array([x for x, _ in found], pa.int64()), "b": pa.array([y for _, y in found], pa.int64())})
            rows[0].clear()
            rows[1].clear()

        for batch in batches:
            for pair, side, rep, label, fp, registers, text in zip(*[c.to_pylist() for c in batch.columns], strict=True):
                if pair != current:
                    if current is not None:
                        yield from out()
                    current = pair
                rows[side].append((rep, fp, registers, text, label))
        if current is not None:
            yield from out()

    return run


def _row_key(doc_id: Column, text: Column) -> Column:
    """A hash of a row's identifier and text."""
    return F.xxhash64(doc_id.isNull(), F.coalesce(doc_id, F.lit(0)), text.isNull(), text)


def _first_row() -> Column:
    """The order of a group's rows: smallest identifier, null last, then key."""
    return F.struct(F.col("doc_id").isNull().alias("no_id"), F.col("doc_id").alias("doc_id"), F.col("key").alias("key"))


def _judged(docs: DataFrame, id_col: str, text_col: str, size: int, percent: int, margin: float, block_docs: int, block_bytes: int) -> DataFrame:
    """doc_id, key, n_shingles, first of every row; first is the row (no_id, doc_id, key) that stands for its group, null for rows without shingles."""
    small = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).alias("text")).select("doc_id", "text", _row_key(F.col("doc_id"), F.col("text")).alias("key"))
    sketched = materialise(small.mapInArrow(trimmed(lambda it: _sketch_rows(it, size)), "doc_id long, key long, n_shingles long, fp binary, bytes long, registers binary"), "sketches")
    # A set is named by a hash of its fingerprint: identifiers may be null or repeated with other texts.
    reps = sketched.where("fp IS NOT NULL").groupBy("fp").agg(F.min(_first_row()).alias("own"), F.first(F.struct("bytes", "registers")).alias("x"))
    reps = materialise(reps.select("fp", F.xxhash64("fp").alias("rep"), "own", "x.bytes", "x.registers"), "representatives")
    n_sets = reps.count()
    bands = materialise(reps.select("rep", "bytes", "registers").mapInArrow(trimmed(_band_rows), "bucket long, rep long, bytes long"), "bands")
    shared = bands.groupBy("bucket").agg(F.min("rep").alias("low"), F.count("*").alias("n")).where("n > 1").select(F.col("bucket").alias("b"), "low")
    mates = materialise(bands.join(shared, F.col("bucket") == F.col("b")).drop("b"), "mates")
    lead = materialise(few_tasks(mates.groupBy("rep").agg(F.min("low").alias("lead"), F.max("bytes").alias("bytes")), n_sets), "leaders")
    texts = small.select("key", "text")
    if _repeats(sketched.where("fp IS NOT NULL")):  # one text for each key, however often its row is repeated
        texts = texts.dropDuplicates(["key"])

    def verified(sides: DataFrame) -> DataFrame:
        """(a, b) links of the items in sides: pair, side, rep, label."""
        work = sides.groupBy("rep", "label").agg(F.collect_list(F.struct("pair", "side")).alias("todo"))
        known = work.join(reps.select("rep", "fp", "registers", F.col("own.key").alias("own")), "rep")
        rows = known.join(texts, F.col("own") == F.col("key")).select(F.explode("todo").alias("t"), "rep", "label", "fp", "registers", "text").select("t.pair", "t.side", "rep", "label", "fp", "registers", "text")
        dealt = rows.repartition("pair").sortWithinPartitions("pair", "side", "rep")
        return dealt.mapInArrow(trimmed(_links(size, percent, margin)), "a long, b long")

    roots = _around_leaders(lead, verified, block_docs, n_sets)
    rest = _between_components(mates, lead, roots, block_docs, block_bytes, n_sets)
    if rest is not None:
        roots = components(roots.select(F.col("node").alias("a"), F.col("root").alias("b")).unionByName(verified(rest)))
    own = reps.select("fp", "rep", "own")
    # Groups of one name themselves. Both sides are written first, so that a large group is split when joined.
    linked = materialise(few_tasks(roots.join(own, F.col("node") == F.col("rep")).select("node", "root", "own"), n_sets), "linked-sets")
    heads = materialise(few_tasks(linked.groupBy("root").agg(F.min("own").alias("head")).withColumnRenamed("root", "r"), n_sets), "heads")
    placed = linked.join(heads, F.col("root") == F.col("r")).select("node", "head")
    named = own.join(placed, F.col("rep") == F.col("node"), "left").select(F.col("fp").alias("f"), F.coalesce("head", "own").alias("first"))
    return sketched.select("doc_id", "key", "n_shingles", "fp").join(named, F.col("fp") == F.col("f"), "left").select("doc_id", "key", "n_shingles", "first")


def _around_leaders(lead: DataFrame, verified, block_docs: int, n_sets: int) -> DataFrame:
    """(node, root) of the links between representatives and their leaders; an item is a leader and block_docs of those it leads."""
    led = lead.where("rep <> lead")
    parts = led.groupBy("lead").agg(F.ceil(F.count("*") / block_docs).cast("long").alias("parts")).withColumnRenamed("lead", "l")
    members = led.join(parts, F.col("lead") == F.col("l")).select("rep", "lead", F.xxhash64("lead", F.pmod(F.xxhash64("rep"), F.col("parts"))).alias("pair"))
    members = materialise(few_tasks(members, n_sets), "led")
    leaders = members.select("pair", F.col("lead").alias("rep")).distinct().select("pair", F.lit(0).alias("side"), "rep")
    sides = leaders.unionByName(members.select("pair", F.lit(1).alias("side"), "rep"))
    return components(verified(sides.withColumn("label", F.col("rep"))))


def _between_components(mates: DataFrame, lead: DataFrame, roots: DataFrame, block_docs: int, block_bytes: int, n_sets: int) -> DataFrame | None:
    """pair, side, rep, label of the items that buckets with members of several components make; None if there are none."""
    labels = lead.join(roots, F.col("rep") == F.col("node"), "left").select("rep", "lead", "bytes", F.coalesce("root", "rep").alias("label"))
    labels = materialise(few_tasks(labels, n_sets), "labels")
    held = mates.select("bucket", "rep").join(labels.select("rep", "label"), "rep")
    mixed = held.groupBy("bucket").agg(F.min("label").alias("x"), F.max("label").alias("y")).where("x <> y").select(F.col("bucket").alias("b"))
    held = materialise(few_tasks(held.join(mixed, F.col("bucket") == F.col("b"), "left_semi"), BANDS * n_sets), "mixed-buckets")
    if held.isEmpty():
        return None
    some = labels.join(held.select(F.col("rep").alias("r")).distinct(), F.col("rep") == F.col("r"), "left_semi")
    upper = lead.select(F.col("rep").alias("r2"), F.col("lead").alias("top"))
    some = some.join(upper, F.col("lead") == F.col("r2"), "left").select("rep", "bytes", "label", F.coalesce("top", "lead").alias("family"))
    counts = some.groupBy("label").agg(F.count("*").alias("n")).withColumnRenamed("label", "l")
    some = some.join(counts, F.col("label") == F.col("l")).withColumn("pure", F.when(F.col("n") > block_docs, F.col("label")))
    some = materialise(few_tasks(some, n_sets), "open-sets")
    size_of = some.where("pure IS NULL").groupBy("family").agg(F.count("*").alias("k"), F.sum("bytes").alias("size")).select(F.col("family").alias("f2"), F.greatest(F.lit(1), F.ceil(F.col("k") / block_docs), F.ceil(F.col("size") / block_bytes)).cast("long").alias("parts"))
    spread = F.xxhash64(F.lit("component"), "label", F.pmod(F.xxhash64("rep"), F.ceil(F.col("n") / block_docs).cast("long")))
    block = F.when(F.col("pure").isNotNull(), spread).otherwise(F.xxhash64(F.lit("family"), "family", F.pmod(F.xxhash64("label"), F.col("parts"))))
    blocks = materialise(few_tasks(some.join(size_of, F.col("family") == F.col("f2"), "left").select("rep", "label", "pure", block.alias("block")), n_sets), "blocks")
    in_bucket = held.select("bucket", "rep").join(blocks, "rep").select("bucket", "block", "pure").distinct()
    several = in_bucket.groupBy("bucket").agg(F.count("*").alias("n")).where("n > 1").select(F.col("bucket").alias("b"))
    shared = materialise(few_tasks(in_bucket.join(several, F.col("bucket") == F.col("b"), "left_semi"), BANDS * n_sets), "shared-buckets")
    other = shared.select("bucket", F.col("block").alias("other"), F.col("pure").alias("pure2"))
    # The blocks of one large component are not paired: the row count is that of blocks with something new to say.
    cross = shared.join(other, "bucket").where("block < other AND NOT coalesce(pure = pure2, false)").select("block", "other").distinct()
    items = cross.unionByName(blocks.where("pure IS NULL").select("block", F.col("block").alias("other")).distinct()).withColumn("pair", F.xxhash64("block", "other"))
    sides = materialise(items.select("pair", "block", F.lit(0).alias("side")).unionByName(items.where("block <> other").select("pair", F.col("other").alias("block"), F.lit(1).alias("side"))), "items")
    return blocks.join(sides, "block").select("pair", "side", "rep", "label")


def _repeats(rows: DataFrame) -> bool:
    """Whether a row key occurs more than once."""
    return not rows.groupBy("key").count().where("count > 1").isEmpty()


def near_duplicates(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", size: int = 5, percent: int = 85, margin: float = 0.16, block_docs: int = 256, block_bytes: int = 4 << 20) -> DataFrame:
    """doc_id, n_shingles, component_id, kept of every row; rows equal in identifier and text are kept or not together.

    Documents are linked if 100 * |intersection| >= percent * |union| of their shingle sets. From 80
    percent on the bands miss a link with probability under 1e-6, and the margin is five deviations of
    the estimate. The default is the contract of op4; `keep_one` and the pipeline take 80.
    """
    rows = _judged(docs, id_col, text_col, size, percent, margin, block_docs, block_bytes)
    alone = F.col("first").isNull()
    component = F.when(alone, F.col("doc_id")).otherwise(F.col("first.doc_id"))
    return rows.select("doc_id", "n_shingles", component.alias("component_id"), (alone | (F.col("key") == F.col("first.key"))).alias("kept"))


def keep_one(docs: DataFrame, percent: int = 80, size: int = 5, margin: float = 0.16, block_docs: int = 256, block_bytes: int = 4 << 20) -> DataFrame:
    """docs without near duplicates: one row of each group, that of the smallest doc_id, and every row without shingles. Columns stay as they are."""
    kept = materialise(_judged(docs, "doc_id", "text", size, percent, margin, block_docs, block_bytes).where("key = first.key").select("key"), "kept")
    name, kept_name = fresh_names(docs, ["key", "kept"]).values()
    blank = ~F.coalesce(F.col("text"), F.lit("")).rlike(WORD)
    rows = docs.where(~blank).withColumn(name, _row_key(F.col("doc_id").cast("long"), F.col("text")))
    if _repeats(kept):
        rows = rows.dropDuplicates([name])
    # The kept keys grow with the documents: a shuffle at every size.
    rows = rows.join(kept.distinct().withColumnRenamed("key", kept_name).hint("merge"), F.col(name) == F.col(kept_name), "left_semi").drop(name)
    return rows.unionByName(docs.where(blank))
