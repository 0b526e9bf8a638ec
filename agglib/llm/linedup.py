"""Line deduplication with a segment-partition edit join.

Lines are trimmed; blank ones are not counted. Equal lines form a class. Two classes are linked if
their edit distance in code points is at most `edits_allowed(length of the longer)`. The join: a line
is cut into MAX_EDITS + 1 segments; a line within that distance holds at least one of them
unchanged, near its place. Each line enters its segments into an index by (length, segment) and
probes the index, for its own length and those up to MAX_EDITS less, with the substrings whose shift
the edits left and right of them allow. Hits whose character profiles differ too much to be that
near are dropped; the rest is verified with a banded bit-parallel edit distance.

A class is removed if it is linked with a class that occurs earlier; of a class that is not, the first
occurrence is kept. Earlier is: smaller doc_id, null last; of one doc_id, the smaller hash of the text;
of equal rows any one is the first; then the line number.

Defined results: null and blank texts have no lines; every row is a document of its own, so rows that
share a doc_id, null too, are told apart, and of equal rows one keeps its lines. Lines of any length
are read whole; lines of under ten characters are compared exactly only. Extra columns are ignored by
`line_report` and `line_membership`; `drop_lines` keeps them, whatever their names. Empty tables give
empty results. A class is told by a 64-bit hash and the length of its line.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import fresh_names, materialise, trimmed
from .kneser import _blobs, _by_part, unpack

MAX_EDITS = 2
SHORTEST = 10
#: Rows of the segment index that one task merges, and pairs that it lays side by side at once.
PART_ROWS = 500_000
SIDE_BY_SIDE = 500_000
_WHITE = " \t\x0b\x0c\r"
_PROFILE = np.random.default_rng(5).integers(0, 16, 4096, dtype=np.uint64)


def edits_allowed(length: int) -> int:
    """Allowed edits by the length of the longer line."""
    return 2 if length >= 32 else 1 if length >= 12 else 0


def segments(length: int) -> list[tuple[int, int]]:
    """(place, length) of the MAX_EDITS + 1 segments of a line."""
    n = MAX_EDITS + 1
    short, longer = length // n, length % n
    out, at = [], 0
    for i in range(n):
        size = short + (i >= n - longer)
        out.append((at, size))
        at += size
    return out


def probes(length: int) -> list[tuple[int, int, int, int]]:
    """(other length, segment, place, size) of each substring with which a line probes for lines no longer than itself."""
    out = []
    for other in range(max(SHORTEST, length - MAX_EDITS), length + 1):
        shift = length - other
        for i, (at, size) in enumerate(segments(other)):
            low = max(0, at - i, at + shift - (MAX_EDITS - i))
            high = min(length - size, at + i, at + shift + (MAX_EDITS - i))
            out += [(other, i, p, size) for p in range(low, high + 1)]
    return out


def _profiles(lines: list[str], at_once: int = 1 << 19) -> np.ndarray:
    """For each line the counts, modulo 16, of its characters in 16 classes, as half-bytes: one edit changes two by one at most."""
    out, first = [], 0
    while first < len(lines):
        last, chars = first + 1, len(lines[first])
        while last < len(lines) and chars + len(lines[last]) <= at_once:
            chars += len(lines[last])
            last += 1
        some = lines[first:last]
        kind = _PROFILE[np.frombuffer("".join(some).encode("utf-32-le", "surrogatepass"), "<u4") & 4095].astype(np.int64)
        rows = np.repeat(np.arange(len(some)), [len(x) for x in some])
        counts = (np.bincount(rows * 16 + kind, minlength=16 * len(some)).reshape(-1, 16) & 15).astype(np.uint64)
        out.append((counts << (np.uint64(4) * np.arange(16, dtype=np.uint64))).sum(axis=1, dtype=np.uint64))
        first = last
    return np.concatenate(out)


def _apart(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """Sum of the profile differences of pairs."""
    total = np.zeros(len(a), np.int16)
    for i in range(16):
        d = ((a >> np.uint64(4 * i)) - (b >> np.uint64(4 * i))).astype(np.uint8) & 15
        total += np.minimum(d, 16 - d)
    return total


def _signatures(bits: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from xxhash import xxh3_64_intdigest as h64
        from xxhash import xxh64_intdigest as line_hash

        plans: dict[int, tuple] = {}
        seen: set[int] = set()
        lines: list[str] = []
        names: list[int] = []
        keys: list[int] = []
        owner: list[int] = []

        def out() -> Iterator[pa.RecordBatch]:
            key, at = np.array(keys, np.uint64), np.array(owner)
            order = np.argsort(key, kind="stable")
            key, at = key[order], at[order]
            parts = (key >> np.uint64(64 - bits)).astype(np.int64) if bits else np.zeros(len(key), np.int64)
            for p, blob in _blobs(parts, 1 << bits, key, np.array(names, np.uint64)[at], _profiles(lines)[at]):
                yield pa.RecordBatch.from_pydict({"part": pa.array([p], pa.int32()), "data": [blob]})
            for x in (lines, names, keys, owner):
                x.clear()

        for batch in batches:
            for text in batch.column(0):
                for line in (text.as_py() or "").split("\n"):
                    line = line.strip(_WHITE)
                    n = len(line)
                    if n < SHORTEST:
                        continue
                    name = line_hash(line.encode("utf-8", "surrogatepass"), 42)
                    if name in seen:
                        continue
                    if len(seen) > 200_000:
                        seen.clear()
                    seen.add(name)
                    if n not in plans:
                        if len(plans) > 50_000:
                            plans.clear()
                        plans[n] = (segments(n), probes(n))
                    own, asked = plans[n]
                    at = len(lines)
                    lines.append(line)
                    names.append(name)
                    keys += [h64(line[p : p + size].encode("utf-8", "surrogatepass"), n * 8 + i) & ~1 for i, (p, size) in enumerate(own)]
                    keys += [h64(line[p : p + size].encode("utf-8", "surrogatepass"), m * 8 + i) | 1 for m, i, p, size in asked]
                    owner += [at] * (len(own) + len(asked))
                if len(keys) > 300_000:
                    yield from out()
        if keys:
            yield from out()

    return run


def _pairs(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Pairs of lines, the smaller hash first, that share a key as indexed and probing line and have near profiles."""
    for _, rows in _by_part(batches):
        blobs = [unpack(r[0], 3) for r in rows]
        key, name, profile = (np.concatenate([b[i] for b in blobs]) for i in range(3))
        del blobs
        order = np.lexsort((name, key))
        key, name, profile = key[order], name[order], profile[order]
        new = np.r_[True, (key[1:] != key[:-1]) | (name[1:] != name[:-1])]
        key, name, profile = key[new], name[new], profile[new]
        group = key | np.uint64(1)
        start = np.flatnonzero(np.r_[True, group[1:] != group[:-1]])
        end = np.r_[start[1:], len(key)]
        indexed = np.add.reduceat((key & np.uint64(1)) == 0, start, dtype=np.int64) if len(start) else start
        both = np.flatnonzero((indexed > 0) & (indexed < end - start))
        found: list[np.ndarray] = []
        # Every probing line beside the indexed ones of its group, a bounded number at a time.
        probe_rows = np.concatenate([np.arange(start[g] + indexed[g], end[g]) for g in both]) if len(both) else np.zeros(0, np.int64)
        width = np.repeat(indexed[both], (end - start)[both] - indexed[both])
        first = np.repeat(start[both], (end - start)[both] - indexed[both])
        total = np.r_[0, np.cumsum(width)]
        a = 0
        while a < len(probe_rows):
            b = max(a + 1, int(np.searchsorted(total, total[a] + SIDE_BY_SIDE, side="right")) - 1)
            for offset in range(0, int(width[a]) if b == a + 1 else 1, SIDE_BY_SIDE):
                w = np.minimum(width[a:b] - offset, SIDE_BY_SIDE if b == a + 1 else width[a:b])
                x = np.repeat(probe_rows[a:b], w)
                y = np.repeat(first[a:b] + offset, w) + np.arange(len(x)) - np.repeat(np.cumsum(w) - w, w)
                ok = name[x] != name[y]
                x, y = x[ok], y[ok]
                ok = _apart(profile[x], profile[y]) <= 2 * MAX_EDITS
                x, y = name[x[ok]], name[y[ok]]
                if len(x):
                    found.append(np.unique(np.stack([np.minimum(x, y), np.maximum(x, y)], axis=1), axis=0))
                if sum(map(len, found)) > SIDE_BY_SIDE:
                    yield from _batches(found)
            a = b
        yield from _batches(found)


def _batches(found: list[np.ndarray]) -> Iterator[pa.RecordBatch]:
    """The distinct pairs found so far, which are then forgotten: pairs found again are merged later."""
    if found:
        pairs = np.unique(np.concatenate(found), axis=0)
        found.clear()
        for i in range(0, len(pairs), 50_000):
            some = pairs[i : i + 50_000].view(np.int64)
            yield pa.RecordBatch.from_pydict({"a": some[:, 0].copy(), "b": some[:, 1].copy()})


def within(pairs: list[tuple[str, str]], most: int = MAX_EDITS) -> np.ndarray:
    """The edit distance of each pair, or most + 1 if it is larger.

    Bit-parallel in the band of diagonals from -most to most: for each number of errors a word has a bit
    for every diagonal that can be reached; all pairs advance together, character by character.
    """
    out = np.full(len(pairs), most + 1)
    order = sorted(range(len(pairs)), key=lambda i: len(pairs[i][0]))
    step = 4096
    for o in range(0, len(order), step):
        some = [i for i in order[o : o + step] if abs(len(pairs[i][0]) - len(pairs[i][1])) <= most]
        if not some:
            continue
        size_a = np.array([len(pairs[i][0]) for i in some])
        shift = np.array([len(pairs[i][1]) for i in some]) - size_a
        long_a, long_b = int(size_a.max()), int((size_a + shift).max())
        a = np.zeros((long_a + 1, len(some)), np.uint32)
        b = np.full((long_b + 2 * most + long_a + 1, len(some)), 0xFFFFFFFF, np.uint32)
        for col, i in enumerate(some):
            x, y = (np.frombuffer(t.encode("utf-32-le", "surrogatepass"), "<u4") for t in pairs[i])
            a[: len(x), col] = x
            b[most : most + len(y), col] = y
        band = (1 << (2 * most + 1)) - 1
        reach = [np.full(len(some), sum(1 << (most + k) for k in range(d + 1)), np.uint32) for d in range(most + 1)]
        result = np.full(len(some), most + 1)
        goal = np.uint32(1) << (shift + most).astype(np.uint32)

        def settle(at: np.ndarray, reach: list[np.ndarray], goal: np.ndarray, result: np.ndarray) -> None:
            for d in range(most, -1, -1):
                result[at & ((reach[d] & goal) != 0)] = d

        settle(size_a == 0, reach, goal, result)
        for i in range(long_a):
            same = np.zeros(len(some), np.uint32)
            for k in range(2 * most + 1):
                same |= (a[i] == b[i + k]).astype(np.uint32) << np.uint32(k)
            new = [reach[0] & same]
            for d in range(1, most + 1):
                new.append((reach[d] & same) | reach[d - 1] | (reach[d - 1] >> np.uint32(1)) | ((new[d - 1] << np.uint32(1)) & np.uint32(band)))
            reach = new
            done = size_a == i + 1
            if done.any():
                settle(done, reach, goal, result)
        out[some] = result
    return out


def _verify(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        x, y = batch.column(2).to_pylist(), batch.column(3).to_pylist()
        d = within(list(zip(x, y, strict=True))) if x else np.zeros(0, int)
        ok = np.array([n <= edits_allowed(max(len(p), len(q))) for n, p, q in zip(d, x, y, strict=True)], bool)
        yield pa.RecordBatch.from_arrays([batch.column(0).filter(pa.array(ok)), batch.column(1).filter(pa.array(ok))], names=["a", "b"])


_BLANK = r"^[ \t\x0b\x0c\r\n]*$"


def _lines(docs: DataFrame, id_col: str, text_col: str, row: Column) -> DataFrame:
    """doc_id, text_key, row, line_no, line, h, n of every line that is not blank; row numbers the rows of docs."""
    x = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.xxhash64(F.col(text_col)).alias("text_key"), row.alias("row"), F.posexplode(F.split(F.coalesce(F.col(text_col), F.lit("")), "\n")).alias("line_no", "raw"))
    x = x.select("doc_id", "text_key", "row", "line_no", F.trim(F.col("raw"), F.lit(_WHITE)).alias("line")).where("line <> ''")
    return x.withColumn("h", F.xxhash64("line")).withColumn("n", F.length("line"))


def linked_lines(docs: DataFrame, text_col: str = "text", id_col: str = "doc_id") -> DataFrame:
    """(a, b): hashes of distinct lines within the allowed distance, a < b as unsigned numbers."""
    chars = docs.select(F.sum(F.length(text_col).cast("long"))).first()[0] or 0
    bits = max(0, int(np.ceil(np.log2(max(1, chars / 20 / PART_ROWS)))))
    packed = docs.select(F.col(text_col).alias("text")).mapInArrow(trimmed(_signatures(bits)), "part int, data binary")
    pairs = materialise(packed.repartition(1 << bits, "part").sortWithinPartitions("part").mapInArrow(trimmed(_pairs), "a long, b long").distinct(), "line-pairs")
    asked = materialise(pairs.select(F.explode(F.array("a", "b")).alias("w")).distinct(), "asked-lines")
    texts = _lines(docs, id_col, text_col, F.lit(0)).select("h", "line").join(asked, F.col("h") == F.col("w"), "left_semi").groupBy("h").agg(F.min("line").alias("line"))
    texts = materialise(texts, "line-texts")
    both = pairs.join(texts.select(F.col("h").alias("a"), F.col("line").alias("x")), "a").join(texts.select(F.col("h").alias("b"), F.col("line").alias("y")), "b")
    return materialise(both.select("a", "b", "x", "y").mapInArrow(trimmed(_verify), "a long, b long"), "line-links")


def line_classes(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", row_col: str | None = None) -> tuple[DataFrame, DataFrame]:
    """(occurrences: doc_id, text_key, row, line_no, h, n; classes: h, n, first, copies, links, near, earlier), written to the shared folder.

    first is (no_id, doc_id, text_key, row, line_no) of the first occurrence; near tells that an earlier class is
    linked, and earlier holds all of these. row_col: a number of each row, where docs has one; otherwise rows are
    numbered as they are read, once, before they are written.
    """
    row = F.col(row_col) if row_col else F.monotonically_increasing_id()
    occurrences = materialise(_lines(docs, id_col, text_col, row).select("doc_id", "text_key", "row", "line_no", "h", "n"), "line-occurrences")
    classes = materialise(occurrences.groupBy("h", "n").agg(F.min(_place()).alias("first"), F.count("*").alias("copies")), "line-classes")
    links = linked_lines(docs, text_col, id_col)
    both = links.unionByName(links.select(F.col("b").alias("a"), F.col("a").alias("b")))
    mine, other = classes.select(F.col("h").alias("a"), F.col("first").alias("f1")), classes.select(F.col("h").alias("b"), F.col("first").alias("f2"))
    judged = both.join(mine, "a").join(other, "b").groupBy("a").agg(F.count("*").alias("links"), F.collect_list(F.when(F.col("f2") < F.col("f1"), F.col("b"))).alias("earlier"))
    out = classes.join(judged, F.col("h") == F.col("a"), "left").select("h", "n", "first", "copies", F.coalesce("links", F.lit(0)).cast("long").alias("links"), F.coalesce(F.size("earlier") > 0, F.lit(False)).alias("near"), F.coalesce(F.sort_array("earlier"), F.array().cast("array<bigint>")).alias("earlier"))
    return occurrences, materialise(out, "judged-lines")


def _place() -> Column:
    return F.struct(F.col("doc_id").isNull().alias("no_id"), "doc_id", "text_key", "row", "line_no")


def _judged(docs: DataFrame, id_col: str, text_col: str, row_col: str | None = None) -> DataFrame:
    """Every line with its class: doc_id, row, line_no, h, n, copies, links, earlier, own (it is the first of its class), kept."""
    occurrences, classes = line_classes(docs, id_col, text_col, row_col)
    named = classes.select(F.col("h").alias("h2"), F.col("n").alias("n2"), "first", "copies", "links", "near", "earlier")
    lines = occurrences.join(named, (F.col("h") == F.col("h2")) & (F.col("n") == F.col("n2")))
    lines = lines.withColumn("own", F.col("first").eqNullSafe(_place()))
    return lines.select("doc_id", "row", "line_no", "h", "n", "copies", "links", "earlier", "own", (F.col("own") & ~F.col("near")).alias("kept"))


def line_report(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """One row a doc_id: doc_id, n_lines, n_kept, n_links (links of its lines' classes), over all its rows."""
    sums = _judged(docs, id_col, text_col).groupBy("doc_id").agg(F.count("*").alias("n"), F.sum(F.col("kept").cast("long")).alias("k"), F.sum("links").alias("l")).withColumnRenamed("doc_id", "d")
    every = docs.select(F.col(id_col).cast("long").alias("doc_id")).distinct()
    zero = lambda c: F.coalesce(c, F.lit(0)).cast("long")
    return every.join(sums, F.col("doc_id").eqNullSafe(F.col("d")), "left").select("doc_id", zero("n").alias("n_lines"), zero("k").alias("n_kept"), zero("l").alias("n_links"))


def line_membership(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """One row a line that is not blank, and one without line number for each row of docs that has none.

    doc_id, line_no, class_id, n_chars (which together tell the class), n_copies (lines of the class), n_links (classes
    linked with it), kept; linked_earlier, on the first line of each class only: the linked classes that occur earlier.
    Every linked pair of classes is so named once, at the later one's first line.
    """
    lines = _judged(docs, id_col, text_col)
    lines = lines.select("doc_id", F.col("line_no").cast("int").alias("line_no"), F.col("h").alias("class_id"), F.col("n").cast("long").alias("n_chars"), F.col("copies").alias("n_copies"), F.col("links").alias("n_links"), "kept", F.when(F.col("own"), F.col("earlier")).alias("linked_earlier"))
    blank = docs.where(F.coalesce(F.col(text_col), F.lit("")).rlike(_BLANK)).select(F.col(id_col).cast("long").alias("doc_id"))
    return lines.unionByName(blank, allowMissingColumns=True)


def drop_lines(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """docs with only the kept lines of each text, other lines removed, blank ones kept. Columns stay as they are."""
    row, own, gone = fresh_names(docs, ["row", "own_row", "gone"]).values()
    numbered = materialise(docs.withColumn(row, F.monotonically_increasing_id()), "numbered-rows")
    out = _judged(numbered, id_col, text_col, row).where("NOT kept").groupBy(F.col("row").alias(own)).agg(F.collect_set("line_no").alias(gone))
    kept: Column = F.array_join(F.filter(F.split(F.col(text_col), "\n"), lambda _, i: ~F.array_contains(gone, i)), "\n")
    both = numbered.join(out, F.col(row) == F.col(own), "left")
    return both.withColumn(text_col, F.when(F.col(gone).isNull(), F.col(text_col)).otherwise(kept)).select(*[F.col(f"`{c}`") for c in docs.columns])
