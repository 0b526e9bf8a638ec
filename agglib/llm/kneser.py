"""Interpolated modified Kneser-Ney models of order two and three, counted in Spark and read through memory maps.

Words are 64-bit hashes; a word's id is its place in the sorted array of all training hashes. Counting
runs in three rounds of packed blobs, each merged by range or by id: words, pairs of ids, and what
the distinct pairs say about their first word (how many followers occur once, twice, more often)
and their second (how many words it follows). Every round pre-aggregates in its tasks; the pairs of
a frequent first word are spread over several shards by their hash. Shards hold sorted hash or key
arrays in files of the shared folder; scoring workers map them and search in them.

Order three counts triples of ids instead of pairs, grouped by their last two words: a pair's count is
then the number of words before it (its occurrences at the start of a text, which nothing precedes).
A further round carries what the triples say about their first two words (occurrences, and how many
followers occur once, twice, more often). Counts are bytes, with lists of the few larger ones.

Defined results: null text is empty: the end token alone; rows with a null doc_id are not learned
from and not held out; repeated rows count repeatedly; texts of any length are read whole; without
training rows every token has probability one. Extra columns are ignored. Empty tables give empty results.
"""

from __future__ import annotations

import uuid
from collections import OrderedDict
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import fresh_names, materialise, open_filesystem, shared_dir, trimmed
from .sets import mix, word_hashes

#: The hash that stands for the end token.
END = np.uint64(0xE7D05EED0F7E47)
SHARD_ITEMS = 4_000_000
TASK_TOKENS = 3_000_000
#: Bytes of shards that a worker holds where the shared folder is no file system and files cannot be mapped.
HELD_BYTES = 256 << 20
_open: OrderedDict[str, tuple[np.ndarray, bool]] = OrderedDict()


def pack(*columns: np.ndarray) -> bytes:
    """Arrays of one length as compressed byte planes; the first is sorted and kept as differences."""
    import zstandard

    first = columns[0].astype(np.uint64)
    diff = np.r_[first[:1], first[1:] - first[:-1]]
    planes = [np.uint64(len(first)).tobytes(), bytes(c.dtype.itemsize for c in (diff, *columns[1:]))]
    planes += [np.ascontiguousarray(c).view(np.uint8).reshape(len(c), -1).T.tobytes() for c in (diff, *columns[1:])]
    return zstandard.ZstdCompressor(level=1).compress(b"".join(planes))


def unpack(blob: bytes, columns: int) -> list[np.ndarray]:
    import zstandard

    data = zstandard.ZstdDecompressor().decompress(blob)
    n, at, out = int(np.frombuffer(data, np.uint64, 1)[0]), 8 + columns, []
    for width in data[8 : 8 + columns]:
        plane = np.frombuffer(data, np.uint8, n * width, at).reshape(width, n)
        out.append(np.ascontiguousarray(plane.T).view(f"<u{width}").reshape(n))
        at += n * width
    out[0] = np.cumsum(out[0], dtype=np.uint64)
    return out


def merge(keys: list[np.ndarray], counts: list[np.ndarray]) -> tuple[np.ndarray, np.ndarray]:
    """Sorted distinct keys and their summed counts."""
    if not keys:
        return np.zeros(0, np.uint64), np.zeros(0, np.uint64)
    key, count = np.concatenate(keys), np.concatenate(counts).astype(np.uint64)
    order = np.argsort(key, kind="stable")
    key, count = key[order], count[order]
    first = np.flatnonzero(np.r_[True, key[1:] != key[:-1]]) if len(key) else np.zeros(0, np.int64)
    return key[first], np.add.reduceat(count, first) if len(first) else count


def tally(keys: list[np.ndarray]) -> tuple[np.ndarray, np.ndarray]:
    key = np.sort(np.concatenate(keys))
    first = np.flatnonzero(np.r_[True, key[1:] != key[:-1]])
    return key[first], np.diff(np.r_[first, len(key)]).astype(np.uint32)


def _write_arrays(folder: str, name: str, *arrays: np.ndarray) -> str:
    fs, base = open_filesystem(folder)
    fs.create_dir(base, recursive=True)
    path = f"{base}/{name}-{uuid.uuid4().hex}.bin"
    with fs.open_output_stream(path, compression=None) as f:
        for a in arrays:
            f.write(np.ascontiguousarray(a).tobytes())
    return path if folder.startswith(("/", "file:")) else f"{folder.rstrip('/')}/{path.rsplit('/', 1)[1]}"


def _map_file(path: str) -> np.ndarray:
    """The bytes of a shard: a memory map where the shared folder is a file system; a shard of a remote store is read into memory, and those used longest ago go when HELD_BYTES are full."""
    if path not in _open:
        if path.startswith("/"):
            _open[path] = (np.memmap(path, np.uint8, "r").view(np.ndarray), False)
        else:
            fs, p = open_filesystem(path)
            with fs.open_input_stream(p, compression=None) as f:
                _open[path] = (np.frombuffer(f.read(), np.uint8), True)
            while sum(a.nbytes for a, held in _open.values() if held) > HELD_BYTES:
                oldest = next(k for k, (_, held) in _open.items() if held)
                if oldest == path:
                    break
                del _open[oldest]
        folder = path.rsplit("/", 1)[0]
        for k in [k for k in _open if not k.startswith(folder)]:  # of models before this one
            del _open[k]
        while len(_open) > 4096:  # a process may have so many maps
            _open.popitem(last=False)
    _open.move_to_end(path)
    return _open[path][0]


def _arrays(path: str | None, n: int, kinds: str) -> list[np.ndarray]:
    if not n or path is None:
        return [np.zeros(0, k) for k in kinds.split()]
    data, at, out = _map_file(path), 0, []
    for k in kinds.split():
        size = n * np.dtype(k).itemsize
        out.append(data[at : at + size].view(k))
        at += size
    return out


def _narrow(x: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(bytes, places of values from 255 on, these values)."""
    large = np.flatnonzero(x >= 255)
    return np.minimum(x, 255).astype(np.uint8), large.astype(np.uint32), x[large].astype(np.uint32)


def _widen(narrow: np.ndarray, places: np.ndarray, values: np.ndarray, at: np.ndarray) -> np.ndarray:
    """The values at the places `at` of what _narrow made."""
    out = narrow[at].astype(np.int64)
    large = np.flatnonzero(out == 255)
    if len(large):
        out[large] = values[np.searchsorted(places, at[large])]
    return out


def _write_sections(folder: str, name: str, *arrays: np.ndarray) -> tuple[str, list[int]]:
    return _write_arrays(folder, name, *arrays), [len(a) for a in arrays]


def _sections(path: str | None, sizes: list[int], kinds: str) -> list[np.ndarray]:
    """The arrays of a file, each with its own length."""
    if path is None or not sum(sizes):
        return [np.zeros(0, k) for k in kinds.split()]
    data, at, out = _map_file(path), 0, []
    for n, k in zip(sizes, kinds.split(), strict=True):
        size = n * np.dtype(k).itemsize
        out.append(data[at : at + size].view(k))
        at += size
    return out


@dataclass
class Vocabulary:
    """Shards of sorted hashes, one a range of the leading bits; counts, and the id of each shard's first word."""

    bits: int
    paths: list[str | None]
    sizes: list[int]
    totals: list[int]

    def __post_init__(self):
        self.offsets = np.r_[0, np.cumsum(self.sizes)].astype(np.int64)

    @property
    def words(self) -> int:
        return int(self.offsets[-1])

    @property
    def tokens(self) -> int:
        return int(sum(self.totals))

    def shard_of(self, hashes: np.ndarray) -> np.ndarray:
        return (hashes >> np.uint64(64 - self.bits)).astype(np.int64) if self.bits else np.zeros(len(hashes), np.int64)

    def _shard(self, t: int) -> list[np.ndarray]:
        return _arrays(self.paths[t], self.sizes[t], "<u8 <u8")

    def find(self, hashes: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(id, count) of sorted distinct hashes; id `words` and count 0 for unknown ones."""
        ids, counts = np.full(len(hashes), self.words, np.int64), np.zeros(len(hashes), np.int64)
        cut = np.searchsorted(self.shard_of(hashes), np.arange(len(self.sizes) + 1))
        for t in np.flatnonzero(np.diff(cut)):
            known, count = self._shard(int(t))
            if len(known):
                some = hashes[cut[t] : cut[t + 1]]
                at = np.minimum(np.searchsorted(known, some), len(known) - 1)
                hit = known[at] == some
                ids[cut[t] : cut[t + 1]] = np.where(hit, self.offsets[t] + at, self.words)
                counts[cut[t] : cut[t + 1]] = np.where(hit, count[at], 0)
        return ids, counts


def _token_runs(batches: Iterator[pa.RecordBatch], column: int) -> Iterator[tuple[pa.RecordBatch, int, int, np.ndarray, np.ndarray]]:
    """Runs of rows as tokens: (batch, first row, last row + 1, hashes with END after each row, tokens of each row)."""
    for batch in batches:
        for a, b, hashes, counts in word_hashes(batch.column(column)):
            ends = np.cumsum(counts + 1) - 1
            tokens = np.empty(len(hashes) + len(counts), np.uint64)
            tokens[ends] = END
            inside = np.ones(len(tokens), bool)
            inside[ends] = False
            tokens[inside] = hashes
            yield batch, a, b, tokens, counts + 1


def _blobs(parts: np.ndarray, n_parts: int, *columns: np.ndarray) -> Iterator[tuple[int, bytes]]:
    """The rows of each part, whose columns stay in order."""
    order = np.argsort(parts, kind="stable")
    cut = np.searchsorted(parts[order], np.arange(n_parts + 1))
    for p in np.flatnonzero(np.diff(cut)):
        at = order[cut[p] : cut[p + 1]]
        yield int(p), pack(*[c[at] for c in columns])


def _count_words(bits: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held, size = [], 0

        def out() -> Iterator[pa.RecordBatch]:
            keys, counts = tally(held)
            held.clear()
            parts = (keys >> np.uint64(64 - bits)).astype(np.int64) if bits else np.zeros(len(keys), np.int64)
            for p, blob in _blobs(parts, 1 << bits, keys, counts):
                yield pa.RecordBatch.from_pydict({"part": pa.array([p], pa.int32()), "data": [blob]})

        for _, _, _, tokens, _ in _token_runs(batches, 0):
            held.append(tokens)
            size += len(tokens)
            if size >= TASK_TOKENS:
                yield from out()
                size = 0
        if held:
            yield from out()

    return run


def _by_part(batches: Iterator[pa.RecordBatch]) -> Iterator[tuple[int, list[tuple]]]:
    """Rows of each part together; the input is sorted by part."""
    part, rows = None, []
    for batch in batches:
        for row in zip(*[c.to_pylist() for c in batch.columns], strict=True):
            if row[0] != part:
                if rows:
                    yield part, rows
                part, rows = row[0], []
            rows.append(row[1:])
    if rows:
        yield part, rows


def _merge_words(folder: str):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for part, rows in _by_part(batches):
            both = [unpack(r[0], 2) for r in rows]
            keys, counts = merge([b[0] for b in both], [b[1] for b in both])
            path = _write_arrays(folder, f"words-{part}", keys, counts)
            yield pa.RecordBatch.from_pydict({"part": pa.array([part], pa.int32()), "path": [path], "n": [len(keys)], "total": [int(counts.sum())]})

    return run


def _pair_parts(vocabulary: Vocabulary) -> np.ndarray:
    """The first part of each vocabulary shard: one part for each SHARD_ITEMS of its tokens."""
    return np.r_[0, np.cumsum([max(1, -(-n // SHARD_ITEMS)) for n in vocabulary.totals])].astype(np.int64)


def _shard_of_first(offsets: np.ndarray, keys: np.ndarray) -> np.ndarray:
    return np.minimum(np.searchsorted(offsets, (keys >> np.uint64(32)).astype(np.int64), side="right") - 1, len(offsets) - 2)


def _part_of_pairs(offsets: np.ndarray, first: np.ndarray, keys: np.ndarray) -> np.ndarray:
    t = _shard_of_first(offsets, keys)
    spread = first[t + 1] - first[t]
    return first[t] + (mix(keys) % spread.astype(np.uint64)).astype(np.int64)


def _keys_of(ids: np.ndarray, counts: np.ndarray, begin: int) -> np.ndarray:
    """The pair key of each token: the id before it (or `begin`), its own id."""
    before = np.r_[begin, ids[:-1]]
    before[(np.cumsum(counts) - counts)] = begin
    return (before.astype(np.uint64) << np.uint64(32)) | ids.astype(np.uint64)


def _count_pairs(shared):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        vocabulary = shared.value
        first, held, size = _pair_parts(vocabulary), [], 0

        def out() -> Iterator[pa.RecordBatch]:
            keys, counts = tally(held)
            held.clear()
            for p, blob in _blobs(_part_of_pairs(vocabulary.offsets, first, keys), int(first[-1]), keys, counts):
                yield pa.RecordBatch.from_pydict({"part": pa.array([p], pa.int32()), "data": [blob]})

        for _, _, _, tokens, counts in _token_runs(batches, 0):
            distinct, back = np.unique(tokens, return_inverse=True)
            held.append(_keys_of(vocabulary.find(distinct)[0][back], counts, vocabulary.words))
            size += len(tokens)
            if size >= TASK_TOKENS:
                yield from out()
                size = 0
        if held:
            yield from out()

    return run


def _before(ids: np.ndarray, counts: np.ndarray, begin: int) -> np.ndarray:
    """The id before the one before each token, or `begin`."""
    starts = np.cumsum(counts) - counts
    once = np.r_[begin, ids[:-1]]
    once[starts] = begin
    twice = np.r_[begin, once[:-1]]
    twice[starts] = begin
    return twice


def _merge_triples_of(keys: np.ndarray, before: np.ndarray, counts: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Sorted distinct (pair key, id before it), and their summed counts."""
    order = np.lexsort((before, keys))
    keys, before, counts = keys[order], before[order], counts[order]
    first = np.flatnonzero(np.r_[True, (keys[1:] != keys[:-1]) | (before[1:] != before[:-1])]) if len(keys) else np.zeros(0, np.int64)
    return keys[first], before[first], np.add.reduceat(counts, first, dtype=np.uint64) if len(first) else counts.astype(np.uint64)


def _count_triples(shared):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        vocabulary = shared.value
        first, held, size = _pair_parts(vocabulary), [], 0

        def out() -> Iterator[pa.RecordBatch]:
            both = [np.concatenate([h[i] for h in held]) for i in range(2)]
            held.clear()
            keys, before, counts = _merge_triples_of(*both, np.ones(len(both[0]), np.uint32))
            for p, blob in _blobs(_part_of_pairs(vocabulary.offsets, first, keys), int(first[-1]), keys, before, counts.astype(np.uint32)):
                yield pa.RecordBatch.from_pydict({"part": pa.array([p], pa.int32()), "data": [blob]})

        for _, _, _, tokens, counts in _token_runs(batches, 0):
            distinct, back = np.unique(tokens, return_inverse=True)
            ids = vocabulary.find(distinct)[0][back]
            held.append((_keys_of(ids, counts, vocabulary.words), _before(ids, counts, vocabulary.words).astype(np.uint32)))
            size += len(tokens)
            if size >= TASK_TOKENS:
                yield from out()
                size = 0
        if held:
            yield from out()

    return run


NOTE = "kind string, part int, data binary, path string, n long, stats array<long>"


def _note(kind: str, part: int, data: bytes | None = None, path: str | None = None, n: int = 0, stats: list[int] | None = None) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([pa.array([kind]), pa.array([part], pa.int32()), pa.array([data], pa.binary()), pa.array([path], pa.string()), pa.array([n], pa.int64()), pa.array([stats], pa.list_(pa.int64()))], names=["kind", "part", "data", "path", "n", "stats"])


def _merge_pairs(shared, folder: str):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        vocabulary = shared.value
        shards = len(vocabulary.sizes)
        for part, rows in _by_part(batches):
            both = [unpack(r[0], 2) for r in rows]
            keys, counts = merge([b[0] for b in both], [b[1] for b in both])
            counts = np.minimum(counts, 0xFFFFFFFF).astype(np.uint32)
            path = _write_arrays(folder, f"pairs-{part}", keys, counts)
            yield _note("pairs", part, path=path, n=len(keys), stats=[int((counts == i).sum()) for i in (1, 2, 3, 4)])
            u, start = np.unique((keys >> np.uint64(32)), return_index=True)
            seen = [np.add.reduceat((counts == i).astype(np.uint32), start) for i in (1, 2)]
            more = np.add.reduceat((counts > 2).astype(np.uint32), start)
            known = u < vocabulary.words
            if not known.all():
                yield _note("begin", part, stats=[int(x[~known][0]) for x in (*seen, more)])
            t = np.searchsorted(vocabulary.offsets, u[known].astype(np.int64), side="right") - 1
            for p, blob in _blobs(t, shards, u[known], seen[0][known], seen[1][known], more[known]):
                yield _note("first", p, data=blob)
            w, n = tally([keys & np.uint64(0xFFFFFFFF)])
            for p, blob in _blobs(np.searchsorted(vocabulary.offsets, w.astype(np.int64), side="right") - 1, shards, w, n):
                yield _note("second", p, data=blob)

    return run


def _merge_triples(shared, folder: str):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        vocabulary = shared.value
        shards, words, first = len(vocabulary.sizes), vocabulary.words, _pair_parts(vocabulary)
        for part, rows in _by_part(batches):
            blobs = [unpack(r[0], 3) for r in rows]
            keys, before, counts = _merge_triples_of(*[np.concatenate([b[i] for b in blobs]) for i in range(3)])
            del blobs
            counts = np.minimum(counts, 0xFFFFFFFF).astype(np.uint32)
            start = np.flatnonzero(np.r_[True, keys[1:] != keys[:-1]])
            pairs = keys[start]
            of_begin = (pairs >> np.uint64(32)) == words
            seen = np.where(of_begin, np.add.reduceat(counts, start), np.diff(np.r_[start, len(keys)])).astype(np.uint32)
            path, sizes = _write_sections(folder, f"triples-{part}", pairs, start.astype(np.uint32), before, *_narrow(counts)[1:], _narrow(counts)[0])
            inner = (keys >> np.uint64(32)) != words
            at = [int((counts[inner] == i).sum()) for i in (1, 2, 3, 4)] + [int((seen == i).sum()) for i in (1, 2, 3, 4)]
            yield _note("triples", part, path=path, n=len(keys), stats=at + sizes)
            v, group = np.unique(pairs >> np.uint64(32), return_index=True)
            numbers = [np.add.reduceat(x.astype(np.uint32), group) for x in (seen == 1, seen == 2, seen > 2, seen)]
            known = v < words
            if not known.all():
                yield _note("begin", part, stats=[int(x[~known][0]) for x in numbers[:3]])
            t = np.searchsorted(vocabulary.offsets, v[known].astype(np.int64), side="right") - 1
            for p, blob in _blobs(t, shards, v[known], *[x[known] for x in numbers]):
                yield _note("first", p, data=blob)
            w, n = tally([pairs & np.uint64(0xFFFFFFFF)])
            for p, blob in _blobs(np.searchsorted(vocabulary.offsets, w.astype(np.int64), side="right") - 1, shards, w, n):
                yield _note("second", p, data=blob)
            # What the triples say about their first two words.
            context, counts = (before[inner].astype(np.uint64) << np.uint64(32)) | (keys[inner] >> np.uint64(32)), counts[inner]
            del keys, before, pairs, seen
            order = np.argsort(context, kind="stable")
            context, counts = context[order], counts[order]
            if len(context):
                group = np.flatnonzero(np.r_[True, context[1:] != context[:-1]])
                numbers = [np.add.reduceat(x.astype(np.uint32), group) for x in (counts, counts == 1, counts == 2, counts > 2)]
                context = context[group]
                for p, blob in _blobs(_part_of_pairs(vocabulary.offsets, first, context), int(first[-1]), context, *numbers):
                    yield _note("context", p, data=blob)

    return run


def _merge_contexts(folder: str):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for part, rows in _by_part(batches):
            blobs = [unpack(r[0], 5) for r in rows]
            keys, *numbers = (np.concatenate([b[i] for b in blobs]) for i in range(5))
            del blobs
            order = np.argsort(keys, kind="stable")
            keys = keys[order]
            group = np.flatnonzero(np.r_[True, keys[1:] != keys[:-1]])
            columns = [_narrow(np.add.reduceat(x[order], group, dtype=np.uint64)) for x in numbers]
            path, sizes = _write_sections(folder, f"pair-contexts-{part}", keys[group], *[x for c in columns for x in c[1:]], *[c[0] for c in columns])
            yield _note("pair-contexts", part, path=path, n=len(group), stats=sizes)

    return run


def _merge_words_of_pairs(shared, folder: str, width: int = 4):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        vocabulary = shared.value
        for part, rows in _by_part(batches):
            at, n = int(vocabulary.offsets[part]), vocabulary.sizes[part]
            dense = np.zeros((width, n), np.uint32)
            for kind, data in rows:
                ids, *numbers = unpack(data, width if kind == "first" else 2)
                local = ids.astype(np.int64) - at
                for row, x in zip((0, 1, 2, 4)[: width - 1] if kind == "first" else (3,), numbers, strict=True):
                    dense[row][local] += x.astype(np.uint32)
            path = _write_arrays(folder, f"contexts-{part}", *dense)
            yield _note("contexts", part, path=path, n=n, stats=[int((dense[3] == i).sum()) for i in (1, 2, 3, 4)] + [int((dense[3] > 2).sum()), int(dense[3].sum(dtype=np.int64))])

    return run


def discounts(n: list[int]) -> np.ndarray:
    """Discounts of counts 0, 1, 2, and 3 or more, from how many items occur once to four times; halves where these cannot tell."""
    fall_back = [0.0, 0.5, 1.0, 1.5]
    if min(n[:3]) <= 0:
        return np.array(fall_back)
    y = n[0] / (n[0] + 2 * n[1])
    d = [0.0] + [i - (i + 1) * y * n[i] / n[i - 1] for i in (1, 2, 3)]
    return np.array([x if 0 < x < max(1, i) + 1e-9 else fall_back[i] for i, x in enumerate(d)])


@dataclass
class Model:
    vocabulary: Vocabulary
    first_part: np.ndarray
    pairs: list[tuple[str | None, int]]
    contexts: list[tuple[str | None, int]]
    discount: np.ndarray
    low_discount: np.ndarray
    begin: tuple[int, int, int, int]
    low: tuple[int, int, int, int]  # words that follow one, two, more words; distinct pairs
    # Of order three, whose `pairs` are empty: files and section sizes of each part, and the discounts of triples.
    triples: list[tuple[str | None, list[int]]] | None = None
    pair_contexts: list[tuple[str | None, list[int]]] | None = None
    top_discount: np.ndarray | None = None

    def _pairs_of(self, keys: np.ndarray) -> np.ndarray:
        """The count of each of sorted distinct pair keys."""
        out = np.zeros(len(keys), np.int64)
        if not self.vocabulary.words:
            return out
        parts = _part_of_pairs(self.vocabulary.offsets, self.first_part, keys)
        order = np.argsort(parts, kind="stable")
        cut = np.searchsorted(parts[order], np.arange(len(self.pairs) + 1))
        for p in np.flatnonzero(np.diff(cut)).tolist():
            known, count = _arrays(*self.pairs[p], "<u8 <u4")
            if len(known):
                rows = order[cut[p] : cut[p + 1]]
                some = keys[rows]
                at = np.minimum(np.searchsorted(known, some), len(known) - 1)
                out[rows] = np.where(known[at] == some, count[at], 0)
        return out

    def _parts_of(self, keys: np.ndarray) -> Iterator[tuple[int, np.ndarray]]:
        """(part, places of its keys)."""
        if self.vocabulary.words:
            parts = _part_of_pairs(self.vocabulary.offsets, self.first_part, keys)
            order = np.argsort(parts, kind="stable")
            cut = np.searchsorted(parts[order], np.arange(int(self.first_part[-1]) + 1))
            for p in np.flatnonzero(np.diff(cut)).tolist():
                yield p, order[cut[p] : cut[p + 1]]

    def _triples_of(self, keys: np.ndarray, before: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(count of each pair, count of each with the id before it)."""
        pair, triple = np.zeros(len(keys), np.int64), np.zeros(len(keys), np.int64)
        for p, rows in self._parts_of(keys):
            known, start, ids, places, values, narrow = _sections(*self.triples[p], "<u8 <u4 <u4 <u4 <u4 u1")
            if not len(known):
                continue
            at = np.minimum(np.searchsorted(known, keys[rows]), len(known) - 1)
            hit = known[at] == keys[rows]
            rows, at = rows[hit], at[hit]
            low = start[at].astype(np.int64)
            end = np.where(at + 1 < len(start), start[np.minimum(at + 1, len(start) - 1)], len(ids)).astype(np.int64)
            pair[rows] = end - low
            of_begin = (keys[rows] >> np.uint64(32)) == self.vocabulary.words
            pair[rows[of_begin]] = _widen(narrow, places, values, low[of_begin])
            wanted, high = before[rows], end.copy()
            while (some := low < high).any():
                middle = np.minimum((low + high) >> 1, len(ids) - 1)
                less = ids[middle] < wanted
                low, high = np.where(some & less, middle + 1, low), np.where(some & ~less, middle, high)
            low_in = np.minimum(low, len(ids) - 1)
            hit = (low < end) & (ids[low_in] == wanted)
            triple[rows[hit]] = _widen(narrow, places, values, low_in[hit])
        return pair, triple

    def _pair_contexts_of(self, keys: np.ndarray) -> np.ndarray:
        """(4, n): occurrences before another word; once, twice, more often followed, of pair keys."""
        out = np.zeros((4, len(keys)), np.int64)
        for p, rows in self._parts_of(keys):
            known, *rest = _sections(*self.pair_contexts[p], "<u8" + " <u4" * 8 + " u1" * 4)
            if len(known):
                at = np.minimum(np.searchsorted(known, keys[rows]), len(known) - 1)
                hit = known[at] == keys[rows]
                for i in range(4):
                    out[i, rows[hit]] = _widen(rest[8 + i], rest[2 * i], rest[2 * i + 1], at[hit])
        return out

    def _contexts_of(self, ids: np.ndarray) -> np.ndarray:
        """(4, n): once, twice, more often followed; preceded, of sorted distinct ids; with order three also the sum of the counts of its pairs."""
        width = 4 if self.triples is None else 5
        out = np.zeros((width, len(ids)), np.int64)
        offsets = self.vocabulary.offsets
        cut = np.searchsorted(ids, offsets)
        for t in np.flatnonzero(np.diff(cut)).tolist():
            for row, x in enumerate(_arrays(*self.contexts[t], "<u4 " * width)):
                if len(x):
                    out[row, cut[t] : cut[t + 1]] = x[ids[cut[t] : cut[t + 1]] - offsets[t]]
        return out

    def score(self, tokens: np.ndarray, counts: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """(log10 probability, base log10 probability, known tokens) of each row of tokens."""
        voc = self.vocabulary
        n, v = voc.tokens, voc.words
        distinct, back = np.unique(tokens, return_inverse=True)
        ids, seen = voc.find(distinct)
        known = ids < v
        width = 4 if self.triples is None else 5
        context = np.zeros((width, len(ids)), np.int64)
        order = np.argsort(ids[known], kind="stable")
        found = np.empty((width, int(known.sum())), np.int64)
        found[:, order] = self._contexts_of(ids[known][order])
        context[:, known] = found
        d, low = self.discount, self.low_discount
        spare = (low[1] * self.low[0] + low[2] * self.low[1] + low[3] * self.low[2]) / self.low[3] if self.low[3] else 1.0
        after = context[3]
        unigram = np.maximum(0, after - low[np.minimum(after, 3)]) / max(1, self.low[3]) + spare / (v + 1)
        rest = d[1] * context[0] + d[2] * context[1] + d[3] * context[2]
        keys = _keys_of(ids[back], counts, v)
        if self.triples is None:
            own, at = np.unique(keys, return_inverse=True)
            pair = self._pairs_of(own)[at]
        else:
            before = _before(ids[back], counts, v)
            pair, triple = self._triples_of(keys, before)
        starts = np.cumsum(counts) - counts
        total, left = np.r_[0, (seen if self.triples is None else context[4])[back][:-1]].astype(float), np.r_[0.0, rest[back][:-1]]
        total[starts], left[starts] = self.begin[3], d[1] * self.begin[0] + d[2] * self.begin[1] + d[3] * self.begin[2]
        heard = (total > 0) & (left > 0)
        with np.errstate(divide="ignore", invalid="ignore"):
            p = np.where(heard, np.maximum(0, pair - d[np.minimum(pair, 3)]) / total + left / total * unigram[back], unigram[back])
        if self.triples is not None and v:
            # A text's first token has no triple, nor has one after an unknown word; `begin` shares the id of unknown words.
            fresh = np.zeros(len(keys), bool)
            fresh[starts] = True
            ok = ~fresh & np.r_[False, known[back][:-1]]
            second = np.r_[False, fresh[:-1]]
            ok &= second | np.r_[False, False, known[back][:-2]][: len(keys)]
            pair_keys, at = np.unique((before.astype(np.uint64) << np.uint64(32)) | (keys >> np.uint64(32)), return_inverse=True)
            stats = self._pair_contexts_of(pair_keys)[:, at]
            top = self.top_discount
            total, left = stats[0].astype(float), top[1] * stats[1] + top[2] * stats[2] + top[3] * stats[3]
            heard = ok & (total > 0)
            with np.errstate(divide="ignore", invalid="ignore"):
                p = np.where(heard, np.maximum(0, triple - top[np.minimum(triple, 3)]) / total + left / total * p, p)
        base = np.log10((seen + 1) / (n + v + 1))[back]
        return np.add.reduceat(np.log10(p), starts), np.add.reduceat(base, starts), np.add.reduceat((seen > 0)[back].astype(np.int64), starts)


def train(texts: DataFrame, text_col: str = "text", shard_items: int = SHARD_ITEMS, order: int = 2) -> Model:
    """Count the model of order two or three on all rows of texts."""
    if order not in (2, 3):
        raise ValueError("the order is 2 or 3")
    spark = texts.sparkSession
    folder = shared_dir(spark, "language-model")
    x = texts.select(F.col(text_col).alias("text"))
    chars = x.agg(F.sum(F.length("text").cast("long"))).first()[0] or 0
    bits = max(0, int(np.ceil(np.log2(max(1, chars / 6 / shard_items)))))
    words = x.mapInArrow(trimmed(_count_words(bits)), "part int, data binary").repartition(1 << bits, "part").sortWithinPartitions("part")
    found = {r.part: r for r in words.mapInArrow(trimmed(_merge_words(folder)), "part int, path string, n long, total long").collect()}
    parts = range(1 << bits)
    voc = Vocabulary(bits, [found[p].path if p in found else None for p in parts], [found[p].n if p in found else 0 for p in parts], [found[p].total if p in found else 0 for p in parts])
    if voc.words >= 1 << 32:
        raise ValueError("pair keys hold 32-bit word ids")
    shared = spark.sparkContext.broadcast(voc)  # a few numbers a shard
    first = _pair_parts(voc)
    count, merge_parts, kind = (_count_pairs, _merge_pairs, "pairs") if order == 2 else (_count_triples, _merge_triples, "triples")
    pairs = x.mapInArrow(trimmed(count(shared)), "part int, data binary").repartition(int(first[-1]), "part").sortWithinPartitions("part")
    notes = materialise(pairs.mapInArrow(trimmed(merge_parts(shared, folder)), NOTE), "pair-notes")
    pair_rows = {r.part: r for r in notes.where(F.col("kind") == kind).select("part", "path", "n", "stats").collect()}
    begins = [r.stats for r in notes.where("kind = 'begin'").select("stats").collect()]
    halves = notes.where("kind IN ('first', 'second')").select("part", "kind", "data").repartition(1 << bits, "part").sortWithinPartitions("part")
    context_rows = {r.part: r for r in halves.mapInArrow(trimmed(_merge_words_of_pairs(shared, folder, order + 2)), NOTE).select("part", "path", "n", "stats").collect()}
    n = np.sum([r.stats[:8] for r in pair_rows.values()] or [[0] * 8], axis=0)
    low = np.sum([r.stats for r in context_rows.values()] or [[0] * 6], axis=0)
    rows = x.count()
    begin = np.sum(begins or [[0] * 3], axis=0)
    place = lambda rows, p: (rows[p].path, rows[p].n) if p in rows else (None, 0)
    low_stats = (int(low[0]), int(low[1]), int(low[4]), int(low[5]))
    context_files = [place(context_rows, p) for p in parts]
    if order == 2:
        return Model(voc, first, [place(pair_rows, p) for p in range(int(first[-1]))], context_files, discounts(n.tolist()), discounts(low[:4].tolist()), (*begin.tolist(), rows), low_stats)
    carried = notes.where("kind = 'context'").select("part", "data").repartition(int(first[-1]), "part").sortWithinPartitions("part")
    pair_contexts = {r.part: r for r in carried.mapInArrow(trimmed(_merge_contexts(folder)), NOTE).select("part", "path", "stats").collect()}
    every = range(int(first[-1]))
    triples = [(pair_rows[p].path, pair_rows[p].stats[8:]) if p in pair_rows else (None, []) for p in every]
    contexts = [(pair_contexts[p].path, pair_contexts[p].stats) if p in pair_contexts else (None, []) for p in every]
    return Model(voc, first, [], context_files, discounts(n[4:].tolist()), discounts(low[:4].tolist()), (*begin.tolist(), rows), low_stats, triples, contexts, discounts(n[:4].tolist()))


def score_rows(docs: DataFrame, model: Model, keep: list[str], text_col: str = "text") -> DataFrame:
    """The columns `keep` of docs with n_tokens, n_known, train_tokens, base_score, score."""
    shared = docs.sparkSession.sparkContext.broadcast(model)  # paths and sizes of the shards
    x = docs.select(*keep, F.col(text_col).alias(fresh_names(docs, ["text"])["text"]))
    fields = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in x.schema.fields[:-1])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        m = shared.value
        for batch, a, b, tokens, counts in _token_runs(batches, len(keep)):
            score, base, known = m.score(tokens, counts)
            own = [c[a:b] for c in batch.columns[:-1]]
            yield pa.RecordBatch.from_arrays([*own, pa.array(counts, pa.int64()), pa.array(known, pa.int64()), pa.array([m.vocabulary.tokens] * (b - a), pa.int64()), pa.array(base, pa.float64()), pa.array(score, pa.float64())], names=[*keep, "n_tokens", "n_known", "train_tokens", "base_score", "score"])

    return x.mapInArrow(trimmed(run), f"{fields}, n_tokens long, n_known long, train_tokens long, base_score double, score double")


def held_out(doc_id: Column, folds: int = 7, fold: int = 2) -> Column:
    return F.coalesce(F.crc32(doc_id.cast("string")) % folds == fold, F.lit(False))


def language_model_scores(docs: DataFrame, **options) -> DataFrame:
    """doc_id, held_out, n_tokens, n_known, train_tokens, base_score, score, perplexity of every row."""
    x = docs.select("doc_id", held_out(F.col("doc_id")).alias("held_out"), "text")
    model = train(x.where("NOT held_out AND doc_id IS NOT NULL"), **options)
    out = score_rows(x, model, ["doc_id", "held_out"])
    return out.withColumn("perplexity", F.pow(F.lit(10.0), -F.col("score") / F.col("n_tokens")))
