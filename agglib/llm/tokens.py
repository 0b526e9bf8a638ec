"""Token-id shards in a sorted-string-table format, and their reader.

A shard holds documents in ascending key order. Its parts, all numbers little-endian:

* the magic `AGGSST01`;
* data blocks, each zstd-compressed: for each entry three varints (bytes shared with the previous
  key, bytes that follow, bytes of the value), the rest of the key, the value. A value is one width
  byte (2 or 4) and the ids in that width;
* the index: for each block its first key, place, length, crc32, entries, and the number of ids
  before it in the shard, as JSON, zstd-compressed;
* a Bloom filter over the keys;
* a footer of fixed length with the places of index and filter, counts, and the magic again.

A key is one byte (0; 1 for a null identifier, which sorts last) and the identifier as eight
big-endian bytes with the sign bit flipped, so that bytes sort as numbers do.

Defined results: null text is empty and has the end id alone; rows that repeat an identifier are
separate entries in the order of their text's hash, then text; texts of any length are encoded whole;
extra columns are ignored; an empty table writes no shard and reads back no row.
"""

from __future__ import annotations

import json
import os
import struct
import uuid
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import deal, open_filesystem, release, shared_dir, trimmed
from .sets import mix

MAGIC = b"AGGSST01"
FOOTER = struct.Struct("<QQQQQQ8s")
#: Bytes of the table of piece ids that a worker keeps at hand; beyond this it starts anew, which costs time alone.
CACHE_BYTES = 48 << 20
#: Bytes of text that are looked up at once.
CHUNK = 1 << 20
_workers: dict[str, Encoder] = {}

_rng = np.random.default_rng(77)
_BYTE = _rng.integers(1, 1 << 63, (2, 256), dtype=np.uint64) * np.uint64(2) + np.uint64(1)
_PLACE = _rng.integers(1, 1 << 63, (2, 4096), dtype=np.uint64) * np.uint64(2) + np.uint64(1)
_CUT = np.zeros(256, bool)
_CUT[[32, 10]] = True
#: Bytes of other white space, and first bytes of characters among which white space may be.
_ODD = np.zeros(256, bool)
_ODD[[9, 11, 12, 13, 28, 29, 30, 31, 0xC2, 0xE1, 0xE2, 0xE3]] = True


class Encoder:
    """Whole texts to ids with the tokenizers library, each distinct piece once.

    Byte-level BPE splits a text at least before each space or line end between two characters that are not
    white space. Pieces begin there; a table by 64-bit hash, checked by another, holds their ids, so a batch is
    looked up and joined in arrays. Texts with other white space, white space in a row or at an end, or the string of a
    special token, are encoded whole, as are all texts with tokenizers of other kinds.
    """

    def __init__(self, path: str):
        os.environ["TOKENIZERS_PARALLELISM"] = "false"  # tasks are the parallel unit; idle threads would only spin
        from tokenizers import Tokenizer

        self.tok = Tokenizer.from_file(path)
        state = json.loads(self.tok.to_str())
        state.pop("model", None)
        pre = state.get("pre_tokenizer") or {}
        self.added = [t["content"] for t in state.get("added_tokens", [])]
        self.by_piece = pre.get("type") == "ByteLevel" and pre.get("use_regex", True) and not pre.get("add_prefix_space") and not state.get("normalizer")
        size = self.tok.get_vocab_size(with_added_tokens=True)
        names = [self.tok.id_to_token(i) or "" for i in range(size)]
        self.starts = np.array([n.startswith("\u0120") or n == "\u010a" for n in names])
        del names
        release()  # what reading the vocabulary took
        self._reset()

    def _reset(self) -> None:
        self.slots = np.zeros(1 << 16, np.uint64)
        self.entry = np.zeros(1 << 16, np.int32)
        self.check, self.at, self.length = np.zeros(0, np.uint64), np.zeros(0, np.int64), np.zeros(0, np.int32)
        self.keys = np.zeros(0, np.uint64)
        self.pool, self.used = np.zeros(1 << 16, np.uint32), 0

    @property
    def nbytes(self) -> int:
        return sum(a.nbytes for a in (self.slots, self.entry, self.check, self.at, self.length, self.keys, self.pool))

    def _find(self, h: np.ndarray) -> np.ndarray:
        """The entry of each hash, -1 for unknown ones."""
        mask = np.uint64(len(self.slots) - 1)
        slot, out, todo = (h & mask).astype(np.int64), np.full(len(h), -1, np.int64), np.arange(len(h))
        while len(todo):
            held = self.slots[slot[todo]]
            hit = held == h[todo]
            out[todo[hit]] = self.entry[slot[todo[hit]]]
            todo = todo[~hit & (held != 0)]
            slot[todo] = (slot[todo] + 1) & int(mask)
        return out

    def _place(self, h: np.ndarray, entries: np.ndarray) -> None:
        mask = len(self.slots) - 1
        slot, todo = (h & np.uint64(mask)).astype(np.int64), np.arange(len(h))
        while len(todo):
            free = self.slots[slot[todo]] == 0
            self.slots[slot[todo[free]]] = h[todo[free]]
            own = self.slots[slot[todo]] == h[todo]  # of several that want a slot, one has it
            self.entry[slot[todo[own]]] = entries[todo[own]]
            todo = todo[~own]
            slot[todo] = (slot[todo] + 1) & mask

    def _learn(self, h: np.ndarray, check: np.ndarray, pieces: list[str], at_once: int = 2000) -> None:
        """Add distinct pieces; those that begin with a space or line end are encoded many in one text, where a token that begins so begins a piece."""
        inner = [i for i, p in enumerate(pieces) if p[0] in " \n"]
        runs = [inner[i : i + at_once] for i in range(0, len(inner), at_once)]
        alone = [i for i, p in enumerate(pieces) if p[0] not in " \n"]
        order, blocks, lengths = [], [], []
        for run, e in zip(runs, self.tok.encode_batch_fast(["".join([pieces[i] for i in run]) for run in runs], add_special_tokens=False), strict=True):
            found = np.array(e.ids, np.uint32)
            first = np.flatnonzero(self.starts[found])
            if len(first) == len(run):
                order += run
                blocks.append(found)
                lengths.append(np.diff(np.r_[first, len(found)]))
            else:  # a vocabulary in which white space does not tell
                alone += run
        for e in self.tok.encode_batch_fast([pieces[i] for i in alone], add_special_tokens=False):
            blocks.append(np.array(e.ids, np.uint32))
            lengths.append(np.array([len(blocks[-1])]))
        order += alone
        h, check, new, length = h[order], check[order], np.concatenate(blocks), np.concatenate(lengths).astype(np.int32)
        while self.used + len(new) > len(self.pool):
            self.pool = np.concatenate([self.pool, np.zeros(len(self.pool), np.uint32)])
        self.pool[self.used : self.used + len(new)] = new
        n = len(self.keys)
        self.keys, self.check = np.concatenate([self.keys, h]), np.concatenate([self.check, check])
        self.at = np.concatenate([self.at, self.used + np.cumsum(length) - length])
        self.length = np.concatenate([self.length, length])
        self.used += len(new)
        if 2 * len(self.keys) > len(self.slots):
            size = len(self.slots)
            while 2 * len(self.keys) > size:
                size *= 2
            self.slots, self.entry = np.zeros(size, np.uint64), np.zeros(size, np.int32)
            self._place(self.keys, np.arange(len(self.keys)))
        else:
            self._place(h, np.arange(n, n + len(h)))

    def encode(self, texts: pa.Array) -> Iterator[np.ndarray]:
        """The ids of each text, in order; null texts are empty."""
        texts = texts.cast(pa.large_string()) if not pa.types.is_large_string(texts.type) else texts
        if texts.null_count:
            texts = texts.fill_null("")
        if not len(texts):
            return
        _, places, values = texts.buffers()
        offsets = np.frombuffer(places, np.int64, count=len(texts) + 1, offset=8 * texts.offset)
        data = np.frombuffer(values, np.uint8) if values is not None else np.zeros(0, np.uint8)
        row = 0
        while row < len(texts):
            end = row + 1
            while end < len(texts) and offsets[end + 1] - offsets[row] <= CHUNK:
                end += 1
            yield from self._run(texts[row:end], data[offsets[row] : offsets[end]], offsets[row : end + 1] - offsets[row])
            row = end

    def _whole_rows(self, data: np.ndarray, bounds: np.ndarray, cut: np.ndarray) -> np.ndarray:
        """Which rows are to be encoded whole."""
        rows = len(bounds) - 1
        whole = np.zeros(rows, bool)
        if not self.by_piece:
            return ~whole
        odd = np.flatnonzero(_ODD[data])
        if len(odd):
            b = np.concatenate([data, np.zeros(3, np.uint8)])
            x, y, z = b[odd], b[odd + 1], b[odd + 2]
            gap = (y == 0x80) & ((z <= 0x8A) | (z == 0xA8) | (z == 0xA9) | (z == 0xAF)) | (y == 0x81) & (z == 0x9F)
            bad = (x < 0x80) | (x == 0xC2) & ((y == 0x85) | (y == 0xA0)) | (x == 0xE1) & (y == 0x9A) | (x == 0xE2) & gap | (x == 0xE3) & (y == 0x80) & (z == 0x80)
            whole[np.searchsorted(bounds, odd[bad], side="right") - 1] = True
        double = np.flatnonzero(cut[1:] & cut[:-1])
        whole[np.searchsorted(bounds, double, side="right") - 1] = True
        full = np.flatnonzero(np.diff(bounds) > 0)
        whole[full] |= cut[bounds[full]] | cut[bounds[full + 1] - 1]
        raw = data.tobytes() if self.added else b""
        for token in self.added:
            mark = token.encode()
            at = raw.find(mark)
            while at >= 0:
                whole[np.searchsorted(bounds, at, side="right") - 1] = True
                at = raw.find(mark, at + 1)
        return whole

    def _run(self, texts: pa.Array, data: np.ndarray, bounds: np.ndarray) -> Iterator[np.ndarray]:
        rows = len(bounds) - 1
        cut = _CUT[data]
        whole = self._whole_rows(data, bounds, cut)
        begin = cut.copy()
        begin[bounds[:-1][np.diff(bounds) > 0]] = True
        first = np.flatnonzero(begin)
        ids, upto = np.zeros(0, np.uint32), np.zeros(rows + 1, np.int64)
        if len(first) and not whole.all():
            size = np.diff(np.r_[first, len(data)])
            place = np.arange(len(data)) - np.repeat(first, size)
            far = (place >> 12).astype(np.uint64) if len(data) > 4096 and size.max() > 4096 else np.uint64(0)
            place &= 4095
            h, check = (mix(np.add.reduceat(_BYTE[i][data] * (_PLACE[i][place] + far), first)) for i in (0, 1))
            h[h == 0] = 1
            row_of = np.searchsorted(bounds, first, side="right") - 1
            use = ~whole[row_of]
            if not use.all():
                h, check, first, size, row_of = h[use], check[use], first[use], size[use], row_of[use]
            if self.nbytes > CACHE_BYTES:
                self._reset()
            entry = self._find(h)
            unknown = np.flatnonzero(entry < 0)
            if len(unknown):
                _, one = np.unique(h[unknown], return_index=True)
                one = unknown[one]
                raw = data.tobytes()
                self._learn(h[one], check[one], [raw[a : a + n].decode("utf-8") for a, n in zip(first[one].tolist(), size[one].tolist(), strict=True)])
                entry[unknown] = self._find(h[unknown])
            other = self.check[entry] != check  # another piece with the same hash
            if other.any():
                whole[np.unique(row_of[other])] = True
            length = self.length[entry].astype(np.int64)
            ends = np.cumsum(length)
            ids = self.pool[np.arange(ends[-1] if len(ends) else 0) + np.repeat(self.at[entry] - (ends - length), length)]
            upto = np.r_[0, ends][np.searchsorted(row_of, np.arange(rows + 1))]
        plain = np.flatnonzero(whole).tolist()
        rest = dict(zip(plain, self.tok.encode_batch_fast([texts[i].as_py() for i in plain], add_special_tokens=False), strict=True)) if plain else {}
        for i in range(rows):
            yield np.array(rest[i].ids, np.uint32) if i in rest else ids[upto[i] : upto[i + 1]]


def encoder(path: str) -> Encoder:
    """One encoder a worker and file."""
    if path not in _workers:
        _workers[path] = Encoder(path)
    return _workers[path]


def key_bytes(doc_id: int | None) -> bytes:
    return b"\x01" if doc_id is None else b"\x00" + struct.pack(">Q", (doc_id + (1 << 63)) & ((1 << 64) - 1))


def key_value(key: bytes) -> int | None:
    return None if key == b"\x01" else struct.unpack(">Q", key[1:])[0] - (1 << 63)


def _varint(n: int) -> bytes:
    out = bytearray()
    while n > 127:
        out.append(n & 127 | 128)
        n >>= 7
    out.append(n)
    return bytes(out)


def _take(data: bytes, pos: int) -> tuple[int, int]:
    n = shift = 0
    while True:
        b = data[pos]
        pos += 1
        n |= (b & 127) << shift
        if b < 128:
            return n, pos
        shift += 7


def _bloom_bits(key: bytes, bits: int, hashes: int) -> list[int]:
    a, b = zlib.crc32(key), zlib.crc32(key, 0x9E3779B9) | 1
    return [(a * 0x9E3779B97F4A7C15 + i * b * 0xC2B2AE3D27D4EB4F >> 16) % bits for i in range(hashes)]


class ShardWriter:
    """Appends entries in ascending key order; memory holds one block and the index."""

    def __init__(self, out, block_bytes: int = 128 << 10):
        import zstandard

        self.out, self.block_bytes, self.z = out, block_bytes, zstandard.ZstdCompressor(level=1)
        self.out.write(MAGIC)
        self.at, self.index, self.keys, self.n_ids = len(MAGIC), [], [], 0
        self._start()

    def _start(self) -> None:
        self.block, self.size, self.prev, self.first, self.count, self.ids_before = [], 0, b"", None, 0, self.n_ids

    def add(self, key: bytes, ids: np.ndarray) -> None:
        if self.first is None:
            self.first = key
        shared = 0
        while shared < min(len(key), len(self.prev)) and key[shared] == self.prev[shared]:
            shared += 1
        narrow = not len(ids) or int(ids.max()) < 1 << 16
        value = b"\x02" + ids.astype("<u2").tobytes() if narrow else b"\x04" + ids.astype("<u4").tobytes()
        entry = _varint(shared) + _varint(len(key) - shared) + _varint(len(value)) + key[shared:]
        self.block += [entry, value]
        self.size += len(entry) + len(value)
        self.prev, self.count, self.n_ids = key, self.count + 1, self.n_ids + len(ids)
        self.keys.append(key)
        if self.size >= self.block_bytes:
            self._flush()

    def _flush(self) -> None:
        if self.count:
            data = self.z.compress(b"".join(self.block))
            self.out.write(data)
            self.index.append([self.first.hex(), self.at, len(data), zlib.crc32(data), self.count, self.ids_before])
            self.at += len(data)
        self._start()

    def close(self) -> None:
        self._flush()
        index = self.z.compress(json.dumps(self.index).encode())
        bits = max(64, 10 * len(self.keys))
        table = np.zeros(bits, bool)
        for key in self.keys:
            table[_bloom_bits(key, bits, 7)] = True
        bloom = np.packbits(table).tobytes()
        self.out.write(index + bloom + FOOTER.pack(self.at, len(index), self.at + len(index), bits, len(self.keys), self.n_ids, MAGIC))
        self.out.close()


class ShardReader:
    """Reads a shard: whole, or one key by Bloom filter and binary search in the index."""

    def __init__(self, file):
        import zstandard

        self.file, self.z = file, zstandard.ZstdDecompressor()
        size = file.size()
        self.index_at, n, self.bloom_at, self.bits, self.n_keys, self.n_ids, magic = FOOTER.unpack(self._at(size - FOOTER.size, FOOTER.size))
        if magic != MAGIC or self._at(0, 8) != MAGIC:
            raise ValueError("not a shard")
        self.index = json.loads(self.z.decompress(self._at(self.index_at, n)))
        self.firsts = [bytes.fromhex(x[0]) for x in self.index]

    def _at(self, pos: int, n: int) -> bytes:
        self.file.seek(pos)
        return self.file.read(n)

    def block(self, i: int) -> Iterator[tuple[bytes, int, np.ndarray]]:
        """(key, ids before it in the shard, ids) of each entry."""
        _, at, n, crc, count, before = self.index[i]
        raw = self._at(at, n)
        if zlib.crc32(raw) != crc:
            raise ValueError(f"block {i} is damaged")
        data, pos, key = self.z.decompress(raw), 0, b""
        for _ in range(count):
            shared, pos = _take(data, pos)
            rest, pos = _take(data, pos)
            n, pos = _take(data, pos)
            key = key[:shared] + data[pos : pos + rest]
            pos += rest
            ids = np.frombuffer(data, "<u2" if data[pos] == 2 else "<u4", offset=pos + 1, count=(n - 1) // data[pos])
            pos += n
            yield key, before, ids
            before += len(ids)

    def __iter__(self) -> Iterator[tuple[bytes, int, np.ndarray]]:
        for i in range(len(self.index)):
            yield from self.block(i)

    def get(self, doc_id: int | None) -> list[np.ndarray]:
        """The ids of every entry with this identifier."""
        from bisect import bisect_left

        key = key_bytes(doc_id)
        if not self.n_keys or not all(self._at(self.bloom_at + b // 8, 1)[0] >> 7 - b % 8 & 1 for b in _bloom_bits(key, self.bits, 7)):
            return []
        found = []
        for i in range(max(0, bisect_left(self.firsts, key) - 1), len(self.firsts)):
            if self.firsts[i] > key:
                break
            found += [ids for k, _, ids in self.block(i) if k == key]
        return found


def _write(folder: str, tokenizer: str, end_id: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        fs, base = open_filesystem(folder)
        path, w, e = None, None, encoder(tokenizer)
        end = np.array([end_id], np.uint32)
        for batch in batches:
            for doc_id, ids in zip(batch.column(0).to_pylist(), e.encode(batch.column(1)), strict=True):
                if w is None:
                    fs.create_dir(base, recursive=True)
                    path = f"{base}/shard-{TaskContext.get().partitionId():06d}-{uuid.uuid4().hex}.sst"
                    w = ShardWriter(fs.open_output_stream(path, compression=None))
                w.add(key_bytes(doc_id), np.concatenate([ids, end]))
        if w is not None:
            w.close()
            yield pa.RecordBatch.from_pydict({"shard": pa.array([TaskContext.get().partitionId()], pa.int32()), "path": [path], "n_docs": [len(w.keys)], "n_ids": [w.n_ids]})

    return run


def write_shards(docs: DataFrame, tokenizer: str, id_col: str = "doc_id", text_col: str = "text", end_id: int = 0, shard_docs: int = 8192) -> list[tuple]:
    """Encode and write all documents in key order; (path, ids before the shard, documents, ids) of each shard in order.

    Shards are ranges of (identifier, text hash), so a repeated identifier may span shards.
    """
    folder = shared_dir(docs.sparkSession, "token-shards")
    x = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).alias("text"))
    order = [F.col("doc_id").asc_nulls_last(), F.xxhash64("text").asc()]
    n = max(1, -(-x.count() // shard_docs))
    ranged = x.repartitionByRange(n, *order).sortWithinPartitions(*order, F.col("text").asc_nulls_first())
    written = sorted((r.shard, r.path, r.n_docs, r.n_ids) for r in ranged.mapInArrow(trimmed(_write(folder, tokenizer, end_id)), "shard int, path string, n_docs long, n_ids long").collect())
    out, before = [], 0
    for _, path, n_docs, n_ids in written:
        out.append((path, before, n_docs, n_ids))
        before += n_ids
    return out


def _read(with_ids: bool):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for path, base in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
                fs, p = open_filesystem(path)
                with fs.open_input_file(p) as f:
                    reader = ShardReader(f)
                    for i in range(len(reader.index)):
                        rows = []
                        for key, before, ids in reader.block(i):
                            data = ids.astype("<u4").tobytes()
                            rows.append((key_value(key), base + before, len(ids), zlib.crc32(data), data if with_ids else None))
                        cols = list(zip(*rows, strict=True))
                        yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(cols, [pa.int64()] * 4 + [pa.binary()], strict=True)], names=["doc_id", "start", "n_tokens", "ids_crc32", "ids"])

    return run


def read_shards(spark, shards: list[tuple], with_ids: bool = False) -> DataFrame:
    """doc_id, start, n_tokens, ids_crc32, ids of every entry, one task a shard."""
    rows = deal(spark, [(s[0], s[1]) for s in shards], "path string, base long")
    return rows.mapInArrow(trimmed(_read(with_ids)), "doc_id long, start long, n_tokens long, ids_crc32 long, ids binary")


def round_trip(docs: DataFrame, tokenizer: str, **options) -> DataFrame:
    shards = write_shards(docs, tokenizer, **options)
    return read_shards(docs.sparkSession, shards).drop("ids")
