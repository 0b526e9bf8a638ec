"""Vectorised hashes of the words and word shingles of whole texts."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa

_rng = np.random.default_rng(20240607)
#: A random 64-bit weight of each byte value, after lower-casing A-Z, and of each place in a word.
_BYTE = _rng.integers(1, 1 << 63, 256, dtype=np.uint64) * np.uint64(2) + np.uint64(1)
_BYTE[65:91] = _BYTE[97:123]
_PLACE = _rng.integers(1, 1 << 63, 4096, dtype=np.uint64) * np.uint64(2) + np.uint64(1)
_ORDER = _rng.integers(1, 1 << 63, 64, dtype=np.uint64) * np.uint64(2) + np.uint64(1)
_SEPARATOR = np.zeros(256, bool)
_SEPARATOR[[32, *range(9, 14)]] = True
CHUNK = 1 << 21


def mix(h: np.ndarray) -> np.ndarray:
    """A bijective scrambling of 64-bit values."""
    h = (h ^ (h >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
    h = (h ^ (h >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return h ^ (h >> np.uint64(31))


def _hash_bytes(data: np.ndarray, cuts: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(hash of each word, its first byte) of UTF-8 data; words also begin anew at cuts."""
    inside = ~_SEPARATOR[data]
    begins = inside.copy()
    begins[1:] &= ~inside[:-1]
    cuts = cuts[cuts < len(data)]
    begins[cuts] = inside[cuts]
    starts = np.flatnonzero(begins)
    if not len(starts):
        return np.zeros(0, np.uint64), starts
    place = np.arange(len(data)) - np.repeat(np.r_[0, starts], np.diff(np.r_[0, starts, len(data)]))
    weight = _BYTE[data]
    weight *= _PLACE[place & 4095] + (place >> 12).astype(np.uint64)
    weight[~inside] = 0
    return mix(np.add.reduceat(weight, starts)), starts


def word_hashes(texts: pa.Array) -> Iterator[tuple[int, int, np.ndarray, np.ndarray]]:
    """(first row, last row + 1, word hashes, words of each row) for runs of rows; null texts have no words."""
    if isinstance(texts, pa.ChunkedArray):
        texts = texts.combine_chunks()
    if pa.types.is_large_string(texts.type):
        wide = np.int64
    else:
        texts, wide = texts.cast(pa.string()), np.int32
    if not len(texts):
        return
    _, places, values = texts.buffers()
    offsets = np.frombuffer(places, wide, count=len(texts) + 1, offset=texts.offset * np.dtype(wide).itemsize).astype(np.int64)
    data = np.frombuffer(values, np.uint8) if values is not None else np.zeros(0, np.uint8)
    lengths = np.where(np.asarray(texts.is_valid()), np.diff(offsets), 0)
    row = 0
    while row < len(texts):
        end = row + 1
        while end < len(texts) and offsets[end + 1] - offsets[row] <= CHUNK:
            end += 1
        some = data[offsets[row] : offsets[end]]
        if len(some) <= 4 * CHUNK:
            hashes, starts = _hash_bytes(some, offsets[row:end] - offsets[row])
            at = np.searchsorted(starts, offsets[row : end + 1] - offsets[row])
            counts = np.diff(at)
        else:  # one very long text, in pieces that end before a word
            parts, p = [], 0
            while p < len(some):
                q = min(len(some), p + CHUNK)
                while q < len(some) and not _SEPARATOR[some[q]]:
                    q += 1
                parts.append(_hash_bytes(some[p:q], np.zeros(1, np.int64))[0])
                p = q
            hashes = np.concatenate(parts)
            counts = np.array([len(hashes)])
        if (lengths[row:end] != np.diff(offsets[row : end + 1])).any():  # bytes under a null
            keep = np.repeat(lengths[row:end] == np.diff(offsets[row : end + 1]), counts)
            hashes, counts = hashes[keep], np.where(lengths[row:end] == np.diff(offsets[row : end + 1]), counts, 0)
        yield row, end, hashes, counts
        row = end


def shingle_sets(hashes: np.ndarray, counts: np.ndarray, size: int) -> list[np.ndarray]:
    """The sorted distinct shingles of each row: `size` words, or all words where there are fewer."""
    out: list[np.ndarray] = []
    if len(hashes) >= size:
        total = np.zeros(len(hashes) - size + 1, np.uint64)
        for i in range(size):
            total += hashes[i : i + len(total)] * _ORDER[i]
        total = mix(total)
    else:
        total = np.zeros(0, np.uint64)
    ends = np.cumsum(counts)
    for end, n in zip(ends.tolist(), counts.tolist(), strict=True):
        begin = end - n
        if n >= size:
            some = np.sort(total[begin : end - size + 1])
            out.append(some[np.r_[True, some[1:] != some[:-1]]])
        elif n:
            out.append(mix(np.array([(hashes[begin:end] * _ORDER[:n]).sum(dtype=np.uint64) + np.uint64(n)])))
        else:
            out.append(np.zeros(0, np.uint64))
    return out
