"""Vectorised text handling on Arrow batches, shared by the operators of this subpackage.

Everything works on whole texts; a null text counts as an empty one.
"""

from __future__ import annotations

import ctypes
import sys
from collections.abc import Iterable, Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
import xxhash

# The white space of the word rule, 0x20 and 0x09-0x0D.
SPACE = np.zeros(256, bool)
SPACE[[0x20, *range(0x09, 0x0E)]] = True

LOWER = np.arange(256, dtype=np.uint8)
LOWER[65:91] += 32


_libc = ctypes.CDLL("libc.so.6") if sys.platform == "linux" else None


def trim() -> None:
    """Give freed memory back to the system, as workers stay alive between tasks."""
    pa.default_memory_pool().release_unused()
    if hasattr(_libc, "malloc_trim"):
        _libc.malloc_trim(0)


def by_bytes(batches: Iterable[pa.RecordBatch], column: str = "text", limit: int = 8 << 20) -> Iterator[pa.RecordBatch]:
    """Cut batches to slices of about ``limit`` bytes of ``column``; a longer text is a slice of its own."""
    for batch in batches:
        if not batch.num_rows:
            continue
        size = pc.fill_null(pc.binary_length(batch.column(column)), 0).to_numpy(zero_copy_only=False).astype(np.int64)
        upto = np.cumsum(size)
        begin = 0
        while begin < batch.num_rows:
            base = upto[begin] - size[begin]
            end = max(begin + 1, int(np.searchsorted(upto, base + limit, "right")))
            yield batch.slice(begin, end - begin)
            begin = end
        trim()


def raw(texts: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """UTF-8 bytes of all texts in a row, and the n + 1 offsets of the texts in them."""
    texts = pc.fill_null(texts, "")
    if isinstance(texts, pa.ChunkedArray):
        texts = texts.combine_chunks()
    wide = pa.types.is_large_string(texts.type) or pa.types.is_large_binary(texts.type)
    _, offsets, data = texts.buffers()
    off = np.frombuffer(offsets, np.int64 if wide else np.int32)[texts.offset : texts.offset + len(texts) + 1].astype(np.int64)
    data = np.frombuffer(data, np.uint8)[off[0] : off[-1]] if data is not None else np.zeros(0, np.uint8)
    return data, off - off[0]


def strings(data: np.ndarray, starts: np.ndarray) -> pa.Array:
    """Arrow strings that divide ``data`` at ``starts`` (the first is 0)."""
    ends = np.append(starts, len(data)).astype(np.int32)
    return pa.StringArray.from_buffers(len(starts), pa.py_buffer(np.ascontiguousarray(ends)), pa.py_buffer(np.ascontiguousarray(data)))


def words(texts: pa.Array, lower: bool = False) -> tuple[pa.Array, np.ndarray]:
    """All words of all texts in order, and the number of words of each text."""
    data, off = raw(texts)
    if lower:
        data = LOWER[data]
    if not len(data):
        return pa.array([], pa.string()), np.zeros(len(off) - 1, np.int64)
    solid = ~SPACE[data]
    start = solid.copy()
    start[1:] &= ~solid[:-1]
    heads = off[:-1][off[:-1] < off[1:]]
    start[heads] = solid[heads]
    at = np.flatnonzero(start)
    counts = np.diff(np.searchsorted(at, off))
    place = np.cumsum(solid, dtype=np.int32 if len(data) < 1 << 31 else np.int64)[at] - 1
    return strings(data[solid], place), counts


def hash_words(found: pa.Array) -> np.ndarray:
    """64-bit hash of each string; each distinct string is hashed once."""
    coded = found.dictionary_encode()
    digest = xxhash.xxh3_64_intdigest
    table = np.fromiter((digest(w) for w in coded.dictionary.cast(pa.binary()).to_pylist()), np.uint64, len(coded.dictionary))
    return table[coded.indices.to_numpy()] if len(coded) else np.zeros(0, np.uint64)


def mix(x: np.ndarray) -> np.ndarray:
    """Spread 64-bit values (a public finaliser: xor-shift and multiply, twice)."""
    x = x ^ (x >> np.uint64(33))
    x = x * np.uint64(0xFF51AFD7ED558CCD)
    x = x ^ (x >> np.uint64(33))
    x = x * np.uint64(0xC4CEB9FE1A85EC53)
    return x ^ (x >> np.uint64(33))


def runs(counts: np.ndarray) -> np.ndarray:
    """The row number of every element, for rows of ``counts`` elements each."""
    return np.repeat(np.arange(len(counts)), counts)


def shingles(texts: pa.Array, size: int = 5) -> tuple[np.ndarray, np.ndarray]:
    """Distinct hashes of the lower-cased word shingles of each text, ascending, and their number per text.

    A text with fewer words than ``size`` has its whole sequence as one shingle; one without words has none.
    """
    found, counts = words(texts, lower=True)
    h = hash_words(found)
    n = np.where(counts >= size, counts - size + 1, np.minimum(counts, 1))
    doc = runs(n)
    first = np.concatenate([[0], np.cumsum(counts)])[:-1]
    within = np.arange(len(doc)) - np.concatenate([[0], np.cumsum(n)])[:-1][doc]
    begin, length = first[doc] + within, np.minimum(counts, size)[doc]
    out = length.astype(np.uint64)
    for k in range(size):
        live = k < length
        nxt = h[np.minimum(begin + k, max(len(h) - 1, 0))] if len(h) else h
        out = np.where(live, mix(out * np.uint64(0x9E3779B97F4A7C15) + nxt), out)
    order = np.lexsort((out, doc))
    out, doc = out[order], doc[order]
    keep = np.ones(len(out), bool)
    keep[1:] = (out[1:] != out[:-1]) | (doc[1:] != doc[:-1])
    return out[keep], np.bincount(doc[keep], minlength=len(counts))
