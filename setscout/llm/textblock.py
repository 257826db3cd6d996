"""Vectorised work on blocks of UTF-8 texts: words, lines and their 64-bit hashes.

A block is a run of whole documents of about BLOCK bytes, so that the working arrays (about 60
bytes for each byte of text) stay small whatever the batch holds. One document larger than a
block is a block of its own; words and lines never cross documents.
"""

from __future__ import annotations

import ctypes
import inspect
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc

BLOCK = 1 << 20
U = np.uint64

IS_SPACE = np.zeros(256, dtype=bool)
IS_SPACE[[0x20, 0x09, 0x0A, 0x0B, 0x0C, 0x0D]] = True
LOWER = np.arange(256, dtype=np.uint8)
LOWER[65:91] += 32

_rng = np.random.default_rng(20240229)
BYTE_CODE = _rng.integers(1, 1 << 63, 256, dtype=np.uint64) | U(1)
WORD_CODE = np.where(IS_SPACE, U(0), BYTE_CODE)
BASE = U(0x9E3779B97F4A7C15)
_POW = {}


def mix(h: np.ndarray) -> np.ndarray:
    """Finalising mix of 64-bit values (a bijection)."""
    h = h ^ (h >> U(30))
    h = h * U(0xBF58476D1CE4E5B9)
    h = h ^ (h >> U(27))
    h = h * U(0x94D049BB133111EB)
    return h ^ (h >> U(31))


def _powers() -> tuple[np.ndarray, np.ndarray]:
    if not _POW:
        low = np.full(1 << 16, BASE, dtype=np.uint64)
        low[0] = 1
        low = np.cumprod(low, dtype=np.uint64)
        high = np.full(1 << 16, (low[-1:] * BASE)[0], dtype=np.uint64)
        high[0] = 1
        _POW["low"], _POW["high"] = low, np.cumprod(high, dtype=np.uint64)
    return _POW["low"], _POW["high"]


def power(exponent: np.ndarray) -> np.ndarray:
    """BASE to the given exponents, modulo 2**64."""
    low, high = _powers()
    if not len(exponent) or int(exponent.max()) < (1 << 16):
        return low[exponent]
    return low[exponent & 0xFFFF] * high[exponent >> 16]


def text_column(column) -> pa.LargeStringArray:
    """A batch's text column without nulls, as one array with 64-bit offsets."""
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks() if column.num_chunks != 1 else column.chunk(0)
        if isinstance(column, pa.ChunkedArray):
            column = pa.concat_arrays(column.chunks) if column.num_chunks else pa.array([], pa.string())
    return pc.fill_null(column.cast(pa.large_string()), "")


def raw(column) -> tuple[np.ndarray, np.ndarray]:
    """(bytes, offsets): document i is bytes[offsets[i]:offsets[i + 1]]; null is empty."""
    a = text_column(column)
    _, off, data = a.buffers()
    offsets = np.frombuffer(off, dtype=np.int64)[a.offset : a.offset + len(a) + 1] if off is not None and len(a) else np.zeros(1, np.int64)
    data = np.frombuffer(data, dtype=np.uint8) if data is not None and data.size else np.zeros(0, np.uint8)
    return data[offsets[0] : offsets[-1]], offsets - offsets[0]


def blocks(offsets: np.ndarray, limit: int = BLOCK) -> Iterator[tuple[int, int]]:
    """Runs [i, j) of documents with at most `limit` bytes, or one larger document."""
    i, n = 0, len(offsets) - 1
    while i < n:
        j = int(np.searchsorted(offsets, offsets[i] + limit, side="right")) - 1
        j = min(max(j, i + 1), n)
        yield i, j
        i = j


def release() -> None:
    """Give freed memory back to the system: a worker lives on after a task, beside the executor's heap."""
    pa.default_memory_pool().release_unused()
    try:
        ctypes.CDLL(None).malloc_trim(0)
    except (AttributeError, OSError):  # not glibc
        return


def releasing(run):
    """A batch or group function that gives its working memory back when it ends."""
    if inspect.isgeneratorfunction(run):

        def batches(rows):
            yield from run(rows)
            release()

        return batches
    if len(inspect.signature(run).parameters) == 3:

        def pair(key, left, right):
            out = run(key, left, right)
            release()
            return out

        return pair

    def group(key, table):
        out = run(key, table)
        release()
        return out

    return group


@dataclass
class Words:
    doc: np.ndarray  # document of each word, counted from the block's first
    start: np.ndarray  # byte positions in the block
    end: np.ndarray
    hash: np.ndarray
    n: np.ndarray  # words of each document


def words(data: np.ndarray, offsets: np.ndarray) -> Words:
    """The maximal runs of bytes other than 0x20 and 0x09-0x0D. offsets start at 0."""
    n, docs = len(data), len(offsets) - 1
    inside = ~IS_SPACE[data]
    first = inside.copy()
    first[1:] &= ~inside[:-1]
    bounds = offsets[:-1][offsets[:-1] < n]
    first[bounds] = inside[bounds]
    start = np.flatnonzero(first)
    last = inside
    if n:
        nxt = np.empty(n, dtype=bool)
        nxt[:-1] = ~inside[1:] | first[1:]
        nxt[-1] = True
        last = inside & nxt
    end = np.flatnonzero(last) + 1
    doc = np.searchsorted(offsets, start, side="right") - 1
    return Words(doc, start, end, segment_hash(WORD_CODE[data], start), np.bincount(doc, minlength=docs))


def segment_hash(code: np.ndarray, start: np.ndarray) -> np.ndarray:
    """Hash of each segment [start[i], start[i + 1]) of byte codes; zero codes count for nothing."""
    if not len(start):
        return np.zeros(0, np.uint64)
    s0 = int(start[0])
    sizes = np.diff(np.append(start, len(code)))
    place = np.arange(s0, len(code), dtype=np.int64) - np.repeat(start, sizes)
    return mix(np.add.reduceat(code[s0:] * power(place), start - s0))


def windows(w: Words, size: int) -> tuple[np.ndarray, np.ndarray]:
    """(index of first word, hash) of every run of `size` words inside one document."""
    n = len(w.hash) - size + 1
    if n <= 0:
        return np.zeros(0, np.int64), np.zeros(0, np.uint64)
    at = np.flatnonzero(w.doc[:n] == w.doc[size - 1 :])
    h = np.zeros(n, np.uint64)
    for k in range(size):
        h = h * BASE + w.hash[k : k + n]
    return at, mix(h[at])


def keyed(doc: np.ndarray, hashes: np.ndarray, bits: int = 48) -> np.ndarray:
    """doc in the high 16 bits, the hash's top `bits` below; use within runs of at most 2**(64-bits) documents."""
    return (doc.astype(np.uint64) << U(bits)) | (hashes >> U(64 - bits))
