"""Vectorised word tables over Arrow string columns, shared by the operators of this subpackage.

A word is a maximal run of ``[^\\x20\\x09-\\x0D]``. All separators are ASCII, so
words can be cut on the UTF-8 bytes without decoding them.
"""

from __future__ import annotations

import contextlib
import ctypes
from collections.abc import Iterator
from functools import cached_property

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc

SPACE = np.zeros(256, bool)
SPACE[[0x20, *range(0x09, 0x0E)]] = True
LOWER = np.arange(256, dtype=np.uint8)
LOWER[ord("A") : ord("Z") + 1] += 32

#: Of the polynomial hash of a word's bytes.
_BYTE = np.random.default_rng(7).integers(0, 1 << 64, 256, np.uint64)
_BASE = 0xD1342543DE82EF95

#: Bytes of text handled at once inside one Arrow batch: bounds the memory of a Python worker. Hashing takes some 40 bytes for each.
CHUNK_BYTES = 1 << 20


def byte_view(texts: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """The UTF-8 bytes of a string column and the n + 1 offsets of its rows (null: empty)."""
    if isinstance(texts, pa.ChunkedArray):
        texts = texts.combine_chunks()
    texts = pc.fill_null(texts.cast(pa.large_string()), "")
    offsets = np.frombuffer(texts.buffers()[1], np.int64)[texts.offset : texts.offset + len(texts) + 1]
    data = texts.buffers()[2]
    if data is None or not len(texts):
        return np.zeros(0, np.uint8), np.zeros(len(texts) + 1, np.int64)
    return np.frombuffer(data, np.uint8)[offsets[0] : offsets[-1]], offsets - offsets[0]


def chunks(batches: Iterator[pa.RecordBatch], column: str, budget: int = CHUNK_BYTES) -> Iterator[pa.RecordBatch]:
    """Slices of the batches that hold about ``budget`` bytes of text, one row at least."""
    for batch in batches:
        sizes = pc.fill_null(pc.binary_length(batch.column(column)), 0).to_numpy(zero_copy_only=False)
        ends = np.cumsum(sizes, dtype=np.int64)
        at = 0
        while at < batch.num_rows:
            base = ends[at - 1] if at else 0
            to = max(at + 1, int(np.searchsorted(ends, base + budget, side="right")))
            yield batch.slice(at, to - at)
            at = to
    release()


def release() -> None:
    """Gives freed memory back at the end of a partition: workers live on, and share their executor's memory."""
    pa.default_memory_pool().release_unused()
    with contextlib.suppress(OSError, AttributeError):
        ctypes.CDLL(None).malloc_trim(0)


class Words:
    """Words of a chunk: ``first[i]:first[i + 1]`` are the places of row i's words in ``codes``."""

    def __init__(self, texts: pa.Array, lower: bool = False):
        self.data, self.offsets = byte_view(texts)
        data = LOWER[self.data] if lower else self.data
        space = SPACE[data]
        brk = np.zeros(len(data) + 1, bool)
        brk[self.offsets] = True
        solid = ~space
        edge = brk[:-1].copy()  # a word may begin here
        edge[1:] |= space[:-1]
        self.starts = np.flatnonzero(solid & edge)
        edge = brk[1:].copy()  # a word may end here
        edge[:-1] |= space[1:]
        self.ends = np.flatnonzero(solid & edge) + 1
        self.first = np.searchsorted(self.starts, self.offsets)
        self.space = space
        self.bounds = np.zeros(len(self.starts) + 1, np.int64)
        np.cumsum(self.ends - self.starts, out=self.bounds[1:])
        self.packed = np.ascontiguousarray(data[solid])

    @cached_property
    def _encoded(self) -> pa.DictionaryArray:
        return pa.Array.from_buffers(pa.large_string(), len(self.starts), [None, pa.py_buffer(self.bounds), pa.py_buffer(self.packed)]).dictionary_encode()

    @property
    def vocabulary(self) -> pa.Array:
        """The distinct words, in the order of their codes."""
        return self._encoded.dictionary

    @cached_property
    def codes(self) -> np.ndarray:
        return self._encoded.indices.to_numpy(zero_copy_only=False).astype(np.int64)

    def __len__(self) -> int:
        return len(self.starts)

    def hashes(self) -> np.ndarray:
        """A 64-bit hash of each word."""
        return _hashed(self.packed, self.bounds)

    def joined(self, keep: np.ndarray) -> Iterator[memoryview]:
        """For each row, the bytes of its kept words with one blank between them."""
        size = np.diff(self.bounds)
        packed, size = self.packed[np.repeat(keep, size)], size[keep]
        out = np.full(len(packed) + len(size), 0x20, np.uint8)
        out[np.arange(len(packed)) + np.repeat(np.arange(len(size)), size)] = packed
        ends = np.zeros(len(size) + 1, np.int64)
        np.cumsum(size + 1, out=ends[1:])
        n = np.zeros(len(keep) + 1, np.int64)
        np.cumsum(keep, out=n[1:])
        at = n[self.first]
        for a, b in zip(at[:-1], at[1:], strict=True):
            yield memoryview(out)[ends[a] : max(ends[a], ends[b] - 1)]

    def rows(self) -> np.ndarray:
        """The row of each word."""
        return np.repeat(np.arange(len(self.first) - 1), np.diff(self.first))


def _hashed(packed: np.ndarray, bounds: np.ndarray) -> np.ndarray:
    """Of each stretch of bytes a polynomial, its bytes replaced by fixed random numbers, mixed with its length."""
    total = np.zeros(len(packed) + 1, np.uint64)
    np.cumsum(_BYTE[packed] * powers(_BASE, len(packed)), dtype=np.uint64, out=total[1:])
    own = total[bounds[1:]] - total[bounds[:-1]]
    # divided by the base's power at the word's start, so that equal words hash alike wherever they stand
    own *= powers(inverse(_BASE), len(packed) + 1)[bounds[:-1]]
    return mix(own + np.diff(bounds).astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15))


def hashes(words: pa.Array) -> np.ndarray:
    """The hashes of given words, as ``Words.hashes`` has them."""
    return _hashed(*byte_view(words))


def per_row(flags: np.ndarray, offsets: np.ndarray) -> np.ndarray:
    """How many of the flags between two neighbouring offsets are set."""
    total = np.zeros(len(flags) + 1, np.int64)
    np.cumsum(flags, out=total[1:])
    return np.diff(total[offsets])


def mix(h: np.ndarray) -> np.ndarray:
    """Bijective finaliser of 64-bit values (multiply and shift)."""
    h = h ^ (h >> np.uint64(30))
    h = h * np.uint64(0xBF58476D1CE4E5B9)
    h = h ^ (h >> np.uint64(27))
    h = h * np.uint64(0x94D049BB133111EB)
    return h ^ (h >> np.uint64(31))


def inverse(base: int) -> int:
    """Of an odd number, modulo 2 ** 64."""
    return pow(base, -1, 1 << 64)


_POWERS: dict[int, np.ndarray] = {}


def powers(base: int, n: int) -> np.ndarray:
    """The first n powers, modulo 2 ** 64; kept, as chunks need about as many each time."""
    known = _POWERS.get(base)
    if known is None or len(known) < n:
        known = np.full(n + n // 4 + 1, base, np.uint64)
        known[0] = 1
        known = _POWERS[base] = np.cumprod(known, dtype=np.uint64)
    return known[:n]


def rolling(h: np.ndarray, width: int, base: int) -> np.ndarray:
    """Polynomial hash of each ``width`` neighbouring values, modulo 2 ** 64: one per starting place.

    One prefix sum serves all windows: a window is the difference of two prefixes,
    divided by the base's power at its start (the base is odd, so it can be inverted).
    """
    n = len(h) - width + 1
    if n <= 0:
        return np.zeros(0, np.uint64)
    total = np.zeros(len(h) + 1, np.uint64)
    np.cumsum(h * powers(base, len(h)), dtype=np.uint64, out=total[1:])
    return (total[width:] - total[:-width]) * powers(inverse(base), n)
