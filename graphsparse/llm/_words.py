"""Words, lines and n-gram hashes of whole Arrow string columns, in NumPy over the raw UTF-8 bytes.

A word is a longest run of bytes outside ``0x20`` and ``0x09-0x0D``: since those separators are ASCII, working on
bytes gives the same words as working on code points. Every hash is 64 bits wide and computed modulo 2**64 from
prefix sums, so one pass serves every word, line and n-gram of a slice. Texts that are null count as empty.
"""

from __future__ import annotations

import ctypes
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc

U64 = np.uint64
_BASE = 0x9E3779B97F4A7C15 | 1
_BASE_INV = pow(_BASE, -1, 1 << 64)
_STEP = 0xD1342543DE82EF95 | 1
#: Bytes of text handled at once; a longer text is handled alone.
SLICE_BYTES = 2 << 20

_SEP = np.zeros(256, bool)
_SEP[[0x20, *range(0x09, 0x0E)]] = True


def mix(x: np.ndarray) -> np.ndarray:
    """Spreads 64-bit values so that every output bit depends on every input bit; a bijection."""
    x = x ^ (x >> U64(30))
    x = x * U64(0xBF58476D1CE4E5B9)
    x ^= x >> U64(27)
    x *= U64(0x94D049BB133111EB)
    x ^= x >> U64(31)
    return x


_TABLE = mix(np.arange(1, 257, dtype=U64) * U64(_BASE))
_LOWER = _TABLE.copy()
_LOWER[65:91] = _TABLE[97:123]
_powers: dict[int, np.ndarray] = {}


def powers(base: int, n: int) -> np.ndarray:
    """base**0 .. base**(n-1) modulo 2**64, kept for the next call."""
    if (p := _powers.get(base)) is None or len(p) < n:
        p = np.full(max(n, 1 << 16), base, U64)
        p[0] = 1
        _powers[base] = p = np.cumprod(p, dtype=U64)
    return p[:n]


@dataclass
class Words:
    """Words of a run of texts: byte ranges, hashes, and where each text's words begin."""

    data: np.ndarray
    offsets: np.ndarray
    starts: np.ndarray
    ends: np.ndarray
    first: np.ndarray  # of each text, and at last the number of all words
    hashes: np.ndarray
    prefix: np.ndarray  # sums of the byte values times powers, led by 0

    def __len__(self) -> int:
        return len(self.offsets) - 1

    @property
    def counts(self) -> np.ndarray:
        return np.diff(self.first)

    def text_of(self) -> np.ndarray:
        """The number of the text that each word is in."""
        return np.repeat(np.arange(len(self)), self.counts)

    def room(self) -> np.ndarray:
        """Words from each word to the end of its text, itself included."""
        return np.repeat(self.first[1:], self.counts) - np.arange(len(self.starts))

    def ranges(self, lo: np.ndarray, hi: np.ndarray) -> np.ndarray:
        """Hash of the bytes of each range."""
        return mix((self.prefix[hi] - self.prefix[lo]) * powers(_BASE_INV, len(self.data) + 1)[lo] + (hi - lo).astype(U64))


def buffers(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """Bytes and offsets of a string column; null is empty."""
    if column.null_count:
        column = pc.fill_null(column, "")
    wide = pa.types.is_large_string(column.type)
    offsets = np.frombuffer(column.buffers()[1], np.int64 if wide else np.int32)[column.offset : column.offset + len(column) + 1].astype(np.int64) if len(column) else np.zeros(1, np.int64)
    raw = column.buffers()[2]
    data = np.frombuffer(raw, np.uint8)[offsets[0] : offsets[-1]] if raw is not None and len(raw) else np.zeros(0, np.uint8)
    return data, offsets - offsets[0]


_trim = getattr(ctypes.CDLL(None), "malloc_trim", None)


def release() -> None:
    """Gives memory that arrays no longer use back to the system: a worker lives on between stages."""
    pa.default_memory_pool().release_unused()
    if _trim is not None:
        _trim(0)


def slices(batch: pa.RecordBatch, column: str, limit: int = SLICE_BYTES) -> Iterator[pa.RecordBatch]:
    """Parts of the batch with about ``limit`` bytes of text each."""
    sizes = pc.fill_null(pc.binary_length(batch.column(column)), 0).to_numpy(zero_copy_only=False)
    total, at = np.concatenate([[0], np.cumsum(sizes)]), 0
    while at < len(sizes):
        end = max(at + 1, int(np.searchsorted(total, total[at] + limit, "right")) - 1)
        yield batch.slice(at, end - at)
        at = end
    release()


def words(column: pa.Array, lower: bool = False) -> Words:
    """Words of every text; with ``lower`` A-Z count as a-z in the hashes."""
    data, offsets = buffers(column)
    inside = ~_SEP[data]
    inner = offsets[1:-1]
    inner = inner[inner < len(data)]
    before = np.zeros(len(data), bool)
    before[1:] = inside[:-1]
    before[inner] = False
    starts = np.flatnonzero(inside & ~before)
    after = np.zeros(len(data), bool)
    after[:-1] = inside[1:]
    after[inner[inner > 0] - 1] = False
    ends = np.flatnonzero(inside & ~after) + 1
    prefix = np.zeros(len(data) + 1, U64)
    np.cumsum((_LOWER if lower else _TABLE)[data] * powers(_BASE, len(data)), out=prefix[1:])
    w = Words(data, offsets, starts, ends, np.searchsorted(starts, offsets), np.zeros(0, U64), prefix)
    w.hashes = w.ranges(starts, ends)
    return w


def grams(hashes: np.ndarray, n: int) -> np.ndarray:
    """Hash of each n consecutive values, at the place of the first; the last n-1 places are missing."""
    if len(hashes) < n:
        return np.zeros(0, U64)
    out, size, block, width = None, 0, hashes, 1
    while True:  # the binary digits of n: blocks of 1, 2, 4, ... values are joined as needed
        if n & width:
            if out is None:
                out, size = block, width
            else:
                keep = len(hashes) - size - width + 1
                out = out[:keep] * U64(pow(_STEP, width, 1 << 64)) + block[size : size + keep]
                size += width
        if size == n:
            return mix(out + U64(n))
        keep = len(hashes) - 2 * width + 1
        block = block[:keep] * U64(pow(_STEP, width, 1 << 64)) + block[width : width + keep]
        width *= 2


def windows(w: Words, n: int) -> tuple[np.ndarray, np.ndarray]:
    """Places (word numbers) at which n words of one text begin, and their hashes."""
    g = grams(w.hashes, n)
    ok = w.room()[: len(g)] >= n
    return np.flatnonzero(ok), g[ok]


def covered(starts: np.ndarray, n: int, total: int) -> np.ndarray:
    """Which of ``total`` places lie in a run of n that begins at one of ``starts``."""
    step = np.zeros(total + 1, np.int64)
    np.add.at(step, starts, 1) if len(starts) < 64 else step.__iadd__(np.bincount(starts, minlength=total + 1))
    np.subtract.at(step, starts + n, 1) if len(starts) < 64 else step.__isub__(np.bincount(starts + n, minlength=total + 1))
    return np.cumsum(step[:-1]) > 0


def sums(values: np.ndarray, bounds: np.ndarray) -> np.ndarray:
    """Sum of values between consecutive bounds; empty ranges give 0."""
    total = np.zeros(len(values) + 1, np.int64)
    np.cumsum(values, out=total[1:])
    return total[bounds[1:]] - total[bounds[:-1]]


def repeats(keys: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """For each key: whether it occurs twice or more, and whether an equal one stands before it."""
    again, later = np.zeros(len(keys), bool), np.zeros(len(keys), bool)
    if len(keys) > 1:
        ordered = np.sort(keys)
        twice = ordered[1:][ordered[1:] == ordered[:-1]]
        if len(twice):
            twice = np.unique(twice)
            again = twice[np.minimum(np.searchsorted(twice, keys), len(twice) - 1)] == keys
            at = np.flatnonzero(again)
            order = at[np.argsort(keys[at], kind="stable")]
            later[order[1:]] = keys[order[1:]] == keys[order[:-1]]
    return again, later


def per_text(w: Words, keys: np.ndarray, text: np.ndarray) -> np.ndarray:
    """Keys that differ between texts even where the hashes agree."""
    return mix(keys + (text.astype(U64) + U64(1)) * U64(_BASE))
