"""Arrow-batch text helpers shared by the free-style operators: byte buffers, word spans and 64-bit hashes.

Everything works on the concatenated UTF-8 bytes of a bounded chunk of rows, so no Python object is made per
word. Separators are ASCII in every operator, hence byte positions and character classes agree.
"""

from __future__ import annotations

import ctypes
import functools

import numpy as np
import pyarrow as pa

CHUNK_BYTES = 2 << 20


def _libc():
    """The C library of a Python worker, told to give every large block back as soon as it is freed; None for another one.

    Large blocks otherwise end up in a heap that only grows, beside the JVM in the same container.
    """
    try:
        libc = ctypes.CDLL("libc.so.6")
        libc.mallopt(-3, 32 << 20)  # M_MMAP_THRESHOLD, which would else follow the largest block freed
        libc.mallopt(-1, 64 << 20)  # M_TRIM_THRESHOLD, lest the heap shrinks and grows with every array
        pa.set_memory_pool(pa.system_memory_pool())
        return libc
    except (OSError, AttributeError):
        return None


def lean(run):
    """run, a generator over Arrow batches, that hands freed memory back to the system, the rest when a partition is done.

    Python workers serve one stage after the other; what they keep would add up.
    """

    def back() -> None:
        pa.default_memory_pool().release_unused()
        if libc := _libc():
            libc.malloc_trim(0)

    # Spark counts a function's arguments, so there is a wrapper for either number
    def of_partition(batches):
        _libc()
        yield from run(batches)
        back()

    def of_group(key, batches):
        _libc()
        yield from run(key, batches)
        back()

    wrapped = of_group if run.__code__.co_argcount == 2 else of_partition
    return functools.update_wrapper(wrapped, run, assigned=("__annotations__", "__doc__", "__name__"))


_BASE = 0x9E3779B97F4A7C15
_INV = pow(_BASE, -1, 1 << 64)


def _table(values) -> np.ndarray:
    out = np.zeros(256, dtype=bool)
    out[list(values)] = True
    return out


LOWER = np.arange(256, dtype=np.uint8)
LOWER[65:91] += 32
NOT_SPACE = ~_table([0x20, *range(0x09, 0x0E)])
#: digits, lower-case letters and every byte of a non-ASCII character
ALNUM = _table([*range(0x30, 0x3A), *range(0x61, 0x7B), *range(0x80, 0x100)])


def mix(x: np.ndarray) -> np.ndarray:
    """A 64-bit finaliser with good avalanche; a bijection."""
    x = x.astype(np.uint64, copy=True)
    x ^= x >> np.uint64(30)
    x *= np.uint64(0xBF58476D1CE4E5B9)
    x ^= x >> np.uint64(27)
    x *= np.uint64(0x94D049BB133111EB)
    x ^= x >> np.uint64(31)
    return x


def powers(base: int, n: int) -> np.ndarray:
    out = np.full(n, base, dtype=np.uint64)
    if n:
        out[0] = 1
    return np.multiply.accumulate(out)


class Hasher:
    """Hashes of byte spans of one buffer by a polynomial over prefix sums, kept from chunk to chunk."""

    def __init__(self) -> None:
        self._up = powers(_BASE, 1 << 16)
        self._down = powers(_INV, 1 << 16)

    def load(self, buf: np.ndarray) -> Hasher:
        n = len(buf) + 1
        if n > len(self._up):
            self._up, self._down = powers(_BASE, n + (n >> 2)), powers(_INV, n + (n >> 2))
        self._sums = np.zeros(n, dtype=np.uint64)
        np.cumsum((buf.astype(np.uint64) + np.uint64(1)) * self._up[: n - 1], out=self._sums[1:])
        return self

    def spans(self, start: np.ndarray, end: np.ndarray) -> np.ndarray:
        raw = (self._sums[end] - self._sums[start]) * self._down[start]
        return mix(raw ^ ((end - start).astype(np.uint64) << np.uint64(48)))


def string_buffers(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """Bytes and row offsets of a string column; null counts as empty."""
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    if column.null_count:
        column = column.fill_null("")
    column = column.cast(pa.large_string())
    n = len(column)
    if not n:
        return np.zeros(0, np.uint8), np.zeros(1, np.int64)
    _, offs, data = column.buffers()
    offs = np.frombuffer(offs, dtype=np.int64)[column.offset : column.offset + n + 1]
    buf = np.frombuffer(data, dtype=np.uint8) if data is not None and data.size else np.zeros(0, np.uint8)
    return buf[offs[0] : offs[-1]], offs - offs[0]


def cuts(offs: np.ndarray, limit: int = CHUNK_BYTES) -> list[tuple[int, int]]:
    """Row ranges of at most limit bytes each, or of one row where that alone is longer."""
    out, lo, n = [], 0, len(offs) - 1
    while lo < n:
        hi = int(np.searchsorted(offs, offs[lo] + limit, side="right")) - 1
        hi = min(max(hi, lo + 1), n)
        out.append((lo, hi))
        lo = hi
    return out


def word_spans(buf: np.ndarray, offs: np.ndarray, is_word: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Start and end of every word, and how many words each row has. Words never cross rows."""
    n = len(buf)
    if not n:
        z = np.zeros(0, np.int64)
        return z, z, np.zeros(len(offs) - 1, np.int64)
    word = is_word[buf]
    first = np.zeros(n + 1, dtype=bool)
    first[offs] = True
    begins = word.copy()
    begins[1:] &= ~word[:-1] | first[1:n]
    ends = word.copy()
    ends[:-1] &= ~word[1:] | first[1:n]
    start, end = np.flatnonzero(begins), np.flatnonzero(ends) + 1
    return start, end, np.diff(np.searchsorted(start, offs))


def row_index(counts: np.ndarray) -> np.ndarray:
    return np.repeat(np.arange(len(counts)), counts)


def ngram_hashes(words: np.ndarray, k: int) -> np.ndarray:
    """Hash of words[i : i + k] for every i that has k words after it."""
    n = len(words) - k + 1
    if n <= 0:
        return np.zeros(0, np.uint64)
    acc = np.zeros(n, np.uint64)
    for j in range(k):
        acc *= np.uint64(0xD6E8FEB86659FD93)
        acc += words[j : j + n]
    return mix(acc)

