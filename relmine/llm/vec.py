"""Vectorised text primitives shared by the corpus operators.

Words are maximal runs of bytes outside ``\\x20 \\x09-\\x0D``.  All functions work on a list
of UTF-8 byte strings (``None`` counts as empty) and return flat numpy arrays over all words
of the list, plus ``ptr`` with the first word of each text, so no Python loop runs per word.
"""

from __future__ import annotations

import ctypes
import sys
from collections.abc import Iterator

import numpy as np
import pyarrow as pa

U = np.uint64
_SPACE = np.zeros(256, bool)
_SPACE[[9, 10, 11, 12, 13, 32]] = True
_LOWER = np.arange(256, dtype=np.uint8)
_LOWER[65:91] += 32
#: Everything but ASCII letters and bytes of longer characters, for runs of letters.
NOT_LETTER = np.array([b < 128 and not chr(b).isalpha() for b in range(256)])
_BYTE_BASE, _WORD_BASE = 0x9E3779B97F4A7C15, 0xD6E8FEB86659FD93
#: Bytes or words hashed together: hashes don't depend on it, what a worker holds does.
BLOCK = 1 << 16
_tables: dict[int, tuple[np.ndarray, np.ndarray]] = {}
_libc = ctypes.CDLL(None)
_trim = getattr(_libc, "malloc_trim", None)
if "pyspark.daemon" in sys.modules and hasattr(_libc, "mallopt"):  # a worker: arrays above 1 MB go back to the system when freed
    _libc.mallopt(-3, 1 << 20)
    pa.set_memory_pool(pa.system_memory_pool())


def _powers(base: int) -> tuple[np.ndarray, np.ndarray]:
    """base**i and base**-i modulo 2**64 for i up to 2 * BLOCK; base is odd."""
    have = _tables.get(base)
    if have is None:
        out = []
        for b in (base, pow(base, -1, 1 << 64)):
            a = np.full(2 * BLOCK, b, U)
            a[0] = 1
            out.append(np.cumprod(a, dtype=U))
        have = _tables[base] = (out[0], out[1])
    return have


def mix(x: np.ndarray) -> np.ndarray:
    """Finaliser that spreads every input bit over 64 bits (a bijection)."""
    x = x ^ (x >> U(30))
    x *= U(0xBF58476D1CE4E5B9)
    x ^= x >> U(27)
    x *= U(0x94D049BB133111EB)
    return x ^ (x >> U(31))


def _sums(buf: np.ndarray, start: np.ndarray, end: np.ndarray) -> np.ndarray:
    """Of each word the sum of (byte + 1) * base**place, block by block: a word that crosses from one block
    into the next is put together from its parts."""
    power, inverse = _powers(_BYTE_BASE)
    out = np.zeros(len(start), U)
    total = np.zeros(BLOCK + 1, U)
    for at in range(0, len(buf), BLOCK):
        a, z = np.searchsorted(end, at, side="right"), np.searchsorted(start, at + BLOCK)
        if a == z:
            continue
        own = buf[at : at + BLOCK].astype(U) + U(1)
        own *= power[: len(own)]
        np.cumsum(own, out=total[1 : len(own) + 1])
        low, high = np.maximum(start[a:z] - at, 0), np.minimum(end[a:z] - at, BLOCK)
        part = (total[high] - total[low]) * inverse[low]
        if start[a] < at:
            part[:1] *= U(pow(_BYTE_BASE, int(at - start[a]), 1 << 64))
        out[a:z] += part
    return out


class Words:
    """Word hashes of several texts: h, start and end byte in buf, ptr (len(texts) + 1)."""

    __slots__ = ("buf", "end", "h", "ptr", "start")

    def __init__(self, texts: list[bytes | None], lower: bool = False, between: np.ndarray = _SPACE):
        sizes = np.fromiter((len(t) + 1 if t else 1 for t in texts), np.int64, len(texts))
        raw = b" " + b" ".join(t or b"" for t in texts) + b" "
        buf = np.frombuffer(raw, np.uint8)
        if lower:
            buf = _LOWER[buf]
        space = between[buf]
        edge = np.flatnonzero(space[1:] != space[:-1]) + 1
        self.start, self.end = edge[::2], edge[1::2]
        self.h = mix(_sums(buf, self.start, self.end) + (self.end - self.start).astype(U) * U(0xA0761D6478BD642F))
        begins = np.concatenate(([0], np.cumsum(sizes)))
        self.ptr = np.searchsorted(self.start, begins)
        self.buf = buf

    def limit(self) -> np.ndarray:
        """For each word, the word index where its text ends."""
        return np.repeat(self.ptr[1:], np.diff(self.ptr))

    def owner(self) -> np.ndarray:
        """For each word, the index of its text."""
        return np.repeat(np.arange(len(self.ptr) - 1), np.diff(self.ptr))


def hash_words(words: list[str]) -> np.ndarray:
    """The hashes that Words gives to these words."""
    return Words([w.encode() for w in words]).h if words else np.zeros(0, U)


def isin(h: np.ndarray, known: np.ndarray) -> np.ndarray:
    """Which of h are in the sorted array ``known``."""
    if not len(known):
        return np.zeros(len(h), bool)
    return known[np.minimum(np.searchsorted(known, h), len(known) - 1)] == h


def per_text(values: np.ndarray, ptr: np.ndarray) -> np.ndarray:
    """Sums of values over each text's positions."""
    total = np.concatenate(([0], np.cumsum(values)))
    return total[ptr[1:]] - total[ptr[:-1]]


def grams(h: np.ndarray, n: int, salt: int = 0) -> np.ndarray:
    """Hash of the n words from each position on; positions less than n words before the end of
    the array are left out, and the caller masks windows that cross from one text into the next."""
    if len(h) < n:
        return np.zeros(0, U)
    power, inverse = _powers(_WORD_BASE + 2 * salt)
    out = np.empty(len(h) - n + 1, U)
    for at in range(0, len(out), BLOCK):
        own = h[at : at + BLOCK + n - 1]
        total = np.concatenate((np.zeros(1, U), np.cumsum(own * power[: len(own)], dtype=U)))
        out[at : at + BLOCK] = mix((total[n:] - total[:-n]) * inverse[: len(own) - n + 1] + U(n))
    return out


def give_back() -> None:
    """Return freed memory to the system: a worker lives on between tasks, and so does what it keeps."""
    pa.default_memory_pool().release_unused()
    if _trim is not None:
        _trim(0)


def byte_list(column: pa.ChunkedArray | pa.Array) -> list[bytes | None]:
    return column.cast(pa.binary()).to_pylist()


def parts(texts: list[bytes | None], most: int = 1 << 19, rows: int = 2000) -> Iterator[slice]:
    """Slices of consecutive texts of about ``most`` bytes and at most ``rows`` texts; a longer text
    ends its slice."""
    begin = size = 0
    for i, t in enumerate(texts):
        size += len(t or b"") + 1
        if size >= most or i + 1 - begin >= rows:
            yield slice(begin, i + 1)
            begin, size = i + 1, 0
    if begin < len(texts):
        yield slice(begin, len(texts))


def sliced(batches: Iterator[pa.RecordBatch], rows: int = 256) -> Iterator[pa.RecordBatch]:
    """The batches' rows in small batches, so that little of them is copied out of Arrow at a time."""
    for b in batches:
        for at in range(0, b.num_rows, rows):
            yield b.slice(at, rows)
        give_back()
