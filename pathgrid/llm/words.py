"""Vectorised word and character tables shared by the text operators.

A text becomes an array of code points; a word is a maximal run of characters that Python's ``\\w``
accepts, after ``str.lower``. Word hashes are polynomial in 64-bit arithmetic and finished with a mixer,
so every step is a NumPy pass over a whole batch instead of a Python loop over words.
"""

from __future__ import annotations

import re
from collections.abc import Iterator
from functools import lru_cache

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc

_BASE = 0x9E3779B97F4A7C15 | 1
_U = np.uint64


@lru_cache(maxsize=1)
def word_table() -> np.ndarray:
    """One boolean per code point: does ``\\w`` match it."""
    table = np.zeros(0x110000, dtype=bool)
    every = "".join(chr(c) for c in range(0x110000) if not 0xD800 <= c < 0xE000)
    for m in re.finditer(r"\w", every):
        table[ord(m[0])] = True
    return table


@lru_cache(maxsize=1)
def letter_table() -> np.ndarray:
    """One boolean per code point: is it a letter (``str.isalpha``)."""
    return np.fromiter((chr(c).isalpha() for c in range(0x110000)), dtype=bool, count=0x110000)


def mix(x: np.ndarray) -> np.ndarray:
    """Finalising bijection on 64-bit integers."""
    x = x.astype(_U, copy=True)
    x ^= x >> _U(33)
    x *= _U(0xFF51AFD7ED558CCD)
    x ^= x >> _U(33)
    x *= _U(0xC4CEB9FE1A85EC53)
    x ^= x >> _U(33)
    return x


def code_points(text: str) -> np.ndarray:
    return np.frombuffer(text.encode("utf-32-le", "surrogatepass"), dtype=np.uint32)


@lru_cache(maxsize=1)
def _powers(n: int) -> tuple[np.ndarray, np.ndarray]:
    """Base to the i and its inverse to the i, modulo 2 to the 64."""
    inverse = pow(_BASE, -1, 1 << 64)
    with np.errstate(over="ignore"):
        up, down = np.full(n, _BASE, _U), np.full(n, inverse, _U)
        up[0] = down[0] = 1
        return np.multiply.accumulate(up), np.multiply.accumulate(down)


_size = 0


def _power_tables(n: int) -> tuple[np.ndarray, np.ndarray]:
    global _size
    _size = max(_size, 1 << max(16, int(n).bit_length()))
    return _powers(_size)


def span_hashes(points: np.ndarray, start: np.ndarray, end: np.ndarray) -> np.ndarray:
    """64-bit hash of the code points of each span."""
    if not len(start):
        return np.zeros(0, _U)
    up, down = _power_tables(len(points) + 1)
    total = np.zeros(len(points) + 1, _U)
    np.cumsum((points.astype(_U) + _U(1)) * up[: len(points)], out=total[1:])
    return mix((total[end] - total[start]) * down[start] + (end - start).astype(_U))


def word_hashes(points: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Of one array of (lower-case) code points: start and end of each word, and its 64-bit hash."""
    inside = word_table()[points]
    edge = np.flatnonzero(np.diff(inside.view(np.int8), prepend=0, append=0))
    start, end = edge[0::2], edge[1::2]
    return start, end, span_hashes(points, start, end)


def batch_points(texts: list[str]) -> tuple[np.ndarray, np.ndarray]:
    """Lower-case code points of many texts, a newline after each; and where each text starts."""
    lowered = [t.lower() for t in texts]
    joined = code_points("\n".join(lowered) + "\n")
    sizes = np.fromiter(map(len, lowered), np.int64, len(lowered)) + 1
    return joined, np.concatenate([[0], np.cumsum(sizes)])


def shingle_hashes(texts: list[str], size: int) -> tuple[np.ndarray, np.ndarray]:
    """Hash of each run of ``size`` words, and the index of its text, for many texts in one pass.

    A text of fewer words (but at least one) has one shingle, all its words; a text without words has none.
    """
    points, first = batch_points(texts)
    start, _, h = word_hashes(points)
    doc = np.searchsorted(first, start, side="right") - 1
    if not len(h):
        return h, doc
    count = np.bincount(doc, minlength=len(texts))
    base = np.concatenate([[0], np.cumsum(count)])[:-1]
    at = np.arange(len(h)) - base[doc]
    keep = (at + size <= count[doc]) | ((at == 0) & (count[doc] < size))
    pick = np.flatnonzero(keep)
    out = np.zeros(len(pick), _U)
    short = count[doc[pick]]
    for k in range(size):
        here = np.minimum(pick + k, len(h) - 1)
        part = mix(h[here] + _U((0x9E3779B97F4A7C15 * (k + 1)) & 0xFFFFFFFFFFFFFFFF))
        out += np.where(k < short, part, _U(0))
    return mix(out), doc[pick]


def chunks(texts: list[str], limit: int = 4_000_000) -> list[tuple[int, int]]:
    """Cuts a batch into ranges of at most ``limit`` characters (one text at least)."""
    out, begin, total = [], 0, 0
    for i, t in enumerate(texts):
        if i > begin and total + len(t) > limit:
            out.append((begin, i))
            begin, total = i, 0
        total += len(t)
    if begin < len(texts):
        out.append((begin, len(texts)))
    return out


def text_chunks(column: pa.Array, limit: int = 500_000, most: int = 60_000) -> Iterator[tuple[int, int, list[str]]]:
    """Ranges of a text column of at most ``limit`` bytes (one text at least), with their texts; null is empty.

    Only one range at a time becomes Python strings, so a worker's memory follows the range, not the batch.
    """
    total = np.cumsum(pc.fill_null(pc.binary_length(column), 0).to_numpy(zero_copy_only=False))
    a, n = 0, len(column)
    while a < n:
        b = int(np.searchsorted(total, (total[a - 1] if a else 0) + limit, side="right"))
        b = min(max(b, a + 1), a + most, n)
        yield a, b, [t or "" for t in column.slice(a, b - a).to_pylist()]
        a = b
    pa.default_memory_pool().release_unused()


class HashIndex:
    """Numbers from 1 for 64-bit hashes, in an open-addressed table; whole arrays are looked up at once."""

    def __init__(self, slots: int = 1 << 20, most: int = 500_000) -> None:
        self.slots, self.most = slots, most
        self.clear()

    def clear(self) -> None:
        self.keys, self.at, self.used = np.zeros(self.slots, _U), np.zeros(self.slots, np.int32), 0

    def _place(self, h: np.ndarray) -> np.ndarray:
        mask = _U(self.slots - 1)
        slot = h & mask
        todo = np.arange(len(h))
        while len(todo):
            there = self.keys[slot[todo]]
            todo = todo[(there != h[todo]) & (there != 0)]
            slot[todo] = (slot[todo] + _U(1)) & mask
        return slot

    def lookup(self, h: np.ndarray) -> np.ndarray:
        """Number of each hash (none is 0), 0 for those not in the table."""
        slot = self._place(h)
        return np.where(self.keys[slot] == h, self.at[slot], 0)

    def add(self, h: np.ndarray) -> np.ndarray:
        """Numbers of distinct new hashes; the caller clears the table before it would overflow."""
        number = self.used + 1 + np.arange(len(h), dtype=np.int32)
        left = np.arange(len(h))
        while len(left):
            slot = self._place(h[left])
            self.keys[slot], self.at[slot] = h[left], number[left]
            left = left[self.keys[slot] != h[left]]
        self.used += len(h)
        return number


def bounded_words(points: np.ndarray, start: np.ndarray, end: np.ndarray, left: int, right: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """The words one after another, each between two marks: code points, and start and end of each with its marks."""
    size = end - start + 2
    stop = np.cumsum(size)
    out = np.full(int(stop[-1]) if len(stop) else 0, right, np.uint32)
    begin = stop - size
    inner = np.repeat(start - begin - 1, end - start) + np.flatnonzero(_inner(len(out), begin, stop))
    out[_inner(len(out), begin, stop)] = points[inner]
    out[begin] = left
    return out, begin, stop


def _inner(n: int, begin: np.ndarray, stop: np.ndarray) -> np.ndarray:
    mask = np.ones(n, bool)
    mask[begin] = False
    mask[stop - 1] = False
    return mask
