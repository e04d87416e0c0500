"""Whole columns of text as flat byte arrays: word boundaries and hashes in numpy.

A batch of texts is one ``uint8`` array plus the offsets of its texts.  Word
hashes are differences of prefix sums of a keyed polynomial modulo 2**64, made
independent of the place by the inverse power, and mixed; two different words
collide with a probability of about 2**-64.
"""

from __future__ import annotations

from dataclasses import dataclass
from functools import lru_cache

import numpy as np
import pyarrow as pa

U = np.uint64
BASE = 0x9E3779B97F4A7C15 | 1
INVERSE = pow(BASE, -1, 1 << 64)
#: Space and the control characters 9 to 13.
SPACE = np.zeros(256, bool)
SPACE[[32, 9, 10, 11, 12, 13]] = True
#: Everything but ASCII letters and digits and the bytes of longer code points.
NOT_WORD = np.array([not (chr(b).isalnum() or b >= 128) for b in range(256)])
FOLD = np.arange(256, dtype=np.uint8)
FOLD[65:91] += 32
KEYS = np.random.Generator(np.random.PCG64(20240607)).integers(1, 1 << 63, 256, dtype=np.uint64) * U(2) + U(1)
FOLDED_KEYS = KEYS[FOLD]


def mix(x: np.ndarray) -> np.ndarray:
    """A bijection of 64-bit values that spreads every bit."""
    x = (x ^ (x >> U(30))) * U(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> U(27))) * U(0x94D049BB133111EB)
    return x ^ (x >> U(31))


@lru_cache(maxsize=2)
def powers(size: int) -> tuple[np.ndarray, np.ndarray]:
    one = np.full(size, BASE, np.uint64), np.full(size, INVERSE, np.uint64)
    for x in one:
        x[0] = 1
    return np.multiply.accumulate(one[0]), np.multiply.accumulate(one[1])


def flat(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """Bytes and offsets of a string column; null counts as empty."""
    if column.null_count:
        column = column.fill_null("")
    kind = np.int64 if pa.types.is_large_string(column.type) else np.int32
    _, offsets, data = column.buffers()
    off = np.frombuffer(offsets, kind)[column.offset : column.offset + len(column) + 1].astype(np.int64)
    if data is None or not len(off) or off[-1] == off[0]:
        return np.zeros(0, np.uint8), np.zeros(len(column) + 1, np.int64)
    return np.frombuffer(data, np.uint8)[off[0] : off[-1]], off - off[0]


def pieces(off: np.ndarray, size: int = 1 << 20) -> list[tuple[int, int]]:
    """Ranges of whole texts of about ``size`` bytes each (a longer text is alone)."""
    out, at, n = [], 0, len(off) - 1
    while at < n:
        to = max(at + 1, int(np.searchsorted(off, off[at] + size, "right")) - 1)
        out.append((at, min(to, n)))
        at = to
    return out


@dataclass
class Words:
    """Words of some texts: byte range, text number, hash; ``first[k]`` is the number of text k's first word."""

    start: np.ndarray
    end: np.ndarray
    doc: np.ndarray
    hash: np.ndarray
    first: np.ndarray


def words(data: np.ndarray, off: np.ndarray, gap: np.ndarray = SPACE, fold: bool = False, hashed: bool = True) -> Words:
    n, docs = len(data), len(off) - 1
    if n == 0:
        none = np.zeros(0, np.int64)
        return Words(none, none, none, np.zeros(0, np.uint64), np.zeros(docs + 1, np.int64))
    inside = ~gap[data]
    begins = inside.copy()
    begins[1:] &= ~inside[:-1]
    cut = off[1:-1]
    cut = cut[cut < n]
    begins[cut] = inside[cut]
    stops = np.empty(n + 1, bool)
    stops[0], stops[1:n], stops[n] = False, inside[:-1] & ~inside[1:], inside[-1]
    cut = cut[cut > 0]
    stops[cut] |= inside[cut - 1]
    start, end = np.flatnonzero(begins), np.flatnonzero(stops)
    first = np.searchsorted(start, off)
    doc = np.repeat(np.arange(docs), np.diff(first))
    return Words(start, end, doc, span_hashes(data, start, end, fold) if hashed else np.zeros(0, np.uint64), first)


def span_hashes(data: np.ndarray, start: np.ndarray, end: np.ndarray, fold: bool = False) -> np.ndarray:
    n = len(data)
    up, down = powers(1 << max(16, (n - 1).bit_length()))
    sums = np.zeros(n + 1, np.uint64)
    np.cumsum((FOLDED_KEYS if fold else KEYS)[data] * up[:n], out=sums[1:])
    return mix((sums[end] - sums[start]) * down[start] + (end - start).astype(np.uint64) * U(0xD6E8FEB86659FD93))


def grams(w: Words, size: int) -> tuple[np.ndarray, np.ndarray]:
    """Hashes of all runs of ``size`` words inside one text, and the number of each one's first word."""
    count = len(w.hash) - size + 1
    if count <= 0:
        return np.zeros(0, np.uint64), np.zeros(0, np.int64)
    total = np.zeros(count, np.uint64)
    for k in range(size):
        total = total * U(BASE) + w.hash[k : k + count]
    at = np.flatnonzero(w.doc[:count] == w.doc[size - 1 :])
    return mix(total[at]), at


def per_doc(values: np.ndarray, first: np.ndarray) -> np.ndarray:
    """Sums of ``values`` over each text's range."""
    sums = np.zeros(len(values) + 1, np.int64)
    np.cumsum(values, out=sums[1:])
    return sums[first[1:]] - sums[first[:-1]]


def code_points(data: np.ndarray) -> np.ndarray:
    """Which bytes begin a code point."""
    return (data & 0xC0) != 0x80


def signed(x: np.ndarray) -> np.ndarray:
    return x.view(np.int64)
