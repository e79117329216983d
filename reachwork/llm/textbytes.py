"""Vectorised fingerprints over the UTF-8 bytes of a batch of texts.

A window's fingerprint is a polynomial over a random byte table, modulo 2**64, taken
from prefix sums in constant time; ``mix`` spreads it over all bits.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa

U = np.uint64
MULTIPLIER = 0x9E3779B97F4A7C15 | 1
_BYTE = np.random.Generator(np.random.PCG64(20_240_601)).integers(1, 2**63, 256, dtype=np.uint64) | U(1)
_OTHER_BYTE = np.random.Generator(np.random.PCG64(20_240_602)).integers(1, 2**63, 256, dtype=np.uint64) | U(1)
_MASK = (1 << 64) - 1
_INVERSE = pow(MULTIPLIER, -1, 1 << 64)


_TABLES: list[np.ndarray] = []


def powers(n: int) -> tuple[np.ndarray, np.ndarray]:
    """Powers of the multiplier and of its inverse, ``n`` at least; the tables only grow."""
    if not _TABLES or len(_TABLES[0]) < n:
        size = max(1 << 16, n + n // 8)
        p, q = np.full(size, MULTIPLIER, U), np.full(size, _INVERSE, U)
        p[0] = q[0] = U(1)
        _TABLES[:] = [np.cumprod(p, dtype=U), np.cumprod(q, dtype=U)]
    return _TABLES[0], _TABLES[1]


def mix(x: np.ndarray) -> np.ndarray:
    """A fixed bijection of 64-bit words in which every input bit moves about half of the output bits."""
    x = x ^ (x >> U(30))
    x = x * U(0xBF58476D1CE4E5B9)
    x ^= x >> U(27)
    x *= U(0x94D049BB133111EB)
    x ^= x >> U(31)
    return x


def prefix_sums(data: np.ndarray, other: bool = False) -> np.ndarray:
    """Prefix sums of byte value times power of the multiplier; one longer than ``data``.
    ``other``: by a second, independent table of byte values."""
    out = np.empty(len(data) + 1, U)
    out[0] = 0
    np.cumsum((_OTHER_BYTE if other else _BYTE)[data] * powers(len(data) + 1)[0][: len(data)], out=out[1:])
    return out


def windows(sums: np.ndarray, start: np.ndarray, end: np.ndarray) -> np.ndarray:
    """Fingerprints of the byte ranges [start, end)."""
    return mix((sums[end] - sums[start]) * powers(len(sums))[1][start] + (end - start).astype(U))


def text_bytes(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """(all bytes, offsets) of a string or binary column; a null is an empty text."""
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    if column.null_count:
        column = column.fill_null("" if pa.types.is_string(column.type) or pa.types.is_large_string(column.type) else b"")
    wide = pa.types.is_large_string(column.type) or pa.types.is_large_binary(column.type)
    _, off, data = column.buffers()
    offsets = np.frombuffer(off, np.int64 if wide else np.int32, len(column) + 1, column.offset * (8 if wide else 4)).astype(np.int64)
    if data is None or offsets[-1] == offsets[0]:
        return np.zeros(0, np.uint8), np.zeros(len(column) + 1, np.int64)
    return np.frombuffer(data, np.uint8)[offsets[0] : offsets[-1]], offsets - offsets[0]


def portions(offsets: np.ndarray, most: int, texts: int = 1 << 30):
    """Runs of at most ``texts`` texts [a, b) of at most ``most`` bytes together, one text at least."""
    a, n = 0, len(offsets) - 1
    while a < n:
        b = max(a + 1, int(np.searchsorted(offsets, offsets[a] + most, "right")) - 1)
        b = min(b, a + texts)
        yield a, b
        a = b


_SPACE = np.zeros(256, bool)
_SPACE[[0x20, 9, 10, 11, 12, 13]] = True


def word_spans(data: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Starts, ends and texts of all words; words end at the six separators and at text ends."""
    if not len(data):
        return (np.zeros(0, np.int64),) * 3
    inside = ~_SPACE[data]
    head = inside.copy()
    head[1:] &= ~inside[:-1]
    cut = offsets[1:-1]
    cut = cut[(cut > 0) & (cut < len(data))]
    head[cut] = inside[cut]
    start = np.flatnonzero(head)
    tail = inside.copy()
    tail[:-1] &= ~inside[1:]
    tail[cut - 1] = inside[cut - 1]
    end = np.flatnonzero(tail) + 1
    return start, end, np.searchsorted(offsets, start, "right") - 1


_FACTORS = np.random.Generator(np.random.PCG64(7_919)).integers(1, 2**63, 64, dtype=np.uint64) * U(2) + U(1)


def shingles(data: np.ndarray, offsets: np.ndarray, width: int) -> tuple[np.ndarray, np.ndarray]:
    """(fingerprints of all runs of ``width`` words, offsets by text).

    A text with fewer words, but one at least, has one shingle of all its words.
    """
    n = len(offsets) - 1
    start, end, doc = word_spans(data, offsets)
    words = np.bincount(doc, minlength=n) if len(doc) else np.zeros(n, np.int64)
    first = np.concatenate(([0], np.cumsum(words)))
    count = np.where(words >= width, words - width + 1, np.minimum(words, 1))
    out_off = np.concatenate(([0], np.cumsum(count)))
    if not out_off[-1]:
        return np.zeros(0, U), out_off
    h = np.concatenate((windows(prefix_sums(data), start, end), np.zeros(width, U)))
    at = np.arange(out_off[-1]) - np.repeat(out_off[:-1], count) + np.repeat(first[:-1], count)
    have = np.repeat(np.minimum(words, width), count)
    total = np.zeros(len(at), U)
    for j in range(width):
        total += np.where(j < have, mix(h[at + j] + U(j)) * _FACTORS[j], U(0))
    return mix(total), out_off
