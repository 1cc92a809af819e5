"""Vectorised word and n-gram hashing over Arrow buffers of whole texts.

A word is a run of bytes other than space and 0x09-0x0D.  Hashes are polynomial
prefix sums modulo 2**64, mixed afterwards, so the cost per byte is a few numpy passes.
"""

from __future__ import annotations

import ctypes

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc

U = np.uint64
BASE = U(0x9E3779B97F4A7C15)
#: Bytes handled at a time; temporaries take about 60 times as much.
CHUNK = 1 << 20


def mix(x: np.ndarray) -> np.ndarray:
    """Finaliser that spreads every input bit over the whole word."""
    x = x ^ (x >> U(33))
    x = x * U(0xFF51AFD7ED558CCD)
    x ^= x >> U(33)
    x = x * U(0xC4CEB9FE1A85EC53)
    x ^= x >> U(33)
    return x


def bytes_of(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """The UTF-8 bytes of a string column as one array, and the n + 1 offsets of its rows (nulls are empty)."""
    column = pc.fill_null(column, "")
    if pa.types.is_string(column.type):
        column = column.cast(pa.large_string())
    if not len(column):
        return np.empty(0, np.uint8), np.zeros(1, np.int64)
    _, offsets, data = column.buffers()
    offs = np.frombuffer(offsets, np.int64, count=len(column) + 1, offset=column.offset * 8)
    if data is None:
        return np.empty(0, np.uint8), np.zeros(len(column) + 1, np.int64)
    return np.frombuffer(data, np.uint8)[offs[0] : offs[-1]], offs - offs[0]


def chunks(offs: np.ndarray, limit: int = CHUNK):
    """Row ranges of about ``limit`` bytes; a longer row stands alone."""
    i, n = 0, len(offs) - 1
    while i < n:
        j = max(i + 1, int(np.searchsorted(offs, offs[i] + limit, "right")) - 1)
        yield i, j
        i = j


def release() -> None:
    """Give freed memory and the table of powers back to the system; Python workers live on between steps."""
    _POW.update(p=np.ones(1, np.uint64), inv=np.ones(1, np.uint64))
    pa.default_memory_pool().release_unused()
    try:
        ctypes.CDLL(None).malloc_trim(0)
    except AttributeError:  # another C library than glibc
        pass


_WHITE = np.zeros(256, bool)
_WHITE[[9, 10, 11, 12, 13, 32]] = True
_LOWER = np.arange(256, dtype=np.uint8)
_LOWER[65:91] += 32
_POW: dict[str, np.ndarray] = {"p": np.ones(1, np.uint64), "inv": np.ones(1, np.uint64)}
_INV = U(pow(int(BASE), -1, 1 << 64))


def powers(n: int) -> tuple[np.ndarray, np.ndarray]:
    if len(_POW["p"]) < n:
        size = max(n, 2 * len(_POW["p"]))
        for name, base in (("p", BASE), ("inv", _INV)):
            x = np.full(size, base, np.uint64)
            x[0] = 1
            _POW[name] = np.multiply.accumulate(x)
    return _POW["p"], _POW["inv"]


def prefix(data: np.ndarray) -> np.ndarray:
    """Prefix sums whose differences, shifted back by :func:`powers`, hash any substring."""
    p, _ = powers(len(data) + 1)
    out = np.empty(len(data) + 1, np.uint64)
    out[0] = 0
    np.cumsum((data.astype(np.uint64) + U(1)) * p[: len(data)], out=out[1:])
    return out


def words(data: np.ndarray, offs: np.ndarray, lower: bool = False):
    """Hash of each word, and the n + 1 offsets of each row's words.  Words never cross rows."""
    if lower:
        data = _LOWER[data]
    n = len(data)
    if not n:
        return np.empty(0, np.uint64), np.zeros(len(offs), np.int64), np.empty(0, np.int64), np.empty(0, np.int64)
    white = _WHITE[data]
    inside = ~white
    first = inside.copy()
    first[1:] &= white[:-1]
    last = inside.copy()
    last[:-1] &= white[1:]
    heads = offs[:-1][(offs[:-1] < n) & (np.diff(offs) > 0)]
    first[heads] |= inside[heads]
    tails = offs[1:][(offs[1:] > 0) & (np.diff(offs) > 0)] - 1
    last[tails] |= inside[tails]
    start, end = np.flatnonzero(first), np.flatnonzero(last) + 1
    h, (_, inv) = prefix(data), powers(n + 1)
    value = (h[end] - h[start]) * inv[start]
    return mix(value + (end - start).astype(np.uint64) * U(0xD6E8FEB86659FD93)), np.searchsorted(start, offs), start, end


def grams(hashes: np.ndarray, word_offs: np.ndarray, n: int):
    """Hashes of all n-word windows of each row, and their n + 1 row offsets."""
    counts = np.maximum(np.diff(word_offs) - (n - 1), 0)
    total = len(hashes) - (n - 1)
    offs = np.concatenate([[0], np.cumsum(counts)])
    if total <= 0:
        return np.empty(0, np.uint64), offs
    acc = np.zeros(total, np.uint64)
    for i in range(n):
        acc = acc * U(0x2545F4914F6CDD1D) + hashes[i : i + total]
    keep = np.repeat(word_offs[:-1], counts) + np.arange(offs[-1]) - np.repeat(offs[:-1], counts)
    return mix(acc[keep]), offs
