"""Numpy kernels over whole Arrow string columns.

Texts are looked at as UTF-8 bytes; ASCII white space never occurs inside a
multi-byte character, so words and lines can be cut at byte level.  Work is done
in blocks of whole texts of about ``BLOCK`` bytes, so memory follows the longest
text and not the batch.
"""

from __future__ import annotations

from collections.abc import Iterator
from typing import NamedTuple

import numpy as np
import pyarrow as pa

BLOCK = 1 << 19
U64 = np.uint64
SPACE = np.zeros(256, bool)
SPACE[[0x20, *range(0x09, 0x0E)]] = True
LOWER = np.arange(256, dtype=np.uint8)
LOWER[65:91] += 32
_BASE = 0x9E3779B97F4A7C15 | 1
_BYTE = np.random.default_rng(20240611).integers(1, 1 << 63, 256, dtype=np.uint64) * U64(2) + U64(1)
_powers = {1: np.ones(1, np.uint64), -1: np.ones(1, np.uint64)}


def powers(n: int, sign: int) -> np.ndarray:
    """Powers of an odd base, or of its inverse modulo 2**64."""
    if len(_powers[sign]) < n:
        b = U64(_BASE if sign > 0 else pow(_BASE, -1, 1 << 64))
        a = np.full(n + (n >> 2), b, np.uint64)
        a[0] = 1
        _powers[sign] = np.multiply.accumulate(a)
    return _powers[sign][:n]


def mix(x: np.ndarray) -> np.ndarray:
    x = x.astype(np.uint64, copy=True)
    x ^= x >> U64(30)
    x *= U64(0xBF58476D1CE4E5B9)
    x ^= x >> U64(27)
    x *= U64(0x94D049BB133111EB)
    x ^= x >> U64(31)
    return x


class Block(NamedTuple):
    first: int  # row of the first text
    data: np.ndarray  # bytes of all texts of the block
    offs: np.ndarray  # len + 1 offsets into data


def blocks(column: pa.Array, size: int = BLOCK, rows: int = 4096) -> Iterator[Block]:
    """Views of a string column of at most ``rows`` texts; a text is never split."""
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    if column.null_count:
        column = column.fill_null("")
    if not len(column):
        return
    wide = pa.types.is_large_string(column.type)
    _, offsets, data = column.buffers()
    offs = np.frombuffer(offsets, np.int64 if wide else np.int32)[column.offset : column.offset + len(column) + 1].astype(np.int64)
    data = np.frombuffer(data, np.uint8) if data is not None and data.size else np.zeros(0, np.uint8)
    at = 0
    while at < len(column):
        to = min(at + rows, max(at + 1, int(np.searchsorted(offs, offs[at] + size, "right")) - 1))
        yield Block(at, data[offs[at] : offs[to]], offs[at : to + 1] - offs[at])
        at = to


def spans(data: np.ndarray, offs: np.ndarray, inside: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Maximal runs where ``inside``, cut at text borders: starts, ends, row of each."""
    if not len(data):
        z = np.zeros(0, np.int64)
        return z, z, z
    begins = inside.copy()
    begins[1:] &= ~inside[:-1]
    ends = inside.copy()
    ends[:-1] &= ~inside[1:]
    full = offs[:-1] < offs[1:]
    head, tail = offs[:-1][full], offs[1:][full] - 1
    begins[head] = inside[head]
    ends[tail] = inside[tail]
    s, e = np.flatnonzero(begins), np.flatnonzero(ends) + 1
    return s, e, np.searchsorted(offs, s, "right") - 1


def span_hash(data: np.ndarray, s: np.ndarray, e: np.ndarray) -> np.ndarray:
    """64-bit hash of data[s:e] for every span, from one running sum."""
    if not len(s):
        return np.zeros(0, np.uint64)
    run = np.empty(len(data) + 1, np.uint64)
    run[0] = 0
    np.cumsum(_BYTE[data] * powers(len(data), 1), out=run[1:])
    return mix((run[e] - run[s]) * powers(len(data), -1)[s] + (e - s).astype(np.uint64) * U64(0xD6E8FEB86659FD93))


def chain(h: np.ndarray, k: int) -> np.ndarray:
    """Hash of each k consecutive hashes (order matters); len(h) - k + 1 values."""
    n = len(h) - k + 1
    if n <= 0:
        return np.zeros(0, np.uint64)
    out = np.zeros(n, np.uint64)
    for j in range(k):
        out = out * U64(0xC2B2AE3D27D4EB4F) + h[j : j + n]
    return mix(out)


def counts(mask_or_weights: np.ndarray, offs: np.ndarray) -> np.ndarray:
    """Sum per text of a value per byte."""
    run = np.zeros(len(mask_or_weights) + 1, np.int64)
    np.cumsum(mask_or_weights, out=run[1:])
    return run[offs[1:]] - run[offs[:-1]]


def first_seen(row: np.ndarray, h: np.ndarray, rows: int) -> tuple[np.ndarray, np.ndarray]:
    """For (row, hash) pairs: how often each occurs, and whether it is its first place."""
    if not len(h):
        return np.zeros(0, np.int64), np.zeros(0, bool)
    key = mix(h + mix(row.astype(np.uint64) + U64(1)))
    order = np.argsort(key, kind="stable")
    k = key[order]
    new = np.r_[True, k[1:] != k[:-1]]
    run = np.cumsum(new) - 1
    many = np.empty(len(h), np.int64)
    many[order] = np.bincount(run)[run]
    first = np.empty(len(h), bool)
    first[order] = new
    return many, first
