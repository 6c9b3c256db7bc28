"""Vectorised word scanning over the UTF-8 buffers of Arrow string columns.

Words are maximal runs of bytes of a class. Everything works on whole slices
of a batch (a few MB of text at a time) with numpy, so no Python code runs per
word or per character.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa

SLICE_BYTES = 1 << 20

#: A-Z to a-z, every other byte unchanged.
LOWER = np.arange(256, dtype=np.uint8)
LOWER[65:91] += 32

#: Bytes of ``[^\x20\x09-\x0D]``.
NON_SPACE = np.ones(256, dtype=bool)
NON_SPACE[[32, 9, 10, 11, 12, 13]] = False

#: Bytes of ``[^\x00-\x2F\x3A-\x60\x7B-\x7F]``: digits, a-z and all non-ASCII.
ALNUM_LOWER = np.zeros(256, dtype=bool)
ALNUM_LOWER[48:58] = True
ALNUM_LOWER[97:123] = True
ALNUM_LOWER[128:] = True

_STEP = 0x9E3779B97F4A7C15 | 1
_GRAM = 0xD6E8FEB86659FD93 | 1
_U = np.uint64


def _powers(base: int, n: int) -> np.ndarray:
    out = np.full(n, base, dtype=_U)
    out[0] = 1
    return np.multiply.accumulate(out)


_cache: dict[int, tuple[np.ndarray, np.ndarray]] = {}


def powers(base: int, n: int) -> tuple[np.ndarray, np.ndarray]:
    """``base**i`` and its inverse modulo 2**64 for i below at least ``n``."""
    have = _cache.get(base)
    if have is None or len(have[0]) < n:
        size = 1 << max(12, int(n - 1).bit_length())
        have = _cache[base] = (_powers(base, size), _powers(pow(base, -1, 1 << 64), size))
    return have


@dataclass
class Slice:
    """Some consecutive rows of a batch: their bytes and byte bounds."""

    first: int
    rows: int
    buf: np.ndarray
    bounds: np.ndarray


def slices(column: pa.Array, limit: int = SLICE_BYTES) -> Iterator[Slice]:
    """Cut a string column (null: empty) into runs of rows of about ``limit`` bytes; a longer row is alone."""
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    if column.null_count:
        column = column.fill_null("")
    n = len(column)
    if not n:
        return
    wide = np.int64 if pa.types.is_large_string(column.type) else np.int32
    offsets = np.frombuffer(column.buffers()[1], dtype=wide)[column.offset : column.offset + n + 1].astype(np.int64)
    data = column.buffers()[2]
    raw = np.frombuffer(data, dtype=np.uint8) if data is not None else np.empty(0, dtype=np.uint8)
    i = 0
    while i < n:
        j = max(i + 1, int(np.searchsorted(offsets, offsets[i] + limit, "right")) - 1)
        j = min(j, n)
        yield Slice(i, j - i, raw[offsets[i] : offsets[j]], offsets[i : j + 1] - offsets[i])
        i = j


@dataclass
class Words:
    """Word spans of a slice; ``of[d]:of[d + 1]`` are the words of row d."""

    starts: np.ndarray
    ends: np.ndarray
    of: np.ndarray


def words(buf: np.ndarray, bounds: np.ndarray, kind: np.ndarray) -> Words:
    n = len(buf)
    flag = kind[buf]
    before = np.zeros(n + 1, dtype=bool)
    before[1:] = flag
    before[bounds] = False
    after = np.zeros(n + 1, dtype=bool)
    after[:n] = flag
    after[bounds] = False
    starts = np.flatnonzero(flag & ~before[:n])
    ends = np.flatnonzero(flag & ~after[1:]) + 1
    return Words(starts, ends, np.searchsorted(starts, bounds))


def word_hashes(buf: np.ndarray, w: Words) -> np.ndarray:
    """A 64-bit hash of each word's bytes, equal for equal words in any slice."""
    n = len(buf)
    up, down = powers(_STEP, n + 1)
    sums = np.zeros(n + 1, dtype=_U)
    np.cumsum((buf.astype(_U) + _U(1)) * up[:n], out=sums[1:])
    h = (sums[w.ends] - sums[w.starts]) * down[w.starts]
    return mix(h)


def mix(h: np.ndarray) -> np.ndarray:
    h = h ^ (h >> _U(31))
    h = h * _U(0xBF58476D1CE4E5B9)
    return h ^ (h >> _U(29))


def gram_hashes(h: np.ndarray, of: np.ndarray, k: int) -> tuple[np.ndarray, np.ndarray]:
    """Positions of all k-grams of words that lie in one row, and their hashes."""
    n = len(h)
    if n < k:
        return np.empty(0, dtype=np.int64), np.empty(0, dtype=_U)
    up, down = powers(_GRAM, n + 1)
    sums = np.zeros(n + 1, dtype=_U)
    np.cumsum(h * up[:n], out=sums[1:])
    row = np.repeat(np.arange(len(of) - 1), np.diff(of))
    at = np.flatnonzero(row[: n - k + 1] == row[k - 1 :])
    return at, mix((sums[at + k] - sums[at]) * down[at])
