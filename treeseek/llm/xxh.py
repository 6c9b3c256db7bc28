"""XXH64 of many byte ranges of one buffer at once."""

from __future__ import annotations

import numpy as np

_U = np.uint64
#: Fixed values of the public XXH64 definition.
P1, P2, P3, P4, P5 = (_U(x) for x in (0x9E3779B185EBCA87, 0xC2B2AE3D27D4EB4F, 0x165667B19E3779F9, 0x85EBCA77C2B2AE63, 0x27D4EB2F165667C5))


def _rot(x: np.ndarray, r: int) -> np.ndarray:
    return (x << _U(r)) | (x >> _U(64 - r))


def _round(acc: np.ndarray, lane: np.ndarray) -> np.ndarray:
    return _rot(acc + lane * P2, 31) * P1


def xxh64(buf: np.ndarray, starts: np.ndarray, ends: np.ndarray, seed: int = 42) -> np.ndarray:
    """Hashes of ``buf[starts[i]:ends[i]]``."""
    with np.errstate(over="ignore"):
        padded = np.zeros(len(buf) + 8, dtype=np.uint8)
        padded[: len(buf)] = buf
        words8 = np.ndarray(len(buf) + 1, dtype="<u8", buffer=padded.data, strides=(1,))
        words4 = np.ndarray(len(buf) + 1, dtype="<u4", buffer=padded.data, strides=(1,))
        size = ends - starts
        seed = _U(seed)
        h = np.full(len(starts), seed + P5, dtype=_U)
        at = starts.astype(np.int64)
        left = size.astype(np.int64)
        long_ = np.flatnonzero(size >= 32)
        if len(long_):
            acc = [np.full(len(long_), v, dtype=_U) for v in (seed + P1 + P2, seed + P2, seed, seed - P1)]
            p, stripes, go = at[long_], left[long_] >> 5, np.arange(len(long_))
            turn = 0
            while len(go):
                q = p[go] + 32 * turn
                for k in range(4):
                    acc[k][go] = _round(acc[k][go], words8[q + 8 * k])
                turn += 1
                go = go[stripes[go] > turn]
            v = _rot(acc[0], 1) + _rot(acc[1], 7) + _rot(acc[2], 12) + _rot(acc[3], 18)
            for a in acc:
                v = (v ^ _round(np.zeros(1, dtype=_U), a)) * P1 + P4
            h[long_] = v
            at[long_] += stripes << 5
            left[long_] &= 31
        h += size.astype(_U)
        go = np.flatnonzero(left >= 8)
        while len(go):
            h[go] = _rot(h[go] ^ _round(np.zeros(1, dtype=_U), words8[at[go]]), 27) * P1 + P4
            at[go] += 8
            left[go] -= 8
            go = go[left[go] >= 8]
        go = np.flatnonzero(left >= 4)
        h[go] = _rot(h[go] ^ words4[at[go]].astype(_U) * P1, 23) * P2 + P3
        at[go] += 4
        left[go] -= 4
        go = np.flatnonzero(left > 0)
        while len(go):
            h[go] = _rot(h[go] ^ padded[at[go]].astype(_U) * P5, 11) * P1
            at[go] += 1
            left[go] -= 1
            go = go[left[go] > 0]
        h ^= h >> _U(33)
        h *= P2
        h ^= h >> _U(29)
        h *= P3
        return h ^ (h >> _U(32))
