"""Token files: ids coded by an adaptive context-mixing range coder in independent blocks.

Every block starts from nothing: its header holds its documents, its alphabet
(the ids it uses) and checksums. An id is coded with a mixture of three
predictions: what last followed the previous two ids (order 2), what last
followed the previous one (order 1) and how often each id came so far (order
0). The weights of the first two follow how often each was right at the same
level of confidence; the id takes the part of the mixture that holds most of
its weight. Frequencies and weights are brought up to date at fixed steps, the
former as a cumulative distribution of ``2**_TOTAL`` slots.

Blocks of a batch are coded side by side: step t codes the t-th id of all of
them with numpy. A token file is a Parquet folder of blocks ``part, block,
before, n_tokens, payload``; parts follow each other in ascending order of
document ids, ``before`` counts the ids of a part before a block.

Texts are tokenised by their distinct words: a byte-level tokenizer never joins
characters across the borders at which :class:`Words` cuts, so each distinct
word is given to the library once and its ids are looked up afterwards.

Defined results: null text is empty and has only the end id; null ids sort
first; rows that tie on the id keep the order of their row numbers; repeated
rows are coded each; other columns, whatever their names, are ignored; an empty
table gives a file without blocks. A block that fails a checksum raises.
"""

from __future__ import annotations

import itertools
import json
import struct
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import bytewords as B
from . import histogram_shards
from .cluster import stored

BLOCK = 4096
LANES = 2560
#: A part of a token file has about this much text, but there are never more than this many parts.
PART_BYTES, MOST_PARTS = 24 << 20, 1 << 14
MAGIC = b"TKRE"
_U = np.uint64
_UNIT = 12  # weights are parts of 2**12
_TOTAL = 12  # frequencies are parts of 2**12
_SHIFT = _U(_UNIT + _TOTAL)
_LEVELS = 4
#: Numbers of 2 bytes kept for a symbol: its frequency (two), the guess of order 1 behind it, four guesses of order 2.
_KEPT, _FIRST, _SECOND = 8, 2, 4
_GROWTH = 32
_LOW = _U((1 << 32) - 1)
_WORD = _U(32)
_MORE = _U(1 << 32)
#: Weights of the levels of confidence before anything is counted, as if seen ``_PRIOR`` times.
_START, _PRIOR = np.array([1, 6, 10, 12], dtype=np.int64) << (_UNIT - 4), 6
_LEAST_WEIGHT, _MOST_WEIGHT = 64, (1 << _UNIT) - 64  # so far apart that no part of the mixture is empty
#: Steps at which frequencies and weights are brought up to date, and at each multiple of ``_EVERY``.
_EARLY, _EVERY = frozenset((64, 512)), 1024
#: Steps after which room for words is looked after.
_ROOM = 256
#: Lanes whose frequencies are brought up to date at once, so that they stay in the cache.
_AT_ONCE = 64


class _Lanes:
    """The models and coder states of blocks that are coded side by side, longest first.

    A guess and its level of confidence, the hits in a row up to three, are one
    number, ``guess * 4 + level``; the cumulative frequency of a symbol and its
    own are one, ``below << 14 | own``.
    """

    def __init__(self, lengths: np.ndarray, alphabets: list[np.ndarray], decoding: bool):
        n = len(lengths)
        self.lengths, self.decoding = lengths, decoding
        self.size = np.array([len(a) for a in alphabets], dtype=np.int64)
        if n and self.size.max() > 1 << 12:
            raise ValueError("a block has too many different ids")
        self.lane = np.arange(n, dtype=np.int64)
        self.base = np.concatenate([[0], np.cumsum(self.size)])  # of each lane's symbols among those of all
        every = int(self.base[-1])
        self.counts = np.zeros(every, dtype=np.int32)
        #: What is kept for a symbol lies side by side: coding it brings what it is the context for into the cache.
        self.kept = np.zeros(every * _KEPT, dtype=np.int16)
        self.share = self.kept.view(np.int32)[:: _KEPT // 2]
        self.slot = np.zeros(n << _TOTAL if decoding else 0, dtype=np.int16)
        self.place = (np.arange(every) - np.repeat(self.base[:-1], self.size)).astype(np.int16)
        #: How often a pair of levels came in each lane, by whether order 1 and order 2 were right.
        self.came = np.zeros((n, _LEVELS * _LEVELS * 4), dtype=np.int64)
        #: For a pair of levels in each lane: where the part of order 2 ends, where that of order 1 ends, the weight of order 0.
        self.weights = np.zeros((3, n, _LEVELS * _LEVELS), dtype=np.int32)
        self.low = np.zeros(n, dtype=_U)
        self.range = np.full(n, ~_U(0))
        self.rebuild(n, *np.empty((2, 0, n), dtype=np.int16), *np.empty((2, 0, n), dtype=bool))

    def rebuild(self, n: int, seen: np.ndarray, levels: np.ndarray, right1: np.ndarray, right2: np.ndarray) -> None:
        """Bring the frequencies and weights of the first n lanes up to date with what came at each step since the last time."""
        for a in range(0, n, _AT_ONCE):
            b = min(a + _AT_ONCE, n)
            first, stop = int(self.base[a]), int(self.base[b])
            base, size, place, counts = self.base[a:b] - first, self.size[a:b], self.place[first:stop], self.counts[first:stop]
            if len(seen):
                counts += np.bincount((seen[:, a:b] + base).ravel(), minlength=stop - first).astype(np.int32)
            upto = np.cumsum(1 + _GROWTH * counts, dtype=np.int64)
            before = np.concatenate([[0], upto])[base]
            # whole parts of the slots that are left when each symbol has one
            part = ((1 << _TOTAL) - size) / (np.append(before[1:], upto[-1:]) - before)
            upto -= np.repeat(before, size)
            ends = (upto * np.repeat(part, size) + 1e-6).astype(np.int32)
            ends += place
            ends += 1
            own = np.empty_like(ends)
            np.subtract(ends[1:], ends[:-1], out=own[1:])
            own[base] = ends[base]
            ends -= own
            ends <<= 14
            ends |= own
            self.share[first:stop] = ends
            if self.decoding:
                self.slot[a << _TOTAL : b << _TOTAL] = np.repeat(place, own)
            if len(seen):
                kind = levels[:, a:b] << 2
                kind += right1[:, a:b].view(np.int8) << 1
                kind += right2[:, a:b]
                bins = _LEVELS * _LEVELS * 4
                self.came[a:b] += np.bincount((kind + np.arange(b - a) * bins).ravel(), minlength=(b - a) * bins).reshape(b - a, bins)
        # the weight of order 2 is how often it was right, that of order 1 how often it was where order 2 was not
        came = self.came[:n].reshape(n, _LEVELS, _LEVELS, 2, 2)
        of2, of1 = came.sum(axis=(1, 3)), came[..., 0].sum(axis=2)
        p2, p1 = (((x[..., 1] << _UNIT) + _START * _PRIOR) // (x.sum(axis=2) + _PRIOR) for x in (of2, of1))
        p2, p1 = (np.clip(p, _LEAST_WEIGHT, _MOST_WEIGHT) for p in (p2, p1))
        top = p2[:, None] + (((1 << _UNIT) - p2[:, None]) * p1[..., None] >> _UNIT)
        for table, own in zip(self.weights, (p2[:, None] << _TOTAL, top << _TOTAL, (1 << _UNIT) - top), strict=True):
            table[:n].reshape(n, _LEVELS, _LEVELS)[:] = own

    def spans(self) -> Iterator[tuple[int, int, int]]:
        """(first step, step after the last, lanes still open) between changes of the frequencies or of the open lanes."""
        steps = int(self.lengths[0]) if len(self.lengths) else 0
        marks = {0, steps, *self.lengths.tolist(), *range(_ROOM, steps, _ROOM), *(m for m in _EARLY if m < steps)}
        ordered = sorted(marks)
        for a, b in zip(ordered, ordered[1:], strict=False):
            yield a, b, int(np.searchsorted(-self.lengths, -a, "left"))


def _code(m: _Lanes, symbols: np.ndarray, words: np.ndarray, used: np.ndarray) -> np.ndarray:
    """Encode ``symbols[step, lane]`` to ``words[lane, i]`` (given back, as they may grow), or decode the other way; ``used`` counts words.

    Choices between values are sums of products with truth values: lanes differ
    at random, so a choice by mask would be mispredicted for each of them.
    """
    decoding = m.decoding
    total = len(m.lengths)
    at, behind = m.base[:total] * _KEPT + np.array([[_FIRST], [_SECOND]]), np.full(total, _SECOND, np.int16)
    code = np.zeros(total, _U)
    if decoding:
        code = (words[:, 0].astype(_U) << _WORD) | words[:, 1]
        used += 2
    pairs, kept, shares = _LEVELS * _LEVELS, m.kept, m.kept.view(np.int32)
    levels, hits = np.empty((_EVERY, total), np.int16), np.empty((_EVERY, 2, total), bool)
    weights, rebuilt = m.weights.reshape(3, -1), 0
    for first, stop, n in m.spans():
        if first in _EARLY or first and first % _EVERY == 0:
            m.rebuild(n, symbols[rebuilt:first, :n], levels[: first - rebuilt, :n], *hits[: first - rebuilt, :, :n].swapaxes(0, 1))
            rebuilt = first
        if not decoding and used.max() + stop - first > words.shape[1]:
            words = np.pad(words, ((0, 0), (0, words.shape[1] // 2 + stop - first)))
        flat, in_words = words.reshape(-1), m.lane * words.shape[1]
        used += in_words
        base, at_pair, at_slot = m.base[:n] * _KEPT, m.lane[:n] * pairs, m.lane[:n] << _TOTAL
        low, rng, own_code, counted = m.low[:n], m.range[:n], code[:n], used[:n]
        at, behind = at[:, :n].copy(), behind[:n]
        for t in range(first, stop):
            both, right = levels[t - rebuilt, :n], hits[t - rebuilt, :, :n]
            right1, right2 = right
            level = kept[at]  # of order 1, of order 2
            guess = level >> 2
            level &= 3
            (c1, c2), (n1, n2) = guess, level
            np.left_shift(n1, 2, out=both)
            both += n2
            # the mixture: [0, p2) for the guess of order 2, [p2, top) for that of order 1 if it is another one, the rest for order 0
            p2, top, q0 = weights.take(at_pair + both, axis=1)
            p2 += (top - p2) * (c1 == c2)
            step = rng >> _SHIFT
            if decoding:
                v = own_code - low
                v //= step
                v = v.astype(np.int32)
                hit2, guessed = v < p2, v < top
                v -= top
                spot = (v / q0).astype(np.int64)
                spot &= (1 << _TOTAL) - 1
                spot += at_slot
                s = m.slot[spot]
                move = c1 - s
                move *= guessed
                s += move
                move = c2 - s
                move *= hit2
                s += move
                symbols[t, :n] = s
            else:
                s = symbols[t, :n]
            np.equal(guess, s, out=right)
            only1, missed = right1 > right2, ~(right1 | right2)
            wide = s.astype(np.int64)
            spread, behind = behind, (s & 3) | _SECOND
            wide <<= 3
            wide += base
            share = shares[wide >> 1]
            start = share >> 14
            start *= q0
            start += top
            start *= missed
            start += p2 * only1
            share &= 16383
            share *= q0
            share *= missed
            top -= p2
            top *= only1
            share += top
            p2 *= right2
            share += p2
            low += step * start.astype(_U)
            np.multiply(step, share.astype(_U), out=rng)
            moved = np.flatnonzero(rng <= _LOW)
            if len(moved):
                some_low, some = low.take(moved), rng.take(moved)
                spot = counted.take(moved)
                if decoding:
                    own_code[moved] = (own_code.take(moved) << _WORD) | flat.take(spot)
                else:
                    flat[spot] = some_low >> _WORD
                spot += 1
                counted[moved] = spot
                # an interval that spans two words is cut at their border
                room = _MORE - (some_low & _LOW)
                low[moved] = some_low << _WORD
                rng[moved] = np.minimum(some, room) << _WORD
            # learn: a guess is what followed last, its level the hits since another one did
            level += 1
            np.minimum(level, 3, out=level)
            level *= right
            level += s << 2
            kept[at] = level
            np.add(wide, _FIRST, out=at[0])
            np.add(wide, spread, out=at[1])
        used -= in_words
    return words


def _encode_lanes(blocks: list[np.ndarray]) -> list[bytes]:
    """Code id sequences (longest first) side by side; each is alphabet and words."""
    lengths = np.array([len(b) for b in blocks], dtype=np.int64)
    n, steps = len(blocks), int(lengths[0])
    symbols, alphabets = np.zeros((n, steps), dtype=np.int16), []
    top = max(int(b.max()) for b in blocks) + 1
    room = 0 if top > 1 << 18 else top
    place = np.empty(room, dtype=np.int16)
    for j, b in enumerate(blocks):
        alphabet, symbols[j, : len(b)] = _ranked(b, place)
        alphabets.append(alphabet)
    symbols = _turned(symbols)
    m = _Lanes(lengths, alphabets, False)
    used = np.zeros(n, dtype=np.int64)
    with np.errstate(over="ignore"):
        words = _code(m, symbols, np.zeros((n, steps // 3 + 4), dtype=np.uint32), used)
    out = []
    gaps = np.diff(np.concatenate(alphabets), prepend=0)
    gaps[m.base[:-1]] = [a[0] for a in alphabets]
    gaps = gaps.astype("<u4")
    for j in range(n):
        # any value inside the last interval ends the code
        end = int(m.low[j]) + int(m.range[j]) - 1
        coded = words[j, : used[j]].astype("<u4").tobytes() + struct.pack("<II", end >> 32, end & 0xFFFFFFFF)
        table = _packed(gaps[m.base[j] : m.base[j + 1]])
        out.append(struct.pack("<III", int(lengths[j]), len(alphabets[j]), len(table)) + table + coded)
    return out


def _turned(a: np.ndarray, rows: int = 64) -> np.ndarray:
    """The transposed array, copied by blocks that fit the cache."""
    out = np.empty(a.shape[::-1], dtype=a.dtype)
    for k in range(0, len(a), rows):
        out[:, k : k + rows] = a[k : k + rows].T
    return out


def _ranked(ids: np.ndarray, place: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """The different ids of a block in order, and the place of each id among them; ``place`` is room for the places of all ids, or empty."""
    if not len(place):
        return np.unique(ids, return_inverse=True)
    ordered = np.sort(ids)
    first = np.ones(len(ids), dtype=bool)
    np.not_equal(ordered[1:], ordered[:-1], out=first[1:])
    alphabet = ordered[first]
    place[alphabet] = np.arange(len(alphabet))
    return alphabet, place.take(ids)


def _packed(values: np.ndarray) -> bytes:
    """Numbers compressed as their lowest bytes, then the next ones and so on."""
    return zlib.compress(np.ascontiguousarray(values).view(np.uint8).reshape(-1, values.itemsize).T.tobytes(), 1)


def _unpacked(packed: bytes, kind: str) -> np.ndarray:
    return np.frombuffer(zlib.decompress(packed), dtype=np.uint8).reshape(np.dtype(kind).itemsize, -1).T.copy().view(kind)[:, 0]


def _decode_lanes(coded: list[bytes]) -> list[np.ndarray]:
    """The id sequences of blocks (longest first)."""
    lengths, alphabets, bodies = [], [], []
    for c in coded:
        n, _, size = struct.unpack_from("<III", c)
        lengths.append(n)
        alphabets.append(np.cumsum(_unpacked(c[12 : 12 + size], "<u4"), dtype=np.int64))
        bodies.append(np.frombuffer(c[12 + size :], dtype="<u4"))
    n = len(coded)
    words = np.zeros((n, max(map(len, bodies)) + 4), dtype=np.uint32)
    for j, b in enumerate(bodies):
        words[j, : len(b)] = b
    m = _Lanes(np.array(lengths, dtype=np.int64), alphabets, True)
    symbols = np.zeros((lengths[0], n), dtype=np.int16)
    with np.errstate(over="ignore"):
        _code(m, symbols, words, np.zeros(n, dtype=np.int64))
    symbols = _turned(symbols)
    return [alphabets[j].take(symbols[j, : lengths[j]]) for j in range(n)]


def _by_length(items: list, size) -> tuple[list[int], list]:
    order = sorted(range(len(items)), key=lambda i: -size(items[i]))
    return order, [items[i] for i in order]


def encode_blocks(blocks: list[tuple[list[tuple], np.ndarray]]) -> list[bytes]:
    """Payloads of blocks, each a list of pieces (seq, piece, pieces, id or None, length, ...) and their ids."""
    if not blocks:
        return []
    order, own = _by_length(blocks, lambda b: len(b[1]))
    out: list[bytes] = [b""] * len(blocks)
    for i, coded in zip(order, _encode_lanes([ids for _, ids in own]), strict=True):
        pieces, ids = blocks[i]
        head = _packed(np.array([(q, p, n, d is None, d or 0, *more) for q, p, n, d, *more in pieces], dtype="<i8").T)
        body = struct.pack("<II", len(head), len(pieces)) + head + coded
        out[i] = MAGIC + struct.pack("<II", zlib.crc32(body), zlib.crc32(ids.astype("<u4").tobytes())) + body
    return out


def decode_blocks(payloads: list[bytes]) -> list[tuple[list[tuple], np.ndarray]]:
    """Pieces and ids of blocks; raises on a broken one."""
    if not payloads:
        return []
    heads, coded, sums = [], [], []
    for x in payloads:
        x = bytes(x)
        whole, ids = struct.unpack_from("<II", x, 4)
        if x[:4] != MAGIC or zlib.crc32(x[12:]) != whole:
            raise ValueError("a block of the token file is broken")
        size, rows = struct.unpack_from("<II", x, 12)
        table = _unpacked(x[20 : 20 + size], "<i8").reshape(-1, rows).T.tolist()
        heads.append([(q, p, n, None if none else d, *more) for q, p, n, none, d, *more in table])
        coded.append(x[20 + size :])
        sums.append(ids)
    order, own = _by_length(coded, lambda c: struct.unpack_from("<I", c)[0])
    out: list = [None] * len(payloads)
    for i, ids in zip(order, _decode_lanes(own), strict=True):
        if zlib.crc32(ids.astype("<u4").tobytes()) != sums[i]:
            raise ValueError("a block of the token file decodes to other ids")
        out[i] = (heads[i], ids)
    return out


_POLYNOMIAL = np.uint32(0xEDB88320)


def _times(a: int, b: np.ndarray) -> np.ndarray:
    """Products of polynomials modulo that of CRC-32 (bits reflected)."""
    out, b, bit = np.zeros_like(b), b.copy(), 1 << 31
    while bit:
        if a & bit:
            out ^= b
        bit >>= 1
        b = (b >> np.uint32(1)) ^ (b & np.uint32(1)) * _POLYNOMIAL
    return out


def moved_crc(crc: np.ndarray, n: np.ndarray) -> np.ndarray:
    """What crc32 values add (by xor) to that of a longer string in which ``n`` bytes follow."""
    out, square, bit = crc.astype(np.uint32), 1 << 23, 0  # x**8, for one byte
    while (n >> bit).any():
        out = np.where(n >> bit & 1, _times(square, out), out)
        square = int(_times(square, np.array([square], dtype=np.uint32))[0])
        bit += 1
    return out


def join_crc(first: int, second: int, n: int) -> int:
    """crc32 of two strings in a row from their own; the second has n bytes."""
    return int(moved_crc(np.array([first]), np.array([n]))[0]) ^ second


_WHITE = np.zeros(256, dtype=bool)
_WHITE[[9, 10, 11, 12, 13, 32]] = True
_ALNUM = np.zeros(256, dtype=bool)
_ALNUM[48:58] = _ALNUM[65:91] = _ALNUM[97:123] = True
_MARK = np.zeros(256, dtype=bool)
_MARK[33:127] = ~_ALNUM[33:127]
#: White space, format and control characters beyond these, by their first bytes in UTF-8 (fixed values); texts that hold one go to the library whole.
_RARE = [b"\xc2\x85", b"\xc2\xa0", b"\xe1\x9a\x80", b"\xe1\xa0\x8e", *(bytes([0xE2, 0x80, x]) for x in (*range(0x80, 0x90), *range(0xA8, 0xB0))), b"\xe2\x81\x9f", b"\xe2\x81\xa0", b"\xe3\x80\x80", b"\xef\xbb\xbf", *(bytes([x]) for x in range(0x1C, 0x20))]


class _Growing:
    """An array of longs that grows by doubling."""

    def __init__(self):
        self.data, self.n = np.empty(1 << 10, dtype=np.int64), 0

    def add(self, values: np.ndarray) -> None:
        while self.n + len(values) > len(self.data):
            self.data = np.concatenate([self.data, np.empty_like(self.data)])
        self.data[self.n : self.n + len(values)] = values
        self.n += len(values)


class Words:
    """Ids of whole texts from the ids of their distinct words.

    A byte-level tokenizer cuts texts at fixed borders before it joins bytes.
    Of these borders the sure ones are taken here: where white space begins or
    ends and before an ASCII mark that follows an ASCII letter or digit; a
    single space goes with the word behind it, and of longer white space the
    last character does not go with those before it. So what lies between two
    borders has the same ids alone as in its text, and as between line feeds,
    which is how new words go to the library. The ids of up to ``most`` words
    are remembered; beyond that those looked up most stay. Texts with rare white space or the
    first two bytes of an added token are given to the library whole, as are all
    texts where the tokenizer's file names other rules.
    """

    def __init__(self, path: str, most: int = 1 << 20, longest: int = 64):
        from tokenizers import Tokenizer

        self.library = Tokenizer.from_file(path)
        with open(path, encoding="utf-8") as f:
            rules = json.load(f)
        cut = rules.get("pre_tokenizer") or {}
        self.plain = cut.get("type") == "ByteLevel" and cut.get("use_regex", True) and not cut.get("add_prefix_space") and not any(rules.get(x) for x in ("normalizer", "post_processor", "truncation", "padding"))
        added = [t["content"].encode() for t in rules.get("added_tokens", [])]
        self.plain &= not any(t.get("lstrip") or t.get("rstrip") or t.get("single_word") for t in rules.get("added_tokens", [])) and all(len(a) > 1 and not _WHITE[a[0]] and not _WHITE[a[1]] for a in added)
        self.rare = sorted({*_RARE, *(a[:2] for a in added)})
        first = np.zeros(256, dtype=bool)
        first[[r[0] for r in self.rare]] = True
        #: What a byte is: white space 1, a letter or digit 2, a mark 4, the first of rare ones 8.
        self.kinds = (_WHITE + 2 * _ALNUM + 4 * _MARK + 8 * first).astype(np.uint8).tobytes()
        self.most, self.longest = most, longest
        feed = self.whole(["\n"])[0]
        self.feed = int(feed[0]) if len(feed) == 1 else -1
        self._forget()

    def _forget(self) -> None:
        self.known: dict[bytes, int] = {}
        self.store, self.at, self.seen = _Growing(), _Growing(), _Growing()  # ids of words; where those of each word end; how often each was looked up again
        self.at.add(np.zeros(1, np.int64))

    def _thin(self) -> None:
        """Forget words: those stay that were looked up most often since the last time, at most half of what is remembered."""
        words, spots = list(self.known), np.fromiter(self.known.values(), dtype=np.int64, count=len(self.known))
        seen = self.seen.data.take(spots)
        least = max(1, np.partition(seen, len(seen) // 2)[len(seen) // 2] + 1) if len(seen) else 1
        kept = np.flatnonzero(seen >= least)
        starts = self.at.data.take(spots[kept])
        sizes = self.at.data.take(spots[kept] + 1) - starts
        upto = np.cumsum(sizes)
        ids = self.store.data.take(np.repeat(starts - upto + sizes, sizes) + np.arange(int(sizes.sum())))
        self._forget()
        self.known = {words[i]: k for k, i in enumerate(kept.tolist())}
        self.store.add(ids)
        self.at.add(upto)
        self.seen.add(np.zeros(len(kept), np.int64))

    def whole(self, texts: list[str]) -> list[np.ndarray]:
        return [np.array(e.ids, dtype=np.int32) for e in self.library.encode_batch_fast(texts, add_special_tokens=False)]

    def ids(self, texts: pa.Array) -> Iterator[tuple[int, np.ndarray, np.ndarray]]:
        """(first row, ids of some rows in a row, how many each of them has)."""
        for s in B.slices(texts, 1 << 22):
            kinds = np.frombuffer(s.buf.tobytes().translate(self.kinds), dtype=np.uint8)
            odd = self._odd(s, kinds) if self.plain else np.ones(s.rows, dtype=bool)
            if odd.any():
                yield s.first, *self._mixed(s, kinds, odd)
            else:
                yield s.first, *self._looked_up(s.buf, kinds, s.bounds)

    def _new(self, words: list[bytes]) -> tuple[list[int], np.ndarray, np.ndarray]:
        """An order of the words, all their ids in it, and how many each has.

        Plain ones (letters behind at most one space) are one piece for the
        model; others go between line feeds, or one by one where they hold white space.
        """
        plain, joined, alone = [], [], []
        for i, w in enumerate(words):
            if w.isalpha() or (w[0] == 32 and w[1:].isalpha()):
                plain.append(i)
            elif self.feed < 0 or len(w) > 1 << 12 or _WHITE[w[-1]] or len(w.split()) > 1:
                alone.append(i)
            else:
                joined.append(i)
        # a byte-level model's own sign for a space
        found = list(map(self.library.model.tokenize, b"\n".join(words[i] for i in plain).decode().replace(" ", "\u0120").split("\n"))) if plain else []
        direct = np.array([t.id for own in found for t in own], dtype=np.int32)
        texts = [(b"\n".join(words[i] for i in joined[k : k + 4096]) + b"\n").decode() for k in range(0, len(joined), 4096)]
        fed = np.concatenate([np.empty(0, np.int32), *self.whole(texts)])
        stops = np.flatnonzero(fed == self.feed)
        rest = self.whole([words[i].decode() for i in alone])
        sizes = [[len(x) for x in found], np.diff(stops, prepend=-1) - 1, [len(x) for x in rest]]
        return plain + joined + alone, np.concatenate([direct, np.delete(fed, stops), *rest]), np.concatenate([np.array(x, dtype=np.int64) for x in sizes])

    def _odd(self, s: B.Slice, kinds: np.ndarray) -> np.ndarray:
        """Rows that the library must see whole."""
        spots = np.flatnonzero(kinds >= 8)
        hit = np.zeros(len(spots), dtype=bool)
        padded = np.concatenate([s.buf, np.zeros(2, dtype=np.uint8)])
        for r in self.rare:
            hit |= np.logical_and.reduce([padded[spots + i] == c for i, c in enumerate(r)])
        odd = np.zeros(s.rows, dtype=bool)
        odd[np.searchsorted(s.bounds, spots[hit], "right") - 1] = True
        return odd

    def _mixed(self, s: B.Slice, kinds: np.ndarray, odd: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        found: list[np.ndarray] = []
        for row in range(s.rows):
            own = slice(s.bounds[row], s.bounds[row + 1])
            buf = s.buf[own]
            found.append(self.whole([buf.tobytes().decode("utf-8", "replace")])[0] if odd[row] else self._looked_up(buf, kinds[own], np.array([0, len(buf)]))[0])
        return np.concatenate(found), np.array([len(f) for f in found])

    def _looked_up(self, buf: np.ndarray, kinds: np.ndarray, bounds: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        n = len(buf)
        if not n:
            return np.empty(0, np.int32), np.zeros(len(bounds) - 1, np.int64)
        white = np.zeros(n + 2, dtype=bool)  # shifted by one
        white[1:-1] = (kinds & 1).view(bool)
        now, before, after = white[1:-1], white[:-2], white[2:]
        ends = np.zeros(n + 1, dtype=bool)
        ends[bounds] = True
        start = now & ~before
        start |= now & ~after & ~ends[1:]
        start[1:] |= ~now[1:] & before[1:] & (buf[:-1] != 32)
        start[1:] |= (kinds[1:] & kinds[:-1] << 1 & 4) != 0
        start |= ends[:n]
        starts = np.flatnonzero(start)
        offsets = np.append(starts, n).astype(np.int32)
        words = pa.Array.from_buffers(pa.binary(), len(starts), [None, pa.py_buffer(offsets), pa.py_buffer(buf)]).dictionary_encode()
        spots = self._places(words.dictionary.to_numpy(zero_copy_only=False).tolist())[words.indices.to_numpy()]
        ends = self.at.data.take(spots + 1)
        sizes = ends - self.at.data.take(spots)
        upto = np.cumsum(sizes)
        ids = self.store.data.take(np.repeat(ends - upto, sizes) + np.arange(upto[-1])).astype(np.int32)
        before_row = np.concatenate([[0], upto])[np.searchsorted(starts, bounds)]
        return ids, np.diff(before_row)

    def _places(self, words: list[bytes]) -> np.ndarray:
        """Where the ids of each word are stored."""
        if self.at.n > self.most or self.store.n > 16 * self.most:
            self._thin()
        spots = np.fromiter(map(self.known.get, words, itertools.repeat(-1)), dtype=np.int64, count=len(words))
        there = spots >= 0
        new = np.flatnonzero(~there)
        self.seen.data[spots[there]] += 1
        if len(new):
            order, ids, sizes = self._new([words[i] for i in new.tolist()])
            new = new[order]
            spots[new] = self.at.n - 1 + np.arange(len(new))
            self.known |= {words[i]: k for i, k in zip(new.tolist(), spots[new].tolist(), strict=True) if len(words[i]) <= self.longest}
            self.at.add(self.store.n + np.cumsum(sizes))
            self.store.add(ids)
            self.seen.add(np.zeros(len(new), np.int64))
        return spots


_words: dict[str, Words] = {}


def words_of(path: str) -> Words:
    if path not in _words:
        import os

        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        _words[path] = Words(path)
    return _words[path]


def write(docs: DataFrame, out: str, path: str, end_id: int = 0, doc_id: str = "doc_id", text: str = "text", parts: int | None = None) -> None:
    """Tokenise all texts with the tokenizer file ``path`` and write them as a token file in ascending id order.

    The documents move once, to parts of near equal bytes found by counting.
    """
    spark = docs.sparkSession
    own = docs.select(F.col(doc_id).cast("long").alias("__id"), F.coalesce(F.col(text).cast("string"), F.lit("")).alias("__text"))
    rows = histogram_shards.measured(own, "__id", "__text").select("key", "row_no", "size", "row.*")
    slim = histogram_shards.stored(rows.select("key", "row_no", "size"), "sizes")
    n = parts or max(1, min(MOST_PARTS, -(-(slim.agg(F.sum("size")).first()[0] or 0) // PART_BYTES)))
    placed = histogram_shards.ranged(rows, histogram_shards.splitters(slim, n, tolerance=0.2), "part")
    moved = placed.select("part", "__id", "row_no", "key", "__text").repartitionById(n, F.col("part")).sortWithinPartitions("part", "key", "row_no")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        own = words_of(path)
        state = {"part": -1, "seq": 0, "before": 0, "block": 0}
        ready: list[tuple[int, int, int, list, np.ndarray]] = []
        pieces: list[tuple] = []
        held: list[np.ndarray] = []
        room = BLOCK

        def seal() -> None:
            nonlocal pieces, held, room
            if pieces:
                ids = np.concatenate(held)
                ready.append((state["part"], state["block"], state["before"], pieces, ids))
                state["block"] += 1
                state["before"] += len(ids)
            pieces, held, room = [], [], BLOCK

        def flush() -> pa.RecordBatch:
            payloads = encode_blocks([(p, ids) for *_, p, ids in ready])
            out = pa.RecordBatch.from_arrays(
                [pa.array([r[0] for r in ready], pa.int32()), pa.array([r[1] for r in ready], pa.int32()), pa.array([r[2] for r in ready], pa.int64()), pa.array([len(r[4]) for r in ready], pa.int64()), pa.array(payloads, pa.binary())],
                names=["part", "block", "before", "n_tokens", "payload"],
            )
            ready.clear()
            return out

        for batch in batches:
            part, doc = batch.column(0).to_pylist(), batch.column(1).to_pylist()
            for first, flat, sizes in own.ids(batch.column(4)):
                stops = np.cumsum(sizes + 1)
                ids = np.full(len(flat) + len(sizes), end_id, dtype=np.int32)
                taken = np.ones(len(ids), dtype=bool)
                taken[stops - 1] = False
                ids[taken] = flat
                for j, (start, stop) in enumerate(zip((stops - sizes - 1).tolist(), stops.tolist(), strict=True), first):
                    if part[j] != state["part"]:
                        seal()
                        state.update(part=part[j], seq=0, before=0, block=0)
                    cuts = [start, *range(start + room, stop, BLOCK), stop]
                    for p, (a, b) in enumerate(zip(cuts, cuts[1:], strict=False)):
                        pieces.append((state["seq"], p, len(cuts) - 1, doc[j], b - a, stop - b))
                        held.append(ids[a:b])
                        room -= b - a
                        if room <= 0:
                            seal()
                            if len(ready) >= LANES:
                                yield flush()
                    state["seq"] += 1
        seal()
        if ready:
            yield flush()

    moved.mapInArrow(run, "part int, block int, before long, n_tokens long, payload binary").write.parquet(out)


def read(spark: SparkSession, path: str, with_ids: bool = False) -> DataFrame:
    """``doc_id, start, n_tokens, ids_crc32`` (and ``ids``) of the documents of a token file."""
    blocks = spark.read.parquet(path)
    totals = sorted((r["part"], r["n"]) for r in blocks.groupBy("part").agg(F.sum("n_tokens").alias("n")).collect())
    offsets, seen = {}, 0
    for part, n in totals:
        offsets[part] = seen
        seen += n
    shape = "part int, seq long, pieces int, doc_id long, start long, n long, crc long" + ", ids array<int>" * with_ids
    names = ["part", "seq", "pieces", "doc_id", "start", "n", "crc", "ids"]
    kinds = [pa.int32(), pa.int64(), pa.int32(), pa.int64(), pa.int64(), pa.int64(), pa.int64(), pa.list_(pa.int32())]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for k in range(0, len(batch), LANES):
                cut = batch.slice(k, LANES)
                rows: list[tuple] = []
                crcs, behind = [], []
                for part, before, (pieces, ids) in zip(cut.column(0).to_pylist(), cut.column(1).to_pylist(), decode_blocks(cut.column(2).to_pylist()), strict=True):
                    at, octets = 0, ids.astype("<u4")
                    for seq, _, of, doc, n, after in pieces:
                        rows.append((part, seq, of, doc, offsets[part] + before + at, n, ids[at : at + n]))
                        crcs.append(zlib.crc32(octets[at : at + n].tobytes()))
                        behind.append(4 * after)
                        at += n
                crc = pa.array(moved_crc(np.array(crcs, dtype=np.uint32), np.array(behind, dtype=np.int64)), pa.int64())
                columns = [pa.array([r[i] for r in rows], kinds[i]) for i in range(6)] + [crc]
                if with_ids:
                    columns.append(pa.array([r[6] for r in rows], kinds[7]))
                yield pa.RecordBatch.from_arrays(columns, names=names[: len(columns)])

    found = stored(blocks.select("part", "before", "payload").mapInArrow(run, shape), "pieces")
    more = ["ids"] * with_ids
    single = found.where("pieces = 1").select("doc_id", "start", F.col("n").alias("n_tokens"), F.col("crc").alias("ids_crc32"), *more)
    torn = found.where("pieces > 1").groupBy("part", "seq").agg(
        F.first("doc_id").alias("doc_id"), F.min("start").alias("start"), F.sum("n").alias("n_tokens"), F.bit_xor("crc").alias("ids_crc32"),
        *[F.flatten(F.array_sort(F.collect_list(F.struct("start", "ids")))["ids"]).alias("ids")] * with_ids,
    )
    return single.unionByName(torn.select("doc_id", "start", "n_tokens", "ids_crc32", *more))
