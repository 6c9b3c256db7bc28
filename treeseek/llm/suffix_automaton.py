"""Benchmark decontamination with a generalised suffix automaton.

All benchmark items go into one suffix automaton over words. A document's
words are streamed through it; at every word the automaton knows the longest
run of words ending there that occurs in some item. A window is ``window``
consecutive words of an item (a shorter item is one window); a document word
inside any occurrence of a window is hit.

Before the walk, numpy finds the runs in which every pair of neighbours occurs
in the benchmark; words outside such runs can't be in a window, and only the
runs are walked.

Defined results: null text has no words; an item without words has no window;
repeated items count each under its own id; an empty benchmark hits nothing;
extra columns are kept by :func:`remove`. The benchmark is shipped to the
executors in parts of about ``PART_BYTES`` of text; a larger one is
read in several passes over the documents.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from . import bytewords as B
from .cluster import stored
from .rows import MARK, mapped, numbered, unpacked

WINDOW = 10
PART_BYTES = 8 << 20


def plain_words(text: bytes) -> list[bytes]:
    buf = B.LOWER[np.frombuffer(text, dtype=np.uint8)]
    w = B.words(buf, np.array([0, len(buf)]), B.ALNUM_LOWER) if len(buf) else None
    raw = buf.tobytes()
    return [raw[a:b] for a, b in zip(w.starts.tolist(), w.ends.tolist(), strict=True)] if w else []


class Automaton:
    """Suffix automaton of several word sequences, with the windows that end in each state."""

    def __init__(self, items: list[tuple[str, bytes]], window: int = WINDOW):
        self.window = window
        self.go: list[dict[int, int]] = [{}]
        self.link, self.depth = [-1], [0]
        self.vocabulary: dict[bytes, int] = {}
        sequences = []
        for name, text in items:
            ids = [self.vocabulary.setdefault(w, len(self.vocabulary)) for w in plain_words(text)]
            if ids:
                sequences.append((name, ids))
                last = 0
                for w in ids:
                    last = self._extend(last, w)
        self.whole: dict[int, set[str]] = {}
        short: dict[int, list[tuple[int, str]]] = {}
        for name, ids in sequences:
            state, n = 0, min(window, len(ids))
            for at, w in enumerate(ids, 1):
                state = self.go[state][w]
                if at >= n:
                    top = self._ancestor(state, n)
                    if n == window:
                        self.whole.setdefault(top, set()).add(name)
                    else:
                        short.setdefault(top, []).append((n, name))
        self.short: list[tuple[tuple[int, str], ...]] = [()] * len(self.go)
        for state in sorted(range(1, len(self.go)), key=self.depth.__getitem__):
            self.short[state] = self.short[self.link[state]] + tuple(short.get(state, ()))
        self.top = [-1] * len(self.go)
        for state in sorted(range(1, len(self.go)), key=self.depth.__getitem__):
            up = self.link[state]
            self.top[state] = self.top[up] if self.depth[up] >= window else state if self.depth[state] >= window else -1
        self.shortest = min((min(window, len(ids)) for _, ids in sequences), default=0)
        self._tables(sequences)

    def _extend(self, last: int, w: int) -> int:
        """Append a word to the sequence that ends in ``last``; sequences share states."""
        have = self.go[last].get(w)
        if have is not None:
            return have if self.depth[have] == self.depth[last] + 1 else self._split(last, have, w)
        new = self._state(self.depth[last] + 1, {})
        p = last
        while p >= 0 and w not in self.go[p]:
            self.go[p][w] = new
            p = self.link[p]
        if p < 0:
            self.link[new] = 0
        else:
            q = self.go[p][w]
            self.link[new] = q if self.depth[q] == self.depth[p] + 1 else self._split(p, q, w)
        return new

    def _state(self, depth: int, go: dict[int, int]) -> int:
        self.go.append(go)
        self.depth.append(depth)
        self.link.append(0)
        return len(self.go) - 1

    def _split(self, p: int, q: int, w: int) -> int:
        """A copy of q for the shorter words that reach it through p."""
        copy = self._state(self.depth[p] + 1, dict(self.go[q]))
        self.link[copy] = self.link[q]
        self.link[q] = copy
        while p >= 0 and self.go[p].get(w) == q:
            self.go[p][w] = copy
            p = self.link[p]
        return copy

    def _ancestor(self, state: int, n: int) -> int:
        """The state of the last ``n`` words of ``state``."""
        while self.depth[self.link[state]] >= n:
            state = self.link[state]
        return state

    def _tables(self, sequences) -> None:
        """Sorted hashes of the benchmark's words, and sorted pairs of neighbours."""
        named = list(self.vocabulary)
        buf = np.frombuffer(b" ".join(named), dtype=np.uint8)
        hashes = B.word_hashes(buf, B.words(buf, np.array([0, len(buf)]), B.ALNUM_LOWER)) if named else np.empty(0, dtype=np.uint64)
        order = np.argsort(hashes)
        self.hashes, self.ids = hashes[order], order.astype(np.int64)
        self.maybe = np.zeros(1 << 18, dtype=bool)
        self.maybe[(hashes & np.uint64((1 << 18) - 1)).astype(np.int64)] = True
        pairs = [np.array(ids[:-1], dtype=np.int64) * len(named) + np.array(ids[1:], dtype=np.int64) for _, ids in sequences if len(ids) > 1]
        self.pairs = np.unique(np.concatenate(pairs)) if pairs else np.empty(0, dtype=np.int64)

    def _runs(self, h: np.ndarray, of: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Spans of words whose neighbours are all neighbours in the benchmark, at least as long as the shortest window."""
        n = len(h)
        ids = np.full(n, -1, dtype=np.int64)
        some = np.flatnonzero(self.maybe[(h & np.uint64((1 << 18) - 1)).astype(np.int64)])
        spot = np.minimum(np.searchsorted(self.hashes, h[some]), len(self.hashes) - 1)
        true = self.hashes[spot] == h[some]
        ids[some[true]] = self.ids[spot[true]]
        joined = np.zeros(n + 1, dtype=bool)  # joined[i]: words i - 1 and i may be neighbours in one window
        both = np.flatnonzero((ids[:-1] >= 0) & (ids[1:] >= 0)) + 1
        if len(both) and len(self.pairs):
            code = ids[both - 1] * len(self.vocabulary) + ids[both]
            at = np.minimum(np.searchsorted(self.pairs, code), len(self.pairs) - 1)
            joined[both[self.pairs[at] == code]] = True
        joined[of] = False
        known = ids >= 0
        starts = np.flatnonzero(known & ~joined[:n])
        ends = np.flatnonzero(known & ~joined[1:]) + 1
        keep = ends - starts >= self.shortest
        return starts[keep], ends[keep]

    def walk(self, words: list[bytes]) -> tuple[list[tuple[int, int]], set[str], int]:
        """Hit spans of the words, the items whose windows occur, and the longest match."""
        spans, items, state, long_, longest = [], set(), 0, 0, 0
        go, link, depth = self.go, self.link, self.depth
        for i, word in enumerate(words):
            w = self.vocabulary.get(word, -1)
            while state and w not in go[state]:
                state = link[state]
                long_ = depth[state]
            if w in go[state]:
                state = go[state][w]
                long_ += 1
            longest = max(longest, long_)
            if long_ >= self.window:
                found = self.whole.get(self.top[state])
                if found:
                    spans.append((i + 1 - self.window, i + 1))
                    items |= found
            for n, name in self.short[state]:
                if n <= long_:
                    spans.append((i + 1 - n, i + 1))
                    items.add(name)
        return spans, items, longest

    def scan(self, texts: pa.Array) -> Iterator[tuple[int, int, list[tuple[int, int]], set[str], int, list[tuple[int, int]]]]:
        """For each row: row, words, merged hit spans (in words), items, longest match, the same spans in bytes."""
        for s in B.slices(texts):
            buf = B.LOWER[s.buf]
            w = B.words(buf, s.bounds, B.ALNUM_LOWER)
            per: dict[int, tuple[list, set, int]] = {}
            if len(w.starts) and len(self.vocabulary):
                starts, ends = self._runs(B.word_hashes(buf, w), w.of)
                owner = np.searchsorted(w.of, starts, "right") - 1
                for a, b, d in zip(starts.tolist(), ends.tolist(), owner.tolist(), strict=True):
                    own = [buf[x:y].tobytes() for x, y in zip(w.starts[a:b].tolist(), w.ends[a:b].tolist(), strict=True)]
                    spans, items, longest = self.walk(own)
                    if spans:
                        at = a - int(w.of[d])
                        have = per.setdefault(d, ([], set(), 0))
                        have[0].extend((x + at, y + at) for x, y in spans)
                        per[d] = (have[0], have[1] | items, max(have[2], longest))
            for d in range(s.rows):
                spans, items, longest = per.get(d, ((), set(), 0))
                merged: list[tuple[int, int]] = []
                for x, y in sorted(spans):
                    if merged and x <= merged[-1][1]:
                        merged[-1] = (merged[-1][0], max(y, merged[-1][1]))
                    else:
                        merged.append((x, y))
                base = int(w.of[d])
                octets = [(int(w.starts[base + x] - s.bounds[d]), int(w.ends[base + y - 1] - s.bounds[d])) for x, y in merged]
                yield s.first + d, int(w.of[d + 1] - w.of[d]), merged, items, longest, octets


_SPANS = "array<struct<start:int,stop:int>>"
_FOUND = f"n_words long, spans {_SPANS}, bytes {_SPANS}, items array<string>, longest int"
_built: dict[str, Automaton] = {}


def _parts(benchmark: DataFrame, item_id: str, text: str) -> Iterator[list[tuple[str, bytes]]]:
    """The items in parts of bounded size, each collected only when it is needed."""
    items = benchmark.select(F.col(item_id).cast("string").alias("item"), F.coalesce(F.col(text), F.lit("")).alias("text"))
    total = items.agg(F.sum(F.octet_length("text") + 64)).first()[0] or 0
    n = -(-total // PART_BYTES)
    for k in range(n):
        part = items if n == 1 else items.where(F.pmod(F.xxhash64("item", "text"), F.lit(n)) == k)
        yield sorted((str(r["item"]), r["text"].encode()) for r in part.toLocalIterator())


def _search(docs: DataFrame, items: list[tuple[str, bytes]], carry: list[str], text: str, window: int) -> DataFrame:
    """``__carry`` and what one automaton finds in each row."""
    sent = docs.sparkSession.sparkContext.broadcast(items)
    name = hashlib.sha256(repr((items, window)).encode()).hexdigest()

    def run(texts: pa.Array) -> Iterator[list[pa.Array]]:
        if name not in _built:
            _built.clear()
            _built[name] = Automaton(sent.value, window)
        span = pa.list_(pa.struct([("start", pa.int32()), ("stop", pa.int32())]))
        rows = list(_built[name].scan(texts))
        pairs = [pa.array([[{"start": a, "stop": b} for a, b in r[k]] for r in rows], type=span) for k in (2, 5)]
        yield [pa.array([r[1] for r in rows], pa.int64()), *pairs, pa.array([sorted(r[3]) for r in rows], pa.list_(pa.string())), pa.array([r[4] for r in rows], pa.int32())]

    return mapped(docs, carry, F.col(f"`{text}`").cast("string"), run, _FOUND)


def _merged(spans: str) -> str:
    """SQL: sorted spans with overlapping and touching ones joined."""
    return f"""aggregate(array_sort({spans}), cast(array() as {_SPANS}), (done, s) ->
        case when size(done) > 0 and s.start <= element_at(done, -1).stop
             then concat(slice(done, 1, size(done) - 1), array(named_struct('start', element_at(done, -1).start, 'stop', greatest(s.stop, element_at(done, -1).stop))))
             else concat(done, array(s)) end)"""


def contamination(docs: DataFrame, benchmark: DataFrame, carry: list[str], text: str = "text", item_id: str = "item_id", item_text: str = "text", window: int = WINDOW) -> DataFrame:
    """For every row ``carry`` and ``n_words, spans`` (hit words), ``bytes`` (the same in UTF-8), ``items, longest``."""
    return unpacked(_contamination(docs, benchmark, carry, text, item_id, item_text, window), carry, ["n_words", "spans", "bytes", "items", "longest"])


def _contamination(docs: DataFrame, benchmark: DataFrame, carry: list[str], text: str, item_id: str = "item_id", item_text: str = "text", window: int = WINDOW) -> DataFrame:
    parts = _parts(benchmark, item_id, item_text)
    first, part = next(parts, []), next(parts, None)
    if part is None:
        return _search(docs, first, carry, text, window)
    rows, number = numbered(docs), F.col("__carry").getField(MARK).alias(MARK)
    base = stored(_search(rows, first, [MARK, *carry], text, window).select(number, "*"), "contamination")
    found = base.select(MARK, "spans", "bytes", "items", "longest").where("size(items) > 0")
    while part is not None:
        more = _search(rows, part, [MARK], text, window).where("size(items) > 0")
        found = found.unionByName(stored(more.select(number, "spans", "bytes", "items", "longest"), "contamination"))
        part = next(parts, None)
    both = found.groupBy(MARK).agg(*[F.flatten(F.collect_list(c)).alias(c) for c in ("spans", "bytes")], F.array_sort(F.array_distinct(F.flatten(F.collect_list("items")))).alias("items"), F.max("longest").alias("longest"))
    both = both.selectExpr(MARK, f"{_merged('spans')} as spans", f"{_merged('bytes')} as bytes", "items", "longest")
    empty = {"spans": f"cast(array() as {_SPANS})", "bytes": f"cast(array() as {_SPANS})", "items": "cast(array() as array<string>)", "longest": "0"}
    joined = base.drop(*empty).join(both, MARK, "left")
    return joined.withColumns({c: F.coalesce(F.col(c), F.expr(e)) for c, e in empty.items()}).drop(MARK)


def hit_words(spans: str = "spans") -> Column:
    """How many words the spans cover."""
    return F.expr(f"aggregate({spans}, 0L, (n, s) -> n + s.stop - s.start)")


def remove(docs: DataFrame, benchmark: DataFrame, coverage: float = 0.0, least_words: int = WINDOW, text: str = "text", **names) -> DataFrame:
    """``docs`` without contamination, with all their columns.

    A row whose hit words are more than ``coverage`` of its words goes; from the
    others the hit spans of at least ``least_words`` words are cut out.
    """
    columns = docs.columns
    found = _contamination(docs, benchmark, columns, text, **names)
    clean = found.where(hit_words() <= coverage * F.col("n_words")).withColumn("__octets", F.col("__carry").getField(text).cast("binary"))
    cut_out = F.expr(
        f"""aggregate(zip_with(spans, bytes, (w, b) -> named_struct('n', w.stop - w.start, 'start', b.start, 'stop', b.stop)),
            named_struct('at', 0, 'out', cast('' as binary)),
            (s, b) -> if(b.n < {least_words}, s, named_struct('at', b.stop, 'out', concat(s.out, substring(__octets, s.at + 1, b.start - s.at)))),
            s -> decode(concat(s.out, substring(__octets, s.at + 1)), 'UTF-8'))"""
    )
    own = lambda c: F.col("__carry").getField(c)
    return clean.select(*[(F.when(F.size("spans") > 0, cut_out).otherwise(own(c)) if c == text else own(c)).alias(c) for c in columns])
