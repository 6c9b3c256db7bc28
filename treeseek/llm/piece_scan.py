"""SentencePiece encoding and decoding, giant documents by a max-plus parallel scan.

The public model is of the byte-pair kind. A sequence of its pieces is the
model's encoding exactly when every two neighbours are each other's encoding,
so encoding is a best path over pieces whose steps weigh 0 (allowed) or minus
infinity: a max-plus product. A text longer than ``giant`` characters is cut
into chunks at any character. A boundary state says how far the piece across
the cut reaches to either side; each chunk, on any executor, yields the matrix
from its entry to its exit states. The matrices of a text are combined by a tree
over the executors; its way down leaves one state at each cut, and each chunk then
traces its own pieces back. Inside a chunk, words that touch no cut are encoded by the
library; as no piece holds a word start after other characters, this changes nothing.

Shorter texts go to the library whole. Defined results: null text is empty and
has no ids; decoding gives the text back, except that U+2581, the model's own
sign for a space, comes back as a space. Ids are those of the library for the
whole text, whatever the chunk size. Repeated rows are encoded each, ties in the
id change nothing, an empty table gives no rows; a carried column that is named
like a result comes back as ``<name>_in``.
"""

from __future__ import annotations

import functools
import itertools
import zlib
from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .cluster import stored
from .rows import MARK, mapped, unpacked

SPACE = "▁"
GIANT = 1 << 16
CHUNK = 1 << 14

#: States at the ends of a text; others are (characters before the cut, characters after it).
START, END = (0, 0), (0, -1)
State = tuple[int, int]
Matrix = dict[State, frozenset[State]]


class Pieces:
    """The model's pieces, and the library's processor for whole texts."""

    def __init__(self, path: str):
        import sentencepiece

        self.library = sentencepiece.SentencePieceProcessor(model_file=path)
        n = self.library.get_piece_size()
        special = lambda i: self.library.is_control(i) or self.library.is_unknown(i) or self.library.is_byte(i) or self.library.is_unused(i)
        self.ids = {self.library.id_to_piece(i): i for i in range(n) if not special(i)}
        self.rank = {p: self.library.get_score(i) for p, i in self.ids.items()}
        self.octets = [self.library.piece_to_id(f"<0x{b:02X}>") for b in range(256)]
        self.longest = max(map(len, self.ids))
        assert not any(SPACE in p.lstrip(SPACE) for p in self.ids), "a piece holds a word start"
        self.alone = functools.lru_cache(1 << 18)(self._alone)
        self.meet = functools.lru_cache(1 << 20)(self._meet)

    def merged(self, text: str) -> list[str]:
        """The encoding of a short string: the best ranked pair merges first, of equal ones the left."""
        parts = list(text)
        while True:
            options = [(self.rank[a + b], -i) for i, (a, b) in enumerate(itertools.pairwise(parts)) if a + b in self.rank]
            if not options:
                return parts
            at = -max(options)[1]
            parts[at : at + 2] = [parts[at] + parts[at + 1]]

    def _alone(self, piece: str) -> bool:
        return len(piece) == 1 or (piece in self.ids and len(self.merged(piece)) == 1)

    def _meet(self, a: str, b: str) -> bool:
        return self.merged(a + b) == [a, b]

    def to_ids(self, piece: str) -> list[int]:
        own = self.ids.get(piece)
        return [own] if own is not None else [self.octets[b] for b in piece.encode("utf-8", "replace")]

    def steps(self, s: str, start: int, at: int) -> Iterator[tuple[int, int]]:
        """Pieces (start, stop) that may follow the piece ``s[start:at]`` (none, where start equals at)."""
        before = s[start:at]
        for stop in range(at + 1, min(len(s), at + self.longest) + 1):
            piece = s[at:stop]
            if self.alone(piece) and (not before or self.meet(before, piece)):
                yield at, stop


def _reach(p: Pieces, s: str, origin: tuple[int, int], goal: int, exact: bool) -> dict[tuple[int, int], tuple[int, int] | None]:
    """All pieces on paths from ``origin`` and what comes before each; a path ends at the first piece that reaches ``goal``.

    ``exact``: pieces may not go beyond the goal.
    """
    came: dict[tuple[int, int], tuple[int, int] | None] = {origin: None}
    todo = [origin]
    while todo:
        start, at = todo.pop()
        if at >= goal:
            continue
        for step in p.steps(s, start, at):
            if step not in came and (step[1] <= goal or not exact):
                came[step] = (start, at)
                todo.append(step)
    return came


class Chunk:
    """One chunk ``s[a:b]`` with its margins."""

    def __init__(self, p: Pieces, s: str, a: int, b: int, first: bool, last: bool):
        self.p, self.s, self.a, self.b, self.first, self.last = p, s, a, b, first, last
        cuts = [0] if first else []
        at = s.find(SPACE, max(a, 1))
        while 0 <= at < b:
            if s[at - 1] != SPACE:
                cuts.append(at)
                break
            at = s.find(SPACE, at + 1)
        self.sync = cuts[0] if cuts else None
        self.back = None
        if cuts:
            at = s.rfind(SPACE, 0, b)
            while at > self.sync and s[at - 1] == SPACE:
                at = s.rfind(SPACE, 0, at)
            self.back = max(at, self.sync)

    def entries(self) -> list[State]:
        if self.first:
            return [START]
        out = []
        for before in range(1, min(self.p.longest, self.a) + 1):
            for after in range(min(self.p.longest - before, len(self.s) - self.a) + 1):
                if self.p.alone(self.s[self.a - before : self.a + after]):
                    out.append((before, after))
        return out

    def _origin(self, entry: State) -> tuple[int, int]:
        return (0, 0) if entry == START else (self.a - entry[0], self.a + entry[1])

    def _exits(self, came: dict) -> dict[State, tuple[int, int]]:
        if self.last:
            return {END: q for q in came if q[1] == self.b}
        return {(self.b - q[0], q[1] - self.b): q for q in came if q[0] < self.b <= q[1]}

    def matrix(self) -> Matrix:
        """For each entry state the exit states that allowed paths lead to."""
        if self.sync is None:
            rows = ((e, frozenset(self._exits(_reach(self.p, self.s, self._origin(e), self.b, self.last)))) for e in self.entries())
            return {e: x for e, x in rows if x}
        exits = frozenset(self._exits(_reach(self.p, self.s, (self.back, self.back), self.b, self.last)))
        good = lambda e: any(q[1] == self.sync for q in _reach(self.p, self.s, self._origin(e), self.sync, True))
        return {e: exits for e in self.entries() if good(e)}

    def _trace(self, came: dict, at: tuple[int, int]) -> list[int]:
        path = []
        while came[at] is not None:
            path.append(at)
            at = came[at]
        return [i for a, b in reversed(path) for i in self.p.to_ids(self.s[a:b])]

    def ids(self, entry: State, leave: State) -> list[int]:
        """Ids of the pieces that start in this chunk."""
        if self.sync is None:
            came = _reach(self.p, self.s, self._origin(entry), self.b, self.last)
            return self._trace(came, self._exits(came)[leave])
        head = _reach(self.p, self.s, self._origin(entry), self.sync, True)
        tail = _reach(self.p, self.s, (self.back, self.back), self.b, self.last)
        middle = self.s[self.sync : self.back]
        return [
            *self._trace(head, next(q for q in head if q[1] == self.sync)),
            *(self.p.library.encode(middle[1:].replace(SPACE, " ")) if middle else []),
            *self._trace(tail, self._exits(tail)[leave]),
        ]


def combine(a: Matrix, b: Matrix) -> Matrix:
    """The max-plus product of two matrices of weights 0 (listed) and minus infinity; associative."""
    out = {i: frozenset().union(*(b[j] for j in js if j in b)) for i, js in a.items()}
    return {i: k for i, k in out.items() if k}


def states(matrices: list[Matrix], entry: State = START, leave: State = END) -> list[State]:
    """The states before each chunk and after the last one, from prefix and suffix products."""
    ahead = [frozenset([entry]), *(m.get(entry, frozenset()) for m in itertools.accumulate(matrices, combine))]
    ends = list(itertools.accumulate(reversed(matrices), lambda done, m: combine(m, done)))[::-1]
    back = [frozenset(i for i, k in m.items() if leave in k) for m in ends] + [frozenset([leave])]
    found = [a & b for a, b in zip(ahead, back, strict=True)]
    if any(len(f) != 1 for f in found):
        raise ValueError("the chunks have no single common path")
    return [next(iter(f)) for f in found]


def _listed(m: Matrix) -> list[list[int]]:
    return [[*e, *x] for e, xs in sorted(m.items()) for x in sorted(xs)]


def _matrix(paths) -> Matrix:
    m: dict[State, set[State]] = {}
    for a, b, c, d in paths:
        m.setdefault((int(a), int(b)), set()).add((int(c), int(d)))
    return {i: frozenset(x) for i, x in m.items()}


def settled(weighed: DataFrame, fan: int = 64) -> DataFrame:
    """``row, k, entry, leave`` for ``row, k, paths``: the states around each chunk.

    The matrices of a text are combined by a tree: ``fan`` neighbours make one
    of the next level, on any executor, until one level is left; then the
    states at the ends of each product settle those between its parts.
    """
    last = weighed.agg(F.max("k")).first()[0]
    shape = f"{MARK} long, k int, entry array<int>, leave array<int>"

    def inner(table: pd.DataFrame) -> pd.DataFrame:
        table = table.sort_values("k")
        ends = [tuple(int(x) for x in table[c].iloc[0]) for c in ("from", "to")] if "from" in table else [START, END]
        at = states([_matrix(p) for p in table["paths"]], *ends)
        return pd.DataFrame({MARK: table[MARK].to_numpy(), "k": table["k"].to_numpy(), "entry": [list(x) for x in at[:-1]], "leave": [list(x) for x in at[1:]]})

    if last is None or last < fan:
        return weighed.groupBy(MARK).applyInPandas(inner, shape)

    def product(key: tuple, table: pd.DataFrame) -> pd.DataFrame:
        whole = functools.reduce(combine, [_matrix(p) for p in table.sort_values("k")["paths"]])
        return pd.DataFrame({MARK: [key[0]], "k": [key[1]], "paths": [_listed(whole)]})

    above = F.floor(F.col("k") / fan).cast("int")
    upper = stored(weighed.groupBy(MARK, above.alias("up")).applyInPandas(product, f"{MARK} long, k int, paths array<array<int>>"), "products")
    around = settled(upper, fan).select(MARK, F.col("k").alias("up"), F.col("entry").alias("from"), F.col("leave").alias("to"))
    return weighed.withColumn("up", above).join(around, [MARK, "up"]).groupBy(MARK, "up").applyInPandas(inner, shape)


def chunks(text: str, size: int, margin: int) -> Iterator[tuple[str, int, int, bool, bool]]:
    """Chunks of the model's form of a text, with ``margin`` characters on either side."""
    s = SPACE + text.replace(" ", SPACE)
    n = -(-len(s) // size)
    if n > 1 and len(s) - (n - 1) * size < margin:
        n -= 1  # a last chunk is never shorter than a piece
    for k in range(n):
        a, b = k * size, len(s) if k == n - 1 else (k + 1) * size
        low = max(0, a - margin)
        yield s[low : b + margin], a - low, b - low, k == 0, k == n - 1


_models: dict[str, Pieces] = {}


def pieces(path: str) -> Pieces:
    if path not in _models:
        _models[path] = Pieces(path)
    return _models[path]


def digest(ids: np.ndarray) -> int:
    return zlib.crc32(ids.astype("<u4").tobytes())


def _results(p: Pieces, all_ids: list[list[int]], texts: list[str], want_ids: bool) -> list[pa.Array]:
    arrays = [np.array(x, dtype=np.int32) for x in all_ids]
    bounds = np.concatenate([[0], np.cumsum([len(x) for x in arrays])]).astype(np.int32)
    out = [
        pa.array(np.diff(bounds), pa.int64()),
        pa.array([digest(x) for x in arrays], pa.int64()),
        pa.array([d == t.replace(SPACE, " ") for d, t in zip(p.library.decode(all_ids) if all_ids else [], texts, strict=True)], pa.bool_()),
    ]
    return [*out, pa.ListArray.from_arrays(pa.array(bounds), pa.array(np.concatenate([np.empty(0, np.int32), *arrays])))] if want_ids else out


def encode(docs: DataFrame, path: str, carry: list[str], text: str = "text", want_ids: bool = True, giant: int = GIANT, size: int = CHUNK, fan: int = 64) -> DataFrame:
    """``carry, n_tokens, ids_crc32, same`` (decoding gives the text back) and, if wanted, ``ids`` for every row."""
    results = ["n_tokens", "ids_crc32", "same", *["ids"] * want_ids]
    shape = "n_tokens long, ids_crc32 long, same boolean" + ", ids array<int>" * want_ids
    body = F.coalesce(F.col(f"`{text}`").cast("string"), F.lit(""))

    def whole(column: pa.Array) -> Iterator[list[pa.Array]]:
        p, k = pieces(path), 0
        while k < len(column) or not k:  # a few MB at a time
            stop, held = k, 0
            while stop < len(column) and (stop == k or held < 4 << 20):
                held += len(column[stop].as_py())
                stop += 1
            texts = column.slice(k, stop - k).to_pylist()
            yield _results(p, p.library.encode(texts, num_threads=1) if texts else [], texts, want_ids)
            k = stop
            if not len(column):
                return

    def cut(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        margin = pieces(path).longest
        for batch in batches:
            for row, own in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
                for k, c in enumerate(chunks(own, size, margin)):
                    yield pa.RecordBatch.from_pydict({MARK: pa.array([row], pa.int64()), "k": pa.array([k], pa.int32()), "s": [c[0]], "a": pa.array([c[1]], pa.int32()), "b": pa.array([c[2]], pa.int32()), "first": [c[3]], "last": [c[4]]})

    def weigh(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        p = pieces(path)
        for batch in batches:
            found = [_listed(Chunk(p, *(x[c] for c in ("s", "a", "b", "first", "last"))).matrix()) for x in batch.to_pylist()]
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(found, pa.list_(pa.list_(pa.int32())))], names=[MARK, "k", "paths"])

    def trace(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        p = pieces(path)
        for batch in batches:
            ids = [Chunk(p, *(x[c] for c in ("s", "a", "b", "first", "last"))).ids(tuple(x["entry"]), tuple(x["leave"])) for x in batch.to_pylist()]
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(ids, pa.list_(pa.int32()))], names=[MARK, "k", "ids"])

    def finish(column: pa.Array) -> Iterator[list[pa.Array]]:
        ids, texts = column.field(1).to_pylist(), column.field(0).to_pylist()
        yield _results(pieces(path), ids, texts, want_ids)

    direct = mapped(docs.where(F.length(body) <= giant), carry, body, whole, shape)
    # written once with their numbers: they are cut, and joined with their ids at the end
    giants = docs.where(F.length(body) > giant).select(F.struct(*[F.col(f"`{c}`") for c in carry], F.lit(0).alias("__none")).alias("__carry"), body.alias("__text"), F.monotonically_increasing_id().alias(MARK))
    large = stored(giants, "giants")
    parts = stored(large.select(MARK, "__text").mapInArrow(cut, f"{MARK} long, k int, s string, a int, b int, first boolean, last boolean").repartition(MARK, "k"), "chunks")
    weighed = stored(parts.mapInArrow(weigh, f"{MARK} long, k int, paths array<array<int>>"), "matrices")
    traced = parts.join(settled(weighed, fan), [MARK, "k"]).mapInArrow(trace, f"{MARK} long, k int, ids array<int>")
    ids = traced.groupBy(MARK).agg(F.array_sort(F.collect_list(F.struct("k", "ids"))).alias("__all")).select(MARK, F.flatten("__all.ids").alias("__ids"))
    both = large.join(ids, MARK)
    scanned = mapped(both, ["__carry"], F.struct("__text", "__ids"), finish, shape).select(F.col("__carry.__carry").alias("__carry"), *results)
    return unpacked(direct.unionByName(scanned), carry, results)


def decode(encoded: DataFrame, path: str, carry: list[str], ids: str = "ids") -> DataFrame:
    """``carry, text`` for every row of ids."""

    def run(column: pa.Array) -> Iterator[list[pa.Array]]:
        lists = [x or [] for x in column.to_pylist()]
        yield [pa.array(pieces(path).library.decode(lists) if lists else [], pa.string())]

    return unpacked(mapped(encoded, carry, F.col(f"`{ids}`"), run, "text string"), carry, ["text"])
