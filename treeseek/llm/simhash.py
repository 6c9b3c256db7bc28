"""SimHash near-duplicates by deletion-variant signatures.

A document's fingerprint has bit b set when over half of the XXH64 hashes of
its word shingles have it set. Fingerprints link at ``distance`` or fewer
differing bits. To find all links without comparing all pairs, the 64 bits are
cut into ``distance // 2 + 1`` segments: of two linked fingerprints at least one segment
differs in at most one bit (beyond ``DENSE`` fingerprints: of ``distance + 1``
segments two together do, which makes buckets smaller). Each fingerprint is indexed
under each segment with each single bit of it wiped out; linked ones meet under an equal key and are
verified there by their true distance.

Only distinct fingerprints take part, and a bucket of any size gives at most
one verified link a member (a spanning forest of its links), so copies and hot
groups never turn into all pairs.

Defined results: null text is empty; a text without words has fingerprint zero
and links like any other; a text of fewer words than a shingle is one shingle;
null ids belong to components, but never name them unless all are null.
"""

from __future__ import annotations

import itertools
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import bytewords as B
from .cluster import cut, stored
from .components import smallest_reachable
from .rows import MARK, mapped, numbered, unpacked
from .xxh import xxh64

_U = np.uint64
#: Bit i of a byte spread to byte lane i of a long.
_SPREAD = np.array([sum(1 << (8 * i) for i in range(8) if v >> i & 1) for v in range(256)], dtype=_U)


def _majority(h: np.ndarray, of: np.ndarray) -> np.ndarray:
    """For each row the bits set in over half of ``h[of[d]:of[d + 1]]``; none where there are no hashes."""
    rows = len(of) - 1
    n = np.diff(of)
    out = np.zeros(rows, dtype=_U)
    full = np.flatnonzero(n)
    if not len(full):
        return out
    # pieces of at most 255 hashes, so that a lane of 8 bits can't overflow
    pieces = -(-n[full] // 255)
    first = np.repeat(np.cumsum(pieces) - pieces, pieces)
    starts = np.repeat(of[full], pieces) + 255 * (np.arange(pieces.sum()) - first)
    heads = np.cumsum(pieces) - pieces
    octets = h.view(np.uint8).reshape(-1, 8)
    half = n[full][:, None]
    for k in range(8):
        lanes = np.add.reduceat(_SPREAD[octets[:, k]], starts).view(np.uint8).reshape(-1, 8).astype(np.int64)
        ones = np.add.reduceat(lanes, heads, axis=0)
        bits = np.packbits(2 * ones > half, axis=1, bitorder="little")[:, 0]
        out[full] |= bits.astype(_U) << _U(8 * k)
    return out


def fingerprint_column(texts: pa.Array, shingle: int = 4) -> np.ndarray:
    """Fingerprints (unsigned) of a column of texts."""
    parts = []
    for s in B.slices(texts):
        buf = B.LOWER[s.buf]
        w = B.words(buf, s.bounds, B.NON_SPACE)
        n = len(w.starts)
        if not n:
            parts.append(np.zeros(s.rows, dtype=_U))
            continue
        # all words with one space after each
        size = w.ends - w.starts
        keep = np.zeros(len(buf) + 1, dtype=bool)
        keep[: len(buf)] = B.NON_SPACE[buf]
        new_ends = np.cumsum(size + 1) - 1
        new_starts = new_ends - size
        joined = np.full(int(new_ends[-1]) + 1, 32, dtype=np.uint8)
        spots = np.ones(len(joined), dtype=bool)
        spots[new_ends] = False
        joined[spots] = buf[keep[: len(buf)]]
        count = np.diff(w.of)
        grams = np.where(count >= shingle, count - shingle + 1, np.minimum(count, 1))
        of = np.concatenate([[0], np.cumsum(grams)])
        row = np.repeat(np.arange(s.rows), grams)
        head = w.of[row] + np.arange(of[-1]) - of[row]
        tail = np.minimum(head + shingle, w.of[row + 1]) - 1
        parts.append(_majority(xxh64(joined, new_starts[head], new_ends[tail], 42), of))
    return np.concatenate(parts) if parts else np.zeros(0, dtype=_U)


def fingerprints(docs: DataFrame, carry: list[str], text: str = "text", shingle: int = 4) -> DataFrame:
    """The columns ``carry`` and ``fp``, the fingerprint as a signed long."""

    def run(texts: pa.Array) -> Iterator[list[pa.Array]]:
        yield [pa.array(fingerprint_column(texts, shingle).view(np.int64))]

    return unpacked(mapped(docs, carry, F.col(f"`{text}`").cast("string"), run, "fp long"), carry, ["fp"])


def segments(distance: int, used: int = 1) -> list[int]:
    """Bit masks of which one must differ in at most one bit: each joins ``used`` of the fewest segments that ensure it.

    With half the distance and one segments, one of them differs in at most one
    bit; with the distance and one, two of them together do.
    """
    n = distance // 2 + 1 if used == 1 else distance + 1
    edges = [64 * i // n for i in range(n + 1)]
    parts = [(1 << b) - (1 << a) for a, b in itertools.pairwise(edges)]
    return [sum(c) for c in itertools.combinations(parts, min(used, n))]


def variants(prints: DataFrame, distance: int, used: int = 1) -> DataFrame:
    """``fp`` under ``key``: each mask's bits with each single one of them wiped out.

    The number of the mask and bit is part of a key, so variants of different
    positions meet by chance only, and what meets is verified.
    """
    keys, number = [], 0
    for mask in segments(distance, used):
        for bit in range(64):
            if mask >> bit & 1:
                kept = mask & ~(1 << bit)
                wiped = F.col("fp").bitwiseAND(F.lit(kept - (1 << 64) if kept >> 63 else kept).cast("long"))
                keys.append(F.xxhash64(F.lit(number), wiped))
                number += 1
    return prints.select("fp", F.explode(F.array(*keys)).alias("key"))


def _roots(n: int, a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """The smallest node that each of ``n`` nodes reaches over the links a-b."""
    root = np.arange(n)
    while True:
        ra, rb = root[a], root[b]
        low = np.minimum(ra, rb)
        apart = ra != rb
        if not apart.any():
            return root
        a, b, ra, rb, low = a[apart], b[apart], ra[apart], rb[apart], low[apart]
        np.minimum.at(root, np.maximum(ra, rb), low)
        while True:
            up = root[root]
            if np.array_equal(up, root):
                break
            root = up


def _forest(fp: np.ndarray, distance: int) -> tuple[np.ndarray, np.ndarray]:
    """Links that span the components of one large bucket, by growing one component at a time.

    Every member is compared once with those that no component has taken yet.
    """
    todo, froms, tos = np.arange(len(fp)), [], []
    while len(todo) > 1:
        frontier, todo = [todo[0]], todo[1:]
        while frontier and len(todo):
            i = frontier.pop()
            near = np.bitwise_count(fp[todo] ^ fp[i]) <= distance
            if near.any():
                new = todo[near]
                froms.append(np.full(len(new), i))
                tos.append(new)
                frontier.extend(new.tolist())
                todo = todo[~near]
    return (np.concatenate(froms), np.concatenate(tos)) if froms else (np.empty(0, int), np.empty(0, int))


def _links(key: np.ndarray, fp: np.ndarray, distance: int, small: int = 16) -> tuple[np.ndarray, np.ndarray]:
    """Verified links (indices) inside equal keys of sorted ``key``."""
    n = len(key)
    edges = np.flatnonzero(np.concatenate([[True], key[1:] != key[:-1], [True]]))
    size = np.diff(edges)
    froms, tos = [], []
    big = np.flatnonzero(size > small)
    inside = np.repeat(size, size) <= small
    for d in range(1, small):
        i = np.flatnonzero((key[d:] == key[:-d]) & inside[d:]) if d < n else np.empty(0, int)
        if not len(i):
            break
        i = i[np.bitwise_count(fp[i] ^ fp[i + d]) <= distance]
        froms.append(i)
        tos.append(i + d)
    for g in big:
        a, b = _forest(fp[edges[g] : edges[g + 1]], distance)
        froms.append(a + edges[g])
        tos.append(b + edges[g])
    return (np.concatenate(froms), np.concatenate(tos)) if froms else (np.empty(0, int), np.empty(0, int))


#: With more fingerprints than this, keys hold two segments, so that buckets stay small; the links are the same.
DENSE = 1 << 26


def links(prints: DataFrame, distance: int = 4, used: int = 1, chunk: int = 1 << 20) -> DataFrame:
    """Verified links ``a, b`` between distinct fingerprints whose components are those of all links.

    Rows arrive sorted by key; a chunk ends at the end of a key. Inside a chunk
    links shrink to stars around the smallest fingerprint of each local component.
    """
    index = variants(prints, distance, used).repartition("key").sortWithinPartitions("key")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        keys, fps, held = [], [], 0

        def found(key: np.ndarray, fp: np.ndarray) -> pa.RecordBatch:
            a, b = _links(key, fp.view(_U), distance)
            nodes, at = np.unique(np.concatenate([fp[a], fp[b]]), return_inverse=True)
            root = _roots(len(nodes), at[: len(a)], at[len(a) :])
            leaf = np.flatnonzero(root != np.arange(len(nodes)))
            return pa.RecordBatch.from_arrays([pa.array(nodes[root[leaf]]), pa.array(nodes[leaf])], names=["a", "b"])

        for batch in batches:
            fps.append(batch.column(0).to_numpy())
            keys.append(batch.column(1).to_numpy())
            held += len(fps[-1])
            if held >= chunk and keys[-1][0] != keys[-1][-1]:
                key, fp = np.concatenate(keys), np.concatenate(fps)
                end = int(np.searchsorted(key, key[-1], "left"))
                if end:
                    yield found(key[:end], fp[:end])
                    keys, fps, held = [key[end:]], [fp[end:]], len(key) - end
        if held:
            yield found(np.concatenate(keys), np.concatenate(fps))

    return index.mapInArrow(run, "a long, b long")


def near_duplicates(docs: DataFrame, doc_id: str = "doc_id", text: str = "text", shingle: int = 4, distance: int = 4, also: list[str] | None = None) -> DataFrame:
    """``doc_id, fp, component_id`` (and ``also``) for every row."""
    base = docs.withColumn("__id", F.col(doc_id).cast("long"))
    marked = stored(fingerprints(base, ["__id", *(also or [])], text, shingle), "fingerprints")
    nodes = stored(marked.groupBy("fp").agg(F.min("__id").alias("least")), "distinct-fingerprints")
    used = 1 if nodes.count() <= DENSE else 2
    pairs = stored(links(nodes.select("fp"), distance, used).distinct(), "links")
    named = smallest_reachable(nodes.select(F.col("fp").alias("node"), F.col("least").alias("name")), pairs)
    return marked.join(named.select(F.col("node").alias("fp"), F.col("name").alias("component_id")), "fp").withColumnRenamed("__id", doc_id)


def keep_one(docs: DataFrame, doc_id: str = "doc_id", text: str = "text", shingle: int = 4, distance: int = 4) -> DataFrame:
    """One row of each component, with all columns: the one with the smallest id (of ties, the first row)."""
    rows = numbered(docs)
    found = near_duplicates(rows, doc_id, text, shingle, distance, also=[MARK])
    first = found.groupBy("component_id").agg(F.min(F.struct(F.col(doc_id).isNull().alias("none"), F.col(doc_id).alias("id"), F.col(MARK).alias("row"))).alias("first"))
    return rows.join(cut(first.select(F.col("first.row").alias(MARK))), MARK, "left_semi").drop(MARK)
