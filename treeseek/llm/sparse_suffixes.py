"""Repeated passages by sparse suffix arrays.

Only suffixes that start at a minimiser (the least hash among ``least_words -
anchor + 1`` neighbouring runs of ``anchor`` words) are kept, so two documents
that share a passage of ``least_words`` words keep a suffix at the same place in
it. The kept suffixes are sorted by their first ``anchor`` words over all
executors and each is compared with its neighbours; runs that cross from one
sorted part to the next are settled from the parts' end rows. Where neighbours
agree, the match is extended left and right: every run of ``least_words`` words
around the anchor is looked up among those of the other candidates, and
neighbouring runs found in another document are joined to the longest spans
that have the same original. Spans of different originals may overlap.

Words are lower-cased (A-Z) and split at white space. Defined results: null
and empty texts and texts of fewer than ``least_words`` words repeat nothing.
Texts with equal words are one group whose first row stands for all in the
search: the others are a single span each, that points to the first row, and
all words of the first row are in spans (its copies repeat them), with the
originals that they have in any row. A passage that repeats only inside one document
is a repeat where ``inside`` is set, and its original is then its first place in
the first row that holds it; otherwise the first row is its original. An empty table gives no rows; extra columns are ignored.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from . import bytewords as B
from .cluster import stored
from .rows import MARK, numbered

_U = np.uint64


def _scan(texts: pa.Array) -> Iterator[tuple[B.Slice, B.Words, np.ndarray]]:
    for s in B.slices(texts):
        buf = B.LOWER[s.buf]
        w = B.words(buf, s.bounds, B.NON_SPACE)
        yield s, w, B.word_hashes(buf, w)


def anchors(h: np.ndarray, of: np.ndarray, anchor: int, reach: int) -> tuple[np.ndarray, np.ndarray]:
    """Positions (in words of the slice) and hashes of the least anchors of each ``reach`` neighbours inside one row."""
    at, g = B.gram_hashes(h, of, anchor)
    if len(at) < reach:
        return at[:0], g[:0]
    # the least of each block's end and of the next block's start cover every run of ``reach`` neighbours
    n = len(g)
    blocks = -(-n // reach)
    padded = np.full(blocks * reach, np.iinfo(_U).max, dtype=_U)
    padded[:n] = g
    grid = padded.reshape(blocks, reach)
    head = np.minimum.accumulate(grid, axis=1).ravel()
    tail = np.minimum.accumulate(grid[:, ::-1], axis=1)[:, ::-1].ravel()
    least = np.minimum(tail[: n - reach + 1], head[reach - 1 : n])
    whole = at[reach - 1 :] - at[: n - reach + 1] == reach - 1
    whole &= np.searchsorted(of, at[: n - reach + 1], "right") == np.searchsorted(of, at[reach - 1 :], "right")
    # a position is an anchor when it is the least of some run that holds it: the least of the runs that start in the ``reach`` places up to it
    low = np.where(whole, least, _U(0))
    chosen = np.zeros(n, dtype=bool)
    for back in range(reach):
        m = len(low)
        hit = (g[back : back + m] == low) & whole
        chosen[back : back + m] |= hit
    return at[chosen], g[chosen]


def _documents(docs: DataFrame, doc_id: str, text: str, least_words: int, anchor: int) -> DataFrame:
    """``row_no, doc_id, n_words, d1, d2`` (of all words), the anchors' hashes and those the row has ``again``, for texts that are long enough."""
    reach = least_words - anchor + 1

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for s, w, h in _scan(batch.column(2)):
                n = np.diff(w.of)
                rows = np.flatnonzero(n >= least_words)
                if not len(rows):
                    continue
                at, g = anchors(h, w.of, anchor, reach)
                owner = np.searchsorted(w.of, at, "right") - 1
                pairs, times = np.unique(np.rec.fromarrays([owner, g]), return_counts=True)
                lists, again = _lists(pairs, s.rows), _lists(pairs[times > 1], s.rows)
                d1, d2 = (np.add.reduceat(np.concatenate([v, np.zeros(1, dtype=_U)]), w.of[:-1]) for v in _digests(h, w.of))
                own = batch.slice(s.first, s.rows)
                take = pa.array(rows)
                yield pa.RecordBatch.from_arrays(
                    [own.column(0).take(take), own.column(1).take(take), pa.array(n[rows], pa.int64()), pa.array(d1[rows].view(np.int64)), pa.array(d2[rows].view(np.int64)), lists.take(take), again.take(take)],
                    names=["row_no", "doc_id", "n_words", "d1", "d2", "anchors", "again"],
                )

    rows = docs.select(F.col(MARK).alias("row_no"), F.col(doc_id).cast("long").alias("doc_id"), F.col(text).cast("string").alias("__text"))
    return rows.mapInArrow(run, "row_no long, doc_id long, n_words long, d1 long, d2 long, anchors array<long>, again array<long>")


def _lists(pairs: np.ndarray, rows: int) -> pa.ListArray:
    """The hashes of sorted (row, hash) pairs as one list for each row."""
    bounds = np.searchsorted(pairs["f0"], np.arange(rows + 1))
    return pa.ListArray.from_arrays(pa.array(bounds, pa.int32()), pa.array(np.ascontiguousarray(pairs["f1"]).view(np.int64)))


def _digests(h: np.ndarray, of: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Two values for each word that sum to two independent hashes of its row's word sequence."""
    place = (np.arange(len(h)) - np.repeat(of[:-1], np.diff(of))).astype(_U)
    return B.mix(h + B.mix(place + _U(1)) * _U(3)), B.mix((h ^ _U(0x5851F42D4C957F2D)) * _U(0xDA942042E4DD58B5) + B.mix(place + _U(77)))


def neighbours(suffixes: DataFrame) -> DataFrame:
    """``row_no, h`` of the suffixes whose hash another row has, too: one sort over all executors."""
    parts = suffixes.repartitionByRange("h", "row_no").sortWithinPartitions("h", "row_no")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        # a batch's last row waits for the next batch; what is left alone at either end of the part stays open
        h, row, first, before = np.empty(0, np.int64), np.empty(0, np.int64), True, None

        def out(n: int, final: bool) -> pa.RecordBatch:
            up = np.zeros(len(h), dtype=bool)
            up[1:] = h[1:] == h[:-1]
            if before is not None and len(h):
                up[0] = h[0] == before
            down = np.zeros(len(h), dtype=bool)
            down[:-1] = h[1:] == h[:-1]
            edge = np.zeros(len(h), dtype=bool)
            edge[:1] |= first
            edge[-1:] |= final
            same = up | down
            keep = (same | edge)[:n]
            return pa.RecordBatch.from_arrays([pa.array(row[:n][keep]), pa.array(h[:n][keep]), pa.array(same[:n][keep]), pa.array(edge[:n][keep])], names=["row_no", "h", "sure", "edge"])

        for batch in batches:
            if not len(batch):
                continue
            h, row = np.concatenate([h, batch.column(0).to_numpy()]), np.concatenate([row, batch.column(1).to_numpy()])
            if len(h) > 1:
                yield out(len(h) - 1, False)
                before, first, h, row = h[-2], False, h[-1:], row[-1:]
        if len(h):
            yield out(len(h), True)

    found = stored(parts.mapInArrow(run, "row_no long, h long, sure boolean, edge boolean"), "neighbours")
    crossing = found.where("edge").groupBy("h").agg(F.count("*").alias("n")).where("n > 1").select("h")
    open_ = found.where("edge and not sure").join(crossing, "h", "left_semi")
    return found.where("sure").select("row_no", "h").unionByName(open_.select("row_no", "h"))


def _windows(docs: DataFrame, wanted: DataFrame, text: str, least_words: int, anchor: int) -> DataFrame:
    """``f, row_no, start, copied``: hashes of all runs of ``least_words`` words that hold a wanted anchor of their row."""
    reach = least_words - anchor + 1
    rows = docs.select(F.col(MARK).alias("row_no"), F.col(text).cast("string").alias("__text"))
    both = wanted.groupBy("row_no").agg(F.collect_list("h").alias("hs"), F.max("copied").alias("copied")).join(rows, "row_no").select("row_no", "hs", "__text", "copied")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for s, w, h in _scan(batch.column(2)):
                at, g = anchors(h, w.of, anchor, reach)
                owner = np.searchsorted(w.of, at, "right") - 1
                own = batch.slice(s.first, s.rows)
                lists = own.column(1)
                asked = np.rec.fromarrays([np.repeat(np.arange(s.rows), np.diff(lists.offsets.to_numpy())), lists.flatten().to_numpy().view(_U)])
                p = at[np.isin(np.rec.fromarrays([owner, g]), asked)]
                pos, f = B.gram_hashes(h, w.of, least_words)
                # a run starting at i holds an anchor at p when p - (least_words - anchor) <= i <= p
                last = np.searchsorted(p, pos + least_words - anchor, "right")
                take = last > np.searchsorted(p, pos, "left")
                pos, f = pos[take], f[take]
                row = np.searchsorted(w.of, pos, "right") - 1
                numbers, copied = own.column(0).to_numpy(), own.column(3).to_numpy(zero_copy_only=False)
                for k in range(0, len(pos), 200_000):
                    cut = slice(k, k + 200_000)
                    yield pa.RecordBatch.from_arrays([pa.array(f[cut].view(np.int64)), pa.array(numbers[row[cut]]), pa.array(pos[cut] - w.of[row[cut]], pa.int32()), pa.array(copied[row[cut]])], names=["f", "row_no", "start", "copied"])

    return both.mapInArrow(run, "f long, row_no long, start int, copied boolean")


def repeats(docs: DataFrame, doc_id: str = "doc_id", text: str = "text", least_words: int = 50, anchor: int = 24, inside: bool = False) -> DataFrame:
    """One row for each longest repeated span of each document with one original.

    ``row_no, doc_id, n_words, start, stop`` (in words), ``first_id`` (the id of the row that
    is the first to hold each of its runs of ``least_words`` words) and ``original`` (whether this row is that one;
    with ``inside``: and the span is their first place in it). ``inside``: count repeats inside one document, too.
    """
    docs = numbered(docs)
    rows = stored(_documents(docs, doc_id, text, least_words, anchor), "anchors")
    groups = stored(rows.groupBy("d1", "d2").agg(F.min(F.struct("row_no", "doc_id")).alias("first"), F.count("*").alias("copies")), "word-groups")
    leaders = rows.join(groups.select(F.col("first.row_no").alias("row_no"), (F.col("copies") > 1).alias("copied")), "row_no")
    # every run of a row that has copies is repeated, so all its anchors are wanted
    wanted = neighbours(leaders.select(F.explode("anchors").alias("h"), "row_no")).withColumn("copied", F.lit(False))
    wanted = wanted.unionByName(leaders.where("copied").select("row_no", F.explode("anchors").alias("h"), "copied"))
    if inside:
        wanted = wanted.unionByName(leaders.select("row_no", F.explode("again").alias("h"), F.lit(False).alias("copied")))
    windows = stored(_windows(docs, wanted, text, least_words, anchor), "runs")
    seen = windows.groupBy("f").agg(F.min(F.struct("row_no", "start")).alias("first"), F.max("row_no").alias("last_row"), F.count("*").alias("n"), F.max("copied").alias("copied"))
    seen = seen.where("copied or n > 1" if inside else "copied or first.row_no < last_row").select("f", F.col("first.row_no").alias("first_row"), F.col("first.start").alias("first_start"))
    # written first, so that the join deals both sides itself and a hot passage's part can be split
    own = F.col("first_row") == F.col("row_no")
    own = (own & (F.col("first_start") == F.col("start")) if inside else own).alias("original")
    hits = windows.join(stored(seen, "repeated-runs").hint("merge"), "f").select("row_no", "start", "first_row", own)
    order = Window.partitionBy("row_no").orderBy("start")
    same = (F.lag("start").over(order) == F.col("start") - 1) & (F.lag("first_row").over(order) == F.col("first_row")) & (F.lag("original").over(order) == F.col("original"))
    runs = hits.withColumn("new", F.coalesce(~same, F.lit(True)).cast("int")).withColumn("run", F.sum("new").over(order.rowsBetween(Window.unboundedPreceding, 0)))
    spans = runs.groupBy("row_no", "run").agg(F.min("start").alias("start"), (F.max("start") + least_words).alias("stop"), F.min("first_row").alias("first_row"), F.min("original").alias("original"))
    ids = rows.select("row_no", "doc_id", "n_words")
    partial = (
        spans.join(ids, "row_no")
        .join(ids.select(F.col("row_no").alias("first_row"), F.col("doc_id").alias("first_id")), "first_row")
    )
    copies = rows.join(groups.where("copies > 1"), ["d1", "d2"]).where(F.col("row_no") != F.col("first.row_no")).select(
        "row_no", "doc_id", "n_words", F.lit(0).alias("start"), F.col("n_words").cast("int").alias("stop"),
        F.col("first.doc_id").alias("first_id"), F.lit(False).alias("original"),
    )
    return partial.select(copies.columns).unionByName(copies)
