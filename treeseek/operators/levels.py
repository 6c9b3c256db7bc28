"""Most specific covering subtrees, found level by level over whole batches of documents.

A document's lists move once, a row for each node; a batch of documents in
document order is a matrix of nodes by keywords for each depth, deepest first.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..params import Params

#: Entries of lists that are worked on at once (whole documents, so a batch may hold more).
BATCH = 400_000
#: Stands for a null id.
NONE = np.iinfo("int64").min
SHAPE = pa.schema([("qid", pa.string()), ("doc_id", pa.int64()), ("node", pa.list_(pa.int64())), ("score", pa.float64())])


def evaluate(rows: DataFrame, queries: dict[str, list[str]], keywords: list[str], p: Params, own: str, k: int | None = None) -> DataFrame:
    """``qid, doc_id, node, score`` from ``doc_id, dewey, list`` with places in ``keywords``.

    ``own``: whether several scores of one node and keyword are added or the
    larger counts. With ``k`` a batch gives only the rows that may be among a
    query's first k by rounded score, document and Dewey order.
    """
    at = {w: i for i, w in enumerate(keywords)}
    plans = [(q, [at[w] for w in words]) for q, words in queries.items()]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for table in _whole_documents(batches):
            yield from _results(table, plans, len(keywords), p, own, k)

    dealt = rows.where("dewey is not null and size(list) > 0").repartition("doc_id").sortWithinPartitions("doc_id", "dewey")
    return dealt.mapInArrow(run, "qid string, doc_id long, node array<long>, score double")


def _whole_documents(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.Table]:
    """Tables of some batches, cut between documents."""
    held: list[pa.Table] = []
    size = 0
    for batch in batches:
        if not batch.num_rows:
            continue
        held.append(pa.Table.from_batches([batch]))
        size += len(batch.column(2).flatten())
        if size < BATCH:
            continue
        doc = _ids(batch.column(0))
        last = int(np.flatnonzero(doc != doc[-1])[-1]) + 1 if (doc != doc[-1]).any() else 0
        if last:
            tail = held[-1].slice(last)
            yield pa.concat_tables([*held[:-1], held[-1].slice(0, last)])
            held, size = [tail], 0
        elif len(held) > 1 and _ids(held[-2].column(0).combine_chunks())[-1] != doc[0]:
            yield pa.concat_tables(held[:-1])
            held, size = held[-1:], 0
    if held:
        yield pa.concat_tables(held)


def _ids(column: pa.Array | pa.ChunkedArray) -> np.ndarray:
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    return (column.fill_null(NONE) if column.null_count else column).to_numpy(zero_copy_only=False)


def _results(table: pa.Table, plans: list[tuple[str, list[int]]], n_keywords: int, p: Params, own: str, k: int | None) -> Iterator[pa.RecordBatch]:
    doc, dewey, lists = _ids(table.column(0)), table.column(1).combine_chunks(), table.column(2).combine_chunks()
    n, size = len(doc), np.diff(dewey.offsets.to_numpy())
    depth = int(size.max(initial=0))
    path = np.full((n, depth), NONE, dtype="int64")
    path[np.arange(depth)[None, :] < size[:, None]] = _ids(dewey.flatten())
    entries = lists.flatten()
    row, key, score = np.repeat(np.arange(n), np.diff(lists.offsets.to_numpy())), entries.field("k").to_numpy(), entries.field("s").to_numpy()
    # how many leading ordinals a row shares with the row before it
    shared = np.zeros(n, dtype="int64")
    if n > 1:
        same = np.cumprod((path[1:] == path[:-1]) & (np.arange(depth)[None, :] < np.minimum(size[1:], size[:-1])[:, None]), axis=1).sum(axis=1)
        shared[1:] = np.where(doc[1:] == doc[:-1], same, 0)
    add_up = p.node_agg == "sum"
    # starts[d]: the first row of each node at depth d, rows below it following without a gap
    starts = [np.flatnonzero((size >= d) & (shared < d)) for d in range(depth + 1)]
    found: dict[str, list[tuple[np.ndarray, int, np.ndarray]]] = {}
    scores, below = None, None  # of the depth below: (nodes, keywords) with nan where absent, and (nodes, queries)
    for d in range(depth, 0, -1):
        first = starts[d]
        here = np.full((len(first), n_keywords), np.nan)
        mine = size[row] == d
        if mine.any():
            node = np.searchsorted(first, row[mine], "right") - 1
            cell, value = node * n_keywords + key[mine], score[mine]
            flat = here.ravel()
            if own == "sum":
                flat[cell] = 0.0
                np.add.at(flat, cell, value)
            else:
                np.fmax.at(flat, cell, value)
        under = np.zeros((len(first), len(plans)), dtype=bool)
        if scores is not None and len(scores):
            parent = np.searchsorted(first, starts[d + 1], "right") - 1
            begin = np.flatnonzero(np.r_[True, np.diff(parent) > 0])
            at, lifted = parent[begin], p.delta_doc * scores
            if add_up:
                total, some = np.add.reduceat(np.nan_to_num(lifted), begin, axis=0), np.logical_or.reduceat(~np.isnan(lifted), begin, axis=0)
                up = np.where(some, total, np.nan)
                here[at] = np.where(np.isnan(here[at]), up, np.where(some, here[at] + total, here[at]))
            else:
                here[at] = np.fmax(here[at], np.fmax.reduceat(lifted, begin, axis=0))
            under[at] = np.logical_or.reduceat(below, begin, axis=0)
        below = under.copy()
        held = ~np.isnan(here)
        for i, (q, places) in enumerate(plans):
            full = held[:, places].all(axis=1)
            hit = np.flatnonzero(full & ~under[:, i])
            below[:, i] |= full
            if len(hit):
                parts = here[np.ix_(hit, places)]
                one = parts[:, 0].copy()
                for j in range(1, len(places)):
                    one = one + parts[:, j] if p.query_agg == "sum" else np.minimum(one, parts[:, j]) if p.query_agg == "min" else one * parts[:, j]
                found.setdefault(q, []).append((first[hit], d, one))
        scores = here
    for q, parts in found.items():
        start, level, value = np.concatenate([s for s, _, _ in parts]), np.concatenate([np.full(len(s), d) for s, d, _ in parts]), np.concatenate([v for _, _, v in parts])
        if k is not None and len(start) > k:
            keep = _first(start, level, value, k)
            start, level, value = start[keep], level[keep], value[keep]
        within = np.arange(depth)[None, :] < level[:, None]
        flat = path[start][within]
        nodes = pa.ListArray.from_arrays(pa.array(np.r_[0, np.cumsum(level)].astype("int32")), _array(flat))
        yield pa.RecordBatch.from_arrays([pa.array([q] * len(start), pa.string()), _array(doc[start]), nodes, pa.array(value)], schema=SHAPE)


def _array(ids: np.ndarray) -> pa.Array:
    return pa.array(ids, pa.int64(), mask=ids == NONE)


def _first(start: np.ndarray, level: np.ndarray, value: np.ndarray, k: int) -> np.ndarray:
    """Places of the rows that may be among the first k: of equal scores the first k in document order, and scores that may round to the k-th one's."""
    order = np.lexsort((level, start, -value))
    ranked = value[order]
    nth = np.arange(len(order)) - np.searchsorted(-ranked, -ranked, "left")
    order = order[nth < k]
    return order[value[order] >= value[order[k - 1]] - 1.1e-6] if len(order) > k else order
