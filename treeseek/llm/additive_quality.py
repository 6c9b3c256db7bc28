"""Quality classifier: a generalised additive model with pairwise interactions.

Each text becomes a row of measures of its form (never of its label, language,
source or id). The model is a sum of lookup tables, one for each measure and
one for each chosen pair of measures. Tables are learned by cyclic boosting:
round after round, each measure in turn gets a shallow tree on the current
residuals, whose leaf values are added to its table. Scoring adds the entries
of a row's bins.

Defined results: null text is empty; an empty text has all measures zero and
gets a score like any other; labels of ids that are not in the documents and
null labels are ignored; several labels of one id count as their mean; with no
usable label every score is 0.5. At most ``most_rows`` labelled rows are
learned from: those of the smallest id hashes.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from . import bytewords as B
from .cluster import stored
from .rows import MARK, mapped, numbered, unpacked

MEASURES = [
    "log_words", "word_bytes", "upper", "digits", "marks", "mark_ends", "repeats", "distinct", "top_word",
    "markless_letters", "words_per_line", "repeated_lines", "one_byte", "long_words", "non_ascii",
]

_UPPER = np.zeros(256, dtype=bool)
_UPPER[65:91] = True
_DIGIT = np.zeros(256, dtype=bool)
_DIGIT[48:58] = True
_LETTER = np.zeros(256, dtype=bool)
_LETTER[65:91] = _LETTER[97:123] = _LETTER[128:] = True
_MARK = B.NON_SPACE & ~_DIGIT & ~_LETTER
_SENTENCE = np.zeros(256, dtype=bool)
_SENTENCE[[ord(c) for c in ".,;:?'\")-"]] = True
_NON_LINE = np.ones(256, dtype=bool)
_NON_LINE[[10, 13]] = False


def _per_row(flags: np.ndarray, bounds: np.ndarray) -> np.ndarray:
    """Sum of flags in each row."""
    sums = np.concatenate([[0], np.cumsum(flags, dtype=np.int64)])
    return (sums[bounds[1:]] - sums[bounds[:-1]]).astype(np.float64)


def _run_counts(h: np.ndarray, of: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """For each row the number of different hashes, and the count of the most frequent one."""
    rows = len(of) - 1
    row = np.repeat(np.arange(rows), np.diff(of))
    if not len(h):
        return np.zeros(rows), np.zeros(rows)
    order = np.lexsort((h, row))
    hs, rs = h[order], row[order]
    heads = np.flatnonzero(np.concatenate([[True], (hs[1:] != hs[:-1]) | (rs[1:] != rs[:-1])]))
    count = np.diff(np.concatenate([heads, [len(hs)]]))
    most = np.zeros(rows)
    np.maximum.at(most, rs[heads], count)
    return np.bincount(rs[heads], minlength=rows).astype(np.float64), most


def measure(texts: pa.Array) -> np.ndarray:
    """Rows of :data:`MEASURES`."""
    parts = []
    for s in B.slices(texts):
        buf, of = s.buf, s.bounds
        w = B.words(buf, of, B.NON_SPACE)
        size = w.ends - w.starts
        n = np.diff(w.of).astype(np.float64)
        some = np.maximum(n, 1)
        letters, marks = _per_row(_LETTER[buf], of), _per_row(_MARK[buf], of)
        visible = np.maximum(_per_row(B.NON_SPACE[buf], of), 1)
        h = B.word_hashes(buf, w)
        same = np.zeros(len(h), dtype=bool)
        same[1:] = h[1:] == h[:-1]
        heads = w.of[:-1][n > 0]
        same[heads] = False
        distinct, top = _run_counts(h, w.of)
        last = buf[w.ends - 1]
        lines = B.words(buf, of, _NON_LINE)
        n_lines = np.diff(lines.of).astype(np.float64)
        kinds, _ = _run_counts(B.word_hashes(buf, lines), lines.of)
        has_letter = np.concatenate([[0], np.cumsum(_LETTER[buf], dtype=np.int64)])
        parts.append(
            np.stack(
                [
                    np.log1p(n),
                    _per_row(size, w.of) / some,
                    _per_row(_UPPER[buf], of) / np.maximum(letters, 1),
                    _per_row(_DIGIT[buf], of) / visible,
                    marks / visible,
                    _per_row(_MARK[last] & ~_SENTENCE[last], w.of) / some,
                    _per_row(same, w.of) / some,
                    distinct / np.maximum(n, 1) ** 0.8,
                    top / some,
                    _per_row(has_letter[w.ends] == has_letter[w.starts], w.of) / some,
                    n / np.maximum(n_lines, 1),
                    1 - kinds / np.maximum(n_lines, 1),
                    _per_row(size == 1, w.of) / some,
                    _per_row(size > 20, w.of) / some,
                    _per_row(buf > 127, of) / visible,
                ],
                axis=1,
            )
        )
        parts[-1][n == 0] = 0
    return np.concatenate(parts) if parts else np.zeros((0, len(MEASURES)))


@dataclass
class Model:
    """``cuts``: bin edges of each measure; ``tables``, ``pairs``: what its bins, and pairs of bins, add to the log-odds."""

    base: float
    cuts: list[np.ndarray]
    tables: list[np.ndarray]
    pairs: dict[tuple[int, int], np.ndarray]

    def bins(self, x: np.ndarray) -> list[np.ndarray]:
        return [np.searchsorted(c, x[:, f], "right") for f, c in enumerate(self.cuts)]

    def score(self, x: np.ndarray) -> np.ndarray:
        at = self.bins(x)
        odds = np.full(len(x), self.base)
        for f, table in enumerate(self.tables):
            odds += table[at[f]]
        for (f, g), table in self.pairs.items():
            odds += table[at[f], at[g]]
        return 1 / (1 + np.exp(-np.clip(odds, -30, 30)))


def _best_cut(g: np.ndarray, h: np.ndarray, ridge: float) -> tuple[float, int]:
    """The gain and place of the best cut of a line of bins with gradient and curvature sums."""
    a, b = np.cumsum(g)[:-1], np.cumsum(h)[:-1]
    if not len(a):
        return 0.0, 0
    gain = a**2 / (b + ridge) + (g.sum() - a) ** 2 / (h.sum() - b + ridge) - g.sum() ** 2 / (h.sum() + ridge)
    at = int(np.argmax(gain))
    return float(gain[at]), at + 1


def _tree(g: np.ndarray, h: np.ndarray, leaves: int, ridge: float) -> np.ndarray:
    """Leaf values of a tree over one measure's bins with at most ``leaves`` leaves."""
    spans = [(0, len(g))]
    while len(spans) < leaves:
        options = [(_best_cut(g[a:b], h[a:b], ridge), i) for i, (a, b) in enumerate(spans)]
        (gain, at), i = max(options)
        if gain <= 1e-9:
            break
        a, b = spans.pop(i)
        spans += [(a, a + at), (a + at, b)]
    out = np.zeros(len(g))
    for a, b in spans:
        out[a:b] = g[a:b].sum() / (h[a:b].sum() + ridge)
    return out


def _pair_tree(g: np.ndarray, h: np.ndarray, ridge: float) -> tuple[np.ndarray, float]:
    """Leaf values and gain of the best tree that cuts one measure, then the other on each side."""
    best, gain = np.zeros_like(g), 0.0
    for flip in (False, True):
        a, b = (g.T, h.T) if flip else (g, h)
        ca, cb = np.cumsum(a, axis=0), np.cumsum(b, axis=0)
        for cut in range(1, len(a)):
            out, total = np.zeros_like(a), 0.0
            for rows, gs, hs in ((slice(0, cut), ca[cut - 1], cb[cut - 1]), (slice(cut, None), ca[-1] - ca[cut - 1], cb[-1] - cb[cut - 1])):
                won, at = _best_cut(gs, hs, ridge)
                total += won + gs.sum() ** 2 / (hs.sum() + ridge)
                for cols in (slice(0, at), slice(at, None)):
                    out[rows, cols] = gs[cols].sum() / (hs[cols].sum() + ridge)
            if total > gain:
                best, gain = out.T if flip else out, total
    return best, gain - g.sum() ** 2 / (h.sum() + ridge)


def fit(x: np.ndarray, y: np.ndarray, bins: int = 24, rounds: int = 150, pair_rounds: int = 40, n_pairs: int = 4, rate: float = 0.15, leaves: int = 3, ridge: float = 2.0) -> Model:
    """Learn tables from measures ``x`` and labels ``y`` in 0..1."""
    mean = float(np.clip(y.mean(), 0.01, 0.99))
    cuts = [np.unique(np.quantile(x[:, f], np.linspace(0, 1, bins + 1)[1:-1], method="higher")) for f in range(x.shape[1])]
    model = Model(float(np.log(mean / (1 - mean))), cuts, [np.zeros(len(c) + 1) for c in cuts], {})
    at = model.bins(x)
    odds = np.full(len(x), model.base)

    def slopes() -> tuple[np.ndarray, np.ndarray]:
        p = 1 / (1 + np.exp(-odds))
        return y - p, np.maximum(p * (1 - p), 1e-6)

    for _ in range(rounds):
        for f in range(x.shape[1]):
            g, h = slopes()
            n = len(model.tables[f])
            step = rate * _tree(np.bincount(at[f], g, n), np.bincount(at[f], h, n), leaves, ridge)
            model.tables[f] += step
            odds += step[at[f]]

    def grid(f: int, k: int, v: np.ndarray) -> np.ndarray:
        rows, cols = len(model.tables[f]), len(model.tables[k])
        return np.bincount(at[f] * cols + at[k], v, rows * cols).reshape(rows, cols)

    g, h = slopes()
    gains = sorted(((_pair_tree(grid(f, k, g), grid(f, k, h), ridge)[1], f, k) for f in range(x.shape[1]) for k in range(f)), reverse=True)
    chosen = [(f, k) for gain, f, k in gains[:n_pairs] if gain > 0]
    model.pairs = {(f, k): np.zeros((len(model.tables[f]), len(model.tables[k]))) for f, k in chosen}
    for _ in range(pair_rounds):
        for f, k in chosen:
            g, h = slopes()
            step = rate * _pair_tree(grid(f, k, g), grid(f, k, h), ridge)[0]
            model.pairs[f, k] += step
            odds += step[at[f], at[k]]
    return model


def measured(docs: DataFrame, carry: list[str], doc_id: str = "doc_id", text: str = "text") -> DataFrame:
    """``__carry`` (the columns ``carry``), the id as ``__id`` and the array ``__measures`` for every row."""

    def run(texts: pa.Array) -> Iterator[list[pa.Array]]:
        x = measure(texts)
        yield [pa.ListArray.from_arrays(pa.array(np.arange(len(x) + 1) * x.shape[1], pa.int32()), pa.array(x.ravel()))]

    own = docs.withColumn("__id", F.col(f"`{doc_id}`"))
    rows = mapped(own, [*carry, "__id"], F.col(f"`{text}`").cast("string"), run, "__measures array<double>")
    return rows.select("__carry", F.col("__carry.__id").alias("__id"), "__measures")


def held_out(doc_id: Column) -> Column:
    """Rows that are never learned from: crc32 of the id as text, modulo 4, is 2."""
    return F.coalesce(F.pmod(F.crc32(F.encode(doc_id.cast("string"), "UTF-8")), F.lit(4)) == 2, F.lit(False))


def learn(rows: DataFrame, labels: DataFrame, label: str = "quality", doc_id: str = "doc_id", most_rows: int = 40_000, **how) -> Model | None:
    """A model from ``rows(__id, __measures)`` whose ids have labels and aren't held out; None without labels."""
    usable = labels.where(F.col(label).isNotNull() & F.col(doc_id).isNotNull() & ~held_out(F.col(doc_id))).groupBy(F.col(doc_id).alias("__id")).agg(F.avg(label).alias("__y"))
    known = rows.select("__id", "__measures").join(usable, "__id").select("__id", "__measures", "__y", F.xxhash64("__id").alias("__h"), F.xxhash64("__measures").alias("__m"))
    sample = known.orderBy("__h", "__id", "__m").limit(most_rows).select("__measures", "__y").toPandas()
    if not len(sample):
        return None
    return fit(np.stack(sample["__measures"].to_numpy()), sample["__y"].to_numpy(dtype=np.float64), **how)


def scored(rows: DataFrame, model: Model | None) -> DataFrame:
    """``__carry, score`` of measured rows."""
    sent = rows.sparkSession.sparkContext.broadcast(model)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            x = batch.column(1).flatten().to_numpy().reshape(len(batch), -1) if len(batch) else np.zeros((0, len(MEASURES)))
            score = np.full(len(batch), 0.5) if sent.value is None else sent.value.score(x)
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(score)], names=["__carry", "score"])

    return rows.select("__carry", "__measures").mapInArrow(run, f"__carry {rows.schema['__carry'].dataType.simpleString()}, score double")


def classify(docs: DataFrame, labels: DataFrame, carry: list[str], doc_id: str = "doc_id", text: str = "text", threshold: float = 0.7, **how) -> DataFrame:
    """``carry, score, predicted`` for every row."""
    rows = stored(measured(docs, carry, doc_id, text), "measures")
    found = scored(rows, learn(rows, labels, doc_id=doc_id, **how)).withColumn("predicted", (F.col("score") >= threshold).cast("int"))
    return unpacked(found, carry, ["score", "predicted"])


def keep_good(docs: DataFrame, labels: DataFrame, doc_id: str = "doc_id", text: str = "text", threshold: float = 0.7, **how) -> DataFrame:
    """The rows of ``docs`` that the model doesn't reject, with all their columns."""
    rows = numbered(docs)
    good = classify(rows, labels, [MARK], doc_id, text, threshold, **how).where("predicted = 1")
    return rows.join(good.select(MARK), MARK, "left_semi").drop(MARK)
