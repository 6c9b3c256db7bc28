"""Relevance of units (nodes or concepts) to keywords."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Observation
from pyspark.sql import functions as F

from ..cluster import cut
from ..params import Params
from .text import held_tf


def bm25(tf: Column, df: Column, n: Column, length: Column, average: Column, k1: float = 1.2, b: float = 0.75) -> Column:
    idf = F.log(1 + (n - df + 0.5) / (df + 0.5))
    return idf * tf * (k1 + 1) / (tf + k1 * (1 - b + b * length / average))


def tfidf(tf: Column, df: Column, n: Column) -> Column:
    return (1 + F.log(tf)) * F.log(1 + n / df)


def keyword_counts(units: DataFrame, ids: list[str], keywords: dict[str, list[str]]) -> DataFrame:
    """``ids, keyword, tf, length`` of the units (with ``tokens``) that hold a keyword: one narrow pass."""
    entry = lambda k, words: F.struct(F.lit(k).alias("keyword"), F.array(*map(F.lit, words)).alias("words"))
    by_first: dict[str, list[Column]] = {}
    for k, words in keywords.items():
        if words:
            by_first.setdefault(words[0], []).append(entry(k, words))
    # only keywords whose first word a unit holds are looked for in it
    table = F.create_map(*[c for w, own in sorted(by_first.items()) for c in (F.lit(w), F.array(*own))])
    held = F.array_intersect("tokens", F.array(*[F.lit(w) for w in sorted(by_first)]))
    some = units.select(*ids, "tokens", held.alias("held")).where(F.size("held") > 0)
    found = some.select(*ids, "tokens", F.explode(F.flatten(F.transform("held", lambda w: F.element_at(table, w)))).alias("x"))
    tf = held_tf(F.col("tokens"), F.col("x.words"), max(map(len, keywords.values())))
    return found.select(*ids, F.col("x.keyword").alias("keyword"), tf.cast("long").alias("tf"), F.size("tokens").cast("long").alias("length")).where("tf > 0")


def all_counts(units: DataFrame, ids: list[str]) -> DataFrame:
    """``ids, keyword, tf, length`` for every word of every unit (the full-text index)."""
    words = units.select(*ids, F.size("tokens").cast("long").alias("length"), F.explode("tokens").alias("keyword"))
    return words.groupBy(*ids, "keyword", "length").agg(F.count("*").alias("tf")).select(*ids, "keyword", "tf", "length")


def counted(units: DataFrame, ids: list[str], keywords: dict[str, list[str]] | None) -> tuple[DataFrame, int, float]:
    """Counts, the number of units and their mean length, from one pass over the units.

    The size of the collection is observed while the counts are written; what
    follows reads the counts and never the units again.
    """
    seen = Observation()
    watched = units.observe(seen, F.count(F.lit(1)).alias("n"), F.sum(F.size("tokens").cast("long")).alias("words"))
    counts = cut(all_counts(watched, ids) if keywords is None else keyword_counts(watched, ids, keywords))
    n, words = seen.get["n"], seen.get["words"] or 0
    return counts, n, words / n if n else 1.0


def scores(units: DataFrame, ids: list[str], keywords: dict[str, list[str]] | None, p: Params) -> DataFrame:
    """``ids, keyword, irs`` normalised to 0..1. Frequencies are aggregated, never windowed, so a hot keyword is no hot task."""
    counts, n, average = counted(units, ids, keywords)
    small = F.broadcast if keywords is not None else lambda x: x  # a row for each given keyword: counts are joined where they lie
    df = small(counts.groupBy("keyword").agg(F.count("*").alias("df")))
    raw = bm25(F.col("tf"), F.col("df"), F.lit(n), F.col("length"), F.lit(average or 1.0), p.k1, p.b) if p.ir == "bm25" else tfidf(F.col("tf"), F.col("df"), F.lit(n))
    weighed = counts.join(df, "keyword").select(*ids, "keyword", raw.alias("raw"))
    return normalise(weighed, p.norm, keywords is not None).select(*ids, "keyword", "irs")


def normalise(raw: DataFrame, mode: str, few: bool = False) -> DataFrame:
    """``irs``: raw by the keyword's maximum, by the overall maximum, or by x / (1 + x); with ``few`` keywords their maxima are broadcast."""
    if mode == "bound":
        return raw.withColumn("irs", F.col("raw") / (1 + F.col("raw")))
    if mode == "max_global":
        top = raw.agg(F.max("raw")).first()[0]
        return raw.withColumn("irs", F.col("raw") / F.lit(top or 1.0))
    top = raw.groupBy("keyword").agg(F.max("raw").alias("top"))
    return raw.join(F.broadcast(top) if few else top, "keyword").withColumn("irs", F.col("raw") / F.col("top"))
