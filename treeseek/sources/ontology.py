"""Concept graphs on the given tables: ``concepts``, ``terms`` and ``edges``.

A concept's number is its class times 10**9 plus a key.
"""

from __future__ import annotations

from dataclasses import dataclass
from decimal import ROUND_HALF_UP, Decimal

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..functions.text import tokens
from .tables import Tables

TOP, KIND, TRAIT, FAMILY, TYPE, BRAND, PART, SUPPLIER, NATION, REGION, CLASS = range(1, 12)
BASE = 10**9
#: Which kinds of goods make up a class (fixed values of the catalog).
CLASSES = {"fastener": ["bolt", "ring", "rod"], "mechanism": ["gear", "gizmo", "widget"], "slab": ["anvil", "plate"]}


def concept_id(kind: int, key: Column) -> Column:
    return (F.lit(kind * BASE).cast("long") + key).cast("long")


@dataclass
class ConceptGraph:
    concepts: DataFrame
    edges: DataFrame

    @property
    def terms(self) -> DataFrame:
        return self.concepts.select("system", "concept", F.col("name").alias("term"), F.lit("en").alias("lang"))

    def units(self, stem: str = "none") -> DataFrame:
        """Concepts with the tokens of their terms, as units of the concept collection."""
        return self.terms.groupBy("system", "concept").agg(F.concat_ws(" ", F.array_sort(F.collect_list("term"))).alias("text")).withColumn("tokens", tokens(F.col("text"), stem))

    def union(self, other: ConceptGraph) -> ConceptGraph:
        return ConceptGraph(self.concepts.unionByName(other.concepts), self.edges.unionByName(other.edges))


def _ranked(names: DataFrame, kind: int) -> DataFrame:
    """Distinct names with their concept, numbered in order of the name."""
    return names.distinct().withColumn("concept", concept_id(kind, F.dense_rank().over(Window.orderBy("name"))))


def catalog(t: Tables, all_suppliers: bool = False) -> ConceptGraph:
    """Goods: parts in families, kinds, classes, traits and types; makers, suppliers and places by roles."""
    names = t.part.select("p_name").distinct().select(F.col("p_name").alias("name"), F.split("p_name", " ")[0].alias("trait"), F.split("p_name", " ")[1].alias("kind"))
    families = _ranked(names.select("name"), FAMILY).join(names, "name")
    kinds, traits = _ranked(names.select(F.col("kind").alias("name")), KIND), _ranked(names.select(F.col("trait").alias("name")), TRAIT)
    types = _ranked(t.part.select(F.lower("p_type").alias("name")), TYPE)
    brand = concept_id(BRAND, F.split("p_brand", "#")[1].cast("long"))
    classes = t.spark.createDataFrame([(CLASS * BASE + i, c, k) for i, (c, own) in enumerate(sorted(CLASSES.items()), 1) for k in own], "concept long, name string, kind string")
    named = [
        t.spark.createDataFrame([(TOP * BASE, "goods", "top")], "concept long, name string, kind string"),
        kinds.select("concept", "name", F.lit("kind").alias("kind")), traits.select("concept", "name", F.lit("trait").alias("kind")),
        families.select("concept", "name", F.lit("family").alias("kind")), types.select("concept", "name", F.lit("type").alias("kind")),
        t.part.select(brand.alias("concept"), F.col("p_brand").alias("name"), F.lit("brand").alias("kind")).distinct(),
        t.part.select(concept_id(PART, F.col("p_partkey")).alias("concept"), F.concat(F.lit("sku "), F.col("p_partkey").cast("string")).alias("name"), F.lit("part").alias("kind")),
        t.supplier.select(concept_id(SUPPLIER, F.col("s_suppkey")).alias("concept"), F.col("s_name").alias("name"), F.lit("supplier").alias("kind")),
        t.nation.select(concept_id(NATION, F.col("n_nationkey")).alias("concept"), F.col("n_name").alias("name"), F.lit("nation").alias("kind")),
        t.region.select(concept_id(REGION, F.col("r_regionkey")).alias("concept"), F.col("r_name").alias("name"), F.lit("region").alias("kind")),
        classes.select("concept", "name", F.lit("class").alias("kind")).distinct(),
    ]
    concepts = named[0]
    for other in named[1:]:
        concepts = concepts.unionByName(other)
    part = concept_id(PART, F.col("p_partkey"))
    bought = t.lineitem.groupBy("l_partkey", "l_suppkey").agg(F.sum("l_quantity").alias("q"))
    if not all_suppliers:
        bought = bought.groupBy("l_partkey").agg(F.max_by("l_suppkey", F.struct("q", -F.col("l_suppkey"))).alias("l_suppkey"))
    edge = lambda df, src, rel, dst: df.select(src.alias("src"), F.lit(rel).alias("rel"), dst.alias("dst"))
    kind_of = kinds.select(F.col("name").alias("kind"), F.col("concept").alias("k"))
    trait_of = traits.select(F.col("name").alias("trait"), F.col("concept").alias("k"))
    parts = [
        edge(t.part.join(families.select(F.col("name").alias("p_name"), "concept"), "p_name"), part, "is_a", F.col("concept")),
        edge(t.part.join(types.select(F.col("name").alias("ty"), "concept"), F.lower("p_type") == F.col("ty")), part, "is_a", F.col("concept")),
        edge(families.join(kind_of, "kind"), F.col("concept"), "is_a", F.col("k")),
        edge(families.join(trait_of, "trait"), F.col("concept"), "is_a", F.col("k")),
        edge(classes.join(kind_of, "kind"), F.col("k"), "is_a", F.col("concept")),
        edge(classes.select("concept").distinct(), F.col("concept"), "is_a", F.lit(TOP * BASE).cast("long")),
        edge(t.part, part, "made_by", brand),
        edge(bought, concept_id(PART, F.col("l_partkey")), "supplied_by", concept_id(SUPPLIER, F.col("l_suppkey"))),
        edge(t.supplier, concept_id(SUPPLIER, F.col("s_suppkey")), "based_in", concept_id(NATION, F.col("s_nationkey"))),
        edge(t.nation, concept_id(NATION, F.col("n_nationkey")), "part_of", concept_id(REGION, F.col("n_regionkey"))),
    ]
    edges = parts[0]
    for other in parts[1:]:
        edges = edges.unionByName(other)
    system = F.lit("catalog").alias("system")
    return ConceptGraph(concepts.select(system, "concept", "name", "kind"), edges.distinct().select(system, "src", "rel", "dst"))


def _fixed(t: Tables, system: str, tree: dict[str, str]) -> ConceptGraph:
    names = sorted({*tree, *tree.values()})
    number = {n: i + 1 for i, n in enumerate(names)}
    concepts = t.spark.createDataFrame([(system, number[n], n, "fixed") for n in names], "system string, concept long, name string, kind string")
    return ConceptGraph(concepts, t.spark.createDataFrame([(system, number[a], "is_a", number[b]) for a, b in tree.items()], "system string, src long, rel string, dst long"))


def event_types(t: Tables) -> ConceptGraph:
    return _fixed(t, "events", {"view": "engagement", "click": "engagement", "signup": "conversion", "purchase": "conversion", "error": "fault", "engagement": "activity", "conversion": "activity", "fault": "activity"})


def speakers(t: Tables) -> ConceptGraph:
    return _fixed(t, "speakers", {"user": "participant", "assistant": "participant", "system": "participant", "en": "language", "de": "language", "fr": "language", "es": "language"})


#: Vectors of a label that one task compares with as many others.
VECTOR_BLOCK = 4096
#: Similarities are rounded to six digits; two that differ by more than this never tie.
SIM_STEP = 1.1e-6


def _rounded(sims: np.ndarray) -> np.ndarray:
    """Six digits, halves away from zero as in SQL; values next to a half go through decimals."""
    if not len(sims):
        return sims
    scaled = np.abs(sims) * 1e6
    with np.errstate(invalid="ignore"):
        out = np.copysign(np.floor(scaled + 0.5) / 1e6, sims)
        near = np.flatnonzero((scaled < 1e21) & ((np.abs(scaled - np.floor(scaled) - 0.5) < 1e-3) | (scaled > 1e12)))
    for i in near:
        out[i] = float(Decimal(repr(float(sims[i]))).quantize(Decimal("0.000001"), ROUND_HALF_UP))
    return np.where(scaled < 1e21, out, sims)


def _dots(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """Dot products of rows side by side, summed in order of the dimensions."""
    out = np.zeros(len(a))
    with np.errstate(all="ignore"):
        for d in range(a.shape[1]):
            out += a[:, d] * b[:, d]
    return out


def _nearest(xi: np.ndarray, a: np.ndarray, yi: np.ndarray, b: np.ndarray, most: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Of each row of ``a`` the first ``most`` other rows of ``b`` by rounded similarity, then id: ``x, y, sim``.

    A matrix product finds who may be among them; only those are summed exactly.
    Of equal rows of ``b`` no more than ``most`` + 1 can count, those with the least ids.
    """
    order = np.argsort(yi, kind="stable")
    yi, b = yi[order], np.ascontiguousarray(b[order])
    _, group = np.unique(b.view(np.dtype((np.void, b.dtype.itemsize * b.shape[1]))).ravel(), return_inverse=True)
    by = np.argsort(group, kind="stable")
    starts = np.flatnonzero(np.r_[True, np.diff(group[by]) > 0])
    ids_so_far = np.cumsum(np.r_[True, np.diff(yi[by]) != 0] | np.isin(np.arange(len(by)), starts))
    nth = ids_so_far - np.repeat(ids_so_far[starts], np.diff(np.r_[starts, len(by)]))
    keep = np.sort(by[nth <= most])
    yi, b = yi[keep], b[keep]
    slack = SIM_STEP + 1e-13 * a.shape[1] * float(np.nan_to_num(np.abs(a), posinf=0).max(initial=0)) * float(np.nan_to_num(np.abs(b), posinf=0).max(initial=0))
    found: list[tuple[np.ndarray, np.ndarray, np.ndarray]] = []
    for at in range(0, len(xi), 256):
        ids, rows = xi[at : at + 256], a[at : at + 256]
        with np.errstate(all="ignore"):
            sims = rows @ b.T
        self_ = ids[:, None] == yi[None, :]
        odd = ~np.isfinite(sims)
        sims[self_ | odd] = -np.inf
        if len(yi) > most + 1:
            bound = np.partition(sims, len(yi) - most, axis=1)[:, len(yi) - most] - slack
            maybe = (sims >= bound[:, None]) | odd
        else:
            maybe = np.ones(sims.shape, bool)
        i, j = np.nonzero(maybe & ~self_)
        exact = np.concatenate([_rounded(_dots(rows[i[k : k + 200_000]], b[j[k : k + 200_000]])) for k in range(0, len(i), 200_000)] or [np.zeros(0)])
        rank = np.lexsort((yi[j], -np.where(np.isnan(exact), np.inf, exact), ~np.isnan(exact), i))
        i, j, exact = i[rank], j[rank], exact[rank]
        first = np.searchsorted(i, i, "left")
        top = np.arange(len(i)) - first < most
        found.append((ids[i[top]], yi[j[top]], exact[top]))
    return tuple(np.concatenate([f[k] for f in found]) for k in range(3))


def _compare(most: int):
    """Of two blocks of vectors of one label, each left one's nearest right ones; a missing value or another length makes a similarity null, which ranks last."""

    def split(frame: pd.DataFrame) -> dict[int, tuple[np.ndarray, np.ndarray]]:
        ids, kinds = frame["vec_id"].to_numpy(), {}
        for k, e in enumerate(frame["e"]):
            kinds.setdefault(-1 if e is None else len(e), []).append(k)
        return {n: (ids[k], np.zeros((len(k), 1)) if n < 0 else np.array([np.asarray(frame["e"].iloc[i], dtype="float64") for i in k]).reshape(len(k), n)) for n, k in kinds.items()}

    def run(left: pd.DataFrame, right: pd.DataFrame) -> pd.DataFrame:
        xs, ys, out = split(left), split(right), []
        for n, (xi, a) in xs.items():
            for m, (yi, b) in ys.items():
                if n == m > 0:
                    out.append((*_nearest(xi, a, yi, b, most), False))
                else:
                    least = np.sort(yi)
                    out += [(np.repeat(x, len(o := least[least != x][:most])), o, np.zeros(len(o)), not n == m == 0) for x in xi]
        frames = [pd.DataFrame({"x": x, "y": y, "sim": pd.arrays.FloatingArray(np.asarray(sim, dtype="float64"), np.full(len(x), null))}) for x, y, sim, null in out if len(x)]
        return pd.concat(frames, ignore_index=True) if frames else pd.DataFrame({"x": np.zeros(0, "int64"), "y": np.zeros(0, "int64"), "sim": np.zeros(0)})

    return run


def nearest(v: DataFrame, most: int) -> DataFrame:
    """``x, y, rank``: for each row of ``vec_id, label, e`` the ``most`` most similar others of its label, ties by id.

    All pairs of a label are compared, block by block as matrix products; what
    leaves a pair of blocks is ``most`` rows for each vector.
    """
    v = v.where("label is not null and vec_id is not null")
    largest = v.groupBy("label").count().agg(F.max("count")).first()[0] or 0
    blocks = max(1, -(-largest // VECTOR_BLOCK))
    own = v.withColumn("own", F.pmod(F.xxhash64("vec_id"), F.lit(blocks)).cast("int"))
    other = F.explode(F.sequence(F.lit(0), F.lit(blocks - 1)))
    left = own.withColumn("other", other).groupBy("label", F.col("own").alias("i"), F.col("other").alias("j"))
    right = own.withColumn("other", other).groupBy("label", F.col("other").alias("i"), F.col("own").alias("j"))
    pairs = left.cogroup(right).applyInPandas(_compare(most), "x long, y long, sim double")
    return pairs.withColumn("rank", F.row_number().over(Window.partitionBy("x").orderBy(F.desc("sim"), "y"))).where(F.col("rank") <= most).select("x", "y", "rank")


def vectors(t: Tables, most: int = 3) -> ConceptGraph:
    """Vectors under their label; ``near`` links each to the most similar ones of its label."""
    whole = F.when(~F.exists("embedding", lambda x: x.isNull()), F.col("embedding"))
    concept = lambda c: (F.lit(100) + F.col(c)).cast("long")
    top = nearest(t.embeddings.select("vec_id", "label", whole.alias("e")), most)
    system = F.lit("vectors").alias("system")
    concepts = t.embeddings.select(system, concept("vec_id").alias("concept"), F.concat(F.lit("vector "), F.col("vec_id").cast("string")).alias("name"), F.lit("vector").alias("kind")).unionByName(
        t.embeddings.select(system, F.col("label").cast("long").alias("concept"), F.concat(F.lit("label "), F.col("label").cast("string")).alias("name"), F.lit("label").alias("kind")).distinct()
    )
    edges = t.embeddings.select(system, concept("vec_id").alias("src"), F.lit("is_a").alias("rel"), F.col("label").cast("long").alias("dst")).unionByName(
        top.select(system, concept("x").alias("src"), F.lit("near").alias("rel"), concept("y").alias("dst"))
    )
    return ConceptGraph(concepts, edges)


def _link_word() -> Column:
    return F.lower(F.regexp_replace("text", "^a (href \\S* )?", ""))


def cite_lexicon(nodes: DataFrame) -> DataFrame:
    """Pages' nodes whose links cite the concept of their word."""
    cited = F.struct(F.lit("lexicon").alias("system"), F.abs(F.xxhash64(_link_word())).alias("concept"))
    return nodes.withColumn("onto", F.when(F.col("tag") == "a", cited).otherwise(F.col("onto")))


def lexicon(t: Tables, nodes: DataFrame) -> ConceptGraph:
    """Navigation words of pages as concepts under their page's language."""
    lang = nodes.where("tag = 'html'").select("doc_id", F.element_at("attrs", "lang").alias("lang")).where("lang is not null")
    words = nodes.where("tag = 'a'").select("doc_id", _link_word().alias("word")).join(lang, "doc_id").select("word", "lang").distinct()
    names = words.select(F.col("word").alias("name")).union(lang.select(F.concat(F.lit("lang "), "lang"))).distinct()
    numbered = names.withColumn("concept", F.abs(F.xxhash64("name")))
    system = F.lit("lexicon").alias("system")
    edges = words.select(system, F.abs(F.xxhash64("word")).alias("src"), F.lit("is_a").alias("rel"), F.abs(F.xxhash64(F.concat(F.lit("lang "), "lang"))).alias("dst")).distinct()
    return ConceptGraph(numbered.select(system, "concept", "name", F.lit("word").alias("kind")), edges)
