"""Concept scores: how strongly a concept is associated with a keyword."""

from __future__ import annotations

from dataclasses import dataclass, field, replace

from pyspark.sql import DataFrame, Observation
from pyspark.sql import functions as F

from ..cluster import cut
from ..functions import ir
from ..params import Params
from ..sources.ontology import ConceptGraph
from .graph import closed_edges, propagation_edges
from .reach import rounds

#: Edges up to this many are broadcast; more are joined by shuffle.
BROADCAST_EDGES = 1_000_000


@dataclass
class Counters:
    """What an expansion did in each round."""

    frontier: list[int] = field(default_factory=list)
    visits: list[int] = field(default_factory=list)
    improved: list[int] = field(default_factory=list)

    @property
    def rounds(self) -> int:
        return len(self.frontier)


def concept_scores(graph: ConceptGraph, keywords: dict[str, list[str]] | None, p: Params) -> DataFrame:
    """``system, concept, keyword, irs``: relevance of concepts' terms (all their words where no keywords are given)."""
    units = graph.units(p.stem)
    ids = ["system", "concept"]
    return ir.scores(units, ids, keywords, p)


def seeds(graph: ConceptGraph, keywords: dict[str, list[str]] | None, p: Params) -> DataFrame:
    """``keyword, system, c, cs`` above the threshold."""
    return concept_scores(graph, keywords, p).where(F.col("irs") > p.theta).select("keyword", "system", F.col("concept").alias("c"), F.col("irs").alias("cs"))


def _counted(df: DataFrame) -> tuple[DataFrame, int]:
    """``df`` cut from its lineage, and its rows, counted while they are written."""
    seen = Observation()
    kept = cut(df.observe(seen, F.count(F.lit(1)).alias("n")))
    return kept, seen.get["n"]


def propagate(start: DataFrame, edges: DataFrame, p: Params, closure: bool = False, counters: Counters | None = None, trace: bool = False) -> DataFrame:
    """``keyword, system, concept, cs`` above the threshold: best products of factors over all paths.

    Semi-naive rounds: only scores that rose in the last round go on. Merged
    expansion keeps one score for each (keyword, concept); per-seed expansion
    also for each seed, and then aggregates over seeds. Every factor is at most
    1 and a round must raise a score, so rounds end, on cycles too. ``trace``
    adds ``origin``, the seed that a score comes from (of several the one with
    the fewest steps, then the least), and ``hops``, its steps.
    """
    per_seed = p.strategy == "per_seed" or trace
    key = ["keyword", "system", "c", *["seed"] * per_seed, *["phase"] * (p.turns == "none")]
    edges = edges.where(F.col("factor") > p.theta)  # scores are at most 1, so no other edge can carry one
    edges = closed_edges(edges) if closure else edges
    edges, n_edges = _counted(edges)
    hop = F.broadcast(edges) if n_edges <= BROADCAST_EDGES else edges
    delta = start
    if per_seed:
        delta = delta.withColumn("seed", F.col("c"))
    if p.turns == "none":
        delta = delta.withColumn("phase", F.lit("start"))
    delta = cut(delta)
    best = delta.withColumn("hops", F.lit(0))
    for number in range(p.max_rounds):
        steps = delta.join(hop.withColumnRenamed("system", "s2"), (F.col("c") == F.col("from")) & (F.col("system") == F.col("s2")))
        if p.turns == "none":
            steps = steps.where("phase <> 'up' or turn <> 'down'").withColumn("phase", F.when(F.col("turn") == "", "start").when(F.col("turn") == "up", "up").otherwise(F.col("phase")))
        if counters is not None:
            counters.frontier.append(delta.count())
            counters.visits.append(steps.count())
        scored = steps.select(*[F.col("to").alias("c") if x == "c" else F.col(x) for x in key], (F.col("cs") * F.col("factor")).alias("cs")).where(F.col("cs") > p.theta)
        new = scored.groupBy(*key).agg(F.max("cs").alias("cs"))
        old = best.groupBy(*key).agg(F.max("cs").alias("old"))
        delta, n = _counted(new.join(old, key, "left").where("old is null or cs > old * (1 + 1e-12)").drop("old"))
        if counters is not None:
            counters.improved.append(n)
        if not n:
            break
        best = best.unionByName(delta.withColumn("hops", F.lit(number + 1)))
    else:
        raise RuntimeError(f"scores still rise after {p.max_rounds} rounds")
    if trace:
        rank = F.struct(F.round("cs", 9).alias("cs"), (-F.col("hops")).alias("hops"), (-F.col("seed")).alias("seed"))
        found = best.groupBy("keyword", "system", "c").agg(F.max("cs").alias("cs"), F.max_by(F.struct("seed", "hops"), rank).alias("o"))
        return found.select("keyword", "system", F.col("c").alias("concept"), "cs", F.col("o.seed").alias("origin"), F.col("o.hops").alias("hops"))
    if per_seed and p.origin_agg != "max":
        one = best.groupBy("keyword", "system", "c", "seed").agg(F.max("cs").alias("cs"))
        agg = F.least(F.sum("cs"), F.lit(1.0)) if p.origin_agg == "sum" else 1 - F.exp(F.sum(F.log1p(-F.least("cs", F.lit(1 - 1e-12)))))
        out = one.groupBy("keyword", "system", "c").agg(agg.alias("cs"))
    else:
        out = best.groupBy("keyword", "system", "c").agg(F.max("cs").alias("cs"))
    return out.select("keyword", "system", F.col("c").alias("concept"), "cs")


def graph_unrolled(start: DataFrame, edges: DataFrame, p: Params) -> DataFrame:
    """The undirected method in one plan: the number of rounds is known from delta and theta."""
    level, all_ = start, start
    for _ in range(rounds(p)):
        hop = level.join(edges.select(F.col("system").alias("s2"), "from", "to", "factor"), (F.col("c") == F.col("from")) & (F.col("system") == F.col("s2")))
        level = hop.select("keyword", "system", F.col("to").alias("c"), (F.col("cs") * F.col("factor")).alias("cs")).where(F.col("cs") > p.theta).groupBy("keyword", "system", "c").agg(F.max("cs").alias("cs"))
        all_ = all_.unionByName(level)
    return all_.groupBy("keyword", "system", "c").agg(F.max("cs").alias("cs")).select("keyword", "system", F.col("c").alias("concept"), "cs")


def concept_map(graph: ConceptGraph, keywords: dict[str, list[str]] | None, p: Params, counters: Counters | None = None) -> DataFrame:
    """The stored map (concept, keyword) -> score of a method."""
    graph = replace(graph, edges=cut(graph.edges))  # the rules read them many times, their sources are read once
    edges = propagation_edges(graph, p)
    if p.method == "graph" and p.strategy == "merged" and counters is None and p.delta_onto < 1:
        return graph_unrolled(seeds(graph, keywords, p), edges, p)
    if p.method == "roles_dl" and p.seed_restrictions:
        from .graph import dl_view

        graph = dl_view(graph)
    return propagate(seeds(graph, keywords, p), edges, p, counters=counters)


def origins(graph: ConceptGraph, keywords: dict[str, list[str]] | None, p: Params) -> DataFrame:
    """``keyword, system, concept, cs, origin, hops``: the map with the seed and the steps that each score comes from."""
    graph = replace(graph, edges=cut(graph.edges))
    return propagate(seeds(graph, keywords, p), propagation_edges(graph, p), p, trace=True)
