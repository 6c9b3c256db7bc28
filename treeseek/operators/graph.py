"""Edges along which association flows, for each method."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..cluster import cut
from ..params import Params
from ..sources.ontology import ConceptGraph

#: Restriction concepts are numbered above all others: relation number * STEP + filler.
STEP = 10**12


def indegree(edges: DataFrame) -> DataFrame:
    """Distinct sources of each (relation, target)."""
    return edges.groupBy("system", "rel", "dst").agg(F.count_distinct("src").alias("n"))


def restriction_name(rel, filler):
    return F.concat_ws(" ", F.lit("exists"), rel, filler)


def dl_view(graph: ConceptGraph) -> ConceptGraph:
    """The graph with each restriction (role, filler) as a concept of its own.

    A role's holders become subclasses of its restriction; a ``dotted`` edge ties
    the restriction to the filler.
    """
    roles = graph.edges.where("rel <> 'is_a'")
    numbers = {r: i for i, r in enumerate(sorted(x["rel"] for x in roles.select("rel").distinct().collect()), 1)}
    number = F.element_at(F.create_map(*[F.lit(x) for kv in numbers.items() for x in kv]), F.col("rel")) if numbers else F.lit(0)
    restriction = (number.cast("long") * STEP + F.col("dst")).cast("long")
    named = roles.select("system", "rel", "dst").distinct().join(graph.concepts.select("system", F.col("concept").alias("dst"), "name"), ["system", "dst"])
    concepts = named.select("system", restriction.alias("concept"), restriction_name(F.col("rel"), F.col("name")).alias("name"), F.lit("restriction").alias("kind"))
    held = roles.select("system", "src", F.lit("is_a").alias("rel"), restriction.alias("dst"))
    dotted = roles.select("system", restriction.alias("src"), F.lit("dotted").alias("rel"), "dst").distinct()
    return ConceptGraph(graph.concepts.unionByName(concepts), graph.edges.where("rel = 'is_a'").unionByName(held).unionByName(dotted))


def propagation_edges(graph: ConceptGraph, p: Params) -> DataFrame:
    """``system, from, to, factor, turn`` of the method: what a score at ``from`` becomes at ``to``.

    ``turn``: 'up' and 'down' along is_a, '' for other edges. Score flows down to
    subclasses whole and up to a superclass divided by its number of subclasses;
    roles also cost alpha; the undirected method costs delta for every edge.
    """
    edges = (dl_view(graph) if p.method == "roles_dl" else graph).edges
    row = lambda df, a, b, factor, turn: df.select("system", F.col(a).alias("from"), F.col(b).alias("to"), factor.cast("double").alias("factor"), F.lit(turn).alias("turn"))
    if p.method == "graph":
        out = row(edges, "src", "dst", F.lit(p.delta_onto), "").unionByName(row(edges, "dst", "src", F.lit(p.delta_onto), ""))
    else:
        counted = edges.join(indegree(edges), ["system", "rel", "dst"])
        isa = counted.where("rel = 'is_a'")
        out = row(isa, "dst", "src", F.lit(1.0), "down").unionByName(row(isa, "src", "dst", 1 / F.col("n"), "up"))
        roles = counted.where("rel <> 'is_a'")
        if p.method == "roles":
            out = out.unionByName(row(roles, "src", "dst", p.alpha / F.col("n"), "")).unionByName(row(roles, "dst", "src", F.lit(p.alpha), ""))
        elif p.method == "roles_dl":
            out = out.unionByName(row(roles, "src", "dst", F.lit(p.alpha), "")).unionByName(row(roles, "dst", "src", F.lit(p.alpha), ""))
    return out.groupBy("system", "from", "to", "turn").agg(F.max("factor").alias("factor"))


def closed_edges(edges: DataFrame) -> DataFrame:
    """Edges composed with all free descents that may follow, so that a round is one costly step.

    Each round extends only the pairs that the round before it found, and is a reliable checkpoint.
    """
    edges = cut(edges)
    free = cut(edges.where("factor = 1").select("system", F.col("from").alias("a"), F.col("to").alias("b")).distinct())
    step = free.select("system", F.col("a").alias("b"), F.col("b").alias("c"))
    reach, fresh = free, free
    while not fresh.isEmpty():
        longer = fresh.join(step, ["system", "b"]).select("system", "a", F.col("c").alias("b")).distinct()
        fresh = cut(longer.join(reach, ["system", "a", "b"], "left_anti"))
        reach = reach.unionByName(fresh)
    tail = reach.select("system", F.col("a").alias("to"), F.col("b").alias("end"))
    further = edges.join(tail, ["system", "to"]).select("system", "from", F.col("end").alias("to"), "turn", "factor")
    return edges.unionByName(further).groupBy("system", "from", "to", "turn").agg(F.max("factor").alias("factor"))


def graph_stats(graph: ConceptGraph) -> DataFrame:
    """Edges, sources, targets and largest in-degree of each relation."""
    return indegree(graph.edges).groupBy("rel").agg(F.sum("n").alias("edges"), F.count("*").alias("targets"), F.max("n").alias("largest_indegree"), F.avg("n").alias("mean_indegree"))
