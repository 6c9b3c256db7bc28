"""Query evaluation: most specific covering subtrees, ranked."""

from __future__ import annotations

import math

import pandas as pd
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..functions import dewey as D
from ..functions.text import parse_keyword
from ..params import Params
from ..sources.ontology import ConceptGraph
from .association import concept_map, origins
from . import levels
from .index import node_lists, postings, references, text_scores

Queries = dict[str, list[str]]
#: Keywords of a query are bits of a long.
MOST_KEYWORDS = 62


def parse(queries: Queries) -> tuple[Queries, dict[str, list[str]]]:
    """Queries with keywords lower-cased and repeated ones collapsed, and the tokens of each keyword."""
    out, keywords = {}, {}
    for qid, words in queries.items():
        own = list(dict.fromkeys(" ".join(parse_keyword(w)) for w in words))
        if not own or "" in own:
            raise ValueError(f"query {qid} has an empty keyword")
        if len(own) > MOST_KEYWORDS:
            raise ValueError(f"query {qid} has more than {MOST_KEYWORDS} keywords")
        out[qid] = own
        keywords |= {w: w.split(" ") for w in own}
    return out, keywords


def _gated(rows: DataFrame) -> DataFrame:
    """Rows dealt by (query, document), without the documents that lack a keyword of the query."""
    rows = rows.repartition("qid", "doc_id")
    return rows.withColumn("mask", F.bit_or(F.expr("shiftleft(1L, pos)")).over(Window.partitionBy("qid", "doc_id"))).where("mask = shiftleft(1L, m) - 1")


def lifted(lists: DataFrame, queries: Queries, p: Params) -> DataFrame:
    """``qid, doc_id, node, s0..`` : for each ancestor-or-self of a posting its best decayed score of each keyword.

    Rows are dealt by (query, document) once; documents that lack a keyword are
    left out first, and everything after runs inside that partitioning.
    """
    spark, m = lists.sparkSession, max(map(len, queries.values()))
    table = spark.createDataFrame([(q, w, i, len(ws)) for q, ws in queries.items() for i, w in enumerate(ws)], "qid string, keyword string, pos int, m int")
    rows = _gated(lists.join(F.broadcast(table), "keyword"))
    up = rows.select("qid", "doc_id", "pos", "m", "ns", F.col("dewey").alias("full"), F.explode(D.prefixes(F.col("dewey"))).alias("node"))
    score = F.pow(F.lit(p.delta_doc), F.size("full") - F.size("node")) * F.col("ns")
    agg = F.max if p.node_agg == "max" else F.sum
    return up.groupBy("qid", "doc_id", "node", "m").agg(*[agg(F.when(F.col("pos") == i, score)).alias(f"s{i}") for i in range(m)])


def covering(lists: DataFrame, queries: Queries, p: Params) -> DataFrame:
    """``qid, doc_id, node, score``: all nodes whose subtree holds every keyword."""
    rows = lifted(lists, queries, p)
    parts = [F.col(c) for c in rows.columns if c.startswith("s")]
    held = sum(F.when(c.isNotNull(), 1).otherwise(0) for c in parts)
    if p.query_agg == "sum":
        score = sum(F.coalesce(c, F.lit(0.0)) for c in parts)
    elif p.query_agg == "min":
        score = F.least(*parts) if len(parts) > 1 else parts[0]
    else:
        score = F.lit(1.0)
        for c in parts:
            score = score * F.coalesce(c, F.lit(1.0))
    return rows.where(held == F.col("m")).select("qid", "doc_id", "node", score.alias("score"))


def most_specific(r0: DataFrame) -> DataFrame:
    """Covering nodes without a covering strict descendant: in document order, the next node isn't below."""
    after = F.lead("node").over(Window.partitionBy("qid", "doc_id").orderBy("node"))
    return r0.withColumn("after", after).where(F.col("after").isNull() | ~D.is_ancestor(F.col("node"), F.col("after"))).drop("after")


def _per_document(lists: DataFrame, queries: Queries, p: Params, exclusive: bool) -> DataFrame:
    """Stack merge of a document's postings in document order: one pass keeps the open path only."""
    spark, delta = lists.sparkSession, p.delta_doc
    total = {"sum": sum, "min": min, "product": math.prod}[p.query_agg]
    add_up = p.node_agg == "sum"
    table = spark.createDataFrame([(q, w, i, len(ws)) for q, ws in queries.items() for i, w in enumerate(ws)], "qid string, keyword string, pos int, m int")
    rows = lists.join(F.broadcast(table), "keyword").select("qid", "doc_id", "dewey", "pos", "m", "ns")

    def merge(frame: pd.DataFrame) -> pd.DataFrame:
        m, found = int(frame["m"].iloc[0]), []
        order = sorted(zip((tuple(map(int, d)) for d in frame["dewey"]), frame["pos"], frame["ns"], strict=True))
        path: list[int] = []
        open_: list[tuple[list[float | None], list[bool]]] = []  # best score of each keyword, and whether a result lies below

        def leave() -> None:
            best, below = open_.pop()
            full = all(s is not None for s in best)
            if full and (exclusive or not below[0]):
                found.append((list(path), float(total(best))))
            if open_:
                upper, mark = open_[-1]
                mark[0] |= full or below[0]
                if not (exclusive and full):  # an exclusive result's witnesses are used up
                    for i, s in enumerate(best):
                        if s is not None:
                            upper[i] = delta * s if upper[i] is None else upper[i] + delta * s if add_up else max(upper[i], delta * s)
            path.pop()

        for node, pos, ns in order:
            while path and (len(path) > len(node) or tuple(path) != node[: len(path)]):
                leave()
            while len(path) < len(node):
                path.append(node[len(path)])
                open_.append(([None] * m, [False]))
            best = open_[-1][0]
            best[pos] = float(ns) if best[pos] is None else best[pos] + float(ns) if add_up else max(best[pos], float(ns))
        while path:
            leave()
        qid, doc = frame["qid"].iloc[0], frame["doc_id"].iloc[0]
        return pd.DataFrame({"qid": pd.Series([qid] * len(found), dtype=object), "doc_id": pd.Series([doc] * len(found), dtype="int64"), "node": pd.Series([n for n, _ in found], dtype=object), "score": pd.Series([s for _, s in found], dtype="float64")})

    return _gated(rows).groupBy("qid", "doc_id").applyInPandas(merge, "qid string, doc_id long, node array<long>, score double")


def evaluate(lists: DataFrame, queries: Queries, p: Params, engine: str = "plan", k: int | None = None) -> DataFrame:
    """``qid, doc_id, node, score`` of all results; with ``k`` the plan gives only rows that may be among the first k of ``ranked``."""
    queries, keywords = parse(queries)
    if engine == "stack" or p.semantics == "exclusive":
        return _per_document(lists, queries, p, p.semantics == "exclusive")
    place = lists.sparkSession.createDataFrame(list(zip(keywords, range(len(keywords)), strict=True)), "keyword string, k int")
    rows = lists.join(F.broadcast(place), "keyword").select("doc_id", "dewey", F.array(F.struct("k", F.col("ns").cast("double").alias("s"))).alias("list"))
    return levels.evaluate(rows, queries, list(keywords), p, own=p.node_agg, k=k)


def results(nodes: DataFrame, graph: ConceptGraph | None, queries: Queries, p: Params, engine: str = "plan", k: int | None = None, irs: DataFrame | None = None) -> DataFrame:
    """``qid, doc_id, node, score`` of a batch of queries, lists made on demand; with ``k`` only rows that may be among the first k of ``ranked``. Text scores of the queries' keywords may come stored (``irs``)."""
    own, keywords = parse(queries)
    if engine == "stack" or p.semantics == "exclusive" or p.ns_agg != "max":
        return evaluate(postings(nodes, graph, keywords, p), own, p, engine)
    return levels.evaluate(node_lists(nodes, graph, keywords, p, irs), own, list(keywords), p, own="max", k=k)


def ranked(results: DataFrame, k: int) -> DataFrame:
    """The first k of each query by rounded score, document, Dewey order."""
    rounded = results.withColumn("score", F.round("score", 6))
    order = Window.partitionBy("qid").orderBy(F.desc("score"), "doc_id", "node")
    return rounded.withColumn("rank", F.row_number().over(order)).where(F.col("rank") <= k)


def search_many(nodes: DataFrame, graph: ConceptGraph | None, queries: Queries, p: Params, engine: str = "plan") -> DataFrame:
    """Ranked results of a batch of queries, lists made on demand for their keywords only."""
    return ranked(results(nodes, graph, queries, p, engine, p.k), p.k)


def search(nodes: DataFrame, graph: ConceptGraph | None, query: list[str], p: Params) -> DataFrame:
    return search_many(nodes, graph, {"q": query}, p)


def fragments(results: DataFrame, nodes: DataFrame) -> DataFrame:
    """Each result with its subtree's nodes in document order, as nested text lines."""
    inside = results.join(nodes.select("doc_id", "dewey", "tag", "text"), "doc_id").where(D.is_prefix(F.col("node"), F.col("dewey")))
    line = F.concat(F.repeat(F.lit("  "), F.size("dewey") - F.size("node")), F.col("text"))
    return inside.groupBy("qid", "rank", "doc_id", "node", "score").agg(
        F.array_join(F.transform(F.array_sort(F.collect_list(F.struct("dewey", line.alias("line")))), lambda x: x["line"]), "\n").alias("fragment"), F.count("*").alias("n_nodes")
    )


def explain(results: DataFrame, lists: DataFrame, queries: Queries, p: Params, nodes: DataFrame | None = None, graph: ConceptGraph | None = None) -> DataFrame:
    """For each result and keyword the witness: the node whose decayed score counted.

    With ``nodes`` and ``graph`` also where its score comes from: the concept it
    cites, that concept's ``origin`` (the seed whose terms hold the keyword)
    and the ``hops`` between; all null where the node's own text scores as high.
    """
    queries, _ = parse(queries)
    table = lists.sparkSession.createDataFrame([(q, w) for q, ws in queries.items() for w in ws], "qid string, keyword string")
    inside = results.select("qid", "rank", "doc_id", "node").join(lists.join(F.broadcast(table), "keyword"), ["qid", "doc_id"]).where(D.is_prefix(F.col("node"), F.col("dewey")))
    given = F.round(F.pow(F.lit(p.delta_doc), F.size("dewey") - F.size("node")) * F.col("ns"), 6)
    best = F.min_by(F.struct("dewey", "ns"), F.struct((-given).alias("s"), F.col("dewey")))
    found = inside.groupBy("qid", "rank", "doc_id", "node", "keyword").agg(best.alias("w"), F.max(given).alias("given")).select(
        "qid", "rank", "doc_id", "node", "keyword", F.col("w.dewey").alias("witness"), F.round("w.ns", 6).alias("ns"), "given"
    )
    if nodes is None or graph is None:
        return found
    _, keywords = parse(queries)
    cited = references(nodes).withColumnRenamed("dewey", "witness")
    sources = origins(graph, keywords, p).select("keyword", "system", "concept", F.round("cs", 6).alias("cs"), "origin", "hops")
    reached = found.join(cited, ["doc_id", "witness"], "left").join(sources, ["keyword", "system", "concept"], "left")
    own = text_scores(nodes, keywords, p).select("doc_id", F.col("dewey").alias("witness"), "keyword", F.round("irs", 6).alias("irs"))
    by_concept = (F.col("cs") == F.col("ns")) & (F.coalesce("irs", F.lit(0.0)) < F.col("ns"))
    return reached.join(own, ["doc_id", "witness", "keyword"], "left").select(*found.columns, *[F.when(by_concept, F.col(c)).alias(c) for c in ("concept", "origin", "hops")])


class Engine:
    """A corpus, a concept graph and parameters: the API a user starts from."""

    def __init__(self, spark: SparkSession, nodes: DataFrame, graph: ConceptGraph | None, p: Params | None = None):
        self.spark, self.nodes, self.graph, self.p = spark, nodes, graph, p or Params()

    def search(self, query: list[str], **changes) -> DataFrame:
        return search(self.nodes, self.graph, query, self.p.but(**changes))

    def register(self, name: str, keywords: dict[str, list[str]] | None = None) -> None:
        """Views for SQL: ``<name>_nodes``, ``<name>_postings`` (of the keywords, or all words), and with a graph ``<name>_concepts``, ``<name>_edges`` and ``<name>_scores``."""
        self.nodes.createOrReplaceTempView(f"{name}_nodes")
        postings(self.nodes, self.graph, keywords, self.p).createOrReplaceTempView(f"{name}_postings")
        if self.graph is not None:
            self.graph.concepts.createOrReplaceTempView(f"{name}_concepts")
            self.graph.edges.createOrReplaceTempView(f"{name}_edges")
            concept_map(self.graph, keywords, self.p).createOrReplaceTempView(f"{name}_scores")
