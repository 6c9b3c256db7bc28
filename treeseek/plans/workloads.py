"""The experiment workloads on the given tables."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..cluster import cut
from ..functions import dewey as D
from ..operators import index
from ..operators import search as S
from ..params import Params
from ..sources import ontology, trees
from ..sources.tables import Tables

W = {
    "w1a": ["widget", "urgent"], "w1b": ["gear", "building"], "w2": ["red widget", "furniture"], "w3": ["brand 7", "asia"],
    "w4": ["nation 3", "promo"], "w5": ["goods", "nation 3"], "w6": ["nation 3", "urgent"], "w7": ["economy", "ring"],
}
W8 = W | {
    "x01": ["hot", "machinery"], "x02": ["slab", "household"], "x03": ["fastener", "low"], "x04": ["brand 12", "bolt"], "x05": ["medium", "plate"],
    "x06": ["europe", "anvil"], "x07": ["africa", "gizmo"], "x08": ["standard", "rod"], "x09": ["cold", "brand 3"], "x10": ["america", "automobile"],
    "x11": ["large", "promo"], "x12": ["middle east", "gear"],
}
CHAIN = ["urgent", "gizmo", "promo", "brand 7", "asia"]
METHODS = ("text", "graph", "taxo", "roles")


def results(t: Tables, queries: S.Queries, p: Params, nodes: DataFrame | None = None, graph: ontology.ConceptGraph | None = None, k: int | None = None, irs: DataFrame | None = None) -> DataFrame:
    """All results of queries (with ``k`` those that may be among the first k) on the star records with the catalog: ``qid, doc_id, node, score``. Nodes, graph and text scores may come stored."""
    graph = None if p.method == "text" else graph or ontology.catalog(t)
    return S.results(cut(trees.from_star(t)) if nodes is None else nodes, graph, queries, p, k=k, irs=irs)


def top(t: Tables, queries: S.Queries, p: Params, nodes: DataFrame | None = None, graph: ontology.ConceptGraph | None = None, irs: DataFrame | None = None) -> DataFrame:
    """``qid, method, rank, doc_id, node, score`` with the node as text."""
    found = S.ranked(results(t, queries, p, nodes, graph, p.k, irs), p.k)
    return found.select("qid", F.lit(p.method).alias("method"), F.col("rank").cast("long").alias("rank"), "doc_id", D.as_text(F.col("node")).alias("node"), "score")


def all_methods(t: Tables, queries: S.Queries, p: Params, methods: tuple[str, ...] = METHODS, nodes: DataFrame | None = None) -> DataFrame:
    """Ranked lists of several methods with ``item``, a result's name; nodes, graph and text scores are made once, and each method runs once, whatever reads its list."""
    nodes, catalog, out = cut(trees.from_star(t)) if nodes is None else nodes, ontology.catalog(t), None
    graph = ontology.ConceptGraph(cut(catalog.concepts), cut(catalog.edges))
    irs = cut(index.text_scores(nodes, S.parse(queries)[1], p))  # the same for all methods
    for m in methods:
        one = cut(top(t, queries, p.but(method=m), nodes, graph, irs).withColumn("item", F.col("node")))
        out = one if out is None else out.unionByName(one)
    return out


def qrels(t: Tables, nodes: DataFrame | None = None) -> DataFrame:
    """Relational ground truth of all queries of ``W``: ``qid, item`` (nodes as text), from keys and attributes and not from words of nodes or concepts.

    w1a: orders marked urgent that hold a widget; w1b, w2: customers of a segment who bought a gear, a red widget;
    w3: items of brand 7 whose supplier sits in Asia; w4, w5: items (of promotion parts) whose supplier sits in nation 3;
    w6: customers of nation 3 with an urgent order; w7: products that are economy rings.
    """
    nodes = (trees.from_star(t) if nodes is None else nodes).select("dewey", "tag", F.col("onto.concept").alias("concept"))
    path = lambda n: D.as_text(F.slice("dewey", 1, n))
    part = t.part.select((F.lit(ontology.PART * ontology.BASE) + F.col("p_partkey")).alias("concept"), "p_type", "p_name", "p_brand")
    place = t.supplier.join(t.nation, F.col("s_nationkey") == F.col("n_nationkey")).join(t.region, F.col("n_regionkey") == F.col("r_regionkey"))
    sells = place.select((F.lit(ontology.SUPPLIER * ontology.BASE) + F.col("s_suppkey")).alias("concept"), "s_nationkey", "r_name")
    goods = nodes.where("tag = 'product'").join(part, "concept").select("p_type", "p_name", "p_brand", path(4).alias("node"), path(3).alias("line"), path(2).alias("ord"), F.col("dewey")[0].alias("c_custkey"))
    sold = nodes.where("tag = 'supplier'").join(sells, "concept").select("s_nationkey", "r_name", path(3).alias("line"))
    numbered = t.orders.select("o_custkey", "o_orderkey", "o_orderpriority").withColumn("i", F.row_number().over(Window.partitionBy("o_custkey").orderBy("o_orderkey")) - 1)
    late = numbered.where("o_orderpriority = '1-URGENT'")
    urgent = late.select(F.concat_ws(".", "o_custkey", "i").alias("ord"))
    who = t.customer.select("c_custkey", "c_mktsegment")
    found = {
        "w1a": (goods.where("p_name like '% widget'").join(urgent, "ord", "left_semi"), F.col("ord")),
        "w1b": (goods.where("p_name like '% gear'").join(who.where("c_mktsegment = 'BUILDING'"), "c_custkey", "left_semi"), F.col("c_custkey").cast("string")),
        "w2": (goods.where("p_name = 'red widget'").join(who.where("c_mktsegment = 'FURNITURE'"), "c_custkey", "left_semi"), F.col("c_custkey").cast("string")),
        "w3": (goods.where("p_brand = 'Brand#7'").join(sold.where("r_name = 'ASIA'"), "line", "left_semi"), F.col("line")),
        "w4": (goods.where("p_type = 'PROMO'").join(sold.where("s_nationkey = 3"), "line", "left_semi"), F.col("line")),
        "w5": (sold.where("s_nationkey = 3"), F.col("line")),
        "w6": (t.customer.where("c_nationkey = 3").join(late, F.col("c_custkey") == F.col("o_custkey"), "left_semi"), F.col("c_custkey").cast("string")),
        "w7": (goods.where("p_type = 'ECONOMY' and p_name like '% ring'"), F.col("node")),
    }
    out = None
    for q, (rows, item) in found.items():
        one = rows.select(F.lit(q).alias("qid"), item.alias("item")).distinct()
        out = one if out is None else out.unionByName(one)
    return out
