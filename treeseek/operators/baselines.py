"""What the concept-aware methods are compared with."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions import ir
from ..functions import dewey as D
from ..functions.text import phrase_tf
from ..params import Params
from ..sources.trees import with_tokens
from .search import Queries, parse


def exact_docs(nodes: DataFrame, queries: Queries) -> DataFrame:
    """``qid, doc_id`` of documents whose own text holds every keyword; none where one is absent."""
    queries, keywords = parse(queries)
    counts = ir.keyword_counts(with_tokens(nodes).select("doc_id", "tokens"), ["doc_id"], keywords).select("doc_id", "keyword").distinct()
    table = nodes.sparkSession.createDataFrame([(q, w, len(ws)) for q, ws in queries.items() for w in ws], "qid string, keyword string, m int")
    return counts.join(F.broadcast(table), "keyword").groupBy("qid", "doc_id", "m").agg(F.count("*").alias("n")).where("n = m").select("qid", "doc_id")


def flat_docs(nodes: DataFrame, queries: Queries, p: Params) -> DataFrame:
    """``qid, rank, doc_id, score``: whole documents as bags of words, summed relevance, structure ignored."""
    queries, keywords = parse(queries)
    tokenised = with_tokens(nodes)
    lengths = tokenised.groupBy("doc_id").agg(F.sum(F.size("tokens")).alias("length"))
    found = F.array(*[F.struct(F.lit(k).alias("keyword"), phrase_tf(F.col("tokens"), w).cast("long").alias("tf")) for k, w in keywords.items()])
    tf = tokenised.select("doc_id", F.explode(F.filter(found, lambda x: x["tf"] > 0)).alias("x")).groupBy("doc_id", F.col("x.keyword").alias("keyword")).agg(F.sum("x.tf").alias("tf"))
    n, average = lengths.agg(F.count("*"), F.avg("length")).first()
    df = tf.groupBy("keyword").agg(F.count("*").alias("df"))
    raw = ir.bm25(F.col("tf"), F.col("df"), F.lit(n), F.col("length"), F.lit(average or 1.0), p.k1, p.b)
    irs = ir.normalise(tf.join(lengths, "doc_id").join(df, "keyword").withColumn("raw", raw), p.norm)
    table = nodes.sparkSession.createDataFrame([(q, w) for q, ws in queries.items() for w in ws], "qid string, keyword string")
    total = irs.join(F.broadcast(table), "keyword").groupBy("qid", "doc_id").agg(F.round(F.sum("irs"), 6).alias("score"))
    return total.withColumn("rank", F.row_number().over(Window.partitionBy("qid").orderBy(F.desc("score"), "doc_id"))).where(F.col("rank") <= p.k)


def brute_force(nodes: DataFrame, lists: DataFrame, query: list[str], p: Params) -> DataFrame:
    """The definitions, node by node, with theta joins: for small data only."""
    own, _ = parse({"q": query})
    words = own["q"]
    inside = nodes.select("doc_id", F.col("dewey").alias("node")).join(lists.where(F.col("keyword").isin(words)), "doc_id").where(D.is_prefix(F.col("node"), F.col("dewey")))
    best = inside.groupBy("doc_id", "node", "keyword").agg(F.max(F.pow(F.lit(p.delta_doc), F.size("dewey") - F.size("node")) * F.col("ns")).alias("s"))
    r0 = best.groupBy("doc_id", "node").agg(F.sum("s").alias("score"), F.count("*").alias("n")).where(F.col("n") == len(words))
    below = r0.select(F.col("doc_id").alias("d2"), F.col("node").alias("n2"))
    return r0.join(below, (F.col("doc_id") == F.col("d2")) & D.is_ancestor(F.col("node"), F.col("n2")), "left_anti").select(F.lit("q").alias("qid"), "doc_id", "node", "score")
