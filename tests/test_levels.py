import random

from treeseek.operators import association as A
from treeseek.operators import levels
from treeseek.operators import search as S
from treeseek.params import Params
from treeseek.sources.ontology import ConceptGraph

P = Params()


def shown(df):
    return {(r.qid, r.doc_id, tuple(r.node), round(r.score, 6)) for r in df.collect()}


def test_levels_give_what_single_rows_give(spark, monkeypatch):
    """Batches cut between documents, deep and broad trees, several queries, all aggregates; the first k survive with ties."""
    rng = random.Random(6)
    lists = {}
    for _ in range(900):
        doc = rng.randrange(40)
        lists[doc, (doc, *[rng.randrange(3) for _ in range(rng.randrange(5))]), rng.choice("abc")] = rng.choice([0.25, 0.5, 1.0])
    frame = spark.createDataFrame([(d, list(n), w, s) for (d, n, w), s in lists.items()], "doc_id long, dewey array<long>, keyword string, ns double")
    queries = {"one": ["a"], "two": ["b", "a"], "all": ["a", "b", "c"], "none": ["a", "zzz"]}
    monkeypatch.setattr(levels, "BATCH", 50)
    spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", "17")
    try:
        for p in (P, P.but(node_agg="sum", query_agg="product"), P.but(query_agg="min", delta_doc=0.25)):
            assert shown(S.evaluate(frame, queries, p)) == shown(S.most_specific(S.covering(frame, queries, p)))
        own, keywords = S.parse(queries)
        place = {w: i for i, w in enumerate(keywords)}
        rows = spark.createDataFrame([(d, list(n), [(place[w], s)]) for (d, n, w), s in lists.items()], "doc_id long, dewey array<long>, list array<struct<k:int,s:double>>")
        for k in (1, 3, 10):
            whole, some = (S.ranked(levels.evaluate(rows, own, list(keywords), P, "max", k=top), k) for top in (None, k))
            assert shown(whole) == shown(some)
    finally:
        spark.conf.unset("spark.sql.execution.arrow.maxRecordsPerBatch")
    assert S.evaluate(frame.limit(0), queries, P).count() == 0


def test_edges_below_the_threshold_are_not_composed(spark, monkeypatch):
    """400 parts of one family: climbing costs 1/400, so closing over that climb would make 400 * 400 edges."""
    names = spark.createDataFrame([("s", i, f"c{i}", "k") for i in range(401)], "system string, concept long, name string, kind string")
    graph = ConceptGraph(names, spark.createDataFrame([("s", i, "is_a", 0) for i in range(1, 401)], "system string, src long, rel string, dst long"))
    p, seen = P.but(method="taxo"), []
    monkeypatch.setattr(A, "closed_edges", lambda edges, f=A.closed_edges: seen.append(f(edges)) or seen[-1])
    start = spark.createDataFrame([("w", "s", 0, 1.0)], "keyword string, system string, c long, cs double")
    found = A.propagate(start, A.propagation_edges(graph, p), p, closure=True)
    assert {r.concept: r.cs for r in found.collect()} == dict.fromkeys(range(401), 1.0)
    assert seen[0].count() == 400
