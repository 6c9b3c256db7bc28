import random

import pytest
from pyspark.sql import functions as F

from treeseek.operators import association as A
from treeseek.operators import index, reach
from treeseek.params import Params
from treeseek.sources import trees
from treeseek.sources.ontology import ConceptGraph

P = Params(method="graph")
CONCEPTS, EDGES = "system string, concept long, name string, kind string", "system string, src long, rel string, dst long"


def by_rows(nodes, graph, p):
    """Lengths of lists from the lists themselves."""
    found = index.node_scores(nodes, index.text_scores(nodes, None, p), A.concept_map(graph, None, p), p)
    return {r.keyword: r.n for r in found.select("doc_id", "dewey", "keyword").distinct().groupBy("keyword").agg(F.count("*").alias("n")).collect()}


@pytest.mark.parametrize("p", [P, P.but(delta_onto=0.7, theta=0.2), P.but(delta_onto=0.0), P.but(delta_onto=0.5, theta=0.4)])
def test_counted_lists_equal_made_lists(spark, monkeypatch, p):
    """Two systems with the same numbers, loops, concepts without edges, names that share words, references to no concept, several blocks."""
    rng = random.Random(8)
    words = "ant bee cow dog elk fox gnu hen".split()
    concepts = [(s, i, " ".join(rng.choices(words, k=rng.randrange(1, 4))), "k") for s in "ab" for i in range(90)]
    edges = [(s, rng.randrange(80), "is_a", rng.randrange(80)) for s in "ab" for _ in range(70)]
    graph = ConceptGraph(spark.createDataFrame(concepts, CONCEPTS), spark.createDataFrame(edges, EDGES))
    cite = lambda: rng.choice([None, ("a", rng.randrange(100)), ("b", rng.randrange(100))])
    nodes = spark.createDataFrame([(i, [i], "t", None, " ".join(rng.choices([*words, "yak"], k=rng.randrange(4))), cite()) for i in range(400)], trees.NODES)
    monkeypatch.setattr(reach, "BITS_BYTES", 1)
    monkeypatch.setattr(reach, "EDGES", 3)
    assert {r.keyword: r.n for r in index.list_lengths(nodes, graph, p).collect()} == by_rows(nodes, graph, p)


def test_parts_of_one_type_need_no_square_of_rows(spark, monkeypatch):
    """Each of 3,000 parts' own words reaches all parts of the type: 9 million rows as a map."""
    n = 3000
    graph = ConceptGraph(spark.createDataFrame([("s", 0, "type", "k"), *[("s", i, f"p{i}", "k") for i in range(1, n + 1)]], CONCEPTS), spark.createDataFrame([("s", i, "is_a", 0) for i in range(1, n + 1)], EDGES))
    nodes = spark.createDataFrame([(i, [i], "t", None, "it", ("s", i)) for i in range(1, n + 1)], trees.NODES)
    monkeypatch.setattr(index, "concept_map", lambda *_: pytest.fail("the map was made"))
    found = index.list_lengths(nodes, graph, P).groupBy("n").count().collect()
    assert {(r.n, r["count"]) for r in found} == {(n, n + 2)}


def test_counted_lists_of_nothing(spark):
    graph = ConceptGraph(spark.createDataFrame([], CONCEPTS), spark.createDataFrame([], EDGES))
    nodes = spark.createDataFrame([], trees.NODES)
    assert index.list_lengths(nodes, graph, P).count() == 0
    some = spark.createDataFrame([(1, [1], "t", None, "a b", ("s", 4)), (2, [2], "t", None, "a", None)], trees.NODES)
    assert {(r.keyword, r.n) for r in index.list_lengths(some, graph, P).collect()} == {("a", 2), ("b", 1)}


def test_made_lists_are_written_as_combined_ones(spark, tmp_path):
    """Rows that share a node, and words that its text and its concept both give, keep their largest score; nodes move once."""
    rng = random.Random(9)
    words = "ant bee cow".split()
    concepts = [("s", i, rng.choice(words), "k") for i in range(20)]
    graph = ConceptGraph(spark.createDataFrame(concepts, CONCEPTS), spark.createDataFrame([("s", rng.randrange(20), "is_a", rng.randrange(20)) for _ in range(20)], EDGES))
    nodes = spark.createDataFrame([(i % 7, [i % 7, i % 50], "t", None, " ".join(rng.choices(words, k=2)), rng.choice([None, ("s", rng.randrange(20))])) for i in range(120)], trees.NODES)
    keywords, p = {w: [w] for w in words}, P.but(method="roles")
    shown = lambda rows: sorted((r.doc_id, tuple(r.dewey), r.keyword, round(r.ns, 9)) for r in rows.collect())
    for method in ("text", "roles"):
        reached = None if method == "text" else A.concept_map(graph, keywords, p)
        irs, path = index.text_scores(nodes, keywords, p), str(tmp_path / method)
        index.write_made(nodes, irs, reached, keywords, path, p, buckets=4)
        assert shown(index.scan(spark, path, words, 4)) == shown(index.combined(index.node_scores(nodes, irs, reached, p)))


def test_creation_times_score_the_nodes_once(spark, monkeypatch):
    from treeseek.plans.queries import QUERIES

    seen = []
    monkeypatch.setattr(index, "text_scores", lambda nodes, keywords, p, f=index.text_scores: seen.append(p.method) or f(nodes, keywords, p))
    rows = {r.method: r for r in QUERIES["creation_times"](spark, "/root/testdata/sf0.001").collect()}
    assert len(seen) == 1 and all(r.list_ms > 0 for r in rows.values())
    cost = {r.method: r.postings for r in QUERIES["index_cost"](spark, "/root/testdata/sf0.001").collect()}
    assert {m: r.postings for m, r in rows.items()} == cost
