"""Aggregates other than the default, the factored layout, closed edges and cost measures."""

import random

import pytest
from pyspark.sql import functions as F

from tests.test_engine import ANIMALS, POSTINGS, P, graph_of, lists_of, shown
from treeseek.operators import association as A
from treeseek.operators import graph as G
from treeseek.operators import index, measures
from treeseek.operators import search as S
from treeseek.sources import trees


@pytest.mark.parametrize("how", [{"node_agg": "sum"}, {"query_agg": "min"}, {"query_agg": "product"}])
def test_engines_agree_on_other_aggregates(spark, how):
    rng = random.Random(4)
    lists = {k: {} for k in "ab"}
    for _ in range(90):
        lists[rng.choice("ab")][".".join(str(rng.randrange(4)) for _ in range(rng.randrange(1, 5)))] = rng.choice([0.25, 0.5, 1.0])
    for own in (POSTINGS, lists):
        frame, q, p = lists_of(spark, own), {"q": ["a", "b"]}, P.but(**how)
        assert shown(S.evaluate(frame, q, p)) == shown(S.evaluate(frame, q, p, "stack"))


def test_worked_aggregates(spark):
    lists, q = lists_of(spark, POSTINGS), {"q": ["a", "b"]}
    assert ("1.0", 0.3) in shown(S.covering(lists, q, P.but(query_agg="min")))
    assert ("1.0", 0.12) in shown(S.covering(lists, q, P.but(query_agg="product")))
    # below 1: .8 / 4 + .4 / 4 of a, .6 / 4 + 1 / 4 of b
    assert ("1", 0.7) in shown(S.covering(lists, q, P.but(node_agg="sum")))


def test_closed_edges_give_the_same_scores(spark):
    """Also on a cycle of is_a edges with one subclass each, all of them free."""
    loop = [("k0", "is_a", "k1"), ("k1", "is_a", "k2"), ("k2", "is_a", "k0"), ("leaf", "is_a", "k0")]
    graph, ids = graph_of(spark, [*ANIMALS, *loop])
    p = P.but(method="taxo")
    seeds = spark.createDataFrame([("w", "s", ids["mammal"], 1.0), ("w", "s", ids["k1"], 0.8), ("v", "s", ids["pup"], 0.6)], "keyword string, system string, c long, cs double")
    edges = G.propagation_edges(graph, p)
    maps = [{(r.keyword, r.concept): round(r.cs, 9) for r in A.propagate(seeds, edges, p, closure=c).collect()} for c in (False, True)]
    assert maps[0] == maps[1] and maps[0]["w", ids["pup"]] == 1.0 and maps[0]["w", ids["leaf"]] == 0.8


def test_factored_layout_equals_posting_lists(spark, tmp_path):
    graph, ids = graph_of(spark, ANIMALS)
    rows = [(1, [1], "t", None, "a dog and a house", ("s", ids["pup"])), (1, [1, 0], "t", None, "cat cat", None), (2, [2], "t", None, None, ("s", ids["cat"])), (3, [3], "t", None, "dog", ("s", 999))]
    nodes, words = spark.createDataFrame(rows, trees.NODES), {"dog": ["dog"], "mammal": ["mammal"], "house": ["house"]}
    for method in ("text", "taxo", "roles"):
        p, path = P.but(method=method), str(tmp_path / method)
        index.write_factored(nodes, graph, words, path, p, buckets=4)
        key = lambda df: {(r.doc_id, tuple(r.dewey), r.keyword): round(r.ns, 9) for r in df.collect()}
        assert key(index.scan_factored(spark, path, list(words), p, buckets=4)) == key(index.postings(nodes, graph, words, p))
        assert index.manifest(spark, path)["layout"] == "factored"


def test_factored_layout_without_any_row(spark, tmp_path):
    graph, _ = graph_of(spark, ANIMALS)
    nodes = spark.createDataFrame([], trees.NODES)
    index.write(index.postings(nodes, graph, {"dog": ["dog"]}, P), str(tmp_path / "lists"), P)
    assert index.scan(spark, str(tmp_path / "lists"), ["dog"]).count() == 0
    index.write_factored(nodes, graph, {"dog": ["dog"]}, str(tmp_path / "apart"), P)
    assert index.scan_factored(spark, str(tmp_path / "apart"), ["dog"], P).count() == 0


def test_near_concepts(spark):
    graph, ids = graph_of(spark, ANIMALS)
    nodes = spark.createDataFrame([(1, [1], "t", None, "x", ("s", ids["pup"]))], trees.NODES)
    got = [index.near_concepts(nodes, graph, h).count() for h in range(4)]
    assert got == [1, 2, 4, 5]


def test_cost_measures(spark, tmp_path):
    index.write(lists_of(spark, POSTINGS), str(tmp_path), P, buckets=2)
    assert measures.index_bytes(spark, str(tmp_path)) > 0
    times = measures.query_times(lambda words: index.scan(spark, str(tmp_path), words, 2), [["a"], ["a", "b"]], 1)
    assert [n for n, _ in times] == [1, 2] and all(s > 0 for _, s in times)


def test_normalisation_modes(spark):
    units = spark.createDataFrame([(1, ["a", "b"]), (2, ["a", "a"]), (3, ["c"])], "id long, tokens array<string>")
    from treeseek.functions import ir

    for mode in ("max_keyword", "max_global", "bound"):
        found = ir.scores(units, ["id"], {"a": ["a"], "b": ["b"]}, P.but(norm=mode)).agg(F.max("irs").alias("top"), F.min("irs").alias("low")).first()
        assert 0 < found.low <= found.top and (found.top == 1.0) == (mode != "bound")


def test_a_cluster_must_name_its_shared_folder():
    from types import SimpleNamespace as Fake

    from treeseek.cluster import shared_dir

    no_folder = Fake(getCheckpointDir=lambda: Fake(isDefined=lambda: False))
    session = Fake(conf=Fake(get=lambda name, default: default), sparkContext=Fake(master="spark://host:7077", _jsc=Fake(sc=lambda: no_folder)))
    with pytest.raises(ValueError, match="checkpoint"):
        shared_dir(session)
