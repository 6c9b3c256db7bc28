import os
import random

import duckdb
import pytest

from treeseek.operators import association as A
from treeseek.operators import index
from treeseek.params import Params
from treeseek.plans.queries import ORACLE_SQL, QUERIES
from treeseek.sources import trees
from treeseek.sources.ontology import ConceptGraph

P = Params(method="graph")
SMALL = "/root/testdata/sf0.001"


def cost_by_sql():
    """``index_cost`` in SQL: (keywords, postings) of each method."""
    base = duckdb.connect()
    for name in os.listdir(SMALL):
        base.execute(f"CREATE VIEW {name.removesuffix('.parquet')} AS SELECT * FROM '{SMALL}/{name}'")
    return {m: (k, n) for m, k, n in base.execute(ORACLE_SQL["index_cost"]).fetchall()}


@pytest.mark.parametrize("method", ["text", "graph", "roles"])
def test_made_postings_equal_combined_rows(spark, method):
    """All words; nodes of several rows, that cite several concepts, one twice, none, or one without a map; words that text and concept both give."""
    rng = random.Random(5)
    words = "ant bee cow dog".split()
    graph = ConceptGraph(
        spark.createDataFrame([("s", i, " ".join(rng.choices(words, k=2)), "k") for i in range(20)], "system string, concept long, name string, kind string"),
        spark.createDataFrame([("s", rng.randrange(20), rng.choice(["is_a", "r"]), rng.randrange(20)) for _ in range(15)], "system string, src long, rel string, dst long"),
    )
    cite = lambda: rng.choice([None, ("s", rng.randrange(20)), ("s", rng.randrange(25)), ("s", None)])
    nodes = spark.createDataFrame([(i % 7, [i % 7, i % 40], "t", None, rng.choice([None, " ".join(rng.choices([*words, "yak"], k=2))]), cite()) for i in range(400)], trees.NODES)
    p = P.but(method=method)
    irs, reached = index.text_scores(nodes, None, p), None if method == "text" else A.concept_map(graph, None, p)
    shown = lambda rows: sorted((r.doc_id, tuple(r.dewey), r.keyword, round(r.ns, 9)) for r in rows.collect())
    one = nodes.dropDuplicates(["doc_id", "dewey"])
    for some in (nodes, one):
        irs = index.text_scores(some, None, p)
        assert shown(index.made(index.gathered(some, irs), reached)) == shown(index.combined(index.node_scores(some, irs, reached, p)))


def test_index_cost_counts_made_lists_of_all_words(spark, monkeypatch):
    """Before, it counted words and citations of 36 words and made no list."""
    monkeypatch.setattr(index, "list_lengths", lambda *_, **__: pytest.fail("lists were not made"))
    found = {r.method: (r.keywords, r.postings) for r in QUERIES["index_cost"](spark, SMALL).collect()}
    assert found == cost_by_sql() and found["roles"][0] > 400


def test_creation_times_store_the_lists_of_all_words(spark):
    found = {r.method: r for r in QUERIES["creation_times"](spark, SMALL).collect()}
    assert {m: r.postings for m, r in found.items()} == {m: n for m, (_, n) in cost_by_sql().items()}
    assert {r.keywords for r in found.values()} == {QUERIES["vocab_full"](spark, SMALL).count()}


def test_query_times_score_the_nodes_once_and_rank_in_batches(spark, monkeypatch):
    """Before, each method scored the nodes' texts again and each query sorted all its results."""
    from treeseek.operators import levels

    seen, firsts = [], []
    monkeypatch.setattr(index, "text_scores", lambda nodes, keywords, p, f=index.text_scores: seen.append(p.method) or f(nodes, keywords, p))
    monkeypatch.setattr(levels, "evaluate", lambda *a, f=levels.evaluate, **kw: firsts.append(kw.get("k")) or f(*a, **kw))
    rows = QUERIES["query_times"](spark, SMALL).collect()
    assert len(seen) == 1 and set(firsts) == {10}
    assert [(r.method, r.keywords) for r in rows] == [(m, n) for m in ("text", "graph", "taxo", "roles") for n in range(1, 6)]


def test_first_results_of_stored_lists_are_those_of_all_results(spark):
    from treeseek.operators import search as S

    rng = random.Random(3)
    lists = spark.createDataFrame([(d, [d, i], w, rng.choice([0.25, 0.5, 1.0])) for d in range(60) for i in range(3) for w in "abc" if rng.random() < 0.6], "doc_id long, dewey array<long>, keyword string, ns double")
    for own in ({"q": ["a"]}, {"q": ["a", "b"]}, {"q": ["a", "b", "c"]}):
        shown = [sorted((r["rank"], r.doc_id, tuple(r.node), r.score) for r in S.ranked(S.evaluate(lists, own, P, k=k), 5).collect()) for k in (None, 5)]
        assert shown[0] == shown[1] and len(shown[0]) == 5
