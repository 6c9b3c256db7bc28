import random

import pytest
from pyspark.sql import functions as F

from treeseek.functions import dewey as D
from treeseek.functions import ir
from treeseek.functions.text import phrase_tf, tokens
from treeseek.operators import association as A
from treeseek.operators import baselines, index, measures
from treeseek.operators import graph as G
from treeseek.operators import search as S
from treeseek.params import Params
from treeseek.sources import trees
from treeseek.sources.ontology import ConceptGraph

P = Params()


def graph_of(spark, edges, names=None):
    ids = {n: i + 1 for i, n in enumerate(sorted({x for a, _, b in edges for x in (a, b)} | set(names or ())))}
    concepts = spark.createDataFrame([("s", i, n, "k") for n, i in ids.items()], "system string, concept long, name string, kind string")
    rows = spark.createDataFrame([("s", ids[a], r, ids[b]) for a, r, b in edges], "system string, src long, rel string, dst long")
    return ConceptGraph(concepts, rows), ids


def spread(spark, graph, ids, seed, p, keep_restrictions=False):
    start = spark.createDataFrame([("w", "s", ids[seed], 1.0)], "keyword string, system string, c long, cs double")
    found = A.propagate(start, G.propagation_edges(graph, p), p).collect()
    names = {i: n for n, i in ids.items()}
    return {names[r.concept]: round(r.cs, 6) for r in found if r.concept in names and names[r.concept] != seed}


ANIMALS = [("dog", "is_a", "mammal"), ("cat", "is_a", "mammal"), ("pup", "is_a", "dog"), ("dog", "lives_in", "house"), ("cat", "lives_in", "house")]
RULES = {
    ("graph", "dog"): {"mammal": 0.5, "pup": 0.5, "house": 0.5, "cat": 0.25}, ("graph", "house"): {"dog": 0.5, "cat": 0.5, "pup": 0.25, "mammal": 0.25}, ("graph", "mammal"): {"dog": 0.5, "cat": 0.5, "pup": 0.25, "house": 0.25},
    ("taxo", "dog"): {"mammal": 0.5, "pup": 1, "cat": 0.5}, ("taxo", "house"): {}, ("taxo", "mammal"): {"dog": 1, "cat": 1, "pup": 1},
    ("roles", "dog"): {"mammal": 0.5, "pup": 1, "cat": 0.5, "house": 0.25}, ("roles", "house"): {"dog": 0.5, "cat": 0.5, "pup": 0.5, "mammal": 0.25}, ("roles", "mammal"): {"dog": 1, "cat": 1, "pup": 1, "house": 0.25},
}


def test_rules_of_the_methods(spark):
    graph, ids = graph_of(spark, ANIMALS)
    for (method, seed), want in RULES.items():
        assert spread(spark, graph, ids, seed, P.but(method=method)) == want, (method, seed)
        if method == "roles":
            assert spread(spark, graph, ids, seed, P.but(method="roles_dl")) == want


def test_shared_filler_tells_the_views_apart(spark):
    graph, ids = graph_of(spark, [("x", "at", "s"), ("y", "at", "s")])
    assert spread(spark, graph, ids, "x", P) == {"s": 0.25, "y": 0.125}
    assert spread(spark, graph, ids, "x", P.but(method="roles_dl")) == {"s": 0.25, "y": 0.5}
    for method in ("roles", "roles_dl"):
        assert spread(spark, graph, ids, "x", P.but(method=method, alpha=1.0)) == {"s": 0.5, "y": 0.5}


def test_climbing_and_turning(spark):
    graph, ids = graph_of(spark, [("a", "is_a", "p"), ("b", "is_a", "p"), *[(f"c{i}", "is_a", "q") for i in range(10)]])
    assert spread(spark, graph, ids, "a", P.but(method="taxo")) == {"p": 0.5, "b": 0.5}
    assert spread(spark, graph, ids, "a", P.but(method="taxo", turns="none")) == {"p": 0.5}
    assert spread(spark, graph, ids, "c0", P.but(method="taxo")) == {}


def test_cycles_end_and_strategies_agree(spark):
    rng = random.Random(3)
    edges = [("a", "r", "b"), ("b", "r", "a"), *[(f"n{rng.randrange(12)}", rng.choice(["is_a", "r", "q"]), f"n{rng.randrange(12)}") for _ in range(30)]]
    edges = [e for e in dict.fromkeys(edges) if e[0] != e[2]]
    graph, ids = graph_of(spark, edges)
    seeds = spark.createDataFrame([("w", "s", ids["n1"], 1.0), ("w", "s", ids["a"], 0.4), ("v", "s", ids["n2"], 0.7)], "keyword string, system string, c long, cs double")
    maps = {}
    for method in ("graph", "taxo", "roles", "roles_dl"):
        p = P.but(method=method)
        e = G.propagation_edges(graph, p)
        maps[method] = {(r.keyword, r.concept): r.cs for r in A.propagate(seeds, e, p).collect()}
        other = {(r.keyword, r.concept): r.cs for r in A.propagate(seeds, e, p.but(strategy="per_seed")).collect()}
        assert maps[method] == pytest.approx(other)
    unrolled = {(r.keyword, r.concept): r.cs for r in A.graph_unrolled(seeds, G.propagation_edges(graph, P.but(method="graph")), P.but(method="graph")).collect()}
    assert unrolled == pytest.approx(maps["graph"])
    for low, high in (("taxo", "roles"), ("roles", "roles_dl")):
        assert all(maps[high].get(k, 0) >= v - 1e-9 for k, v in maps[low].items())
    p = P.but(method="roles", alpha=0.0)
    nothing = {(r.keyword, r.concept): r.cs for r in A.propagate(seeds, G.propagation_edges(graph, p), p).collect()}
    assert nothing == pytest.approx(maps["taxo"])


POSTINGS = {"a": {"1.0.0": 0.8, "1.1.0": 0.4, "2": 0.5, "3.0": 0.9, "4.0": 1.0, "5.0": 0.5, "5.1": 0.6}, "b": {"1.0.1": 0.6, "1.1.1": 1.0, "2.0": 0.4, "3.0": 0.9, "5.0": 0.5, "5.2": 0.6}}


def lists_of(spark, lists):
    rows = [(int(d.split(".")[0]), [int(x) for x in d.split(".")], k, v) for k, own in lists.items() for d, v in own.items()]
    return spark.createDataFrame(rows, "doc_id long, dewey array<long>, keyword string, ns double")


def shown(df):
    return {(".".join(map(str, r.node)), round(r.score, 6)) for r in df.collect()}


def test_worked_query(spark):
    lists, q = lists_of(spark, POSTINGS), {"q": ["a", "b"]}
    r0 = {("1", 0.45), ("1.0", 0.7), ("1.1", 0.7), ("2", 0.7), ("3", 0.9), ("3.0", 1.8), ("5", 0.6), ("5.0", 1.0)}
    smallest = {("3.0", 1.8), ("5.0", 1.0), ("1.0", 0.7), ("1.1", 0.7), ("2", 0.7)}
    assert shown(S.covering(lists, q, P)) == r0
    assert shown(S.evaluate(lists, q, P)) == shown(S.evaluate(lists, q, P, "stack")) == smallest
    assert shown(S.evaluate(lists, q, P.but(semantics="exclusive"))) == smallest | {("5", 0.6)}
    assert [".".join(map(str, r.node)) for r in S.ranked(S.evaluate(lists, q, P), 4).orderBy("rank").collect()] == ["3.0", "5.0", "1.0", "1.1"]
    flat = shown(S.covering(lists, q, P.but(delta_doc=1.0)))
    assert ("5", 1.2) in flat and ("1", 1.8) in flat


def test_engines_agree_on_random_trees(spark):
    rng = random.Random(9)
    lists = {k: {} for k in "abc"}
    nodes = set()
    for _ in range(160):
        d = [rng.randrange(6), *[rng.randrange(3) for _ in range(rng.randrange(4))]]
        lists[rng.choice("abc")][".".join(map(str, d))] = rng.choice([0.25, 0.5, 1.0])
        nodes |= {tuple(d[:i]) for i in range(1, len(d) + 1)}
    frame = lists_of(spark, lists)
    tree = spark.createDataFrame([(d[0], list(d)) for d in nodes], "doc_id long, dewey array<long>")
    for words in (["a"], ["a", "b"], ["a", "b", "c"]):
        plan = shown(S.evaluate(frame, {"q": words}, P))
        assert plan == shown(S.evaluate(frame, {"q": words}, P, "stack")) == shown(baselines.brute_force(tree, frame, words, P))
        assert plan <= shown(S.covering(frame, {"q": words}, P))


def test_query_edge_cases(spark):
    lists = lists_of(spark, POSTINGS)
    assert shown(S.evaluate(lists, {"q": ["A", "a"]}, P)) == shown(S.evaluate(lists, {"q": ["a"]}, P))
    assert S.evaluate(lists, {"q": ["a", "zzz"]}, P).count() == 0
    for bad in ([], ["  "]):
        with pytest.raises(ValueError):
            S.parse({"q": bad})


def test_relevance_values(spark):
    row = spark.range(1)
    value = lambda length: row.select(ir.bm25(F.lit(1), F.lit(2), F.lit(4), F.lit(length), F.lit(2.5)).alias("x")).first().x
    assert value(2) == pytest.approx(0.754913, abs=1e-6) and value(3) == pytest.approx(0.640724, abs=1e-6)


def test_phrases(spark):
    tf = lambda text, phrase: spark.range(1).select(phrase_tf(tokens(F.lit(text)), phrase).alias("n")).first().n
    assert tf("Red widget red-widget", ["red", "widget"]) == 2
    assert tf("red widget red widget", ["widget", "red"]) == 1
    assert tf("red big widget", ["red", "widget"]) == 0
    assert tf("x", ["red", "widget"]) == 0 and tf("", ["a"]) == 0


def test_dewey(spark):
    rows = spark.createDataFrame([([1, 0],), ([1, 0, 9, 2],), ([1, 0, 10],), ([1, 2],), ([1, 10],)], "d array<long>")
    assert [r.d for r in rows.orderBy("d").collect()] == [[1, 0], [1, 0, 9, 2], [1, 0, 10], [1, 2], [1, 10]]
    one = rows.where("size(d) = 4").select(
        D.as_text("d").alias("t"), D.parse(D.as_text(F.col("d"))).alias("p"), D.parent(F.col("d")).alias("up"), D.lca(F.col("d"), F.array(*[F.lit(x).cast("long") for x in (1, 0, 10)])).alias("l"),
        D.distance(F.col("d"), F.array(*[F.lit(x).cast("long") for x in (1, 2)])).alias("n"), D.is_ancestor(F.array(F.lit(1).cast("long")), F.col("d")).alias("a"),
    ).first()
    assert (one.t, one.p, one.up, one.l, one.n, one.a) == ("1.0.9.2", [1, 0, 9, 2], [1, 0, 9], [1, 0], 4, True)
    D.register_sql(spark)
    assert spark.sql("SELECT dewey_str(array(1L, 2L)), dewey_is_prefix(array(1L), array(1L, 2L)), round(bm25(1, 2, 4, 2, 2.5), 6)").first()[:] == ("1.2", True, 0.754913)


def test_markup(spark):
    xml = '<rec id="9"><visit season="winter"><find code="12" sys="1" label="cat"/><note>milk</note></visit></rec>'
    frame = spark.createDataFrame([(7, xml), (8, xml[:-6]), (9, None)], "doc long, x string")
    rows = {(r.doc_id, ".".join(map(str, r.dewey))): (r.text, r.onto and (r.onto.system, r.onto.concept)) for r in trees.from_xml(frame, "doc", "x").collect()}
    want = {"": ("rec", None), ".0": ("visit season winter", None), ".0.0": ("find label cat", ("1", 12)), ".0.1": ("note milk", None)}
    assert rows == {(d, f"{d}{k}"): v for d in (7, 8) for k, v in want.items()}
    html = [(p, t) for p, t, _, _ in trees.markup_tree("<p><b>x<br><p>y</i>", True)]
    assert html == [([0], "p"), ([0, 0], "b"), ([0, 0, 0], "br"), ([1], "p")]


def ranks(spark, items):
    return spark.createDataFrame([("q", x, i + 1) for i, x in enumerate(items)], "qid string, item string, rank int")


@pytest.mark.parametrize(("a", "b", "want"), [("abc", "bad", 2), ("ab", "cd", 5), ("abc", "cba", 3), ("abc", "dab", 3), ("abc", "abc", 0)])
def test_kendall(spark, a, b, want):
    for x, y in ((a, b), (b, a)):
        assert measures.kendall_topk(ranks(spark, x), ranks(spark, y), norm="none").first().distance == want


def test_kendall_extremes(spark):
    full, other = [f"a{i}" for i in range(20)], [f"b{i}" for i in range(20)]
    assert measures.kendall_topk(ranks(spark, full), ranks(spark, other), norm="none").first().distance == 590
    assert measures.kendall_topk(ranks(spark, full), ranks(spark, []), norm="none").first().distance == 95
    assert measures.kendall_topk(ranks(spark, full), ranks(spark, other)).first().distance == 1


def test_relevance_table(spark):
    table = {"TEXT": [5, 5, 3, 0, 0, 0, 0], "GRAPH": [5, 5, 3, 3, 0, 1, 0], "TAXO": [5, 5, 0, 0, 1, 1, 0], "ROLES": [5, 5, 3, 3, 0, 2, 0]}
    results = [(f"q{q}", m, r + 1, f"{m}{q}{r}") for m, row in table.items() for q in range(7) for r in range(5)]
    rels = [(f"q{q}", f"{m}{q}{r}") for m, row in table.items() for q, n in enumerate(row) for r in range(n)] + [(f"q{q}", f"none{q}") for q in range(7)]
    out = measures.relevant_at_k(spark.createDataFrame(results, "qid string, method string, rank int, item string"), spark.createDataFrame(rels, "qid string, item string"))
    means = {r.method: round(r.m, 3) for r in out.groupBy("method").agg(F.avg("relevant").alias("m")).collect()}
    assert means == {"TEXT": 1.857, "GRAPH": 2.429, "TAXO": 1.714, "ROLES": 2.571}


def test_node_scores_and_absent_concepts(spark):
    nodes = spark.createDataFrame([(1, [1], "t", None, "milk", ("s", 5)), (1, [1, 0], "t", None, "milk milk", None), (2, [2], "t", None, None, ("s", 99))], trees.NODES)
    irs = index.text_scores(nodes, {"milk": ["milk"]}, P)
    cs = spark.createDataFrame([("milk", "s", 5, 0.5)], "keyword string, system string, concept long, cs double")
    found = {(r.doc_id, tuple(r.dewey)): r.ns for r in index.combined(index.node_scores(nodes, irs.withColumn("irs", F.lit(0.3)), cs, P)).collect()}
    assert found == {(1, (1,)): 0.5, (1, (1, 0)): 0.3}
    assert index.postings(nodes.limit(0), None, {"milk": ["milk"]}, P.but(method="text")).count() == 0


def test_index_scan_prunes(spark, tmp_path):
    lists = lists_of(spark, POSTINGS)
    index.write(lists, str(tmp_path), P, buckets=4)
    back = index.scan(spark, str(tmp_path), ["a"], buckets=4)
    assert back.count() == len(POSTINGS["a"])
    plan = back._jdf.queryExecution().executedPlan().toString()
    assert "PartitionFilters" in plan and "In(keyword" in plan or "EqualTo(keyword" in plan
    assert index.manifest(spark, str(tmp_path))["method"] == "roles"


def test_results_move_once(spark):
    """One exchange by (query, document) serves the gate, the coverage and the specificity test."""
    plan = S.evaluate(lists_of(spark, POSTINGS), {"q": ["a", "b"]}, P)._jdf.queryExecution().executedPlan().toString()
    assert plan.count("Exchange hashpartitioning") == 1 and "CartesianProduct" not in plan and "NestedLoop" not in plan


def test_decay_of_one_reaches_everything_connected(spark):
    graph = chain_graph(spark, 4)
    p = Params(method="graph", delta_onto=1.0)
    got = {r.concept: r.cs for r in A.concept_map(graph, {"c0": ["c0"]}, p).collect()}
    assert got == {0: 1.0, 1: 1.0, 2: 1.0, 3: 1.0}
    near = {r.concept for r in A.concept_map(graph, {"c0": ["c0"]}, p.but(delta_onto=0.0)).collect()}
    assert near == {0}


def chain_graph(spark, n):
    concepts = spark.createDataFrame([("s", i, f"c{i}", "k") for i in range(n)], "system string, concept long, name string, kind string")
    return ConceptGraph(concepts, spark.createDataFrame([("s", i, "is_a", i + 1) for i in range(n - 1)], "system string, src long, rel string, dst long"))


def test_origins_name_the_seed_and_the_steps(spark):
    got = {(r.concept, r.origin, r.hops, round(r.cs, 6)) for r in A.origins(chain_graph(spark, 4), {"c0": ["c0"]}, Params(method="graph")).collect()}
    assert got == {(0, 0, 0, 1.0), (1, 0, 1, 0.5), (2, 0, 2, 0.25), (3, 0, 3, 0.125)}


def test_parameters_are_checked():
    for bad in ({"alpha": 1.5}, {"delta_onto": -0.1}, {"delta_doc": 2}, {"k": 0}, {"engine": "x"}, {"p_kendall": 1.1}):
        with pytest.raises(ValueError):
            Params(**bad)


def test_kendall_looks_at_the_first_k_only(spark):
    assert measures.kendall_topk(ranks(spark, "abcd"), ranks(spark, "abdc"), k=2, norm="none").first().distance == 0
    assert measures.kendall_topk(ranks(spark, "abcd"), ranks(spark, "abdc"), k=4, norm="none").first().distance == 1


def test_methods_without_results_count_zero(spark):
    results = spark.createDataFrame([("q0", "A", 1, "x"), ("q0", "A", 2, "y")], "qid string, method string, rank int, item string")
    qrels = spark.createDataFrame([("q0", "x"), ("q1", "z")], "qid string, item string")
    table = {(r.method, r.qid): r.relevant for r in measures.relevant_at_k(results, qrels, methods=["A", "B"]).collect()}
    assert table == {("A", "q0"): 1, ("A", "q1"): 0, ("B", "q0"): 0, ("B", "q1"): 0}
    rows = {(r.method, r.qid): (r.precision, r.recall, r.empty) for r in measures.precision_recall(results, qrels, 2, ["A", "B"]).collect()}
    assert rows == {("A", "q0"): (0.5, 1.0, False), ("A", "q1"): (0.0, 0.0, True), ("B", "q0"): (0.0, 0.0, True), ("B", "q1"): (0.0, 0.0, True)}


@pytest.mark.parametrize("m", [31, 32, 40])
def test_many_keywords(spark, m):
    words = [f"k{i}" for i in range(m)]
    lists = spark.createDataFrame([(1, [1, i], w, 1.0) for i, w in enumerate(words)] + [(2, [2, i], w, 1.0) for i, w in enumerate(words[1:])], "doc_id long, dewey array<long>, keyword string, ns double")
    got = S.evaluate(lists, {"q": words}, P).collect()
    assert [(r.doc_id, r.node, r.score) for r in got] == [(1, [1], m * 0.5)]


def test_too_many_keywords():
    with pytest.raises(ValueError):
        S.parse({"q": [f"k{i}" for i in range(63)]})
