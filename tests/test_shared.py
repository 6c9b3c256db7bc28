import random

from pyspark.sql import functions as F

from treeseek.functions import ir
from treeseek.functions.text import phrase_tf
from treeseek.params import Params
from treeseek.plans import workloads as X
from treeseek.sources.tables import Tables

P = Params()


def test_methods_share_one_count_of_the_nodes(spark, monkeypatch):
    seen = []
    monkeypatch.setattr(ir, "counted", lambda units, ids, keywords, f=ir.counted: seen.append(tuple(ids)) or f(units, ids, keywords))
    found = X.all_methods(Tables(spark, "/root/testdata/sf0.001"), {"w7": X.W["w7"]}, P.but(k=5))
    assert {r.method for r in found.select("method").distinct().collect()} == {"graph", "taxo", "roles"}
    assert seen.count(("doc_id", "dewey")) == 1


def test_keyword_counts_equal_those_of_each_phrase(spark):
    rng = random.Random(3)
    units = spark.createDataFrame([(i, [rng.choice("abcd") for _ in range(rng.randrange(7))]) for i in range(60)] + [(60, [])], "id long, tokens array<string>")
    keywords = {"a": ["a"], "b": ["b"], "a b": ["a", "b"], "a a": ["a", "a"], "b c a": ["b", "c", "a"], "z": ["z"]}
    want = {(r.id, k, r[k], r.length) for k, w in keywords.items() for r in units.select("id", phrase_tf(F.col("tokens"), w).alias(k), F.size("tokens").alias("length")).where(F.col(k) > 0).collect()}
    assert {tuple(r) for r in ir.keyword_counts(units, ["id"], keywords).collect()} == want
    assert {r.keyword for r in ir.keyword_counts(units, ["id"], {"a": ["a"]}).collect()} == {"a"}
