import random

import pytest
from pyspark.sql import functions as F

from treeseek.llm import additive_quality, exact_dedup, histogram_shards, html_content, piece_scan, simhash, sparse_suffixes, suffix_automaton, url_filter
from treeseek.llm.queries import tokenizer_path
from treeseek.llm.rows import MARK, _plain_scan, numbered

N = 3000


@pytest.fixture(scope="module")
def shapes(spark, tmp_path_factory):
    """The same rows, each text twice and a wide column beside them, from a scan and behind a shuffle and a join."""
    path = str(tmp_path_factory.mktemp("wide") / "t")
    rng = random.Random(1)
    word = lambda: "".join(rng.choice("abcdefghijklmnopqrst") for _ in range(5))
    texts = [" ".join(word() for _ in range(60)) for _ in range(N // 2)]
    rows = [(i, texts[i % len(texts)], "w" * 400 + str(i)) for i in range(N)]
    spark.createDataFrame(rows, "doc_id long, text string, wide string").repartition(7).write.parquet(path)
    scan = spark.read.parquet(path)
    ids = spark.range(N).withColumnRenamed("id", "doc_id")
    return {"scan": scan, "repartition": scan.repartition(64, "doc_id"), "join": scan.join(ids.hint("merge"), "doc_id").select(*scan.columns)}


def test_plain_scans_are_told_apart(shapes):
    assert _plain_scan(shapes["scan"]) and _plain_scan(shapes["scan"].select("text", F.lit(1)))
    assert not _plain_scan(shapes["repartition"]) and not _plain_scan(shapes["join"]) and not _plain_scan(shapes["scan"].limit(5))
    again = numbered(shapes["repartition"])
    assert again.select(MARK).exceptAll(again.select("wide", MARK).select(MARK)).count() == 0


@pytest.mark.parametrize("shape", ["scan", "repartition", "join"])
def test_rows_are_kept_behind_a_shuffle(spark, shapes, shape):
    spark.conf.set("spark.sql.adaptive.advisoryPartitionSizeInBytes", "64k")
    docs = shapes[shape]
    try:
        kept = exact_dedup.keep_one(docs)
        assert sorted(r.doc_id for r in kept.select("doc_id").collect()) == list(range(N // 2, N))
        assert kept.columns == docs.columns
        near = simhash.keep_one(docs)
        assert sorted(r.doc_id for r in near.select("doc_id").collect()) == list(range(N // 2))
        spans = sparse_suffixes.repeats(docs).collect()
        assert len(spans) == N and {(r.start, r.stop) for r in spans} == {(0, 60)}
        assert sum(r.original for r in spans) == N // 2
        labels = docs.select("doc_id", (F.col("doc_id") % 2).cast("int").alias("quality"))
        good = additive_quality.keep_good(docs, labels, rounds=2).count()
        assert good == additive_quality.keep_good(shapes["scan"], labels, rounds=2).count()
        out = histogram_shards.shard(docs, shards=3).select("shard", "slot").collect()
        assert len({tuple(r) for r in out}) == N
    finally:
        spark.conf.unset("spark.sql.adaptive.advisoryPartitionSizeInBytes")


def test_several_parts_of_a_benchmark_behind_a_shuffle(spark, shapes, monkeypatch):
    monkeypatch.setattr(suffix_automaton, "PART_BYTES", 1500)
    items = shapes["scan"].where("doc_id < 20").select(F.col("doc_id").alias("item_id"), "text")
    hit = suffix_automaton.contamination(shapes["repartition"], items, ["doc_id", "wide"])
    assert sorted(r.doc_id for r in hit.where("size(items) > 0").collect()) == [*range(20), *range(N // 2, N // 2 + 20)]
    assert hit.count() == N


def test_clashing_columns(spark):
    names = ["spans", "n_words", "bytes", "items", "longest", "score", "predicted", "measures", "n_chars", "ids", "n_tokens", "same", "size", "shard", "slot", "key", "row_no", "host", "rule", "fp", "digest"]
    text = " ".join(f"w{i}" for i in range(30))
    docs = spark.createDataFrame([(1, text, *names), (2, None, *names), (2, text.upper(), *names)], "doc_id long, text string, " + ", ".join(f"{n} string" for n in names))
    columns = docs.columns
    whole = lambda df: sorted(map(str, df.collect()))
    none = spark.createDataFrame([], "item_id long, text string")
    assert whole(suffix_automaton.remove(docs, none)) == whole(docs)
    assert whole(exact_dedup.keep_one(docs)) == whole(docs.where("not (doc_id = 1)"))
    assert simhash.keep_one(docs).columns == columns
    assert additive_quality.keep_good(docs, spark.createDataFrame([], "doc_id long, quality int"), threshold=0.5).columns == columns
    found = suffix_automaton.contamination(docs, none, columns)
    assert found.columns == [*(f"{c}_in" if c in ("n_words", "spans", "bytes", "items", "longest") else c for c in columns), "n_words", "spans", "bytes", "items", "longest"]
    assert {r.spans_in for r in found.collect()} == {"spans"}
    page = html_content.extract(docs.withColumn("html", F.lit("<p>a")), ["text", "n_chars"])
    assert page.columns == ["text_in", "n_chars_in", "text", "n_chars"]
    assert url_filter.judge(docs, ["host", "doc_id"], url="text").columns[:2] == ["host_in", "doc_id"]
    pieces = piece_scan.encode(docs, tokenizer_path("piece_bpe_32k.model"), ["doc_id", "ids", "n_tokens"], giant=20, size=40)
    assert pieces.columns[:3] == ["doc_id", "ids_in", "n_tokens_in"] and pieces.where("same").count() == 3
    shards = histogram_shards.shard(docs, shards=2)
    assert shards.columns == [*(f"{c}_in" if c in ("size", "shard", "slot") else c for c in columns), "size", "shard", "slot"]
