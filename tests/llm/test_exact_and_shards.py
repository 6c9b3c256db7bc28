import hashlib
import string
import uuid
import zlib

import pytest

from treeseek.llm import exact_dedup, histogram_shards

DOCS = "doc_id long, text string, lang string, digest string, row_no long"
LOWER = str.maketrans(string.ascii_uppercase, string.ascii_lowercase)


def rows(pairs):
    return [(i, t, "en", "x", 7) for i, t in pairs]


CASES = [(3, "Abc"), (1, "aBC"), (2, "abd"), (4, None), (5, ""), (6, "É"), (7, "é"), (8, "x" * 200_000), (9, "X" * 200_000), (None, "abc"), (None, "lone"), (9, "X" * 200_000)]


def test_exact_decisions(spark):
    found = [r.asDict() for r in exact_dedup.decide(spark.createDataFrame(rows(CASES), DOCS)).collect()]
    assert len(found) == len(CASES)
    groups = {}
    for i, t in CASES:
        groups.setdefault((t or "").translate(LOWER), []).append(i)
    by_digest = {hashlib.sha256(t.encode()).digest(): ids for t, ids in groups.items()}
    for d, ids in by_digest.items():
        mine = [r for r in found if bytes(r["digest"]) == d]
        assert sorted(str(r["doc_id"]) for r in mine) == sorted(map(str, ids))
        top = max((i for i in ids if i is not None), default=None)
        assert {(r["keep_id"], r["group_size"]) for r in mine} == {(top, len(ids))}
        assert [r["doc_id"] for r in mine if r["kept"]] == [top]


def test_keep_one_keeps_columns(spark):
    kept = exact_dedup.keep_one(spark.createDataFrame(rows(CASES), DOCS))
    assert kept.columns == ["doc_id", "text", "lang", "digest", "row_no"]
    assert sorted(str(r.doc_id) for r in kept.collect()) == sorted(["3", "2", "5", "6", "7", "9", "None"])
    assert exact_dedup.keep_one(spark.createDataFrame([], DOCS)).count() == 0


def test_index_is_persistent_and_repeatable(spark):
    index = exact_dedup.DigestIndex(spark, f"idx_{uuid.uuid4().hex}", buckets=4)
    first = spark.createDataFrame(rows([(1, "a"), (2, "b")]), DOCS)
    second = spark.createDataFrame(rows([(10, "B"), (11, "c"), (12, "c")]), DOCS)
    exact_dedup.decide(first, index, "one").collect()
    for _ in range(2):  # a batch that is run again decides the same and adds nothing
        got = {r.doc_id: (r.keep_id, r.kept) for r in exact_dedup.decide(second, index, "two").collect()}
        assert got == {10: (2, False), 11: (12, False), 12: (12, True)}
        assert index.frame().count() == 3
    index.drop()


@pytest.mark.parametrize("shards", [1, 3, 8])
def test_histogram_shards(spark, shards):
    pairs = [(i, "x" * (i * 37 % 200)) for i in range(400)] + [(7, "y" * (k % 50)) for k in range(200)] + [(None, None), (500, "")]
    out = histogram_shards.shard(spark.createDataFrame(rows(pairs), DOCS), shards=shards).collect()
    assert len(out) == len(pairs)
    assert all(r["size"] == len((r["text"] or "").encode()) + 1 for r in out)
    total, by = sum(r["size"] for r in out), {}
    for r in out:
        by.setdefault(r["shard"], []).append(r)
    assert len(by) == shards
    for own in by.values():
        assert sorted(r["slot"] for r in own) == list(range(len(own)))
        assert abs(sum(r["size"] for r in own) - total / shards) <= 0.01 * total / shards + 400
    ordered = sorted(out, key=lambda r: (r["shard"], r["slot"]))
    keys = [-1 if r["doc_id"] is None else r["doc_id"] for r in ordered]
    assert keys == sorted(keys)


def test_histogram_shards_edges(spark):
    assert histogram_shards.shard(spark.createDataFrame([], DOCS)).count() == 0
    one = histogram_shards.shard(spark.createDataFrame(rows([(5, "a")]), DOCS)).collect()
    assert [(r.slot, r["size"]) for r in one] == [(0, 2)]
    far = histogram_shards.shard(spark.createDataFrame(rows([(-(1 << 62), "a"), (1 << 62, "b"), ((1 << 63) - 1, "c")]), DOCS), shards=3).collect()
    assert sorted(r.shard for r in far) == [0, 1, 2]


def test_histogram_query_columns(spark, tmp_path):
    from treeseek.llm import queries

    spark.createDataFrame(rows(CASES), DOCS).write.parquet(f"{tmp_path}/documents.parquet")
    out = queries.op2_histogram_shards(spark, str(tmp_path)).collect()
    assert sorted((str(r.doc_id), r["size"], r.text_crc32) for r in out) == sorted((str(i), len((t or "").encode()) + 1, zlib.crc32((t or "").encode())) for i, t in CASES)


def test_histogram_query_reads_whole_rows_from_shards(spark, tmp_path):
    from treeseek.llm import queries

    docs = spark.createDataFrame([(i, f"text {i} " * (i % 40), "en") for i in range(300)] + [(None, None, None)], "doc_id long, text string, lang string")
    docs.write.parquet(f"{tmp_path}/documents.parquet")
    out = queries.op2_histogram_shards(spark, str(tmp_path))
    files = out.inputFiles()
    assert files and all("/shard=" in f for f in files)
    assert len({f.split("/shard=")[1].split("/")[0] for f in files}) == 8
    whole = spark.read.parquet(files[0].split("/shard=")[0])
    assert sorted(map(str, whole.select(*docs.columns).collect())) == sorted(map(str, docs.collect()))
    assert sorted((r.shard, r.slot, str(r.doc_id)) for r in whole.collect()) == sorted((r.shard, r.slot, str(r.doc_id)) for r in out.collect())
    for f in files:
        slots = [r.slot for r in spark.read.parquet(f).coalesce(1).collect()]
        assert slots == sorted(slots)


def test_write_shards_of_nothing(spark, tmp_path):
    assert histogram_shards.write_shards(spark.createDataFrame([], DOCS), f"{tmp_path}/none").count() == 0


def test_dedup_query_goes_through_the_index(spark, tmp_path, monkeypatch):
    from treeseek.llm import queries

    spark.createDataFrame(rows(CASES), DOCS).write.parquet(f"{tmp_path}/documents.parquet")
    added = []
    monkeypatch.setattr(exact_dedup.DigestIndex, "_add", lambda self, new, add=exact_dedup.DigestIndex._add: (added.append(new._jdf.queryExecution().optimizedPlan().toString()), add(self, new))[1])
    out = queries.op10_exact_dedup(spark, str(tmp_path))
    assert len(added) == 2 and "LeftAnti" in added[1]
    assert any("digest_index_" in f for f in out.inputFiles())
    got = sorted(map(str, out.select("doc_id", "keep_id", "group_size", "kept").collect()))
    assert got == sorted(map(str, exact_dedup.decide(spark.read.parquet(f"{tmp_path}/documents.parquet")).select("doc_id", "keep_id", "group_size", "kept").collect()))
