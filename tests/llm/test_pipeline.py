import numpy as np
import pyarrow as pa
import pyarrow.parquet as pq
import pytest

import corpus_pipeline
from treeseek.llm import additive_quality, piece_scan
from treeseek.llm.queries import ORACLE_SQL, QUERIES, tokenizer_path

from .test_exact_and_shards import LOWER
from .test_simhash import brute as components
from .test_simhash import fingerprint
from .test_suffix_automaton import brute as contaminated

DATA = "/root/testdata/sf0.001"


def test_run_equals_brute_force(spark):
    docs = pq.read_table(f"{DATA}/documents.parquet").to_pylist()
    labels = {r["doc_id"]: r["quality"] for r in pq.read_table(f"{DATA}/labels.parquet").to_pylist()}
    bench = [(r["item_id"], r["text"]) for r in pq.read_table(f"{DATA}/benchmark.parquet").to_pylist()]
    x = additive_quality.measure(pa.array([d["text"] for d in docs], pa.string()))
    import zlib

    known = [i for i, d in enumerate(docs) if d["doc_id"] in labels and zlib.crc32(str(d["doc_id"]).encode()) % 4 != 2]
    xxh = {r.doc_id: r.h for r in spark.createDataFrame([(docs[i]["doc_id"],) for i in known], "doc_id long").selectExpr("doc_id", "xxhash64(doc_id) AS h").collect()}
    known.sort(key=lambda i: xxh[docs[i]["doc_id"]])
    model = additive_quality.fit(x[known], np.array([labels[docs[i]["doc_id"]] for i in known], float))
    left = [d for d, s in zip(docs, model.score(x), strict=True) if s >= 0.7]
    last = {}
    for d in left:
        last[(d["text"] or "").translate(LOWER)] = max(d["doc_id"], last.get((d["text"] or "").translate(LOWER), -1))
    left = [d for d in left if last[(d["text"] or "").translate(LOWER)] == d["doc_id"]]
    ids = [d["doc_id"] for d in left]
    root = components([fingerprint(d["text"]) for d in left], ids)
    left = [d for d, r in zip(left, root, strict=True) if d["doc_id"] == r]
    left = [d for d in left if not contaminated(d["text"], bench)[1]]
    library = piece_scan.pieces(tokenizer_path("piece_bpe_32k.model")).library
    want = {d["doc_id"]: library.encode(d["text"] or "") for d in left}
    got = {r.doc_id: list(r.ids) for r in corpus_pipeline.run(spark, DATA).collect()}
    assert got == want


def test_stages_keep_the_columns(spark):
    docs = spark.read.parquet(f"{DATA}/documents.parquet")
    for name, stage in corpus_pipeline.STAGES[:-1]:
        assert stage(spark, docs, DATA).columns == docs.columns, name


def test_stages_take_empty_tables_and_nulls(spark):
    docs = spark.read.parquet(f"{DATA}/documents.parquet").limit(0)
    odd = spark.createDataFrame([(None, None, None, None, None), (1, "", "en", "s", 0), (1, "", "en", "s", 0)], docs.schema)
    for _, stage in corpus_pipeline.STAGES:
        assert stage(spark, docs, DATA).count() == 0
        stage(spark, odd, DATA).collect()


def test_names():
    assert sorted(int(n[2:].split("_")[0]) for n in QUERIES) == list(range(1, 11))
    assert set(ORACLE_SQL) <= set(QUERIES)
    assert [n for n, _ in corpus_pipeline.STAGES] == ["quality", "exact", "near", "decontaminated", "encoded"]


@pytest.mark.parametrize("name", ["op2_histogram_shards", "op10_exact_dedup"])
def test_native_queries_have_no_python(spark, name):
    plan = QUERIES[name](spark, DATA)._jdf.queryExecution().executedPlan().toString()
    assert "Python" not in plan and "Arrow" not in plan and "Pandas" not in plan
