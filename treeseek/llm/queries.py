"""Thin queries: each applies one operator with production parameters to its whole table."""

from __future__ import annotations

import os
import string
import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import additive_quality, exact_dedup, histogram_shards, html_content, piece_scan, range_coder, simhash, sparse_suffixes, suffix_automaton, url_filter
from .cluster import scratch


def _table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def tokenizer_path(name: str) -> str:
    """Where a public tokenizer file lies: in the folder ``TOKENIZER_DIR`` names, or that of the installed package."""
    folder = os.environ.get("TOKENIZER_DIR")
    if folder:
        return f"{folder}/{name}"
    from treeseek import _tokenizer_assets

    return _tokenizer_assets.path(name)


def op1_range_coder(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = scratch(spark, "token-file")
    range_coder.write(_table(spark, sf_dir, "documents"), out, tokenizer_path("byte_bpe_50k.json"), end_id=0)
    return range_coder.read(spark, out)


def op2_histogram_shards(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The texts' checksums are those of the written shards."""
    placed = histogram_shards.write_shards(_table(spark, sf_dir, "documents"), scratch(spark, "shards"), shards=8, tolerance=0)
    crc = F.crc32(F.encode(F.coalesce("text", F.lit("")), "UTF-8")).alias("text_crc32")
    return placed.select("doc_id", "size", crc, F.lit("bytes").alias("law"), "shard", "slot", F.lit(None).cast("int").alias("grown_shard"))


def op3_sparse_suffixes(spark: SparkSession, sf_dir: str) -> DataFrame:
    """One row for each repeated span; documents without one have no row."""
    found = sparse_suffixes.repeats(_table(spark, sf_dir, "documents"), least_words=50, anchor=24, inside=True)
    return found.select("doc_id", "start", "stop", "n_words", "first_id", "original")


def op4_piece_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = _table(spark, sf_dir, "documents")
    found = piece_scan.encode(docs, tokenizer_path("piece_bpe_32k.model"), ["doc_id"], want_ids=False)
    return found.select("doc_id", "n_tokens", "ids_crc32", F.col("same").alias("round_trip"))


def op5_html_content(spark: SparkSession, sf_dir: str) -> DataFrame:
    return html_content.extract(_table(spark, sf_dir, "pages"), ["page_id", "url"])


def op6_simhash(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = simhash.near_duplicates(_table(spark, sf_dir, "documents"), shingle=4, distance=4)
    return found.select("doc_id", F.lower(F.lpad(F.hex("fp"), 16, "0")).alias("fingerprint"), "component_id")


def op7_additive_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs, labels = _table(spark, sf_dir, "documents"), _table(spark, sf_dir, "labels")
    found = additive_quality.classify(docs, labels, ["doc_id"], threshold=0.7)
    return found.select("doc_id", additive_quality.held_out(F.col("doc_id")).alias("held_out"), "score", "predicted")


def op8_url_filter(spark: SparkSession, sf_dir: str) -> DataFrame:
    return url_filter.judge(_table(spark, sf_dir, "pages"), ["page_id"])


def op9_suffix_automaton(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = suffix_automaton.contamination(_table(spark, sf_dir, "documents"), _table(spark, sf_dir, "benchmark"), ["doc_id"])
    return found.select(
        "doc_id", "n_words", suffix_automaton.hit_words().alias("n_hit"), F.size("items").cast("long").alias("n_items"),
        F.sha2(F.encode(F.concat_ws(",", F.array_sort("items")), "UTF-8"), 256).alias("items_sha256"),
        (F.size("items") > 0).alias("contaminated"),
    )


def op10_exact_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    index = exact_dedup.DigestIndex(spark, f"digest_index_{uuid.uuid4().hex}")
    found = exact_dedup.decide(_table(spark, sf_dir, "documents"), index)
    return found.select("doc_id", "keep_id", "group_size", "kept", F.lower(F.hex("digest")).alias("text_sha256"))


QUERIES = {
    "op1_range_coder": op1_range_coder,
    "op2_histogram_shards": op2_histogram_shards,
    "op3_sparse_suffixes": op3_sparse_suffixes,
    "op4_piece_scan": op4_piece_scan,
    "op5_html_content": op5_html_content,
    "op6_simhash": op6_simhash,
    "op7_additive_quality": op7_additive_quality,
    "op8_url_filter": op8_url_filter,
    "op9_suffix_automaton": op9_suffix_automaton,
    "op10_exact_dedup": op10_exact_dedup,
}

_LOWER = f"'{string.ascii_uppercase}', '{string.ascii_lowercase}'"
_WORDS = r"'[^\x00-\x2F\x3A-\x60\x7B-\x7F]+'"

#: CRC-32 (fixed polynomial) of the UTF-8 bytes of ``t``, by a table of its 256 one-byte values.
_CRC = """
    bit AS (SELECT b, c FROM (SELECT b, list_reduce(list_prepend(b, range(8)), lambda a, i: CASE WHEN a & 1 = 1 THEN xor(a >> 1, 3988292384) ELSE a >> 1 END) AS c FROM (SELECT unnest(range(256)) AS b))),
    tab AS (SELECT list(c ORDER BY b) AS tab FROM bit),"""
_CRC_OF = """xor(list_reduce(list_prepend(4294967295::BIGINT, list_transform(range(octet_length(encode(t))::BIGINT), lambda i: ('0x' || hex(encode(t))[2 * i + 1:2 * i + 2])::BIGINT)),
    lambda a, x: xor(a >> 8, tab[(xor(a, x) & 255) + 1])), 4294967295::BIGINT)"""

ORACLE_SQL = {
    "op2_histogram_shards": f"""
        WITH {_CRC}
        n AS (SELECT doc_id, coalesce(text, '') AS t, octet_length(encode(coalesce(text, ''))) + 1 AS size FROM documents),
        b AS (SELECT doc_id, size, t, sum(size) OVER (ORDER BY doc_id) - size AS before, sum(size) OVER () AS total FROM n),
        g AS (SELECT i, total * i // 8 AS goal FROM (SELECT any_value(total) AS total FROM b), unnest(range(1, 8)) AS u(i)),
        cut AS (SELECT i, CASE WHEN 2 * (goal - before) <= size THEN before ELSE before + size END AS edge FROM g JOIN b ON before <= goal AND goal < before + size),
        s AS (SELECT doc_id, size, t, before, (SELECT count(*) FROM cut WHERE edge <= before) AS shard FROM b)
        SELECT doc_id, size::BIGINT AS size, {_CRC_OF} AS text_crc32, 'bytes' AS law, shard::INTEGER AS shard,
               row_number() OVER (PARTITION BY shard ORDER BY doc_id) - 1 AS slot, NULL::INTEGER AS grown_shard
        FROM s, tab""",
    "op9_suffix_automaton": f"""
        WITH d AS (SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), {_LOWER}), {_WORDS}) AS w FROM documents),
        b AS (SELECT item_id, regexp_extract_all(translate(coalesce(text, ''), {_LOWER}), {_WORDS}) AS w FROM benchmark),
        bl AS (SELECT item_id, w, least(10, len(w)) AS n FROM b WHERE len(w) > 0),
        iw AS (SELECT DISTINCT item_id, n, array_to_string(w[i:i + n - 1], ' ') AS g FROM bl, unnest(range(1, len(w) - n + 2)) AS t(i)),
        ns AS (SELECT DISTINCT n FROM iw),
        dw AS (SELECT doc_id, i, n, array_to_string(w[i:i + n - 1], ' ') AS g FROM d, ns, unnest(range(1, len(w) - n + 2)) AS t(i)),
        hit AS (SELECT doc_id, i, dw.n, item_id FROM dw JOIN iw ON dw.g = iw.g AND dw.n = iw.n),
        cov AS (SELECT doc_id, count(DISTINCT p) AS n_hit FROM (SELECT DISTINCT doc_id, i, n FROM hit), unnest(range(i, i + n)) AS u(p) GROUP BY doc_id),
        it AS (SELECT doc_id, count(*) AS n_items, string_agg(item, ',' ORDER BY item) AS items
               FROM (SELECT DISTINCT doc_id, cast(item_id AS varchar) AS item FROM hit) GROUP BY doc_id)
        SELECT d.doc_id, len(w) AS n_words, coalesce(n_hit, 0) AS n_hit, coalesce(n_items, 0) AS n_items,
               sha256(coalesce(items, '')) AS items_sha256, n_hit IS NOT NULL AS contaminated
        FROM d LEFT JOIN cov ON d.doc_id = cov.doc_id LEFT JOIN it ON d.doc_id = it.doc_id""",
    "op10_exact_dedup": f"""
        WITH n AS (SELECT doc_id, translate(coalesce(text, ''), '{string.ascii_uppercase}', '{string.ascii_lowercase}') AS t FROM documents)
        SELECT doc_id, max(doc_id) OVER g AS keep_id, count(*) OVER g AS group_size,
               doc_id = max(doc_id) OVER g AS kept, sha256(t) AS text_sha256
        FROM n WINDOW g AS (PARTITION BY t)""",
}
