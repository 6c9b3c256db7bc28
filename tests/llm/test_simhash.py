import random
import re

import numpy as np
import pyarrow as pa
import pytest
import xxhash

from treeseek.llm import components, simhash
from treeseek.llm.xxh import xxh64

DOCS = "doc_id long, text string, fp string, key int, __id string"


def fingerprint(text, shingle=4):
    words = re.findall(r"[^\x20\x09-\x0D]+", "".join(c.lower() if "A" <= c <= "Z" else c for c in text or ""))
    grams = [" ".join(words[i : i + shingle]) for i in range(len(words) - shingle + 1)] or ([" ".join(words)] if words else [])
    hashes = [xxhash.xxh64(g.encode(), seed=42).intdigest() for g in grams]
    return sum(1 << b for b in range(64) if 2 * sum(h >> b & 1 for h in hashes) > len(hashes))


def brute(prints, ids, distance=4):
    n, root = len(prints), list(range(len(prints)))

    def find(i):
        while root[i] != i:
            i = root[i]
        return i

    for i in range(n):
        for j in range(i):
            if (prints[i] ^ prints[j]).bit_count() <= distance:
                root[find(i)] = find(j)
    least = {}
    for i in range(n):
        if ids[i] is not None:
            least[find(i)] = min(least.get(find(i), ids[i]), ids[i])
    return [least.get(find(i)) for i in range(n)]


def corpus():
    rng = random.Random(5)
    word = lambda: "".join(rng.choice("abcdeé") for _ in range(rng.randint(1, 9)))
    texts = ["", None, " \t ", "a", "A b", "a b", "x " * 90_000, "İ ß ſ", "one two three four"]
    for _ in range(25):
        base = [word() for _ in range(rng.randint(1, 300))]
        for _ in range(4):
            copy = list(base)
            copy[rng.randrange(len(copy))] = word()
            texts += [" ".join(base), "\n".join(copy).upper()]
    return [(None if i % 50 == 7 else i, t) for i, t in enumerate(texts)] + [(3, "a"), (3, "a")]


def test_xxh64_matches_the_library():
    rng = np.random.default_rng(1)
    buf = rng.integers(0, 256, 3000, dtype=np.uint8)
    starts = rng.integers(0, 2900, 800)
    ends = starts + rng.integers(0, 100, 800)
    assert [int(h) for h in xxh64(buf, starts, ends, 42)] == [xxhash.xxh64(bytes(buf[a:b]), seed=42).intdigest() for a, b in zip(starts, ends, strict=True)]


def test_fingerprints_and_components(spark):
    docs = corpus()
    prints = [fingerprint(t) for _, t in docs]
    assert [int(x) for x in simhash.fingerprint_column(pa.array([t for _, t in docs]))] == prints
    want = sorted(zip((str(i) for i, _ in docs), prints, map(str, brute(prints, [i for i, _ in docs])), strict=True))
    frame = spark.createDataFrame([(i, t, "f", 1, "z") for i, t in docs], DOCS).drop("__id", "fp")
    got = simhash.near_duplicates(frame).collect()
    assert sorted((str(r.doc_id), r.fp & (1 << 64) - 1, str(r.component_id)) for r in got) == want
    kept = simhash.keep_one(frame)
    assert kept.columns == ["doc_id", "text", "key"]
    assert sorted(str(r.doc_id) for r in kept.collect()) == sorted({str(c) for _, _, c in want})


@pytest.mark.parametrize("distance", [2, 3, 4])
def test_links_lose_nothing(spark, distance):
    rng = np.random.default_rng(distance)
    centres = rng.integers(0, 1 << 63, 30, dtype=np.uint64)
    near = [int(c) ^ int(sum(1 << int(b) for b in rng.choice(64, rng.integers(0, 6), replace=False))) for c in centres for _ in range(40)]
    prints = sorted({*near, *(int(x) for x in rng.integers(0, 1 << 63, 500, dtype=np.uint64))})
    signed = [int(np.array(p, dtype=np.uint64).view(np.int64)) for p in prints]
    pairs = simhash.links(spark.createDataFrame([(s,) for s in signed], "fp long"), distance)
    for a, b in pairs.collect():
        assert a < b
    nodes = spark.createDataFrame(list(zip(signed, range(len(signed)), strict=True)), "node long, name long")
    got = {r.node: r.name for r in components.smallest_reachable(nodes, pairs).collect()}
    assert [got[s] for s in signed] == brute(prints, list(range(len(prints))), distance)


def test_components_of_a_long_path(spark):
    order = list(range(200))
    random.Random(1).shuffle(order)
    links = spark.createDataFrame([(min(a, b), max(a, b)) for a, b in zip(order, order[1:], strict=False)], "a long, b long")
    nodes = spark.createDataFrame([(i, i) for i in range(205)], "node long, name long")
    got = {r.node: r.name for r in components.smallest_reachable(nodes, links).collect()}
    assert got == {i: 0 if i < 200 else i for i in range(205)}


def test_empty(spark):
    assert simhash.near_duplicates(spark.createDataFrame([], DOCS).select("doc_id", "text")).count() == 0


def test_keys_of_two_segments_find_the_same_links(spark):
    rng = np.random.default_rng(9)
    base = rng.integers(0, 1 << 63, 40, dtype=np.int64)
    prints = [int(b) for b in base]
    for b in base:
        for _ in range(6):
            flips = rng.choice(64, rng.integers(1, 8), replace=False)
            v = int(b) & ((1 << 64) - 1)
            for f in flips:
                v ^= 1 << int(f)
            prints.append(v - (1 << 64) if v >> 63 else v)
    prints = sorted(set(prints))
    frame = spark.createDataFrame([(p,) for p in prints], "fp long")
    want = {(a, b) for i, a in enumerate(prints) for b in prints[i + 1 :] if bin((a ^ b) & ((1 << 64) - 1)).count("1") <= 4}
    for used in (1, 2):
        masks = simhash.segments(4, used)
        assert all(any(bin((a ^ b) & m & ((1 << 64) - 1)).count("1") <= 1 for m in masks) for a, b in want)
        links = simhash.links(frame, 4, used).distinct()
        named = components.smallest_reachable(frame.selectExpr("fp as node", "fp as name"), links)
        root = {p: p for p in prints}

        def find(x):
            while root[x] != x:
                x = root[x]
            return x

        for a, b in want:
            x, y = find(a), find(b)
            root[max(x, y)] = min(x, y)
        assert {r.node: r.name for r in named.collect()} == {p: find(p) for p in prints}
