import random
import re

import pyarrow as pa

from treeseek.llm import suffix_automaton as S

WORD = re.compile(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+")


def words(text):
    return WORD.findall("".join(c.lower() if "A" <= c <= "Z" else c for c in text or ""))


def brute(text, items, window=10):
    own, hit, found = words(text), set(), set()
    for name, body in items:
        w = words(body)
        n = min(window, len(w))
        grams = {tuple(w[i : i + n]) for i in range(len(w) - n + 1)} if n else set()
        for i in range(len(own) - n + 1 if n else 0):
            if tuple(own[i : i + n]) in grams:
                hit.update(range(i, i + n))
                found.add(str(name))
    return len(own), len(hit), sorted(found)


def material():
    rng = random.Random(3)
    vocabulary = ["a", "b", "c", "dé", "e1", "F"]
    text = lambda n: rng.choice([" ", "\n", ", "]).join(rng.choice(vocabulary) for _ in range(n))
    items = [(i, text(rng.randint(11, 40))) for i in range(12)] + [(90, "zed"), (91, "b zed b"), (92, ""), (93, None), (94, "..."), (9, "zed"), (95, text(10))]
    docs = [text(rng.randint(0, 120)) for _ in range(60)]
    for _ in range(60):
        body = words(rng.choice(items[:12])[1])
        at = rng.randrange(len(body) - 9)
        docs.append(text(30) + " q " + " ".join(body[at : at + rng.randint(8, 14)]).upper() + " q " + text(20) + rng.choice(["", " ZED", " b zed b"]))
    return items, [*docs, "", None, "q " * 100_000, "zed", items[0][1]]


def test_against_brute_force(spark, monkeypatch):
    items, docs = material()
    frame = spark.createDataFrame([(i, t, "x", 3) for i, t in enumerate(docs)], "doc_id long, text string, spans string, item_id int")
    bench = spark.createDataFrame(items, "item_id long, text string")
    want = {i: brute(t, items) for i, t in enumerate(docs)}
    for size in (1 << 20, 300):  # in one part, in several
        monkeypatch.setattr(S, "PART_BYTES", size)
        found = S.contamination(frame, bench, ["doc_id"])
        got = {r.doc_id: (r.n_words, r.n_hit, sorted(r["items"])) for r in found.withColumn("n_hit", S.hit_words()).collect()}
        assert got == want
    clean = S.remove(frame.drop("spans"), bench)
    assert clean.columns == ["doc_id", "text", "item_id"]
    assert sorted(r.doc_id for r in clean.collect()) == [i for i, w in want.items() if not w[1]]


def test_spans_are_cut_out(spark):
    item = "one two three four five six seven eight nine ten eleven"
    text = "É start. " + item.upper() + "! and the énd " + "x " * 100
    frame = spark.createDataFrame([(1, text), (2, "clean é"), (3, item)], "doc_id long, text string")
    out = S.remove(frame, spark.createDataFrame([(1, item)], "item_id long, text string"), coverage=0.5)
    assert {r.doc_id: r.text for r in out.collect()} == {1: "É start. ! and the énd " + "x " * 100, 2: "clean é"}


def test_empty_tables(spark):
    docs = spark.createDataFrame([(1, "a b")], "doc_id long, text string")
    none = spark.createDataFrame([], "item_id long, text string")
    assert [(r.n_words, r["items"]) for r in S.contamination(docs, none, ["doc_id"]).collect()] == [(2, [])]
    assert S.contamination(docs.limit(0), none, ["doc_id"]).count() == 0


def test_longest_match():
    machine = S.Automaton([("x", b"a b c d"), ("y", b"c d e")])
    assert machine.walk([b"b", b"c", b"d", b"e"])[2] == 3
    assert next(machine.scan(pa.array(["b c d e"])))[1] == 4
