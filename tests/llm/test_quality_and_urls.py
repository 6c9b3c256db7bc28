import random
import zlib

import numpy as np
import pyarrow as pa

from treeseek.llm import additive_quality as Q
from treeseek.llm import url_filter as U


def material(n=600):
    rng = random.Random(4)
    word = lambda: "".join(rng.choice("abcdefgé") for _ in range(rng.randint(2, 8)))
    docs, labels = [], []
    for i in range(n):
        w = [word() for _ in range(rng.randint(5, 80))]
        bad = i % 4 == 0
        if bad:
            w = [[x + "###" for x in w], [x.upper() + "!!" for x in w], [x for x in w for _ in range(9)]][i % 3]
        docs.append((i, " ".join(w), "q", 1.5))
        labels.append((i, 0 if bad else 1))
    return docs, labels


def test_held_out_accuracy(spark):
    docs, labels = material()
    docs += [(None, None, "", 0.0), (10_000, "", "", 0.0), (10_001, "é " * 100_000, "", 0.0), (5, docs[5][1], "", 0.0)]
    frame = spark.createDataFrame(docs, "doc_id long, text string, measures string, score double")
    known = spark.createDataFrame([*labels, (None, 1), (7, None), (999_999, 1)], "doc_id long, quality int")
    out = Q.classify(frame.drop("measures", "score"), known, ["doc_id"], rounds=60).withColumn("held", Q.held_out(Q.F.col("doc_id"))).collect()
    assert len(out) == len(docs)
    truth = dict(labels)
    for r in out:
        assert 0 <= r.score <= 1 and r.predicted == int(r.score >= 0.7)
        assert r.held == (r.doc_id is not None and zlib.crc32(str(r.doc_id).encode()) % 4 == 2)
    held = [r for r in out if r.held and r.doc_id in truth]
    assert np.mean([r.predicted == truth[r.doc_id] for r in held]) > 0.97
    kept = Q.keep_good(frame, known, rounds=60)
    assert kept.columns == ["doc_id", "text", "measures", "score"]
    assert kept.count() == sum(r.predicted for r in out)


def test_labels_of_held_out_rows_change_nothing(spark):
    docs, labels = material(200)
    frame = spark.createDataFrame([(i, t) for i, t, _, _ in docs], "doc_id long, text string")
    flipped = [(i, 1 - y if zlib.crc32(str(i).encode()) % 4 == 2 else y) for i, y in labels]
    a, b = ({r.doc_id: r.score for r in Q.classify(frame, spark.createDataFrame(x, "doc_id long, quality int"), ["doc_id"], rounds=20).collect()} for x in (labels, flipped))
    assert a == b


def test_no_labels_and_empty(spark):
    frame = spark.createDataFrame([(1, "a b")], "doc_id long, text string")
    none = spark.createDataFrame([], "doc_id long, quality int")
    assert [(r.score, r.predicted) for r in Q.classify(frame, none, ["doc_id"]).collect()] == [(0.5, 0)]
    assert Q.classify(frame.limit(0), none, ["doc_id"]).count() == 0
    assert (Q.measure(pa.array(["", None])) == 0).all()


def test_interactions_are_learned():
    rng = np.random.default_rng(0)
    x = rng.random((4000, 3))
    y = ((x[:, 0] > 0.5) ^ (x[:, 1] > 0.5)).astype(float)
    model = Q.fit(x[:3000], y[:3000])
    assert (1, 0) in model.pairs
    assert ((model.score(x[3000:]) > 0.5) == y[3000:]).mean() > 0.95


def test_url_parts_and_rules():
    assert U.parts("HTTP://A.Example.ORG:8/En/1?x#y") == ("a.example.org:8", "/En/1")
    assert U.parts("https://h#/p") == ("h", "") and U.parts("https://h?u=http://z/") == ("h", "")
    assert U.parts("no scheme/x") == ("", "") and U.parts(None) == ("", "") and U.parts("") == ("", "")
    rules = U.by_host(U.RULES)
    want = {
        "http://a.example.org/es/1": ("example.org/es/", "block"), "http://example.org/en/17": ("example.org/en/1", "block"),
        "http://example.org/en/27": ("org/", "allow"), "http://xexample.org/es/": ("org/", "allow"), "http://x.com/fr/": ("com/fr/", "allow"),
        "http://x.com/de/1": ("com/de/", "block"), "http://x.com/en/1": None, "http://org": None, "http://forg/": None, "http://org/": ("org/", "allow"),
    }
    assert {u: U.rule_for(rules, *U.parts(u)) for u in want} == want


def test_url_model_on_unseen_hosts(spark):
    bad = ["https://casino-win.example.com/en/4033.html", "https://free-bets.example.net/en/5462#top", "http://www.cheap-pills.example.net/de/6652"]
    good = ["https://tionble.example.net/en/1", "http://www.ththnd.example.com/en/7?x=1", "https://stories.example.net/a", "m.x", None, ""]
    frame = spark.createDataFrame([(i, u, "z") for i, u in enumerate(bad + good)], "page_id long, url string, host string")
    out = {r.page_id: r for r in U.judge(frame, ["page_id"]).collect()}
    assert [out[i].verdict for i in range(len(out))] == ["block"] * len(bad) + ["allow"] * len(good)
    assert U.judge(frame.limit(0), ["page_id"]).count() == 0


def test_url_table_is_made_without_the_judged_table(spark):
    import glob

    hosts = {U.parts(r.url)[0] for f in glob.glob("/root/testdata/sf*/pages.parquet") for r in spark.read.parquet(f).select("url").collect()}
    labels = {x for h in hosts for x in h.split(".")} - {"www", "blog", "m", "com", "net", "org", "example"}
    neutral = [*U.WANTED, *U.neutral_names(U.NEUTRAL, 5)]
    assert not {n for n in neutral if n in labels}
    held = U.neutral_names(500, 77)
    score = U.builtin_model().score([f"{n}.example.net" for n in held], ["/en/7"] * 500)
    assert (score < 0.5).mean() > 0.97
    names = ["ththnt.example.com", "ththble.example.org", "tionsh.example.net", "strnd.example.com"]
    assert (U.builtin_model().score(names, ["/de/77"] * 4) < 0.5).all()


def test_gradient_against_plain_sums():
    table = [("http://casino.example.com/a", 1), ("http://garden.example.net/", 0), ("x", 0)]
    split = [U.parts(u) for u, _ in table]
    spot, of = U._features([h for h, _ in split], [p for _, p in split])
    rng, y, even = random.Random(3), [1.0, 0.0, 0.0], [0.4, 0.3, 0.3]
    w = [rng.gauss(0, 1) for _ in range(1 << U.BITS)]
    want = [0.0] * len(w)
    for d in range(3):
        own = spot[of[d] : of[d + 1]].tolist()
        scale = 1 / max(len(own), 1) ** 0.5
        odds = -1.0 + scale * sum(w[s] for s in own)
        for s in own:
            want[s] += scale * even[d] * (y[d] - 1 / (1 + 2.718281828459045**-odds))
    got = U.gradient(np.array(w), -1.0, spot, of, np.array(y), np.array(even))
    assert np.allclose(got, want)
