import random

import numpy as np

from treeseek.llm import bytewords as B
from treeseek.llm import sparse_suffixes as S


def words(text):
    return (text or "").translate(str.maketrans("ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")).split()


def brute(docs, least):
    own = [words(t) for _, t in docs]
    where = {}
    for d, w in enumerate(own):
        for i in range(len(w) - least + 1):
            where.setdefault(tuple(w[i : i + least]), set()).add(d)
    out = set()
    for d, w in enumerate(own):
        hit = set()
        for i in range(len(w) - least + 1):
            if len(where[tuple(w[i : i + least])]) > 1:
                hit.update(range(i, i + least))
        start = None
        for i in range(len(w) + 1):
            if i in hit and start is None:
                start = i
            if i not in hit and start is not None:
                out.add((d, start, i))
                start = None
    return out


def test_against_brute_force(spark):
    rng = random.Random(11)
    word = lambda: "".join(rng.choice("abcdé") for _ in range(3))
    text = lambda n: [word() for _ in range(n)]
    passages = [text(rng.randint(8, 60)) for _ in range(25)]
    docs = []
    for _ in range(150):
        body = text(rng.randint(0, 60))
        for p in rng.sample(passages, rng.randint(0, 3)):
            a = rng.randint(0, 5)
            body += p[a:] + text(rng.randint(0, 20))
        docs.append(rng.choice([" ", "\n"]).join(body))
    docs += [docs[3].upper(), docs[3], docs[4], "", None, "the " * 300, "x " + "the " * 50_000, " ".join(passages[0]), " ".join(passages[0] * 3 + text(3))]
    docs = list(enumerate(docs))
    frame = spark.createDataFrame([(i, t, "k") for i, t in docs], "doc_id long, text string, h string")
    for least, anchor in ((20, 9), (50, 24)):
        got = S.repeats(frame, least_words=least, anchor=anchor).collect()
        # touching spans are one in the operator, so compare the covered words
        cover = lambda spans: {(d, i) for d, a, b in spans for i in range(a, b)}
        assert cover((r.doc_id, r.start, r.stop) for r in got) == cover(brute(docs, least))
        assert all(r.first_id <= r.doc_id for r in got)
        assert {r.doc_id for r in got if r.original} <= {r.first_id for r in got}


def test_every_run_has_an_anchor():
    rng = np.random.default_rng(2)
    h = rng.integers(0, 1 << 60, 5000).astype(np.uint64)
    of = np.array([0, 10, 10, 700, 731, 5000])
    at, _ = S.anchors(h, of, 8, 13)
    for a, b in zip(of, of[1:]):
        for i in range(a, b - 20 + 1):
            assert ((at >= i) & (at <= i + 12)).any()
    assert len(at) < 0.25 * len(h)
    assert len(B.gram_hashes(h[:3], np.array([0, 3]), 8)[0]) == 0


def test_empty_and_nulls(spark):
    none = spark.createDataFrame([], "doc_id long, text string")
    assert S.repeats(none).count() == 0
    same = " ".join(f"w{i}" for i in range(60))
    frame = spark.createDataFrame([(None, same), (None, same), (5, None)], "doc_id long, text string")
    assert sorted((r.start, r.stop, r.original) for r in S.repeats(frame).collect()) == [(0, 60, False), (0, 60, True)]


def brute_spans(docs, least, inside=False):
    """All spans with first_id and original, from the places of every run in every row."""
    own = [words(t) for _, t in docs]
    where = {}
    for d, w in enumerate(own):
        for i in range(len(w) - least + 1):
            where.setdefault(tuple(w[i : i + least]), []).append((d, i))
    out, leader = [], {}
    for d, w in enumerate(own):
        if len(w) < least:
            continue
        if leader.setdefault(tuple(w), d) != d:
            out.append((d, 0, len(w), leader[tuple(w)], False))
            continue
        before = None
        for i in range(len(w) - least + 1):
            places = where[tuple(w[i : i + least])]
            if places[-1][0] == places[0][0] and not (inside and len(places) > 1):
                before = None
                continue
            first = places[0][0], places[0] == (d, i) if inside else places[0][0] == d
            if before == first:
                out[-1] = (d, out[-1][1], i + least, *out[-1][3:])
            else:
                out.append((d, i, i + least, *first))
            before = first
    return sorted(out)


def spans(spark, texts, least=20, anchor=9, **how):
    frame = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    return sorted((r.doc_id, r.start, r.stop, r.first_id, r.original) for r in S.repeats(frame, least_words=least, anchor=anchor, **how).collect())


def passages(rng, n):
    return [" ".join(f"w{rng.randrange(10**9)}" for _ in range(rng.randint(22, 40))) for _ in range(n)]


def test_each_span_has_one_original(spark):
    a, b, c, d, lone = passages(random.Random(3), 5)
    # touching passages of two earlier rows; one that is first here beside one that is not; passages parted in the original
    texts = [a, f"{lone} {b}", f"{a} {b} {c}", f"{c} {d}", f"{b} {lone} {d}"]
    got = spans(spark, texts)
    assert got == brute_spans(list(enumerate(texts)), 20)
    assert {(r[3], r[4]) for r in got if r[0] == 2} == {(0, False), (1, False), (2, True)}


def test_copies_keep_links_to_other_texts(spark):
    a, b, c, d = passages(random.Random(4), 4)
    texts = [f"x {a}", f"y {b} {c} {d} z", f"q {a} {b} r", f"Q {a} {b} R", f"{c}", f"{c}", f"{d} y", "short", "short"]
    got = spans(spark, texts)
    assert got == brute_spans(list(enumerate(texts)), 20)
    assert {(r[3], r[4]) for r in got if r[0] == 2} == {(0, False), (1, False), (2, True)}
    assert [r[1:] for r in got if r[0] == 3] == [(0, len(words(texts[3])), 2, False)]
    assert [r[3:] for r in got if r[0] == 4] == [(1, False)]


def test_spans_against_brute_force(spark):
    rng = random.Random(6)
    known = passages(rng, 12)
    texts = [" ".join(rng.choice(known)[rng.choice([0, 10, 40]) :] for _ in range(rng.randint(1, 5))) for _ in range(60)]
    texts += [*texts[:6], *(t.upper() for t in texts[3:12]), "the " * 70, "so " * 90, "so " * 30, "so " * 90]
    for inside in (False, True):
        assert spans(spark, texts, inside=inside) == brute_spans(list(enumerate(texts)), 20, inside)


def test_repeats_inside_one_document(spark, tmp_path):
    from treeseek.llm import queries

    a, b, c = passages(random.Random(5), 3)
    texts = [f"{a} {b} {a}", f"{c} {b}", "the " * 30]
    got = spans(spark, texts, inside=True)
    assert got == brute_spans(list(enumerate(texts)), 20, True)
    n, m = len(words(a)), len(words(b))
    assert [r for r in got if r[0] == 0] == [(0, 0, n, 0, True), (0, n, n + m, 0, True), (0, n + m, 2 * n + m, 0, False)]
    assert [r for r in got if r[0] == 2] == [(2, 0, 20, 2, True), (2, 1, 30, 2, False)]
    page = " ".join(f"v{i}" for i in range(60))
    spark.createDataFrame([(7, f"{page} x {page}"), (8, "short")], "doc_id long, text string").write.parquet(f"{tmp_path}/documents.parquet")
    rows = queries.op3_sparse_suffixes(spark, str(tmp_path)).collect()
    assert sorted((r.doc_id, r.start, r.stop, r.first_id, r.original) for r in rows) == [(7, 0, 60, 7, True), (7, 61, 121, 7, False)]
