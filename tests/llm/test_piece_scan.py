import random

from treeseek import _tokenizer_assets
import pytest

from treeseek.llm import piece_scan as S

PATH = _tokenizer_assets.path("piece_bpe_32k.model")


def scanned(p, text, size):
    parts = [S.Chunk(p, *c) for c in S.chunks(text, size, p.longest)]
    at = S.states([c.matrix() for c in parts])
    return [i for c, a, b in zip(parts, at[:-1], at[1:], strict=True) for i in c.ids(a, b)]


def texts():
    rng = random.Random(8)
    word = lambda n: "".join(rng.choice("etaoinshrdluéß") for _ in range(n))
    return [
        " ".join(word(rng.randint(1, 12)) for _ in range(120)), word(400), " " * 90 + "a" + "  b" * 40, "a" * 300, "ab" * 150, "日本語の文章" * 40 + "\U0001F600" * 20,
        "\n".join(word(5) for _ in range(60)), "▁x ▁▁ y" * 30, "the quick brown fox " * 20, "!!! ### $$$ " * 30, "\t\n  \n" * 50, "é" * 100,
    ]


@pytest.mark.parametrize("size", [16, 17, 29, 64])
def test_scan_equals_the_library(size):
    p = S.pieces(PATH)
    for t in texts():
        assert scanned(p, t, size) == p.library.encode(t)


def test_product_is_associative():
    p = S.pieces(PATH)
    a, b, c, *_ = [S.Chunk(p, *x).matrix() for x in S.chunks(texts()[1], 20, p.longest)]
    assert S.combine(S.combine(a, b), c) == S.combine(a, S.combine(b, c))


def test_short_strings_merge_like_the_library():
    p = S.pieces(PATH)
    for t in texts():
        for w in t.split()[:40]:
            assert [i for x in p.merged(S.SPACE + w[:60]) for i in p.to_ids(x)] == p.library.encode(w[:60])


def test_frames(spark):
    own = [*texts(), "", None, "x y " * 3000, "z" * 3000]
    docs = spark.createDataFrame([(None if i == 3 else i, t, "c") for i, t in enumerate(own)] + [(1, own[1], "c")], "doc_id long, text string, k string")
    out = S.encode(docs, PATH, ["doc_id"], giant=500, size=64)
    rows = out.collect()
    p = S.pieces(PATH)
    want = sorted((str(r.doc_id), p.library.encode(r.text or "")) for r in docs.collect())
    assert sorted((str(r.doc_id), list(r.ids)) for r in rows) == want
    assert all(r.same and r.n_tokens == len(r.ids) for r in rows)
    assert sorted((str(r.doc_id), r.ids_crc32) for r in S.encode(docs, PATH, ["doc_id"], want_ids=False).collect()) == sorted((str(r.doc_id), r.ids_crc32) for r in rows)
    back = {str(r.doc_id): r.text for r in S.decode(out, PATH, ["doc_id"]).collect()}
    assert back == {str(r.doc_id): (r.text or "").replace(S.SPACE, " ") for r in docs.collect()}
    assert S.encode(docs.limit(0), PATH, ["doc_id"]).count() == 0


def test_states_settle_by_a_tree(spark):
    rng = random.Random(12)
    words = ["der", "Straße", "tokenizer", "an", "…", "x" * 40, "naïveté"]
    texts = [" ".join(rng.choice(words) for _ in range(n)) for n in (60, 200, 700)] + ["y" * 900, None]
    frame = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    got = {r.doc_id: list(r.ids) for r in S.encode(frame, PATH, ["doc_id"], giant=50, size=37, fan=3).collect()}
    assert got == {i: S.pieces(PATH).library.encode(t or "") for i, t in enumerate(texts)}
