import random
import zlib

import numpy as np
from treeseek import _tokenizer_assets
import pyarrow as pa
import pytest
from tokenizers import Tokenizer

from treeseek.llm import range_coder as R

PATH = _tokenizer_assets.path("byte_bpe_50k.json")


def blocks():
    rng = np.random.default_rng(4)
    out = [np.zeros(1), np.full(5000, 7), np.arange(3000), rng.integers(0, 50_257, 4000), rng.zipf(1.3, 8192) % 50_257, np.tile([1, 2, 3, 50_256], 900), rng.integers(0, 2, 2000)]
    return [([(i, 0, 1, None if i == 2 else i - 5, len(b))], b.astype(np.int64)) for i, b in enumerate(out)]


def test_blocks_round_trip():
    own = blocks()
    coded = R.encode_blocks(own)
    back = R.decode_blocks(coded)
    for (p, ids), (q, got) in zip(own, back, strict=True):
        assert p == q and np.array_equal(ids, got)
    assert len(coded[1]) < 400 and len(coded[5]) < 400  # what repeats costs next to nothing
    assert R.decode_blocks([coded[3]])[0][1].tolist() == own[3][1].tolist()  # blocks are independent
    assert R.encode_blocks([]) == [] and R.decode_blocks([]) == []


@pytest.mark.parametrize("at", [4, 9, 40, -1])
def test_broken_blocks_raise(at):
    coded = bytearray(R.encode_blocks(blocks()[4:5])[0])
    coded[at] ^= 1
    with pytest.raises(ValueError):
        R.decode_blocks([bytes(coded)])


def test_crc_join():
    rng = random.Random(1)
    for _ in range(30):
        a, b = rng.randbytes(rng.randint(0, 50)), rng.randbytes(rng.randint(0, 5000))
        assert R.join_crc(zlib.crc32(a), zlib.crc32(b), len(b)) == zlib.crc32(a + b)


def test_token_file(spark, tmp_path, monkeypatch):
    monkeypatch.setattr(R, "BLOCK", 1000)  # in the driver only; the long text spans several blocks either way
    rng = random.Random(2)
    texts = [" ".join("".join(rng.choice("etaoinßé") for _ in range(rng.randint(1, 8))) for _ in range(rng.randint(0, 150))) for _ in range(60)]
    rows = [(i * 3, t, "p") for i, t in enumerate(texts)] + [(7, None, "p"), (8, "", "p"), (None, "null id", "p"), (50, "word " * 30_000, "p"), (9, texts[0], "p"), (9, texts[0], "p")]
    rng.shuffle(rows)
    frame = spark.createDataFrame(rows, "doc_id long, text string, part string")
    R.write(frame, str(tmp_path / "f"), PATH, parts=5)
    got = R.read(spark, str(tmp_path / "f"), with_ids=True).collect()
    assert len(got) == len(rows)
    ordered = sorted(got, key=lambda r: r.start)
    keys = [-1 if r.doc_id is None else r.doc_id for r in ordered]
    assert keys == sorted(keys)
    own, at = Tokenizer.from_file(PATH), 0
    by = {}
    for i, t, _ in rows:
        by.setdefault(i, []).append([*own.encode(t or "", add_special_tokens=False).ids, 0])
    for r in ordered:
        assert r.start == at and r.n_tokens == len(r.ids)
        at += r.n_tokens
        assert list(r.ids) in by[r.doc_id]
        assert r.ids_crc32 == zlib.crc32(np.array(r.ids, dtype="<u4").tobytes())


def test_empty_table(spark, tmp_path):
    R.write(spark.createDataFrame([], "doc_id long, text string"), str(tmp_path / "e"), PATH)
    assert R.read(spark, str(tmp_path / "e")).count() == 0


def test_words_give_the_ids_of_whole_texts():
    rng = random.Random(8)
    own, words = Tokenizer.from_file(PATH), R.Words(PATH, most=300)
    bits = [" ", " ", " ", "  ", "   ", "\n", "\n\n", "\t", " \n ", "\r\n", "don't", "we'LL", "a.b", ".", ",", "...", "'s", "'", "x1y2", "42", "é", "ß—", "“q”", "…", " ", " ", "　", "​", "\x1c", "\x85", "😀", "中文", "<|endoftext|>", "<|", "word", "Word", "naïve.", "a-b", "{x}", "\x00", "é"]
    texts = ["".join(rng.choice(bits) for _ in range(rng.randint(0, 40))) for _ in range(3000)]
    texts += ["", None, " ", "  ", "\n", " a", "a ", "a  ", "a \n", "x" * 9000, " " * 5000, "\n a" * 3000]
    got = []
    for first, ids, sizes in words.ids(pa.array(texts)):
        assert first == len(got)
        got += np.split(ids, np.cumsum(sizes)[:-1])
    assert [g.tolist() for g in got] == [own.encode(t or "", add_special_tokens=False).ids for t in texts]


def test_clashing_names_and_repeats(spark, tmp_path):
    frame = spark.createDataFrame([(1, "a b", 7, "x")] * 3 + [(None, None, None, None)], "doc_id long, text string, part int, key string")
    R.write(frame, str(tmp_path / "c"), PATH, parts=2)
    assert sorted((r.start, r.n_tokens) for r in R.read(spark, str(tmp_path / "c")).collect()) == [(0, 1), (1, 3), (4, 3), (7, 3)]


def test_order_2_and_full_alphabets():
    rng = np.random.default_rng(6)
    turns = np.tile([5, 9, 5, 50_000], 1000)  # what follows 5 is known by the id before it only
    full = rng.permutation(4096) * 12
    twice = np.concatenate([full, rng.permutation(full)])  # as many different ids as there are slots
    steps = [b.astype(np.int64) for b in (turns, full, twice, np.arange(64), np.arange(65) % 3, np.full(1025, 300_000))]
    own = [([(i, 0, 1, i, len(b))], b) for i, b in enumerate(steps)]
    coded = R.encode_blocks(own)
    assert all(p == q and np.array_equal(a, b) for (p, a), (q, b) in zip(own, R.decode_blocks(coded), strict=True))
    assert len(coded[0]) < 300


def test_alphabets_take_little_room():
    ids = np.random.default_rng(7).permutation(50_257)[:1000].astype(np.int64)
    assert len(R.encode_blocks([([(0, 0, 1, 0, 1000)], ids)])[0]) < 2600  # 10 bits an id, and some more for which ids there are


def test_words_looked_up_most_stay():
    words, given = R.Words(PATH, most=100), []
    new = words._new
    words._new = lambda w: given.extend(w) or new(w)
    own = Tokenizer.from_file(PATH)
    rare = ["".join(chr(97 + (i * 7 + j * j) % 26) for j in range(3 + i % 5)) + chr(97 + i // 26) for i in range(150)]
    for texts in (["alpha beta"], ["alpha gamma"], [" ".join(rare)], ["alpha delta"]):
        (_, ids, _), = words.ids(pa.array(texts))
        assert ids.tolist() == own.encode(texts[0], add_special_tokens=False).ids
    assert given.count(b"alpha") == 1 and given[-1] == b" delta"
    assert words.at.n < 100
