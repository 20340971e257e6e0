import random
import zlib

import numpy as np
import pytest

from jobdag.llm import kneser_ney as kn
from tests.llm.brute_kn import model as brute


@pytest.mark.parametrize("order", [1, 2, 3, 5])
def test_scores_equal_brute_force(spark, order, monkeypatch):
    rng = random.Random(order)
    vocab = [f"w{i}" for i in range(30)]
    texts = [" ".join(rng.choices(vocab, [1 / (i + 1) for i in range(30)], k=rng.randint(0, 40))) for _ in range(60)] + ["", None, "the " * 300]
    monkeypatch.setattr(kn, "BUCKET_BYTES", 600)  # several buckets
    monkeypatch.setattr(kn, "HOT", 12)  # some spread contexts
    df = spark.createDataFrame([(i, t) for i, t in enumerate(texts)], "doc_id long, text string").repartition(3)
    rows = {r.doc_id: r for r in kn.score_documents(df, order=order).collect()}
    train = [t or "" for i, t in enumerate(texts) if zlib.crc32(str(i).encode()) % 7 != 2]
    score, base, p, raw = brute(train, order)
    assert len(rows) == len(texts)
    for i, t in enumerate(texts):
        r = rows[i]
        assert r.held_out == (zlib.crc32(str(i).encode()) % 7 == 2)
        assert r.n_tokens == len((t or "").split()) + 1 and r.train_tokens == sum(raw.values())
        assert r.n_known == sum(raw[w] > 0 for w in [*(t or "").lower().split(), "</s>"])
        assert r.base_score == pytest.approx(base(t or ""), rel=1e-9)
        assert r.score == pytest.approx(score(t or ""), rel=1e-9)
    for context in (("w0",), ("w29",), ("<s>",)):  # probabilities of all words and of an unseen one sum to one
        context = (("<s>",) * (order - 2) + context)[: order - 1]
        assert sum(p((*context, w)) for w in [*raw, "never"]) == pytest.approx(1)


def test_packing():
    words = np.array([1, 2, 5, 9, 2**39, 2**40 - 1], dtype=np.uint64)
    rng = np.random.default_rng(0)
    for m in (1, 2, 3):
        rows = np.unique(rng.integers(0, 6, (50, m)), axis=0)
        counts = rng.choice([1, 2, 254, 255, 256, 10**12], len(rows))
        columns, n = kn.unpack(kn.pack(list(rows.T), words, counts), m)
        got = sorted(zip(*(c.tolist() for c in columns), n.tolist(), strict=True))
        assert got == sorted((*words[r].tolist(), c) for r, c in zip(rows, counts.tolist(), strict=True))
    big = np.array([3, 2**64 - 1], dtype=np.uint64)
    (got,), n = kn.unpack(kn.pack([np.array([1, 0])], big, np.array([2, 1]), True), 1, True)
    assert got.tolist() == big.tolist() and n.tolist() == [1, 2]
    many = np.arange(1 << 13, dtype=np.uint64)
    wide = [rng.integers(0, 1 << 13, 9000) for _ in range(5)]  # too many words for one number
    columns, n = kn.unpack(kn.pack(wide, many, np.arange(9000)), 5)
    assert all((c == w).all() for c, w in zip(columns, wide, strict=True)) and (n == np.arange(9000)).all()


def test_files():
    rng = np.random.default_rng(3)
    x = rng.choice([0, 1, 2, 3, 4, 500, 2**40], 1001)
    parts, k = kn.Small.parts(x)
    small = kn.Small(np.frombuffer(b"".join(parts), dtype=np.uint8), len(x), k)
    assert (small[np.arange(1001)] == x).all() and (small[np.array([7, 7, 1000])] == x[[7, 7, 1000]]).all()
    contexts = rng.choice(np.concatenate([rng.integers(0, 2**64, 200, dtype=np.uint64), np.arange(9, dtype=np.uint64) << np.uint64(18)]), 4000)
    words = rng.integers(0, 2**48, 4000, dtype=np.uint64)
    counts = rng.integers(1, 6, 4000)
    for bits in (0, 3):
        keys = kn.Table.key(contexts, bits)
        t = kn.Table(np.frombuffer(kn.Table.bytes(keys, kn.Table.word(words), counts), dtype=np.uint8))
        heads = np.unique(keys)
        places = t.find(heads)
        assert (places == np.arange(len(heads))).all() and t.find(heads + np.uint64(1)).max() == -1
        for h, f in zip(heads, t.figures(places), strict=True):
            own = counts[keys == h]
            assert f.tolist() == [own.sum(), (own == 1).sum(), (own == 2).sum(), (own >= 3).sum()]
        assert (t.follow(t.find(keys), kn.Table.word(words)) == counts).all()
        assert t.follow(t.find(keys), kn.Table.word(words + np.uint64(1))).max() == 0


def test_empty_training_and_clashing_columns(spark):
    none = spark.createDataFrame([], "doc_id long, text string")
    assert kn.score_documents(none).count() == 0
    one = kn.score(spark.createDataFrame([(1, "a b")], "doc_id long, text string"), kn.train(none)).collect()[0]
    assert one.n_tokens == 3 and one.score == 0.0
    with pytest.raises(ValueError):
        kn.score(none.selectExpr("doc_id", "text", "1 Score"), kn.Model("x", 2, 0), carry=("doc_id", "Score"))


def test_encode_cuts_words_as_bytes_do():
    rng = random.Random(7)
    texts = ["".join(rng.choices("aBÄ é\t\n\x0b\x0c\r\x1c\x85\xa0 ", k=rng.randrange(12))) for _ in range(300)] + ["", None, " ", "x"]
    ids = kn.Words()
    for part in (texts, ["a b", "c"], [None], ["  "], ["", ""]):
        distinct, at, lengths = kn.encode(kn.pa.array(part, "string"), ids)
        want = [[*map(kn.word_id, (t or "").encode().lower().split()), kn.END] for t in part]
        assert distinct[at].tolist() == [x for t in want for x in t] and lengths.tolist() == [len(t) for t in want]


def test_a_context_is_looked_up_once(spark, monkeypatch):
    df = spark.createDataFrame([(i, "a b c a b d") for i in range(20)], "doc_id long, text string")
    scorer, found = kn.Scorer(kn.train(df)), []
    look = scorer.look_up
    monkeypatch.setattr(scorer, "look_up", lambda level, heads, at, words: found.append((len(heads), len(at))) or look(level, heads, at, words))
    scorer.score(kn.pa.array(["a b c a b d"] * 9, "string"))
    assert found == [(5, 6), (6, 7)]


def test_words_are_hashed_all_at_once(monkeypatch):
    rng = random.Random(5)
    words = [b"", b"a", b"a\0", b"\0", b"a" * 8, b"a" * 9, b"a" * 16, b"b" * 64, b"b" * 65, b"b" * 1000]
    words += [bytes(rng.choices(b"ab\0", k=rng.randrange(1, 80))) for _ in range(3000)]
    words = list(dict.fromkeys(words))
    ids = kn.Words()(kn.pa.array(words, "binary"))
    assert len(set(ids.tolist())) == len(words) and ids.min() > 4 and ids.dtype == np.uint64
    assert kn.Words()(kn.pa.array([b"xyz", *words], "binary")[1:]).tolist() == ids.tolist() == [kn.word_id(w) for w in words]
    assert len(kn.Words()(kn.pa.array([], "string"))) == 0
    # Words of a usual length take no call each.
    monkeypatch.setattr(kn.xxhash, "xxh64_intdigest", lambda w: pytest.fail("one by one"))
    assert len(set(kn.Words()(kn.pa.array([f"w{i}" for i in range(100_000)])).tolist())) == 100_000
