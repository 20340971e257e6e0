import base64
import random

import numpy as np
import zstandard

from jobdag.llm import compression_rules as cr
from jobdag.llm import decontaminate as dc


def slow_repeats(words, k=8):
    seen = {}
    for i in range(len(words) - k + 1):
        seen.setdefault(tuple(words[i : i + k]), []).append(i)
    hit = {j for at in seen.values() if len(at) > 1 for i in at for j in range(i, i + k)}
    return len(hit)


def spoken(rng, word, n):
    """Words of a vocabulary, some far more often than others."""
    return " ".join(rng.choices([word() for _ in range(1200)], [1 / (i + 3) for i in range(1200)], k=n))


def test_measures_equal_brute_force(spark):
    rng = random.Random(1)
    word = lambda: "".join(rng.choice("abcdefghijklmnopé") for _ in range(rng.randint(1, 9)))
    texts = [" ".join(rng.choice(["a", "b", word(), word()]) for _ in range(rng.randint(0, 200))) for _ in range(50)]
    texts += ["", None, " \n\t", "same line here\n" * 40, "x\n\nx\n \ny", "word " * 3000, "#*$%&|<> ok", "é  nbsp wide", spoken(rng, word, 5000)]
    texts.append("".join(rng.choice("0123456789ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz+/") for _ in range(4000)))
    df = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string").repartition(3)
    for r in cr.judge_documents(df).collect():
        t = texts[r.doc_id] or ""
        b = t.encode()
        words = [w.decode() for w in b.split()]
        lines = [x for x in t.split("\n") if x.encode().split()]
        assert r.n_words == len(words) and r.word_chars == sum(map(len, words))
        assert r.n_symbols == sum(c in "#*$%&|<>" for c in t) and r.n_dup_lines == len(lines) - len(set(lines))
        assert r.n_repeat_words == slow_repeats(words)
        assert r.base_failed == (len(words) < 20 or 100 * r.n_repeat_words > 30 * len(words))
        if b:
            assert r.whole_ratio == len(zstandard.ZstdCompressor(level=3).compress(b)) / len(b)
        assert r.kept == (r.verdict == "kept") and not (r.kept and r.base_failed)
    verdicts = {r.doc_id: r.verdict for r in cr.judge_documents(df).collect()}
    assert verdicts[len(texts) - 2] == "kept" and verdicts[len(texts) - 1] == "words" and verdicts[55] == "words"


def slow_verdict(t):
    """Rule and bands in plain words: the limits of the greatest length that a text reaches."""
    b, packer = (t or "").encode(), zstandard.ZstdCompressor(level=3)
    words = b.split()
    if len(words) < 20 or 100 * slow_repeats(words) > 30 * len(words):
        return "words"

    def side(part):
        share = len(packer.compress(part)) / len(part)
        least, greatest = max([x for x in cr.BANDS if x[0] <= len(part)], default=(0, 0, 99))[1:]
        return -1 if share < least else 1 if share > greatest else 0

    if side(b):
        return "repetitive" if side(b) < 0 else "incompressible"
    parts = [b[i : i + 2048] for i in range(0, len(b), 2048)]
    return "chunks" if 2 * sum(len(p) for p in parts if side(p)) > len(b) else "kept"


def test_verdicts_equal_brute_force(spark):
    rng = random.Random(11)
    word = lambda: "".join(rng.choice("aeioubcdlmnrst") for _ in range(rng.randint(2, 9)))
    few = [word() for _ in range(60)]
    say = lambda vocab, k: " ".join(rng.choice(vocab) for _ in range(k))
    noise = lambda k: base64.encodebytes(rng.randbytes(k)).decode()
    texts = [say(few, rng.randint(10, 3000)) for _ in range(25)] + [" ".join(word() for _ in range(rng.randint(15, 900))) for _ in range(25)]
    texts += [noise(rng.randint(100, 9000)) for _ in range(10)] + [say(few, 900) + noise(6000) + say(few, 300), say(few, 200) + noise(20000), " ".join(f"{i} aa" for i in range(4000)), " ".join(f"{i:04}" for i in range(900)), "", None]
    df = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string").repartition(3)
    got = {r.doc_id: r.verdict for r in cr.judge_documents(df).collect()}
    assert got == {i: slow_verdict(t) for i, t in enumerate(texts)}
    assert len(set(got.values())) >= 3


def test_bands():
    assert cr.in_band(10, 3.0) == 0 and cr.in_band(5000, 0.1) == -1 and cr.in_band(5000, 0.95) == 1 and cr.in_band(5000, 0.45) == 0
    packer = zstandard.ZstdCompressor(level=3)
    noise = np.random.default_rng(0).integers(33, 126, 60000, dtype=np.uint8).tobytes()
    spaced = b" ".join(noise[i : i + 6] for i in range(0, 60000, 6))
    assert cr.measure(spaced, packer)[-2] == "incompressible"


def test_random_text_exceeds_its_band():
    rng, packer = random.Random(6), zstandard.ZstdCompressor(level=3)
    in_words = lambda s: " ".join(s[i : i + 8] for i in range(0, len(s), 8)).encode()
    for n in (128, 200, 600, 1024, 1500, 2048, 3072, 4000, 5000, 8000, 16384, 20000, 28000, 31000, 40000, 400_000):
        data = rng.randbytes(n)
        kinds = [base64.encodebytes(data), in_words(base64.b64encode(data).decode())]
        if n >= 1024:
            kinds += ["".join(rng.choices("abcdefghijklmnopqrstuvwxyz", k=n)).encode(), in_words("".join(rng.choices("abcdefghijklmnopqrstuvwxyz", k=n)))]
        if n >= 3072:
            kinds.append(in_words(data.hex()))
        for text in kinds:
            text = text[:n]
            assert cr.in_band(n, len(packer.compress(text)) / n) == 1, (n, text[:40])


def test_extra_columns_pass_through(spark):
    good = " ".join(f"{a}{b}" for a in "the quick brown fox jumps over a lazy dog while seven wizards".split() for b in "xyz")
    df = spark.createDataFrame([(1, good, True, "q"), (2, "short", False, "r"), (3, None, None, None)], "doc_id long, text string, kept boolean, quality_kept string")
    assert [tuple(r) for r in cr.keep_good(df).collect()] == [(1, good, True, "q")]
    assert cr.keep_good(df.limit(0)).count() == 0


def fold(t):
    return dc.words_of(t.encode())


def slow_match(words, items, k=13):
    hit, found = set(), set()
    for name, seq in items:
        m = min(k, len(seq))
        windows = {tuple(seq[i : i + m]) for i in range(len(seq) - m + 1)} if m else set()
        for i in range(len(words) - m + 1) if m else ():
            if tuple(words[i : i + m]) in windows:
                hit |= set(range(i, i + m))
                found.add(name)
    return hit, found


def test_automaton_equals_brute_force():
    rng = random.Random(7)
    for _ in range(150):
        say = lambda n: [rng.choice([b"a", b"b", b"c", b"d"]) for _ in range(n)]
        items = [(str(i), say(rng.choice([0, 1, 3, 6, 13, 20, 30]) if rng.random() < 0.3 else rng.randint(8, 30))) for i in range(rng.randint(0, 6))]
        if rng.random() < 0.5:
            items += [("twin", items[0][1])] if items else []
        words = say(40) + (items[-1][1][2:] if items else []) + say(10) + (items[0][1] if items else [])
        if rng.random() < 0.5:
            words.insert(20, b"zz")
        spans, found = dc.Automaton(items, 6 if rng.random() < 0.5 else 13).match(words) if False else (None, None)
        for k in (6, 13):
            spans, found = dc.Automaton(items, k).match(words)
            got = {j for a, b in spans for j in range(a, b)}
            assert (got, found) == slow_match(words, items, k)
            assert sum(b - a for a, b in dc.merged(spans)) == len(got)


def test_documents(spark):
    item = "Alpha beta, gamma delta: epsilon zeta eta theta iota kappa lambda mu nu xi omicron"
    long_text = ("filler word here " * 40) + item.upper().replace(",", " --") + " end"
    rows = [(1, long_text), (2, item), (3, "nothing to see"), (4, None), (5, ""), (6, "short one twice short one"), (7, " ".join(item.split()[:12]))]
    df = spark.createDataFrame(rows, "doc_id long, text string").repartition(3)
    bench = spark.createDataFrame([(10, item), (2, "short one"), (2, "short one"), (11, None), (12, "...")], "item_id long, text string")
    for limit in (dc.MAX_ITEM_WORDS, 1):  # one automaton, several
        out = {r.doc_id: r for r in dc.find_hits(df, bench, max_item_words=limit).collect()}
        assert out[1]["items"] == ["10"] and out[6]["items"] == ["2"] and out[4].n_words == 0 and out[7]["items"] == []
        assert [list(x) for x in out[6].spans] == [[0, 2], [3, 5]]
    told = {r.doc_id: r for r in dc.judge_documents(df, bench).collect()}
    assert told[2].contaminated and told[2].n_hit == 15 and told[2].items_sha256 == dc.sha256_of(["10"])
    assert told[1].n_hit == 15 and told[1].contaminated and not told[3].contaminated and not told[4].contaminated
    assert sorted(r.doc_id for r in dc.decontaminate(df, bench).collect()) == [3, 4, 5, 7]
    assert {r.doc_id: r.text for r in dc.remove_spans(df, bench).collect()}[6] == " twice "
    assert dc.judge_documents(df, bench.limit(0)).filter("n_hit > 0").count() == 0 and dc.judge_documents(df.limit(0), bench).count() == 0
    extra = df.withColumn("hit_spans", df.doc_id).withColumn("n_words", df.doc_id)
    assert dc.decontaminate(extra, bench).columns == extra.columns
