import random

import numpy as np

from jobdag.llm import jaccard_join as jj


def brute(rows):
    sets = {}
    for k, (_, t) in enumerate(rows):
        w = (t or "").lower().split()
        sets[k] = {tuple(w[i : i + 5]) for i in range(max(1, len(w) - 4))} if w else set()
    n = len(rows)
    link = [[a != b and bool(sets[a]) and bool(sets[b]) and rows[a][0] is not None and rows[b][0] is not None and 5 * len(sets[a] & sets[b]) >= 4 * len(sets[a] | sets[b]) for b in range(n)] for a in range(n)]
    label = list(range(n))
    for _ in range(n):
        for a in range(n):
            for b in range(n):
                if link[a][b]:
                    label[a] = label[b] = min(label[a], label[b])
    out = {}
    for a in range(n):
        same = [rows[b][0] for b in range(n) if label[b] == label[a] and rows[b][0] is not None]
        out[a] = (rows[a][0], min(same) if rows[a][0] is not None else None, sum(link[a]))
    return sorted(out.values(), key=repr)


def family(rng, n_words, n_copies, edits):
    base = [f"v{rng.randint(0, 5000)}" for _ in range(n_words)]
    out = []
    for _ in range(n_copies):
        w = list(base)
        for _ in range(rng.randint(0, edits)):
            w[rng.randrange(len(w))] = f"e{rng.randint(0, 5000)}"
        out.append(" ".join(w))
    return out


def test_classes_and_links_equal_brute_force(spark, monkeypatch):
    rng = random.Random(5)
    texts = [x for _ in range(12) for x in family(rng, rng.randint(30, 120), rng.randint(1, 6), 4)]
    texts += family(rng, 60, 40, 3) + ["a b", "A  b", "a b c", "", None, " ", "x " * 50]
    rng.shuffle(texts)
    rows = list(enumerate(texts, 10)) + [(None, texts[0]), (10, texts[0])]
    monkeypatch.setattr(jj, "BUCKET_BLOCK", 7)
    monkeypatch.setattr(jj, "CLUSTER_BLOCK", 5)
    df = spark.createDataFrame(rows, "doc_id long, text string").repartition(3)
    got = sorted(((r.doc_id, r.class_id, r.n_links) for r in jj.near_classes(df).collect()), key=repr)
    assert got == brute(rows)
    kept = jj.keep_first(df.withColumn("class_id", df.doc_id))
    assert sorted(r[0] for r in kept.collect() if r[0] is not None) == sorted(d for d, c, _ in brute(rows) if d is not None and d == c)


def test_pruning_keeps_true_pairs_and_drops_others():
    least = jj.least_matches(0.8, 1e-5)
    assert least[0] == 0 and all(a <= b for a, b in zip(least, least[1:], strict=False))
    rng = np.random.default_rng(1)
    a = rng.integers(0, 2**32, (200, jj.VALUES), dtype=np.uint64).astype(np.uint32)
    b = np.where(rng.random(a.shape) < 0.8, a, a + 1).astype(np.uint32)
    i, j = jj.survivors(a, b, least)
    assert sorted(i[i == j]) == list(range(200)) and len(i) == 200


def test_empty(spark):
    assert jj.near_classes(spark.createDataFrame([], "doc_id long, text string")).count() == 0
