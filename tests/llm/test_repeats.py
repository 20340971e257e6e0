import hashlib
import random

import numpy as np
import pytest
from pyspark.sql import functions as F

from jobdag.llm import repeats as rp


def brute(rows, n=50):
    first = {}
    big = float("inf")
    key = lambda d: big if d is None else d
    for d, t in rows:
        b = (t or "").encode()
        for i in range(len(b) - n + 1):
            s = b[i : i + n]
            first[s] = min(first.get(s, big), key(d))
    out = []
    for d, t in rows:
        b = (t or "").encode()
        mask = [False] * len(b)
        for i in range(len(b) - n + 1):
            if first[b[i : i + n]] < key(d):
                mask[i : i + n] = [True] * n
        spans = sum(m and not (k and mask[k - 1]) for k, m in enumerate(mask))
        kept = bytes(x for x, m in zip(b, mask, strict=True) if not m)
        out.append((d, len(b), sum(mask), spans, hashlib.sha256(kept).hexdigest()))
    return sorted(out, key=repr)


def corpus(rng, n=120):
    word = lambda: "".join(rng.choice("abcdé") for _ in range(rng.randint(1, 7)))
    say = lambda k: " ".join(word() for _ in range(k))
    shared = [say(rng.randint(8, 40)) for _ in range(6)]
    texts = []
    for _ in range(n):
        parts = [say(rng.randint(0, 30))]
        for _ in range(rng.randint(0, 3)):
            s = rng.choice(shared)
            a = rng.randint(0, len(s) // 2)
            parts += [s[a : a + rng.randint(40, 200)], say(rng.randint(0, 5))]
        texts.append(" ".join(parts))
    return [*texts, texts[0], texts[1], "", None, "x" * 400, "x" * 49, "x" * 50, "ab" * 300, "short"]


def check(spark, rows, parts=3):
    df = spark.createDataFrame(rows, "doc_id long, text string").repartition(parts)
    got = sorted((tuple(r) for r in rp.judge_documents(df).collect()), key=repr)
    assert got == brute(rows)


def test_equal_to_brute_force(spark):
    rng = random.Random(3)
    rows = list(enumerate(corpus(rng)))
    rng.shuffle(rows)
    check(spark, rows + [(None, rows[3][1]), (5, rows[9][1]), rows[0], rows[0]])


def test_small_chunks_buckets_pieces_and_crowds(spark, monkeypatch):
    for name, value in (("CHUNK_BYTES", 2500), ("BUCKET_BYTES", 3000), ("PIECE", 150), ("CROWD", 2)):
        monkeypatch.setattr(rp, name, value)
    rng = random.Random(4)
    rows = list(enumerate(corpus(rng, 90)))
    rng.shuffle(rows)
    check(spark, rows, 5)


def test_least_places():
    r = np.random.default_rng(0).integers(0, 9, 300, dtype=np.uint64)
    assert rp.least_places(r, 35).tolist() == [i + int(np.argmin(r[i : i + 35])) for i in range(len(r) - 34)]


def test_empty(spark):
    assert rp.judge_documents(spark.createDataFrame([], "doc_id long, text string")).count() == 0


@pytest.mark.parametrize(
    "rows",
    [
        [(1, "hi")], [(1, None)], [(1, "")], [(1, "a" * 49)], [(1, " ".join(map(str, range(200))))],
        [(1, " ".join(map(str, range(200))))] * 2, [(1, " ".join(map(str, range(200)))), (2, " ".join(map(str, range(200))))],
        [(k, None) for k in range(9)], [(k, f"{k} short") for k in range(9)], [(None, "x" * 80), (None, "x" * 80), (3, "x" * 60)],
        [(k, " ".join(str(k * 1000 + i) for i in range(60))) for k in range(12)], [(k, "the same sixty bytes in all of these documents, word for word.") for k in range(12)],
    ],
)
def test_small_tables(spark, rows):
    check(spark, rows, 1)
    check(spark, rows, 7)


def test_an_input_whose_partitions_differ_between_passes(spark):
    rows = list(enumerate(corpus(random.Random(5), 60)))
    df = spark.createDataFrame(rows, "doc_id long, text string").withColumn("r", F.rand()).repartition(5, "r").orderBy("r").drop("r")
    assert sorted((tuple(r) for r in rp.judge_documents(df).collect()), key=repr) == brute(rows)


def test_carried_columns_that_clash(spark):
    df = spark.createDataFrame([(1, "x" * 60, "a", 7), (2, "x" * 60, "b", 8)], "doc_id long, text string, bucket string, chunk int")
    got = sorted(rp.remove_repeats(df, carry=("doc_id", "bucket", "chunk")).collect())
    assert [(r.bucket, r.chunk, len(r.kept)) for r in got] == [("a", 7, 60), ("b", 8, 0)]
    with pytest.raises(ValueError):
        rp.remove_repeats(df.withColumn("SPANS", F.lit(1)), carry=("doc_id", "SPANS"))


def test_all_suffixes_agree(spark, tmp_path):
    rows = list(enumerate(corpus(random.Random(6), 60)))
    path = str(tmp_path / "rows")
    df = spark.createDataFrame([(i, d, t) for i, (d, t) in enumerate([*rows, (None, rows[3][1]), (4, "x" * 70)])], "row long, doc_id long, text string")
    df.select("row", "doc_id", F.coalesce("text", F.lit("")).cast("binary").alias("bytes")).write.parquet(path)
    hit = {}
    for r in rp.doubled_suffixes(spark.read.parquet(path)).collect():
        hit.setdefault(r.row, set()).update(range(r.pos, r.pos + 50))
    want = {r.doc_id: r.n_removed for r in rp.judge_documents(df.filter("doc_id is not null and row <> 70")).collect()}
    spans = rp.remove_repeats(df, carry=("row", "doc_id")).collect()
    assert {r.row: {x for a, b in r.spans for x in range(a, b)} for r in spans if r.spans} == hit
    assert sum(want.values()) > 500
