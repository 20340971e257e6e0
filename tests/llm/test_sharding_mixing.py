import math
import random
import struct
import zlib
from collections import Counter

import numpy as np
import pytest
import xxhash

from jobdag.llm import mixing, sharding


def test_shards_slots_and_growth(spark):
    texts = ["", None, "é" * 10, "a b", "a b"] + [f"text {i}" for i in range(600)]
    rows = [(i, t) for i, t in enumerate(texts)] + [(None, "x"), (None, "y"), (7, texts[7])]
    df = spark.createDataFrame(rows, "doc_id long, text string").repartition(5)
    out = sharding.shard_documents(df, 24).collect()
    assert len(out) == len(rows)
    by = {}
    for r in out:
        by.setdefault(r.shard, []).append(r.slot)
        assert r.law == "key" and (r.grown_shard == r.shard or r.grown_shard == 24)
    assert all(sorted(v) == list(range(len(v))) for v in by.values()) and set(by) <= set(range(24))
    told = {(r.doc_id, r.size, r.text_crc32) for r in out if r.doc_id is not None}
    assert told == {(i, len((t or "").encode()) + 8, zlib.crc32((t or "").encode())) for i, t in rows if i is not None}
    moved = sum(r.grown_shard == 24 for r in out)
    assert 5 <= moved <= 60
    assert len({r.shard for r in out if r.doc_id is None}) == 1
    assert sharding.shard_documents(df.limit(0)).count() == 0


def test_weighted_shards(spark):
    df = spark.range(20000).withColumnRenamed("id", "k")
    n = Counter(r.shard for r in sharding.assign_shards(df, "k", [1, 2, 5]).collect())
    for s, w in enumerate((1, 2, 5)):
        assert n[s] / 20000 == pytest.approx(w / 8, abs=0.015)
    heavier = {r.k: r.shard for r in sharding.assign_shards(df, "k", [1, 2, 9]).collect()}
    before = {r.k: r.shard for r in sharding.assign_shards(df, "k", [1, 2, 5]).collect()}
    assert all(heavier[k] in (before[k], 2) for k in before)
    with pytest.raises(ValueError):
        sharding.assign_shards(df, "k", [1, 0])


def seats_by_heap(votes, seats, caps):
    out = [0] * len(votes)
    for _ in range(min(seats, sum(c for v, c in zip(votes, caps) if v > 0))):
        i = max((i for i in range(len(votes)) if out[i] < caps[i] and votes[i] > 0), key=lambda i: (votes[i] / (2 * out[i] + 1), -i))
        out[i] += 1
    return out


def test_sainte_lague_equals_the_slow_way():
    rng = random.Random(2)
    for _ in range(200):
        n = rng.randint(1, 8)
        votes = [rng.choice([0, 1, 1, 5, rng.random() * 100]) for _ in range(n)]
        caps = [rng.randint(0, 30) for _ in range(n)]
        seats = rng.randint(0, 80)
        assert mixing.sainte_lague(votes, seats, caps).tolist() == seats_by_heap(votes, seats, caps)


def test_targets():
    sizes, weights = [100, 1000, 50, 0], [5, 2, 1, 5]
    t = mixing.targets(sizes, weights, 1.5 * sum(sizes))
    assert all(x <= 2 * s for x, s in zip(t, sizes)) and sum(t) == pytest.approx(1.5 * sum(sizes))
    assert t[0] == 200 and t[3] == 0
    assert mixing.targets([0, 0], [1, 1], 0) == [0.0, 0.0]


@pytest.fixture
def documents(spark):
    rng = random.Random(3)
    rows = []
    for i in range(900):
        source = rng.choice(["a", "a", "a", "b", "c", "Z", None])
        n = rng.choice([0, 1, 30, 200, 900])
        rows.append((i, source, " ".join(f"w{rng.randint(0, 99)}" for _ in range(n)) if n else rng.choice(["", None]), 5, i % 3))
    return spark.createDataFrame(rows, "doc_id long, source string, text string, n_chars long, size int").repartition(4)


def test_mix_comes_near_targets(documents):
    runs = [sorted((tuple(r) for r in mixing.mix_documents(documents, shard_words=20000).collect()), key=repr) for _ in range(2)]
    assert runs[0] == runs[1] and len(runs[0]) == 900
    by = {}
    for doc, source, size, source_size, target, taken in runs[0]:
        assert 0 <= taken <= 2 * size
        t = by.setdefault(source, [0, 0, source_size, target])
        t[0] += size
        t[1] += taken
    for size, taken, source_size, target in by.values():
        assert size == source_size and abs(taken - target) <= 0.02 * target + 10
    names = sorted(by, key=lambda s: (s is None, s or ""))
    want = mixing.targets([by[s][0] for s in names], [(5, 2, 1)[i % 3] for i in range(len(names))], 1.5 * sum(v[0] for v in by.values()))
    assert [by[s][3] for s in names] == pytest.approx(want)


def test_mixed_rows_hold_the_words_taken(documents):
    taken = {r.doc_id: r.taken for r in mixing.mix_documents(documents).collect()}
    out = mixing.mixed_rows(documents)
    assert out.columns == documents.columns and out.dtypes == documents.dtypes
    n = Counter()
    for r in out.collect():
        n[r.doc_id] += len((r.text or "").split())
    assert {k: v for k, v in taken.items() if v} == dict(n)
    assert mixing.mixed_rows(documents.limit(0)).count() == 0 and mixing.mix_documents(documents.filter("size > 99")).count() == 0


def test_a_tiny_source_leaves_the_blocks_of_others(spark):
    text = lambda at, n: " ".join(str(at + i) for i in range(n))
    rows = [(i, "big", text(1000 * i, 1000)) for i in range(60)] + [(100 + i, "other", text(1000 * i, 1000)) for i in range(60)] + [(200, "tiny", text(0, 50))]
    df = spark.createDataFrame(rows, "doc_id long, source string, text string")
    cut = 0
    for r in mixing.mixed_rows(df, weights=(1.0,)).collect():
        numbers = [int(x) for x in r.text.split()]
        runs = 1 + sum(b != a + 1 for a, b in zip(numbers, numbers[1:], strict=False))
        cut += len(numbers) < 1000 and r.source != "tiny"
        if r.source != "tiny":
            assert runs <= 1000 / mixing.BLOCK / 2 + 1
    assert cut > 20
    taken = {r.source: (r.target, r.n) for r in mixing.mix_documents(df, weights=(1.0,)).groupBy("source", "target").agg({"taken": "sum"}).withColumnRenamed("sum(taken)", "n").collect()}
    assert all(abs(n - target) <= 2 * mixing.block_of({"tiny": 50}.get(s, 60000)) for s, (target, n) in taken.items()) and taken["tiny"][1] > 0


def test_stride_is_a_permutation():
    for n in (1, 2, 3, 10, 97, 256):
        a, c = mixing._stride(n, 0, 5)
        assert sorted((b * a + c) % n for b in range(n)) == list(range(n))
    assert np.iinfo(np.int64).max > mixing.SHARD_WORDS**2


def rendezvous(key, shards, seed=0):
    """The winning shard by the definition: Spark's hash of key, seed and shard, in plain Python."""

    def hashed(parts):
        h = 42
        for kind, x in parts:
            if x is not None:
                h = xxhash.xxh64_intdigest(struct.pack(kind, x), h)
        return h

    bits = [hashed((("<q", key), ("<i", seed), ("<i", s))) >> 11 for s in range(shards)]
    return min((-math.log((b + 0.5) / 2**53), s) for s, b in enumerate(bits))[1]


def test_shards_equal_brute_force(spark):
    rows = [(i * 7919 - 300, f"t{i}") for i in range(400)] + [(None, "x"), (2**62, None)]
    out = sharding.shard_documents(spark.createDataFrame(rows, "doc_id long, text string").repartition(3), 24).collect()
    for r in out:
        assert (r.shard, r.grown_shard) == (rendezvous(r.doc_id, 24), rendezvous(r.doc_id, 25))


def test_rows_without_an_id_spread_over_a_sources_shards(spark):
    rows = [(None, "a", f"word{i} " * 40) for i in range(400)] + [(None, "a", "same"), (None, "a", "same")]
    df = spark.createDataFrame(rows, "doc_id long, source string, text string")
    sized = mixing._sized(df, 0)
    plan = mixing.plan_mix(sized, shard_words=1000)
    spread = mixing._placed(sized, plan.sources).groupBy("shard_no").count().collect()
    assert len(spread) > 10 and max(r["count"] for r in spread) < 100
    out = mixing.mix_documents(df, shard_words=1000).collect()
    assert len(out) == len(rows) and sum(r.taken for r in out) == pytest.approx(1.5 * sum(r.size for r in out), rel=0.15)  # last blocks of small shards are short
