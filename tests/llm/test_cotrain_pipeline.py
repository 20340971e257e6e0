import random
import re

import pytest
from pyspark.sql import functions as F

from jobdag.llm import cotrain


def corpus(spark, n=900, seed=1):
    rng = random.Random(seed)
    vocab = [f"w{i}" for i in range(400)]
    docs, labels = [], []
    for i in range(n):
        kind = rng.random()
        words = rng.choices(vocab, k=rng.randint(40, 120))
        toxic, quality = int(kind < 0.15), int(kind < 0.8)
        if toxic:
            for _ in range(3):
                words.insert(rng.randrange(len(words)), rng.choice(["vile", "nasty"]))
        text = " ".join(words)
        if not quality:
            text = text.upper().replace(" ", "!! ")
        docs.append((i, rng.choice(["a", "b", None]), rng.choice(["en", None]), text))
        if i % 2:
            labels.append((i, quality, toxic))
    docs += [(n, "a", "en", None), (n + 1, None, None, "")]
    labels += [(n + 99, 1, 0), (3, None, 1), (None, 1, 0)]
    return spark.createDataFrame(docs, "doc_id long, source string, lang string, text string"), spark.createDataFrame(labels, "doc_id long, quality int, toxic int")


def test_held_out_accuracy(spark):
    docs, labels = corpus(spark)
    model, features = cotrain.train(docs, labels)
    assert model.report["accuracy"] > 0.9 and sum(model.report["pseudo"]) > 0
    assert features.count() == docs.count()
    out = {r.doc_id: r for r in cotrain.score(docs, model).collect()}
    assert len(out) == docs.count()
    truth = {r.doc_id: "vile" not in (r.text or "") and "nasty" not in (r.text or "") and "!!" not in (r.text or "") for r in docs.collect()}
    unseen = [i for i in truth if i % 2 == 0 and i < 900]
    assert sum(out[i].kept == truth[i] for i in unseen) / len(unseen) > 0.9
    assert all(0 <= r.score <= 1 for r in out.values())


def test_features_score_as_the_texts_do(spark):
    docs, labels = corpus(spark)
    docs = docs.withColumn("n_chars", F.when(F.col("doc_id") % 3 > 0, F.length("text")))
    model, _ = cotrain.train(docs, labels)
    one = {r.doc_id: (r.p_text, r.p_meta, r.kept) for r in cotrain.judge_documents(docs, labels).collect()}
    two = {r.doc_id: (r.p_text, r.p_meta, r.kept) for r in cotrain.score(docs, model).collect()}
    assert one.keys() == two.keys()
    assert all(abs(one[i][k] - two[i][k]) < 1e-6 for i in one for k in (0, 1)) and all(one[i][2] == two[i][2] for i in one)


def test_labels_of_absent_documents_and_repeated_rows(spark):
    docs, labels = corpus(spark)
    few = cotrain.train(docs, labels, max_labelled=300)[0].report["n_test"]
    absent = spark.range(10_000, 50_000).selectExpr("id doc_id", "1 quality", "0 toxic")
    assert cotrain.train(docs, labels.unionByName(absent), max_labelled=300)[0].report["n_test"] == few == 60
    again = docs.unionByName(docs.filter("doc_id % 5 = 0")).unionByName(docs.filter("doc_id = 7").withColumn("text", F.lit("another text")))
    rows = cotrain.judge_documents(again.repartition(5), labels)
    assert rows.count() == again.count()
    assert cotrain.train(again.repartition(3), labels)[0].report == cotrain.train(again.repartition(7), labels)[0].report


def test_carried_columns_that_clash(spark):
    docs, _ = corpus(spark, 30)
    out = cotrain.score(docs.withColumn("good", F.lit(1)).withColumn("words", F.lit("x")), cotrain.Model(), carry=("doc_id", "good", "words", "source"))
    assert out.count() == 32 and out.columns[:4] == ["doc_id", "good", "words", "source"]
    with pytest.raises(ValueError):
        cotrain.score(docs.withColumn("Kept", F.lit(1)), cotrain.Model(), carry=("doc_id", "Kept"))


def test_without_both_classes(spark):
    docs, labels = corpus(spark, 60)
    for few in (labels.limit(0), labels.filter("quality = 1 and toxic = 0")):
        rows = cotrain.judge_documents(docs, few).collect()
        assert len(rows) == 62 and len({r.score for r in rows}) == 1
    assert cotrain.judge_documents(docs.limit(0), labels).count() == 0


def test_pipeline_stages(spark):
    import corpus_pipeline as cp

    sf = "/root/testdata/sf0.001"
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    columns = docs.columns
    kept = {}
    for name, stage in cp.STAGES:
        out = stage(spark, docs, sf)
        if name != "sharding":
            assert out.columns == columns and out.dtypes == docs.dtypes
        rows = out.collect()
        kept[name] = {r.doc_id for r in rows}
        docs = spark.createDataFrame(rows, out.schema)
    names = [n for n, _ in cp.STAGES]
    assert names == ["quality_rules", "near_duplicates", "decontamination", "mixing", "sharding"]
    for a, b in zip(names, names[1:]):
        assert kept[b] <= kept[a]
    assert kept["mixing"] == kept["sharding"] and len(kept["near_duplicates"]) < len(kept["quality_rules"]) < 200
    total = cp.run(spark, sf)
    assert total.count() == docs.count() and cp.ORACLE_SQL is None


def test_stages_equal_brute_force(spark):
    """Each stage on what the one before kept, against plain Python on the tables of a small fixture."""
    import corpus_pipeline as cp
    from tests.llm.test_rules_decontamination import slow_verdict
    from tests.llm.test_sharding_mixing import rendezvous

    sf = "/root/testdata/sf0.001"
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    items = [fold(r.text) for r in spark.read.parquet(f"{sf}/benchmark.parquet").collect()]
    windows = {tuple(w[i : i + 13]) for w in items if w for i in range(max(1, len(w) - 12))}
    lengths = {len(w) for w in windows}
    stages = dict(cp.STAGES)

    now = {r.doc_id: r for r in docs.collect()}
    table = lambda: spark.createDataFrame(list(now.values()), docs.schema)
    ran = lambda name: {r.doc_id for r in stages[name](spark, table(), sf).collect()}

    def then(ids):
        return {i: now[i] for i in ids}

    want = {i for i, r in now.items() if slow_verdict(r.text) == "kept"}
    assert ran("quality_rules") == want
    now = then(want)

    sets = {i: five_grams(r.text) for i, r in now.items()}
    label = {i: i for i in now}
    for _ in now:
        before = dict(label)
        for a in now:
            for b in now:
                if a < b and label[a] != label[b] and 5 * len(sets[a] & sets[b]) >= 4 * len(sets[a] | sets[b]):
                    label[a] = label[b] = min(label[a], label[b])
        if label == before:
            break
    want = {i for i in now if label[i] == i}
    assert ran("near_duplicates") == want and len(want) < len(now)
    now = then(want)

    def clean(r):
        w = fold(r.text)
        hit = {j for n in lengths for i in range(len(w) - n + 1) if tuple(w[i : i + n]) in windows for j in range(i, i + n)}
        return not hit or 20 * len(hit) < len(w)

    want = {i for i, r in now.items() if clean(r)}
    assert ran("decontamination") == want
    now = then(want)

    mixed = stages["mixing"](spark, table(), sf)
    taken, sizes = {}, {}
    for r in mixed.collect():
        own, whole = r.text.split(), now[r.doc_id].text.split()
        assert len(own) <= len(whole) and all(w in whole for w in set(own))
        taken[r.source] = taken.get(r.source, 0) + len(own)
    for r in now.values():
        sizes[r.source] = sizes.get(r.source, 0) + len(r.text.split())
    order = sorted(sizes, key=lambda s: (s is None, s or ""))
    goal = dict(zip(order, slow_targets([sizes[s] for s in order]), strict=True))
    assert all(abs(taken.get(s, 0) - goal[s]) <= 600 for s in order)

    sharded = stages["sharding"](spark, mixed, sf)
    assert all(r.shard == rendezvous(r.doc_id, 24) for r in sharded.collect()) and sharded.count() == mixed.count()


def fold(text):
    return re.findall(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+", "".join(c.lower() if c.isascii() else c for c in text or ""))


def five_grams(text):
    w = [x.decode() for x in (text or "").encode().lower().split()]
    return {tuple(w[i : i + 5]) for i in range(max(1, len(w) - 4))}


def slow_targets(sizes):
    """Shares of 150 % by weight, a source at twice its size at most, the rest again by weight."""
    weights, out, left = [(5, 2, 1)[i % 3] for i in range(len(sizes))], [0.0] * len(sizes), 1.5 * sum(sizes)
    open_ = list(range(len(sizes)))
    while open_:
        unit = left / sum(weights[i] for i in open_)
        full = [i for i in open_ if unit * weights[i] > 2 * sizes[i]]
        for i in full or open_:
            out[i] = 2.0 * sizes[i] if full else unit * weights[i]
        left -= sum(out[i] for i in full)
        open_ = [i for i in open_ if i not in full] if full else []
    return out


def test_stages_take_odd_tables(spark):
    import corpus_pipeline as cp

    rows = [(None, None, None, None, None, 1), (1, "", "en", "a", 0, 2), (2, "x " * 200, None, None, 400, 3), (2, "x " * 200, None, None, 400, 3)]
    df = spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, n_chars long, shard int")
    for name, stage in cp.STAGES:
        for table in (df, df.limit(0)):
            out = stage(spark, table, "/root/testdata/sf0.001")
            assert out.count() <= 2 * table.count() and set(df.columns) <= set(out.columns), name


def test_every_frequent_source_has_an_indicator():


    from jobdag.llm import cotrain

    source = [f"s{i:03}" for i in range(600) for _ in range(4)] + ["rare", None]
    kinds = cotrain.own_kinds(source, ["en"] * len(source))
    assert all(("source", f"s{i:03}") in kinds for i in range(600)) and len(kinds) == 602 and ("other", "source") in kinds
    model = cotrain.Model.__new__(cotrain.Model)
    model.kinds, model.mean, model.spread = kinds, 0.0, 1.0
    b = model.meta(["s599", "never seen"], ["en", "en"], [5.0, -1.0])
    assert b[0, 3 + kinds["source", "s599"]] == 0.5 and b[1, 3 + kinds["other", "source"]] == 0.5
