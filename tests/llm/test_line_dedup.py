import random

import pytest
from pyspark.sql import functions as F

from jobdag.llm import line_dedup as ld


def distance(a, b):
    row = list(range(len(b) + 1))
    for i, x in enumerate(a, 1):
        last, row[0] = row[0], i
        for j, y in enumerate(b, 1):
            last, row[j] = row[j], min(last + (x != y), row[j] + 1, row[j - 1] + 1)
    return row[-1]


def text_hashes(spark, rows):
    df = spark.createDataFrame([(i, t) for i, (_, t) in enumerate(rows)], "i long, text string")
    return {r.i: r.t for r in df.select("i", F.xxhash64("text").alias("t")).collect()}


def brute(spark, rows, edits=1, min_near=ld.MIN_CHARS, min_exact=ld.MIN_CHARS):
    hashes = text_hashes(spark, rows)
    order = lambda i, k: (rows[i][0] is not None, rows[i][0] or 0, hashes[i], k)
    lines = {(order(i, k), x.strip(" \t\r\x0b\x0c")) for i, (_, t) in enumerate(rows) for k, x in enumerate((t or "").split("\n"))}
    lines = [(p, x) for p, x in lines if len(x) >= min(min_exact, min_near)]
    out = {}
    for p, x in lines:
        exact = any(q < p and x == y for q, y in lines)
        near = len(x) >= min_near and any(q < p and len(y) >= min_near and abs(len(x) - len(y)) <= edits and distance(x, y) <= edits for q, y in lines)
        if near or exact:
            out.setdefault(p[:3], {})[p[3]] = not exact
    got = []
    for i, (d, t) in enumerate(rows):
        gone = out.get(order(i, 0)[:3], {})
        got.append((d, len((t or "").split("\n")), len(gone), sum(gone.values()), sorted(gone)))
    return sorted(got, key=repr)


def judged(spark, rows, **how):
    df = spark.createDataFrame(rows, "doc_id long, text string").repartition(3)
    return sorted(((*tuple(r)[:4], list(r.removed_lines)) for r in ld.judge_documents(df, **how).collect()), key=repr)


def test_equal_to_brute_force(spark):
    rng = random.Random(8)
    base = ["".join(rng.choice("ab é") for _ in range(rng.randint(14, 60))) for _ in range(40)] + ["x" * 20, "x" * 21, "xy" * 10, "short"]

    def edited(s):
        i, k = rng.randrange(len(s) + 1), rng.random()
        return s if k < 0.3 else s[:i] + rng.choice("abz") + s[i:] if k < 0.5 else s[:i] + s[i + 1 :] if k < 0.75 else s[:i] + "z" + s[i + 1 :]

    rows = []
    for d in range(60):
        lines = [edited(edited(rng.choice(base)) if rng.random() < 0.3 else rng.choice(base)) for _ in range(rng.randint(0, 6))]
        rows.append((d, "\n".join(lines)))
    rows += [(60, None), (61, ""), (None, base[0]), rows[5], (5, "a wholly different line of text")]
    want = brute(spark, rows)
    assert judged(spark, rows) == want
    assert sum(x[3] for x in want) > 20
    assert judged(spark, rows, min_exact=1) == brute(spark, rows, min_exact=1)


@pytest.mark.parametrize("edits", [0, 2])
def test_other_bounds(spark, edits):
    rng = random.Random(edits)
    base = ["".join(rng.choice("ab é") for _ in range(rng.randint(5, 9))) for _ in range(8)] + ["aaaaaaa", "ababababab"]

    def edited(s):
        for _ in range(rng.randint(0, 3)):
            i = rng.randrange(len(s) + 1)
            s = rng.choice((s[:i] + "z" + s[i:], s[:i] + s[i + 1 :], s[:i] + "b" + s[i + 1 :]))
        return s

    rows = [(d, "\n".join(edited(rng.choice(base)) for _ in range(rng.randint(0, 4)))) for d in range(25)]
    want = brute(spark, rows, edits, 5, 1)
    assert judged(spark, rows, max_edits=edits, min_near=5, min_exact=1) == want
    assert (sum(x[3] for x in want) > 5) == (edits > 0)


def test_rows_of_one_doc_id_and_of_none_keep_their_own_lines(spark):
    same = [(7, "first line of both rows here\nsecond precious unique line row 7"), (7, "first line of both rows here\nthe same line stands in two rows"), (9, "the same line stands in two rows")]
    none = [(None, "a line without any doc id at all\nonly in the one row of none"), (None, "a line without any doc id at all\nonly in the other row of none")]
    rows = [*same, *none, same[0]]
    assert judged(spark, rows) == brute(spark, rows)
    texts = sorted(r.text for r in ld.dedup_lines(spark.createDataFrame(rows, "doc_id long, text string")).collect())
    assert sum("second precious unique line row 7" in t for t in texts) == 2
    assert sum("the same line stands in two rows" in t for t in texts) == 1
    assert sum("row of none" in t for t in texts) == 2


def test_cleaned_text_and_extra_columns(spark):
    df = spark.createDataFrame([(1, "one line that stays here\nand another", 36, "q"), (2, "one line that stay here\nnew words are kept", 42, "q")], "doc_id long, text string, n_chars long, gone_lines string")
    rows = sorted(ld.dedup_lines(df).collect())
    assert rows[0] == (1, "one line that stays here\nand another", 36, "q") and rows[1] == (2, "new words are kept", 18, "q")
    assert ld.judge_documents(df.limit(0)).count() == 0


def test_short_equal_lines_go(spark, tmp_path):
    from jobdag.llm.catalog import QUERIES

    rows = [(1, "Home\n \nx\nsixteen letters!"), (2, "Home\n\nHomes\nx\nsixteen letters"), (3, "  x\nHome\n\t\nsixteen letters")]
    spark.createDataFrame(rows, "doc_id long, text string").write.parquet(str(tmp_path / "documents.parquet"))
    got = {r.doc_id: (r.removed_lines, r.n_near) for r in QUERIES["op6_deletion_neighbourhood"](spark, str(tmp_path)).collect()}
    assert got == {1: ([], 0), 2: ([0, 3], 0), 3: ([0, 1, 3], 0)}
