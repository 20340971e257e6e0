import datetime as dt

import pytest
from pyspark.sql import functions as F

from jobdag.lineage import edges as E
from jobdag.lineage.asof import STRATEGIES

T0 = dt.datetime(2024, 1, 1)


def ops(spark, rows):
    """rows (kind, file, job, hours)"""
    data = [(i, j, k, f, T0 + dt.timedelta(hours=h)) for i, (k, f, j, h) in enumerate(rows)]
    return spark.createDataFrame(data, "op_id long, job_id long, kind string, file_id string, op_ts timestamp_ntz")


def pairs(df):
    return sorted((r.job, r.dep_on) for r in df.collect())


@pytest.mark.parametrize("strategy", STRATEGIES)
def test_last_earlier_writer(spark, strategy):
    log = ops(spark, [("W", "f", 1, 1), ("W", "f", 2, 3), ("R", "f", 3, 2), ("R", "f", 4, 4), ("R", "f", 5, 3), ("R", "f", 2, 5), ("R", "g", 6, 5)])
    assert pairs(E.derive_edges(log, strategy=strategy)) == [(3, 1), (4, 2), (5, 1)]


@pytest.mark.parametrize("strategy", STRATEGIES)
def test_window_and_ties(spark, strategy):
    month = 30 * 24
    log = ops(spark, [("W", "f", 1, 0), ("R", "f", 2, month), ("R", "f", 3, month + 1 / 3600), ("W", "h", 7, 2), ("W", "h", 8, 2), ("R", "h", 9, 900)])
    got = pairs(E.derive_edges(log, strategy=strategy))
    assert got == [(2, 1)]
    assert pairs(E.derive_edges(log, T=None, strategy=strategy)) == [(2, 1), (3, 1), (9, 8)]


def test_two_files_count_once(spark):
    log = ops(spark, [("W", "a", 1, 0), ("W", "b", 1, 0), ("R", "a", 2, 1), ("R", "b", 2, 1)])
    row = E.derive_edges(log).collect()
    assert [(r.job, r.dep_on, r.n_files) for r in row] == [(2, 1, 2)]
    assert E.missing_input(ops(spark, [("R", "x", 5, 1), ("W", "x", 6, 2)])).collect()[0].job_id == 5


def test_one_exchange_for_the_window(spark):
    log = ops(spark, [("W", "a", 1, 0), ("R", "a", 2, 1)])
    found = E.matched_reads(log)
    plan = found._jdf.queryExecution().executedPlan().toString()
    assert plan.count("Exchange hashpartitioning") == 1 and "Cartesian" not in plan and "Python" not in plan


def test_anchor_counts(spark):
    from jobdag.traces import load_trace

    sf = "/root/testdata/sf0.001"
    t = load_trace(spark, sf)
    assert t.jobs.count() == 602
    assert {r.kind: r.n for r in t.ops.groupBy("kind").agg(F.count("*").alias("n")).collect()} == {"R": 867, "W": 678}
    assert E.derive_edges(t.ops).count() == 668
    assert E.derive_edges(load_trace(spark, sf, "orders").ops).count() == 232


def test_more_writes_than_one_broadcast_go_in_parts(spark, monkeypatch):
    from jobdag.lineage import asof

    log = ops(spark, [("W", f, 10 * h + i, h) for h in range(30) for i, f in enumerate("abc")] + [("R", f, 1000 + h, h + 0.5) for h in range(60) for f in "abc"])
    want = pairs(E.derive_edges(log))
    monkeypatch.setattr(asof, "BROADCAST_ROWS", 40)
    assert pairs(E.derive_edges(log, strategy="broadcast")) == want and len(want) > 150


def test_no_broadcast_exceeds_its_bytes(spark, monkeypatch):
    from jobdag.lineage import asof

    # Long names, and an hour of a file that has more writes than one broadcast holds.
    busy = [("W", "b" * 200, i, i / 1000) for i in range(300)] + [("R", "b" * 200, 1000 + i, i / 1000 + 0.0005) for i in range(300)]
    log = ops(spark, busy + [("W", f * 200, 500 + h, h) for h in range(30) for f in "cd"] + [("R", f * 200, 2000 + h, h + 0.5) for h in range(30) for f in "cd"])
    want = pairs(E.derive_edges(log))
    sent, hint = [], F.broadcast
    monkeypatch.setattr(asof, "BROADCAST_BYTES", 20_000)
    monkeypatch.setattr(F, "broadcast", lambda df: sent.append(df) or hint(df))
    assert pairs(E.derive_edges(log, strategy="broadcast")) == want and len(want) > 300
    assert max(df.agg(F.sum(F.octet_length("w_file") + asof.ROW_BYTES)).first()[0] or 0 for df in sent) < 60_000


def test_a_busy_file_makes_no_product_over_its_whole_time(spark):
    log = ops(spark, [("W", "f", h, h / 4) for h in range(400)] + [("R", "f", 1000 + h, h / 4 + 0.1) for h in range(400)])
    found = E.matched_reads(log, strategy="join_rank")
    assert sorted((r.job, r.dep_on) for r in found.collect()) == [(1000 + h, h) for h in range(400)]
    plan = found._jdf.queryExecution().optimizedPlan().toString()
    assert "hour" in plan and "row_number" not in plan


def _met(log, after_write):
    rows = log.collect()
    return sorted({(r.job_id, w.job_id) for r in rows for w in rows if r.kind == "R" and w.kind == "W" and r.file_id == w.file_id and r.job_id != w.job_id and (not after_write or r.op_ts > w.op_ts)})


def _many_meetings(spark):
    import random

    rng = random.Random(4)
    return ops(spark, [(rng.choice("RW"), rng.choice("aaaabbc"), rng.randrange(25), rng.randrange(40)) for _ in range(160)])


def test_all_pairs_come_once_and_are_not_dealt_out(spark, monkeypatch):
    log = _many_meetings(spark)
    monkeypatch.setattr(E, "PAIRS_OF_A_TASK", 50, raising=False)
    found = E.edges_naive(log)
    assert pairs(found) == _met(log, False)
    plan = found._jdf.queryExecution().optimizedPlan().toString()
    assert "Aggregate" not in plan and "Deduplicate" not in plan and "Distinct" not in plan


def test_pairs_with_a_later_read_come_once(spark, monkeypatch):
    log = _many_meetings(spark)
    monkeypatch.setattr(E, "PAIRS_OF_A_TASK", 50, raising=False)
    found = E.edges_naive(log, after_write=True)
    assert pairs(found) == _met(log, True) and len(_met(log, True)) < len(_met(log, False))
    plan = found._jdf.queryExecution().optimizedPlan().toString()
    assert "Aggregate" not in plan and "Deduplicate" not in plan and "Distinct" not in plan


@pytest.mark.parametrize("after_write", [False, True])
def test_a_busy_file_is_dealt_in_blocks_whose_writers_lie_in_arrays(spark, monkeypatch, after_write):
    for name, n in (("PAIRS_OF_A_TASK", 500), ("WRITERS_OF_A_TASK", 40), ("WRITERS_OF_A_ROW", 7)):
        monkeypatch.setattr(E, name, n, raising=False)
    busy = [("R", "hot", j, 7 * j % 101) for j in range(150)] + [("W", "hot", j, 5 * j % 97) for j in range(100, 250)]
    log = ops(spark, busy + [("R", "b", j, j) for j in range(0, 250, 9)] + [("W", "b", j, 90 - j / 3) for j in range(0, 250, 7)])
    found = E.edges_naive(log, after_write=after_write)
    assert pairs(found) == _met(log, after_write)
    n = [r["count"] for r in found.groupBy(F.spark_partition_id().alias("task")).count().collect()]
    assert len(n) > 8 and max(n) < sum(n) / 4
