import datetime as dt
import random

import pandas as pd
import pytest
from pyspark.sql import functions as F

from jobdag.sched.engine import HARD, POLL, SOFT, Job, attained, simulate

M = 60


def job(i, units, submit, runtime, score=0.0, inputs=(), queue=0):
    return Job(i, queue, units, submit, runtime, score, list(inputs))


def test_gang_and_score_order():
    out = simulate([job(1, 4, 0, 10), job(2, 2, 1, 5, 1), job(3, 4, 2, 5, 9)], {0: 4})
    assert out == {1: ("done", 0, 10), 3: ("done", 10, 15), 2: ("done", 15, 20)}
    strict = [job(1, 3, 0, 10), job(2, 4, 1, 5, 9), job(3, 1, 2, 3, 1)]
    assert simulate(strict, {0: 4})[3][1] == 15 and simulate(strict, {0: 4}, backfill=True)[3][1] == 2


def test_missing_inputs():
    jobs = [job(1, 1, 0, 10), job(2, 1, 5, 5, inputs=[(1, HARD)]), job(3, 1, 6, 5, inputs=[(2, HARD)]), job(4, 1, 4, 5, inputs=[(1, POLL)]), job(5, 1, 4, 5, inputs=[(1, SOFT)]), job(6, 1, 7, 1, inputs=[(3, POLL)])]
    out = simulate(jobs, {0: 9})
    assert out[2][0] == out[3][0] == "failed" and out[4] == ("done", 10, 15) and out[5] == ("done", 4, 9) and out[6][0] == "starved"
    assert simulate([job(2, 1, 5, 5, inputs=[(1, HARD)])], {0: 1}, elsewhere={1: 5})[2] == ("done", 5, 10)
    assert simulate([job(2, 1, 5, 5, inputs=[(1, HARD)])], {0: 1}, elsewhere={1: 6})[2][0] == "failed"
    assert simulate([job(2, 1, 5, 5, inputs=[(1, POLL)])], {0: 1}, elsewhere={1: 6})[2] == ("done", 6, 11)


def test_value_is_not_earned_early():
    import numpy as np

    downloads = np.array([785, 810, 850])
    assert attained(800, 780, downloads) == 2 and attained(720, 780, downloads) == 3 and attained(None, 780, downloads) == 0


def by_the_minute(jobs, cap, vf=False):
    """A naive twin: every instant in turn, lists only."""

    def rank(i, now):
        j = by[i]
        if not vf:
            return (-j.score, j.submit, i)
        return (-sum(x for t, x in j.steps if t > now + j.runtime) / (j.units * j.runtime), j.submit, i)

    state = {j.id: "new" for j in jobs}
    start, end, free, waiting = {}, {}, dict(cap), []
    by = {j.id: j for j in jobs}
    polls = []
    for now in range(0, 500):
        for i in sorted(i for i in end if end[i] == now and state[i] == "running"):
            state[i] = "done"
            free[by[i].queue] += by[i].units
        for p in list(polls):
            ins = [i for i, k in by[p].inputs if k == POLL]
            if any(state[i] in ("failed", "starved") for i in ins):
                state[p] = "starved"
                polls.remove(p)
            elif all(state[i] == "done" for i in ins):
                waiting.append(p)
                polls.remove(p)
        for j in sorted((j for j in jobs if j.submit == now), key=lambda j: j.id):
            if any(k == HARD and state[i] != "done" for i, k in j.inputs):
                state[j.id] = "failed"
            elif any(k == POLL and state[i] != "done" for i, k in j.inputs):
                polls.append(j.id)
            else:
                waiting.append(j.id)
        changed = True
        while changed:  # failures at this instant starve pollers at once
            changed = False
            for p in list(polls):
                if any(k == POLL and state[i] in ("failed", "starved") for i, k in by[p].inputs):
                    state[p] = "starved"
                    polls.remove(p)
                    changed = True
        if not any(j.submit == now or end.get(j.id) == now for j in jobs):
            continue  # queues are looked at when something happens
        for q in cap:
            for i in sorted((i for i in waiting if by[i].queue == q), key=lambda i: rank(i, now)):
                if by[i].units > free[q]:
                    break
                free[q] -= by[i].units
                waiting.remove(i)
                state[i], start[i], end[i] = "running", now, now + by[i].runtime
    for i in [*polls, *waiting]:
        state[i] = "starved"
    return {i: (s, start.get(i), end.get(i)) if s == "done" else (s, None, None) for i, s in state.items()}


def test_equal_to_the_naive_twin():
    rng = random.Random(4)
    for _ in range(60):
        jobs = []
        for i in range(1, 26):
            ins = [(rng.randint(1, i - 1), rng.choice([HARD, POLL, SOFT])) for _ in range(rng.randint(0, 2)) if i > 1]
            jobs.append(job(i, rng.randint(1, 4), rng.randint(0, 60), rng.randint(1, 12), rng.choice([0, 1, 2]), list(dict(ins).items()), rng.randint(0, 1)))
        jobs.sort(key=lambda j: j.submit)
        renumber = {j.id: k for k, j in enumerate(jobs, 1)}
        jobs = [Job(renumber[j.id], j.queue, j.units, j.submit, j.runtime, j.score, [(renumber[a], k) for a, k in j.inputs if renumber[a] < renumber[j.id]]) for j in jobs]
        cap = {0: 4, 1: 5}
        assert simulate(jobs, cap) == by_the_minute(jobs, cap)
        for j in jobs:
            j.steps = [(rng.randint(0, 90), rng.randint(1, 9)) for _ in range(rng.randint(0, 4))]
        assert simulate(jobs, cap, vf=True) == by_the_minute(jobs, cap, vf=True)


def test_epoch_engine(spark):
    from jobdag.sched import epoch

    rng = random.Random(9)
    jobs = [job(i, rng.randint(1, 3), rng.randint(0, 8), rng.randint(1, 4), rng.randint(0, 3), queue=rng.randint(0, 1)) for i in range(1, 10)]
    for j in jobs[4:]:
        if rng.random() < 0.5:
            j.inputs.append((rng.randint(1, 3), HARD))
    want = simulate(jobs, {0: 3, 1: 4})
    df = spark.createDataFrame([(j.id, j.queue, j.units, j.submit, j.runtime, float(j.score)) for j in jobs], "job_id long, queue int, units int, submit int, runtime int, score double")
    edges = spark.createDataFrame([(j.id, i, True) for j in jobs for i, _ in j.inputs], "job long, dep_on long, hard boolean")
    cap = spark.createDataFrame([(0, 3), (1, 4)], "queue int, cap int")
    got = {r.job_id: (r.status, r.start, r.finish) for r in epoch.simulate(df, cap, 24, edges=edges).collect()}
    assert got == want


def test_predicted_policies_do_not_see_what_is_to_come(spark):
    """The run week's completions, runtimes and downloads changed: predicted scores and curves stay, oracles' do not."""
    from jobdag.sched import scenarios as S

    day, us = 86_400, 1_000_000
    t0 = dt.datetime(2024, 1, 1)
    at = lambda d: t0 + dt.timedelta(days=d)

    def made(shift):
        jobs, edges, downloads = [], [], []
        for k in range(21):
            late = shift if k >= 14 else 0
            up, down = 2 * k, 2 * k + 1
            jobs.append((up, "up", 1, 0, 1, 3600 + late, 1, at(k), at(k) + dt.timedelta(seconds=3600 + late), float(k)))
            jobs.append((down, "down", 1, 0, 1, 600, 1, at(k) + dt.timedelta(hours=5), at(k) + dt.timedelta(hours=5, seconds=600), k + 5 / 24))
            edges.append((down, up))
            downloads += [(up, at(k) + dt.timedelta(hours=8, seconds=late)), (down, at(k) + dt.timedelta(hours=9))]
        jobs = spark.createDataFrame(jobs, "job_id long, template_id string, user_id int, queue int, units int, runtime_s int, priority int, submit_ts timestamp_ntz, complete_ts timestamp_ntz, day double")
        edges = spark.createDataFrame(edges, "job long, dep_on long")
        attributed = spark.createDataFrame(downloads, "job_id long, dl_ts timestamp_ntz")
        values = jobs.selectExpr("job_id", "1L local_value", "if(template_id = 'up', 2.0D, 1.0D) aggregate_value", "units * runtime_s / 3600.0 own")
        history = jobs.select("job_id", "template_id", "user_id", "day").join(values, "job_id").withColumn("compute", F.col("own"))
        polling = spark.createDataFrame([], "template_id string")
        kinds = S.edge_kinds(jobs, edges, edges.withColumn("hard", F.lit(True)), polling)
        scored = S.scores(S.pack(jobs, kinds, attributed), history, jobs.select("template_id").distinct())
        scored = S.true_value_functions(scored, jobs, edges, kinds, attributed, history.select("job_id", "aggregate_value"))
        return {r.job_id: r for r in S.predicted_value_functions(scored, history, jobs, edges, kinds, attributed, polling).collect()}

    one, two = made(0), made(1800)
    assert len(one) == 14
    for i in one:
        assert all(one[i][c] == two[i][c] for c in ("vf_local", "vf_agg", "vf_agg_props", "local_eff", "agg_eff"))
    up = one[28]
    assert [(x.us - up.submit_us, x.loss) for x in up.vf_agg if x.loss == 1.0] == [(5 * 3600 * us, 1.0)]  # its dependent comes five hours later
    assert sum(x.loss for x in up.vf_agg) == 2.0 and {x.us - up.submit_us for x in up.vf_local} == {8 * 3600 * us}
    assert [(x.us - up.submit_us) // us for x in up.oracle_vf_agg] == [5 * 3600, 8 * 3600]
    assert one[28].oracle_vf_local != two[28].oracle_vf_local and day


def test_rank_correlation_and_offsets(spark):
    from jobdag.sched.scenarios import spearman
    from jobdag.value import before_each

    rng = random.Random(2)
    rows = [(rng.randint(0, 40), rng.randint(0, 9)) for _ in range(300)]
    df = spark.createDataFrame(rows, "x int, y int")
    n = df.groupBy("x").agg(F.count(F.lit(1)).alias("n"))
    for down in (False, True):
        got = {r.x: r.before for r in before_each(n, "x", "n", descending=down, spread=5).collect()}
        assert got == {x: sum((b > x) if down else (b < x) for b, _ in rows) for x, _ in rows}
    assert spearman(df, "x", "y").collect()[0].spearman == pytest.approx(pd.DataFrame(rows).corr("spearman").iloc[0, 1], abs=1e-6)


def test_a_scenario_holds_some_hundred_bytes_a_job(spark):
    """What a task holds of a scenario, its rows apart; before, an object for each input, step and event."""
    import tracemalloc

    import pyarrow as pa

    from jobdag.sched import scenarios as S

    rng, n = random.Random(3), 20_000
    rows = [
        {
            "scenario_id": 7, "job_id": 3 * i, "queue": i % 3, "units": rng.randint(1, 8), "runtime_s": rng.randint(60, 6000), "submit_us": 30_000_000 * i, "real_us": 30_000_000 * i + 1,
            "inputs": [{"id": 3 * rng.randint(0, max(0, i - 1)), "kind": k, "us": 0} for k in (POLL, SOFT)], "downloads": [30_000_000 * i + 9] if i % 2 else None, "score": None,
            "steps": sorted(({"us": 30_000_000 * (i + rng.randint(1, 400)), "loss": 1.0} for _ in range(3)), key=lambda x: x["us"]),
        }
        for i in range(n)
    ]
    kind = pa.struct([("id", pa.int64()), ("kind", pa.int32()), ("us", pa.int64())])
    schema = pa.schema([("scenario_id", pa.int32()), *[(c, pa.int64()) for c in ("job_id", "queue", "units", "runtime_s", "submit_us", "real_us")], ("inputs", pa.list_(kind)), ("downloads", pa.list_(pa.int64())), ("score", pa.float64()), ("steps", pa.list_(pa.struct([("us", pa.int64()), ("loss", pa.float64())])))])
    batches = pa.Table.from_pylist(rows, schema=schema).to_batches(max_chunksize=1000)
    plan = {7: {"scenario_id": 7, "policy": "vf_agg", "mode": "queues", "shift": 1.0, "seed": 1, "units": {0: 40, 1: 40, 2: 40}}}
    tracemalloc.start()
    found = sum(b.num_rows for b in S._simulated(iter(batches), plan))
    peak = tracemalloc.get_traced_memory()[1]
    tracemalloc.stop()
    assert found == n and peak / n < 800


def test_rounds_come_from_one_closure_and_scenarios_run_once(spark, monkeypatch):
    import __spark_entry__
    from jobdag.graph import closure as C

    calls, real = [], C.closure
    monkeypatch.setattr(C, "closure", lambda *a, **k: calls.append(k) or real(*a, **k))
    out = __spark_entry__.queries()["sim_rounds"](spark, "/root/testdata/sf0.001")
    plan = out._jdf.queryExecution().toString()
    assert len(calls) <= 1 and "MapInArrow" not in plan and "InPandas" not in plan
    got = {(r.rounds, r.capacity): r.n_jobs for r in out.collect()}
    assert set(got) == {(x, c) for x in ("0", "1", "2", "4", "all") for c in (0.2, 0.1)} and len(set(got.values())) == 1
