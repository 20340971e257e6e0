import datetime as dt
from fractions import Fraction

import numpy as np
import pytest
from hypothesis import HealthCheck, given, settings
from hypothesis import strategies as st
from pyspark.sql import functions as F

from jobdag.graph import closure as C
from jobdag.graph import semiring as R
from jobdag.graph.components import components
from jobdag.value import aggregate_value, propagate, value_at, value_curve, zipf_fit

DIAMOND = [("b", "a"), ("c", "a"), ("d", "b"), ("d", "c"), ("e", "d")]
ID = {c: i for i, c in enumerate("abcdefgh", 1)}


def frame(spark, pairs):
    return spark.createDataFrame([(ID[a], ID[b]) if isinstance(a, str) else (a, b) for a, b in pairs], "job long, dep_on long")


def told(df):
    return {(r.job, r.dep_on): r.agg for r in df.collect()}


def test_diamond_values(spark):
    edges = frame(spark, DIAMOND)
    stats = []
    pairs = C.closure(edges, R.share(), stats=stats)
    got = told(pairs)
    want = {("b", "a"): 1, ("c", "a"): 1, ("d", "b"): 0.5, ("d", "c"): 0.5, ("e", "d"): 1, ("d", "a"): 1, ("e", "b"): 0.5, ("e", "c"): 0.5, ("e", "a"): 1}
    assert got == {(ID[x], ID[y]): v for (x, y), v in want.items()}
    assert [n for _, n in stats][-1] == 0 and len(stats) == 3
    local = spark.createDataFrame([(ID[c], v) for c, v in zip("abcde", (1, 0, 2, 4, 8), strict=True)], "job_id long, local_value long")
    for df in (aggregate_value(pairs, local), propagate(edges, local)):
        assert {r.job_id: r.aggregate_value for r in df.collect()} == {1: 15, 2: 6, 3: 8, 4: 12, 5: 8}
    assert told(C.closure(edges, R.count()))[(ID["e"], ID["a"])] == 2
    assert told(C.closure(edges, R.hops_max()))[(ID["e"], ID["a"])] == 3


def test_triangle_needs_a_bag_union(spark):
    assert told(C.closure(frame(spark, [("b", "a"), ("c", "a"), ("c", "b")]), R.share()))[(3, 1)] == 1.0


def test_chain_rounds(spark):
    stats = []
    got = told(C.closure(frame(spark, [(i + 1, i) for i in range(8)]), R.share(), stats=stats))
    assert len(got) == 36 and set(got.values()) == {1.0} and len(stats) == 5


def rings():
    out = [[(i, (i + 1) % n) for i in range(n)] for n in range(1, 10)]
    return [*out, [(i, i + 1) for i in range(20, 26)] + [(26, 30), (30, 31), (31, 32), (32, 30)]]


@pytest.mark.parametrize("links", rings(), ids=lambda x: str(len(x)))
def test_cycle_raises(spark, links):
    for method in ("doubling", "linear"):
        with pytest.raises(ValueError, match="cycle"):
            C.closure(frame(spark, links), R.count(), method=method)


@pytest.mark.parametrize("hops", [1, 3, 5])
def test_cycle_in_windowed_and_slab_form_raises(spark, hops):
    at = dt.datetime(2024, 1, 1)
    jobs = spark.createDataFrame([(i, at, at) for i in range(20)], "job_id long, submit_ts timestamp_ntz, complete_ts timestamp_ntz")
    edges = frame(spark, [(i, (i + 1) % hops) for i in range(hops)] + [(11, 10), (10, 0)])
    with pytest.raises(ValueError, match="cycle"):
        C.closure(edges, R.count(), omega=7, jobs=jobs)
    with pytest.raises(ValueError, match="cycle"):
        C.slab_closure(edges, jobs, R.count(), 7, 1.0)


def test_rounds_that_run_out(spark, monkeypatch):
    chain = frame(spark, [(i + 1, i) for i in range(12)])
    assert len(told(C.closure(chain, R.count(), max_rounds=1))) == 12 + 11
    monkeypatch.setattr(C, "MAX_ROUNDS", 2)
    monkeypatch.setattr(C, "MAX_HOPS", 4)
    for method in ("doubling", "linear"):
        with pytest.raises(ValueError, match="did not end"):
            C.closure(chain, R.count(), method=method)


def paths(edges):
    out = {}

    def go(start, at, trail):
        for a, b in edges:
            if a == at:
                out.setdefault((start, b), []).append([*trail, (a, b)])
                go(start, b, [*trail, (a, b)])

    for v in {a for a, _ in edges}:
        go(v, v, [])
    return out


@settings(max_examples=8, deadline=None, suppress_health_check=[HealthCheck.function_scoped_fixture])
@given(st.sets(st.tuples(st.integers(1, 8), st.integers(1, 8)).filter(lambda e: e[0] > e[1]), min_size=1, max_size=14))
def test_presets_equal_path_enumeration(spark, pairs):
    edges = frame(spark, sorted(pairs))
    n = {a: sum(x == a for x, _ in pairs) for a, _ in pairs}
    every = paths(sorted(pairs))

    def prod(p):
        out = Fraction(1)
        for a, _ in p:
            out /= n[a]
        return out

    want = {
        "share": {k: float(sum(map(prod, v))) for k, v in every.items()},
        "count": {k: len(v) for k, v in every.items()},
        "hops_min": {k: min(map(len, v)) for k, v in every.items()},
        "hops_max": {k: max(map(len, v)) for k, v in every.items()},
        "bottleneck": {k: max(min(1 / n[a] for a, _ in p) for p in v) for k, v in every.items()},
        "likeliest": {k: max(float(prod(p)) for p in v) for k, v in every.items()},
        "reach": {k: 1.0 for k in every},
    }
    for name, w in want.items():
        assert told(C.closure(edges, R.PRESETS[name]())) == pytest.approx(w)
    assert told(C.closure(edges, R.share(), method="linear")) == pytest.approx(want["share"])
    assert told(C.closure_sql(edges)) == pytest.approx(want["share"])


def test_laws(spark):
    assert all(R.check_semiring(spark, f()) == [] for f in R.PRESETS.values())
    wrong = R.AggSpec("mean", lambda: F.lit(1.0), lambda a, b: a + b, F.avg, lambda a, b: (a + b) / 2)
    assert "across is associative" in R.check_semiring(spark, wrong)


@pytest.mark.parametrize("method", ["star", "label"])
def test_components(spark, method):
    links = [(2, 1), (3, 2), (5, 4)] + [(100 + i, 101 + i) for i in range(30)] + [(7, 7)]
    got = {r.node: r.component for r in components(spark.createDataFrame(links, "u long, v long"), method=method).collect()}
    assert got == {1: 1, 2: 1, 3: 1, 4: 4, 5: 4} | {100 + i: 100 for i in range(31)}
    assert components(spark.createDataFrame([], "u long, v long")).count() == 0


def test_closure_step_stays_in_the_jvm(spark):
    edges = R.weigh(frame(spark, DIAMOND), R.share())
    plan = C.extend(edges, edges, R.share())._jdf.queryExecution().executedPlan().toString()
    assert "Python" not in plan and "Cartesian" not in plan


def test_decay_fixture(spark):
    at = lambda h: dt.datetime(2024, 1, 1) + dt.timedelta(hours=h)
    a, b, c, d, e = 1, 2, 3, 4, 5
    edges = frame(spark, [(b, a), (c, a), (d, c), (e, c)])
    times = [(a, -1, 0), (b, 2, 3), (c, 4, 5), (d, 6, 7), (e, 7, 8)]
    jobs = spark.createDataFrame([(j, at(x), at(y)) for j, x, y in times], "job_id long, submit_ts timestamp_ntz, complete_ts timestamp_ntz")
    local = {a: 5, b: 3, c: 2, d: 4, e: 1}
    downloads = spark.createDataFrame([(j, at(100)) for j, n in local.items() for _ in range(n)], "job_id long, dl_ts timestamp_ntz")
    values = aggregate_value(C.closure(edges, R.share()), spark.createDataFrame(list(local.items()), "job_id long, local_value long"))
    assert {r.job_id: r.aggregate_value for r in values.collect()} == {a: 15, b: 3, c: 7, d: 4, e: 1}

    def left(hour, **how):
        late = spark.createDataFrame([(a, at(hour))], "job_id long, at_ts timestamp_ntz")
        return value_at(value_curve(edges, downloads, values, jobs, **how), late).collect()[0].value

    assert [left(h) for h in (0, 1.9, 2, 3.9, 4, 50, 101)] == [15, 15, 12, 12, 5, 5, 0]
    assert [left(h, informed=False) for h in (0, 50, 101)] == [5, 5, 0]
    waits = frame(spark, [(c, a)])  # C polls: what it is worth stays for the week
    assert [left(h, waits=waits) for h in (0, 2, 4, 50, 101, 170)] == [15, 12, 12, 12, 7, 0]


@pytest.mark.parametrize("most", [None, 150])
def test_zipf_fit_with_many_ties(spark, most):
    v = [1000.0 / (k + 1) for k in range(40)] + [7.0] * 300 + [3.0] * 500 + [0.0] * 9
    ranked = sorted((x for x in v if x > 0), reverse=True)[:most]
    x, y = np.log(np.arange(1, len(ranked) + 1)), np.log(ranked)
    slope, intercept = np.polyfit(x, y, 1)
    got = zipf_fit(spark.createDataFrame([(z,) for z in v], "v double"), max_rank=most).collect()[0]
    assert got.n == len(ranked) and [got.slope, got.intercept, got.r2] == pytest.approx([slope, intercept, np.corrcoef(x, y)[0, 1] ** 2], abs=2e-6)
    assert zipf_fit(spark.createDataFrame([], "v double")).collect()[0].n == 0


def test_recursive_sql_has_no_row_limit_of_the_session(spark):
    edges = spark.createDataFrame([(i + 1, i) for i in range(12)], "job long, dep_on long")
    name = "spark.sql.cteRecursionRowLimit"
    before = spark.conf.get(name)
    spark.conf.set(name, "20")
    try:
        assert C.closure_sql(edges).count() == 78 and spark.conf.get(name) == "20"
    finally:
        spark.conf.set(name, before)


def test_semiring_laws_are_checked_on_every_line_item(spark):
    import __spark_entry__ as entry

    sf = "/root/testdata/sf0.001"
    n = spark.read.parquet(f"{sf}/lineitem.parquet").count()
    rows = entry.queries()["semiring_laws"](spark, sf).collect()
    assert sorted(r.preset for r in rows) == sorted(R.PRESETS) and all((r.n_triples, r.n_broken) == (n, 0) for r in rows)
