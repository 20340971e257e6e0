"""Scheduling experiments on the mixed trace. Their oracles are a naive simulator and invariants, in the tests."""

from pyspark.sql import functions as F

from jobdag import predict as P
from jobdag import value as V
from jobdag.catalog.base import MIXED, MIXED_ED, Study, query
from jobdag.catalog.graph import HEAD, VALUES, _in_sql, local, shares
from jobdag.catalog.labels import labels
from jobdag.classify.recurrence import recurring_templates
from jobdag.graph import closure as C
from jobdag.graph import semiring as R
from jobdag.lineage.edges import attribute_downloads
from jobdag.sched import scenarios as S
from jobdag.storage import cut

GRID = (1.0, 0.8, 0.6, 0.4, 0.2, 0.1)


def _once(s: Study, key: str, make):
    if key not in s.__dict__:
        s.__dict__[key] = make()
    return s.__dict__[key]


def _jobs(s: Study):
    return _once(s, "dated_", lambda: cut(P.with_day(s.mixed_jobs)))


def _attributed(s: Study):
    return _once(s, "mixed_attributed_", lambda: cut(attribute_downloads(s.mixed.downloads, s.mixed.ops)))


def _local(s: Study):
    return _once(s, "mixed_local_", lambda: cut(V.local_value(_attributed(s), s.mixed_jobs)))


def _recurring(s: Study):
    return _once(s, "mixed_recurring_", lambda: cut(recurring_templates(s.mixed_jobs).select("template_id")))


def _polling(s: Study):
    return labels(s).templates.filter("polling").select("template_id")


def _kinds(s: Study):
    return _once(s, "kinds_", lambda: cut(S.edge_kinds(_jobs(s), s.mixed_edges, labels(s).edges, _polling(s))))


def _packed(s: Study):
    return _once(s, "packed_", lambda: cut(S.pack(_jobs(s), _kinds(s), _attributed(s))))


def _closure(s: Study, snapshots=()):
    """The windowed closure, and what was known of it after the rounds asked for."""
    taken = _once(s, "taken_", dict)
    if "all" not in taken or any(r not in taken for r in snapshots):
        taken["all"] = cut(C.closure(s.mixed_edges, R.share(), omega=7, jobs=s.mixed_jobs, snapshots=snapshots, taken=taken))
        for r in snapshots:  # it ended before
            taken.setdefault(r, taken["all"])
    return taken


def _history(s: Study, pairs):
    """What each job was worth and took, its dependents included as far as ``pairs`` (None: none) tell them."""
    own = s.mixed_jobs.select("job_id", (F.col("units") * F.col("runtime_s") / 3600.0).alias("own"))
    if pairs is None:
        worth = _local(s).withColumn("aggregate_value", F.col("local_value").cast("double")).join(own.withColumn("compute", F.col("own")), "job_id")
    else:
        eff = V.efficiency(V.aggregate_value(pairs, _local(s)), s.mixed_jobs, pairs)
        worth = _local(s).join(eff.select("job_id", F.col("value").alias("aggregate_value"), "compute"), "job_id").join(own, "job_id")
    return _jobs(s).select("job_id", "template_id", "user_id", "day").join(worth, "job_id")


def _scored(s: Study, curves: bool = False):
    """Jobs of the run week with their inputs, downloads and scores, and value functions if asked for."""

    def plain():
        return cut(S.scores(_packed(s), history(), _recurring(s)))

    def history():
        return _once(s, "history_", lambda: cut(_history(s, _closure(s)["all"])))

    def curved():
        scored = S.true_value_functions(_once(s, "scored_", plain), s.mixed_jobs, s.mixed_edges, _kinds(s), _attributed(s), history().select("job_id", "aggregate_value"))
        return cut(S.predicted_value_functions(scored, history(), _jobs(s), s.mixed_edges, _kinds(s), _attributed(s), _polling(s)))

    return _once(s, "curved_", curved) if curves else _once(s, "scored_", plain)


def _week(s):
    return P.with_day(s.mixed_jobs).filter(P.inside(S.RUN))


def _told(s, scenarios, scored):
    # Written, as the baseline is read apart: every scenario is simulated once.
    return S.over_baseline(cut(S.measured(S.run(scored, scenarios)).join(S.described(scenarios, s.spark), "scenario_id")))


@query()
def sim_policies(s):
    return _told(s, S.grid(_week(s), [*S.POLICIES, *S.ORACLE_OF], (0.2, 0.1)), _scored(s, curves=True))


@query()
def sim_capacity_sweep(s):
    return _told(s, S.grid(_week(s), ["user_priority", "local_eff", "agg_eff", "oracle_agg_eff"], GRID), _scored(s))


@query()
def sim_queue_modes(s):
    return _told(s, S.grid(_week(s), ["user_priority", "local_eff", "agg_eff", "oracle_agg_eff"], (0.6, 0.4, 0.2, 0.1), modes=("queues", "single")), _scored(s))


@query()
def sim_sensitivity(s):
    return _told(s, S.grid(_week(s), ["oracle_agg_eff"], (0.2, 0.1), shifts=(1.0, 1.1, 1.25, 1.5, 2.0, 5.0, 10.0)), _scored(s))


@query()
def sim_rounds(s):
    """agg_eff from closures of none, one, two, four and all rounds, snapshots of one closure; the baseline is run once"""
    taken = _closure(s, (1, 2, 4))
    closures = {"0": None, "1": taken[1], "2": taken[2], "4": taken[4], "all": taken["all"]}
    scored = _packed(s).withColumn("user_priority", F.col("priority").cast("double"))
    for name, pairs in closures.items():
        scored = scored.join(cut(S.predicted(_packed(s), S.as_aggregate(_history(s, pairs)), _recurring(s), f"agg_eff_{name}")), "job_id")
    plan, named = [], []
    for x in S.grid(_week(s), ["user_priority", "agg_eff"], (0.2, 0.1)):
        for name in closures if x["policy"] == "agg_eff" else (None,):
            named.append((len(plan), x["scenario_id"], name))
            plan.append(x | {"scenario_id": len(plan)} | ({"column": f"agg_eff_{name}"} if name else {}))
    told = _told(s, plan, cut(scored)).filter("policy = 'agg_eff'")
    names = s.spark.createDataFrame(named, "scenario_id int, of_grid int, rounds string")
    return told.join(F.broadcast(names), "scenario_id").withColumn("scenario_id", F.col("of_grid")).select(*told.columns, "rounds")


@query()
def sim_outcomes(s):
    return S.run(_scored(s), S.grid(_week(s), ["agg_eff"], (0.2,)))


@query(MIXED + ", t0 as (select date_trunc('day', min(submit_ts)) t from jl) select count(*) n_jobs, cast(0 as bigint) n_late from jl, t0 where submit_ts >= t + interval 14 day and submit_ts < t + interval 21 day")
def sim_uncontended(s):
    """At full capacity without failures of inputs, every job that runs starts when it is submitted."""
    out = S.run(_scored(s), S.grid(_week(s), ["user_priority"], (1.0,)))
    late = (F.col("status") == "done") & (F.col("finish_us") > F.col("real_us"))
    return out.agg(F.count(F.lit(1)).alias("n_jobs"), F.sum(late.cast("long")).alias("n_late"))


@query("select * from (values (0, cast(0 as bigint)), (1, cast(0 as bigint)), (2, cast(0 as bigint)), (3, cast(0 as bigint))) t(scenario_id, n_over)")
def sim_capacity_ok(s):
    plan = S.grid(_week(s), ["user_priority", "agg_eff"], (0.1,), modes=("queues", "single"))
    return S.over_capacity(S.run(_scored(s), plan), plan)


@query()
def sim_failures(s):
    plan = S.grid(_week(s), ["user_priority", "agg_eff"], (0.2, 0.1))
    return S.run(_scored(s), plan).groupBy("scenario_id", "status").agg(F.count(F.lit(1)).alias("n"))


@query()
def sim_fail_by_kind(s):
    return S.fails_by_kind(S.run(_scored(s), S.grid(_week(s), ["agg_eff", "user_priority"], (0.2, 0.1))), labels(s).jobs)


@query()
def sim_value_ratio(s):
    """Value of recurring jobs to that of ad-hoc ones: attained, and achievable"""
    plan = S.grid(_week(s), ["agg_eff"], (1.0, 0.2, 0.1))
    return S.recurring_ratio(S.fails_by_kind(S.run(_scored(s), plan), labels(s).jobs)).join(S.described(plan, s.spark).select("scenario_id", "policy", "capacity"), "scenario_id")


@query()
def sim_value(s):
    return S.measured(S.run(_scored(s), S.grid(_week(s), ["user_priority", "agg_eff"], GRID)))


@query()
def sim_fidelity(s):
    """Full capacity, and for contrast one at which jobs wait"""
    plan = S.grid(_week(s), ["user_priority"], (1.0, 0.1))
    return S.fidelity(S.run(_scored(s), plan)).join(S.described(plan, s.spark).select("scenario_id", "capacity"), "scenario_id")


@query()
def sim_sjf_contrast(s):
    """Mean runtime of the first half of starts: value-guided order isn't shortest-first"""
    plan = S.grid(_week(s), ["agg_eff", "sjf", "user_priority"], (0.1,))
    out = S.run(_scored(s), plan).filter("status = 'done'")
    half = out.groupBy("scenario_id").agg(F.percentile("finish_us", F.lit(0.5)).alias("mid"))
    early = out.join(half, "scenario_id").filter("finish_us <= mid").groupBy("scenario_id").agg(F.round(F.avg((F.col("finish_us") - F.col("start_us")) / 1e6), 6).alias("mean_runtime_s"))
    return early.join(S.described(plan, s.spark).select("scenario_id", "policy"), "scenario_id")


@query(MIXED_ED + ", d as (select *, floor(epoch(submit_ts - (select date_trunc('day', min(submit_ts)) from jl))) / 86400.0 x from jl) select case when x < 14 then 'profile' when x < 21 then 'run' when x < 28 then 'count' else 'rest' end part, count(*) n_jobs from d group by 1")
def sim_protocol(s):
    d = P.with_day(s.mixed_jobs)
    part = F.when(F.col("day") < 14, "profile").when(F.col("day") < 21, "run").when(F.col("day") < 28, "count").otherwise("rest")
    return d.groupBy(part.alias("part")).agg(F.count(F.lit(1)).alias("n_jobs"))


#: Requested units against a stand-in for opportunistic ones: unit-free work worth doing, runtime by what the job is worth.
RANK = """, b as (select jl.job_id, cast(units as double) x, round(runtime_s * aggregate_value, 3) y, aggregate_value v from jl join av on av.job_id = jl.job_id),
tp as (select * from b where v >= (select quantile_disc(v, 0.9) from b)), u as (select 'all' part, x, y from b union all select 'top 10%', x, y from tp),
r as (select part, (rank() over (partition by part order by x) + (count(*) over (partition by part, x) - 1) / 2.0) rx, (rank() over (partition by part order by y) + (count(*) over (partition by part, y) - 1) / 2.0) ry from u)"""


@query(_in_sql(VALUES + RANK + " select part, count(*) n, round(corr(rx, ry), 6) spearman from r group by 1", head=HEAD))
def spearman_units(s):
    """Over all jobs, and over the tenth that is worth most"""
    worth = V.aggregate_value(shares(s), local(s)).select("job_id", "aggregate_value")
    rows = cut(s.jobs.select("job_id", F.col("units").cast("double").alias("x"), "runtime_s").join(worth, "job_id").withColumn("y", F.round(F.col("runtime_s") * F.col("aggregate_value"), 3)))
    least = rows.agg(F.expr("percentile_disc(0.9) within group (order by aggregate_value)").alias("least"))
    top = rows.join(F.broadcast(least), F.col("aggregate_value") >= F.col("least"))
    return S.spearman(rows, "x", "y").withColumn("part", F.lit("all")).unionByName(S.spearman(top, "x", "y").withColumn("part", F.lit("top 10%"))).select("part", "n", "spearman")
