"""From traces to simulator inputs, scenario grids, runs over the cluster, and measures.

The protocol: profile on days 0-14, run the jobs of days 14-21, count downloads to day 28. Scores are made in Spark; a
scenario is simulated in one task, on flat arrays, and scenarios run side by side.
"""

from __future__ import annotations

from collections.abc import Iterable, Iterator, Sequence

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from jobdag import predict as P
from jobdag.sched.engine import DONE, HARD, POLL, SOFT, STATUS, Jobs, attained_all, simulated, starts
from jobdag.value import before_each, value_curve

PROFILE, RUN, COUNT = (0, 14), (14, 21), (14, 28)
POLICIES = ("user_priority", "local_eff", "agg_eff", "vf_local", "vf_agg", "vf_agg_props", "sjf")
ORACLE_OF = {f"oracle_{p}": p for p in ("local_eff", "agg_eff", "vf_local", "vf_agg", "vf_agg_props")}

_WEEK = 7 * 86_400_000_000
OUTCOME = "scenario_id int, job_id long, status string, submit_us long, start_us long, finish_us long, real_us long, value long, achievable long, units int, queue int"


def _micros(ts):
    return F.unix_micros(ts.cast("timestamp"))


def edge_kinds(jobs: DataFrame, edges: DataFrame, edge_labels: DataFrame, polling: DataFrame) -> DataFrame:
    """(job, dep_on, kind): what a late input means, from the labels; polling (template_id)"""
    out = edges.select("job", "dep_on").join(edge_labels.select("job", "dep_on", "hard"), ["job", "dep_on"]).join(jobs.select(F.col("job_id").alias("job"), "template_id"), "job")
    out = out.join(polling.select("template_id", F.lit(True).alias("polls")), "template_id", "left")
    return out.select("job", "dep_on", F.when(F.coalesce("polls", F.lit(False)), POLL).when(F.col("hard"), HARD).otherwise(SOFT).alias("kind"))


def pack(jobs: DataFrame, kinds: DataFrame, attributed: DataFrame, run: tuple[float, float] = RUN, count: tuple[float, float] = COUNT) -> DataFrame:
    """One row per job of the run: what the simulator needs, with its inputs and download times as arrays.

    jobs need ``day`` (predict.with_day); kinds as of edge_kinds
    """
    mine = jobs.filter(P.inside(run))
    # A job reads at submission what had been written: inputs completed before it, in the trace.
    when = jobs.select(F.col("job_id").alias("dep_on"), _micros(F.col("complete_ts")).alias("up_us"))
    ins = kinds.join(when, "dep_on").groupBy(F.col("job").alias("job_id")).agg(F.sort_array(F.collect_list(F.struct(F.col("dep_on").alias("id"), "kind", F.col("up_us").alias("us")))).alias("inputs"))
    end = jobs.agg((F.date_trunc("day", F.min("submit_ts")).cast("timestamp_ntz") + F.make_dt_interval(F.lit(int(count[1])))).alias("end_ts"))
    used = attributed.crossJoin(F.broadcast(end)).filter(F.col("dl_ts") < F.col("end_ts")).join(jobs.select("job_id", "complete_ts"), "job_id")
    used = used.filter(F.col("dl_ts") <= F.col("complete_ts") + F.expr("interval 7 day")).groupBy("job_id").agg(F.sort_array(F.collect_list(_micros(F.col("dl_ts")))).alias("downloads"))
    return (
        mine.join(ins, "job_id", "left").join(used, "job_id", "left")
        .select("job_id", "template_id", "user_id", "queue", "units", "runtime_s", "priority", _micros(F.col("submit_ts")).alias("submit_us"), _micros(F.col("complete_ts")).alias("real_us"), "inputs", "downloads")
    )


def as_aggregate(history: DataFrame) -> DataFrame:
    """The profile days' jobs with their aggregate value and compute, as predict_efficiency takes them."""
    return history.filter(P.inside(PROFILE)).select("template_id", "user_id", F.col("aggregate_value").alias("value"), "compute")


def as_local(history: DataFrame) -> DataFrame:
    return history.filter(P.inside(PROFILE)).select("template_id", "user_id", F.col("local_value").cast("double").alias("value"), F.col("own").alias("compute"))


def predicted(packed: DataFrame, past: DataFrame, recurring: DataFrame, name: str) -> DataFrame:
    """(job_id, name): the efficiency predicted from ``past``"""
    return P.predict_efficiency(past, recurring, packed.select("job_id", "template_id", "user_id")).select("job_id", F.coalesce("efficiency", F.lit(0.0)).alias(name))


def scores(packed: DataFrame, history: DataFrame, recurring: DataFrame) -> DataFrame:
    """packed with a column per static policy: predicted (from the profile days) and oracle (true) efficiencies.

    history (job_id, template_id, user_id, day, local_value, aggregate_value, own, compute)
    """
    out = packed
    for name, past in (("local_eff", as_local(history)), ("agg_eff", as_aggregate(history))):
        out = out.join(predicted(packed, past, recurring, name), "job_id")
    true = history.select("job_id", (F.col("local_value") / F.col("own")).alias("oracle_local_eff"), (F.col("aggregate_value") / F.col("compute")).alias("oracle_agg_eff"))
    return out.join(true, "job_id", "left").fillna(0.0, ["oracle_local_eff", "oracle_agg_eff"]).withColumn("user_priority", F.col("priority").cast("double")).withColumn("sjf", -F.col("runtime_s").cast("double"))


def _steps(curve: DataFrame, name: str) -> DataFrame:
    """(job_id, name): a curve's losses as an array in order of time."""
    return curve.groupBy("job_id").agg(F.sort_array(F.collect_list(F.struct(_micros(F.col("t")).alias("us"), "loss"))).alias(name))


def true_value_functions(packed: DataFrame, jobs: DataFrame, edges: DataFrame, kinds: DataFrame, attributed: DataFrame, values: DataFrame) -> DataFrame:
    """packed with the value functions of an oracle: downloads and dependents' submissions as they came.

    kinds (job, dep_on, kind); values (job_id, aggregate_value)
    """
    patient = kinds.filter(F.col("kind") != HARD)
    wanted = packed.select("job_id")
    of = lambda df, c: df.join(wanted.select(F.col("job_id").alias(c)), c, "left_semi")
    out = packed
    for name, how in (("oracle_vf_local", {"informed": False}), ("oracle_vf_agg", {}), ("oracle_vf_agg_props", {"waits": patient})):
        curve = value_curve(edges, of(attributed, "job_id"), values, jobs, **how)
        out = out.join(_steps(curve.join(wanted, "job_id", "left_semi"), name), "job_id", "left")
    return out


#: Eighths at which a template's download delays are read: each stands for a quarter of its local value.
_DELAYS = (0.125, 0.375, 0.625, 0.875)


def predicted_value_functions(packed: DataFrame, history: DataFrame, jobs: DataFrame, edges: DataFrame, kinds: DataFrame, attributed: DataFrame, polling: DataFrame, tr: float = 0.2) -> DataFrame:
    """packed with value functions from the profile days alone; of the job itself only its template, user and submission.

    The job is taken to end after its template's median runtime. Its local value (median) goes at the template's usual
    delays of downloads after completion. At the median time to each template that is predicted to depend on it, that
    template's part (median aggregate value by inputs, times how often it comes) goes; in ``vf_agg_props`` it stays for
    the week where that template polls or its edges never were hard.
    """
    past, dated = history.filter(P.inside(PROFILE)), jobs.filter(P.inside(PROFILE))
    median = lambda c: F.percentile(c, F.lit(0.5))
    fallback = lambda df, cols: df.agg(*[median(F.col(c).cast("double")).alias(f"all_{c}") for c in cols])
    own = past.select("job_id", "template_id", "user_id", "local_value").join(dated.select("job_id", "runtime_s", "complete_ts", "submit_ts"), "job_id")
    by = lambda key, tag: own.groupBy(key).agg(median(F.col("runtime_s").cast("double")).alias(f"{tag}_runtime_s"), median(F.col("local_value").cast("double")).alias(f"{tag}_local_value"))
    guess = packed.select("job_id", "template_id", "user_id", "submit_us").join(by("template_id", "tmpl"), "template_id", "left").join(by("user_id", "user"), "user_id", "left").crossJoin(F.broadcast(fallback(own, ("runtime_s", "local_value"))))
    told = lambda c: F.coalesce(f"tmpl_{c}", f"user_{c}", f"all_{c}", F.lit(0.0))
    guess = guess.withColumn("end_us", (F.col("submit_us") + told("runtime_s") * 1_000_000).cast("long")).withColumn("local", told("local_value"))

    used = attributed.join(own.select("job_id", "template_id", "complete_ts"), "job_id").withColumn("delay", _micros(F.col("dl_ts")) - _micros(F.col("complete_ts")))
    used = used.join(jobs.agg((F.date_trunc("day", F.min("submit_ts")).cast("timestamp_ntz") + F.make_dt_interval(F.lit(PROFILE[1]))).alias("cut_ts")), F.col("dl_ts") < F.col("cut_ts")).filter((F.col("delay") >= 0) & (F.col("delay") <= _WEEK))
    at = [F.lit(x) for x in _DELAYS]
    delays = used.groupBy("template_id").agg(F.percentile("delay", F.array(*at)).alias("delays"))
    overall = used.agg(F.coalesce(F.percentile("delay", F.array(*at)), F.array(*[F.lit(x * _WEEK) for x in _DELAYS])).alias("all_delays"))
    guess = guess.join(delays, "template_id", "left").crossJoin(F.broadcast(overall))
    step = lambda us, loss: F.struct(us.cast("long").alias("us"), loss.cast("double").alias("loss"))
    local = F.filter(F.transform(F.coalesce("delays", "all_delays"), lambda d: step(F.col("end_us") + d, F.col("local") / len(_DELAYS))), lambda x: x["loss"] > 0)

    fan = edges.groupBy("job").agg(F.count(F.lit(1)).alias("n_inputs"))
    part = past.join(fan, F.col("job_id") == F.col("job")).groupBy(F.col("template_id").alias("down_tmpl")).agg(median(F.col("aggregate_value") / F.col("n_inputs")).alias("part"))
    template = lambda c, to: dated.select(F.col("job_id").alias(c), F.col("template_id").alias(to))
    firm = kinds.filter(F.col("kind") == HARD).join(template("job", "down_tmpl"), "job").join(template("dep_on", "up_tmpl"), "dep_on").select("up_tmpl", "down_tmpl").distinct().withColumn("firm", F.lit(True))
    pairs = P.fit_arrival(edges, jobs, PROFILE).filter(F.col("support") >= tr).join(P.fit_ttd(edges, jobs, PROFILE), ["up_tmpl", "down_tmpl"]).join(part, "down_tmpl").join(firm, ["up_tmpl", "down_tmpl"], "left")
    pairs = pairs.join(polling.select(F.col("template_id").alias("down_tmpl"), F.lit(True).alias("polls")), "down_tmpl", "left").filter("part > 0")
    patient = F.coalesce("polls", F.lit(False)) | F.col("firm").isNull()
    after = pairs.groupBy(F.col("up_tmpl").alias("template_id")).agg(F.sort_array(F.collect_list(F.struct((F.col("median_ttd_s") * 1_000_000).cast("long").alias("after"), (F.col("support") * F.col("part")).alias("loss"), patient.alias("patient")))).alias("followers"))
    guess = guess.join(after, "template_id", "left")
    followers = F.coalesce("followers", F.array().cast("array<struct<after:bigint,loss:double,patient:boolean>>"))
    at_submission = lambda x: step(F.col("submit_us") + x["after"], x["loss"])
    at_end = lambda x: step(F.col("end_us") + _WEEK, x["loss"])
    firm_only = F.transform(followers, lambda x: F.when(x["patient"], at_end(x)).otherwise(at_submission(x)))
    sorted_ = lambda a: F.sort_array(a)
    made = guess.select("job_id", sorted_(local).alias("vf_local"), sorted_(F.concat(local, F.transform(followers, at_submission))).alias("vf_agg"), sorted_(F.concat(local, firm_only)).alias("vf_agg_props"))
    return packed.join(made, "job_id")


def capacities(jobs: DataFrame, fractions: Sequence[float], single: bool = False) -> dict[float, dict[int, int]]:
    """Units per queue (or of one queue, -1) at each fraction of the uncontended peak; never below the widest job."""
    from jobdag.observe import queue_demand

    own = jobs.withColumn("queue", F.lit(-1)) if single else jobs
    rows = queue_demand(own).collect()  # one row a queue
    return {f: {r["queue"]: max(int(r["widest"]), int(np.ceil(f * r["peak_units"]))) for r in rows} for f in fractions}


def grid(jobs: DataFrame, policies: Sequence[str], fractions: Sequence[float], *, modes: Sequence[str] = ("queues",), shifts: Sequence[float] = (1.0,), seed: int = 11) -> list[dict]:
    """Scenarios: every policy, capacity, queue mode and mis-prediction factor."""
    unknown = [p for p in policies if p not in POLICIES and p not in ORACLE_OF]
    if unknown:
        raise ValueError(f"unknown policies {unknown}; a plan-ahead policy is not offered")
    caps = {m: capacities(jobs, fractions, m == "single") for m in modes}
    out = []
    for m in modes:
        for f in fractions:
            for p in policies:
                for s in shifts:
                    out.append({"scenario_id": len(out), "policy": p, "capacity": f, "mode": m, "shift": s, "units": caps[m][f], "seed": seed})
    return out


def _follows_curves(policy: str) -> bool:
    return ORACLE_OF.get(policy, policy).startswith("vf_")


def _multiplier(job_id: int, shift: float, seed: int) -> float:
    """Log-uniform between 1/shift and shift, by the job's seeded hash."""
    if shift == 1.0:
        return 1.0
    u = ((job_id * 2654435761 + seed * 40503 + 12345) * 0x9E3779B97F4A7C15 >> 11) % (1 << 53) / float(1 << 53)
    return shift ** (2 * u - 1)


#: What the simulator reads of a job besides its score or value function.
_CARRIED = ("job_id", "queue", "units", "runtime_s", "submit_us", "real_us", "inputs", "downloads")
_ROWS = 50_000


def _plain(column: pa.Array, kind: str) -> np.ndarray:
    return column.to_numpy(zero_copy_only=False).astype(kind, copy=False)


def _listed(column: pa.Array) -> tuple[np.ndarray, pa.Array]:
    """Lengths (null: none) and all values of an array of arrays."""
    return pc.fill_null(pc.list_value_length(column), 0).to_numpy(zero_copy_only=False), column.flatten()


def _arrays(batch: pa.RecordBatch, vf: bool) -> dict[str, np.ndarray]:
    """A batch's columns as flat arrays, without what the engine doesn't look at."""
    out = {c: _plain(batch.column(c), kind) for c, kind in (("job_id", "i8"), ("queue", "i4"), ("units", "i4"), ("runtime_s", "i8"), ("submit_us", "i8"), ("real_us", "i8"))}
    n, x = _listed(batch.column("inputs"))
    kind = _plain(x.field("kind"), "i1")
    kept = kind != SOFT
    out["n_inputs"] = np.bincount(np.repeat(np.arange(len(n)), n)[kept], minlength=len(n)).astype("i4")
    out |= {"input_id": _plain(x.field("id"), "i8")[kept], "input_kind": kind[kept], "input_us": _plain(x.field("us"), "i8")[kept]}
    n, x = _listed(batch.column("downloads"))
    out |= {"n_downloads": n.astype("i4"), "download": _plain(x, "i8")}
    if vf:
        n, x = _listed(batch.column("steps"))
        out |= {"n_steps": n.astype("i4"), "step_us": _plain(x.field("us"), "i8"), "step_loss": _plain(x.field("loss"), "f8")}
    else:
        out["score"] = _plain(batch.column("score"), "f8")
    return out


def _run(parts: list[dict[str, np.ndarray]], scenario: dict) -> Iterator[pa.RecordBatch]:
    """Outcomes of one scenario from its jobs in order of id; ``parts`` is emptied."""
    single, vf = scenario["mode"] == "single", _follows_curves(scenario["policy"])
    get = lambda c: np.concatenate([p.pop(c) for p in parts])
    ids, queues, units, submit, real = get("job_id"), get("queue"), get("units"), get("submit_us"), get("real_us")
    factor = np.array([_multiplier(i, scenario["shift"], scenario["seed"]) for i in ids.tolist()]) if scenario["shift"] != 1.0 else np.ones(len(ids))
    jobs = Jobs(
        ids, np.full(len(ids), -1, dtype="i4") if single else queues, units, submit, get("runtime_s") * 1_000_000, np.zeros(len(ids)) if vf else get("score") * factor,
        starts(get("n_inputs")), get("input_id"), get("input_kind"), get("input_us"),
    )
    if vf:
        n = get("n_steps")
        jobs.step_at, jobs.step_us, jobs.step_loss = starts(n), get("step_us"), get("step_loss") * np.repeat(factor, n)
    del factor
    download_at, downloads = starts(get("n_downloads")), get("download")
    parts.clear()
    status, start, finish = simulated(jobs, {int(q): u for q, u in scenario["units"].items()}, vf=vf)
    del jobs
    done = status == DONE
    value = np.where(done, attained_all(np.maximum(real, finish), download_at, downloads), 0)
    achievable = attained_all(real, download_at, downloads)
    names = np.array(STATUS, dtype=object)
    for at in range(0, len(ids), _ROWS):
        s = slice(at, at + _ROWS)
        columns = [np.full(len(ids[s]), scenario["scenario_id"], dtype="i4"), ids[s], pa.array(names[status[s]], pa.string()), submit[s], pa.array(start[s], mask=~done[s]), pa.array(finish[s], mask=~done[s]), real[s], value[s], achievable[s], units[s], queues[s]]
        yield pa.RecordBatch.from_arrays([pa.array(c) if isinstance(c, np.ndarray) else c for c in columns], names=[x.split()[0] for x in OUTCOME.split(", ")])


def _simulated(batches: Iterable[pa.RecordBatch], scenarios: dict[int, dict]) -> Iterator[pa.RecordBatch]:
    """Outcomes of rows sorted by scenario and job."""
    now, parts = None, []
    for batch in batches:
        which = _plain(batch.column("scenario_id"), "i4")
        cuts = np.flatnonzero(np.diff(which)) + 1
        for lo, hi in zip([0, *cuts.tolist()], [*cuts.tolist(), len(which)], strict=True):
            if lo == hi:
                continue
            if which[lo] != now:
                if parts:
                    yield from _run(parts, scenarios[now])
                now, parts = int(which[lo]), []
            parts.append(_arrays(batch.slice(lo, hi - lo), _follows_curves(scenarios[now]["policy"])))
    if parts:
        yield from _run(parts, scenarios[now])


def run(scored: DataFrame, scenarios: list[dict]) -> DataFrame:
    """All scenarios over all jobs: a task each, with the one score or value function its policy looks at (``column``, by
    default the policy's own). The scenario list is a few literals, so it is broadcast."""
    spark = scored.sparkSession
    column = {s["scenario_id"]: s.get("column", s["policy"]) for s in scenarios}
    table = spark.createDataFrame([(s["scenario_id"], column[s["scenario_id"]], k) for k, s in enumerate(scenarios)], "scenario_id int, column string, task int")
    score, steps = F.lit(None).cast("double"), F.lit(None).cast("array<struct<us:bigint,loss:double>>")
    for c, vf in sorted({(column[s["scenario_id"]], _follows_curves(s["policy"])) for s in scenarios}):
        if vf:
            steps = F.when(F.col("column") == c, F.col(c)).otherwise(steps)
        else:
            score = F.when(F.col("column") == c, F.col(c).cast("double")).otherwise(score)
    both = scored.crossJoin(F.broadcast(table)).select("task", "scenario_id", *_CARRIED, score.alias("score"), steps.alias("steps"))
    dealt = both.repartitionById(len(scenarios), F.col("task")).drop("task").sortWithinPartitions("scenario_id", "job_id")
    by_id = {s["scenario_id"]: s for s in scenarios}
    return dealt.mapInArrow(lambda batches: _simulated(batches, by_id), OUTCOME)


def described(scenarios: list[dict], spark) -> DataFrame:
    return spark.createDataFrame([(s["scenario_id"], s["policy"], float(s["capacity"]), s["mode"], float(s["shift"])) for s in scenarios], "scenario_id int, policy string, capacity double, mode string, shift double")


def measured(outcomes: DataFrame) -> DataFrame:
    """(scenario_id, value_share, failed_share, n_done) per scenario"""
    bad = (F.col("status") != "done").cast("int")
    return outcomes.groupBy("scenario_id").agg(
        F.round(F.sum("value") / F.nullif(F.sum("achievable"), F.lit(0)), 6).alias("value_share"), F.round(F.avg(bad), 6).alias("failed_share"), F.sum(1 - bad).alias("n_done"), F.count(F.lit(1)).alias("n_jobs")
    )


def over_baseline(told: DataFrame, baseline: str = "user_priority") -> DataFrame:
    """told (policy, capacity, mode, shift, value_share, ...) with points and relative gain over the baseline policy"""
    base = told.filter(F.col("policy") == baseline).select("capacity", "mode", F.col("value_share").alias("base")).dropDuplicates(["capacity", "mode"])
    return told.join(base, ["capacity", "mode"], "left").withColumn("points", F.round(100 * (F.col("value_share") - F.col("base")), 4)).withColumn("relative_gain", F.round(F.col("value_share") / F.nullif(F.col("base"), F.lit(0.0)) - 1, 6)).drop("base")


def fails_by_kind(outcomes: DataFrame, labels: DataFrame) -> DataFrame:
    """(scenario_id, recurring, n_jobs, failed_share, value, achievable)"""
    return outcomes.join(labels.select("job_id", "recurring"), "job_id").groupBy("scenario_id", "recurring").agg(
        F.count(F.lit(1)).alias("n_jobs"), F.round(F.avg((F.col("status") != "done").cast("int")), 6).alias("failed_share"), F.sum("value").alias("value"), F.sum("achievable").alias("achievable")
    )


def recurring_ratio(by_kind: DataFrame) -> DataFrame:
    """(scenario_id, attained_ratio, achievable_ratio): value of recurring jobs to that of ad-hoc ones, from fails_by_kind"""
    of = lambda c, r: F.sum(F.when(F.col("recurring") == F.lit(r), F.col(c)))
    ratio = lambda c: F.round(of(c, True) / F.nullif(of(c, False), F.lit(0)), 6)
    return by_kind.groupBy("scenario_id").agg(ratio("value").alias("attained_ratio"), ratio("achievable").alias("achievable_ratio"))


def fidelity(outcomes: DataFrame) -> DataFrame:
    """How far a run is from the trace: shift of completions as a share of the latency (median, 99th percentile), and the
    gap between unit-time used in both.

    The trace was made without contention, so a right engine shows nothing at full capacity; at a small one it must.
    """
    latency = F.col("real_us") - F.col("submit_us")
    shift = F.when(F.col("status") == "done", F.abs(F.col("finish_us") - F.col("real_us")) / F.nullif(latency, F.lit(0)))
    real = F.sum(F.col("units") * latency)
    used = F.sum(F.when(F.col("status") == "done", F.col("units") * (F.col("finish_us") - F.col("start_us"))).otherwise(0))
    return outcomes.groupBy("scenario_id").agg(
        F.round(F.percentile(shift, F.lit(0.5)), 6).alias("shift_p50"), F.round(F.percentile(shift, F.lit(0.99)), 6).alias("shift_p99"),
        F.round(F.abs(used / F.nullif(real, F.lit(0)) - 1), 6).alias("utilisation_gap"), F.sum((F.col("status") == "done").cast("long")).alias("n_done"),
    )


def over_capacity(outcomes: DataFrame, scenarios: list[dict]) -> DataFrame:
    """Instants at which some queue used more units than it has: none, if the engine is right"""
    spark = outcomes.sparkSession
    caps = spark.createDataFrame([(s["scenario_id"], int(q), int(u), s["mode"]) for s in scenarios for q, u in s["units"].items()], "scenario_id int, q int, cap int, mode string")
    modes = spark.createDataFrame([(s["scenario_id"], s["mode"]) for s in scenarios], "scenario_id int, mode string")
    done = outcomes.filter("status = 'done'").join(modes, "scenario_id").withColumn("q", F.when(F.col("mode") == "single", -1).otherwise(F.col("queue")))
    deltas = done.select("scenario_id", "q", F.col("start_us").alias("at"), F.col("units").alias("d")).unionByName(done.select("scenario_id", "q", F.col("finish_us").alias("at"), (-F.col("units")).alias("d")))
    from pyspark.sql import Window

    steps = deltas.groupBy("scenario_id", "q", "at").agg(F.sum("d").alias("d"))
    used = steps.withColumn("used", F.sum("d").over(Window.partitionBy("scenario_id", "q").orderBy("at")))
    return used.join(caps.drop("mode"), ["scenario_id", "q"]).groupBy("scenario_id").agg(F.sum((F.col("used") > F.col("cap")).cast("long")).alias("n_over"))


def spearman(df: DataFrame, x: str, y: str) -> DataFrame:
    """Rank correlation with mean ranks for ties, from counts per distinct value"""

    def ranks(c: str) -> DataFrame:
        n = df.groupBy(c).agg(F.count(F.lit(1)).alias("n"))
        return before_each(n, c, "n").select(c, (F.col("before") + (F.col("n") + 1) / 2).alias(f"rank_{c}"))

    return df.join(ranks(x), x).join(ranks(y), y).agg(F.count(F.lit(1)).alias("n"), F.round(F.corr(f"rank_{x}", f"rank_{y}"), 6).alias("spearman"))
