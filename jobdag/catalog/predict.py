"""Predictors and profiles, on the plain trace: train on days 0-14, test on days 14-28."""

from pyspark.sql import functions as F

from jobdag import predict as P
from jobdag import store as S
from jobdag import value as V
from jobdag.catalog.base import PLAIN_ED, Study, query
from jobdag.catalog.graph import HEAD, VALUES, _in_sql, local, shares
from jobdag.classify.recurrence import recurring_templates
from jobdag.lineage.edges import fan_in_out
from jobdag.storage import cut, scratch

TRAIN, TEST = (0, 14), (14, 28)
STUDY = [("week", (7, 14), (14, 21)), ("ten days", (0, 10), (10, 20)), ("two weeks", (0, 14), (14, 28)), ("all before", (0, 20), (20, 30))]


def dated(s: Study):
    if "dated_" not in s.__dict__:
        s.__dict__["dated_"] = cut(P.with_day(s.plain.jobs))
    return s.__dict__["dated_"]


def _consumed(a, b, name):
    return f"""{name} as (select dep_on job_id, u.template_id up_tmpl, d.template_id down_tmpl, min(floor(epoch(d.submit_ts - u.submit_ts))) ttd_s from ed join dy u on dep_on = u.job_id join dy d on job = d.job_id
 where u.day >= {a} and u.day < {b} and d.day >= {a} and d.day < {b} group by 1, 2, 3)"""


def _model(a, b, name, hits):
    return f"{name} as (select up_tmpl, down_tmpl, round(count(*) / (select count(*) from dy where template_id = up_tmpl and day >= {a} and day < {b}), 6) support from {hits} group by 1, 2)"


DAYS = ", dy as (select jl.*, floor(epoch(submit_ts - (select date_trunc('day', min(submit_ts)) from jl))) / 86400.0 as day from jl)"
#: dy: jobs with their day; ct and cs: dependencies in training and test days; am: the arrival model; ts: test jobs.
A = PLAIN_ED + DAYS + ", " + _consumed(*TRAIN, "ct") + ", " + _consumed(*TEST, "cs") + ", " + _model(*TRAIN, "am", "ct") + f", ts as (select * from dy where day >= {TEST[0]} and day < {TEST[1]})"
SWEEP = (
    ", pq as (select ts.job_id, am.down_tmpl, support, cs.job_id is not null hit from ts join am on template_id = up_tmpl left join cs on cs.job_id = ts.job_id and cs.down_tmpl = am.down_tmpl), "
    "gr(tr) as (values " + ", ".join(f"({t}::double)" for t in P.GRID) + "), sw0 as (select tr, count(*) filter (hit) tp, count(hit) n from gr left join pq on support >= tr group by 1), "
    "sw as (select tr, tp, n - tp fp, (select count(*) from cs) - tp fn, round(tp / nullif(n, 0), 6) \"precision\", round(tp / (select count(*) from cs), 6) recall, round(round(tp / nullif(n, 0), 6) * round(tp / (select count(*) from cs), 6), 6) product from sw0)"
)


def model(s):
    return P.fit_arrival(s.edges, dated(s), TRAIN)


def actual(s):
    return P.consumed(s.edges, dated(s), TEST)


def arriving(s):
    return dated(s).filter(P.inside(TEST))


@query(A + " select * from am")
def arrival_model(s):
    return model(s)


@query(A + " select job_id, down_tmpl from ts join am on template_id = up_tmpl where support >= 0.2")
def arrival_predictions(s):
    return P.predict_arrival(model(s), arriving(s), 0.2)


@query(A + SWEEP + " select tp, fp, fn, \"precision\", recall from sw where tr = 0.2")
def arrival_pr(s):
    return P.precision_recall(P.predict_arrival(model(s), arriving(s), 0.2), actual(s))


@query(A + SWEEP + " select * from sw")
def arrival_sweep(s):
    return P.sweep(model(s), arriving(s), actual(s))


@query(A + SWEEP + " select tr, \"precision\", recall, product from sw order by product desc nulls last, tr limit 1")
def arrival_best_tr(s):
    return P.best_threshold(P.sweep(model(s), arriving(s), actual(s)))


@query(PLAIN_ED + DAYS + "".join(f", {_consumed(*a, f'a{i}')}, {_consumed(*b, f'b{i}')}" for i, (_, a, b) in enumerate(STUDY)) + " union all ".join(f" select '{n}' \"name\", count(*) n_actual, round(count(*) filter ((up_tmpl, down_tmpl) in (select (up_tmpl, down_tmpl) from a{i})) / count(*), 6) ceiling from b{i}" for i, (n, _, _) in enumerate(STUDY)))
def training_window_study(s):
    return P.window_study(s.edges, dated(s), STUDY)


@query(PLAIN_ED + DAYS + "".join(f", {_consumed(7 * w, 7 * w + 7, f'a{w}')}" for w in range(4)) + " union all ".join(f" select '{w}' \"name\", count(*) n_actual, round(count(*) filter ((up_tmpl, down_tmpl) in (select (up_tmpl, down_tmpl) from a{w})) / count(*), 6) ceiling from a{w + 1}" for w in range(3)))
def arrival_rolling(s):
    """Refitted every week on the week before"""
    return P.window_study(s.edges, dated(s), [(str(w), (7 * w, 7 * w + 7), (7 * w + 7, 7 * w + 14)) for w in range(3)])


REC = """, pr as (select template_id, least(floor(epoch(submit_ts - (select date_trunc('day', min(submit_ts)) from jl)) / 864000), 2) p from jl), rt as (select template_id from pr group by 1 having count(*) >= 3 and count(distinct p) >= 3)"""


@query(PLAIN_ED + REC + """, g as (select template_id, floor(epoch(submit_ts - lag(submit_ts) over (partition by template_id order by submit_ts, job_id))) g from jl where template_id in (select template_id from rt)),
t as (select template_id, avg(g) m, count(*) n from g group by 1) select count(*) n_templates, round(avg(case when m < 604800 then 1 else 0 end), 6) template_share, round(sum(case when m < 604800 then n else 0 end) / sum(n), 6) job_share from t""")  # fmt: skip
def interarrival_coverage(s):
    return P.interarrival_coverage(s.jobs, recurring_templates(s.jobs))


TTD = A + """, tt as (select up_tmpl, down_tmpl, round(quantile_cont(ttd_s, 0.5), 6) median_ttd_s from ct group by 1, 2),
tp as (select cs.job_id, cs.up_tmpl, cs.down_tmpl, median_ttd_s predicted_s, ttd_s actual_s from cs join am on am.up_tmpl = cs.up_tmpl and am.down_tmpl = cs.down_tmpl and support >= 0.2 join tt on tt.up_tmpl = cs.up_tmpl and tt.down_tmpl = cs.down_tmpl)"""
ACC = "count(*) n, round(sqrt(avg((predicted_s - actual_s) * (predicted_s - actual_s))), 6) rmse_s, round(quantile_cont(abs(predicted_s - actual_s), 0.5), 6) median_abs_err_s, round(avg(case when actual_s = 0 then null when abs(predicted_s - actual_s) / actual_s <= 0.2 then 1 else 0 end), 6) within_20pct, round(avg(case when actual_s = 0 then null when (predicted_s - actual_s) / actual_s >= 1 then 1 else 0 end), 6) over_2x"


def _ttd(s):
    return P.ttd_pairs(P.fit_ttd(s.edges, dated(s), TRAIN), P.predict_arrival(model(s), arriving(s), 0.2), actual(s))


@query(TTD + " select * from tt")
def ttd_model(s):
    return P.fit_ttd(s.edges, dated(s), TRAIN)


@query(TTD + f" select {ACC} from tp")
def ttd_accuracy(s):
    return P.ttd_accuracy(_ttd(s))


@query(TTD + """, b as (select round(least(floor((predicted_s - actual_s) / nullif(actual_s, 0) / 0.1) * 0.1, 2.0), 6) bin from tp), c as (select bin, count(*) n from b where bin is not null group by 1)
select bin, n, round(sum(n) over (order by bin) / sum(n) over (), 6) cdf from c""")  # fmt: skip
def ttd_error_cdf(s):
    return P.error_cdf(_ttd(s), "predicted_s", "actual_s")


@query(TTD + f", f as (select job, count(*) n from ed group by 1), mu as (select template_id, max(n) > 1 multi from f join jl on job = job_id group by 1) select multi, {ACC} from tp join mu on template_id = down_tmpl group by 1")
def ttd_by_slice(s):
    """Apart: dependent templates that ever read several jobs, and those with one input"""
    fans = fan_in_out(s.jobs, s.edges).join(s.jobs.select("job_id", "template_id"), "job_id").filter("fan_in > 0")
    multi = fans.groupBy(F.col("template_id").alias("down_tmpl")).agg((F.max("fan_in") > 1).alias("multi"))
    return P.ttd_accuracy(_ttd(s).join(multi, "down_tmpl"), "multi")


TRS = (0.05, 0.1, 0.2, 0.3, 0.5)
TTD_ANY = A + """, tt as (select up_tmpl, down_tmpl, round(quantile_cont(ttd_s, 0.5), 6) median_ttd_s from ct group by 1, 2),
tp as (select cs.job_id, cs.up_tmpl, cs.down_tmpl, support, median_ttd_s predicted_s, ttd_s actual_s from cs join am on am.up_tmpl = cs.up_tmpl and am.down_tmpl = cs.down_tmpl join tt on tt.up_tmpl = cs.up_tmpl and tt.down_tmpl = cs.down_tmpl)"""


@query(TTD_ANY + f" select tr, {ACC} from tp join (values " + ", ".join(f"({t}::double)" for t in TRS) + ") v(tr) on support >= tr group by 1")
def ttd_by_threshold(s):
    pairs = P.ttd_pairs(P.fit_ttd(s.edges, dated(s), TRAIN), P.predict_arrival(model(s), arriving(s), min(TRS)), actual(s)).join(model(s), ["up_tmpl", "down_tmpl"])
    trs = s.spark.createDataFrame([(t,) for t in TRS], "tr double")
    return P.ttd_accuracy(pairs.join(F.broadcast(trs), F.col("support") >= F.col("tr")), "tr")


@query(TTD + """, gp as (select template_id, floor(epoch(submit_ts - lag(submit_ts) over (partition by template_id order by submit_ts, job_id))) g from jl),
cd as (select template_id, case when avg(g) < 86400 then 'under a day' when avg(g) < 604800 then 'under a week' else 'longer' end cadence from gp group by 1)""" + f" select cadence, {ACC} from tp join cd on template_id = down_tmpl group by 1")
def ttd_by_cadence(s):
    """By the mean time between runs of the dependent template"""
    return P.ttd_accuracy(_ttd(s).join(P.cadence_class(s.jobs).withColumnRenamed("template_id", "down_tmpl"), "down_tmpl"), "cadence")


#: The second split: a week's model on the week after the next.
SHORT, AFTER = (7, 14), (14, 21)


@query((PLAIN_ED + DAYS + ", " + _consumed(*SHORT, "ct") + ", " + _consumed(*AFTER, "cs") + ", " + _model(*SHORT, "am", "ct") + f", ts as (select * from dy where day >= {AFTER[0]} and day < {AFTER[1]})") + SWEEP + " select * from sw")
def arrival_sweep_week(s):
    """As arrival_sweep, trained on one week and tested on the next"""
    return P.sweep(P.fit_arrival(s.edges, dated(s), SHORT), dated(s).filter(P.inside(AFTER)), P.consumed(s.edges, dated(s), AFTER))


EFF = VALUES + DAYS + REC + """, oc as (select job_id, units * runtime_s / 3600.0 own from jl), dc as (select dep_on, sum(w * own) d from pa join oc on job = oc.job_id group by 1),
ef as (select dy.job_id, dy.template_id, dy.user_id, dy.day, aggregate_value \"value\", own + coalesce(d, 0) compute, aggregate_value / (own + coalesce(d, 0)) efficiency from dy join av on av.job_id = dy.job_id join oc on oc.job_id = dy.job_id left join dc on dep_on = dy.job_id),
hi as (select * from ef where day < 14), te as (select * from ef where day >= 14 and day < 21),
m1 as (select template_id, round(median("value") / median(compute), 6) e, count(*) n from hi group by 1), m2 as (select template_id, round(median("value" / compute), 6) e, count(*) n from hi group by 1)"""
PRED = """, bt as (select template_id, e from m1 where template_id in (select template_id from rt)), bu as (select user_id, round(median("value") / median(compute), 6) e from hi where template_id not in (select template_id from rt) group by 1),
ov as (select round(median("value") / median(compute), 6) e from hi), ep as (select te.job_id, coalesce(bt.e, bu.e, ov.e) efficiency, case when bt.e is not null then 'template' when bu.e is not null then 'user' else 'global' end source, te.efficiency actual
from te left join bt using (template_id) left join bu using (user_id), ov)"""


def history(s: Study):
    """Every job's aggregate value and compute, with its day"""
    if "history_" not in s.__dict__:
        e = V.efficiency(V.aggregate_value(shares(s), local(s)), s.jobs, shares(s))
        s.__dict__["history_"] = cut(dated(s).select("job_id", "template_id", "user_id", "day").join(e, "job_id"))
    return s.__dict__["history_"]


def _predicted(s, **how):
    h = history(s)
    return P.predict_efficiency(h.filter(P.inside((0, 14))), recurring_templates(s.jobs), h.filter(P.inside((14, 21))), **how)


@query(_in_sql(EFF + " select m1.template_id, m1.e efficiency, m2.e median_ratio, m1.n from m1 join m2 using (template_id)", head=HEAD))
def efficiency_model(s):
    h = history(s).filter(P.inside((0, 14)))
    return P.fit_efficiency(h).join(P.fit_efficiency(h, mode="median_of_ratios").select("template_id", F.col("efficiency").alias("median_ratio")), "template_id")


@query(_in_sql(EFF + PRED + " select job_id, efficiency, source from ep", head=HEAD))
def efficiency_adhoc(s):
    return _predicted(s)


@query(_in_sql(EFF + PRED + " select count(*) n, round(avg(case when abs(efficiency - actual) / actual <= 0.2 then 1 else 0 end), 6) within_20pct, round(median(abs(efficiency - actual) / actual), 6) median_abs_pct from ep where actual > 0", head=HEAD))
def efficiency_accuracy(s):
    return P.efficiency_accuracy(_predicted(s), history(s))


#: Local efficiency: own downloads by own unit-hours. lep: recurring jobs only, local; aep: the same, aggregate.
LOCAL_EFF = """, lh as (select dy.job_id, dy.template_id, dy.day, k::double "value", own compute, k / own efficiency from dy join lv on lv.job_id = dy.job_id join oc on oc.job_id = dy.job_id),
lm as (select template_id, round(median("value") / median(compute), 6) e from lh where day < 14 and template_id in (select template_id from rt) group by 1),
lep as (select lh.job_id, lm.e efficiency, lh.efficiency actual from lh join lm using (template_id) where day >= 14 and day < 21 and lh.efficiency > 0),
aep as (select job_id, efficiency, actual from ep where source = 'template' and actual > 0), bo as (select 'local' kind, * from lep union all select 'aggregate', * from aep)"""


def _both_predicted(s):
    """(kind, job_id, efficiency, actual) of recurring jobs with an efficiency above 0: local and aggregate"""
    rec = recurring_templates(s.jobs)
    own = history(s).select("job_id", "template_id", "user_id", "day").join(local(s), "job_id").join(s.jobs.select("job_id", (F.col("units") * F.col("runtime_s") / 3600.0).alias("compute")), "job_id")
    own = own.select("job_id", "template_id", "user_id", "day", F.col("local_value").cast("double").alias("value"), "compute", (F.col("local_value") / F.col("compute")).alias("efficiency"))
    out = None
    for kind, h in (("local", own), ("aggregate", history(s))):
        guess = P.predict_efficiency(h.filter(P.inside((0, 14))), rec, h.filter(P.inside((14, 21)))).filter("source = 'template'")
        part = guess.join(h.select("job_id", F.col("efficiency").alias("actual")), "job_id").filter("actual > 0").select(F.lit(kind).alias("kind"), "job_id", "efficiency", "actual")
        out = part if out is None else out.unionByName(part)
    return out


@query(_in_sql(EFF + PRED + LOCAL_EFF + " select kind, count(*) n, round(avg(case when abs(efficiency - actual) / actual <= 0.2 then 1 else 0 end), 6) within_20pct, round(median(abs(efficiency - actual) / actual), 6) median_abs_pct from bo group by 1", head=HEAD))
def efficiency_accuracy_recurring(s):
    pct = F.abs(F.col("efficiency") - F.col("actual")) / F.col("actual")
    return _both_predicted(s).groupBy("kind").agg(F.count(F.lit(1)).alias("n"), F.round(F.avg((pct <= 0.2).cast("int")), 6).alias("within_20pct"), F.round(F.percentile(pct, F.lit(0.5)), 6).alias("median_abs_pct"))


@query(_in_sql(EFF + PRED + LOCAL_EFF + """, b as (select kind, round(least(floor((efficiency - actual) / actual / 0.1) * 0.1, 2.0), 6) bin from bo), c as (select kind, bin, count(*) n from b group by 1, 2)
select kind, bin, n, round(sum(n) over (partition by kind order by bin) / sum(n) over (partition by kind), 6) cdf from c""", head=HEAD))  # fmt: skip
def efficiency_error_cdf(s):
    rows = cut(_both_predicted(s))
    one = lambda k: P.error_cdf(rows.filter(F.col("kind") == k), "efficiency", "actual").withColumn("kind", F.lit(k))
    return one("local").unionByName(one("aggregate")).select("kind", "bin", "n", "cdf")


QS = ", ".join(map(str, S.QUANTILES))


@query(PLAIN_ED + f" select template_id, count(*) n, list_transform(quantile_cont(runtime_s, [{QS}]), lambda x: round(x, 6)) runtime_q, list_transform(quantile_cont(units * runtime_s / 3600.0, [{QS}]), lambda x: round(x, 6)) compute_q from jl group by 1")
def template_profile(s):
    return S.template_profile(s.jobs)


def _downstream(s):
    return shares(s).groupBy(F.col("dep_on").alias("job_id")).agg(F.count(F.lit(1)).alias("n_downstream"))


@query(_in_sql(f""", f as (select job_id, template_id, (select count(*) from ed where job = job_id) i, (select count(*) from ed where dep_on = job_id) o from jl), n as (select dep_on, count(distinct job) n from pa group by 1)
select template_id, quantile_cont(i, [{QS}]) fan_in_q, list_transform(quantile_cont(o, [{QS}]), lambda x: round(x, 6)) fan_out_q, list_transform(quantile_cont(coalesce(n, 0), [{QS}]), lambda x: round(x, 6)) downstream_q from f left join n on dep_on = job_id group by 1""".replace("quantile_cont(i,", "list_transform(quantile_cont(i,").replace(") fan_in_q", "), lambda x: round(x, 6)) fan_in_q")))  # fmt: skip
def template_dependency_profile(s):
    return S.dependency_profile(s.jobs, fan_in_out(s.jobs, s.edges), _downstream(s))


@query(PLAIN_ED + " select template_id, count(*) n from jl where template_id = '7/serve/1' group by 1")
def profile_lookup(s):
    """Published to the shared folder and read back by key"""
    path = scratch(s.spark, "profiles")
    S.publish({"templates": S.template_profile(s.jobs)}, path, "2024-01-31", by={"templates": "template_id"})
    return S.lookup(s.spark, path, "templates", template_id="7/serve/1").select("template_id", "n")


@query(_in_sql(EFF + " select job_id, template_id, round(\"value\", 6) \"value\", round(efficiency, 6) efficiency from ef where job_id = (select max(job_id) from ef)", head=HEAD))
def profile_job_lookup(s):
    """One job's value, the last one's: jobs are dealt out by their id, and only its part is read"""
    path = scratch(s.spark, "profiles")
    S.publish({"jobs": history(s).select("job_id", "template_id", "value", "efficiency")}, path, "2024-01-31", by={"jobs": "job_id"})
    last = s.jobs.agg(F.max("job_id")).collect()[0][0]
    return S.lookup(s.spark, path, "jobs", job_id=last).select("job_id", "template_id", F.round("value", 6).alias("value"), F.round("efficiency", 6).alias("efficiency"))
