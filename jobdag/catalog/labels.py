"""Labels and observations, on the mixed trace."""

from pyspark.sql import functions as F

from jobdag import observe as O
from jobdag.catalog.base import ATTRIBUTED, MIXED, MIXED_ED, ORDERS, PLAIN_ED, Study, edges_sql, query
from jobdag.classify import behaviour as B
from jobdag.classify import recurrence as R
from jobdag.classify import signature as S
from jobdag.graph.components import components
from jobdag.lineage.edges import attribute_downloads, missing_input
from jobdag.storage import cut


def labels(s: Study) -> B.Labels:
    """All labels of the mixed trace, made once for a study."""
    if "labels_" not in s.__dict__:
        found = B.characterise(s.mixed_jobs, s.mixed.ops, s.mixed_edges)
        s.__dict__["labels_"] = B.Labels(cut(found.templates), cut(found.jobs), cut(found.edges))
    return s.__dict__["labels_"]


#: Recurring templates, cadence, polling, edge labels and hardness in SQL, after the edges of the mixed trace.
LABELS = """,
t0 as (select date_trunc('day', min(submit_ts)) t from jl),
pr as (select template_id, least(floor(epoch(submit_ts - t) / 864000), 2) p from jl, t0),
rt as (select template_id, count(*) runs, count(distinct p) periods_hit from pr group by 1 having count(*) >= 3 and count(distinct p) >= 3),
gp as (select template_id, floor(epoch(submit_ts - lag(submit_ts) over (partition by template_id order by submit_ts, job_id))) g from jl where template_id in (select template_id from rt)),
cd as (select template_id, count(g) n_gaps, round(stddev_samp(g) / nullif(avg(g), 0), 6) cv, coalesce(stddev_samp(g) / nullif(avg(g), 0) <= 0.10, false) periodic from gp group by 1),
ms as (select distinct job_id from rd where not exists (select 1 from m where m.job = rd.job_id and m.file_id = rd.file_id and m.read_ts - m.write_ts <= interval 30 day)),
lu as (select job job_id, max(complete_ts) up from ed join jl on dep_on = job_id group by 1),
pt as (select template_id from jl left join lu using (job_id) where template_id in (select template_id from cd where not periodic) group by 1
  having bool_and(coalesce(up is not null and jl.job_id not in (select job_id from ms) and floor(epoch(submit_ts - up)) between 0 and 900, false))),
lj as (select job_id, template_id, template_id in (select template_id from rt) recurring from jl),
le as (select job, dep_on, a.template_id job_tmpl, b.template_id dep_tmpl, a.recurring and b.recurring recurring from ed join lj a on job = a.job_id join lj b on dep_on = b.job_id),
pn as (select job, job_tmpl, dep_tmpl, count(*) n from le where recurring group by all),
hk as (select job_tmpl, dep_tmpl, case when count(*) filter (n = 1) > 0.95 * any_value(r) then 'single' when min(n) = max(n) and count(*) = any_value(r) then 'constant' end kind
  from pn join (select template_id, count(*) r from jl group by 1) on job_tmpl = template_id group by 1, 2),
he as (select le.*, case when not recurring then 'adhoc' else kind end r from le left join hk using (job_tmpl, dep_tmpl)),
lt as (select template_id, template_id in (select template_id from rt) recurring, coalesce((select periodic from cd where cd.template_id = t.template_id), false) periodic, template_id in (select template_id from pt) polling from (select distinct template_id from jl) t),
uj as (select job_id, lt.*, recurring and not polling and job_id in (select job from he where r is not null) uncoordinated from jl join lt using (template_id))"""
L = MIXED_ED + LABELS
MIXED_ATT = MIXED_ED + ATTRIBUTED + LABELS[LABELS.index(",") :]


def sh(cond: str) -> str:
    return f"round(avg(case when {cond} then 1 else 0 end), 6)"


@query(L + " select * from rt")
def recurring_templates(s):
    return R.recurring_templates(s.mixed_jobs)


@query(r"select regexp_replace(regexp_replace(lower(c_name), '\d{4}-?\d{2}-?\d{2}', '<date>', 'g'), '\d+', '<n>', 'g') k, count(*) n from customer group by 1 union all select regexp_replace(regexp_replace(lower(p_name), '\d{4}-?\d{2}-?\d{2}', '<date>', 'g'), '\d+', '<n>', 'g'), count(*) from part group by 1")
def template_names(s):
    names = s.table("customer").select(R.templated_name(F.col("c_name")).alias("k")).groupBy("k").agg(F.count(F.lit(1)).alias("n"))
    return names.unionByName(s.table("part").select(R.templated_name(F.col("p_name")).alias("k")).groupBy("k").agg(F.count(F.lit(1)).alias("n")))


@query(r"select min(doc_id) first_id, count(*) n from documents group by md5(trim(regexp_replace(lower(text), '\s+', ' ', 'g'))) having count(*) > 1")
def script_exact_groups(s):
    return S.exact_groups(s.table("documents"))


#: Distinct word 3-grams of each document, equal sets once under their least id.
GRAMS = r"""with w as (select doc_id, list_filter(regexp_split_to_array(lower(text), '[ \t\n\x0B\f\r]+'), lambda x: x <> '') w from documents),
g as (select doc_id, list_distinct(list_transform(range(1, greatest(len(w) - 2, 1) + 1), lambda i: array_to_string(w[i:i + 2], ' '))) g from w where len(w) > 0),
k as (select doc_id, g, min(doc_id) over (partition by md5(array_to_string(list_sort(g), chr(10)))) rep from g)"""


@query(GRAMS + """, t as (select doc_id, len(g) n, unnest(g) g from k where doc_id = rep), c as (select a.doc_id script_a, b.doc_id script_b, count(*) c, any_value(a.n) na, any_value(b.n) nb from t a join t b on a.g = b.g and a.doc_id < b.doc_id group by 1, 2)
select script_a, script_b, round(c / (na + nb - c), 6) jaccard from c where round(c / (na + nb - c), 6) >= 0.8""")  # fmt: skip
def script_similar(s):
    return S.similar_scripts(S.script_signature(s.table("documents"), n_hash=64))


@query(GRAMS + " select doc_id, rep from k")
def script_distinct(s):
    return S.distinct_scripts(S.script_signature(s.table("documents"), n_hash=1))


@query(L + " select * from lj")
def job_labels(s):
    return R.label_jobs(s.mixed_jobs, R.recurring_templates(s.mixed_jobs))


@query(L + " select * from le")
def edge_labels(s):
    return R.label_edges(s.mixed_edges, R.label_jobs(s.mixed_jobs, R.recurring_templates(s.mixed_jobs)))


@query(L + " select job_tmpl down_tmpl, dep_tmpl up_tmpl, count(*) n_edges, count(distinct job) n_runs from le where recurring group by 1, 2")
def template_edges(s):
    return R.template_edges(labels(s).edges)


@query(L + " select * from cd")
def cadence_cv(s):
    return B.cadence(s.mixed_jobs, R.recurring_templates(s.mixed_jobs))


@query(L + " select * from pt")
def polling_templates(s):
    return B.polling_templates(s.mixed_jobs, s.mixed_edges, B.cadence(s.mixed_jobs, R.recurring_templates(s.mixed_jobs)), missing_input(s.mixed.ops))


@query(L + " select job, dep_on, r is not null hard, coalesce(r, 'none') \"rule\" from he")
def edge_hardness(s):
    return labels(s).edges.select("job", "dep_on", "hard", "rule")


@query(L + " select * from uj")
def job_characteristics(s):
    return labels(s).jobs


@query(L + """, tr as (select job_id, (select polling from lt where lt.template_id = jl.template_id) label, stage = 'serve' and user_id % 5 = 0 truth from jl),
dr as (select * from tr order by md5(job_id || '/1'), job_id limit 25) select count(*) n, count(*) filter (label = truth) n_right, round(count(*) filter (label = truth) / count(*), 6) rate from dr""")  # fmt: skip
def label_audit(s):
    found = labels(s).jobs.select("job_id", F.col("polling").alias("label"))
    truth = s.mixed_jobs.select("job_id", ((F.col("stage") == "serve") & (F.col("user_id") % 5 == 0)).alias("truth"))
    return B.label_audit(found, truth)


@query(L + f" select (select count(*) from uj) n_jobs, (select {sh('recurring')} from uj) recurring_jobs, (select count(*) from he) n_edges, (select {sh('recurring')} from he) recurring_edges")
def obs1_recurrence(s):
    return O.recurrence_shares(labels(s))


@query(L + f", iv as (select distinct b.template_id t from ed join jl a on job = a.job_id join jl b on dep_on = b.job_id join lj on lj.job_id = job where lj.recurring and a.priority > b.priority) select count(*) n_templates, count(t) n_inverted, {sh('t is not null')} inverted_share from (select distinct template_id from jl) left join iv on t = template_id")
def obs2_template_inversion(s):
    return O.template_inversion(s.mixed_edges, s.mixed_jobs, labels(s))


@query(L + f", iv as (select distinct job t from ed join jl a on job = a.job_id join jl b on dep_on = b.job_id where b.priority < a.priority) select count(*) n_jobs, count(t) n_inverted, {sh('t is not null')} inverted_share from jl left join iv on t = job_id")
def obs2_job_inversion(s):
    return O.job_inversion(s.mixed_edges, s.mixed_jobs)


@query(L + f", q as (select queue, avg(priority) a from jl join lj using (job_id) where recurring group by 1) select queue, count(*) n_adhoc, round(any_value(a), 6) mean_recurring, {sh('priority > a')} above_share from jl join lj using (job_id) join q using (queue) where not recurring group by 1")
def obs2_adhoc_priority(s):
    return O.adhoc_priority(s.mixed_jobs, labels(s))


@query(L + f" select count(*) n_recurring, count(*) filter (uncoordinated) n_uncoordinated, {sh('uncoordinated')} uncoordinated_share from uj where recurring")
def obs3_uncoordinated(s):
    return O.uncoordinated(labels(s))


@query(L + f""", x as (select le.*, a.org o1, b.org o2, a.org <> b.org crosses from le join jl a on job = a.job_id join jl b on dep_on = b.job_id),
og as (select o1 org from x where crosses union select o2 from x where crosses), tj as (select job j from x where crosses union select dep_on from x where crosses)
select 'organisations' measure, count(*) n, {sh('org in (select org from og)')} crossing from (select distinct org from jl)
union all select 'edges', count(*), {sh('crosses')} from x
union all select 'template edges', count(*), {sh('c')} from (select bool_or(crosses) c from x where recurring group by job_tmpl, dep_tmpl)
union all select 'jobs', count(*), {sh('job_id in (select j from tj)')} from jl
union all select 'recurring jobs', count(*), {sh('job_id in (select j from tj)')} from lj where recurring
union all select 'reading jobs', count(*), {sh('job_id in (select job from x where crosses)')} from jl""")  # fmt: skip
def obs4_cross_org(s):
    return O.cross_org(s.mixed_edges, s.mixed_jobs, labels(s))


def _members(s, method="star"):
    found = components(s.mixed_edges.select(F.col("job").alias("u"), F.col("dep_on").alias("v")), method=method)
    return s.mixed_jobs.select("job_id").join(found, F.col("job_id") == F.col("node"), "left").select("job_id", F.coalesce("component", "job_id").alias("component"))


#: Least reachable job of each, by keyed recursion over the links in both directions.
COMPONENTS = MIXED_ED + """, lk as (select job u, dep_on v from ed union select dep_on, job from ed),
cc(node, comp) using key (node) as (select job_id, job_id from jl union select lk.v, min(cc.comp) from cc join lk on lk.u = cc.node join recurring.cc r on r.node = lk.v where cc.comp < r.comp group by lk.v),
cz as (select comp, count(*) size from cc group by 1)"""


@query(COMPONENTS + " select node job_id, comp component from cc")
def weak_components(s):
    return _members(s)


@query(COMPONENTS + " select node job_id, comp component from cc")
def weak_components_label(s):
    return _members(s, "label")


@query(COMPONENTS + " select size, count(*) n_components, cast(sum(size) as bigint) n_jobs from cz group by 1")
def component_sizes(s):
    return O.component_sizes(_members(s))


@query(COMPONENTS + " select count(*) n_components, cast(sum(size) as bigint) n_jobs, round(max(size) / sum(size), 6) largest_share, round(coalesce(sum(size) filter (size >= 10), 0) / sum(size), 6) share_in_10 from cz")
def obs5_connectivity(s):
    return O.component_shares(_members(s))


@query(MIXED_ATT + f""", us as (select dep_on job_id, first_read_ts t from ed union all select job_id, dl_ts from att), fu as (select job_id, min(t) t from us group by 1),
z as (select hours, recurring and t is not null and floor(epoch(t - complete_ts)) > hours * 3600 and runtime_s < hours * 3600 ok from jl join lj using (job_id) left join fu using (job_id), (values (1), (3), (6), (12)) v(hours))
select hours, count(*) n_jobs, count(*) filter (ok) n_shiftable, {sh('ok')} shiftable_share from z group by 1""")  # fmt: skip
def obs6_load_shift(s):
    return O.load_shiftable(s.mixed_jobs, s.mixed_edges, attribute_downloads(s.mixed.downloads, s.mixed.ops), labels(s))


@query(MIXED_ED + " select cast(submit_ts as date) \"day\", count(*) n_jobs, cast(sum((select count(*) from ed where job = job_id)) as bigint) n_deps from jl group by 1")
def daily_load(s):
    return O.daily_load(s.mixed_jobs, s.mixed_edges)


UTIL = """, dt as (select queue, submit_ts t, units d from jl union all select queue, complete_ts, -units from jl), st as (select queue, t, sum(d) d from dt group by 1, 2),
ru as (select queue, t, sum(d) over (partition by queue order by t) u from st)"""


@query(MIXED + UTIL + " select queue, date_trunc('hour', t) bucket, cast(max(u) as bigint) peak_units from ru group by 1, 2")
def utilisation_series(s):
    return O.utilisation_series(s.mixed_jobs)


@query(MIXED + UTIL + " select queue, cast(max(u) as bigint) peak_units, (select cast(max(units) as bigint) from jl where jl.queue = ru.queue) widest, (select cast(sum(units * runtime_s) as bigint) from jl where jl.queue = ru.queue) unit_seconds from ru group by 1")
def queue_demand(s):
    return O.queue_demand(s.mixed_jobs)


@query(L + """ select a.template_id, b.template_id input_template_id, count(*) filter (b.priority < a.priority) n_inverted, count(*) filter (he.r is not null and not lt.polling) n_unawaited
from he join jl a on job = a.job_id join jl b on dep_on = b.job_id join lt on lt.template_id = a.template_id where lt.recurring group by 1, 2 having n_inverted > 0 or n_unawaited > 0""")  # fmt: skip
def advisory_report(s):
    return O.advisory_report(s.mixed_edges, s.mixed_jobs, labels(s))
