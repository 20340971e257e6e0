"""Closures, components' depth, cascades and values, on the plain trace (template wiring) unless said otherwise."""

from pyspark.sql import functions as F

from jobdag import value as V
from jobdag.catalog.base import ATTRIBUTED, MIXED_ED, ORDERS, OWNER, PLAIN_ED, Study, edges_sql, query
from jobdag.catalog.labels import COMPONENTS, LABELS, _members, labels
from jobdag.graph import closure as C
from jobdag.graph import semiring as R
from jobdag.graph.semiring import broken_laws
from jobdag.storage import cut

OMEGA = 7


def _in_sql(body: str, omega: int | None = OMEGA, weight: str = "1.0 / count(*) over (partition by job)", along: str = "p.w * e.w", head: str = PLAIN_ED, edges: str = "ed") -> str:
    """Enumerate all paths: ew the weighted edges, pa every path, then body."""
    bound = lambda down, up: f"and {down} <= {up} + interval {omega} day" if omega is not None else ""
    times = ", a.submit_ts leaf, b.complete_ts root" if omega is not None else ", null leaf, null root"
    return (
        head
        + f""", ew as (select job, dep_on, cast({weight} as double) w from {edges}),
eb as (select ew.*{times} from ew join jl a on job = a.job_id join jl b on dep_on = b.job_id where true {bound('a.submit_ts', 'b.complete_ts')}),
pa(job, dep_on, w, leaf, hops) as (select job, dep_on, w, leaf, 1 from eb union all select p.job, e.dep_on, {along}, p.leaf, p.hops + 1 from pa p join eb e on p.dep_on = e.job {bound('p.leaf', 'e.root')})"""
        + body
    )


def _pairs(agg: str) -> str:
    return f" select job, dep_on, round({agg}, 6) agg from pa group by 1, 2"


def _six(df, *columns):
    return df.withColumns({c: F.round(c, 6) for c in columns})


def _closed(s: Study, spec, omega=OMEGA, **how):
    return _six(C.closure(s.edges, spec, omega=omega, jobs=s.jobs if omega is not None else None, **how), "agg")


def shares(s: Study):
    """The windowed share closure, made once for a study."""
    if "shares_" not in s.__dict__:
        s.__dict__["shares_"] = cut(C.closure(s.edges, R.share(), omega=OMEGA, jobs=s.jobs))
    return s.__dict__["shares_"]


def local(s: Study):
    if "local_" not in s.__dict__:
        s.__dict__["local_"] = cut(V.local_value(s.attributed, s.jobs))
    return s.__dict__["local_"]


@query(PLAIN_ED + " select job, dep_on, round(1.0 / count(*) over (partition by job), 6) wt from ed")
def edge_weights(s):
    return _six(R.weigh(s.edges.select("job", "dep_on"), R.share()), "wt")


@query(PLAIN_ED + " select job, dep_on, round(1.0 / count(*) over (partition by job), 6) wt from ed")
def edge_weights_lists(s):
    return _six(R.weigh_lists(s.edges, lambda ins: F.transform(ins, lambda _: F.lit(1.0) / F.size(ins))), "wt")


@query(PLAIN_ED + ", ew as (select job, dep_on, 1.0 / count(*) over (partition by job) w from ed) select a.job, b.dep_on, round(sum(a.w * b.w), 6) wt from ew a join ew b on a.dep_on = b.job group by 1, 2")
def two_hop_pairs(s):
    hops = cut(C.start(s.edges, R.share(), None, None))
    return _six(C.extend(hops, hops, R.share()), "wt")


@query(_in_sql(_pairs("sum(w)"), omega=None))
def closure_share(s):
    return _closed(s, R.share(), omega=None)


@query(_in_sql(_pairs("sum(w)")))
def closure_windowed_pushed(s):
    return _closed(s, R.share())


@query(_in_sql(_pairs("sum(w)")))
def closure_windowed(s):
    return _six(C.window_pairs(C.closure(s.edges, R.share()), s.jobs, OMEGA), "agg")


@query(_in_sql(_pairs("sum(w)")))
def closure_linear(s):
    return _closed(s, R.share(), method="linear")


@query(_in_sql(_pairs("sum(w)")))
def closure_recursive_sql(s):
    return _six(C.closure_sql(s.edges, s.jobs, OMEGA), "agg")


@query(_in_sql(_pairs("sum(w)")))
def closure_slabs(s):
    return _six(C.slab_closure(s.edges, s.jobs, R.share(), OMEGA, 12), "agg")


@query(_in_sql(_pairs("max(w)"), weight="1.0"))
def closure_reach(s):
    return _closed(s, R.reach())


@query(_in_sql(_pairs("sum(w)"), weight="1.0"))
def closure_paths(s):
    return _closed(s, R.count())


@query(_in_sql(" select job, dep_on, round(min(w), 6) least, round(max(w), 6) most from pa group by 1, 2", weight="1.0", along="p.w + e.w"))
def closure_hops(s):
    return _closed(s, R.hops_min()).withColumnRenamed("agg", "least").join(_closed(s, R.hops_max()).withColumnRenamed("agg", "most"), ["job", "dep_on"])


@query(_in_sql(_pairs("max(w)"), along="least(p.w, e.w)"))
def closure_bottleneck(s):
    return _closed(s, R.bottleneck())


@query(_in_sql(_pairs("max(w)")))
def closure_likeliest(s):
    return _closed(s, R.likeliest())


@query(_in_sql(" select dep_on job_id, max(priority) lifted, any_value((select priority from jl x where x.job_id = dep_on)) priority from pa join jl on job = jl.job_id group by 1 having max(priority) > any_value((select priority from jl x where x.job_id = dep_on))"))
def priority_lift(s):
    """Upstream jobs to raise, before their consumers arrive, to the highest priority that depends on them."""
    spec = R.priority_lift()
    top = C.downstream(_closed(s, spec), s.jobs.select("job_id", F.col("priority").alias("v")), spec).withColumnRenamed("agg", "lifted")
    return top.join(s.jobs.select("job_id", "priority"), "job_id").filter("lifted > priority").select("job_id", "lifted", "priority")


@query(_in_sql(" select dep_on job_id, round(sum(w * units), 6) agg from (select job, dep_on, sum(w) w from pa group by 1, 2) join jl on job = jl.job_id group by 1"))
def agg_downstream(s):
    return _six(C.downstream(shares(s), s.jobs.select("job_id", F.col("units").cast("double").alias("v")), R.share()), "agg")


@query(_in_sql(" select r rounds, job, dep_on, round(sum(w), 6) agg from pa join (values (0, 1), (1, 2), (2, 4)) v(r, h) on hops <= h group by 1, 2, 3"))
def closure_rounds(s):
    taken = {}
    C.closure(s.edges, R.share(), omega=OMEGA, jobs=s.jobs, max_rounds=2, snapshots=(0, 1, 2), taken=taken)
    parts = [_six(df, "agg").withColumn("rounds", F.lit(r)) for r, df in sorted(taken.items())]
    return parts[0].unionByName(parts[1]).unionByName(parts[2])


#: fold and along of each preset, for the laws over the triples (a, b, c).
_LAWS = {"share": ("{} + {}", "{} * {}"), "reach": ("greatest({}, {})", "least({}, {})"), "count": ("{} + {}", "{} * {}"), "hops_min": ("least({}, {})", "{} + {}"), "hops_max": ("greatest({}, {})", "{} + {}"),
         "bottleneck": ("greatest({}, {})", "least({}, {})"), "likeliest": ("greatest({}, {})", "{} * {}"), "priority_lift": ("greatest({}, {})", "least({}, {})")}


def _law_sql(preset: str) -> str:
    f, g = ((lambda x, y, t=t: "(" + t.format(x, y) + ")") for t in _LAWS[preset])
    pairs = [(f(f("a", "b"), "c"), f("a", f("b", "c"))), (f("a", "b"), f("b", "a")), (g(g("a", "b"), "c"), g("a", g("b", "c"))), (g("a", f("b", "c")), f(g("a", "b"), g("a", "c"))), (g(f("a", "b"), "c"), f(g("a", "c"), g("b", "c")))]
    return f"select '{preset}' preset, count(*) n_triples, " + " + ".join(f"cast(count(*) filter (abs({x} - {y}) > 1e-9) as bigint)" for x, y in pairs) + " n_broken from t"


@query("with t as (select l_quantity a, l_discount b, l_tax c from lineitem) " + " union all ".join(_law_sql(n) for n in R.PRESETS))
def semiring_laws(s):
    """The laws on the quantity, discount and tax of every line item, for every preset"""
    triples = s.table("lineitem").select(F.col("l_quantity").alias("a"), F.col("l_discount").alias("b"), F.col("l_tax").alias("c"))
    n = triples.agg(F.count(F.lit(1)).alias("n_triples"))
    broken = broken_laws(triples, [f() for f in R.PRESETS.values()]).groupBy("preset").agg(F.sum("n_broken").alias("n_broken"))
    return broken.crossJoin(F.broadcast(n)).select("preset", "n_triples", "n_broken")


@query(_in_sql(" select job, dep_on, cast(count(*) as double) agg from pa group by 1, 2", omega=None, weight="1.0", edges="(select dep_on job, job dep_on from ed)"))
def closure_upstream(s):
    return C.closure(C.upstream(s.edges), R.count())


@query(
    "with recursive ed as (select conv_id * 1000 + turn job, conv_id * 1000 + turn - 1 dep_on from (select distinct conv_id, turn from conversations) c where exists (select 1 from conversations d where d.conv_id = c.conv_id and d.turn = c.turn - 1)), pa(job, dep_on) as (select job, dep_on from ed union all select p.job, e.dep_on from pa p join ed e on p.dep_on = e.job) select job, dep_on, 1.0::double agg from pa"
)
def closure_chain(s):
    """Each turn depends on the one before it: every share is 1."""
    key = lambda t: (F.col("conv_id") * 1000 + t).cast("long")
    turns = s.table("conversations").select("conv_id", "turn").distinct()
    links = turns.select(key(F.col("turn")).alias("job"), key(F.col("turn") - 1).alias("dep_on"))
    return C.closure(links.join(turns.select(key(F.col("turn")).alias("dep_on")), "dep_on", "left_semi").select("job", "dep_on"), R.share())


@query(_in_sql(_pairs("sum(w)"), omega=None, weight="1.0", head=ORDERS + edges_sql()))
def closure_orders(s):
    from jobdag.lineage.edges import derive_edges

    return _six(C.closure(cut(derive_edges(s.orders.ops)), R.count()), "agg")


@query(_in_sql(_pairs("max(w)"), weight="1.0", along="p.w + e.w", head=OWNER + edges_sql()))
def closure_owner_hops(s):
    from jobdag.lineage.edges import derive_edges

    return _six(C.closure(cut(derive_edges(s.owner.ops)), R.hops_max(), omega=OMEGA, jobs=cut(s.owner.jobs)), "agg")


@query(
    MIXED_ED + LABELS + """, hx as (select job, dep_on from he where r is not null), pa(job, dep_on) as (select job, dep_on from hx union select p.job, e.dep_on from pa p join hx e on p.dep_on = e.job)
select job_id, cast((select count(*) from pa where dep_on = job_id) as bigint) n_failed_downstream from jl"""
)
def failure_cascade(s):
    return C.failure_cascade(labels(s).edges.filter("hard").select("job", "dep_on"), s.mixed_jobs)


@query(
    COMPONENTS + """, dp(node, d) using key (node) as (select job_id, 0 from jl union select ed.job, max(dp.d) + 1 from dp join ed on ed.dep_on = dp.node join recurring.dp r on r.node = ed.job where dp.d + 1 > r.d group by ed.job),
pl as (select comp, d, max(d) over (partition by comp) top from cc join dp using (node))
select comp component, count(*) size, cast(max(top) as bigint) max_depth, round(avg(coalesce(d / nullif(top, 0), 0)), 6) depth_skew, round(avg(case when d / nullif(top, 0) > 0.5 then 1 else 0 end), 6) lower_half_share from pl group by 1"""
)
def depth_profile(s):
    return C.depth_profile(s.mixed_edges, _members(s))


@query(PLAIN_ED + " select jl.* from jl where complete_ts <= (select max(ts) from events) - interval 7 day")
def valid_jobs(s):
    return V.valid_jobs(s.jobs, OMEGA, _end(s))


def _end(s):
    return s.table("events").agg(F.max("ts").alias("end_ts"))


LOCAL = ATTRIBUTED + ", lv as (select jl.job_id, count(dl_ts) k from jl left join att on att.job_id = jl.job_id and dl_ts <= complete_ts + interval 7 day group by 1)"
VALUES = (
    ", dv as (select dep_on, sum(w * k) d from pa join lv on job = lv.job_id group by 1),"
    " av as (select lv.job_id, k local_value, coalesce(d, 0) downstream_value, k + coalesce(d, 0) aggregate_value from lv left join dv on dep_on = lv.job_id)"
)
ROUNDED = "job_id, local_value, round(downstream_value, 6) downstream_value, round(aggregate_value, 6) aggregate_value"
HEAD = PLAIN_ED + LOCAL


@query(PLAIN_ED + LOCAL + " select job_id, k local_value from lv")
def local_value(s):
    return V.local_value(s.attributed, s.jobs)


@query(_in_sql(VALUES + f" select {ROUNDED} from av where job_id in (select job_id from jl where complete_ts <= (select max(ts) from events) - interval 7 day)", head=HEAD))
def aggregate_value(s):
    """The flagship: what every valid job is worth, with what its outputs make possible within a week."""
    told = V.aggregate_value(C.closure(s.edges, R.share(), omega=OMEGA, jobs=s.jobs), local(s))
    return _six(told.join(V.valid_jobs(s.jobs, OMEGA, _end(s)).select("job_id"), "job_id", "left_semi"), "downstream_value", "aggregate_value")


@query(_in_sql(VALUES + f" select {ROUNDED} from av", omega=None, head=HEAD))
def aggregate_value_unbounded(s):
    return _six(V.aggregate_value(C.closure(s.edges, R.share()), local(s)), "downstream_value", "aggregate_value")


@query(_in_sql(VALUES + f" select {ROUNDED} from av", omega=None, head=HEAD))
def aggregate_value_propagated(s):
    return _six(V.propagate(s.edges, local(s)), "downstream_value", "aggregate_value")


@query(_in_sql(", lv as (select job_id, units * runtime_s k from jl)" + VALUES + f" select {ROUNDED} from av"))
def aggregate_compute(s):
    hours = s.jobs.select("job_id", (F.col("units") * F.col("runtime_s")).alias("local_value"))
    return _six(V.aggregate_value(shares(s), hours), "downstream_value", "aggregate_value")


@query(_in_sql(" select dep_on job_id, count(distinct job) n_downstream from pa group by 1"))
def downstream_jobs(s):
    return _closed(s, R.reach()).groupBy(F.col("dep_on").alias("job_id")).agg(F.count(F.lit(1)).alias("n_downstream"))


@query(PLAIN_ED + """, ew as (select job, dep_on, 1.0 / count(*) over (partition by job) w from ed) select job, 1 hops, round(sum(w), 6) total from ew group by 1
union all select a.job, 2, round(sum(a.w * b.w), 6) from ew a join ew b on a.dep_on = b.job group by 1""")  # fmt: skip
def value_conservation(s):
    return V.value_conservation(s.edges)


CURVE = """, nn as (select job, count(*) n from ed group by 1),
ls as (select lv.job_id, dl_ts t, 1.0::double loss from att join jl lv on lv.job_id = att.job_id where dl_ts <= lv.complete_ts + interval 7 day
 union all select ed.dep_on, jl.submit_ts, aggregate_value / n from ed join nn using (job) join jl on jl.job_id = ed.job join av on av.job_id = ed.job where aggregate_value > 0),
sp as (select job_id, t, sum(loss) loss from ls group by 1, 2)"""


@query(_in_sql(VALUES + CURVE + " select a.job_id, a.t, round(a.loss, 6) loss, round(coalesce((select sum(b.loss) from sp b where b.job_id = a.job_id and b.t > a.t), 0), 6) remaining from sp a", head=HEAD))
def value_decay(s):
    return _six(V.value_curve(s.edges, s.attributed, V.aggregate_value(shares(s), local(s)), s.jobs), "loss", "remaining")


@query(_in_sql(VALUES + CURVE + " select jl.job_id, round(coalesce((select sum(b.loss) from sp b where b.job_id = jl.job_id and b.t > jl.complete_ts + interval 1 hour), 0), 6) \"value\" from jl", head=HEAD))
def value_one_hour_late(s):
    late = s.jobs.select("job_id", (F.col("complete_ts") + F.expr("interval 1 hour")).alias("at_ts"))
    return _six(V.value_at(V.value_curve(s.edges, s.attributed, V.aggregate_value(shares(s), local(s)), s.jobs), late), "value")


@query(_in_sql(""", f as (select sum(w * k) v, hops from pa join lv on job = lv.job_id group by hops), z as (select (select sum(k) from lv) l),
it as (select 0 iteration, 0 hops_covered, l::double v from z union all select r + 1, h, l + coalesce((select sum(v) from f where hops <= h), 0) from z, (values (0, 1), (1, 2), (2, 4), (3, 8)) t(r, h))
select iteration, hops_covered, round(v / (l + (select sum(v) from f)), 6) share_found, round((l + (select sum(v) from f)) / v, 6) hidden_multiple from it, z""", head=HEAD))  # fmt: skip
def value_convergence(s):
    return V.convergence(s.edges, s.jobs, local(s), rounds=(0, 1, 2, 3))


def _converges(omega: int) -> str:
    return f""", f as (select sum(w * k) v, hops from pa join lv on job = lv.job_id group by hops), z as (select (select sum(k) from lv) l),
it as (select 0 iteration, 0 hops_covered, l::double v from z union all select r + 1, h, l + coalesce((select sum(v) from f where hops <= h), 0) from z, (values (0, 1), (1, 2), (2, 4), (3, 8)) t(r, h) where r = 0 or exists (select 1 from pa where hops * 2 >= h))
select iteration, hops_covered, round(v / (l + coalesce((select sum(v) from f), 0)), 6) share_found, round((l + coalesce((select sum(v) from f), 0)) / v, 6) hidden_multiple from it, z"""


@query(_in_sql(_converges(2), omega=2, head=HEAD))
def value_convergence_two_days(s):
    return V.convergence(s.edges, s.jobs, local(s), omega=2, rounds=(0, 1, 2, 3))


def _of_trace(s, trace, T=None):
    """Edges, jobs and local values of another trace"""
    from jobdag.lineage.edges import T_DAYS, attribute_downloads, derive_edges

    jobs = cut(trace.jobs)
    return cut(derive_edges(trace.ops, T=T or T_DAYS)), jobs, cut(V.local_value(attribute_downloads(trace.downloads, trace.ops), jobs))


@query(_in_sql(_converges(OMEGA), head=OWNER + edges_sql() + LOCAL))
def value_convergence_owner(s):
    edges, jobs, worth = _of_trace(s, s.owner)
    return V.convergence(edges, jobs, worth, omega=OMEGA, rounds=(0, 1, 2, 3))


ORDER_DOWNLOADS = """,
dl as (select l_orderkey * 100 + l_linenumber dl_id, 'part/'||l_partkey file_id, l_shipdate dl_ts from lineitem where l_returnflag = 'R')"""


@query(_in_sql(_converges(90), omega=90, head=ORDERS + edges_sql(90) + ORDER_DOWNLOADS + LOCAL))
def value_convergence_orders(s):
    edges, jobs, worth = _of_trace(s, s.orders, 90)
    return V.convergence(edges, jobs, worth, omega=90, rounds=(0, 1, 2, 3))


RANKS = """, rk as (select jl.job_id, queue, round(cume_dist() over (order by round(aggregate_value, 6) desc) , 6) x, queue q, priority, round(aggregate_value, 6) v from jl join av on av.job_id = jl.job_id),
rr as (select job_id, queue, round((select count(*) from rk b where b.v > a.v) / (select count(*) from rk), 6) value_pct, round((select count(*) from rk b where b.queue = a.queue and b.v > a.v) / (select count(*) from rk b where b.queue = a.queue), 6) queue_value_pct,
 round((select count(*) from rk b where b.queue = a.queue and b.priority > a.priority) / (select count(*) from rk b where b.queue = a.queue), 6) queue_priority_pct from rk a)"""


@query(_in_sql(VALUES + RANKS + " select * from rr", head=HEAD))
def value_ranks(s):
    return V.rank_compare(V.aggregate_value(shares(s), local(s)), s.jobs)


def _vetted(s):
    """(template_id): templates whose number falls on a document with a good label, a stand-in for a hand-made list"""
    names = s.jobs.select("template_id").distinct().withColumn("n", F.lit(1))
    n_docs = s.table("documents").agg(F.count(F.lit(1)).alias("n_docs"))
    good = s.table("labels").filter("quality = 1 and toxic = 0").select("doc_id")
    return V.before_each(names, "template_id", "n").crossJoin(F.broadcast(n_docs)).withColumn("doc_id", F.col("before") % F.col("n_docs")).join(good, "doc_id", "left_semi").select("template_id")


@query(_in_sql(VALUES + RANKS + """, tm as (select template_id, dense_rank() over (order by template_id) - 1 r from (select distinct template_id from jl)),
vt as (select doc_id from labels where quality = 1 and toxic = 0), cu as (select job_id from jl join tm using (template_id) where r % (select count(*) from documents) in (select doc_id from vt))
select job_id in (select job_id from cu) vetted, count(*) n_jobs, round(quantile_cont(value_pct, 0.5), 6) median_value_pct, round(avg(queue_value_pct - queue_priority_pct), 6) mean_gap from rr group by 1""", head=HEAD))  # fmt: skip
def curated_ranks(s):
    """Jobs of templates on the vetted list against all others: where value and priority rank them."""
    listed = _vetted(s).withColumn("v", F.lit(True))
    ranks = V.rank_compare(V.aggregate_value(shares(s), local(s)), s.jobs).join(s.jobs.select("job_id", "template_id"), "job_id").join(listed, "template_id", "left")
    return ranks.groupBy(F.coalesce("v", F.lit(False)).alias("vetted")).agg(
        F.count(F.lit(1)).alias("n_jobs"), F.round(F.percentile("value_pct", F.lit(0.5)), 6).alias("median_value_pct"), F.round(F.avg(F.col("queue_value_pct") - F.col("queue_priority_pct")), 6).alias("mean_gap")
    )


@query(_in_sql(VALUES + RANKS + """, tm as (select template_id, row_number() over (order by template_id) - 1 r from (select distinct template_id from jl)),
vt as (select doc_id from labels where quality = 1 and toxic = 0), cu as (select job_id, template_id from jl join tm using (template_id) where r % (select count(*) from documents) in (select doc_id from vt))
select template_id, count(*) n_jobs, round(avg(case when value_pct <= 0.04 then 1 else 0 end), 6) in_top_4, round(avg(case when value_pct <= 0.11 then 1 else 0 end), 6) in_top_11, round(max(value_pct), 6) worst_pct, round(avg(case when abs(queue_value_pct - queue_priority_pct) <= 0.05 then 1 else 0 end), 6) within_5,
round(avg(queue_priority_pct - queue_value_pct), 6) mean_lift, round(quantile_cont(queue_priority_pct, 0.5), 6) priority_pct from rr join cu using (job_id) group by 1""", head=HEAD))  # fmt: skip
def curated_check(s):
    """Each vetted template: its jobs among the top 4 and 11 % by value, and how far value ranks are from priority ranks"""
    return V.curated_check(V.rank_compare(V.aggregate_value(shares(s), local(s)), s.jobs), s.jobs, _vetted(s))


TOTALS = ", tv as (select template_id, round(sum(aggregate_value), 6) v from av join jl using (job_id) group by 1)"


def _totals(s):
    return V.aggregate_value(shares(s), local(s)).join(s.jobs.select("job_id", "template_id"), "job_id").groupBy("template_id").agg(F.round(F.sum("aggregate_value"), 6).alias("v"))


@query(_in_sql(VALUES + TOTALS + " select * from tv", head=HEAD))
def value_distribution(s):
    return _totals(s)


@query(_in_sql(VALUES + TOTALS + ", z as (select ln(v) y, ln(row_number() over (order by v desc)) x from tv where v > 0) select count(*) n, round(regr_slope(y, x), 6) slope, round(regr_intercept(y, x), 6) intercept, round(regr_r2(y, x), 6) r2 from z", head=HEAD))
def zipf_fit(s):
    return V.zipf_fit(_totals(s))


def _ranked(values: str) -> str:
    return f", z as (select ln(v) y, ln(row_number() over (order by v desc)) x from ({values}) where v > 0) select count(*) n, round(regr_slope(y, x), 6) slope, round(regr_intercept(y, x), 6) intercept, round(regr_r2(y, x), 6) r2 from z"


@query(_in_sql(_ranked("select k::double v from lv"), head=HEAD))
def zipf_fit_local(s):
    """Value of single jobs, their own downloads only"""
    return V.zipf_fit(local(s).select(F.col("local_value").cast("double").alias("v")))


@query(_in_sql(VALUES + _ranked("select round(aggregate_value, 6) v from av"), head=HEAD))
def zipf_fit_aggregate(s):
    return V.zipf_fit(V.aggregate_value(shares(s), local(s)).select(F.round("aggregate_value", 6).alias("v")))


@query(_in_sql(VALUES + """, b as (select 'local' kind, k::double v from lv union all select 'aggregate', round(aggregate_value, 6) from av), c as (select kind, case when v > 0 then floor(log2(v)) else -99 end bin, count(*) n, sum(v) total from b group by 1, 2)
select kind, cast(bin as int) bin, n, round(total, 6) total from c""", head=HEAD))  # fmt: skip
def job_value_distribution(s):
    """Jobs, and their value, by powers of two of local and of aggregate value"""
    told = V.aggregate_value(shares(s), local(s))
    kinds = told.select(F.lit("local").alias("kind"), F.col("local_value").cast("double").alias("v")).unionByName(told.select(F.lit("aggregate").alias("kind"), F.round("aggregate_value", 6).alias("v")))
    power = F.when(F.col("v") > 0, F.floor(F.log2("v"))).otherwise(-99).cast("int")
    return kinds.groupBy("kind", power.alias("bin")).agg(F.count(F.lit(1)).alias("n"), F.round(F.sum("v"), 6).alias("total"))


@query(_in_sql(VALUES + CURVE.replace("select ed.dep_on, jl.submit_ts, aggregate_value / n", "select ed.dep_on, case when a.polls then up.complete_ts + interval 7 day else jl.submit_ts end, aggregate_value / n").replace("join av on av.job_id = ed.job where", "join av on av.job_id = ed.job join (select job_id, priority <= 1 polls from jl) a on a.job_id = ed.job join jl up on up.job_id = ed.dep_on where") + " select a.job_id, a.t, round(a.loss, 6) loss, round(coalesce((select sum(b.loss) from sp b where b.job_id = a.job_id and b.t > a.t), 0), 6) remaining from sp a", head=HEAD))
def value_decay_patient(s):
    """As value_decay, where dependents of the lowest priority wait for their inputs: their part stays for the week"""
    waits = s.edges.select("job", "dep_on").join(s.jobs.filter("priority <= 1").select(F.col("job_id").alias("job")), "job", "left_semi")
    return _six(V.value_curve(s.edges, s.attributed, V.aggregate_value(shares(s), local(s)), s.jobs, waits=waits), "loss", "remaining")


@query(_in_sql(VALUES + """, oc as (select job_id, units * runtime_s / 3600.0 own from jl), dc as (select dep_on, sum(w * own) d from pa join oc on job = oc.job_id group by 1)
select av.job_id, round(aggregate_value, 6) "value", round(own + coalesce(d, 0), 6) compute, round(aggregate_value / (own + coalesce(d, 0)), 6) efficiency from av join oc on oc.job_id = av.job_id left join dc on dep_on = av.job_id""", head=HEAD))  # fmt: skip
def value_efficiency(s):
    return _six(V.efficiency(V.aggregate_value(shares(s), local(s)), s.jobs, shares(s)), "value", "compute", "efficiency")
