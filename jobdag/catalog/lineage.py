"""Traces and single-hop edges."""

from jobdag.catalog.base import ATTRIBUTED, MIXED, MIXED_ED, ORDERS, OWNER, PLAIN, PLAIN_ED, edges_sql, query
from jobdag.lineage import edges as E

EDGES = " select job, dep_on, first_read_ts, write_ts, n_files from ed"


@query(PLAIN + " select * from jl")
def trace_jobs(s):
    return s.plain.jobs


@query(PLAIN + " select job_id, kind, file_id, op_ts from op")
def trace_ops(s):
    return s.plain.ops.drop("op_id")


@query(PLAIN + " select * from dl")
def trace_downloads(s):
    return s.plain.downloads


@query(MIXED + " select * from jl")
def trace_jobs_mixed(s):
    return s.mixed.jobs


@query(MIXED + " select job_id, kind, file_id, op_ts from op")
def trace_ops_mixed(s):
    return s.mixed.ops.drop("op_id")


@query(ORDERS + " select job_id, kind, file_id, op_ts from op")
def trace_ops_orders(s):
    return s.orders.ops.drop("op_id")


@query(PLAIN + " select distinct r.job_id job, w.job_id dep_on from op r join op w on r.kind = 'R' and w.kind = 'W' and r.file_id = w.file_id and r.job_id <> w.job_id")
def edges_naive(s):
    return E.edges_naive(s.plain.ops)


@query(PLAIN + " select distinct r.job_id job, w.job_id dep_on from op r join op w on r.kind = 'R' and w.kind = 'W' and r.file_id = w.file_id and r.job_id <> w.job_id and r.op_ts > w.op_ts")
def edges_rule1(s):
    return E.edges_naive(s.plain.ops, after_write=True)


@query(PLAIN + edges_sql(None) + EDGES)
def edges_rule12(s):
    return E.derive_edges(s.plain.ops, T=None)


@query(PLAIN_ED + EDGES)
def edges_single_hop(s):
    return E.derive_edges(s.plain.ops)


@query(PLAIN_ED + EDGES)
def edges_join_rank(s):
    return E.derive_edges(s.plain.ops, strategy="join_rank")


@query(PLAIN_ED + EDGES)
def edges_bucketed(s):
    return E.derive_edges(s.plain.ops, strategy="bucketed")


@query(PLAIN_ED + EDGES)
def edges_broadcast(s):
    return E.derive_edges(s.plain.ops, strategy="broadcast")


@query(MIXED_ED + EDGES)
def edges_mixed(s):
    return E.derive_edges(s.mixed.ops)


@query(OWNER + edges_sql() + EDGES)
def edges_owner(s):
    return E.derive_edges(s.owner.ops)


@query(ORDERS + edges_sql() + EDGES)
def edges_orders(s):
    return E.derive_edges(s.orders.ops)


@query(PLAIN + edges_sql(31) + EDGES)
def edges_31_days(s):
    return E.derive_edges(s.plain.ops, T=31)


@query(PLAIN + edges_sql(10) + EDGES)
def edges_10_days(s):
    return E.derive_edges(s.plain.ops, T=10)


@query(
    PLAIN_ED
    + """, g as (select floor(epoch(first_read_ts - write_ts)) g from ed) select count(*) n_edges,
""" + ", ".join(f"round(quantile_cont(g, {p / 100}), 6) gap_p{p}" for p in (25, 50, 75, 95, 99)) + ", " + ", ".join(f"round(avg(case when g <= {d * 86400} then 1 else 0 end), 6) within_{d}d" for d in (1, 7, 10, 30)) + " from g"
)
def edge_gap_cdf(s):
    return E.edge_gap_cdf(s.edges)


@query(PLAIN_ED + ", b as (select min(submit_ts) a, max(submit_ts) z from jl) select ed.* from ed join jl on job = job_id, b where submit_ts >= a + interval 10 day and submit_ts <= z - interval 10 day")
def edges_fair_slice(s):
    return E.fair_slice(s.jobs, s.edges, 10)


@query(PLAIN_ED + " select job_id, (select count(*) from ed where job = job_id) fan_in, (select count(*) from ed where dep_on = job_id) fan_out from jl")
def fan_in_out(s):
    return E.fan_in_out(s.jobs, s.edges)


@query(
    PLAIN_ED
    + """, f as (select job_id, (select count(*) from ed where job = job_id) i, (select count(*) from ed where dep_on = job_id) o from jl)
select count(*) n_jobs, count(*) filter (i > 0) n_dependent, count(*) filter (o > 0) n_upstream, round(avg(case when i > 0 then 1 else 0 end), 6) dependent_share, max(i) max_fan_in, max(o) max_fan_out from f"""
)
def dependent_share(s):
    return E.dependent_share(s.jobs, s.edges)


@query(PLAIN_ED + ATTRIBUTED + " select * from att")
def downloads_attributed(s):
    return E.attribute_downloads(s.plain.downloads, s.plain.ops)


@query(PLAIN_ED + " select distinct job_id, file_id from rd where not exists (select 1 from m where m.job = rd.job_id and m.file_id = rd.file_id and m.read_ts - m.write_ts <= interval 30 day)")
def missing_input_jobs(s):
    return E.missing_input(s.plain.ops)
