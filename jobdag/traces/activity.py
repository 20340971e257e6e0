"""The activity trace: events as jobs of three stages that read each other's files, and as downloads.

``wiring='owner'`` drops the class from file names, which deepens the graph; ``overlay='mixed'`` gives three groups of
templates deterministic behaviour: on the clock, polling, and with varying numbers of inputs.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from jobdag.io.sources import read_table
from jobdag.traces import Trace

SPAN_S = 30 * 86400
ORIGIN = "2024-01-01"
# The event types that stand for stages, and the segments that stand for priorities.
STAGES = {"signup": "ingest", "error": "clean", "purchase": "serve"}
PRIORITIES = {"AUTOMOBILE": 5, "BUILDING": 4, "FURNITURE": 3, "HOUSEHOLD": 2, "MACHINERY": 1}


def _events(spark: SparkSession, sf_dir: str) -> DataFrame:
    ev = read_table(spark, sf_dir, "events")
    return ev.select("event_id", "ts", F.col("user_id").alias("u"), "event_type", "value", F.get_json_object("props", "$.k").cast("int").alias("k"))


def _plus(ts, seconds):
    return ts + F.make_dt_interval(secs=seconds.cast("decimal(18,6)"))


def job_log(spark: SparkSession, sf_dir: str, overlay: str | None = None) -> DataFrame:
    """The job log, with the helper columns c (class) and k; ``only`` marks a polling job's one input."""
    pairs = lambda d: F.create_map(*[F.lit(x) for kv in d.items() for x in kv])
    owners = read_table(spark, sf_dir, "customer").join(
        F.broadcast(read_table(spark, sf_dir, "nation")), F.col("c_nationkey") == F.col("n_nationkey")
    ).select(F.col("c_custkey").alias("u"), F.col("c_nationkey").alias("org"), F.col("n_regionkey").alias("queue"), pairs(PRIORITIES)[F.col("c_mktsegment")].alias("priority"))
    ev = _events(spark, sf_dir).filter(F.col("event_type").isin(*STAGES))
    runtime = (60 + 60 * F.floor("value")).cast("long")
    jobs = ev.select(
        F.col("event_id").alias("job_id"), "u", pairs(STAGES)[F.col("event_type")].alias("stage"), "k", (F.col("k") % 3).alias("c"),
        F.col("ts").alias("submit_ts"), runtime.alias("runtime_s"), (1 + F.col("k") % 8).cast("int").alias("units"),
    ).withColumn("template_id", F.concat_ws("/", "u", "stage", "c"))
    if overlay == "mixed":
        jobs = _mixed(jobs)
    elif overlay:
        raise ValueError(f"unknown overlay {overlay}")
    jobs = jobs.withColumn("complete_ts", _plus(F.col("submit_ts"), F.col("runtime_s"))).join(owners, "u")
    return jobs.select("job_id", "template_id", F.col("u").alias("user_id"), "org", "queue", "priority", "stage", "submit_ts", "complete_ts", "runtime_s", "units", "c", "k")


def _mixed(jobs: DataFrame) -> DataFrame:
    mine = Window.partitionBy("template_id")
    rn = F.row_number().over(mine.orderBy("submit_ts", "job_id"))
    n = F.count(F.lit(1)).over(mine)
    clocked = (F.col("stage") == "ingest") & (F.col("u") % 5 == 1)
    tick = _plus(F.lit(ORIGIN).cast("timestamp_ntz"), rn * F.floor(F.lit(SPAN_S) / (n + 1)))
    jobs = jobs.withColumn("submit_ts", F.when(clocked, tick).otherwise(F.col("submit_ts")))
    polls = (F.col("stage") == "serve") & (F.col("u") % 5 == 0)
    # The first completion of clean/u/c at or after the event: the next row of the merged sequence that is one.
    done = _plus(F.col("submit_ts"), F.col("runtime_s"))
    seen = jobs.withColumn("at", F.when(F.col("stage") == "clean", done).otherwise(F.col("submit_ts"))).withColumn("of", F.when(F.col("stage") == "clean", 1).otherwise(0))
    ahead = Window.partitionBy("u", "c").orderBy("at", "of").rowsBetween(0, Window.unboundedFollowing)
    first = F.first(F.when(F.col("of") == 1, F.col("at")), ignorenulls=True).over(ahead)
    relevant = F.col("stage").isin("clean", "serve")
    polled = seen.filter(relevant).withColumn("first", first).filter(polls).filter(F.col("first").isNotNull())
    polled = polled.withColumn("submit_ts", _plus(F.col("first"), F.lit(300)))
    return jobs.filter(~polls).unionByName(polled.select(*jobs.columns))


def op_log(jobs: DataFrame, users: DataFrame, wiring: str = "template", overlay: str | None = None) -> DataFrame:
    """All reads and writes of a job from one pass over the job log."""
    tail = F.lit("") if wiring == "owner" else F.concat(F.lit("/"), F.col("c"))
    u, stage, k = F.col("user_id"), F.col("stage"), F.col("k")
    name = lambda kind, who: F.concat(F.lit(f"{kind}/"), who.cast("string"), tail)
    dated = (u % 5 == 2) if overlay == "mixed" else F.lit(False)
    lone = (u % 5 == 0) if overlay == "mixed" else F.lit(False)
    day = lambda ts: F.date_format(ts, "yyyyMMdd")
    nobody = F.array().cast("array<string>")
    back = F.transform(F.sequence(F.lit(0), F.lit(6)), lambda i: F.concat(name("raw", u), F.lit("/"), F.date_format(F.date_sub(F.to_date("submit_ts"), i.cast("int")), "yyyyMMdd")))
    reads = (
        F.when(stage == "clean", F.when(dated, back).otherwise(F.array(name("raw", u))))
        .when(stage == "serve", F.when(lone, F.array(name("clean", u))).otherwise(F.array(name("clean", u), name("clean", (u + 1) % F.col("n_users")))))
        .otherwise(F.array(name("serve", F.floor(u / 2))))
    )
    polling = lone & (stage == "serve")
    reads = F.concat(reads, F.when((k % 10 == 1) & ~polling, F.array(F.concat(F.lit("tmp/"), (k - 1).cast("string")))).otherwise(nobody))
    out = F.when(stage == "ingest", F.when(dated, F.concat(name("raw", u), F.lit("/"), day(F.col("complete_ts")))).otherwise(name("raw", u))).otherwise(name("clean", u))
    out = F.when(stage == "serve", name("serve", u)).otherwise(out)
    writes = F.concat(F.array(out), F.when(k % 10 == 0, F.array(F.concat(F.lit("tmp/"), k.cast("string")))).otherwise(nobody))
    op = lambda kind, ts: lambda f: F.struct(F.lit(kind).alias("kind"), f.alias("file_id"), F.col(ts).alias("op_ts"))
    both = F.concat(F.transform(reads, op("R", "submit_ts")), F.transform(writes, op("W", "complete_ts")))
    return (
        jobs.crossJoin(F.broadcast(users))
        .select("job_id", F.posexplode(both).alias("i", "op"))
        .select((F.col("job_id") * 16 + F.col("i")).alias("op_id"), "job_id", "op.kind", "op.file_id", "op.op_ts")
    )


def load(spark: SparkSession, sf_dir: str, wiring: str = "template", overlay: str | None = None) -> Trace:
    jobs = job_log(spark, sf_dir, overlay)
    ev = _events(spark, sf_dir)
    users = ev.agg((F.max("u") + 1).alias("n_users"))  # one row
    tail = F.lit("") if wiring == "owner" else F.concat(F.lit("/"), F.col("k") % 3)
    kind = F.when(F.col("event_type") == "view", "serve/").otherwise("clean/")
    downloads = ev.filter(F.col("event_type").isin("view", "click")).select(
        F.col("event_id").alias("dl_id"), F.col("u").alias("user_id"), F.concat(kind, F.col("u") % (F.col("k") + 1), tail).alias("file_id"), F.col("ts").alias("dl_ts")
    )
    return Trace(jobs.drop("c", "k"), op_log(jobs, users, wiring, overlay), downloads)


def oracle(wiring: str = "template", overlay: str | None = None) -> str:
    """CTEs jl, op and dl for DuckDB."""
    tail = "" if wiring == "owner" else "||'/'||c"
    mixed = overlay == "mixed"
    raw_jobs = f"""
ev as (select event_id, ts, user_id u, event_type, value, cast(json_extract_string(props, '$.k') as int) k from events),
j0 as (select event_id job_id, u, case event_type when 'signup' then 'ingest' when 'error' then 'clean' else 'serve' end stage, k, k % 3 c, ts submit_ts,
  cast(60 + 60 * floor(value) as bigint) runtime_s, cast(1 + k % 8 as int) units from ev where event_type in ('signup', 'error', 'purchase')),
j1 as (select *, u || '/' || stage || '/' || c template_id from j0),
j2 as (select job_id, u, stage, k, c, runtime_s, units, template_id, {"case when stage = 'ingest' and u % 5 = 1 then timestamp '2024-01-01' + to_seconds(row_number() over (partition by template_id order by submit_ts, job_id) * (2592000 // (count(*) over (partition by template_id) + 1))) else submit_ts end" if mixed else "submit_ts"} submit_ts from j1),
j3 as ({"select job_id, u, stage, k, c, runtime_s, units, template_id, submit_ts from j2 where not (stage = 'serve' and u % 5 = 0) union all select s.job_id, s.u, s.stage, s.k, s.c, s.runtime_s, s.units, s.template_id, min(d.submit_ts + to_seconds(d.runtime_s)) + interval 5 minute from j2 s join j2 d on d.stage = 'clean' and d.u = s.u and d.c = s.c and d.submit_ts + to_seconds(d.runtime_s) >= s.submit_ts where s.stage = 'serve' and s.u % 5 = 0 group by all" if mixed else "select * from j2"}),
jx as (select j3.*, submit_ts + to_seconds(runtime_s) complete_ts, c_nationkey org, n_regionkey queue,
  case c_mktsegment when 'AUTOMOBILE' then 5 when 'BUILDING' then 4 when 'FURNITURE' then 3 when 'HOUSEHOLD' then 2 when 'MACHINERY' then 1 end priority
  from j3 join customer on u = c_custkey join nation on c_nationkey = n_nationkey),
jl as (select job_id, template_id, u user_id, org, queue, priority, stage, submit_ts, complete_ts, runtime_s, units from jx),
nu as (select max(u) + 1 n from ev)"""
    dated, lone = ("u % 5 = 2", "u % 5 = 0") if mixed else ("false", "false")
    ops = f""",
op as (
  select job_id, 'R' kind, 'raw/'||u{tail} file_id, submit_ts op_ts from jx where stage = 'clean' and not ({dated})
  union all select job_id, 'R', 'raw/'||u{tail}||'/'||strftime(submit_ts - to_days(cast(i as int)), '%Y%m%d'), submit_ts from jx, range(7) r(i) where stage = 'clean' and {dated}
  union all select job_id, 'R', 'clean/'||u{tail}, submit_ts from jx where stage = 'serve'
  union all select job_id, 'R', 'clean/'||((u + 1) % n){tail}, submit_ts from jx, nu where stage = 'serve' and not ({lone})
  union all select job_id, 'R', 'serve/'||(u // 2){tail}, submit_ts from jx where stage = 'ingest'
  union all select job_id, 'R', 'tmp/'||(k - 1), submit_ts from jx where k % 10 = 1 and not (stage = 'serve' and {lone})
  union all select job_id, 'W', case stage when 'ingest' then 'raw/' when 'clean' then 'clean/' else 'serve/' end||u{tail}||case when stage = 'ingest' and {dated} then '/'||strftime(complete_ts, '%Y%m%d') else '' end, complete_ts from jx
  union all select job_id, 'W', 'tmp/'||k, complete_ts from jx where k % 10 = 0),
dl as (select event_id dl_id, u user_id, case event_type when 'view' then 'serve/' else 'clean/' end||(u % (k + 1)){tail.replace("c", "(k % 3)")} file_id, ts dl_ts from ev where event_type in ('view', 'click'))"""
    return raw_jobs + ops
