"""Streams over the events, each processed once to its end; the twins are batch results."""

import uuid

from pyspark.sql import functions as F

from jobdag import predict as P
from jobdag import store
from jobdag import streaming as T
from jobdag.catalog.base import PLAIN_ED, query
from jobdag.catalog.graph import HEAD, _in_sql
from jobdag.catalog.labels import L, labels
from jobdag.catalog.predict import EFF, history
from jobdag.storage import cut, scratch
from jobdag.traces import activity


def _once(df, mode="append"):
    return T.run_once(df, f"jobdag_{uuid.uuid4().hex}", mode)


def _naive(*columns):
    return [F.col(c).cast("timestamp_ntz").alias(c) for c in columns]


@query("select event_type, date_trunc('day', ts)::timestamp \"start\", date_trunc('day', ts)::timestamp + interval 1 day \"end\", count(*) n from events where event_type in ('view', 'click') group by 1, 2")
def stream_daily_counts(s):
    return _once(T.counts(T.events_stream(s.spark, s.sf_dir)), "complete").select("event_type", *_naive("start", "end"), "n")


@query("with b as (select event_type, date_trunc('hour', ts)::timestamp h from events where event_type in ('view', 'click')) select event_type, h - to_hours(cast(i as int)) \"start\", h - to_hours(cast(i as int)) + interval 6 hour \"end\", count(*) n from b, range(6) r(i) group by 1, 2, 3")
def stream_sliding_counts(s):
    return _once(T.counts(T.events_stream(s.spark, s.sf_dir), "sliding"), "complete").select("event_type", *_naive("start", "end"), "n")


@query(
    """with e as (select user_id, ts, case when ts - lag(ts) over (partition by user_id order by ts) < interval 30 minute then 0 else 1 end f from events where event_type in ('view', 'click')),
g as (select user_id, ts, sum(f) over (partition by user_id order by ts) s from e) select user_id, min(ts) "start", max(ts) + interval 30 minute "end", count(*) n from g group by user_id, s"""
)
def stream_sessions(s):
    return _once(T.counts(T.events_stream(s.spark, s.sf_dir), "session"), "complete").select("user_id", *_naive("start", "end"), "n")


@query("select event_id, user_id from events")
def stream_replays(s):
    """Every row twice in the stream, once in the result"""
    ev = T.events_stream(s.spark, s.sf_dir)
    return _once(T.distinct_rows(ev.withColumn("copy", F.explode(F.array(F.lit(1), F.lit(2)))), ["event_id"])).select("event_id", "user_id")


def _ops(s):
    """The activity trace's file operations as a stream: job_id, kind, file_id, op_ts (zoned), op_us"""
    ev = T.events_stream(s.spark, s.sf_dir).withColumn("ts", F.col("ts").cast("timestamp_ntz"))
    k = F.get_json_object("props", "$.k").cast("int")
    stages = F.create_map(*[F.lit(x) for kv in activity.STAGES.items() for x in kv])
    runtime = (60 + 60 * F.floor("value")).cast("long")
    jobs = ev.filter(F.col("event_type").isin(*activity.STAGES)).select(
        F.col("event_id").alias("job_id"), "user_id", stages[F.col("event_type")].alias("stage"), k.alias("k"), (k % 3).alias("c"), F.col("ts").alias("submit_ts"), (F.col("ts") + F.make_dt_interval(secs=runtime.cast("decimal(18,6)"))).alias("complete_ts")
    )
    users = s.table("events").agg((F.max("user_id") + 1).alias("n_users"))
    zoned = F.col("op_ts").cast("timestamp")
    return activity.op_log(jobs, users).select("job_id", "kind", "file_id", zoned.alias("op_ts"), F.unix_micros(zoned).alias("op_us"))


@query(PLAIN_ED + " select job, dep_on, min(epoch_us(first_read_ts)) first_us from ed group by 1, 2")
def stream_online_edges(s):
    return _once(T.online_edges(_ops(s))).groupBy("job", "dep_on").agg(F.min("read_us").alias("first_us"))


@query(PLAIN_ED + " select rd.job_id job, w.job_id dep_on, epoch_us(rd.op_ts) read_us, epoch_us(w.op_ts) write_us from rd join (select * from op where kind = 'W') w on rd.file_id = w.file_id and w.op_ts < rd.op_ts and w.op_ts >= rd.op_ts - interval 2 day where rd.job_id <> w.job_id")
def stream_interval_join(s):
    """Every read with every write of its file in the two days before"""
    reads = _ops(s).filter("kind = 'R'").select(F.col("job_id").alias("job"), "file_id", F.col("op_ts").alias("read_ts"))
    writes = _ops(s).filter("kind = 'W'").select(F.col("job_id").alias("dep_on"), F.col("file_id").alias("w_file"), F.col("op_ts").alias("write_ts"))
    return _once(T.interval_edges(reads, writes, "2 days")).select("job", "dep_on", F.unix_micros("read_ts").alias("read_us"), F.unix_micros("write_ts").alias("write_us"))


@query(L + " select * from pt")
def stream_polling(s):
    """Templates whose every run arrives soon after its last input: those of ``polling_templates``, from arrivals as they come"""
    from jobdag.lineage.edges import missing_input

    ev = T.events_stream(s.spark, s.sf_dir).select(F.col("event_id").alias("job_id"))
    jobs = s.mixed_jobs
    arrivals = ev.join(jobs.select("job_id", "template_id", F.col("submit_ts").alias("ts")), "job_id")
    up = s.mixed_edges.join(jobs.select(F.col("job_id").alias("dep_on"), "complete_ts"), "dep_on").groupBy(F.col("job").alias("job_id")).agg(F.max("complete_ts").alias("up_ts"))
    latest = up.join(missing_input(s.mixed.ops).select("job_id"), "job_id", "left_anti")
    candidates = labels(s).templates.filter("recurring and not periodic").select("template_id")
    found = _once(T.prompt_templates(arrivals, cut(latest)), "complete").filter("runs = prompt")
    return found.select("template_id").join(candidates, "template_id", "left_semi")


@query(_in_sql(EFF + " select jl.job_id, round(coalesce(m1.e, 0.0), 6) score from jl left join m1 using (template_id)", head=HEAD))
def stream_scored_arrivals(s):
    """Arriving jobs with the efficiency that was published for their template"""
    path = scratch(s.spark, "profiles")
    store.publish({"efficiency": P.fit_efficiency(history(s).filter(P.inside((0, 14))))}, path, "2024-01-14")
    model = store.lookup(s.spark, path, "efficiency")
    arrivals = T.events_stream(s.spark, s.sf_dir).select(F.col("event_id").alias("job_id")).join(s.jobs.select("job_id", "template_id"), "job_id")
    return _once(T.scored_arrivals(arrivals, model)).select("job_id", "score")
