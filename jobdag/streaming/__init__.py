"""The same derivations on streams: online edges from per-file state, interval joins, windowed counts, replays, scoring."""

from __future__ import annotations

import datetime as dt
from collections.abc import Callable, Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupStateTimeout

from jobdag.storage import exists, scratch


def events_stream(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The events as a stream of their one file or folder; watermarks need a zoned timestamp, so ts is cast (UTC)."""
    schema = spark.read.parquet(f"{sf_dir}/events.parquet").schema
    return spark.readStream.schema(schema).option("pathGlobFilter", "*events*").parquet(sf_dir).withColumn("ts", F.col("ts").cast("timestamp"))


def run_once(stream: DataFrame, name: str, mode: str = "append", checkpoint: str | None = None) -> DataFrame:
    """Process what is there now into a table in the shared folder and return it; nothing of it passes through the driver.

    ``append``: a file sink; ``complete``: each batch writes the whole result anew, and the last one stands.
    """
    spark, out = stream.sparkSession, scratch(stream.sparkSession, name)
    writer = stream.writeStream.queryName(name).outputMode(mode).trigger(availableNow=True).option("checkpointLocation", checkpoint or scratch(spark, f"{name}-checkpoint"))
    if mode == "append":
        writer = writer.format("parquet").option("path", out)
    else:
        writer = writer.foreachBatch(lambda rows, _: rows.write.mode("overwrite").parquet(out))
    writer.start().awaitTermination()
    # Without a batch there are no files; the schema then stands by itself.
    return spark.read.schema(stream.schema).parquet(out) if exists(spark, out) else spark.createDataFrame([], stream.schema)


def counts(stream: DataFrame, kind: str = "tumbling", late: str = "1 hour") -> DataFrame:
    """Downloads (views and clicks) by day, by sliding quarter day, or by session of a user"""
    used = stream.filter("event_type in ('view', 'click')").withWatermark("ts", late)
    if kind == "session":
        return used.groupBy(F.session_window("ts", "30 minutes").alias("w"), "user_id").agg(F.count(F.lit(1)).alias("n")).select("user_id", "w.start", "w.end", "n")
    w = F.window("ts", "1 day") if kind == "tumbling" else F.window("ts", "6 hours", "1 hour")
    return used.groupBy(w.alias("w"), "event_type").agg(F.count(F.lit(1)).alias("n")).select("event_type", "w.start", "w.end", "n")


def distinct_rows(stream: DataFrame, keys: list[str], late: str = "1 hour") -> DataFrame:
    """Without replayed log rows, as far back as the watermark"""
    return stream.withWatermark("ts", late).dropDuplicatesWithinWatermark(keys)


def interval_edges(reads: DataFrame, writes: DataFrame, T: str = "30 days", late: str = "1 hour") -> DataFrame:
    """Every pair of a read and a write of its file within T before: the stream-stream join (no last-writer rule).

    reads (job, file_id, read_ts), writes (dep_on, w_file, write_ts), zoned timestamps
    """
    slot = F.lit(_micros(T) // 2)  # a read meets the writes of three slots, not all of its file's
    first, last = (F.floor(F.unix_micros(F.col("read_ts") - x) / slot) for x in (F.expr(f"interval {T}"), F.expr("interval 0 day")))
    r = reads.withWatermark("read_ts", late).withColumn("r_slot", F.explode(F.sequence(first, last)))
    w = writes.withWatermark("write_ts", late).withColumn("w_slot", F.floor(F.unix_micros("write_ts") / slot))
    on = (F.col("file_id") == F.col("w_file")) & (F.col("r_slot") == F.col("w_slot")) & (F.col("write_ts") < F.col("read_ts")) & (F.col("write_ts") >= F.col("read_ts") - F.expr(f"interval {T}"))
    return r.join(w, on).filter("job <> dep_on").select("job", "dep_on", "read_ts", "write_ts")


def _micros(interval: str) -> int:
    return round(pd.Timedelta(interval) / pd.Timedelta(microseconds=1))


def online_edges(ops: DataFrame, T_days: float = 30, late: str = "0 seconds", buckets: int = 1024) -> DataFrame:
    """(job, dep_on, read_us, write_us) of each read, from the state of its file.

    ops (job_id, kind, file_id, op_ts, op_us): a zoned timestamp and the same in microseconds. Rows may come in any order
    that the watermark allows. A read waits in the state until the watermark reaches it, so that no earlier write can
    still come; writes go T days before the oldest read that may. Files are kept in ``buckets`` groups of state, each
    followed in one pass, as a call for every file costs more than its few rows; a group with nothing left goes altogether.
    """
    limit = int(T_days * 86_400_000_000)

    def follow(key, frames: Iterator[pd.DataFrame], state) -> Iterator[pd.DataFrame]:
        kept = list(state.get) if state.exists else [[], [], [], []]
        seen = [pd.DataFrame({"kind": kept[0], "file_id": kept[1], "op_us": kept[2], "job_id": kept[3]})]
        if not state.hasTimedOut:
            seen += [rows[["kind", "file_id", "op_us", "job_id"]] for rows in frames]
        rows = pd.concat([x for x in seen if len(x)] or seen[:1]).astype({"op_us": "int64", "job_id": "int64"})
        rows = rows.sort_values(["op_us", "job_id"])
        is_write = rows["kind"] == "W"
        writes = rows[is_write]
        now = state.getCurrentWatermarkMs()
        ready = rows[~is_write & (rows["op_us"] <= now * 1000)]
        made = writes[["file_id", "op_us", "job_id"]].rename(columns={"op_us": "write_us", "job_id": "dep_on"})
        # Of writes at one instant the last in order stands, the largest job.
        found = pd.merge_asof(ready, made, left_on="op_us", right_on="write_us", by="file_id", allow_exact_matches=False) if len(ready) and len(made) else ready.assign(write_us=None, dep_on=None)
        found = found[found["dep_on"].notna() & (found["op_us"] - found["write_us"] <= limit) & (found["dep_on"] != found["job_id"])]
        rest = rows[(~is_write & (rows["op_us"] > now * 1000)) | (is_write & (rows["op_us"] >= now * 1000 - limit))]
        if len(rest):
            state.update((rest["kind"].tolist(), rest["file_id"].tolist(), rest["op_us"].tolist(), rest["job_id"].tolist()))
            pending = rest.loc[rest["kind"] == "R", "op_us"]
            wake = -(-int(pending.iloc[0]) // 1000) if len(pending) else (int(rest["op_us"].iloc[-1]) + limit) // 1000 + 1
            state.setTimeoutTimestamp(max(wake, now + 1))
        elif state.exists:
            state.remove()
        yield found.rename(columns={"job_id": "job", "op_us": "read_us"})[["job", "dep_on", "read_us", "write_us"]].astype("int64")

    kept = "kind array<string>, file_id array<string>, op_us array<long>, job_id array<long>"
    grouped = ops.withColumn("bucket", F.pmod(F.xxhash64("file_id"), F.lit(buckets))).withWatermark("op_ts", late).groupBy("bucket")
    return grouped.applyInPandasWithState(follow, "job long, dep_on long, read_us long, write_us long", kept, "append", GroupStateTimeout.EventTimeTimeout)


def prompt_templates(arrivals: DataFrame, latest: DataFrame, slack: str = "15 minutes") -> DataFrame:
    """(template_id, runs, prompt): of the runs that arrived, those at most ``slack`` after their latest input was complete.

    arrivals (job_id, template_id, ts), a stream; latest (job_id, up_ts): the completion of each job's last input, for
    jobs that lacked none. A template whose runs are all prompt waits for its inputs.
    """
    known = arrivals.join(latest.withColumnRenamed("job_id", "of_job"), F.col("job_id") == F.col("of_job"), "left")
    on_time = (F.col("ts") >= F.col("up_ts")) & (F.col("ts") <= F.col("up_ts") + F.expr(f"interval {slack}") + F.expr("interval 999999 microseconds"))
    return known.groupBy("template_id").agg(F.count(F.lit(1)).alias("runs"), F.sum(F.coalesce(on_time, F.lit(False)).cast("long")).alias("prompt"))


def scored_arrivals(jobs: DataFrame, model: DataFrame, default: float = 0.0) -> DataFrame:
    """Arriving jobs with their template's published efficiency: a look-up, no computation at arrival"""
    return jobs.join(model.select("template_id", "efficiency"), "template_id", "left").withColumn("score", F.coalesce("efficiency", F.lit(default))).drop("efficiency")


def refit_each(stream: DataFrame, refit: Callable[[DataFrame, int], None], checkpoint: str, every: str | None = None):
    """Call ``refit`` on each batch; with ``every`` (such as '7 days') on that schedule, else once over what is there."""
    writer = stream.writeStream.foreachBatch(refit).option("checkpointLocation", checkpoint)
    return (writer.trigger(processingTime=every) if every else writer.trigger(availableNow=True)).start()


EPOCH = dt.datetime(1970, 1, 1)
