"""The epoch engine: time in steps, and in each step every queue admits the prefix of waiting jobs that fits, as a window sum.

Called by itself; the sim queries do not use it. It equals the event engine where runtimes and submissions fall on steps.
Hard inputs are as in the event engine; no polling, no re-scoring, no backfilling.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from jobdag.storage import cut


def simulate(jobs: DataFrame, capacity: DataFrame, steps: int, *, edges: DataFrame | None = None) -> DataFrame:
    """jobs (job_id, queue, units, submit, runtime, score), times in steps; capacity (queue, cap); edges (job, dep_on, hard),
    among these jobs, soft where hard is false -> (job_id, status, start, finish) after ``steps`` steps."""
    state = cut(jobs.withColumn("status", F.lit("new")).withColumn("start", F.lit(None).cast("long")).withColumn("finish", F.lit(None).cast("long")))
    needs = None if edges is None else cut(edges.filter("hard").select("job", "dep_on"))
    for now in range(steps):
        state = state.withColumn("status", F.when((F.col("status") == "running") & (F.col("finish") <= now), "done").otherwise(F.col("status")))
        arriving = (F.col("status") == "new") & (F.col("submit") <= now)
        if needs is not None:
            done = state.filter("status = 'done'").select(F.col("job_id").alias("dep_on"))
            missing = needs.join(done, "dep_on", "left_anti").select(F.col("job").alias("job_id")).distinct().withColumn("lacks", F.lit(True))
            state = state.join(missing, "job_id", "left").withColumn("status", F.when(arriving & F.coalesce("lacks", F.lit(False)), "failed").when(arriving, "waiting").otherwise(F.col("status"))).drop("lacks")
        else:
            state = state.withColumn("status", F.when(arriving, "waiting").otherwise(F.col("status")))
        used = state.filter("status = 'running'").groupBy("queue").agg(F.sum("units").alias("used"))
        free = capacity.join(used, "queue", "left").select("queue", (F.col("cap") - F.coalesce("used", F.lit(0))).alias("free"))
        line = Window.partitionBy("queue").orderBy(F.desc("score"), "submit", "job_id").rowsBetween(Window.unboundedPreceding, 0)
        fits = state.filter("status = 'waiting'").withColumn("run", F.sum("units").over(line)).join(free, "queue").filter("run <= free").select("job_id", F.lit(True).alias("go"))
        state = state.join(fits, "job_id", "left")
        go = F.coalesce("go", F.lit(False))
        state = cut(
            state.withColumn("start", F.when(go, F.lit(now)).otherwise(F.col("start"))).withColumn("finish", F.when(go, now + F.col("runtime")).otherwise(F.col("finish"))).withColumn("status", F.when(go, "running").otherwise(F.col("status"))).drop("go")
        )
    return state.select("job_id", F.when((F.col("status") == "running") & (F.col("finish") <= steps), "done").otherwise(F.col("status")).alias("status"), "start", "finish")
