"""The descriptive analyses of the dependency graph; each gives a small table of counts and shares."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from jobdag.classify.behaviour import Labels, seconds


def share(condition: Column) -> Column:
    return F.round(F.avg(F.coalesce(condition, F.lit(False)).cast("int")), 6)


def _ends(edges: DataFrame, jobs: DataFrame, *columns: str) -> DataFrame:
    """Edges with columns of both jobs, as down_<c> and up_<c>."""
    down = jobs.select(F.col("job_id").alias("job"), *[F.col(c).alias(f"down_{c}") for c in columns])
    up = jobs.select(F.col("job_id").alias("dep_on"), *[F.col(c).alias(f"up_{c}") for c in columns])
    return edges.join(down, "job").join(up, "dep_on")


def recurrence_shares(labels: Labels) -> DataFrame:
    j = labels.jobs.agg(F.count(F.lit(1)).alias("n_jobs"), share(F.col("recurring")).alias("recurring_jobs"))
    return j.crossJoin(labels.edges.agg(F.count(F.lit(1)).alias("n_edges"), share(F.col("recurring")).alias("recurring_edges")))


def template_inversion(edges: DataFrame, jobs: DataFrame, labels: Labels) -> DataFrame:
    """Templates with a job that a recurring job of higher priority depends on."""
    rec = labels.jobs.select(F.col("job_id").alias("job"), "recurring")
    both = _ends(edges.select("job", "dep_on"), jobs, "priority", "template_id").join(rec, "job").filter("recurring and down_priority > up_priority")
    hit = both.select(F.col("up_template_id").alias("template_id")).distinct().withColumn("inverted", F.lit(True))
    return jobs.select("template_id").distinct().join(hit, "template_id", "left").agg(F.count(F.lit(1)).alias("n_templates"), F.count("inverted").alias("n_inverted"), share(F.col("inverted")).alias("inverted_share"))


def job_inversion(edges: DataFrame, jobs: DataFrame) -> DataFrame:
    """Jobs that depend on a job of lower priority."""
    hit = _ends(edges.select("job", "dep_on"), jobs, "priority").filter("up_priority < down_priority").select(F.col("job").alias("job_id")).distinct().withColumn("hit", F.lit(True))
    return jobs.select("job_id").join(hit, "job_id", "left").agg(F.count(F.lit(1)).alias("n_jobs"), F.count("hit").alias("n_inverted"), share(F.col("hit")).alias("inverted_share"))


def adhoc_priority(jobs: DataFrame, labels: Labels) -> DataFrame:
    """Ad-hoc jobs with a priority over the mean of their queue's recurring jobs."""
    both = jobs.select("job_id", "queue", "priority").join(labels.jobs.select("job_id", "recurring"), "job_id")
    mean = both.filter("recurring").groupBy("queue").agg(F.avg("priority").alias("mean"))
    return both.filter("not recurring").join(mean, "queue").groupBy("queue").agg(F.count(F.lit(1)).alias("n_adhoc"), F.round(F.first("mean"), 6).alias("mean_recurring"), share(F.col("priority") > F.col("mean")).alias("above_share"))


def uncoordinated(labels: Labels) -> DataFrame:
    """Recurring jobs that need an input, don't wait for it and can't do without it."""
    rec = labels.jobs.filter("recurring")
    return rec.agg(F.count(F.lit(1)).alias("n_recurring"), F.sum(F.col("uncoordinated").cast("long")).alias("n_uncoordinated"), share(F.col("uncoordinated")).alias("uncoordinated_share"))


def cross_org(edges: DataFrame, jobs: DataFrame, labels: Labels) -> DataFrame:
    """One row per figure: organisations, edges, template edges, jobs, recurring jobs that cross, and readers of another's."""
    e = _ends(edges.select("job", "dep_on"), jobs, "org").join(labels.edges.select("job", "dep_on", "job_tmpl", "dep_tmpl", "recurring"), ["job", "dep_on"]).withColumn("crosses", F.col("down_org") != F.col("up_org"))
    crossing = e.filter("crosses")
    orgs = crossing.select(F.col("down_org").alias("org")).unionByName(crossing.select(F.col("up_org").alias("org"))).distinct().withColumn("hit", F.lit(True))
    touched = crossing.select(F.col("job").alias("job_id")).unionByName(crossing.select(F.col("dep_on").alias("job_id"))).distinct().withColumn("hit", F.lit(True))
    readers = crossing.select(F.col("job").alias("job_id")).distinct().withColumn("reads", F.lit(True))
    per_job = labels.jobs.select("job_id", "recurring").join(touched, "job_id", "left").join(readers, "job_id", "left")
    tmpl = e.filter("recurring").groupBy("job_tmpl", "dep_tmpl").agg(F.bool_or("crosses").alias("crosses"))
    one = lambda name, df, cond: df.agg(F.lit(name).alias("measure"), F.count(F.lit(1)).alias("n"), share(cond).alias("crossing"))
    parts = [
        one("organisations", jobs.select("org").distinct().join(orgs, "org", "left"), F.col("hit")), one("edges", e, F.col("crosses")), one("template edges", tmpl, F.col("crosses")),
        one("jobs", per_job, F.col("hit")), one("recurring jobs", per_job.filter("recurring"), F.col("hit")), one("reading jobs", per_job, F.col("reads")),
    ]
    out = parts[0]
    for p in parts[1:]:
        out = out.unionByName(p)
    return out


def component_sizes(members: DataFrame) -> DataFrame:
    """(size, n_components, n_jobs) from (job_id, component)"""
    sizes = members.groupBy("component").agg(F.count(F.lit(1)).alias("size"))
    return sizes.groupBy("size").agg(F.count(F.lit(1)).alias("n_components"), F.sum("size").alias("n_jobs"))


def component_shares(members: DataFrame) -> DataFrame:
    sizes = members.groupBy("component").agg(F.count(F.lit(1)).alias("size"))
    total = F.sum("size")
    return sizes.agg(F.count(F.lit(1)).alias("n_components"), total.alias("n_jobs"), F.round(F.max("size") / total, 6).alias("largest_share"), F.round(F.sum(F.when(F.col("size") >= 10, F.col("size")).otherwise(0)) / total, 6).alias("share_in_10"))


def load_shiftable(jobs: DataFrame, edges: DataFrame, attributed: DataFrame, labels: Labels, hours: tuple[int, ...] = (1, 3, 6, 12)) -> DataFrame:
    """For each T: recurring jobs shorter than T whose output is first used later than T after their completion."""
    used = edges.select(F.col("dep_on").alias("job_id"), F.col("first_read_ts").alias("at")).unionByName(attributed.select("job_id", F.col("dl_ts").alias("at")))
    first = used.groupBy("job_id").agg(F.min("at").alias("first_use"))
    rows = jobs.select("job_id", "complete_ts", "runtime_s").join(labels.jobs.select("job_id", "recurring"), "job_id").join(first, "job_id", "left")
    grid = jobs.sparkSession.createDataFrame([(h,) for h in hours], "hours int")
    gap = seconds(F.col("complete_ts"), F.col("first_use"))
    fits = F.col("recurring") & (gap > F.col("hours") * 3600) & (F.col("runtime_s") < F.col("hours") * 3600)
    return rows.crossJoin(F.broadcast(grid)).groupBy("hours").agg(F.count(F.lit(1)).alias("n_jobs"), F.sum(F.coalesce(fits, F.lit(False)).cast("long")).alias("n_shiftable"), share(fits).alias("shiftable_share"))


def daily_load(jobs: DataFrame, edges: DataFrame) -> DataFrame:
    """Jobs and dependencies by day of submission"""
    n = edges.groupBy(F.col("job").alias("job_id")).agg(F.count(F.lit(1)).alias("deps"))
    return jobs.select("job_id", F.to_date("submit_ts").alias("day")).join(n, "job_id", "left").groupBy("day").agg(F.count(F.lit(1)).alias("n_jobs"), F.coalesce(F.sum("deps"), F.lit(0)).alias("n_deps"))


def utilisation_series(jobs: DataFrame, bucket: str = "hour") -> DataFrame:
    """Peak units in use in each queue and hour, of an uncontended run.

    Changes are summed by instant and queue, then run up per queue; the window holds one row per instant and queue.
    """
    deltas = jobs.select("queue", F.col("submit_ts").alias("at"), F.col("units").cast("long").alias("d")).unionByName(jobs.select("queue", F.col("complete_ts").alias("at"), (-F.col("units")).cast("long").alias("d")))
    steps = deltas.groupBy("queue", "at").agg(F.sum("d").alias("d"))
    running = steps.withColumn("units", F.sum("d").over(Window.partitionBy("queue").orderBy("at").rowsBetween(Window.unboundedPreceding, 0)))
    return running.groupBy("queue", F.date_trunc(bucket, "at").cast("timestamp_ntz").alias("bucket")).agg(F.max("units").alias("peak_units"))


def queue_demand(jobs: DataFrame) -> DataFrame:
    """Peak units at once and the widest job of each queue, uncontended"""
    peak = utilisation_series(jobs).groupBy("queue").agg(F.max("peak_units").alias("peak_units"))
    return peak.join(jobs.groupBy("queue").agg(F.max("units").cast("long").alias("widest"), F.sum(F.col("units") * F.col("runtime_s")).alias("unit_seconds")), "queue")


def advisory_report(edges: DataFrame, jobs: DataFrame, labels: Labels) -> DataFrame:
    """Recurring templates with hard inputs nobody waits for, or inputs of lower priority, and how often."""
    hard = labels.edges.filter("hard").select("job", "dep_on").withColumn("hard", F.lit(True))
    e = _ends(edges.select("job", "dep_on"), jobs, "priority", "template_id").join(hard, ["job", "dep_on"], "left").join(labels.jobs.select(F.col("job_id").alias("job"), "recurring", "polling"), "job").filter("recurring")
    out = e.groupBy(F.col("down_template_id").alias("template_id"), F.col("up_template_id").alias("input_template_id")).agg(
        F.sum((F.col("up_priority") < F.col("down_priority")).cast("long")).alias("n_inverted"), F.sum((F.coalesce("hard", F.lit(False)) & ~F.col("polling")).cast("long")).alias("n_unawaited")
    )
    return out.filter("n_inverted > 0 or n_unawaited > 0")
