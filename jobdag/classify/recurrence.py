"""Recurring and ad-hoc jobs and edges, template names and edges between templates."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def templated_name(name: Column) -> Column:
    """A name without what changes between runs: dates, numbers, case."""
    return F.regexp_replace(F.regexp_replace(F.lower(name), r"\d{4}-?\d{2}-?\d{2}", "<date>"), r"\d+", "<n>")


def recurring_templates(jobs: DataFrame, *, min_runs: int = 3, periods: int = 3, period_days: float = 10) -> DataFrame:
    """(template_id, runs, periods_hit) of templates with enough runs and one in each of the first ``periods`` periods."""
    start = jobs.agg(F.min("submit_ts").alias("t0"))
    day0 = F.date_trunc("day", "t0").cast("timestamp_ntz")
    at = F.floor(F.timestamp_diff("SECOND", day0, F.col("submit_ts")) / (period_days * 86400))
    placed = jobs.crossJoin(F.broadcast(start)).select("template_id", F.least(at, F.lit(periods - 1)).alias("period"))
    runs = placed.groupBy("template_id").agg(F.count(F.lit(1)).alias("runs"), F.count_distinct("period").alias("periods_hit"))
    return runs.filter((F.col("runs") >= min_runs) & (F.col("periods_hit") >= periods))


def label_jobs(jobs: DataFrame, recurring: DataFrame) -> DataFrame:
    """(job_id, template_id, recurring)"""
    known = recurring.select("template_id", F.lit(True).alias("r"))
    return jobs.select("job_id", "template_id").join(known, "template_id", "left").select("job_id", "template_id", F.coalesce("r", F.lit(False)).alias("recurring"))


def label_edges(edges: DataFrame, labels: DataFrame) -> DataFrame:
    """(job, dep_on, job_tmpl, dep_tmpl, recurring): both ends recurring"""
    down = labels.select(F.col("job_id").alias("job"), F.col("template_id").alias("job_tmpl"), F.col("recurring").alias("job_rec"))
    up = labels.select(F.col("job_id").alias("dep_on"), F.col("template_id").alias("dep_tmpl"), F.col("recurring").alias("dep_rec"))
    return edges.select("job", "dep_on").join(down, "job").join(up, "dep_on").select("job", "dep_on", "job_tmpl", "dep_tmpl", (F.col("job_rec") & F.col("dep_rec")).alias("recurring"))


def template_edges(edge_labels: DataFrame) -> DataFrame:
    """(down_tmpl, up_tmpl, n_edges, n_runs) over recurring edges"""
    out = edge_labels.filter("recurring").groupBy(F.col("job_tmpl").alias("down_tmpl"), F.col("dep_tmpl").alias("up_tmpl"))
    return out.agg(F.count(F.lit(1)).alias("n_edges"), F.count_distinct("job").alias("n_runs"))
