"""Cadence, polling, hardness, and all labels together."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from jobdag.classify.recurrence import label_edges, label_jobs, recurring_templates
from jobdag.lineage.edges import missing_input


def seconds(a, b):
    """Whole seconds from a to b."""
    return F.timestamp_diff("SECOND", a, b)


def cadence(jobs: DataFrame, recurring: DataFrame, *, cv_max: float = 0.10) -> DataFrame:
    """(template_id, n_gaps, cv, periodic): coefficient of variation of the times between runs; unknown under two gaps."""
    own = Window.partitionBy("template_id").orderBy("submit_ts", "job_id")
    gaps = jobs.join(recurring.select("template_id"), "template_id", "left_semi").withColumn("gap", seconds(F.lag("submit_ts").over(own), F.col("submit_ts")))
    out = gaps.groupBy("template_id").agg(F.count("gap").alias("n_gaps"), (F.stddev_samp("gap") / F.nullif(F.avg("gap"), F.lit(0.0))).alias("cv"))
    return out.select("template_id", "n_gaps", F.round("cv", 6).alias("cv"), F.coalesce(F.col("cv") <= cv_max, F.lit(False)).alias("periodic"))


def polling_templates(jobs: DataFrame, edges: DataFrame, periodic: DataFrame, failures: DataFrame, *, slack_s: int = 900) -> DataFrame:
    """(template_id) of recurring templates (those in ``periodic``) that aren't periodic, never lack an input, and always start within ``slack_s`` of
    the completion of the latest job they depend on."""
    done = jobs.select(F.col("job_id").alias("dep_on"), F.col("complete_ts").alias("up_done"))
    latest = edges.join(done, "dep_on").groupBy(F.col("job").alias("job_id")).agg(F.max("up_done").alias("up_done"))
    failed = failures.select("job_id").distinct().withColumn("failed", F.lit(True))
    runs = jobs.select("job_id", "template_id", "submit_ts").join(latest, "job_id", "left").join(failed, "job_id", "left")
    prompt = F.col("up_done").isNotNull() & F.col("failed").isNull() & seconds(F.col("up_done"), F.col("submit_ts")).between(0, slack_s)
    ok = runs.groupBy("template_id").agg(F.bool_and(prompt).alias("ok")).filter("ok").select("template_id")
    return ok.join(periodic.filter("not periodic").select("template_id"), "template_id", "left_semi")


def hardness(jobs: DataFrame, edge_labels: DataFrame, *, p: float = 0.95, denominator: str = "all_runs", adhoc_hard: bool = True) -> DataFrame:
    """(job, dep_on, hard, rule): which inputs a job can't do without.

    adhoc: an edge with an ad-hoc end. single: over p of the template's runs read exactly one job of that upstream
    template. constant: all runs (that read it) read the same number of its jobs.
    """
    runs = jobs.groupBy(F.col("template_id").alias("job_tmpl")).agg(F.count(F.lit(1)).alias("runs"))
    per_run = edge_labels.filter("recurring").groupBy("job", "job_tmpl", "dep_tmpl").agg(F.count(F.lit(1)).alias("n"))
    kinds = per_run.groupBy("job_tmpl", "dep_tmpl").agg(
        F.count(F.lit(1)).alias("reading"), F.sum((F.col("n") == 1).cast("long")).alias("single"), F.min("n").alias("least"), F.max("n").alias("most")
    ).join(runs, "job_tmpl")
    of = F.col("runs") if denominator == "all_runs" else F.col("reading")
    kinds = kinds.select(
        "job_tmpl", "dep_tmpl", F.when(F.col("single") > p * of, "single").when((F.col("least") == F.col("most")) & (F.col("reading") == of), "constant").alias("kind")
    )
    rule = F.when(~F.col("recurring"), F.lit("adhoc") if adhoc_hard else F.lit(None)).otherwise(F.col("kind"))
    return edge_labels.join(kinds, ["job_tmpl", "dep_tmpl"], "left").select("job", "dep_on", rule.isNotNull().alias("hard"), F.coalesce(rule, F.lit("none")).alias("rule"))


@dataclass(frozen=True)
class Labels:
    templates: DataFrame
    jobs: DataFrame
    edges: DataFrame


def characterise(jobs: DataFrame, ops: DataFrame, edges: DataFrame, *, cv_max: float = 0.10, slack_s: int = 900, p: float = 0.95, denominator: str = "all_runs", adhoc_hard: bool = True, T: float = 30) -> Labels:
    """All labels: templates (recurring, periodic, polling), jobs (their template's, uncoordinated) and edges (recurring, hard, rule)."""
    recurring = recurring_templates(jobs)
    beat = cadence(jobs, recurring, cv_max=cv_max)
    polls = polling_templates(jobs, edges, beat, missing_input(ops, T=T), slack_s=slack_s).withColumn("polling", F.lit(True))
    base = jobs.select("template_id").distinct()
    templates = (
        base.join(recurring.select("template_id", F.lit(True).alias("recurring")), "template_id", "left")
        .join(beat.select("template_id", "cv", "periodic"), "template_id", "left")
        .join(polls, "template_id", "left")
        .fillna(False, ["recurring", "periodic", "polling"])
    )
    job_labels = label_jobs(jobs, recurring)
    edge_labels = label_edges(edges, job_labels)
    hard = hardness(jobs, edge_labels, p=p, denominator=denominator, adhoc_hard=adhoc_hard)
    needs = hard.filter("hard").groupBy(F.col("job").alias("job_id")).agg(F.lit(True).alias("needs"))
    labelled = jobs.select("job_id", "template_id").join(templates.drop("cv"), "template_id").join(needs, "job_id", "left")
    labelled = labelled.withColumn("uncoordinated", F.col("recurring") & F.coalesce("needs", F.lit(False)) & ~F.col("polling")).drop("needs")
    return Labels(templates, labelled, edge_labels.join(hard, ["job", "dep_on"]))


def label_audit(found: DataFrame, truth: DataFrame, *, n: int = 25, seed: int = 1) -> DataFrame:
    """Agreement of (job_id, label) with (job_id, truth) on the n jobs of least seeded hash."""
    drawn = found.orderBy(F.md5(F.concat(F.col("job_id").cast("string"), F.lit(f"/{seed}"))), "job_id").limit(n)
    right = F.sum((F.col("label") == F.col("truth")).cast("long"))
    return drawn.join(truth, "job_id").agg(F.count(F.lit(1)).alias("n"), right.alias("n_right"), F.round(right / F.count(F.lit(1)), 6).alias("rate"))
