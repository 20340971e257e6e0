"""Predicting dependent jobs (whether and when) and value efficiency, with their accuracy measures.

A window is a pair of days [from, to) counted from the first day of the trace.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

GRID = (0.0, 0.01, 0.02, 0.05, 0.1, 0.15, 0.2, 0.25, 0.3, 0.4, 0.5, 0.6, 0.7, 0.8, 0.9, 1.0)


def with_day(jobs: DataFrame) -> DataFrame:
    """jobs with ``day``: days since the first day of the trace, fractions kept."""
    start = jobs.agg(F.date_trunc("day", F.min("submit_ts")).cast("timestamp_ntz").alias("t0"))
    return jobs.crossJoin(F.broadcast(start)).withColumn("day", F.timestamp_diff("SECOND", F.col("t0"), F.col("submit_ts")) / 86400.0).drop("t0")


def inside(window: tuple[float, float], day: str = "day") -> Column:
    return (F.col(day) >= window[0]) & (F.col(day) < window[1])


def consumed(edges: DataFrame, dated: DataFrame, window: tuple[float, float]) -> DataFrame:
    """(job_id, up_tmpl, down_tmpl, ttd_s): upstream jobs of the window with the first consumer of each template, seen in it."""
    up = dated.filter(inside(window)).select(F.col("job_id").alias("dep_on"), F.col("template_id").alias("up_tmpl"), F.col("submit_ts").alias("up_at"))
    down = dated.filter(inside(window)).select(F.col("job_id").alias("job"), F.col("template_id").alias("down_tmpl"), F.col("submit_ts").alias("down_at"))
    pairs = edges.select("job", "dep_on").join(up, "dep_on").join(down, "job")
    return pairs.groupBy(F.col("dep_on").alias("job_id"), "up_tmpl", "down_tmpl").agg(F.min(F.timestamp_diff("SECOND", F.col("up_at"), F.col("down_at"))).alias("ttd_s"))


def fit_arrival(edges: DataFrame, dated: DataFrame, train: tuple[float, float]) -> DataFrame:
    """(up_tmpl, down_tmpl, support): the share of a template's jobs that a job of the other template read."""
    n = dated.filter(inside(train)).groupBy(F.col("template_id").alias("up_tmpl")).agg(F.count(F.lit(1)).alias("n"))
    hits = consumed(edges, dated, train).groupBy("up_tmpl", "down_tmpl").agg(F.count(F.lit(1)).alias("hits"))
    return hits.join(n, "up_tmpl").select("up_tmpl", "down_tmpl", F.round(F.col("hits") / F.col("n"), 6).alias("support"))


def predict_arrival(model: DataFrame, arriving: DataFrame, tr: float) -> DataFrame:
    """(job_id, down_tmpl) predicted for jobs (job_id, template_id)"""
    return arriving.select("job_id", F.col("template_id").alias("up_tmpl")).join(model.filter(F.col("support") >= tr), "up_tmpl").select("job_id", "down_tmpl")


def precision_recall(predicted: DataFrame, actual: DataFrame) -> DataFrame:
    """One row: tp, fp, fn, precision, recall of (job_id, down_tmpl) pairs"""
    both = predicted.distinct().withColumn("p", F.lit(1)).join(actual.select("job_id", "down_tmpl").distinct().withColumn("a", F.lit(1)), ["job_id", "down_tmpl"], "full")
    p, a = F.coalesce("p", F.lit(0)), F.coalesce("a", F.lit(0))
    n = both.agg(F.coalesce(F.sum(p * a), F.lit(0)).alias("tp"), F.coalesce(F.sum(p * (1 - a)), F.lit(0)).alias("fp"), F.coalesce(F.sum((1 - p) * a), F.lit(0)).alias("fn"))
    return n.select("tp", "fp", "fn", _ratio("tp", F.col("tp") + F.col("fp")).alias("precision"), _ratio("tp", F.col("tp") + F.col("fn")).alias("recall"))


def _ratio(n: str, d: Column) -> Column:
    return F.round(F.col(n) / F.nullif(d, F.lit(0)), 6)


def sweep(model: DataFrame, arriving: DataFrame, actual: DataFrame, grid: tuple[float, ...] = GRID) -> DataFrame:
    """(tr, tp, fp, fn, precision, recall, product) for each threshold, from one histogram over support."""
    hits = actual.select("job_id", "down_tmpl", F.lit(1).alias("hit"))
    pairs = arriving.select("job_id", F.col("template_id").alias("up_tmpl")).join(model, "up_tmpl").join(hits, ["job_id", "down_tmpl"], "left")
    by_support = pairs.groupBy("support").agg(F.count(F.lit(1)).alias("n"), F.count("hit").alias("hits"))
    total = actual.agg(F.count(F.lit(1)).alias("all"))
    trs = model.sparkSession.createDataFrame([(t,) for t in grid], "tr double")
    at = F.broadcast(trs).join(by_support, F.col("support") >= F.col("tr"), "left").groupBy("tr").agg(F.coalesce(F.sum("hits"), F.lit(0)).alias("tp"), F.coalesce(F.sum("n"), F.lit(0)).alias("n"))
    out = at.crossJoin(F.broadcast(total)).withColumn("fp", F.col("n") - F.col("tp")).withColumn("fn", F.col("all") - F.col("tp"))
    out = out.select("tr", "tp", "fp", "fn", _ratio("tp", F.col("n")).alias("precision"), _ratio("tp", F.col("all")).alias("recall"))
    return out.withColumn("product", F.round(F.col("precision") * F.col("recall"), 6))


def best_threshold(swept: DataFrame) -> DataFrame:
    """The threshold of greatest precision times recall, the lowest of equals"""
    return swept.select("tr", "precision", "recall", "product").orderBy(F.desc_nulls_last("product"), "tr").limit(1)


def window_study(edges: DataFrame, dated: DataFrame, windows: list[tuple[str, tuple[float, float], tuple[float, float]]]) -> DataFrame:
    """(name, n_actual, ceiling): the share of a test window's dependencies whose template pair the training window knew."""
    out = None
    for name, train, test in windows:
        known = fit_arrival(edges, dated, train).select("up_tmpl", "down_tmpl", F.lit(1).alias("known"))
        row = consumed(edges, dated, test).join(known, ["up_tmpl", "down_tmpl"], "left").agg(F.lit(name).alias("name"), F.count(F.lit(1)).alias("n_actual"), F.round(F.count("known") / F.nullif(F.count(F.lit(1)), F.lit(0)), 6).alias("ceiling"))
        out = row if out is None else out.unionByName(row)
    return out


def interarrival_coverage(jobs: DataFrame, recurring: DataFrame, days: float = 7) -> DataFrame:
    """Recurring templates, and their jobs, with a mean time between runs under so many days"""
    own = Window.partitionBy("template_id").orderBy("submit_ts", "job_id")
    gaps = jobs.join(recurring.select("template_id"), "template_id", "left_semi").withColumn("gap", F.timestamp_diff("SECOND", F.lag("submit_ts").over(own), F.col("submit_ts")))
    t = gaps.groupBy("template_id").agg(F.avg("gap").alias("mean"), F.count(F.lit(1)).alias("runs"))
    short = F.col("mean") < days * 86400
    return t.agg(F.count(F.lit(1)).alias("n_templates"), F.round(F.avg(short.cast("int")), 6).alias("template_share"), F.round(F.sum(F.when(short, F.col("runs")).otherwise(0)) / F.sum("runs"), 6).alias("job_share"))


def cadence_class(jobs: DataFrame) -> DataFrame:
    """(template_id, cadence): by the mean time between runs; one run only counts as longer"""
    own = Window.partitionBy("template_id").orderBy("submit_ts", "job_id")
    gap = F.avg(F.timestamp_diff("SECOND", F.col("before"), F.col("submit_ts")))
    mean = jobs.withColumn("before", F.lag("submit_ts").over(own)).groupBy("template_id").agg(gap.alias("gap"))
    return mean.select("template_id", F.when(F.col("gap") < 86400, "under a day").when(F.col("gap") < 604800, "under a week").otherwise("longer").alias("cadence"))


def fit_ttd(edges: DataFrame, dated: DataFrame, train: tuple[float, float]) -> DataFrame:
    """(up_tmpl, down_tmpl, median_ttd_s): half of the first consumers came sooner"""
    return consumed(edges, dated, train).groupBy("up_tmpl", "down_tmpl").agg(F.round(F.percentile("ttd_s", F.lit(0.5)), 6).alias("median_ttd_s"))


def ttd_pairs(ttd: DataFrame, predicted: DataFrame, actual: DataFrame) -> DataFrame:
    """(job_id, up_tmpl, down_tmpl, predicted_s, actual_s) of dependencies that were predicted and came"""
    came = predicted.join(actual, ["job_id", "down_tmpl"])
    return came.join(ttd, ["up_tmpl", "down_tmpl"]).select("job_id", "up_tmpl", "down_tmpl", F.col("median_ttd_s").alias("predicted_s"), F.col("ttd_s").alias("actual_s"))


def ttd_accuracy(pairs: DataFrame, *by: str) -> DataFrame:
    """n, rmse_s, median_abs_err_s, within_20pct, over_2x"""
    err = F.col("predicted_s") - F.col("actual_s")
    pct = err / F.nullif(F.col("actual_s"), F.lit(0))
    aggs = [
        F.count(F.lit(1)).alias("n"), F.round(F.sqrt(F.avg(err * err)), 6).alias("rmse_s"), F.round(F.percentile(F.abs(err), F.lit(0.5)), 6).alias("median_abs_err_s"),
        F.round(F.avg((F.abs(pct) <= 0.2).cast("int")), 6).alias("within_20pct"), F.round(F.avg((pct >= 1).cast("int")), 6).alias("over_2x"),
    ]
    return pairs.groupBy(*by).agg(*aggs) if by else pairs.agg(*aggs)


def error_cdf(pairs: DataFrame, predicted: str, actual: str, step: float = 0.1) -> DataFrame:
    """(bin, n, cdf): errors as a share of the actual, in steps, those over 2 in the last bin"""
    pct = (F.col(predicted) - F.col(actual)) / F.nullif(F.col(actual), F.lit(0))
    bins = pairs.select(F.round(F.least(F.floor(pct / step) * step, F.lit(2.0)), 6).alias("bin")).filter("bin is not null").groupBy("bin").agg(F.count(F.lit(1)).alias("n"))
    below = Window.partitionBy(F.lit(0)).orderBy("bin")  # one row a step: thirty at most
    return bins.withColumn("cdf", F.round(F.sum("n").over(below) / F.sum("n").over(Window.partitionBy(F.lit(0))), 6))


def fit_efficiency(history: DataFrame, *, mode: str = "ratio_of_medians") -> DataFrame:
    """(template_id, efficiency, n) from (template_id, value, compute) of past jobs"""
    median = lambda c: F.percentile(c, F.lit(0.5))
    if mode == "ratio_of_medians":
        e = median(F.col("value")) / F.nullif(median(F.col("compute")), F.lit(0.0))
    elif mode == "median_of_ratios":
        e = median(F.col("value") / F.nullif(F.col("compute"), F.lit(0.0)))
    else:
        raise ValueError("mode must be ratio_of_medians or median_of_ratios")
    return history.groupBy("template_id").agg(F.round(e, 6).alias("efficiency"), F.count(F.lit(1)).alias("n"))


def predict_efficiency(history: DataFrame, recurring: DataFrame, jobs: DataFrame, *, mode: str = "ratio_of_medians", fallback: str = "adhoc") -> DataFrame:
    """(job_id, efficiency, source): by the template; else by the user's earlier (ad-hoc, or any) jobs; else the global median.

    history (template_id, user_id, value, compute); jobs (job_id, template_id, user_id)
    """
    known = fit_efficiency(history.join(recurring, "template_id", "left_semi"), mode=mode).select("template_id", F.col("efficiency").alias("by_template"))
    past = history.join(recurring, "template_id", "left_anti") if fallback == "adhoc" else history
    by_user = fit_efficiency(past.withColumn("template_id", F.col("user_id")), mode=mode).select(F.col("template_id").alias("user_id"), F.col("efficiency").alias("by_user"))
    overall = fit_efficiency(history.withColumn("template_id", F.lit(0)), mode=mode).select(F.col("efficiency").alias("overall"))
    out = jobs.select("job_id", "template_id", "user_id").join(known, "template_id", "left").join(by_user, "user_id", "left").crossJoin(F.broadcast(overall))
    source = F.when(F.col("by_template").isNotNull(), "template").when(F.col("by_user").isNotNull(), "user").otherwise("global")
    return out.select("job_id", F.coalesce("by_template", "by_user", "overall").alias("efficiency"), source.alias("source"))


def efficiency_accuracy(predicted: DataFrame, actual: DataFrame) -> DataFrame:
    """(n, within_20pct, median_abs_pct) over jobs with an actual (job_id, efficiency) above 0"""
    joined = predicted.join(actual.select("job_id", F.col("efficiency").alias("actual")).filter("actual > 0"), "job_id")
    pct = F.abs(F.col("efficiency") - F.col("actual")) / F.col("actual")
    return joined.agg(F.count(F.lit(1)).alias("n"), F.round(F.avg((pct <= 0.2).cast("int")), 6).alias("within_20pct"), F.round(F.percentile(pct, F.lit(0.5)), 6).alias("median_abs_pct"))
