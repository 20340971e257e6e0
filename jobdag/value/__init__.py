"""What jobs are worth: downloads of their outputs, passed upstream in a fair time window."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from jobdag.graph.closure import closure, downstream
from jobdag.graph.semiring import share
from jobdag.lineage.edges import days
from jobdag.storage import cut

OMEGA = 7


def valid_jobs(jobs: DataFrame, omega: float, end: DataFrame) -> DataFrame:
    """Jobs that complete at least omega days before the end of the observed trace; ``end`` has one row, end_ts."""
    return jobs.crossJoin(F.broadcast(end)).filter(F.col("complete_ts") <= F.col("end_ts") - days(omega)).drop("end_ts")


def local_value(attributed: DataFrame, jobs: DataFrame, horizon: float | None = OMEGA) -> DataFrame:
    """(job_id, local_value): downloads of a job's outputs within ``horizon`` days of its completion; 0 is kept."""
    used = attributed.select("job_id", "dl_ts").join(jobs.select("job_id", "complete_ts"), "job_id")
    if horizon is not None:
        used = used.filter(F.col("dl_ts") <= F.col("complete_ts") + days(horizon))
    n = used.groupBy("job_id").agg(F.count(F.lit(1)).alias("local_value"))
    return jobs.select("job_id").join(n, "job_id", "left").fillna(0, ["local_value"])


def aggregate_value(pairs: DataFrame, local: DataFrame) -> DataFrame:
    """(job_id, local_value, downstream_value, aggregate_value) from a share closure and (job_id, local_value).

    Any metric will do as local_value: downloads, compute hours, ones (downstream jobs), dollars.
    """
    down = downstream(pairs, local.select("job_id", F.col("local_value").cast("double").alias("v")).filter("v <> 0"), share())
    out = local.join(down, "job_id", "left").withColumn("downstream_value", F.coalesce("agg", F.lit(0.0)))
    return out.select("job_id", "local_value", "downstream_value", (F.col("local_value") + F.col("downstream_value")).alias("aggregate_value"))


def propagate(edges: DataFrame, local: DataFrame, max_hops: int = 1000) -> DataFrame:
    """The same without pairs and without a window: value flows one hop a round, O(edges) each.

    Only the part that arrived in the last round moves on.
    """
    weighted = cut(edges.select("job", "dep_on").withColumn("wt", F.lit(1.0) / F.count(F.lit(1)).over(Window.partitionBy("job"))))
    base = cut(local.select("job_id", F.col("local_value").cast("double").alias("v")))
    moving, total = base.filter("v <> 0"), base
    for _ in range(max_hops):
        moving = cut(weighted.join(moving, F.col("job") == F.col("job_id")).groupBy(F.col("dep_on").alias("job_id")).agg(F.sum(F.col("wt") * F.col("v")).alias("v")))
        if moving.isEmpty():
            break
        total = cut(total.unionByName(moving).groupBy("job_id").agg(F.sum("v").alias("v")))
    return local.join(total, "job_id").select("job_id", "local_value", (F.col("v") - F.col("local_value")).alias("downstream_value"), F.col("v").alias("aggregate_value"))


def convergence(edges: DataFrame, jobs: DataFrame, local: DataFrame, *, omega: float | None = OMEGA, rounds: tuple[int, ...] = (0, 1, 2, 3, 4)) -> DataFrame:
    """(iteration, hops_covered, share_found, hidden_multiple): how much of all value is known when only local value,
    one hop, and so on are counted; the multiple is total over known."""
    taken: dict = {}
    full = closure(edges, share(), omega=omega, jobs=jobs, snapshots=rounds, taken=taken)
    whole = F.sum("aggregate_value")
    final = aggregate_value(full, local).agg(whole.alias("final"))
    k = local.agg(F.sum("local_value").cast("double").alias("v"))
    parts = k.select(F.lit(0).alias("iteration"), F.lit(0).alias("hops_covered"), "v")
    for r, pairs in sorted(taken.items()):
        v = aggregate_value(pairs, local).agg(whole.alias("v"))
        parts = parts.unionByName(v.select(F.lit(r + 1).alias("iteration"), F.lit(2**r).alias("hops_covered"), "v"))
    found = F.col("v") / F.nullif(F.col("final"), F.lit(0.0))
    return parts.crossJoin(F.broadcast(final)).select("iteration", "hops_covered", F.round(found, 6).alias("share_found"), F.round(1 / found, 6).alias("hidden_multiple"))


def value_conservation(edges: DataFrame) -> DataFrame:
    """(job, hops, total): the shares of a job's value that its lineage of exactly one and two hops gets; at most 1."""
    one = edges.select("job", "dep_on").withColumn("wt", F.lit(1.0) / F.count(F.lit(1)).over(Window.partitionBy("job")))
    two = one.alias("a").join(one.alias("b"), F.col("a.dep_on") == F.col("b.job")).select(F.col("a.job"), (F.col("a.wt") * F.col("b.wt")).alias("wt"))
    total = lambda df, n: df.groupBy("job").agg(F.round(F.sum("wt"), 6).alias("total")).withColumn("hops", F.lit(n))
    return total(one, 1).unionByName(total(two, 2))


def value_curve(edges: DataFrame, attributed: DataFrame, values: DataFrame, jobs: DataFrame, *, informed: bool = True, waits: DataFrame | None = None, horizon: float = OMEGA) -> DataFrame:
    """(job_id, t, loss, remaining): at which instants a late job loses value, and what is left after each.

    A download after completion is lost once its time has passed. Informed curves also lose, when a dependent job is
    submitted, the part of that job's aggregate value that counts for this one; ``waits`` (job, dep_on): edges over which
    a late input fails nobody, so that their part stays to the end of the horizon.
    """
    done = jobs.select("job_id", "complete_ts")
    own = attributed.select("job_id", F.col("dl_ts").alias("t")).join(done, "job_id").filter(F.col("t") <= F.col("complete_ts") + days(horizon)).select("job_id", "t", F.lit(1.0).alias("loss"))
    if informed:
        linked = edges.select("job", "dep_on")
        if waits is not None:
            linked = linked.join(waits.select("job", "dep_on", F.lit(True).alias("patient")), ["job", "dep_on"], "left")
        weighted = linked.join(edges.groupBy("job").agg(F.count(F.lit(1)).alias("n_inputs")), "job")
        begins = jobs.select(F.col("job_id").alias("job"), F.col("submit_ts").alias("t"))
        worth = values.select(F.col("job_id").alias("job"), "aggregate_value")
        part = weighted.join(begins, "job").join(worth, "job").withColumn("loss", F.col("aggregate_value") / F.col("n_inputs")).filter("loss > 0").withColumnRenamed("dep_on", "job_id")
        if waits is not None:
            part = part.join(done, "job_id").withColumn("t", F.when(F.col("patient"), F.col("complete_ts") + days(horizon)).otherwise(F.col("t")))
        own = own.unionByName(part.select("job_id", "t", "loss"))
    steps = own.groupBy("job_id", "t").agg(F.sum("loss").alias("loss"))
    later = Window.partitionBy("job_id").orderBy(F.desc("t")).rowsBetween(Window.unboundedPreceding, -1)
    return steps.withColumn("remaining", F.coalesce(F.sum("loss").over(later), F.lit(0.0)))


def value_at(curve: DataFrame, at: DataFrame) -> DataFrame:
    """(job_id, value): the value left to jobs that complete at ``at`` (job_id, at_ts); a loss at that instant is lost."""
    joined = at.join(curve.select("job_id", "t", "loss"), "job_id", "left")
    return joined.groupBy("job_id").agg(F.coalesce(F.sum(F.when(F.col("t") > F.col("at_ts"), F.col("loss"))), F.lit(0.0)).alias("value"))


def before_each(counts: DataFrame, value: str, n: str, *, descending: bool = False, spread: int | None = None) -> DataFrame:
    """counts (value, n, ...), one row per value, with ``before``: the sum of n over all smaller (or larger) values.

    Rows are dealt out by ranges of the value; a window inside each range gives the sums there, and the sums of whole
    ranges, one row for each, what comes before it. No task holds all values.
    """
    order = F.desc(value) if descending else F.asc(value)
    dealt = counts.repartitionByRange(spread, order) if spread else counts.repartitionByRange(order)
    # Written, because the ranges are sampled: a second reading must find each row in the range it was counted in.
    placed = cut(dealt.withColumn("range_", F.spark_partition_id()))
    whole = placed.groupBy("range_").agg(F.sum(n).alias("in_range_"))
    earlier = Window.orderBy("range_").rowsBetween(Window.unboundedPreceding, -1)
    starts = whole.withColumn("start_", F.coalesce(F.sum("in_range_").over(earlier), F.lit(0))).select("range_", "start_")
    own = Window.partitionBy("range_").orderBy(order).rowsBetween(Window.unboundedPreceding, -1)
    return placed.join(F.broadcast(starts), "range_").withColumn("before", F.col("start_") + F.coalesce(F.sum(n).over(own), F.lit(0))).drop("range_", "start_")


def rank_compare(values: DataFrame, jobs: DataFrame) -> DataFrame:
    """(job_id, queue, value_pct, queue_value_pct, queue_priority_pct): the share of jobs with more, overall and in the queue.

    Ranks come from counts per distinct value, so no window holds all jobs.
    """

    def above(df: DataFrame, col: str, name: str) -> DataFrame:
        """In a queue: bounded by its distinct values."""
        n = df.groupBy("queue", col).agg(F.count(F.lit(1)).alias("n"))
        own = Window.partitionBy("queue")
        more = F.coalesce(F.sum("n").over(own.orderBy(F.desc(col)).rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
        return n.select("queue", col, F.round(more / F.sum("n").over(own), 6).alias(name))

    def above_all(df: DataFrame, col: str, name: str) -> DataFrame:
        n = df.groupBy(col).agg(F.count(F.lit(1)).alias("n"))
        total = df.agg(F.count(F.lit(1)).alias("all"))
        return before_each(n, col, "n", descending=True).crossJoin(F.broadcast(total)).select(col, F.round(F.col("before") / F.col("all"), 6).alias(name))

    rows = jobs.select("job_id", "queue", "priority").join(values.select("job_id", F.round("aggregate_value", 6).alias("v")), "job_id")
    return (
        rows.join(above_all(rows, "v", "value_pct"), "v").join(above(rows, "v", "queue_value_pct"), ["queue", "v"]).join(above(rows, "priority", "queue_priority_pct"), ["queue", "priority"])
        .select("job_id", "queue", "value_pct", "queue_value_pct", "queue_priority_pct")
    )


def curated_check(ranks: DataFrame, jobs: DataFrame, listed: DataFrame) -> DataFrame:
    """For each listed template: the shares of its jobs in the top 4 and 11 % by value and within 5 % of their priority rank
    in the queue, the worst value rank, how much higher value ranks them than priority, and the median priority rank."""
    rows = ranks.join(jobs.select("job_id", "template_id"), "job_id").join(listed, "template_id", "left_semi")
    part = lambda cond: F.round(F.avg(cond.cast("int")), 6)
    gap = F.col("queue_priority_pct") - F.col("queue_value_pct")
    return rows.groupBy("template_id").agg(
        F.count(F.lit(1)).alias("n_jobs"), part(F.col("value_pct") <= 0.04).alias("in_top_4"), part(F.col("value_pct") <= 0.11).alias("in_top_11"), F.round(F.max("value_pct"), 6).alias("worst_pct"),
        part(F.abs(gap) <= 0.05).alias("within_5"), F.round(F.avg(gap), 6).alias("mean_lift"), F.round(F.percentile("queue_priority_pct", F.lit(0.5)), 6).alias("priority_pct"),
    )


#: From this rank on, the sums of ln rank and its square over a run of ranks come from Stirling's and Euler's series.
_SUMMED = 64


def _log_sums(n: Column) -> tuple[Column, Column]:
    """Sums of ln k and of (ln k)**2 for k from 1 to n, up to a constant that cancels in differences; n at least 1."""
    x = n.cast("double")
    ln = F.log(x)
    one = x * ln - x + ln / 2 + 1 / (12 * x) - 1 / (360 * x**3)
    two = x * ln**2 - 2 * x * ln + 2 * x + ln**2 / 2 + ln / (6 * x) - (4 * ln - 6) / (720 * x**3)
    return one, two


def zipf_fit(values: DataFrame, *, min_rank: int = 1, max_rank: int | None = None) -> DataFrame:
    """Least squares of ln value on ln rank over (v): n, slope, intercept, r2. Zipf's law has slope -1.

    Equal values take the ranks that follow each other. One row per distinct value goes in; the sums over its ranks are
    differences of log-factorials, exact to ten digits, and term by term for the first ranks.
    """
    counts = values.filter("v > 0").groupBy("v").agg(F.count(F.lit(1)).alias("n"))
    placed = before_each(counts, "v", "n", descending=True).select("v", F.greatest(F.col("before") + 1, F.lit(min_rank)).alias("lo"), (F.col("before") + F.col("n")).alias("hi"))
    if max_rank:
        placed = placed.withColumn("hi", F.least("hi", F.lit(max_rank)))
    placed = placed.filter("lo <= hi").withColumn("y", F.log("v")).withColumn("m", (F.col("hi") - F.col("lo") + 1).cast("double"))
    few = F.sequence("lo", F.least("hi", F.lit(_SUMMED)))
    term = lambda p: F.when(F.col("lo") <= _SUMMED, F.aggregate(few, F.lit(0.0), lambda s, k: s + F.pow(F.log(k), F.lit(p)))).otherwise(0.0)
    far_lo = F.greatest(F.col("lo") - 1, F.lit(_SUMMED))
    far = lambda i: F.when(F.col("hi") > far_lo, _log_sums(F.col("hi"))[i] - _log_sums(far_lo)[i]).otherwise(0.0)
    sums = placed.select("y", "m", (term(1) + far(0)).alias("x1"), (term(2) + far(1)).alias("x2"))
    t = sums.agg(
        F.sum("m").alias("n"), F.sum("x1").alias("x"), F.sum("x2").alias("xx"), F.sum(F.col("y") * F.col("m")).alias("sy"), F.sum(F.col("y") ** 2 * F.col("m")).alias("yy"), F.sum(F.col("y") * F.col("x1")).alias("xy")
    )
    sxx, sxy, syy = F.col("xx") - F.col("x") ** 2 / F.col("n"), F.col("xy") - F.col("x") * F.col("sy") / F.col("n"), F.col("yy") - F.col("sy") ** 2 / F.col("n")
    slope = F.when(sxx > 0, sxy / sxx)
    return t.select(
        F.coalesce("n", F.lit(0.0)).cast("long").alias("n"), F.round(slope, 6).alias("slope"), F.round((F.col("sy") - slope * F.col("x")) / F.col("n"), 6).alias("intercept"),
        F.round(F.when((sxx > 0) & (syy > 0), sxy**2 / (sxx * syy)), 6).alias("r2"),
    )


def efficiency(values: DataFrame, jobs: DataFrame, pairs: DataFrame | None) -> DataFrame:
    """(job_id, value, compute, efficiency): value by unit-hours; with ``pairs``, both summed over downstream jobs by share."""
    own = jobs.select("job_id", (F.col("units") * F.col("runtime_s") / 3600.0).alias("own"))
    if pairs is None:
        joined = values.select("job_id", F.col("local_value").cast("double").alias("value")).join(own, "job_id").withColumnRenamed("own", "compute")
    else:
        down = downstream(pairs, own.withColumnRenamed("own", "v"), share())
        joined = values.select("job_id", F.col("aggregate_value").alias("value")).join(own, "job_id").join(down, "job_id", "left").withColumn("compute", F.col("own") + F.coalesce("agg", F.lit(0.0)))
    return joined.select("job_id", "value", "compute", (F.col("value") / F.nullif(F.col("compute"), F.lit(0.0))).alias("efficiency"))
