"""Transitive closure of a dependency graph with aggregated path weights.

Path doubling: after round r, ``front`` holds the pairs linked by paths of exactly 2**r hops and ``short`` those of 1 to
2**r - 1 hops, so each path length is produced once and nothing is subtracted. A round joins front with both.
With a window, each pair also carries when its upstream job completed and when its downstream job was submitted;
pairs that exceed the window are dropped as they arise, which loses nothing if reads come after upstream completion.
"""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from jobdag.graph.semiring import AggSpec, weigh
from jobdag.lineage.edges import days
from jobdag.storage import cut

#: Rounds after which a closure without a bound of the caller's own is given up: 2**40 hops, or as many single ones.
MAX_ROUNDS, MAX_HOPS = 40, 10_000
_BOUNDS = ["root_ts", "leaf_ts"]


def _grouped(pairs: DataFrame, spec: AggSpec, bounded: bool) -> DataFrame:
    extra = [F.first(c).alias(c) for c in _BOUNDS] if bounded else []  # the same in all rows of a pair
    return pairs.groupBy("job", "dep_on").agg(spec.across("wt").alias("wt"), *extra)


def extend(left: DataFrame, right: DataFrame, spec: AggSpec, omega: float | None = None, *, grouped: bool = True) -> DataFrame:
    """Pairs linked by a path of left followed by one of right."""
    bounded = omega is not None
    r = right.select(F.col("job").alias("mid"), F.col("dep_on").alias("far"), F.col("wt").alias("far_wt"), *([F.col("root_ts").alias("far_root")] if bounded else []))
    joined = left.join(r, left["dep_on"] == F.col("mid"))
    if bounded:
        joined = joined.filter(F.col("leaf_ts") <= F.col("far_root") + days(omega))
    out = joined.select("job", F.col("far").alias("dep_on"), spec.along(F.col("wt"), F.col("far_wt")).alias("wt"), *([F.col("far_root").alias("root_ts"), "leaf_ts"] if bounded else []))
    return _grouped(out, spec, bounded) if grouped else out


def start(edges: DataFrame, spec: AggSpec, omega: float | None, jobs: DataFrame | None) -> DataFrame:
    """Weighted single hops, with the window's bounds if there is one. Weights come from all edges."""
    pairs = weigh(edges.select("job", "dep_on"), spec)
    if omega is None:
        return pairs
    up = jobs.select(F.col("job_id").alias("dep_on"), F.col("complete_ts").alias("root_ts"))
    down = jobs.select(F.col("job_id").alias("job"), F.col("submit_ts").alias("leaf_ts"))
    return pairs.join(up, "dep_on").join(down, "job").filter(F.col("leaf_ts") <= F.col("root_ts") + days(omega)).select("job", "dep_on", "wt", *_BOUNDS)


def _told(pairs: DataFrame) -> DataFrame:
    return pairs.select("job", "dep_on", F.col("wt").alias("agg"))


def closure(
    edges: DataFrame, spec: AggSpec, *, method: str = "doubling", omega: float | None = None, jobs: DataFrame | None = None,
    max_rounds: int | None = None, stats: list | None = None, snapshots: Sequence[int] = (), taken: dict | None = None,
) -> DataFrame:
    """(job, dep_on, agg) for all linked pairs; ``omega`` in days needs ``jobs``.

    ``method``: doubling, or linear (one hop a round; the baseline). After r rounds of doubling, paths of up to 2**r hops
    are covered; ``max_rounds`` stops there. ``stats`` receives (round, pairs in front); ``snapshots``: rounds after
    which what is known is put in ``taken``. A cycle raises ValueError.
    """
    if method not in ("doubling", "linear"):
        raise ValueError("method must be doubling or linear")
    return _told(_grow(cut(start(edges, spec, omega, jobs)), spec, method, omega, max_rounds, stats, snapshots, taken))


def _grow(ones: DataFrame, spec: AggSpec, method: str, omega: float | None, max_rounds: int | None, stats: list | None = None, snapshots: Sequence[int] = (), taken: dict | None = None) -> DataFrame:
    """All linked pairs from the single hops. A job linked to itself, by any number of hops, means a cycle; front and short
    together hold every length up to the round's, so one is found in the first round that covers its length."""
    bounded = omega is not None
    front, short = ones, None
    limit = max_rounds if max_rounds is not None else MAX_ROUNDS if method == "doubling" else MAX_HOPS
    of_itself = F.sum((F.col("job") == F.col("dep_on")).cast("int"))
    r = 0
    while True:
        size, loops = front.agg(F.count(F.lit(1)), of_itself).collect()[0]
        if stats is not None:
            stats.append((r, size))
        if loops or short is not None and method == "doubling" and short.agg(of_itself).collect()[0][0]:
            raise ValueError("the dependencies have a cycle")
        if r in snapshots and taken is not None:
            taken[r] = cut(_told(_grouped(front if short is None else short.unionByName(front), spec, bounded)))
        if not size or max_rounds is not None and r >= limit:
            break
        if r >= limit:
            raise ValueError("the closure did not end: is there a cycle?")
        if method == "doubling":
            grown = front if short is None else short.unionByName(front).unionByName(extend(front, short, spec, omega, grouped=False))
            front_next = cut(extend(front, front, spec, omega))
        else:
            grown = front if short is None else short.unionByName(front)
            front_next = cut(extend(front, ones, spec, omega))
        short = cut(_grouped(grown, spec, bounded)) if short is not None else front
        front = front_next
        r += 1
    return front if short is None else _grouped(short.unionByName(front), spec, bounded)


def closure_sql(edges: DataFrame, jobs: DataFrame | None = None, omega: float | None = None) -> DataFrame:
    """The share closure by enumerating all paths in recursive SQL; a baseline, exponential in the number of paths."""
    from jobdag.graph.semiring import share

    pairs = cut(start(edges, share(), omega, jobs))
    view = f"jobdag_hops_{abs(hash(id(pairs)))}"
    pairs.createOrReplaceTempView(view)
    bound = f"and p.leaf_ts <= e.root_ts + interval '{omega}' day" if omega is not None else ""
    extra = ", leaf_ts" if omega is not None else ""
    spark, rows = edges.sparkSession, "spark.sql.cteRecursionRowLimit"
    before = spark.conf.get(rows)
    spark.conf.set(rows, "-1")  # read when the query runs, so the result is written before the session's own limit is back
    try:
        return cut(spark.sql(
            f"with recursive paths(job, dep_on, wt{extra}) max recursion level 200 as (select job, dep_on, wt{extra} from {view} union all "
            f"select p.job, e.dep_on, p.wt * e.wt{', p.leaf_ts' if extra else ''} from paths p join {view} e on p.dep_on = e.job {bound}) select job, dep_on, sum(wt) agg from paths group by job, dep_on"
        ))
    finally:
        spark.conf.set(rows, before)


def window_pairs(pairs: DataFrame, jobs: DataFrame, omega: float) -> DataFrame:
    """The pairs whose downstream job was submitted by omega days after the upstream one's completion."""
    up = jobs.select(F.col("job_id").alias("dep_on"), F.col("complete_ts").alias("root_ts"))
    down = jobs.select(F.col("job_id").alias("job"), F.col("submit_ts").alias("leaf_ts"))
    return pairs.join(up, "dep_on").join(down, "job").filter(F.col("leaf_ts") <= F.col("root_ts") + days(omega)).select("job", "dep_on", "agg")


def slab_closure(edges: DataFrame, jobs: DataFrame, spec: AggSpec, omega: float, slab_days: float, **how) -> DataFrame:
    """The windowed closure one slab of roots at a time: roots completing in a slab need only edges among jobs up to
    omega later, so slabs are independent and a refresh computes new ones only. Weights come from all edges."""
    from jobdag.graph.semiring import AggSpec as Spec

    weighted = cut(weigh(edges.select("job", "dep_on"), spec))
    span = jobs.agg(F.min("complete_ts"), F.max("complete_ts")).collect()[0]
    fixed = Spec(spec.name, lambda: F.col("wt"), spec.along, spec.across, spec.fold, spec.close)
    ends = jobs.select(F.col("job_id").alias("dep_on"), F.col("complete_ts").alias("up_done"))
    begins = jobs.select(F.col("job_id").alias("job"), F.col("submit_ts").alias("down_begin"))
    placed = cut(weighted.join(ends, "dep_on").join(begins, "job"))
    out, at = None, span[0]
    import datetime as dt

    while at is not None and at <= span[1]:
        to = at + dt.timedelta(days=slab_days)
        own = placed.filter((F.col("up_done") >= F.lit(at)) & (F.col("down_begin") < F.lit(to + dt.timedelta(days=omega))))
        pairs = _closure_weighted(own, fixed, omega, jobs, **how)
        roots = jobs.filter((F.col("complete_ts") >= F.lit(at)) & (F.col("complete_ts") < F.lit(to))).select(F.col("job_id").alias("dep_on"))
        part = pairs.join(roots, "dep_on", "left_semi").select("job", "dep_on", "agg")
        out = part if out is None else out.unionByName(part)
        at = to
    return out


def _closure_weighted(edges: DataFrame, spec: AggSpec, omega: float, jobs: DataFrame, **how) -> DataFrame:
    """As closure, for edges that have their weights already."""
    ready = cut(edges.select("job", "dep_on", "wt", F.col("up_done").alias("root_ts"), F.col("down_begin").alias("leaf_ts")).filter(F.col("leaf_ts") <= F.col("root_ts") + days(omega)))
    return _told(_grow(ready, spec, how.get("method", "doubling"), omega, how.get("max_rounds")))


def downstream(pairs: DataFrame, attributes: DataFrame, spec: AggSpec) -> DataFrame:
    """For each upstream job, the spec's close over its downstream jobs' attribute: attributes (job_id, v) -> (job_id, agg)."""
    joined = pairs.join(attributes.select(F.col("job_id").alias("job"), "v"), "job")
    return joined.groupBy(F.col("dep_on").alias("job_id")).agg(spec.close(F.col("agg"), F.col("v")).alias("agg"))


def upstream(edges: DataFrame) -> DataFrame:
    """Swapped edges: the same analyses over what a job depends on."""
    return edges.select(F.col("dep_on").alias("job"), F.col("job").alias("dep_on"))


def failure_cascade(hard_edges: DataFrame, jobs: DataFrame) -> DataFrame:
    """(job_id, n_failed_downstream): jobs that can't run if this one fails, over hard dependencies."""
    from jobdag.graph.semiring import reach

    n = closure(hard_edges, reach()).groupBy(F.col("dep_on").alias("job_id")).agg(F.count(F.lit(1)).alias("n_failed_downstream"))
    return jobs.select("job_id").join(n, "job_id", "left").fillna(0, ["n_failed_downstream"])


def depth_profile(edges: DataFrame, members: DataFrame) -> DataFrame:
    """(component, size, max_depth, depth_skew, lower_half_share): a job's depth is its longest chain of inputs."""
    from jobdag.graph.semiring import hops_max

    depth = closure(edges, hops_max()).groupBy(F.col("job").alias("job_id")).agg(F.max("agg").alias("depth"))
    placed = members.join(depth, "job_id", "left").fillna(0.0, ["depth"])
    top = placed.groupBy("component").agg(F.max("depth").alias("max_depth"))
    rel = placed.join(top, "component").withColumn("rel", F.coalesce(F.col("depth") / F.nullif(F.col("max_depth"), F.lit(0.0)), F.lit(0.0)))
    return rel.groupBy("component").agg(
        F.count(F.lit(1)).alias("size"), F.max("max_depth").cast("long").alias("max_depth"), F.round(F.avg("rel"), 6).alias("depth_skew"), F.round(F.avg((F.col("rel") > 0.5).cast("int")), 6).alias("lower_half_share")
    )
