"""Single-hop dependencies between jobs, their statistics, and downloads put to the jobs that made the files."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from jobdag.lineage.asof import last_writer
from jobdag.storage import cut

T_DAYS = 30
#: Of a reader and a writer, where all pairs are made: pairs and rows of a task, writers a reader meets there, writers in a row.
PAIRS_OF_A_TASK, ROWS_OF_A_TASK, WRITERS_OF_A_TASK, WRITERS_OF_A_ROW = 1 << 26, 1 << 18, 1 << 14, 1 << 8


def days(n: float):
    return F.expr(f"interval '{n}' day") if n == int(n) else F.make_dt_interval(secs=F.lit(n * 86400))


def _reads(ops: DataFrame) -> DataFrame:
    return ops.filter("kind = 'R'").select(F.col("op_id").alias("read_id"), F.col("job_id").alias("job"), "file_id", F.col("op_ts").alias("read_ts"))


def _writes(ops: DataFrame) -> DataFrame:
    return ops.filter("kind = 'W'").select("job_id", "file_id", "op_ts")


def edges_naive(ops: DataFrame, *, after_write: bool = False) -> DataFrame:
    """Every pair of a reader and a writer of one file; ``after_write``: only if the read is later. For comparison.

    A pair is made once, at the busiest file where it holds, so the pairs themselves are never dealt out to be made distinct:
    each side carries, beside a file, the busier files of its job, and only writers that have such are compared there. A
    file's product is cut into blocks of some readers and some writers, which are dealt to as many tasks as it has pairs
    for; writers that need no comparison of files lie many in a row, as arrays that are unrolled beside each reader.
    """
    spark = ops.sparkSession
    used = cut(ops.filter("kind in ('R', 'W')").groupBy("kind", "job_id", "file_id").agg(F.max("op_ts").alias("last"), F.min("op_ts").alias("first")))
    n = lambda kind: F.count_if(F.col("kind") == kind)
    files = used.groupBy("file_id").agg(n("R").alias("n_r"), n("W").alias("n_w")).filter("n_r > 0 and n_w > 0")
    n_pairs = F.col("n_r") * F.col("n_w")
    files = files.select("file_id", F.struct((-n_pairs).alias("pairs"), "file_id").alias("place"), "n_r", "n_w", F.ceil(F.col("n_w") / WRITERS_OF_A_TASK).cast("int").alias("w_blocks"), F.ceil(F.col("n_w") / WRITERS_OF_A_ROW).alias("w_rows"))
    files = cut(files.withColumn("r_blocks", F.ceil(n_pairs / F.col("w_blocks") / PAIRS_OF_A_TASK).cast("int")))
    pairs, rows = files.agg(F.sum(n_pairs), F.sum(F.col("n_r") * F.col("w_blocks") + F.col("n_w") * F.col("r_blocks"))).first()
    tasks = max(spark.sparkContext.defaultParallelism, -(-(pairs or 0) // PAIRS_OF_A_TASK), -(-(rows or 0) // ROWS_OF_A_TASK))

    # With the same job's busier files and its times there.
    mine = Window.partitionBy("kind", "job_id").orderBy("place").rowsBetween(Window.unboundedPreceding, -1)
    ts = F.when(F.col("kind") == "R", F.col("last")).otherwise(F.col("first"))
    placed = used.join(files, "file_id").withColumn("ts", ts).withColumn("busier", F.collect_list(F.struct("file_id", "ts")).over(mine))
    placed = cut(placed.select("kind", "job_id", "file_id", "ts", "busier", "w_blocks", "w_rows", "r_blocks"))
    keys = ["file_id", "r_block", "w_block"]

    def dealt(df: DataFrame, other: str) -> DataFrame:
        """To all blocks of the other side. (Never broadcast: rows grow here, and file sizes don't tell.)"""
        there = F.explode(F.sequence(F.lit(0), F.col(f"{other}_blocks") - 1))
        return df.withColumn(f"{other}_block", there).drop("r_blocks", "w_blocks", "w_rows").repartition(tasks, *keys)

    r = placed.filter("kind = 'R'").select("file_id", F.col("job_id").alias("job"), F.col("ts").alias("read_ts"), F.col("busier").alias("r_busier"), F.pmod(F.xxhash64("job_id"), "r_blocks").cast("int").alias("r_block"), "w_blocks")
    w = placed.filter("kind = 'W'").withColumn("row", F.pmod(F.xxhash64("job_id"), "w_rows"))
    w = w.withColumn("w_block", F.pmod("row", "w_blocks").cast("int"))

    many = w.filter(F.size("busier") == 0).groupBy("file_id", "w_block", "row", "r_blocks").agg(F.collect_list(F.struct("job_id", "ts")).alias("all"))
    many = cut(many.select("file_id", "w_block", F.col("all.job_id").alias("writers"), F.col("all.ts").alias("write_ts"), "r_blocks"))
    met = dealt(r.drop("r_busier"), "w").join(dealt(many, "r").hint("merge"), keys)
    holds = F.col("job") != F.col("dep_on")
    if after_write:
        only = met.select("job", "read_ts", "write_ts", F.posexplode("writers").alias("i", "dep_on"))
        only = only.filter(holds & (F.col("read_ts") > F.get("write_ts", F.col("i"))))
    else:
        only = met.select("job", F.explode("writers").alias("dep_on")).filter(holds)

    rest = w.filter(F.size("busier") > 0).select("file_id", F.col("job_id").alias("dep_on"), F.col("ts").alias("write_ts"), F.col("busier").alias("w_busier"), "w_block", "r_blocks")
    late = lambda read, write: read > write if after_write else F.lit(True)
    before = F.exists("r_busier", lambda a: F.exists("w_busier", lambda b: (a["file_id"] == b["file_id"]) & late(a["ts"], b["ts"])))
    rest = dealt(r, "w").join(dealt(rest, "r").hint("merge"), keys).filter(holds & late(F.col("read_ts"), F.col("write_ts")) & ~before)
    return only.select("job", "dep_on").unionByName(rest.select("job", "dep_on"))


def matched_reads(ops: DataFrame, *, T: float | None = T_DAYS, strategy: str = "window") -> DataFrame:
    """Reads with the one job they depend on: (job, dep_on, file_id, read_ts, write_ts)."""
    found = last_writer(_reads(ops), _writes(ops), strategy=strategy, within=None if T is None else days(T))
    return found.select("job", F.col("writer").alias("dep_on"), "file_id", "read_ts", "write_ts")


def derive_edges(ops: DataFrame, *, T: float | None = T_DAYS, strategy: str = "window") -> DataFrame:
    """(job, dep_on, first_read_ts, write_ts, n_files): a job depends on the last earlier writer of what it reads, if that wrote within T days."""
    return (
        matched_reads(ops, T=T, strategy=strategy)
        .filter("job <> dep_on")
        .groupBy("job", "dep_on")
        .agg(F.min("read_ts").alias("first_read_ts"), F.max("write_ts").alias("write_ts"), F.count_distinct("file_id").alias("n_files"))
    )


def edge_gap_cdf(edges: DataFrame) -> DataFrame:
    """How old inputs are when first read: quantiles in seconds and the share within 1, 7, 10 and 30 days."""
    gap = F.timestamp_diff("SECOND", F.col("write_ts"), F.col("first_read_ts"))
    q = F.percentile(gap, F.array(*[F.lit(x) for x in (0.25, 0.5, 0.75, 0.95, 0.99)]))
    out = edges.agg(F.count(F.lit(1)).alias("n_edges"), q.alias("q"), *[F.avg((gap <= d * 86400).cast("int")).alias(f"within_{d}d") for d in (1, 7, 10, 30)])
    return out.select("n_edges", *[F.round(F.col("q")[i], 6).alias(f"gap_p{p}") for i, p in enumerate((25, 50, 75, 95, 99))], *[F.round(f"within_{d}d", 6).alias(f"within_{d}d") for d in (1, 7, 10, 30)])


def fair_slice(jobs: DataFrame, edges: DataFrame, T: float) -> DataFrame:
    """Edges of jobs submitted at least T days from either end of the trace, whose inputs and readers are all in view."""
    span = jobs.agg(F.min("submit_ts").alias("a"), F.max("submit_ts").alias("b"))
    inner = jobs.crossJoin(F.broadcast(span)).filter((F.col("submit_ts") >= F.col("a") + days(T)) & (F.col("submit_ts") <= F.col("b") - days(T)))
    return edges.join(inner.select(F.col("job_id").alias("job")), "job", "left_semi")


def fan_in_out(jobs: DataFrame, edges: DataFrame) -> DataFrame:
    ins = edges.groupBy(F.col("job").alias("job_id")).agg(F.count(F.lit(1)).alias("fan_in"))
    outs = edges.groupBy(F.col("dep_on").alias("job_id")).agg(F.count(F.lit(1)).alias("fan_out"))
    return jobs.select("job_id").join(ins, "job_id", "left").join(outs, "job_id", "left").fillna(0, ["fan_in", "fan_out"])


def dependent_share(jobs: DataFrame, edges: DataFrame) -> DataFrame:
    fans = fan_in_out(jobs, edges)
    return fans.agg(
        F.count(F.lit(1)).alias("n_jobs"), F.sum((F.col("fan_in") > 0).cast("long")).alias("n_dependent"), F.sum((F.col("fan_out") > 0).cast("long")).alias("n_upstream"),
        F.round(F.avg((F.col("fan_in") > 0).cast("int")), 6).alias("dependent_share"), F.max("fan_in").alias("max_fan_in"), F.max("fan_out").alias("max_fan_out"),
    )


def attribute_downloads(downloads: DataFrame, ops: DataFrame, *, T: float | None = T_DAYS) -> DataFrame:
    """Downloads with the job that last wrote the file before: (dl_id, file_id, job_id, dl_ts)."""
    r = downloads.select(F.col("dl_id").alias("read_id"), "file_id", F.col("dl_ts").alias("read_ts"))
    found = last_writer(r, _writes(ops), within=None if T is None else days(T))
    return found.select(F.col("read_id").alias("dl_id"), "file_id", F.col("writer").alias("job_id"), F.col("read_ts").alias("dl_ts"))


def missing_input(ops: DataFrame, *, T: float = T_DAYS) -> DataFrame:
    """(job_id, file_id): reads that no write within T days went before."""
    found = matched_reads(ops, T=T).select(F.col("job").alias("job_id"), "file_id").distinct()
    return ops.filter("kind = 'R'").select("job_id", "file_id").distinct().join(found, ["job_id", "file_id"], "left_anti")
