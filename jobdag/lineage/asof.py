"""The last earlier writer of each read, by four strategies that give equal rows.

``window``    one sort of each file's operations, the last write seen so far; one exchange, never a product
``join_rank`` join reads to writes of their hour, to the last ones of their day's hours and to those of the file's days, keep
              the latest; a product per file and hour only
``bucketed``  window per (file, time bucket) with the state at each bucket's start carried in; bounds a hot file
``broadcast`` the same with writes on every executor; more than ``BROADCAST_ROWS`` or ``BROADCAST_BYTES`` go there in parts,
              one after another

Only a strictly earlier write counts; of writes at the same instant the largest job_id stands.
"""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from jobdag.storage import cut

STRATEGIES = ("window", "join_rank", "bucketed", "broadcast")
BROADCAST_ROWS = 500_000
#: As they lie in memory; a row takes its file's name and about ``ROW_BYTES``.
BROADCAST_BYTES, ROW_BYTES = 32 << 20, 80


def _writer(job: str, ts: str):
    return F.struct(F.col(ts).alias("write_ts"), F.col(job).alias("writer"))


def last_writer(reads: DataFrame, writes: DataFrame, *, strategy: str = "window", within=None, bucket: str = "day") -> DataFrame:
    """reads (read_id, file_id, read_ts, ...), writes (job_id, file_id, op_ts) -> reads with writer and write_ts, those without left out.

    ``within``: the longest age of a write, as a day-time interval column.
    """
    if strategy == "window":
        out = _by_window(reads, writes, ["file_id"])
    elif strategy == "bucketed":
        out = _bucketed(reads, writes, bucket)
    elif strategy in ("join_rank", "broadcast"):
        out = _by_rank(reads, writes, within, strategy == "broadcast")
    else:
        raise ValueError(f"strategy must be one of {STRATEGIES}")
    return out if within is None else out.filter(F.col("read_ts") - F.col("write_ts") <= within)


def _merged(reads: DataFrame, writes: DataFrame) -> DataFrame:
    r = reads.select("file_id", F.col("read_ts").alias("at"), F.lit(0).alias("is_write"), F.struct(*reads.columns).alias("read"), F.lit(None).cast("long").alias("job"))
    w = writes.select("file_id", F.col("op_ts").alias("at"), F.lit(1).alias("is_write"), F.lit(None).cast(r.schema["read"].dataType).alias("read"), F.col("job_id").alias("job"))
    return r.unionByName(w)


def _seen(keys: list[str]):
    past = Window.partitionBy(*keys).orderBy("at", "is_write", "job").rowsBetween(Window.unboundedPreceding, 0)
    return F.last(F.when(F.col("is_write") == 1, F.struct(F.col("at").alias("write_ts"), F.col("job").alias("writer"))), ignorenulls=True).over(past)


def _by_window(reads: DataFrame, writes: DataFrame, keys: list[str]) -> DataFrame:
    seen = _merged(reads, writes).withColumn("last", _seen(keys))
    return seen.filter("is_write = 0 and last is not null").select("read.*", "last.writer", "last.write_ts")


def _bucketed(reads: DataFrame, writes: DataFrame, bucket: str) -> DataFrame:
    merged = _merged(reads, writes).withColumn("bucket", F.date_trunc(bucket, "at").cast("timestamp_ntz"))
    inside = merged.withColumn("last", _seen(["file_id", "bucket"]))
    # One row per file and bucket: its last write; what was last before a bucket is the running latest of those.
    ends = merged.groupBy("file_id", "bucket").agg(F.max(F.when(F.col("is_write") == 1, F.struct(F.col("at").alias("write_ts"), F.col("job").alias("writer")))).alias("end"))
    before = Window.partitionBy("file_id").orderBy("bucket").rowsBetween(Window.unboundedPreceding, -1)
    carried = ends.withColumn("carried", F.last("end", ignorenulls=True).over(before)).select("file_id", "bucket", "carried")
    out = inside.filter("is_write = 0").join(carried, ["file_id", "bucket"]).withColumn("last", F.coalesce("last", "carried"))
    return out.filter("last is not null").select("read.*", "last.writer", "last.write_ts")


def _levels(writes: DataFrame) -> DataFrame:
    """(key, w_file, write_ts, writer): writes under their file's hour, the last of each hour under its day, the last of each day under the file."""
    w = writes.select("file_id", _writer("job_id", "op_ts").alias("last"))
    at = F.col("last.write_ts")
    hours = w.groupBy("file_id", F.date_trunc("hour", at).alias("hour")).agg(F.max("last").alias("last"))
    days = hours.groupBy("file_id", F.date_trunc("day", at).alias("day")).agg(F.max("last").alias("last"))
    out = None
    for level, part in (("hour", w), ("day", hours), ("all", days)):
        rows = part.select(_slot(level, at).alias("key"), F.col("file_id").alias("w_file"), "last.*")
        out = rows if out is None else out.unionByName(rows)
    return out


def _slot(level: str, at):
    """A hash only: a write that shares it by chance is one more earlier write of the file, as files are compared too."""
    return F.xxhash64("file_id", F.lit(level), F.lit(None).cast("timestamp") if level == "all" else F.date_trunc(level, at))


def _by_rank(reads: DataFrame, writes: DataFrame, within, small: bool) -> DataFrame:
    """A write before a read is in its hour, in an earlier hour of its day or on an earlier day, so the latest is among the
    read's hour's writes, the last ones of its day's hours, and those of the file's days."""
    w = _levels(writes)
    at = F.col("read_ts")
    probes = reads.withColumn("key", F.explode(F.array(*[_slot(level, at) for level in ("hour", "day", "all")])))
    columns = reads.columns

    def latest(r: DataFrame, w: DataFrame) -> DataFrame:
        earlier = (F.col("key") == F.col("w_key")) & (F.col("file_id") == F.col("w_file")) & (at > F.col("write_ts"))
        if within is not None:
            earlier = earlier & (at - F.col("write_ts") <= within)
        found = r.join(w.withColumnRenamed("key", "w_key"), earlier)
        return found.groupBy(*columns).agg(F.max(_writer("writer", "write_ts")).alias("last"))

    if not small:
        out = latest(probes, w)
    else:
        w = cut(w)
        size = F.sum(F.octet_length("w_file") + ROW_BYTES)
        rows, volume = w.agg(F.count(F.lit(1)), size).first()
        parts = max(1, -(-rows // BROADCAST_ROWS), -(-(volume or 0) // BROADCAST_BYTES))
        if parts > 1:
            dealt = F.pmod("key", F.lit(parts)).cast("int")
            probes, w = (cut(df.withColumn("part_", dealt), by="part_") for df in (probes, w))
            of = lambda df, i: df.filter(F.col("part_") == i).drop("part_")
            found = []
            # Written one by one, so that one part at a time is on the executors.
            for i, n, size_of in w.groupBy("part_").agg(F.count(F.lit(1)), size).collect():
                # The writes of a busy file's hour have one key; what is too much for a part is probed in slices.
                slices = max(1, n // BROADCAST_ROWS, size_of // BROADCAST_BYTES)
                for k in range(slices):
                    some = of(w, i) if slices == 1 else of(w, i).filter(F.pmod(F.xxhash64("write_ts", "writer"), F.lit(slices)) == k)
                    found.append(cut(latest(of(probes, i), F.broadcast(some))))
            out = reduce(DataFrame.unionByName, found).groupBy(*columns).agg(F.max("last").alias("last"))
        else:
            out = latest(probes, F.broadcast(w))
    return out.select(*columns, "last.writer", "last.write_ts")
