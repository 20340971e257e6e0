"""Profiles by template and job, published as versioned tables and looked up by key."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

QUANTILES = (0.05, 0.25, 0.5, 0.75, 0.95)


def _quantiles(c: str):
    return F.transform(F.percentile(c, F.array(*[F.lit(q) for q in QUANTILES])), lambda x: F.round(x, 6))


def template_profile(jobs: DataFrame) -> DataFrame:
    """(template_id, n, runtime_q, compute_q): quantiles of runtime in seconds and of unit-hours"""
    hours = jobs.withColumn("unit_hours", F.col("units") * F.col("runtime_s") / 3600.0)
    return hours.groupBy("template_id").agg(F.count(F.lit(1)).alias("n"), _quantiles("runtime_s").alias("runtime_q"), _quantiles("unit_hours").alias("compute_q"))


def dependency_profile(jobs: DataFrame, fans: DataFrame, downstream: DataFrame) -> DataFrame:
    """(template_id, fan_in_q, fan_out_q, downstream_q) from per-job fans and downstream counts (job_id, n_downstream)"""
    rows = jobs.select("job_id", "template_id").join(fans, "job_id").join(downstream, "job_id", "left").fillna(0, ["n_downstream"])
    return rows.groupBy("template_id").agg(*[_quantiles(c).alias(f"{n}_q") for c, n in (("fan_in", "fan_in"), ("fan_out", "fan_out"), ("n_downstream", "downstream"))])


PARTS = 64


def _part(key) -> Column:
    return F.pmod(F.xxhash64(key), F.lit(PARTS)).cast("int")


def publish(tables: dict[str, DataFrame], path: str, as_of: str, by: dict[str, str] | None = None) -> None:
    """Each table under its name and date, replaced as a whole, so that a weekly refresh leaves the earlier dates alone.

    Tables named in ``by`` are dealt out into ``PARTS`` folders by a hash of that key and sorted by it, so that a look-up
    reads one folder, and of its files the row groups that can hold the key.
    """
    for name, df in tables.items():
        where = f"{path}/{name}/as_of={as_of}"
        if key := (by or {}).get(name):
            dealt = df.withColumn("part_", _part(F.col(key).cast("string")))
            dealt.repartition(PARTS, "part_").sortWithinPartitions("part_", key).write.mode("overwrite").partitionBy("part_").parquet(where)
        else:
            df.write.mode("overwrite").parquet(where)


def lookup(spark: SparkSession, path: str, name: str, as_of: str | None = None, **keys) -> DataFrame:
    """Rows of a published table by key, of one date or the latest; date, part and key filters reach the scan."""
    df = spark.read.parquet(f"{path}/{name}")
    if as_of is None:
        as_of = df.agg(F.max("as_of")).collect()[0][0]
    df = df.filter(F.col("as_of") == F.lit(as_of))
    if "part_" in df.columns and keys:
        parts = spark.range(1).select(*[_part(F.lit(str(v))).alias(k) for k, v in keys.items()]).collect()[0]
        df = df.filter(F.col("part_").isin(*set(parts))).drop("part_")
    for k, v in keys.items():
        df = df.filter(F.col(k) == F.lit(v))
    return df
