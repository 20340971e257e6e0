"""The order trace: an order is a job, its distinct line items are file operations, returned ones are downloads."""

from __future__ import annotations

from pyspark.sql import SparkSession
from pyspark.sql import functions as F

from jobdag.io.sources import read_table
from jobdag.traces import Trace


def load(spark: SparkSession, sf_dir: str) -> Trace:
    orders, items = read_table(spark, sf_dir, "orders"), read_table(spark, sf_dir, "lineitem")
    owners = read_table(spark, sf_dir, "customer").join(F.broadcast(read_table(spark, sf_dir, "nation")), F.col("c_nationkey") == F.col("n_nationkey"))
    owners = owners.select(F.col("c_custkey").alias("o_custkey"), F.col("c_nationkey").alias("org"), F.col("n_regionkey").alias("queue"))
    size = items.groupBy(F.col("l_orderkey").alias("o_orderkey")).agg(F.count(F.lit(1)).alias("lines"), F.sum("l_quantity").alias("quantity"))
    jobs = (
        orders.join(owners, "o_custkey")
        .join(size, "o_orderkey", "left")
        .select(
            F.col("o_orderkey").alias("job_id"), F.col("o_custkey").cast("string").alias("template_id"), F.col("o_custkey").alias("user_id"), "org", "queue",
            (6 - F.substring("o_orderpriority", 1, 1).cast("int")).alias("priority"), F.lit("order").alias("stage"),
            F.col("o_orderdate").alias("submit_ts"), F.col("o_orderdate").alias("complete_ts"),
            (60 * F.floor(F.coalesce("quantity", F.lit(0.0)))).cast("long").alias("runtime_s"), (1 + F.coalesce("lines", F.lit(0))).cast("int").alias("units"),
        )
    )
    touched = items.select("l_orderkey", "l_partkey", "l_returnflag").filter("l_returnflag in ('N', 'A')").distinct()
    ops = touched.join(orders.select("o_orderkey", "o_orderdate"), F.col("l_orderkey") == F.col("o_orderkey")).select(
        (F.col("l_orderkey") * 1_000_003 + F.col("l_partkey") * 2 + (F.col("l_returnflag") == "N").cast("int")).alias("op_id"),
        F.col("l_orderkey").alias("job_id"), F.when(F.col("l_returnflag") == "N", "W").otherwise("R").alias("kind"),
        F.concat(F.lit("part/"), F.col("l_partkey")).alias("file_id"), F.col("o_orderdate").alias("op_ts"),
    )
    downloads = items.filter("l_returnflag = 'R'").select((F.col("l_orderkey") * 100 + F.col("l_linenumber")).alias("dl_id"), F.lit(None).cast("long").alias("user_id"), F.concat(F.lit("part/"), F.col("l_partkey")).alias("file_id"), F.col("l_shipdate").alias("dl_ts"))
    return Trace(jobs, ops, downloads)


ORACLE = """
op as (select distinct l_orderkey job_id, case l_returnflag when 'N' then 'W' else 'R' end kind, 'part/'||l_partkey file_id, o_orderdate op_ts
  from lineitem join orders on l_orderkey = o_orderkey where l_returnflag in ('N', 'A')),
jl as (select o_orderkey job_id, cast(o_custkey as varchar) template_id, o_custkey user_id, 6 - cast(o_orderpriority[1:1] as int) priority, o_orderdate submit_ts, o_orderdate complete_ts from orders)"""
