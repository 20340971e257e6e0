"""Adapters from the given tables to the logs that the methods read."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession


@dataclass(frozen=True)
class Trace:
    jobs: DataFrame
    ops: DataFrame
    downloads: DataFrame


def load_trace(spark: SparkSession, sf_dir: str, kind: str = "activity", **how) -> Trace:
    from jobdag.traces import activity, orders

    return {"activity": activity.load, "orders": orders.load}[kind](spark, sf_dir, **how)
