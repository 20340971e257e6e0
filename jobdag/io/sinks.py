"""Writers: partitioned and bucketed tables."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def write_edges(edges: DataFrame, path: str) -> None:
    """Edges by the day they were written, so that a window of days reads only its own folders."""
    edges.withColumn("write_day", F.to_date("write_ts")).write.mode("overwrite").partitionBy("write_day").parquet(path)


def save_bucketed(df: DataFrame, table: str, by: str, buckets: int = 64) -> None:
    """A table whose joins and aggregations on ``by`` need no exchange."""
    df.write.mode("overwrite").bucketBy(buckets, by).sortBy(by).saveAsTable(table)
