"""Cutting lineage by tables in a folder that every executor sees.

A written table, unlike a checkpointed plan, is computed once, keeps its true size for the planner, and does not carry
the size estimates of all earlier rounds along (those multiply with each join of a loop).
"""

from __future__ import annotations

import atexit
import shutil
import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession

_OWN: list[str] = []
_WRITTEN: list[str] = []


def shared_dir(spark: SparkSession) -> str:
    """spark.checkpoint.dir; a folder of our own only where a local session names none (tests)."""
    named = spark.conf.get("spark.checkpoint.dir", None)
    if named:
        return named.rstrip("/")
    if not spark.sparkContext.master.startswith("local"):
        raise ValueError("spark.checkpoint.dir must name a folder that all executors see")
    if not _OWN:
        _OWN.append(tempfile.mkdtemp(prefix="jobdag-"))
        atexit.register(shutil.rmtree, _OWN[0], ignore_errors=True)
    return _OWN[0]


def scratch(spark: SparkSession, what: str) -> str:
    path = f"{shared_dir(spark)}/{what}-{uuid.uuid4().hex}"
    _WRITTEN.append(path)
    return path


def _on_store(spark: SparkSession, path: str):
    p = spark._jvm.org.apache.hadoop.fs.Path(path)
    return p.getFileSystem(spark._jsc.hadoopConfiguration()), p


def exists(spark: SparkSession, path: str) -> bool:
    store, p = _on_store(spark, path)
    return store.exists(p)


def clean(spark: SparkSession) -> int:
    """Delete the scratch tables of this process; how many there were. For when no result is read any more."""
    n = len(_WRITTEN)
    for path in _WRITTEN:
        store, p = _on_store(spark, path)
        store.delete(p, True)
    _WRITTEN.clear()
    return n


def cut(df: DataFrame, by: str | None = None) -> DataFrame:
    """``by``: a column of few values, each of which gets a folder of its own."""
    path = scratch(df.sparkSession, "cut")
    (df.write.partitionBy(by) if by else df.write).parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)
