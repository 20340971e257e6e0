"""Registry: query name -> Spark function and, where there is one, its DuckDB twin."""

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

FLAGSHIP = "aggregate_value"
QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
ORACLES: dict[str, str] = {}


def _load() -> None:
    from jobdag.catalog import graph, labels, lineage, predict, relational, sched, streams  # noqa: F401


_load()
