"""Functions for SQL users: temp views of every method, scalar, aggregate and table functions."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.functions import pandas_udf, udtf


def value_at_expr(steps, at):
    """The value left at an instant, from an array of (t, loss): built-in functions only."""
    return F.aggregate(F.filter(steps, lambda x: x["t"] > at), F.lit(0.0), lambda s, x: s + x["loss"])


def templated_name_udf():
    """The twin of classify.recurrence.templated_name, for tests of that."""

    def fold(names: pd.Series) -> pd.Series:
        return names.str.lower().str.replace(r"\d{4}-?\d{2}-?\d{2}", "<date>", regex=True).str.replace(r"\d+", "<n>", regex=True)

    return pandas_udf(fold, "string")


def sum_paths():
    """A path aggregate in Python; the slow way for what isn't a built-in aggregate."""

    def total(weights: pd.Series) -> float:
        return float(weights.sum())

    return pandas_udf(total, "double")


class ScenarioGrid:
    """Rows of a scenario grid from comma-separated lists, for SQL"""

    def eval(self, policies: str, capacities: str, shifts: str):
        for p in policies.split(","):
            for c in capacities.split(","):
                for s in shifts.split(","):
                    yield p.strip(), float(c), float(s)


def register(spark: SparkSession) -> None:
    spark.udf.register("templated_name", templated_name_udf())
    spark.udf.register("sum_paths", sum_paths())
    spark.udtf.register("scenario_grid", udtf(ScenarioGrid, returnType="policy string, capacity double, shift double"))


def register_views(spark: SparkSession, sf_dir: str, prefix: str = "jobdag_") -> list[str]:
    """job_log, op_log, download_log, edges, closure and values as temp views of lazily computed plans."""
    from jobdag import value as V
    from jobdag.graph.closure import closure
    from jobdag.graph.semiring import share
    from jobdag.lineage.edges import attribute_downloads, derive_edges
    from jobdag.traces import load_trace

    trace = load_trace(spark, sf_dir)
    edges = derive_edges(trace.ops)
    pairs = closure(edges, share(), omega=V.OMEGA, jobs=trace.jobs)
    local = V.local_value(attribute_downloads(trace.downloads, trace.ops), trace.jobs)
    views: dict[str, DataFrame] = {"job_log": trace.jobs, "op_log": trace.ops, "download_log": trace.downloads, "edges": edges, "closure": pairs, "job_values": V.aggregate_value(pairs, local)}
    for name, df in views.items():
        df.createOrReplaceTempView(prefix + name)
    return [prefix + n for n in views]
