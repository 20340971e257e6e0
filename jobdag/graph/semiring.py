"""What a multi-hop analysis computes along paths: a weight for each edge, a product along a path, a sum over paths."""

from __future__ import annotations

import itertools
from collections.abc import Callable
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F


@dataclass(frozen=True)
class AggSpec:
    """``weight`` of an edge, from its row and the window of its job's in-edges; ``along`` joins two stretches of a path;
    ``across`` is an aggregate function over paths; ``fold`` is the same for two values (for the law check);
    ``close`` aggregates over all downstream jobs of a job, from (weight, attribute) columns.

    The sums run in any order over partial groups, so ``across`` must be associative and commutative, ``along``
    associative, and ``along`` must distribute over ``across``.
    """

    name: str
    weight: Callable[[], Column]
    along: Callable[[Column, Column], Column]
    across: Callable[[Column], Column]
    fold: Callable[[Column, Column], Column]
    close: Callable[[Column, Column], Column] | None = None


def _in_edges() -> Column:
    return F.count(F.lit(1)).over(Window.partitionBy("job"))


def _plus(a, b):
    return a + b


def _times(a, b):
    return a * b


def share() -> AggSpec:
    """Credit: each of a job's N inputs gets 1/N of what the job is worth."""
    return AggSpec("share", lambda: F.lit(1.0) / _in_edges(), _times, F.sum, _plus, lambda w, v: F.sum(w * v))


def reach() -> AggSpec:
    """Plain transitive closure."""
    return AggSpec("reach", lambda: F.lit(1.0), F.least, F.max, F.greatest, lambda w, v: F.sum(v))


def count() -> AggSpec:
    """Numbers of paths."""
    return AggSpec("count", lambda: F.lit(1.0), _times, F.sum, _plus)


def hops_min() -> AggSpec:
    return AggSpec("hops_min", lambda: F.lit(1.0), _plus, F.min, F.least)


def hops_max() -> AggSpec:
    return AggSpec("hops_max", lambda: F.lit(1.0), _plus, F.max, F.greatest)


def bottleneck(weight: Callable[[], Column] | None = None) -> AggSpec:
    """The weakest link of the best path."""
    return AggSpec("bottleneck", weight or (lambda: F.lit(1.0) / _in_edges()), F.least, F.max, F.greatest)


def likeliest(weight: Callable[[], Column] | None = None) -> AggSpec:
    """The product along the best path."""
    return AggSpec("likeliest", weight or (lambda: F.lit(1.0) / _in_edges()), _times, F.max, F.greatest)


def priority_lift() -> AggSpec:
    """Reach, closed by the greatest priority of all downstream jobs: what an upstream job should be raised to."""
    return AggSpec("priority_lift", lambda: F.lit(1.0), F.least, F.max, F.greatest, lambda w, v: F.max(v))


PRESETS = {f.__name__: f for f in (share, reach, count, hops_min, hops_max, bottleneck, likeliest, priority_lift)}


def weigh(edges: DataFrame, spec: AggSpec) -> DataFrame:
    """edges (job, dep_on, ...) with ``wt``; one row a pair."""
    return edges.withColumn("wt", spec.weight().cast("double"))


def weigh_lists(edges: DataFrame, weights: Callable[[Column], Column]) -> DataFrame:
    """Weights from a function of the whole list of a job's inputs, which returns as many values, in order."""
    lists = edges.groupBy("job").agg(F.sort_array(F.collect_list("dep_on")).alias("ins"))
    return lists.select("job", F.explode(F.arrays_zip(F.col("ins").alias("dep_on"), weights(F.col("ins")).alias("wt"))).alias("e")).select("job", "e.dep_on", F.col("e.wt").cast("double").alias("wt"))


def broken_laws(triples: DataFrame, specs: list[AggSpec]) -> DataFrame:
    """(preset, law, n_broken) over (a, b, c): on how many triples each law of each spec fails; one pass."""
    a, b, c = (F.col(x) for x in "abc")
    counts, names = [], []
    for spec in specs:
        along, fold = spec.along, spec.fold
        laws = {
            "across is associative": (fold(fold(a, b), c), fold(a, fold(b, c))),
            "across is commutative": (fold(a, b), fold(b, a)),
            "along is associative": (along(along(a, b), c), along(a, along(b, c))),
            "along distributes from the left": (along(a, fold(b, c)), fold(along(a, b), along(a, c))),
            "along distributes from the right": (along(fold(a, b), c), fold(along(a, c), along(b, c))),
        }
        for law, (x, y) in laws.items():
            names.append((spec.name, law))
            counts.append(F.coalesce(F.sum((F.abs(x - y) > 1e-9).cast("long")), F.lit(0)).alias(f"n{len(counts)}"))
    told = F.array(*[F.struct(F.lit(p).alias("preset"), F.lit(law).alias("law"), F.col(f"n{i}").alias("n_broken")) for i, (p, law) in enumerate(names)])
    return triples.agg(*counts).select(F.explode(told).alias("x")).select("x.*")


def check_semiring(spark: SparkSession, spec: AggSpec, samples: tuple[float, ...] = (0.0, 0.25, 0.5, 1.0, 2.0, 3.0)) -> list[str]:
    """The laws that fail on some triple of samples."""
    triples = spark.createDataFrame(list(itertools.product(samples, repeat=3)), "a double, b double, c double")
    return [r.law for r in broken_laws(triples, [spec]).collect() if r.n_broken]
