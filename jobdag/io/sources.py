"""Readers with a declared schema, and a synthetic log source."""

from __future__ import annotations

import random

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

from jobdag.schema import SCHEMAS, validate


def read_table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def read_log(spark: SparkSession, path: str, name: str, fmt: str = "parquet") -> DataFrame:
    """An external log of a known schema from parquet, orc, csv or json; text formats are parsed by that schema."""
    reader = spark.read.format(fmt)
    if fmt in ("csv", "json"):
        reader = reader.schema(SCHEMAS[name]).option("mode", "FAILFAST")
        if fmt == "csv":
            reader = reader.option("header", "true")
    return validate(reader.load(path), name)


def _synthetic(jobs: int, fan_in: int, depth: int, seed: int, part: int, parts: int):
    """Layered random dependencies: a job reads up to fan_in files of the layer above it."""
    width = max(1, jobs // max(1, depth))
    for j in range(part, jobs, parts):
        rng = random.Random(f"{seed}/{j}")
        layer = j // width
        if layer:
            for _ in range(rng.randint(1, fan_in)):
                yield (j, (layer - 1) * width + rng.randrange(width))


class SyntheticEdges(DataSource):
    """``spark.read.format('jobdag_synth')`` -> (job, dep_on); options jobs, fan_in, depth, seed, partitions."""

    @classmethod
    def name(cls) -> str:
        return "jobdag_synth"

    def schema(self) -> str:
        return "job long, dep_on long"

    def reader(self, schema) -> DataSourceReader:
        o = self.options
        jobs, fan_in, depth, seed, parts = (int(o.get(k, d)) for k, d in (("jobs", 1000), ("fan_in", 2), ("depth", 8), ("seed", 1), ("partitions", 4)))
        make = _synthetic

        class Reader(DataSourceReader):
            def partitions(self):
                return [InputPartition(i) for i in range(parts)]

            def read(self, partition):
                yield from make(jobs, fan_in, depth, seed, partition.value, parts)

        return Reader()


def register(spark: SparkSession) -> None:
    spark.dataSource.register(SyntheticEdges)
