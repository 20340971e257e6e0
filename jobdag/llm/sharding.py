"""Rendezvous hashing of stable record keys over weighted shards, in SQL functions only.

Each record goes to the shard s for which -ln(u(key, s)) / weight(s) is least, u being a uniform hash of key and
shard. Nothing else decides, so a further shard can only win records for itself, and a shard of weight w gets
w / sum(weights) of the keys. No shuffle is needed to place a record.

Cases: a null key is one key like any other; null text has size 8 and the checksum of no bytes; repeated rows share a
shard and get slots of their own; an empty table gives an empty result; other columns pass through ``assign_shards``.
"""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from jobdag.llm.common import cut


def _cost(key: Column, shard: Column, weights: Column | None, seed: int) -> Column:
    bits = F.shiftrightunsigned(F.xxhash64(key, F.lit(seed), shard), 11)
    waiting = -F.log((bits.cast("double") + 0.5) / F.lit(float(1 << 53)))
    return waiting if weights is None else waiting / F.element_at(weights, shard + 1)


def shard_of(key: Column, shards: int | Sequence[float], seed: int = 0) -> Column:
    """The winning shard: ``shards`` is a count of equal shards or their positive weights."""
    n = shards if isinstance(shards, int) else len(shards)
    if n < 1 or not isinstance(shards, int) and min(shards) <= 0:
        raise ValueError("at least one shard, and positive weights, are needed")
    weights = None if isinstance(shards, int) else F.array(*[F.lit(float(w)) for w in shards])
    bids = F.transform(F.sequence(F.lit(0), F.lit(n - 1)), lambda s: F.struct(_cost(key, s, weights, seed).alias("cost"), s.alias("shard")))
    return F.array_min(bids)["shard"]


def assign_shards(df: DataFrame, key: str, shards: int | Sequence[float], *, seed: int = 0, into: str = "shard") -> DataFrame:
    """``df`` with one more column; a column already named ``into`` is replaced."""
    return df.withColumn(into, shard_of(df[key], shards, seed))


def number_slots(placed: DataFrame) -> DataFrame:
    """Gapless ``slot`` from 0 inside each ``shard``.

    The rows are first cut to shared storage, which fixes their partitions; a slot is the count of the shard's rows in
    earlier partitions plus the rank inside (shard, partition). So no window holds more than one partition's rows of
    one shard, however few shards or hot keys there are.
    """
    fixed = cut(placed).withColumn("part_", F.spark_partition_id()).withColumn("row_", F.monotonically_increasing_id())
    before = Window.partitionBy("shard").orderBy("part_").rowsBetween(Window.unboundedPreceding, -1)
    starts = fixed.groupBy("shard", "part_").agg(F.count(F.lit(1)).alias("n")).select("shard", "part_", F.coalesce(F.sum("n").over(before), F.lit(0)).alias("start_"))
    rank = F.row_number().over(Window.partitionBy("shard", "part_").orderBy("row_")) - 1
    return fixed.withColumn("rank_", rank).join(starts, ["shard", "part_"]).withColumn("slot", F.col("start_") + F.col("rank_")).drop("part_", "row_", "rank_", "start_")


def shard_documents(documents: DataFrame, shards: int = 24, seed: int = 0) -> DataFrame:
    """One row per document: where it goes, where it would go with one more shard, and its place in the shard.

    ``slot`` follows the rows' order in the input's partitions.
    """
    data = F.coalesce(F.col("text"), F.lit("")).cast("binary")
    placed = documents.select(
        "doc_id",
        (F.octet_length(data).cast("long") + 8).alias("size"),
        F.crc32(data).cast("long").alias("text_crc32"),
        F.lit("key").alias("law"),
        shard_of(F.col("doc_id"), shards, seed).cast("int").alias("shard"),
        shard_of(F.col("doc_id"), shards + 1, seed).cast("int").alias("grown_shard"),
    )
    out = number_slots(placed)
    return out.select("doc_id", "size", "text_crc32", "law", "shard", F.col("slot").cast("long").alias("slot"), "grown_shard")
