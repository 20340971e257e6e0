"""Mixing sources to target weights by Sainte-Lague apportionment of equal-token blocks.

A source's documents are dealt to shards by a seeded hash of id and text (rows without an id spread too) and laid end to end there; the shard's words are cut into
blocks of one length, ``BLOCK`` words. The divisor method with odd divisors (1, 3, 5, ...) allots block seats to sources by
their targets, then each source's seats to its shards, which makes the quotas integers. A source too small for
``MIN_BLOCKS`` such blocks has shorter ones of its own and its target rounded to them, which leaves all others as they are. In a shard of n blocks a quota q
means q // n whole passes and q % n further blocks, picked by a seeded affine permutation of the block numbers.
A document gets the words of the picked blocks that fall on it, so a block may cut it.

Only the source table and the (source, shard) table reach the driver; both have checked sizes: the second has at
most one row per source and ``MAX_SHARDS`` more. Everything per document is a window over one shard.

Cases: null text has size 0; the null source is a source, last in order; documents without words get 0; a table
without words gives targets of 0; repeated rows are separate documents; ties are ordered by the row's own values.
"""

from __future__ import annotations

import heapq
import itertools
import math
from collections.abc import Sequence
from dataclasses import dataclass

import numpy as np
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from jobdag.llm.common import WORD, cut

WEIGHTS = (5.0, 2.0, 1.0)
TOTAL_SHARE = 1.5
MOST_PASSES = 2.0
BLOCK = 256
MIN_BLOCKS = 16
LEAST_BLOCK = 32
SHARD_WORDS = 2_000_000
MAX_SHARDS = 200_000
MAX_SOURCES = 1_000_000


def targets(sizes: Sequence[int], weights: Sequence[float], total: float, most: float = MOST_PASSES) -> list[float]:
    """``total`` shared by weight; no source above ``most`` times its size, what it can't take goes to the others by weight."""
    out, open_, rest = [0.0] * len(sizes), set(range(len(sizes))), float(total)
    while open_:
        unit = rest / sum(weights[i] for i in open_)
        full = [i for i in sorted(open_) if unit * weights[i] > most * sizes[i]]
        if not full:
            for i in open_:
                out[i] = unit * weights[i]
            break
        for i in full:
            out[i] = most * sizes[i]
            rest -= out[i]
            open_.remove(i)
    return out


def sainte_lague(votes: Sequence[float], seats: int, caps: Sequence[int]) -> np.ndarray:
    """Seats by highest quotients votes / (2 s + 1), none above its cap; ties go to the earlier entry.

    A divisor is bisected that gives almost all seats at once; a heap deals out the rest, so the number of seats does
    not matter to the cost.
    """
    v, cap = np.asarray(votes, dtype=np.float64), np.asarray(caps, dtype=np.int64)
    cap = np.where(v > 0, cap, 0)
    seats = int(min(seats, cap.sum()))
    if seats <= 0:
        return np.zeros(len(v), dtype=np.int64)
    given = lambda divisor: np.minimum(cap, np.floor(v / divisor + 0.5)).astype(np.int64)
    low, high = 0.0, 2.0 * v.max() + 1.0  # at high nobody gets a seat
    for _ in range(200):
        mid = (low + high) / 2
        if mid in (low, high):
            break
        low, high = (mid, high) if given(mid).sum() > seats else (low, mid)
    out = given(high)
    heap = [(-v[i] / (2 * out[i] + 1), i) for i in np.flatnonzero(out < cap)]
    heapq.heapify(heap)
    for _ in range(seats - int(out.sum())):
        _, i = heapq.heappop(heap)
        out[i] += 1
        if out[i] < cap[i]:
            heapq.heappush(heap, (-v[i] / (2 * out[i] + 1), i))
    return out


def _stride(n: int, seed: int, at: int) -> tuple[int, int]:
    """Of a permutation b -> (b * a + c) mod n: a is prime to n and near its golden section."""
    rng = np.random.default_rng([seed, at, n])
    a = max(1, int(n * 0.6180339887) + int(rng.integers(0, max(1, n // 8))))
    while math.gcd(a, n) != 1:
        a += 1
    return a % n if n > 1 else 0, int(rng.integers(0, n))


@dataclass(frozen=True)
class MixPlan:
    """Small tables: a row per source, and a row per (source, shard) with its quota; a source has its block length in words."""

    sources: DataFrame
    shards: DataFrame


def block_of(size: int, block: int = BLOCK) -> int:
    """The block length of a source of so many words."""
    return max(1, min(block, max(LEAST_BLOCK, size // MIN_BLOCKS), size))


def _placed(rows: DataFrame, sources: DataFrame) -> DataFrame:
    """Rows (source, key, size, ...) with their source's figures and their shard."""
    joined = rows.join(F.broadcast(sources), rows["source"].eqNullSafe(sources["of_source"])).drop("of_source")
    return joined.withColumn("shard_no", F.pmod("key", "n_shards"))


def plan_mix(words: DataFrame, *, weights: Sequence[float] = WEIGHTS, total_share: float = TOTAL_SHARE, most: float = MOST_PASSES, block: int = BLOCK, shard_words: int = SHARD_WORDS, seed: int = 0) -> MixPlan:
    """The quotas for rows (source, key, size)."""
    spark = words.sparkSession
    found = words.groupBy("source").agg(F.sum("size").alias("n")).limit(MAX_SOURCES + 1).collect()
    if len(found) > MAX_SOURCES:
        raise ValueError(f"more than {MAX_SOURCES} sources")
    found.sort(key=lambda r: (r[0] is None, r[0] or ""))  # Python orders strings by code point
    sizes = [int(r[1]) for r in found]
    total = sum(sizes)
    goal = targets(sizes, [weights[i % len(weights)] for i in range(len(found))], total_share * total, most)
    lengths = [block_of(n, block) for n in sizes]
    per_shard = max(shard_words, -(-total // MAX_SHARDS))
    spread = [max(1, -(-n // per_shard)) for n in sizes]
    rows = [(r[0], i, sizes[i], goal[i], spread[i], lengths[i]) for i, r in enumerate(found)]
    sources = spark.createDataFrame(rows, "of_source string, source_no int, source_size long, target double, n_shards long, block long")
    parts = sorted(_placed(words, sources).groupBy("source_no", "shard_no").agg(F.sum("size").alias("n")).collect())
    common = [g if b == block else 0.0 for g, b in zip(goal, lengths, strict=True)]
    most_seats = [int(most * -(-n // b)) for n, b in zip(sizes, lengths, strict=True)]
    seats = sainte_lague(common, round(sum(common) / block), most_seats)
    for i, b in enumerate(lengths):
        if b != block:
            seats[i] = min(most_seats[i], round(goal[i] / b))
    quotas = []
    for source, own in itertools.groupby(parts, key=lambda p: p[0]):
        own = list(own)
        blocks = [-(-int(p[2]) // lengths[source]) for p in own]
        given = sainte_lague([int(p[2]) for p in own], int(seats[source]), [int(most * b) for b in blocks])
        for p, b, q in zip(own, blocks, given.tolist(), strict=True):
            a, c = _stride(b, seed, (source << 20) + p[1]) if b else (0, 0)
            quotas.append((source, p[1], max(1, b), q, q // b if b else 0, q % b if b else 0, a, c))
    shards = spark.createDataFrame(quotas, "source_no int, shard_no long, n_blocks long, quota long, passes long, picks long, stride long, offset long")
    return MixPlan(sources, shards)


def apply_mix(rows: DataFrame, plan: MixPlan) -> DataFrame:
    """Rows (doc_id, source, key, size, ...) with source_size, target, taken, and what makes it up: whole ``passes`` and
    ``extra_words``, the [at, n] word ranges of the picked blocks in the last, partial pass."""
    block = F.col("block")
    line = Window.partitionBy("source_no", "shard_no").orderBy("key", "doc_id", "size").rowsBetween(Window.unboundedPreceding, -1)
    laid = _placed(rows, plan.sources).withColumn("start", F.coalesce(F.sum("size").over(line), F.lit(0))).join(plan.shards, ["source_no", "shard_no"])
    end = F.col("start") + F.col("size")
    picked = F.filter(
        F.sequence(F.floor(F.col("start") / block), F.floor((end - 1) / block)),
        lambda b: F.pmod(b * F.col("stride") + F.col("offset"), F.col("n_blocks")) < F.col("picks"),
    )
    spans = F.transform(
        picked,
        lambda b: F.struct(
            (F.greatest(b * block, F.col("start")) - F.col("start")).cast("long").alias("at"),
            (F.least((b + 1) * block, end) - F.greatest(b * block, F.col("start"))).cast("long").alias("n"),
        ),
    )
    none = F.array().cast("array<struct<at:bigint,n:bigint>>")
    spanned = laid.withColumn("extra_words", F.when((F.col("size") > 0) & (F.col("picks") > 0), spans).otherwise(none))
    return spanned.withColumn("taken", F.col("passes") * F.col("size") + F.aggregate("extra_words", F.lit(0).cast("long"), lambda s, x: s + x["n"]))


def _sized(documents: DataFrame, seed: int, *more) -> DataFrame:
    n = F.coalesce(F.regexp_count("text", F.lit(WORD)), F.lit(0)).cast("long")
    return documents.select("doc_id", "source", n.alias("size"), F.xxhash64("doc_id", "text", F.lit(seed)).alias("key"), *more)


def mix_documents(documents: DataFrame, *, seed: int = 0, **how) -> DataFrame:
    """One row per document: how many of its words the mix takes, repeats counted."""
    sized = cut(_sized(documents, seed))
    return apply_mix(sized, plan_mix(sized, seed=seed, **how)).select("doc_id", "source", "size", "source_size", "target", "taken")


def mixed_rows(documents: DataFrame, *, seed: int = 0, **how) -> DataFrame:
    """The mix itself: each document once for every whole pass, and once more with the words of its picked blocks.

    A partial pass that covers the whole document keeps its text as it is; else the text is the picked words joined by
    spaces, and n_chars (if there is one) their length. Columns are those of the input; one shuffle moves the texts.
    """
    plan = plan_mix(cut(_sized(documents, seed)), seed=seed, **how)
    laid = apply_mix(_sized(documents, seed, F.struct(*documents.columns).alias("doc")), plan)
    extra = F.aggregate("extra_words", F.lit(0).cast("long"), lambda s, x: s + x["n"])
    whole = F.array_repeat(F.lit(None).cast("array<struct<at:bigint,n:bigint>>"), F.col("passes").cast("int"))
    last = F.when(extra == 0, F.array().cast("array<array<struct<at:bigint,n:bigint>>>")).when(extra == F.col("size"), F.array(F.lit(None).cast("array<struct<at:bigint,n:bigint>>"))).otherwise(F.array("extra_words"))
    copies = laid.filter(F.col("taken") > 0).select("doc", F.explode(F.concat(whole, last)).alias("only"))
    words = F.regexp_extract_all(F.col("doc.text"), F.lit(f"({WORD})"))
    excerpt = F.concat_ws(" ", F.flatten(F.transform("only", lambda x: F.slice(words, (x["at"] + 1).cast("int"), x["n"].cast("int")))))
    text = F.when(F.col("only").isNull(), F.col("doc.text")).otherwise(excerpt)
    out = copies.select("doc", text.alias("cut_text"), F.col("only").isNull().alias("is_whole"))
    changed = {"text": F.col("cut_text"), "n_chars": F.when(F.col("is_whole"), F.col("doc.n_chars")).otherwise(F.length("cut_text"))} if "n_chars" in documents.columns else {"text": F.col("cut_text")}
    kinds = dict(documents.dtypes)
    return out.select(*[changed[c].cast(kinds[c]).alias(c) if c in changed else F.col(f"doc.`{c}`").alias(c) for c in documents.columns])
