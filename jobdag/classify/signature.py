"""Scripts that are the same or nearly so: exact groups, and MinHash with banding verified by exact Jaccard."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from jobdag.storage import cut


def exact_groups(scripts: DataFrame) -> DataFrame:
    """(first_id, n) of scripts equal but for case and blanks"""
    text = F.trim(F.regexp_replace(F.lower("text"), r"\s+", " "))
    return scripts.groupBy(F.md5(text).alias("k")).agg(F.min("doc_id").alias("first_id"), F.count(F.lit(1)).alias("n")).filter("n > 1").drop("k")


def script_signature(scripts: DataFrame, *, shingle: int = 3, n_hash: int = 64) -> DataFrame:
    """(doc_id, tokens, signature): distinct word shingles and their MinHash values, in SQL functions"""
    words = F.filter(F.split(F.lower("text"), r"\s+"), lambda w: w != "")
    last = F.greatest(F.size("w") - shingle, F.lit(0))
    grams = F.array_distinct(F.transform(F.sequence(F.lit(0), last), lambda i: F.array_join(F.slice("w", i + 1, shingle), " ")))
    held = scripts.select("doc_id", words.alias("w")).filter(F.size("w") > 0).select("doc_id", grams.alias("tokens"))
    hashed = held.withColumn("h", F.transform("tokens", lambda x: F.xxhash64(x)))
    # One pass over the hashes with all minima: inside a transform over k, the planner would put what makes them, for every k.
    none = F.array_repeat(F.lit(2**63 - 1).cast("long"), n_hash)
    sign = F.aggregate("h", none, lambda least, x: F.transform(least, lambda m, i: F.least(m, F.xxhash64(x, i + 1))))
    return hashed.select("doc_id", "tokens", sign.alias("signature"))


def distinct_scripts(signatures: DataFrame) -> DataFrame:
    """(doc_id, rep): scripts of equal shingle sets have the least of their ids as representative"""
    key = F.md5(F.concat_ws("\n", F.array_sort("tokens")))
    keyed = cut(signatures.select("doc_id", key.alias("k")))
    return keyed.join(keyed.groupBy("k").agg(F.min("doc_id").alias("rep")), "k").select("doc_id", "rep")


def similar_scripts(signatures: DataFrame, *, bands: int = 16, sim_min: float = 0.8, block: int = 512) -> DataFrame:
    """(script_a, script_b, jaccard) of representatives that share a band and are similar enough by exact Jaccard.

    Equal sets are compared once (distinct_scripts tells whom a representative stands for). A band that very many share
    is compared in blocks of about ``block`` members, dealt out by pair of blocks.
    """
    # Representatives and bands are written, since each reading would make shingles and signatures anew.
    reps = signatures.join(cut(distinct_scripts(signatures).filter("doc_id = rep").select("doc_id")), "doc_id", "left_semi")
    rows = F.floor(F.size("signature") / bands).cast("int")
    band = F.transform(F.sequence(F.lit(0), F.lit(bands - 1)), lambda b: F.xxhash64(b, F.slice("signature", (b * rows + 1).cast("int"), rows)))
    keyed = cut(reps.select("doc_id", F.explode(band).alias("band")))
    sized = keyed.groupBy("band").agg(F.ceil(F.count(F.lit(1)) / block).cast("int").alias("blocks"), F.count(F.lit(1)).alias("n")).filter("n > 1").drop("n")
    own = keyed.join(sized, "band").withColumn("own", F.pmod(F.xxhash64("doc_id"), F.col("blocks")).cast("int"))
    dealt = own.withColumn("other", F.explode(F.sequence(F.lit(0), F.col("blocks") - 1)))
    x = dealt.select("band", F.least("own", "other").alias("i"), F.greatest("own", "other").alias("j"), "own", "doc_id")
    # Two scripts of one block meet in that block's pair with itself, two of different blocks in the pair of the two.
    meet = (F.col("x.own") != F.col("y.own")) | (F.col("x.i") == F.col("x.j"))
    pairs = x.alias("x").join(x.alias("y"), ["band", "i", "j"]).filter((F.col("x.doc_id") < F.col("y.doc_id")) & meet).select(F.col("x.doc_id").alias("script_a"), F.col("y.doc_id").alias("script_b")).distinct()
    a, b = (reps.select(F.col("doc_id").alias(f"script_{k}"), F.col("tokens").alias(k)) for k in "ab")
    sim = F.size(F.array_intersect("a", "b")) / F.size(F.array_union("a", "b"))
    return pairs.join(a, "script_a").join(b, "script_b").withColumn("jaccard", F.round(sim, 6)).filter(F.col("jaccard") >= sim_min).select("script_a", "script_b", "jaccard")
