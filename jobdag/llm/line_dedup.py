"""Line deduplication within an edit bound, by a deletion-neighbourhood join in SQL functions only.

Two lines within one edit share a variant: equal lines of the same length with the same character deleted, or a line
and a longer one with one character deleted. Lines that share a variant are grouped by its hash, the earliest line of
a group is kept and the others are checked against it by edit distance and go. Equal lines go but for the first.

A variant for every character of every line would be many times the text, so exact sieves come first. Lines within
one edit have the same first or the same second half; then, the other half cut in ``PARTS``, everything but one part
the same. Only for lines that share such a remainder with a different line, and only inside that part, are the
deletions made. A sieve drops no pair within the bound. Groups are never paired up: each sends its least and is joined back.

``max_edits`` is that bound. 0 leaves equal lines only; for 2 and more there are no sieves: all variants of up to so many
deleted or masked characters are made, n ** max_edits of them for a line of n characters.

A line is what stands between newlines, without blanks at either end; those under ``min_near`` characters have
no near lines, and go as later equals only from ``min_exact`` characters on (1: every line that is not blank). Lines are
equal if two checksums, 96 bits together, are. The order is (doc_id, checksum of the text, line number). A line goes if
an earlier one of the input lies within the bound, whether or not that one goes itself.

Cases: null and empty texts have no lines to judge; null doc_ids come first in order; rows of one doc_id (or of none)
with different texts are different documents; repeated rows hold the same lines at the same places and don't remove
each other; very long lines are compared whole; an empty table stays empty.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from jobdag.llm.common import name_not_in, shared_path

MIN_CHARS = 16
PARTS = 16
_BLANKS = " \t\r\x0b\x0c"


#: What a line is found by, and what tells its document from others.
KEY, OWN = ["h", "c"], ["doc_id", "t"]


def _own() -> list[Column]:
    return [F.col("doc_id"), F.xxhash64("text").alias("t")]


def _lines(documents: DataFrame, min_exact: int, min_near: int) -> DataFrame:
    split = F.posexplode(F.split(F.coalesce("text", F.lit("")), "\n"))
    out = documents.select(*_own(), split.alias("line_no", "whole")).select(*OWN, "line_no", F.expr(f"trim(both '{_BLANKS}' from whole)").alias("line"))
    out = out.withColumn("n", F.length("line")).filter(F.col("n") >= max(1, min(min_exact, min_near)))
    return out.withColumn("h", F.xxhash64("line")).withColumn("c", (F.crc32(F.col("line").cast("binary")) - (1 << 31)).cast("int"))


def _halves(line: Column, n: Column, min_near: int) -> Column:
    """The four half keys of a line: as the shorter or equal one of a pair (length n) and as the longer one (n - 1)."""
    keys = []
    for length in (n, n - 1):
        head = F.floor(length / 2).cast("int")
        keys.append(F.xxhash64(F.lit(0), length, line.substr(F.lit(1), head)))
        keys.append(F.xxhash64(F.lit(1), length, line.substr(n - (length - head) + 1, length - head)))
    return F.when(n >= min_near, F.array(*keys)).otherwise(F.array().cast("array<bigint>"))


def _shared(rows: DataFrame, key: str) -> DataFrame:
    """Keys that different lines have; least and greatest combine before the shuffle."""
    return rows.groupBy(key).agg(F.min("h").alias("a"), F.max("h").alias("b")).filter("a <> b").select(key)


def _within_one(digest: DataFrame, lines: DataFrame, firsts: DataFrame, min_near: int) -> DataFrame:
    """(h, c) of the lines with another, earlier one within one edit."""
    spark = digest.sparkSession
    # First sieve: halves. at: 0, 1 equal or shorter; 2, 3 longer; even: the first half is shared, the edit is in the second.
    halves = digest.select(*KEY, F.posexplode("halves").alias("at", "half"))
    spots = halves.join(_shared(halves, "half"), "half").groupBy(*KEY).agg(F.collect_set("at").alias("spots"))  # at most four
    # Equal lines combine before the shuffle, so a line of very many documents costs a row a task.
    texts = lines.filter(F.col("n") >= min_near).groupBy(*KEY).agg(F.first("line").alias("line"), F.first("n").alias("n"))
    near_path = shared_path(spark, "line-near")
    texts.join(spots, KEY).join(firsts, KEY).write.parquet(near_path)
    near = spark.read.parquet(near_path)

    # Second sieve: all but one part of the other half. [lo, hi] are places in the shorter line, of length m.
    longer = (F.col("at") >= 2).cast("int")
    roles = near.select(*KEY, "line", "n", "first", F.explode("spots").alias("at")).withColumn("m", F.col("n") - longer).withColumn("more", longer)
    half = F.floor(F.col("m") / 2).cast("int")
    roles = roles.withColumn("lo", F.when(F.col("at") % 2 == 0, half).otherwise(0)).withColumn("hi", F.when(F.col("at") % 2 == 0, F.col("m")).otherwise(half))
    edge = lambda j: (F.col("lo") + F.floor((F.col("hi") - F.col("lo")) * j / PARTS)).cast("int")
    parts = roles.withColumn("j", F.explode(F.sequence(F.lit(0), F.lit(PARTS - 1)))).withColumn("a", edge(F.col("j"))).withColumn("b", edge(F.col("j") + 1))
    rest = F.xxhash64("m", "a", "b", F.expr("substr(line, 1, a)"), F.expr("substr(line, b + more + 1)"))
    parts = parts.withColumn("rest", rest)
    left = parts.join(_shared(parts.select("h", "rest"), "rest"), "rest").select(*KEY, "line", "first", "m", "more", "a", "b")

    # The deletions themselves, inside the part: for equal lengths with the place, for a longer line without it.
    places = F.when(F.col("more") == 0, F.sequence("a", F.greatest("a", F.col("b") - 1))).otherwise(F.sequence("a", "b"))
    without = F.concat(F.expr("substr(line, 1, i)"), F.expr("substr(line, i + 2)"))
    made = left.withColumn("i", F.explode(places)).select(*KEY, "first", F.col("more").alias("side"), F.when(F.col("more") == 0, F.xxhash64("m", "i", without)).otherwise(F.xxhash64(F.lit("whole"), "m", without)).alias("variant"))
    wholes = left.filter("more = 0").select(*KEY, "first", F.lit(2).alias("side"), F.xxhash64(F.lit("whole"), "m", "line").alias("variant"))
    # Sides that pair up: 0 with 0 (one character differs), a longer line's deletion (1) with a whole line (2).
    variants = made.unionByName(wholes).distinct().withColumn("facing", F.element_at(F.array(F.lit(0), F.lit(2), F.lit(1)), F.col("side") + 1))
    return _verified(variants, variants.withColumnRenamed("facing", "own").withColumnRenamed("side", "facing"), near, 1)


def _within(lines: DataFrame, firsts: DataFrame, min_near: int, max_edits: int) -> DataFrame:
    """As _within_one, for any bound. A variant has some characters masked and some deleted; of two lines with the same
    characters masked, d deleted in one and e in the other, masked + d + e is a bound of their distance."""
    spark, path = lines.sparkSession, shared_path(lines.sparkSession, "line-near")
    lines.filter(F.col("n") >= min_near).groupBy(*KEY).agg(F.first("line").alias("line")).join(firsts, KEY).write.parquet(path)
    near = spark.read.parquet(path)
    each = near.select(*KEY, "first", F.split("line", "").alias("left"), F.lit(0).alias("masked"), F.lit(0).alias("cut"))
    every = each
    for _ in range(max_edits):
        at = each.withColumn("i", F.explode(F.sequence(F.lit(0), F.size("left") - 1)))
        less = F.filter("left", lambda x, k: k != F.col("i"))
        # Masked characters become empty strings, which no character is.
        mask = F.transform("left", lambda x, k: F.when(k == F.col("i"), F.lit("")).otherwise(x))
        hit = F.get("left", "i") == ""
        keep = [*KEY, "first"]
        each = at.filter(~hit).select(*keep, mask.alias("left"), (F.col("masked") + 1).alias("masked"), "cut").unionByName(at.filter(~hit).select(*keep, less.alias("left"), "masked", (F.col("cut") + 1).alias("cut"))).distinct()
        every = every.unionByName(each)
    variants = every.select(*KEY, "first", F.xxhash64("left", "masked").alias("variant"), "masked", "cut")
    spare = F.sequence(F.lit(0), F.lit(max_edits) - F.col("masked") - F.col("cut"))
    facing = variants.withColumn("facing", F.explode(spare)).select(*KEY, "first", "variant", "facing")
    return _verified(facing, variants.select(*KEY, "first", "variant", F.col("cut").alias("facing")), near, max_edits)


def _verified(asking: DataFrame, told: DataFrame, near: DataFrame, bound: int) -> DataFrame:
    """(h, c) of the lines whose (variant, facing) has an earlier line within the bound."""
    earliest = told.groupBy("variant", "facing").agg(F.min(F.struct("first", *KEY)).alias("kept"))
    pairs = asking.join(earliest, ["variant", "facing"]).filter(F.col("first") > F.col("kept.first")).select(*KEY, F.col("kept.h").alias("kept_h"), F.col("kept.c").alias("kept_c")).distinct()
    one, two = near.select(*KEY, "line"), near.select(F.col("h").alias("kept_h"), F.col("c").alias("kept_c"), F.col("line").alias("kept_line"))
    return pairs.join(one, KEY).join(two, ["kept_h", "kept_c"]).filter(F.levenshtein("line", "kept_line", bound).between(0, bound)).select(*KEY).distinct()


def find_duplicate_lines(documents: DataFrame, *, min_exact: int = MIN_CHARS, min_near: int = MIN_CHARS, max_edits: int = 1) -> DataFrame:
    """(doc_id, t, line_no, near): the lines that go, t the checksum of their text; near is false where an equal line is earlier."""
    if max_edits < 0 or min_near <= 2 * max_edits:
        raise ValueError("min_near must be over twice max_edits, which must not be negative")
    spark = documents.sparkSession
    digest_path, told_path = shared_path(spark, "line-digest"), shared_path(spark, "line-told")
    lines = _lines(documents, min_exact, min_near)
    halves = [_halves(F.col("line"), F.col("n"), min_near).alias("halves")] if max_edits == 1 else []
    lines.select(*OWN, "line_no", *KEY, "n", *halves).write.parquet(digest_path)
    digest = spark.read.parquet(digest_path)
    place = F.struct(*OWN, "line_no")
    firsts = digest.groupBy(*KEY).agg(F.min(place).alias("first"))
    told = firsts
    if max_edits:
        sure = _within_one(digest, lines, firsts, min_near) if max_edits == 1 else _within(lines, firsts, min_near, max_edits)
        told = firsts.join(sure.withColumn("near", F.lit(True)), KEY, "left")
    else:
        told = firsts.withColumn("near", F.lit(None).cast("boolean"))

    # Written, so that both sides of the last join are dealt anew and the places of a very common line can be split.
    told.write.parquet(told_path)
    every = digest.select(*OWN, "line_no", *KEY).join(spark.read.parquet(told_path), KEY)
    later = place > F.col("first")
    # Repeated rows give equal rows here; they are combined by whoever groups them.
    return every.filter(later | F.col("near")).select(*OWN, "line_no", (~later).alias("near"))


def _per_document(documents: DataFrame, **how) -> DataFrame:
    gone = find_duplicate_lines(documents, **how)
    # A document's own lines only: bounded by the longest text.
    per = gone.groupBy(F.col("doc_id").alias("of_id"), F.col("t").alias("of_t")).agg(F.collect_set(F.struct("line_no", "near")).alias("gone"))
    return per.select("of_id", "of_t", F.sort_array(F.col("gone.line_no")).alias("gone_lines"), F.size(F.filter("gone", lambda x: x["near"])).cast("long").alias("gone_near"))


def dedup_lines(documents: DataFrame, **how) -> DataFrame:
    """The documents without those lines; columns as they came, n_chars (if there is one) set anew."""
    own, text, lines = (name_not_in(documents.columns, x) for x in ("of_id", "of_t", "gone_lines"))
    gone = _per_document(documents, **how).select(F.col("of_id").alias(own), F.col("of_t").alias(text), F.col("gone_lines").alias(lines))
    joined = documents.join(gone, F.col("doc_id").eqNullSafe(F.col(own)) & (F.xxhash64("text") == F.col(text)), "left")
    split = F.split("text", "\n")
    left = F.array_except(F.sequence(F.lit(0), F.size(split) - 1), lines)
    kept = F.array_join(F.transform(left, lambda i: F.get(split, i)), "\n")
    untouched = F.col(lines).isNull()
    out = joined.withColumn("text", F.when(untouched, F.col("text")).otherwise(kept))
    if "n_chars" in documents.columns:
        out = out.withColumn("n_chars", F.when(untouched, F.col("n_chars")).otherwise(F.length("text")).cast(documents.schema["n_chars"].dataType))
    return out.select(*documents.columns)


def judge_documents(documents: DataFrame, **how) -> DataFrame:
    """One row per document: its lines, and which go because an equal or a near line is earlier."""
    size = F.size(F.split(F.coalesce("text", F.lit("")), "\n")).cast("long")
    same = F.col("doc_id").eqNullSafe(F.col("of_id")) & (F.col("t") == F.col("of_t"))
    joined = documents.select(*_own(), size.alias("n_lines")).join(_per_document(documents, **how), same, "left")
    none = F.array().cast("array<int>")
    return joined.select(
        "doc_id", "n_lines", F.coalesce(F.size("gone_lines"), F.lit(0)).cast("long").alias("n_removed"), F.coalesce("gone_near", F.lit(0)).alias("n_near"),
        F.coalesce("gone_lines", none).alias("removed_lines"),
    )


#: The query's result in DuckDB: candidates by equal halves, then the edit distance (doc_ids are single in the tables).
ORACLE = r"""
with l as (select doc_id, text, unnest(string_split(coalesce(text, ''), chr(10))) whole, unnest(range(len(string_split(coalesce(text, ''), chr(10))))) i from documents),
t as (select doc_id, i, trim(whole, ' ' || chr(9) || chr(13) || chr(11) || chr(12)) x from l),
e as (select doc_id, i, x, length(x) n, min((coalesce(doc_id, -9223372036854775808), i)) over (partition by x) first from t where length(x) >= 1),
u as (select distinct x, n, first from e where n >= 16),
h as (select x, n, first, substr(x, 1, n // 2) a, substr(x, 1, (n - 1) // 2) a1, substr(x, n // 2 + 1) b, substr(x, n - (n - 1 - (n - 1) // 2) + 1) b1 from u),
c as (select p.x, q.x y from h p join h q on p.n = q.n and p.a = q.a and q.first < p.first union select p.x, q.x from h p join h q on p.n = q.n and p.b = q.b and q.first < p.first
 union select p.x, q.x from h p join h q on p.n = q.n + 1 and p.a1 = q.a and q.first < p.first union select p.x, q.x from h p join h q on p.n = q.n + 1 and p.b1 = q.b and q.first < p.first
 union select p.x, q.x from h p join h q on p.n + 1 = q.n and p.a = q.a1 and q.first < p.first union select p.x, q.x from h p join h q on p.n + 1 = q.n and p.b = q.b1 and q.first < p.first),
near as (select distinct x from c where levenshtein(x, y) <= 1),
g as (select doc_id, i, (coalesce(doc_id, -9223372036854775808), i) > first later from e left join near using (x) where (coalesce(doc_id, -9223372036854775808), i) > first or near.x is not null),
r as (select doc_id, count(*) n, count(*) filter (not later) m, list(i order by i) s from g group by 1)
select d.doc_id, cast(len(string_split(coalesce(text, ''), chr(10))) as bigint) n_lines, cast(coalesce(r.n, 0) as bigint) n_removed, cast(coalesce(r.m, 0) as bigint) n_near, coalesce(cast(r.s as int[]), []) removed_lines from documents d left join r on d.doc_id is not distinct from r.doc_id
"""
