"""Near-duplicate join on word 5-grams: MinHash candidates, Bayesian pruning, exact verification.

1. A text's shingle set is hashed; texts of equal sets form one node, so copies cost a row each and nothing more.
2. Nodes that agree on all values of some band of their MinHash signature share a bucket. Buckets with the same
   members are kept once.
3. Inside a bucket, signatures are compared some values at a time. With a uniform prior on the similarity, m matches
   in n values give a Beta posterior; a pair is dropped once P(similarity >= threshold) falls below ``TOLERANCE``.
   Surviving pairs only tie nodes together into clusters; they are never rows.
4. The surviving pairs of a cluster are verified exactly on their shingle sets. Large buckets and clusters are split in
   blocks, by rows and by bytes, and a task compares two blocks: it prunes again, verifies what survives, and returns a
   row per member, with its links counted and its least linked member.

A pair at the threshold misses all bands with probability (1 - 0.8**4)**24 < 4e-6.

Cases: texts are lower-cased (A-Z) and split at blanks; one of under five words has itself as its one shingle; texts
without words (null, empty, blank) link to nothing; rows with a null doc_id belong to no class (class_id null);
repeated rows are copies; one doc_id may stand for several texts; an empty table stays empty.
"""

from __future__ import annotations

import math
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from jobdag.graph.components import components
from jobdag.llm.common import cut, name_not_in, raw, shared_path, slices

SHINGLE = 5
THRESHOLD = 0.8
VALUES, ROWS = 96, 4
BANDS = VALUES // ROWS
STEP = 16
TOLERANCE = 1e-5
#: Nodes in a block: of a bucket (signatures), of a cluster (sets); and bytes of a cluster's sets in a block, on average.
BUCKET_BLOCK, CLUSTER_BLOCK = 1024, 256
BLOCK_BYTES = 32 << 20
#: Where fewer of a block's pairs than one in so many survive, each is intersected by itself.
FEW = 16

_RNG = np.random.default_rng(20240229)
_A = _RNG.integers(1, 2**63, VALUES, dtype=np.uint64) * np.uint64(2) + np.uint64(1)
_B = _RNG.integers(0, 2**63, VALUES, dtype=np.uint64)
_PLACE = np.random.default_rng(77).integers(1, 2**63, 16, dtype=np.uint64) * np.uint64(2) + np.uint64(1)


class _Ids(dict):
    def __missing__(self, word: bytes) -> int:
        if len(self) > 400_000:
            self.clear()
        out = self[word] = xxhash.xxh64_intdigest(word)
        return out


def shingles(data: bytes | None, ids: dict, k: int = SHINGLE) -> np.ndarray:
    """The sorted distinct hashes of a text's word k-grams."""
    words = (data or b"").lower().split()
    if not words:
        return np.zeros(0, dtype=np.uint64)
    w = np.fromiter(map(ids.__getitem__, words), dtype=np.uint64, count=len(words))
    k = min(k, len(w))
    n = len(w) - k + 1
    h = np.full(n, k, dtype=np.uint64)
    for i in range(k):
        h += (w[i : i + n] ^ (w[i : i + n] >> np.uint64(31))) * _PLACE[i % 16]
    h = (h ^ (h >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
    return np.unique(h ^ (h >> np.uint64(27)))


def signature(s: np.ndarray) -> np.ndarray:
    out = np.full(VALUES, 0xFFFFFFFF, dtype=np.uint64)
    for at in range(0, len(s), 1024):
        out = np.minimum(out, ((s[at : at + 1024, None] * _A + _B) >> np.uint64(32)).min(0))
    return out.astype(np.uint32)


def _sketch(batches: Iterator[pa.RecordBatch], k: int) -> Iterator[pa.RecordBatch]:
    ids = _Ids()
    for part in slices(batches):
        nodes, sizes, signs = [], [], []
        for data in raw(part, "text"):
            s = shingles(data, ids, k)
            sizes.append(len(s))
            nodes.append(xxhash.xxh64_intdigest(s.tobytes()) - (1 << 63) if len(s) else None)
            signs.append(signature(s).tobytes() if len(s) else None)
        made = [pa.array(nodes, pa.int64()), pa.array(sizes, pa.int64()), pa.array(signs, pa.binary())]
        yield pa.RecordBatch.from_arrays([part.column("doc_id"), *made], names=["doc_id", "node", "n_shingles", "signature"])


def least_matches(threshold: float, tolerance: float) -> list[int]:
    """For each number of values compared, the matches below which a pair is dropped.

    Under a uniform prior, P(similarity >= t | m of n) is the binomial probability of at most m in n + 1 at rate t.
    """
    out = []
    for n in range(VALUES + 1):
        p, m = 0.0, 0
        while m <= n:
            p += math.comb(n + 1, m) * threshold**m * (1 - threshold) ** (n + 1 - m)
            if p >= tolerance:
                break
            m += 1
        out.append(m)
    return out


def survivors(a: np.ndarray, b: np.ndarray | None, least: list[int]) -> tuple[np.ndarray, np.ndarray]:
    """Row numbers (i, j) of the pairs that pruning leaves; b None: the pairs i < j within a."""
    left, right = [], []
    other = a if b is None else b
    for at in range(0, len(a), 128):
        rows = a[at : at + 128]
        same = np.zeros((len(rows), len(other)), dtype=np.int16)
        for v in range(STEP):
            same += rows[:, v, None] == other[None, :, v]
        i, j = np.nonzero(same >= least[STEP])
        i += at
        if b is None:
            keep = i < j
            i, j = i[keep], j[keep]
        n = same[i - at, j].astype(np.int64)
        for to in range(2 * STEP, VALUES + 1, STEP):
            if not len(i):
                break
            for c in range(0, len(i), 1 << 16):
                s = slice(c, c + (1 << 16))
                n[s] += (a[i[s], to - STEP : to] == other[j[s], to - STEP : to]).sum(1)
            keep = n >= least[to]
            i, j, n = i[keep], j[keep], n[keep]
        left.append(i)
        right.append(j)
    return np.concatenate(left), np.concatenate(right)


def roots(n: int, i: np.ndarray, j: np.ndarray) -> np.ndarray:
    """The least member that each of n is linked to."""
    label = np.arange(n)
    while len(i):
        low = np.minimum(label[i], label[j])
        new = label.copy()
        np.minimum.at(new, label[i], low)
        np.minimum.at(new, label[j], low)
        new = new[new]
        while not np.array_equal(new, jumped := new[new]):
            new = jumped
        label = new[label]
        keep = label[i] != label[j]
        i, j = i[keep], j[keep]
    return label


def _groups(batches: Iterator[pa.RecordBatch], columns: list[str]) -> Iterator[tuple[tuple, list[list]]]:
    """Rows sorted by (home, i, j), a group at a time; the columns of its rows as lists."""
    key, held = None, [[] for _ in columns]
    for batch in batches:
        keys = list(zip(*(batch.column(c).to_pylist() for c in ("home", "i", "j")), strict=True))
        data = [batch.column(c).to_pylist() for c in columns]
        start = 0
        for at in range(1, len(keys) + 1):
            if at == len(keys) or keys[at] != keys[start]:
                if keys[start] != key:
                    if key is not None:
                        yield key, held
                    key, held = keys[start], [[] for _ in columns]
                for h, d in zip(held, data, strict=True):
                    h += d[start:at]
                start = at
    if key is not None:
        yield key, held


def _prune(batches: Iterator[pa.RecordBatch], least: list[int]) -> Iterator[pa.RecordBatch]:
    us, vs = [], []
    for (_, p, q), (block, nodes, signs) in _groups(batches, ["block", "node", "signature"]):
        order = sorted(range(len(nodes)), key=lambda x: (block[x], nodes[x]))
        block, nodes = np.array(block)[order], np.array(nodes)[order]
        m = np.frombuffer(b"".join(signs[x] for x in order), dtype=np.uint32).reshape(-1, VALUES)
        cut_at = int((block == p).sum())
        if p == q:
            i, j = survivors(m, None, least)
        else:
            i, j = survivors(m[:cut_at], m[cut_at:], least)
            j = j + cut_at
        label = roots(len(nodes), i, j)
        tied = np.flatnonzero(label != np.arange(len(nodes)))
        us += nodes[tied].tolist()
        vs += nodes[label[tied]].tolist()
        if len(us) > 10_000:
            yield pa.RecordBatch.from_arrays([pa.array(us, pa.int64()), pa.array(vs, pa.int64())], names=["u", "v"])
            us, vs = [], []
    yield pa.RecordBatch.from_arrays([pa.array(us, pa.int64()), pa.array(vs, pa.int64())], names=["u", "v"])


def overlaps(sets: list[np.ndarray], cut_at: int | None) -> np.ndarray:
    """Sizes of the intersections: all of them, or of the first ``cut_at`` sets with the others."""
    if len(sets) == 2:
        n = len(np.intersect1d(sets[0], sets[1], assume_unique=True))
        return np.array([[n]]) if cut_at is not None else np.array([[len(sets[0]), n], [n, len(sets[1])]])
    owner = np.repeat(np.arange(len(sets)), [len(s) for s in sets])
    _, column, times = np.unique(np.concatenate(sets), return_inverse=True, return_counts=True)
    shared = times[column] > 1
    owner, column = owner[shared], column[shared]
    _, column = np.unique(column, return_inverse=True)
    a, b = (slice(None), slice(None)) if cut_at is None else (slice(0, cut_at), slice(cut_at, None))
    out = np.zeros((len(sets), len(sets)), dtype=np.float64)[a, b]
    order = np.argsort(column, kind="stable")
    owner, column = owner[order], column[order]
    for at in range(0, int(column[-1]) + 1 if len(column) else 0, 4096):
        lo, hi = np.searchsorted(column, [at, at + 4096])
        m = np.zeros((len(sets), 4096), dtype=np.float32)
        m[owner[lo:hi], column[lo:hi] - at] = 1
        out += m[a] @ m[b].T
    return np.rint(out).astype(np.int64)


def shared(sets: list[np.ndarray], cut_at: int | None, i: np.ndarray, j: np.ndarray) -> np.ndarray:
    """Sizes of the intersections of the pairs (i, j): one by one if they are few, else from the block's whole table."""
    if len(i) * FEW > len(sets) ** 2:
        return overlaps(sets, cut_at)[i, j - (cut_at or 0)]
    return np.array([len(np.intersect1d(sets[x], sets[y], assume_unique=True)) for x, y in zip(i.tolist(), j.tolist(), strict=True)], dtype=np.int64)


def _verify(batches: Iterator[pa.RecordBatch], threshold: float, least: list[int]) -> Iterator[pa.RecordBatch]:
    for (_, p, q), (block, nodes, copies, signs, blobs) in _groups(batches, ["block", "node", "copies", "signature", "shingle_set"]):
        first = {n: x for x, n in reversed(list(enumerate(nodes)))}  # a repeated row comes once
        order = sorted(first.values(), key=lambda x: (block[x], nodes[x]))
        block, nodes, copies = np.array(block)[order], np.array(nodes)[order], np.array(copies)[order]
        if len(order) < 2 or p != q and len(set(block.tolist())) < 2:
            continue
        sets = [np.frombuffer(blobs[x], dtype=np.uint64) for x in order]
        m = np.frombuffer(b"".join(signs[x] for x in order), dtype=np.uint32).reshape(-1, VALUES)
        cut_at = None if p == q else int((block == p).sum())
        i, j = survivors(m, None, least) if cut_at is None else survivors(m[:cut_at], m[cut_at:], least)
        j = j + (cut_at or 0)
        both = shared(sets, cut_at, i, j)
        n = np.array([len(s) for s in sets])
        linked = both >= threshold * (n[i] + n[j] - both) - 1e-9
        i, j = i[linked], j[linked]
        links, doc_links = (np.bincount(i, minlength=len(n)) + np.bincount(j, minlength=len(n)), np.zeros(len(n), dtype=np.int64))
        np.add.at(doc_links, i, copies[j])
        np.add.at(doc_links, j, copies[i])
        label = roots(len(nodes), i, j)
        keep = links > 0
        yield pa.RecordBatch.from_arrays(
            [pa.array(nodes[keep], pa.int64()), pa.array(nodes[label[keep]], pa.int64()), pa.array(links[keep], pa.int64()), pa.array(doc_links[keep], pa.int64())],
            names=["u", "v", "n_texts", "n_docs"],
        )


def _blocks(members: DataFrame, size: int) -> DataFrame:
    """Rows (home, n, node, ...) dealt to the pairs of blocks they are compared in: (home, i <= j), a row for each block of
    the home. There are n / size blocks, n being the home's rows, or more where its bytes ask for them."""
    count = F.ceil(F.col("n") / size).cast("int")
    if "n_bytes" in members.columns:
        count = F.greatest(count, F.ceil(F.col("n_bytes") / BLOCK_BYTES).cast("int"))
    own = members.withColumn("block", F.pmod(F.xxhash64("node"), count).cast("int"))
    other = F.explode(F.sequence(F.lit(0), count - 1))
    dealt = own.withColumn("other", other)
    return dealt.withColumn("i", F.least("block", "other")).withColumn("j", F.greatest("block", "other")).drop("other", "n", "n_bytes")


def _grouped(df: DataFrame) -> DataFrame:
    return df.repartition("home", "i", "j").sortWithinPartitions("home", "i", "j")


def near_classes(documents: DataFrame, *, threshold: float = THRESHOLD, shingle: int = SHINGLE, tolerance: float = TOLERANCE) -> DataFrame:
    """Each row's doc_id, its class (the least doc_id of all it is linked to, over any number of links), its copies
    (other rows of an equal shingle set) and links (other rows at or over the threshold; other texts)."""
    spark = documents.sparkSession
    documents = documents.select(F.col("doc_id").cast("long").alias("doc_id"), "text")
    path = shared_path(spark, "near-sketch")
    sketch = documents.select("doc_id", "text").mapInArrow(lambda it: _sketch(it, shingle), "doc_id long, node long, n_shingles long, signature binary")
    sketch.write.parquet(path)
    sketch = spark.read.parquet(path)
    known = sketch.filter("node is not null and doc_id is not null")
    nodes_path = shared_path(spark, "near-nodes")
    known.groupBy("node").agg(F.min("doc_id").alias("first_id"), F.count(F.lit(1)).alias("copies"), F.first("signature").alias("signature"), F.first("n_shingles").alias("n_shingles")).write.parquet(nodes_path)
    nodes = spark.read.parquet(nodes_path)

    band = F.explode(F.transform(F.sequence(F.lit(0), F.lit(BANDS - 1)), lambda b: F.xxhash64(b, F.substring("signature", b * 4 * ROWS + 1, F.lit(4 * ROWS)))))
    banded = nodes.select("node", band.alias("home"))
    buckets = banded.groupBy("home").agg(F.count(F.lit(1)).alias("n"), F.sum(F.xxhash64("node") % (1 << 40)).alias("of"), F.min("node").alias("least")).filter("n > 1")
    buckets = buckets.groupBy("n", "of", "least").agg(F.min("home").alias("home")).select("home", "n")
    members = banded.join(buckets, "home").join(nodes.select("node", "signature"), "node")
    least = least_matches(threshold, tolerance)
    tied = _grouped(_blocks(members, BUCKET_BLOCK)).select("home", "i", "j", "block", "node", "signature").mapInArrow(lambda it: _prune(it, least), "u long, v long")
    clusters = components(tied)

    members = clusters.join(nodes, "node")
    sized = members.groupBy("component").agg(F.count(F.lit(1)).alias("n"), F.sum(8 * F.col("n_shingles")).alias("n_bytes"))
    wanted = members.join(sized, "component").select(F.col("first_id").alias("wanted_id"), "node", F.col("component").alias("home"), "n", "n_bytes", "copies", "signature")
    told = ("home", "n", "n_bytes", "node", "copies", "signature")
    texts = documents.select("doc_id", "text").join(wanted, F.col("doc_id") == F.col("wanted_id")).select(*told, "text")

    def sets(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        ids = _Ids()
        for part in slices(batches):
            found = [shingles(t, ids, shingle) for t in raw(part, "text")]
            right = [bool(len(s)) and xxhash.xxh64_intdigest(s.tobytes()) - (1 << 63) == n for s, n in zip(found, part.column("node").to_pylist(), strict=True)]
            out = pa.RecordBatch.from_arrays([part.column(c) for c in told] + [pa.array([s.tobytes() for s in found], pa.binary())], names=[*told, "shingle_set"])
            yield out.filter(pa.array(right))

    held = texts.mapInArrow(sets, "home long, n long, n_bytes long, node long, copies long, signature binary, shingle_set binary")
    checked = _grouped(_blocks(held, CLUSTER_BLOCK)).select("home", "i", "j", "block", "node", "copies", "signature", "shingle_set").mapInArrow(lambda it: _verify(it, threshold, least), "u long, v long, n_texts long, n_docs long")
    links_path = shared_path(spark, "near-links")
    checked.write.parquet(links_path)
    checked = spark.read.parquet(links_path)

    linked = components(checked.select("u", "v"))
    label = linked.join(nodes.select("node", "first_id"), "node").groupBy("component").agg(F.min("first_id").alias("class_id"))
    counts = checked.groupBy(F.col("u").alias("node")).agg(F.sum("n_texts").alias("n_texts"), F.sum("n_docs").alias("n_docs"))
    per_link = linked.join(label, "component").join(counts, "node").select("node", "class_id", "n_texts", "n_docs")
    per_node = nodes.select("node", "first_id", "copies").join(per_link, "node", "left")
    per_node = per_node.select(
        "node", F.coalesce("class_id", "first_id").alias("class_id"), (F.col("copies") - 1).alias("n_copies"),
        (F.coalesce("n_docs", F.lit(0)) + F.col("copies") - 1).alias("n_links"), F.coalesce("n_texts", F.lit(0)).alias("n_text_links"),
    )
    per_node = cut(per_node)  # so that both sides of the last join are dealt anew, and a node of very many copies can be split
    rows = sketch.select("doc_id", "n_shingles", F.when(F.col("doc_id").isNotNull(), F.col("node")).alias("of_node"))
    return rows.join(per_node, F.col("of_node") == F.col("node"), "left").select(
        "doc_id", F.coalesce("class_id", "doc_id").alias("class_id"), "n_shingles",
        *[F.coalesce(c, F.lit(0)).alias(c) for c in ("n_copies", "n_links", "n_text_links")],
    )


def keep_first(documents: DataFrame, **how) -> DataFrame:
    """The documents of least doc_id in their class; rows without words or doc_id, and repeated rows of a kept id, stay."""
    name = name_not_in(documents.columns, "gone_id")
    gone = near_classes(documents, **how).filter("class_id <> doc_id").select(F.col("doc_id").alias(name)).distinct()
    return documents.join(gone, documents["doc_id"] == gone[name], "left_anti")


#: The same classes and links in DuckDB: all pairs of distinct texts over their common 5-grams, classes by keyed recursion.
ORACLE = r"""
with recursive w as (select doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x20\x09-\x0D]+') w from documents),
s as (select doc_id, list_sort(list_distinct(list_transform(range(1, greatest(len(w) - 4, 1) + 1), lambda i: array_to_string(w[i:i + 4], ' ')))) s from w where len(w) > 0),
k as (select doc_id, md5(array_to_string(s, chr(10))) node, s from s),
nd as (select node, min(doc_id) first_id, count(doc_id) copies, any_value(s) s from k where doc_id is not null group by 1),
t as (select node, len(s) n, unnest(s) g from nd),
p as (select a.node u, b.node v, count(*) c, any_value(a.n) na, any_value(b.n) nb from t a join t b on a.g = b.g and a.node < b.node group by 1, 2 having 5 * count(*) >= 4 * (any_value(a.n) + any_value(b.n) - count(*))),
lk as (select u, v from p union all select v, u from p),
cc(node, comp) using key (node) as (select node, first_id from nd union select lk.v, min(cc.comp) from cc join lk on lk.u = cc.node join recurring.cc r on r.node = lk.v where cc.comp < r.comp group by lk.v),
ln as (select u node, count(*) n_texts, sum(copies) n_docs from lk join nd on nd.node = lk.v group by 1),
pn as (select nd.node, comp class_id, copies - 1 n_copies, copies - 1 + coalesce(n_docs, 0) n_links, coalesce(n_texts, 0) n_text_links from nd join cc on cc.node = nd.node left join ln on ln.node = nd.node)
select d.doc_id, coalesce(pn.class_id, d.doc_id) class_id, cast(coalesce(len(k.s), 0) as bigint) n_shingles, cast(coalesce(n_copies, 0) as bigint) n_copies, cast(coalesce(n_links, 0) as bigint) n_links, cast(coalesce(n_text_links, 0) as bigint) n_text_links
from (select *, row_number() over () r from w) d left join k on d.doc_id is not distinct from k.doc_id left join pn on pn.node = k.node and d.doc_id is not null
"""
