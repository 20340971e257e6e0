"""Removing repeated passages by distributed prefix doubling.

A byte goes if it lies in a string of ``LENGTH`` (50) bytes that also starts in a document of smaller doc_id. Ranks
of ever longer prefixes decide: rank(2h) at p is made from the pair rank(h) at p and rank(h) at p + h, the pairs are
sorted across the cluster, and positions whose rank is unique drop out before the next round. Ranks are 64-bit
fingerprints of the pair, so the executors agree on them without a numbering of all positions.

A row for each byte would cost dozens of times the input, so the rounds start from sampled suffixes: in each
50-byte window, the position whose 24-byte rank is least (the leftmost of equals). Equal windows sample the same
place, so no repeat is lost, and one anchor stands for a run of about 14 windows.

* Within a chunk of text: ranks of 8 bytes (the bytes themselves), 16 and 32 for all positions by doubling; anchors; for
  each anchor the pair of 50-byte ranks at the first and last window of its run, which names the whole run.
* Round 1, offset 8: anchors sorted by the pair of 16-byte ranks at p and p + 8. An anchor whose new rank occurs in one
  document only is unique and drops out. One whose whole run occurs in an earlier document is settled: the run goes.
  What is left is the first place of some run whose anchor is shared.
* Round 2, offset 18: all positions of those runs, no longer samples, sorted by the pair of 32-byte ranks at p and p + 18,
  which is past the threshold length. A pair takes 96 bits, so that 10^14 positions make no false equals (in round 1
  64 bits of rank and 48 of the run do that; the rank alone only opens a run).

A chunk sends each bucket one packed row and gets back a code for each of its entries; equal entries of a chunk are
sent once, for the least doc_id. A rank with many different runs in one chunk (the edge of a passage that very many
documents share) is not gathered: its windows go straight to round 2, which spreads them, and the bucket is told so.
Answers rest in the shared folder under the chunk's own checksum; the two later passes over the texts look them up. The
passes must cut the rows into the same chunks, which plain scans of files do; any other input is written there first.

Cases: null text is empty; documents under 50 bytes lose nothing; a null doc_id is larger than every other; rows of
one doc_id don't match each other; long texts are worked through in overlapping pieces; an empty table stays empty;
other columns are carried if asked for, but none may be named n_bytes, spans or kept.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from jobdag.llm.common import raw, shared_path, slices, stable
from jobdag.llm.kneser_ney import fetched, put

LENGTH = 50
START = 24  # bytes of an anchor's rank, 16 to 32
CHUNK_BYTES = 4 << 20
PIECE = 1 << 20
MOST_CHUNK_BYTES = 64 << 20
BUCKET_BYTES = 16 << 20
#: A task takes several buckets one after the other where there are more than ``MAX_PARTS``.
MAX_BUCKETS, MAX_PARTS = 1 << 20, 1 << 16
#: Different runs at one rank in one chunk from which on they are spread.
CROWD = 64
UNIQUE, SETTLED, OPEN = 0, 1, 2
NO_ID = np.iinfo(np.int64).max

_P1, _P2, _P3 = (np.uint64(x) for x in (0x9E3779B97F4A7C15, 0xC2B2AE3D27D4EB4F, 0xBF58476D1CE4E5B9))


def paired(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """A rank for the pair of ranks."""
    x = (a * _P1) ^ ((b + _P2) * _P3)
    x ^= x >> np.uint64(29)
    x *= _P2
    x ^= x >> np.uint64(32)
    return x


def ranks8(data: np.ndarray) -> np.ndarray:
    """The 8 bytes from each position on, as a number: ranks in the order of the bytes."""
    n = len(data) - 7
    out = np.empty(max(n, 0), dtype=np.uint64)
    for o in range(min(8, n)):
        rows = (n - o + 7) // 8
        out[o::8] = data[o : o + 8 * rows].view(">u8")
    return out


def doubled(data: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Ranks of the first START and of the 32 bytes from each position on."""
    r8 = ranks8(data)
    r16 = paired(r8[:-8], r8[8:])
    first = START - 16
    return paired(r16[:-first], r16[first:]) if first else r16, paired(r16[:-16], r16[16:])


def least_places(r: np.ndarray, width: int) -> np.ndarray:
    """For each window of ``width`` values, the place of its least, the leftmost of equals."""
    value, place, w = r, np.arange(len(r), dtype=np.int32), 1

    def joined(step: int):
        left = value[:-step] <= value[step:]
        return np.where(left, value[:-step], value[step:]), np.where(left, place[:-step], place[step:])

    while 2 * w <= width:
        value, place = joined(w)
        w *= 2
    if w < width:
        value, place = joined(width - w)
    return place


@dataclass
class Anchors:
    """Of a chunk: rank, run and doc of each anchor; its windows start at ``first`` .. ``last`` in the chunk's bytes.
    ``ranks`` are the 32-byte ranks of all places of the pieces, with where each anchor's windows begin."""

    rank: np.ndarray
    run: np.ndarray
    doc: np.ndarray
    first: np.ndarray
    last: np.ndarray
    at: np.ndarray
    ranks: np.ndarray


def _pieces(texts: list[bytes]) -> Iterator[list[tuple[int, int, int]]]:
    """Groups of (document, start, windows) with about PIECE bytes each."""
    held, size = [], 0
    for d, t in enumerate(texts):
        for s in range(0, len(t) - LENGTH + 1, PIECE):
            n = min(PIECE, len(t) - LENGTH + 1 - s)
            held.append((d, s, n))
            size += n + LENGTH
            if size >= PIECE:
                yield held
                held, size = [], 0
    if held:
        yield held


def anchors(texts: list[bytes], ids: np.ndarray) -> Anchors:
    starts = np.concatenate(([0], np.cumsum([len(t) for t in texts]))).astype(np.int64)
    out: list[list[np.ndarray]] = [[] for _ in range(7)]
    base = 0
    for group in _pieces(texts):
        data = np.frombuffer(b"".join(texts[d][s : s + n + LENGTH - 1] for d, s, n in group) + b"\0" * 8, dtype=np.uint8)[:-8]
        start, r32 = doubled(data)
        ahead = LENGTH - 32
        n = np.array([x[2] for x in group])
        lead = np.concatenate(([0], np.cumsum(n + LENGTH - 1)[:-1]))
        window = np.arange(int(n.sum())) + np.repeat(lead - np.concatenate(([0], np.cumsum(n)[:-1])), n)  # in data
        place = least_places(start, LENGTH - START + 1)[window]
        piece = np.repeat(np.arange(len(group)), n)
        new = np.flatnonzero(np.concatenate(([True], (place[1:] != place[:-1]) | (piece[1:] != piece[:-1]))))
        end = np.append(new[1:], len(place)) - 1
        edge = [paired(r32[w], r32[w + ahead]) for w in (window[new], window[end])]
        a = place[new].astype(np.int64)
        shape = ((end - new) * 64 + (a - window[new])).astype(np.uint64)
        to_chunk = np.array([starts[d] + s for d, s, _ in group]) - lead
        for box, x in zip(out, (start[a], paired(paired(*edge), shape), ids[np.array([g[0] for g in group])[piece[new]]], window[new] + to_chunk[piece[new]], window[end] + to_chunk[piece[new]], window[new] + base, r32), strict=True):
            box.append(x)
        base += len(r32)
    kinds = (np.uint64, np.uint64, np.int64, np.int64, np.int64, np.int64, np.uint64)
    return Anchors(*(np.concatenate(x) if x else np.zeros(0, dtype=k) for x, k in zip(out, kinds, strict=True)))


def _firsts(keys: list[np.ndarray], doc: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Groups of equal keys, in order: a row of each with its least doc, each row's group, and the groups' least docs."""
    order = np.lexsort((doc, *keys[::-1]))
    new = np.zeros(len(doc), dtype=bool)
    new[:1] = True
    for k in keys:
        new[1:] |= k[order][1:] != k[order][:-1]
    group = np.empty(len(doc), dtype=np.int64)
    group[order] = np.cumsum(new) - 1
    rows = order[new]
    return rows, group, doc[rows]


@dataclass
class Entries:
    """What a chunk asks in round 1: its distinct (rank, run), and for each anchor its entry."""

    rank: np.ndarray
    run: np.ndarray
    doc: np.ndarray
    of: np.ndarray
    crowded: np.ndarray


def entries(a: Anchors) -> Entries:
    rows, group, least = _firsts([a.rank, a.run], a.doc)
    rank = a.rank[rows]
    _, at, n = np.unique(rank, return_inverse=True, return_counts=True)
    return Entries(rank, a.run[rows], least, group, n[at] > CROWD if len(rank) else np.zeros(0, dtype=bool))


# Packed rows ---------------------------------------------------------------------------------------------------------


def _planes(x: np.ndarray, n: int = 8) -> bytes:
    return np.ascontiguousarray(x.astype("<u8").view(np.uint8).reshape(-1, 8)[:, n - 1 :: -1].T).tobytes()


def _unplanes(b: bytes, rows: int, n: int = 8) -> np.ndarray:
    out = np.zeros((rows, 8), dtype=np.uint8)
    out[:, n - 1 :: -1] = np.frombuffer(b, dtype=np.uint8).reshape(n, rows).T
    return out.view("<u8").ravel().astype(np.uint64)


def _bucket(rank: np.ndarray, bits: int) -> np.ndarray:
    return (rank * _P2 >> np.uint64(64 - bits)).astype(np.int64) if bits else np.zeros(len(rank), dtype=np.int64)


SENT = "chunk string, bucket long, blob binary"


def _sent(chunk: list[str], bucket: list[int], blob: list[bytes]) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([pa.array(chunk, pa.string()), pa.array(bucket, pa.int64()), pa.array(blob, pa.binary())], names=["chunk", "bucket", "blob"])


def _split(buckets: np.ndarray) -> Iterator[tuple[int, np.ndarray]]:
    if not len(buckets):
        return
    order = np.argsort(buckets, kind="stable")
    found, starts = np.unique(buckets[order], return_index=True)
    yield from zip(found.tolist(), np.split(order, starts[1:]), strict=True)


def _chunks(batches: Iterator[pa.RecordBatch], size: int, carry: list[str]) -> Iterator[tuple[str, list[bytes], np.ndarray, list[list]]]:
    """(checksum, texts, ids, carried columns) of each chunk."""

    def out():
        h = hashlib.sha1()
        for t in texts:
            h.update(len(t).to_bytes(8, "big") + t)
        told = np.array([NO_ID if i is None else i for i in ids], dtype=np.int64)
        h.update(told.tobytes())
        return h.hexdigest(), texts, told, rest

    texts, ids, rest, held = [], [], [[] for _ in carry], 0
    for part in slices(batches):
        own = [part.column(c).to_pylist() for c in carry]
        for k, (t, i) in enumerate(zip(raw(part, "text"), part.column("doc_id").to_pylist(), strict=True)):
            texts.append(t or b"")
            ids.append(i)
            for box, c in zip(rest, own, strict=True):
                box.append(c[k])
            held += len(t or b"") + 64
            if held >= size:
                yield out()
                texts, ids, rest, held = [], [], [[] for _ in carry], 0
    if texts:
        yield out()


def _ask_runs(batches: Iterator[pa.RecordBatch], size: int, bits: int) -> Iterator[pa.RecordBatch]:
    for chunk, texts, ids, _ in _chunks(batches, size, []):
        e = entries(anchors(texts, ids))
        rank, run, doc = e.rank[~e.crowded], e.run[~e.crowded], e.doc[~e.crowded]
        if e.crowded.any():  # the bucket hears of the crowd's least and greatest document
            own = np.frombuffer(bytes.fromhex(chunk[:16]), dtype="<u8")[0]
            r, at = np.unique(e.rank[e.crowded], return_inverse=True)
            low, high = np.full(len(r), NO_ID), np.full(len(r), np.iinfo(np.int64).min)
            np.minimum.at(low, at, e.doc[e.crowded])
            np.maximum.at(high, at, e.doc[e.crowded])
            rank = np.concatenate([rank, r, r])
            run = np.concatenate([run, paired(r, np.full(len(r), own)), paired(np.full(len(r), own), r)])
            doc = np.concatenate([doc, low, high])
        sent = [(b, len(rows).to_bytes(8, "little") + _planes(rank[rows]) + _planes(run[rows], 6) + _planes(doc[rows].view(np.uint64))) for b, rows in _split(_bucket(rank, bits))]
        if sent:
            yield _sent([chunk] * len(sent), [b for b, _ in sent], [x for _, x in sent])


def _by_bucket(batches: Iterator[pa.RecordBatch]) -> Iterator[tuple[int, list[str], list[bytes]]]:
    now, chunks, blobs = None, [], []
    for batch in batches:
        for c, b, x in zip(*(batch.column(k).to_pylist() for k in ("chunk", "bucket", "blob")), strict=True):
            if b != now:
                if chunks:
                    yield now, chunks, blobs
                now, chunks, blobs = b, [], []
            chunks.append(c)
            blobs.append(x)
    if chunks:
        yield now, chunks, blobs


def _answers(bucket: int, chunks: list[str], counts: list[int], codes: np.ndarray) -> pa.RecordBatch:
    parts = np.split(codes.astype(np.uint8), np.cumsum(counts)[:-1])
    return _sent(chunks, [bucket] * len(chunks), [len(p).to_bytes(8, "little") + _packed(p) for p in parts])


def _packed(codes: np.ndarray) -> bytes:
    return np.packbits(np.stack([codes & 1, codes >> 1], axis=1).ravel()).tobytes()


def _unpacked(b: bytes) -> np.ndarray:
    n = int.from_bytes(b[:8], "little")
    bits = np.unpackbits(np.frombuffer(b[8:], dtype=np.uint8), count=2 * n).reshape(-1, 2)
    return bits[:, 0] | bits[:, 1] << 1


def _rank_runs(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for bucket, chunks, blobs in _by_bucket(batches):
        counts = [int.from_bytes(b[:8], "little") for b in blobs]
        rank = np.concatenate([_unplanes(b[8 : 8 + 8 * n], n) for b, n in zip(blobs, counts, strict=True)])
        run = np.concatenate([_unplanes(b[8 + 8 * n : 8 + 14 * n], n, 6) for b, n in zip(blobs, counts, strict=True)])
        doc = np.concatenate([_unplanes(b[8 + 14 * n :], n) for b, n in zip(blobs, counts, strict=True)]).view(np.int64)
        del blobs
        _, group, least = _firsts([rank, run], doc)
        first = doc == least[group]
        # Among the first places of the rank's runs: is there more than one document?
        _, at = np.unique(rank, return_inverse=True)
        low, high = np.full(at.max() + 1, NO_ID), np.full(at.max() + 1, np.iinfo(np.int64).min)
        np.minimum.at(low, at[first], doc[first])
        np.maximum.at(high, at[first], doc[first])
        yield _answers(bucket, chunks, counts, np.where(~first, SETTLED, np.where((low < high)[at], OPEN, UNIQUE)))


def _keep_answers(batches: Iterator[pa.RecordBatch], path: str) -> Iterator[pa.RecordBatch]:
    """One file for each chunk: (bucket, codes) for all its buckets."""
    now, held = None, {}

    def out():
        head = np.array([len(held), *[x for b in sorted(held) for x in (b, len(held[b]))]], dtype="<i8").tobytes()
        put(f"{path}/{now[:3]}/{now}", head + b"".join(held[b] for b in sorted(held)))

    n = 0
    for batch in batches:
        for c, b, x in zip(*(batch.column(k).to_pylist() for k in ("chunk", "bucket", "blob")), strict=True):
            if c != now:
                if held:
                    out()
                    n += 1
                now, held = c, {}
            held[b] = x
    if held:
        out()
        n += 1
    yield pa.RecordBatch.from_arrays([pa.array([n], pa.int64())], names=["n"])


def _read_answers(path: str, chunk: str) -> dict[int, np.ndarray]:
    data = fetched(f"{path}/{chunk[:3]}/{chunk}")
    n = int.from_bytes(data[:8], "little")
    head = np.frombuffer(data[8 : 8 + 16 * n], dtype="<i8").reshape(n, 2).tolist()
    out, at = {}, 8 + 16 * n
    for bucket, size in head:
        out[bucket] = _unpacked(data[at : at + size])
        at += size
    return out


def _codes(path: str, chunk: str, keys: np.ndarray, bits: int) -> np.ndarray:
    """The answers to the chunk's entries, in their order (extra entries of a crowd come after its own)."""
    out = np.zeros(len(keys), dtype=np.uint8)
    if not len(keys):
        return out
    told = _read_answers(path, chunk)
    for b, rows in _split(_bucket(keys, bits)):
        out[rows] = told[b][: len(rows)]
    return out


def _windows(a: Anchors, e: Entries, codes: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Of open runs' first places: the distinct windows' rank pairs and least docs; all those windows' groups and places."""
    entry = codes[e.of] == OPEN
    entry &= a.doc == e.doc[e.of]
    rows = np.flatnonzero(entry)
    n = a.last[rows] - a.first[rows] + 1
    step = np.arange(int(n.sum())) - np.repeat(np.concatenate(([0], np.cumsum(n)[:-1])), n) if len(rows) else np.zeros(0, dtype=np.int64)
    at = np.repeat(a.at[rows], n) + step
    pair = [a.ranks[x] >> np.uint64(16) for x in (at, at + LENGTH - 32)]
    doc = np.repeat(a.doc[rows], n)
    first, group, least = _firsts(pair, doc)
    return pair[0][first], pair[1][first], least, group, np.stack([np.repeat(a.first[rows], n) + step, doc])


def _settle(path: str, chunk: str, e: Entries, bits: int) -> np.ndarray:
    codes = np.full(len(e.rank), OPEN, dtype=np.uint8)
    plain = ~e.crowded
    codes[plain] = _codes(path, chunk, e.rank[plain], bits) if plain.any() else codes[plain]
    return codes


def _ask_windows(batches: Iterator[pa.RecordBatch], size: int, bits: int, path: str) -> Iterator[pa.RecordBatch]:
    for chunk, texts, ids, _ in _chunks(batches, size, []):
        a = anchors(texts, ids)
        e = entries(a)
        rank, ahead, doc, _, _ = _windows(a, e, _settle(path, chunk, e, bits))
        sent = [(b, len(rows).to_bytes(8, "little") + _planes(rank[rows], 6) + _planes(ahead[rows], 6) + _planes(doc[rows].view(np.uint64))) for b, rows in _split(_bucket(paired(rank, ahead), bits))]
        if sent:
            yield _sent([chunk] * len(sent), [b for b, _ in sent], [x for _, x in sent])


def _rank_windows(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for bucket, chunks, blobs in _by_bucket(batches):
        counts = [int.from_bytes(b[:8], "little") for b in blobs]
        rank, ahead = (np.concatenate([_unplanes(b[8 + at * n : 8 + (at + 6) * n], n, 6) for b, n in zip(blobs, counts, strict=True)]) for at in (0, 6))
        doc = np.concatenate([_unplanes(b[8 + 12 * n :], n) for b, n in zip(blobs, counts, strict=True)]).view(np.int64)
        del blobs
        _, group, least = _firsts([rank, ahead], doc)
        yield _answers(bucket, chunks, counts, (doc > least[group]).astype(np.uint8))


def _covered(batches: Iterator[pa.RecordBatch], size: int, bits: int, runs: str, windows: str, carry: list[str], kinds: list[pa.DataType]) -> Iterator[pa.RecordBatch]:
    for chunk, texts, ids, rest in _chunks(batches, size, carry):
        a = anchors(texts, ids)
        e = entries(a)
        codes = _settle(runs, chunk, e, bits)
        gone = (codes[e.of] == SETTLED) | (a.doc > e.doc[e.of])
        edges = np.zeros(sum(map(len, texts)) + 1, dtype=np.int32)
        np.add.at(edges, a.first[gone], 1)
        np.add.at(edges, a.last[gone] + LENGTH, -1)
        rank, ahead, least, group, (place, doc) = _windows(a, e, codes)
        over = _codes(windows, chunk, paired(rank, ahead), bits)[group] == 1
        over |= doc > least[group]
        np.add.at(edges, place[over], 1)
        np.add.at(edges, place[over] + LENGTH, -1)
        mask = np.cumsum(edges[:-1]) > 0
        out: list[list] = [[], [], []]
        at = 0
        for t in texts:
            own = mask[at : at + len(t)]
            at += len(t)
            cuts = np.flatnonzero(np.diff(np.concatenate(([0], own.view(np.int8), [0]))))
            out[0].append(len(t))
            out[1].append(cuts.reshape(-1, 2).tolist())
            out[2].append(np.frombuffer(t, dtype=np.uint8)[~own].tobytes() if len(cuts) else t)
        made = [pa.array(out[0], pa.int64()), pa.array(out[1], pa.list_(pa.list_(pa.int64()))), pa.array(out[2], pa.binary())]
        yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(rest, kinds, strict=True)] + made, names=[*carry, "n_bytes", "spans", "kept"])


def _dealt(df: DataFrame, key: str, n: int) -> DataFrame:
    return df.repartition(n, key).sortWithinPartitions(key)


def remove_repeats(documents: DataFrame, *, carry: tuple[str, ...] = ("doc_id",)) -> DataFrame:
    """The carried columns with n_bytes, the removed [start, end) byte spans, and the bytes that are kept."""
    spark = documents.sparkSession
    if clash := {c.lower() for c in carry} & {"n_bytes", "spans", "kept"}:
        raise ValueError(f"carried columns clash with the result's: {sorted(clash)}")
    documents = stable(documents.select(*dict.fromkeys([*carry, "doc_id", "text"])))
    texts = documents.select("doc_id", "text")
    volume = texts.agg(F.sum(F.octet_length("text"))).collect()[0][0] or 0
    bits = max(0, min(MAX_BUCKETS, -(-volume // BUCKET_BYTES)) - 1).bit_length()
    size = min(MOST_CHUNK_BYTES, max(CHUNK_BYTES, volume // 1_000_000))
    parts = min(MAX_PARTS, max(1, 1 << bits, spark.sparkContext.defaultParallelism))
    runs, windows = shared_path(spark, "repeat-runs"), shared_path(spark, "repeat-windows")

    def answered(asked: DataFrame, ranked, path: str) -> None:
        told = _dealt(asked, "bucket", parts).mapInArrow(ranked, SENT)
        _dealt(told, "chunk", parts).mapInArrow(lambda it: _keep_answers(it, path), "n long").agg(F.sum("n")).collect()

    answered(texts.mapInArrow(lambda it: _ask_runs(it, size, bits), SENT), _rank_runs, runs)
    answered(texts.mapInArrow(lambda it: _ask_windows(it, size, bits, runs), SENT), _rank_windows, windows)
    kinds = {f.name: f.dataType.simpleString() for f in documents.schema}
    from pyspark.sql.pandas.types import to_arrow_type

    arrow = [to_arrow_type(documents.schema[c].dataType) for c in carry]
    columns = list(carry)
    schema = ", ".join([f"`{c}` {kinds[c]}" for c in carry] + ["n_bytes long, spans array<array<long>>, kept binary"])
    return documents.mapInArrow(lambda it: _covered(it, size, bits, runs, windows, columns, arrow), schema)


# All suffixes -----------------------------------------------------------------------------------------------------


def _shared_ranks(live: DataFrame, pair: list[str]) -> DataFrame:
    """``live`` with a rank, in the order of the pairs, in place of each pair that several documents hold; the others go."""
    spark = live.sparkSession
    shared = live.groupBy(*pair).agg(F.min("doc").alias("least"), F.max("doc").alias("most")).filter("least < most").drop("most")
    path, out = shared_path(spark, "repeat-ranks"), shared_path(spark, "repeat-live")
    shared.repartitionByRange(*pair).sortWithinPartitions(*pair).withColumn("rank", F.monotonically_increasing_id()).write.parquet(path)
    live.join(spark.read.parquet(path), pair).select("row", "pos", "doc", "rank", "least").write.parquet(out)
    return spark.read.parquet(out)


def doubled_suffixes(documents: DataFrame) -> DataFrame:
    """(row, pos): where the 50-byte strings start that also start in an earlier document, by prefix doubling over the
    suffixes of all positions, a row each: 16 bytes, then pairs of ranks at offsets 16 and 18. ``documents`` has row,
    doc_id and bytes. Tens of times the text goes through each sort, so it is for tests and small tables."""
    own = documents.filter(F.length("bytes") >= LENGTH).select("row", F.coalesce("doc_id", F.lit(int(NO_ID))).cast("long").alias("doc"), "bytes")
    heads = F.transform(F.sequence(F.lit(1), F.length("bytes") - 15), lambda i: F.struct(F.substring(F.col("bytes"), i, 8).alias("a"), F.substring(F.col("bytes"), i + 8, 8).alias("b")))
    live = _shared_ranks(own.select("row", "doc", F.posexplode(heads).alias("pos", "x")).select("row", "doc", "pos", "x.a", "x.b"), ["a", "b"])
    for offset in (16, LENGTH - 32):
        ahead = live.select("row", (F.col("pos") - offset).alias("pos"), F.col("rank").alias("b"))
        live = _shared_ranks(live.withColumnRenamed("rank", "a").drop("least").join(ahead, ["row", "pos"]), ["a", "b"])
    return live.filter("doc > least").select("row", "pos")


def judge_documents(documents: DataFrame) -> DataFrame:
    """One row per document: its bytes, how many go, in how many runs, and the checksum of the rest."""
    out = remove_repeats(documents)
    removed = F.aggregate("spans", F.lit(0).cast("long"), lambda s, x: s + (x[1] - x[0]))
    return out.select("doc_id", "n_bytes", removed.alias("n_removed"), F.size("spans").cast("long").alias("n_spans"), F.sha2("kept", 256).alias("kept_sha256"))


#: The query's result in DuckDB: every 50-byte window of every text, as hexadecimal digits (doc_ids are single in the tables).
ORACLE = r"""
with d as (select doc_id, coalesce(doc_id, 9223372036854775807) o, lower(hex(encode(coalesce(text, '')))) x from documents),
n as (select doc_id, o, x, length(x) // 2 n from d),
q as (select o, n, unnest(range(0, n - 49, 256)) pos, x from n where n >= 50),
p as (select o, pos, unnest(range(least(256, n - 49 - pos))) j, piece from (select o, n, pos, substr(x, 2 * pos + 1, 610) piece from q)),
k as (select o, pos + j i, md5(substr(piece, 2 * j + 1, 100)) s from p),
f as (select s, min(o) first from k group by 1),
h as (select o, i from k join f using (s) where o > first),
g as (select o, i, case when i - lag(i) over (partition by o order by i) <= 50 then 0 else 1 end b from h),
r as (select o, i, sum(b) over (partition by o order by i) run from g),
z as (select o, min(i) a, max(i) + 50 e from r group by o, run),
y as (select o, a, e, coalesce(lag(e) over (partition by o order by a), 0) before from z),
v as (select o, count(*) spans, sum(e - a) gone, max(e) last, list((before, a) order by a) gaps from y group by 1)
select n.doc_id, n.n n_bytes, cast(coalesce(gone, 0) as bigint) n_removed, cast(coalesce(spans, 0) as bigint) n_spans,
  sha256(unhex(case when v.o is null then x else array_to_string(list_transform(gaps, lambda q: substr(x, 2 * q[1] + 1, 2 * (q[2] - q[1]))), '') || substr(x, 2 * last + 1) end)) kept_sha256 from n left join v on n.o = v.o
"""
