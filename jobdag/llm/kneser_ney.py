"""Interpolated modified Kneser-Ney language model, counted in Spark, kept as sorted hash arrays, scored by mapping.

Counting. Workers hash words, sum n-grams over chunks of text and send them as packed arrays, one row for each chunk and
bucket of contexts: the distinct words of the row, and each n-gram as one number in that row's own numbering, sorted, as
steps. A bucket's task merges its arrays, writes the sorted file of its contexts and of the words that follow each to the
shared folder and passes on, for the next lower order, each distinct n-gram once: lower orders count in how many contexts
a word was seen. A context of very frequent words is spread over all buckets by its next word and its figures are summed
afterwards, so no task gets all of its followers.

Files. Contexts are 48 bits of their hash after the bits that name the bucket, followers 32 bits of the word's hash inside
their context, small counts two bits each. What a context's followers add up to is stored from nine followers on and
summed when asked for below that.

Scoring. Workers map the files into memory and look up sorted batches by binary search, a context once for all that follows it; pages stay in the page cache
and are shared by all workers of a machine. Where the shared folder is no local path, a worker reads the files it needs
into its memory, the last ``KEPT_BYTES`` of them.

p(w | c) = max(n(c w) - D(n), 0) / n(c .) + g(c) p(w | shorter c), down to 1 / (V + 1) for every word, with the three
discounts of each order from its counts of counts. Histories start with a mark before the first word; each text ends
with an end token, which is predicted and counted like a word. Words are told apart by 64 bits for N, V and the known
tokens, and by 39 of these inside n-grams (of 10^8 words some 10^4 share their figures with another).

Cases: null text is an empty one (its end token is scored); texts are taken whole, in batches bounded by bytes; an
empty training set gives 1 / (V + 1) = 1 to every token; repeated rows count as often as they occur; a carried column
named like a result raises an error.
"""

from __future__ import annotations

import gc
import os
import time
import uuid
from collections.abc import Iterator
from dataclasses import dataclass, field
from urllib.parse import urlsplit

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
import xxhash
import zstandard
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from jobdag.llm.common import shared_path, slices

ORDER = 3
CHUNK_TOKENS = 1_500_000
BUCKET_BYTES = 16 << 20
#: A task takes several buckets one after the other where there are more than ``MAX_PARTS``.
MAX_BUCKETS, MAX_PARTS = 1 << 20, 1 << 16
#: Of files that can't be mapped.
KEPT_BYTES = 256 << 20
#: Of texts scored together; some twenty arrays of a number a token are held at a time.
SCORED_BYTES = 4 << 20
#: Contexts with more followers have their figures stored.
FEW = 8
#: A word with more than 1 / HOT of all tokens is spread as a context.
HOT = 256
START, END = 1, 2
#: Bytes up to which words are hashed all at once.
LONG = 64
#: Bytes of a word's id inside n-grams.
SHORT = 5
_M1, _M2, _M3 = (np.uint64(x) for x in (0x9E3779B97F4A7C15, 0xBF58476D1CE4E5B9, 0x94D049BB133111EB))

#: The first so many bytes of eight.
_MASKS = np.array([(1 << 8 * k) - 1 for k in range(9)], dtype=np.uint64)


def mix(x: np.ndarray) -> np.ndarray:
    x = (x ^ (x >> np.uint64(30))) * _M2
    x = (x ^ (x >> np.uint64(27))) * _M3
    return x ^ (x >> np.uint64(31))


def pair(context: np.ndarray, word: np.ndarray) -> np.ndarray:
    return mix(context * _M1 + word)


class Words:
    """The 64-bit ids of words: eight bytes after eight are mixed in, of all words at once; long words one by one."""

    def __call__(self, words: pa.Array) -> np.ndarray:
        n = len(words)
        raw = words.cast(pa.large_binary())
        _, ends, data = raw.buffers()
        ends = np.frombuffer(ends, dtype=np.int64)[raw.offset : raw.offset + n + 1] if n else np.zeros(1, dtype=np.int64)
        size = np.diff(ends)
        own = np.zeros(int(ends[-1] - ends[0]) + 8, dtype=np.uint8)  # eight bytes can be read at each place
        if len(own) > 8:
            own[:-8] = np.frombuffer(data, dtype=np.uint8)[ends[0] : ends[-1]]
        eights = np.ndarray((len(own) - 7,), dtype="<u8", buffer=own, strides=(1,))
        at = ends[:-1] - ends[0]
        out = mix(size.astype(np.uint64) * _M1 + _M3)
        rows = np.flatnonzero((size > 0) & (size <= LONG))
        done = 0
        while len(rows):
            here, left = eights[at[rows] + done], size[rows] - done
            here &= _MASKS[np.minimum(left, 8)]
            out[rows] = pair(out[rows], here)
            done += 8
            rows = rows[left > 8]
        for i in np.flatnonzero(size > LONG).tolist():
            out[i] = xxhash.xxh64_intdigest(own[at[i] : at[i] + size[i]].tobytes())
        return np.where(out > 4, out, out + np.uint64(4))  # 1 and 2 are START and END


def word_id(word: bytes) -> int:
    return int(Words()(pa.array([word]))[0])


def short(ids: np.ndarray) -> np.ndarray:
    """The ids inside n-grams."""
    return np.where(ids > 4, ids >> np.uint64(64 - 8 * SHORT) | np.uint64(4), ids)


def encode(texts: pa.Array, ids: Words) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """The distinct tokens' ids, each token's place among them, each text followed by END, and the number of tokens of each text."""
    lists = pc.ascii_split_whitespace(pc.ascii_lower(pc.fill_null(texts, "")))
    lengths = pc.list_value_length(lists).to_numpy(zero_copy_only=False).astype(np.int64)
    coded = lists.flatten().dictionary_encode()
    at, distinct = coded.indices.to_numpy().astype(np.int64), ids(coded.dictionary)
    end = pc.index(coded.dictionary, "").as_py()
    if end >= 0:  # blanks at a text's ends leave empty strings
        word = at != end
        lengths = np.bincount(np.repeat(np.arange(len(lengths)), lengths)[word], minlength=len(lengths))
        at = at[word]
        distinct[end] = END
    else:
        end = len(distinct)
        distinct = np.append(distinct, np.uint64(END))
    return distinct, np.insert(at, np.cumsum(lengths), end), lengths + 1


def before(tokens: np.ndarray, lengths: np.ndarray, order: int, start) -> list[np.ndarray]:
    """The token 1, 2, ... order - 1 places before each one; ``start`` where the text has none."""
    starts = np.concatenate(([0], np.cumsum(lengths)[:-1])).astype(np.int64)
    at = np.arange(len(tokens)) - np.repeat(starts, lengths) if len(tokens) else np.zeros(0, dtype=np.int64)
    out: list[np.ndarray] = []
    for back in range(1, order):
        word = np.full(len(tokens), start, dtype=tokens.dtype)
        far = at >= back
        word[far] = tokens[np.flatnonzero(far) - back]
        out.append(word)
    return out


def contexts_of(words: list[np.ndarray]) -> list[np.ndarray]:
    """Hashes of the contexts of 1, 2, ... words, from the words before in order of distance."""
    out: list[np.ndarray] = []
    for w in words:
        out.append(mix(w * _M1) if not out else pair(out[-1], w))
    return out


def _planes(x: np.ndarray, n: int) -> bytes:
    return np.ascontiguousarray(x.astype("<u8").view(np.uint8).reshape(-1, 8)[:, :n].T).tobytes()


def _unplanes(b: bytes, rows: int, n: int) -> np.ndarray:
    out = np.zeros((rows, 8), dtype=np.uint8)
    out[:, :n] = np.frombuffer(b, dtype=np.uint8).reshape(n, rows).T
    return out.view("<u8").ravel().astype(np.uint64)


def pack(places: list[np.ndarray], words: np.ndarray, counts: np.ndarray, wide: bool = False) -> bytes:
    """Rows whose columns are places in the sorted ``words``: the words that occur, steps between the rows as sorted
    numbers, counts. ``wide``: words are 64-bit ids, else those of n-grams."""
    used = np.zeros(len(words), dtype=bool)
    for p in places:
        used[p] = True
    local = np.flatnonzero(used)
    v, m = len(local), len(places)
    number = np.cumsum(used) - 1
    if fits := v**m < 1 << 63:
        code = number[places[0]].astype(np.uint64)
        for p in places[1:]:
            code = code * np.uint64(v) + number[p].astype(np.uint64)
        order = np.argsort(code)
        step = np.diff(code[order], prepend=np.uint64(0))
        n_bytes = max(1, (int(step.max()).bit_length() + 7) // 8) if len(step) else 1
        body = [_planes(step, n_bytes)]
    else:
        order, n_bytes = np.arange(len(counts)), 0
        body = [_planes(number[p], 4) for p in places]
    counts = counts[order]
    held = _planes(np.diff(words[local], prepend=np.uint64(0)), 8 if wide else SHORT)
    parts = [held, *body, np.minimum(counts, 255).astype(np.uint8).tobytes(), counts[counts >= 255].astype("<i8").tobytes()]
    return np.array([len(counts), v, int((counts >= 255).sum()), n_bytes if fits else 0], dtype="<i8").tobytes() + zstandard.ZstdCompressor(level=1).compress(b"".join(parts))


def unpack(blob: bytes, m: int, wide: bool = False) -> tuple[list[np.ndarray], np.ndarray]:
    n, v, k, n_bytes = np.frombuffer(blob[:32], dtype="<i8").tolist()
    body = zstandard.ZstdDecompressor().decompress(blob[32:])
    size = 8 if wide else SHORT
    words = np.cumsum(_unplanes(body[: size * v], v, size), dtype=np.uint64)
    at = size * v
    if n_bytes:
        code = np.cumsum(_unplanes(body[at : at + n_bytes * n], n, n_bytes), dtype=np.uint64)
        at += n_bytes * n
        columns = []
        for _ in range(m):
            columns.append(words[(code % np.uint64(v)).astype(np.int64)])
            code //= np.uint64(v)
        columns.reverse()
    else:
        columns = [words[_unplanes(body[at + 4 * n * i : at + 4 * n * (i + 1)], n, 4).astype(np.int64)] for i in range(m)]
        at += 4 * n * m
    counts = np.frombuffer(body[at : at + n], dtype=np.uint8).astype(np.int64)
    counts[counts == 255] = np.frombuffer(body[at + n : at + n + 8 * k], dtype="<i8")
    return columns, counts


def summed(keys: np.ndarray, columns: list[np.ndarray], counts: np.ndarray) -> tuple[list[np.ndarray], np.ndarray]:
    """Rows of equal keys added up."""
    if not len(counts):
        return columns, counts
    order = np.argsort(keys)
    keys = keys[order]
    at = np.flatnonzero(np.concatenate(([True], keys[1:] != keys[:-1])))
    return [c[order[at]] for c in columns], np.add.reduceat(counts[order], at)


# Files ---------------------------------------------------------------------------------------------------------------


def _local(path: str) -> str | None:
    parts = urlsplit(path)
    return parts.path if parts.scheme in ("", "file") else None


def put(path: str, data: bytes) -> None:
    """Write as a whole or not at all; a task that runs twice writes the same bytes."""
    name = f"{path}.{uuid.uuid4().hex}"
    if (here := _local(path)) is not None:
        os.makedirs(os.path.dirname(here), exist_ok=True)
        with open(_local(name), "wb") as f:
            f.write(data)
        os.replace(_local(name), here)
        return
    from pyarrow import fs

    store, inner = fs.FileSystem.from_uri(path)
    store.create_dir(os.path.dirname(inner), recursive=True)
    with store.open_output_stream(f"{inner}.{name[-32:]}") as f:
        f.write(data)
    store.move(f"{inner}.{name[-32:]}", inner)


def fetched(path: str) -> bytes:
    if (here := _local(path)) is not None:
        with open(here, "rb") as f:
            return f.read()
    from pyarrow import fs

    store, inner = fs.FileSystem.from_uri(path)
    with store.open_input_file(inner) as f:
        return f.read()


def mapped(path: str) -> np.ndarray:
    """The file's bytes: mapped where the shared folder is mounted, else read into the worker's memory."""
    if (here := _local(path)) is not None:
        return np.asarray(np.memmap(here, dtype=np.uint8, mode="r"))
    return np.frombuffer(fetched(path), dtype=np.uint8)


class Small:
    """Whole numbers, two bits each: 1 to 3 as they are, 0 for those in the list of the others."""

    @staticmethod
    def parts(x: np.ndarray) -> tuple[list[bytes], int]:
        code = np.where((x >= 1) & (x <= 3), x, 0).astype(np.uint8)
        code = np.concatenate([code, np.zeros(-len(code) % 4, dtype=np.uint8)]).reshape(-1, 4)
        over = np.flatnonzero((x < 1) | (x > 3))
        return [(code[:, 0] | code[:, 1] << 2 | code[:, 2] << 4 | code[:, 3] << 6).tobytes(), over.astype("<u4").tobytes(), x[over].astype("<i8").tobytes()], len(over)

    def __init__(self, data: np.ndarray, n: int, k: int):
        self.code, self.at = data[: -(-n // 4)], data[-(-n // 4) : -(-n // 4) + 4 * k].view("<u4")
        self.size = -(-n // 4) + 12 * k
        self.over = data[-(-n // 4) + 4 * k : self.size].view("<i8")

    def __getitem__(self, i: np.ndarray) -> np.ndarray:
        out = (self.code[i >> 2] >> (2 * (i & 3)).astype(np.uint8) & 3).astype(np.int64)
        rest = np.flatnonzero(out == 0)
        out[rest] = self.over[np.searchsorted(self.at, i[rest])]
        return out


class Counts:
    """The file of one bucket of words: sorted 64-bit keys, and counts."""

    def __init__(self, data: np.ndarray):
        n, k = data[:16].view("<i8").tolist()
        self.keys = data[16 : 16 + 8 * n].view("<u8")
        self.n = Small(data[16 + 8 * n :], n, k)

    @staticmethod
    def bytes(keys: np.ndarray, counts: np.ndarray) -> bytes:
        order = np.argsort(keys)
        parts, k = Small.parts(counts[order])
        return np.array([len(keys), k], dtype="<i8").tobytes() + b"".join([keys[order].astype("<u8").tobytes(), *parts])

    def __getitem__(self, keys: np.ndarray) -> np.ndarray:
        out = np.zeros(len(keys), dtype=np.int64)
        if len(self.keys):
            at = np.minimum(np.searchsorted(self.keys, keys), len(self.keys) - 1)
            there = np.flatnonzero(self.keys[at] == keys)
            out[there] = self.n[at[there]]
        return out


class Table:
    """The file of one bucket of contexts: sorted contexts, how many followers each has, and these with their counts."""

    STEP = 8

    def __init__(self, data: np.ndarray):
        n, m, k, r, q = data[:40].view("<i8").tolist()
        at = 40

        def take(size: int, kind: str) -> np.ndarray:
            nonlocal at
            out = data[at : at + size * np.dtype(kind).itemsize].view(kind)
            at += size * np.dtype(kind).itemsize
            return out

        self.high, self.low = take(m, "<u4"), take(m, "<u2")
        self.words = take(n, "<u4")
        self.starts = take(-(-m // self.STEP), "<u4")
        self.wide_at, self.wide = take(q, "<u4"), take(4 * q, "<i8").reshape(q, 4)
        self.runs = Small(data[at:], m, r)
        self.counts = Small(data[at + self.runs.size :], n, k)

    @staticmethod
    def key(contexts: np.ndarray, bits: int) -> np.ndarray:
        """48 bits after those that name the bucket."""
        return contexts << np.uint64(bits) >> np.uint64(16)

    @staticmethod
    def word(words: np.ndarray) -> np.ndarray:
        return (mix(words + _M3) >> np.uint64(32)).astype(np.uint32)

    @classmethod
    def bytes(cls, keys: np.ndarray, words: np.ndarray, counts: np.ndarray) -> bytes:
        heads, group = np.unique(keys, return_inverse=True)
        order = np.argsort(group.astype(np.uint64) << np.uint64(32) | words.astype(np.uint64))
        group, words, counts = group[order], words[order], counts[order]
        runs = np.bincount(group, minlength=len(heads)).astype(np.int64)
        starts = np.concatenate(([0], np.cumsum(runs)))[:-1]
        wide = np.flatnonzero(runs > FEW)
        stats = _stats(group, counts, len(heads))[wide]
        (run_parts, r), (count_parts, k) = Small.parts(runs), Small.parts(counts)
        parts = [(heads >> np.uint64(16)).astype("<u4"), (heads & np.uint64(0xFFFF)).astype("<u2"), words.astype("<u4"), starts[:: cls.STEP].astype("<u4"), wide.astype("<u4"), stats.astype("<i8")]
        return np.array([len(words), len(heads), k, r, len(wide)], dtype="<i8").tobytes() + b"".join([*(p.tobytes() for p in parts), *run_parts, *count_parts])

    def find(self, keys: np.ndarray) -> np.ndarray:
        """The places of contexts, -1 for those not there."""
        out = np.full(len(keys), -1, dtype=np.int64)
        if not len(self.high):
            return out
        high, low = (keys >> np.uint64(16)).astype(np.uint32), (keys & np.uint64(0xFFFF)).astype(np.uint16)
        at = np.searchsorted(self.high, high)
        open_ = np.arange(len(keys))
        while len(open_):  # contexts that share the high bits stand side by side
            open_ = open_[at[open_] < len(self.high)]
            open_ = open_[self.high[at[open_]] == high[open_]]
            hit = self.low[at[open_]] == low[open_]
            out[open_[hit]] = at[open_[hit]]
            open_ = open_[~hit]
            at[open_] += 1
        return out

    def spans(self, places: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Where the contexts' followers begin and end."""
        first = places // self.STEP * self.STEP
        begin = self.starts[places // self.STEP].astype(np.int64)
        for k in range(self.STEP - 1):
            more = np.flatnonzero(first + k < places)
            begin[more] += self.runs[first[more] + k]
        return begin, begin + self.runs[places]

    def figures(self, places: np.ndarray) -> np.ndarray:
        """(total, n1, n2, n3+) of the contexts' followers."""
        return self.sums(places, *self.spans(places))

    def sums(self, places: np.ndarray, begin: np.ndarray, end: np.ndarray) -> np.ndarray:
        """The figures, where the spans are known."""
        out = np.zeros((len(places), 4))
        wide = end - begin > FEW
        out[wide] = self.wide[np.searchsorted(self.wide_at, places[wide])]
        for k in range(FEW):
            rows = np.flatnonzero(~wide & (begin + k < end))
            n = self.counts[begin[rows] + k]
            out[rows, 0] += n
            out[rows, np.minimum(n, 3)] += 1
        return out

    def follow(self, places: np.ndarray, words: np.ndarray) -> np.ndarray:
        """How often each context is followed by the word beside it."""
        return self.within(*self.spans(places), words)

    def within(self, low: np.ndarray, end: np.ndarray, words: np.ndarray) -> np.ndarray:
        """How often each word stands in the span beside it; ``low`` is changed."""
        out = np.zeros(len(low), dtype=np.int64)
        open_ = np.flatnonzero(low < end)
        a, z, w = low[open_], end[open_], words[open_]
        while len(open_):
            mid = (a + z) >> 1
            less = self.words[mid] < w
            a, z = np.where(less, mid + 1, a), np.where(less, z, mid)
            more = a < z
            found = ~more
            low[open_[found]] = a[found]
            open_, a, z, w = open_[more], a[more], z[more], w[more]
        there = np.flatnonzero(low < end)
        there = there[self.words[low[there]] == words[there]]
        out[there] = self.counts[low[there]]
        return out


def _stats(group: np.ndarray, counts: np.ndarray, n: int) -> np.ndarray:
    """(total, n1, n2, n3+) of each group."""
    out = np.zeros((n, 4), dtype=np.int64)
    np.add.at(out[:, 0], group, counts)
    for k, kind in ((1, counts == 1), (2, counts == 2), (3, counts >= 3)):
        out[:, k] = np.bincount(group[kind], minlength=n)
    return out


# Counting ------------------------------------------------------------------------------------------------------------


def _count_words(batches: Iterator[pa.RecordBatch], bits: int) -> Iterator[pa.RecordBatch]:
    ids, held, n = Words(), [], 0
    for part in slices(batches, max_rows=16384, max_bytes=8 << 20):
        distinct, at, _ = encode(part.column("text"), ids)
        held.append((distinct, np.bincount(at, minlength=len(distinct))))
        n += len(distinct)
        if n > 500_000:
            yield from _words_out(held, bits)
            held, n = [], 0
    yield from _words_out(held, bits)


def _words_out(held: list[tuple[np.ndarray, np.ndarray]], bits: int) -> Iterator[pa.RecordBatch]:
    if held:
        ids = np.concatenate([x for x, _ in held])
        (ids,), counts = summed(ids, [ids], np.concatenate([n for _, n in held]))
        yield from _rows(0, _bucket(mix(ids * _M1), bits), [np.arange(len(ids))], ids, counts)


def _bucket(hashes: np.ndarray, bits: int) -> np.ndarray:
    return (hashes >> np.uint64(64 - bits)).astype(np.int64) if bits else np.zeros(len(hashes), dtype=np.int64)


def _split(buckets: np.ndarray) -> Iterator[tuple[int, np.ndarray]]:
    if len(buckets):
        # By digits, where buckets are no more than 16 bits tell apart.
        order = np.argsort(buckets if int(buckets.max()) >> 16 else buckets.astype(np.uint16), kind="stable")
        found, starts = np.unique(buckets[order], return_index=True)
        yield from zip(found.tolist(), np.split(order, starts[1:]), strict=True)


def _rows(level: int, buckets: np.ndarray, places: list[np.ndarray], words: np.ndarray, counts: np.ndarray) -> Iterator[pa.RecordBatch]:
    """One row for each bucket."""
    for b, rows in _split(buckets):
        yield _batch([level], [b], ["grams"], [pack([p[rows] for p in places], words, counts[rows], level == 0)])


def _batch(level, bucket, kind, blob=None, told=None) -> pa.RecordBatch:
    n = len(level)
    return pa.RecordBatch.from_arrays(
        [pa.array(level, pa.int32()), pa.array(bucket, pa.int64()), pa.array(kind, pa.string()), pa.array(blob or [None] * n, pa.binary()), pa.array(told or [None] * n, pa.list_(pa.int64()))], names=["level", "bucket", "kind", "blob", "told"]
    )


SENT = "level int, bucket long, kind string, blob binary, told array<long>"


def _count_grams(batches: Iterator[pa.RecordBatch], order: int, bits: int, hot: np.ndarray) -> Iterator[pa.RecordBatch]:
    ids, texts, held = Words(), [], 0

    def out() -> Iterator[pa.RecordBatch]:
        distinct, at, lengths = encode(pa.concat_arrays(texts), ids)
        words, number = np.unique(np.append(short(distinct), np.uint64(START)), return_inverse=True)
        tokens = number[at]
        back = before(tokens, lengths, order, number[-1])
        contexts = contexts_of([words[p] for p in back])
        places = [*back[::-1], tokens]
        keys = pair(contexts[-1], words[places[-1]]) if contexts else words[places[-1]]
        (*places, context), counts = summed(keys, [*places, contexts[-1] if contexts else keys], np.ones(len(tokens), dtype=np.int64))
        yield from _rows(order, _home(context, places, words, bits, hot), places, words, counts)

    for part in slices(batches):
        texts.append(part.column("text"))
        held += (pc.sum(pc.binary_length(texts[-1])).as_py() or 0) // 6 + len(part)
        if held >= CHUNK_TOKENS:
            yield from out()
            texts, held = [], 0
    if texts:
        yield from out()


def _home(contexts: np.ndarray, places: list[np.ndarray], words: np.ndarray, bits: int, hot: np.ndarray) -> np.ndarray:
    """The bucket of each n-gram: its context's; a hot single-word context is spread by the word that follows. Without a
    context, the word's own."""
    if len(places) == 1:
        return _bucket(mix(words[places[0]] * _M1), bits)
    out = _bucket(contexts, bits)
    if len(places) == 2 and len(hot) and bits:
        spread = np.isin(words[places[0]], hot)
        out[spread] = _bucket(pair(contexts[spread], words[places[1][spread]]), bits)
    return out


def _by_bucket(batches: Iterator[pa.RecordBatch]) -> Iterator[tuple[int, list[tuple[int, str, bytes, list]]]]:
    """Rows sorted by bucket, a bucket at a time."""
    now, rows = None, []
    for batch in batches:
        for level, bucket, kind, blob, told in zip(*(batch.column(c).to_pylist() for c in ("level", "bucket", "kind", "blob", "told")), strict=True):
            if bucket != now:
                if rows:
                    yield now, rows
                now, rows = bucket, []
            rows.append((level, kind, blob, told))
    if rows:
        yield now, rows


def _merge(batches: Iterator[pa.RecordBatch], level: int, path: str, bits: int, hot: np.ndarray) -> Iterator[pa.RecordBatch]:
    """Write each bucket's file of this order; out come its figures and what the next lower order counts."""
    for bucket, rows in _by_bucket(batches):
        heat: dict[int, np.ndarray] = {}
        for lv, kind, _, told in rows:
            if kind in ("figures", "heat"):  # of a higher order
                yield _batch([lv], [bucket], [kind], told=[told])
            elif kind == "hot":
                heat[told[0]] = heat.get(told[0], 0) + np.array(told[1:], dtype=np.int64)
        for c, v in heat.items():
            yield _batch([level + 1], [bucket], ["heat"], told=[[c, *v.tolist()]])
        m = max(1, level)
        own = [unpack(blob, m, level == 0) for _, kind, blob, _ in rows if kind == "grams"]
        if not own:
            continue
        columns = [np.concatenate([c[i] for c, _ in own]) for i in range(m)]
        counts = np.concatenate([n for _, n in own])
        del own
        if level < 2:
            (words,), counts = summed(columns[0], columns, counts)
            put(f"{path}/{level}/{bucket}", Counts.bytes(words, counts))
        else:
            context = contexts_of(columns[-2::-1])[-1]
            (*columns, context), counts = summed(pair(context, columns[-1]), [*columns, context], counts)
            if level == 2 and len(hot):
                warm = np.isin(columns[0], hot)
                heads, group = np.unique(columns[0][warm], return_inverse=True)
                for c, stats in zip(heads.tolist(), _stats(group, counts[warm], len(heads)).tolist(), strict=True):
                    yield _batch([level], _bucket(mix(np.array([c], dtype=np.uint64) * _M1), bits).tolist(), ["hot"], told=[[c, *stats]])
            put(f"{path}/{level}/{bucket}", Table.bytes(Table.key(context, bits), Table.word(columns[-1]), counts))
            del context
            rest = columns[1:]
            lower = contexts_of(rest[-2::-1])[-1] if level > 2 else rest[0]
            (*rest, lower), seen = summed(pair(lower, rest[-1]) if level > 2 else lower, [*rest, lower], np.ones(len(counts), dtype=np.int64))
            words, flat = np.unique(np.concatenate(rest), return_inverse=True)
            places = np.split(flat, len(rest))
            yield from _rows(level - 1, _home(lower, places, words, bits, hot), places, words, seen)
        yield _batch([level], [bucket], ["figures"], told=[[len(counts), int(counts.sum()), *[int((counts == k).sum()) for k in (1, 2, 3, 4)], int((counts >= 3).sum())]])
        if level == 0:
            for w, c in zip(words[many := counts * HOT > counts.sum()].tolist(), counts[many].tolist(), strict=True):
                yield _batch([level], [c], ["frequent"], told=[[w - (1 << 64) if w >> 63 else w]])
            yield _batch([level], [int(counts[words == END].sum())], ["ends"])


def discounts(n: list[int]) -> tuple[float, float, float]:
    """D1, D2, D3+ from (n1, n2, n3, n4); halves where the counts are too few to tell."""
    n1, n2, n3, n4 = n
    if not (n1 and n2):
        return 0.5, 1.0, 1.5
    y = n1 / (n1 + 2 * n2)
    raw_d = (1 - 2 * y * n2 / n1, 2 - 3 * y * n3 / n2 if n3 else 1.0, 3 - 4 * y * n4 / n3 if n3 and n4 else 1.5)
    return tuple(float(min(max(d, 0.05 * k), 0.95 * k)) for k, d in enumerate(raw_d, 1))


@dataclass
class Model:
    path: str
    order: int
    bits: int
    n_tokens: int = 0
    n_types: int = 0
    discount: dict[int, tuple[float, float, float]] = field(default_factory=dict)
    lowest: list[int] = field(default_factory=list)
    hot: dict[int, list[int]] = field(default_factory=dict)
    #: Which buckets of each order have a file, a bit each.
    filled: dict[int, np.ndarray] = field(default_factory=dict)


def _sorted_by_bucket(df: DataFrame, buckets: int) -> DataFrame:
    return df.repartition(min(buckets, MAX_PARTS), "bucket").sortWithinPartitions("bucket")


def _bits_of(buckets: list[int], bits: int) -> np.ndarray:
    out = np.zeros(1 << bits, dtype=bool)
    out[buckets] = True
    return np.packbits(out)


def _totals(told: DataFrame) -> dict[int, list[int]]:
    """Of each order, its buckets' figures added up."""
    sums = [F.sum(F.col("told")[i]) for i in range(7)]
    return {r[0]: [int(x) for x in r[1:]] for r in told.filter("kind = 'figures'").groupBy("level").agg(*sums).collect()}


def _filled(told: DataFrame, bits: int) -> dict[int, np.ndarray]:
    rows = told.filter("kind = 'figures'").select("level", "bucket").toArrow()
    levels, buckets = rows.column("level").to_numpy(), rows.column("bucket").to_numpy()
    return {int(lv): _bits_of(buckets[levels == lv], bits) for lv in np.unique(levels)}


def _release(spark: SparkSession, path: str | None) -> None:
    """Let go of what is no longer read: rows under ``path``, and shuffle files, which go with the plans that made them."""
    if path:
        p = spark._jvm.org.apache.hadoop.fs.Path(path)
        p.getFileSystem(spark._jsc.hadoopConfiguration()).delete(p, True)
    for _ in range(2):  # the end of a query is told to its listeners first; until then they hold its plan
        gc.collect()
        spark._jvm.java.lang.System.gc()
        time.sleep(1)


def train(documents: DataFrame, *, order: int = ORDER, path: str | None = None) -> Model:
    """Count all rows' texts and write the model's files under ``path`` in the shared folder."""
    spark = documents.sparkSession
    texts = documents.select("text")
    volume = texts.agg(F.sum(F.octet_length("text"))).collect()[0][0] or 0
    bits = max(0, min(MAX_BUCKETS, -(-volume // BUCKET_BYTES)) - 1).bit_length()
    model = Model(path or shared_path(spark, "kneser-ney"), order, bits)
    none = np.zeros(0, dtype=np.uint64)
    where, small = model.path, "level int, bucket long, kind string, told array<long>"

    def told(merged: DataFrame) -> DataFrame:
        """What the merges say besides n-grams, written: a few numbers a bucket."""
        at = shared_path(spark, "kneser-ney-told")
        merged.filter("kind <> 'grams'").select("level", "bucket", "kind", "told").write.parquet(at)
        return spark.read.schema(small).parquet(at)

    # Words come first: they tell how large the vocabulary is and which contexts must be spread.
    words = told(_sorted_by_bucket(texts.mapInArrow(lambda it: _count_words(it, bits), SENT), 1 << bits).mapInArrow(lambda it: _merge(it, 0, where, bits, none), SENT))
    model.n_types, model.n_tokens = _totals(words).get(0, [0, 0])[:2]
    model.filled |= _filled(words, bits)
    _release(spark, None)
    # At most HOT words, and START, which stands before every text.
    often = words.filter(F.col("kind").isin("frequent", "ends")).groupBy("kind", "told").agg(F.sum("bucket").alias("n")).filter(F.col("n") * HOT > model.n_tokens).collect()
    ids = np.array([r["told"][0] % (1 << 64) if r["kind"] == "frequent" else START for r in often], dtype=np.uint64)
    hot = np.unique(short(ids))

    sent = texts.mapInArrow(lambda it: _count_grams(it, order, bits, hot), SENT)
    before_it = None
    for level in range(order, 0, -1):
        merged = _sorted_by_bucket(sent, 1 << bits).mapInArrow(lambda it, lv=level: _merge(it, lv, where, bits, hot), SENT)
        if level > 1:
            # Written, so that the shuffle of this order is over before the next one's begins.
            rows = shared_path(spark, "kneser-ney-rows")
            merged.write.parquet(rows)
            sent = spark.read.schema(SENT).parquet(rows)
        else:
            sent = told(merged)
        del merged
        _release(spark, before_it)
        before_it = rows if level > 1 else None
    grams = sent
    totals = _totals(grams)
    model.filled |= _filled(grams, bits)
    model.hot = {r["told"][0]: list(r["told"][1:]) for r in grams.filter("kind = 'heat'").select("told").collect()}
    model.discount = {k: discounts(totals.get(k, [0] * 7)[2:6]) for k in range(1, order + 1)}
    model.lowest = totals.get(1, [0] * 7)
    return model


# Scoring -------------------------------------------------------------------------------------------------------------


class Scorer:
    def __init__(self, model: Model):
        self.model, self.ids = model, Words()
        self.tables: dict[tuple[int, int], Table | Counts] = {}
        self.kept, self.mapped = 0, _local(model.path) is not None
        hot = np.array(sorted(model.hot), dtype=np.uint64)
        hashes = mix(hot * _M1)
        order = np.argsort(hashes)
        self.hot, self.hot_words = hashes[order], hot
        self.hot_stats = np.array([model.hot[c] for c in hot[order].tolist()], dtype=np.float64).reshape(-1, 4)

    def table(self, level: int, bucket: int) -> Table | Counts:
        if (out := self.tables.get((level, bucket))) is None:
            data = mapped(f"{self.model.path}/{level}/{bucket}")
            if not self.mapped:
                self.kept += len(data)
                if self.kept > KEPT_BYTES:
                    self.tables.clear()
                    self.kept = len(data)
            out = self.tables[level, bucket] = (Table if level > 1 else Counts)(data)
        return out

    def _each(self, level: int, buckets: np.ndarray):
        """(rows, table) for each bucket among ``buckets`` of which something was counted."""
        there = self.model.filled.get(level)
        if there is not None:
            for b, rows in _split(buckets):
                if there[b >> 3] >> (7 - (b & 7)) & 1:
                    yield rows, self.table(level, b)

    def counts(self, level: int, words: np.ndarray) -> np.ndarray:
        out = np.zeros(len(words), dtype=np.int64)
        order = np.argsort(words)  # a file is searched from its start to its end
        words = words[order]
        for rows, table in self._each(level, _bucket(mix(words * _M1), self.model.bits)):
            out[order[rows]] = table[words[rows]]
        return out

    def _runs(self, level: int, heads: np.ndarray) -> list[tuple[int, int, Table]]:
        """Of sorted contexts, the runs that share a bucket, with its table."""
        buckets, first = np.unique(_bucket(heads, self.model.bits), return_index=True)
        there = self.model.filled.get(level)
        if there is None:
            return []
        return [(a, z, self.table(level, b)) for b, a, z in zip(buckets.tolist(), first.tolist(), [*first[1:].tolist(), len(heads)], strict=True) if there[b >> 3] >> (7 - (b & 7)) & 1]

    def look_up(self, level: int, heads: np.ndarray, at: np.ndarray, words: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(total, n1, n2, n3+) of each of the sorted contexts, and how often each word follows the context at the place beside it; places ascend."""
        bits = self.model.bits
        stats, begin, end = np.zeros((len(heads), 4)), np.zeros(len(heads), dtype=np.int64), np.zeros(len(heads), dtype=np.int64)
        runs = self._runs(level, heads)
        for a, z, table in runs:
            places = table.find(Table.key(heads[a:z], bits))
            there = np.flatnonzero(places >= 0)
            low, high = table.spans(places[there])
            begin[a + there], end[a + there], stats[a + there] = low, high, table.sums(places[there], low, high)
        spread = np.zeros(0, dtype=np.int64)
        if level == 2 and len(self.hot):
            hot = np.minimum(np.searchsorted(self.hot, heads), len(self.hot) - 1)
            warm = self.hot[hot] == heads
            stats[warm] = self.hot_stats[hot[warm]]
            if bits:
                begin[warm] = end[warm] = 0
                spread = np.flatnonzero(warm[at])
        n = np.zeros(len(at), dtype=np.int64)
        low, high, words_in = begin[at], end[at], Table.word(words)
        for a, z, table in runs:
            a, z = np.searchsorted(at, (a, z))
            n[a:z] = table.within(low[a:z], high[a:z], words_in[a:z])
        if len(spread):
            n[spread] = self.spread(heads[at[spread]], words[spread])
        return stats, n

    def spread(self, contexts: np.ndarray, words: np.ndarray) -> np.ndarray:
        """How often hot single-word contexts are followed by the words beside them."""
        out = np.zeros(len(words), dtype=np.int64)
        for rows, table in self._each(2, _bucket(pair(contexts, words), self.model.bits)):
            heads, back = np.unique(contexts[rows], return_inverse=True)
            at = table.find(Table.key(heads, self.model.bits))[back]
            there = at >= 0
            out[rows[there]] = table.follow(at[there], Table.word(words[rows[there]]))
        return out

    def _lowest(self, words: np.ndarray) -> np.ndarray:
        m = self.model
        d, (_, total, n1, n2, _, _, more) = m.discount[1], m.lowest
        if not total:
            return np.full(len(words), 1.0 / (m.n_types + 1))
        n = self.counts(1, words)
        left = (d[0] * n1 + d[1] * n2 + d[2] * more) / total
        return np.maximum(n - np.array([0.0, *d])[np.minimum(n, 3)], 0) / total + left / (m.n_types + 1)

    def probabilities(self, distinct: np.ndarray, tokens: np.ndarray, lengths: np.ndarray) -> np.ndarray:
        """Of each token, a place in the ``distinct`` ids."""
        m = self.model
        words = np.append(short(distinct), np.uint64(START))
        p = self._lowest(words[:-1])[tokens]
        back = before(tokens, lengths, m.order, len(distinct))
        firsts = np.cumsum(lengths) - lengths
        width = len(words).bit_length()
        contexts = contexts_of([words[b] for b in back])
        group, n_groups = back[0] if back else tokens, len(words)
        for level, context in enumerate(contexts, 2):
            # Each context once, in order of its hash, and each n-gram once, in order of its context.
            hashes, there = np.zeros(n_groups, dtype=np.uint64), np.zeros(n_groups, dtype=bool)
            hashes[group], there[group] = context, True
            order = np.flatnonzero(there)
            order = order[np.argsort(hashes[order])]
            rank = np.zeros(n_groups, dtype=np.int64)
            rank[order] = np.arange(len(order))
            keys, where = np.unique(rank[group] << width | tokens, return_inverse=True)
            at = keys >> width
            stats, n = self.look_up(level, hashes[order], at, words[keys & ((1 << width) - 1)])
            d = m.discount[level]
            total = stats[:, 0]
            left = np.divide(stats[:, 1] * d[0] + stats[:, 2] * d[1] + stats[:, 3] * d[2], total, out=np.ones(len(order)), where=total > 0)
            share = np.maximum(n - np.array([0.0, *d])[np.minimum(n, 3)], 0) / np.maximum(total[at], 1)
            p = share[where] + left[at][where] * p
            # The next context is this n-gram, a token later; before a text's first token stand marks only.
            group, n_groups = np.roll(where, 1), len(keys) + 1
            group[firsts] = len(keys)
        return p

    def score(self, texts: pa.Array) -> tuple[np.ndarray, ...]:
        """For each text: tokens, known tokens, add-one unigram score, model score (log10)."""
        distinct, tokens, lengths = encode(texts, self.ids)
        starts = np.cumsum(lengths) - lengths
        seen = self.counts(0, distinct)
        base = np.log10((seen + 1) / (self.model.n_tokens + self.model.n_types + 1))[tokens]
        known = (seen > 0)[tokens].astype(np.int64)
        model = np.log10(self.probabilities(distinct, tokens, lengths))
        return lengths, np.add.reduceat(known, starts), np.add.reduceat(base, starts), np.add.reduceat(model, starts)


_RESULT = ("n_tokens", "n_known", "train_tokens", "base_score", "score", "perplexity")


def score(df: DataFrame, model: Model, *, carry: tuple[str, ...] = ("doc_id",)) -> DataFrame:
    """The carried columns with n_tokens, n_known, train_tokens, base_score, score and perplexity of each whole text."""
    if clash := {c.lower() for c in carry} & set(_RESULT):
        raise ValueError(f"carried columns clash with the result's: {sorted(clash)}")
    kinds = {f.name: f.dataType.simpleString() for f in df.schema}
    names = [*carry, *_RESULT]

    def scored(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        scorer = Scorer(model)
        for part in slices(batches, max_rows=16384, max_bytes=SCORED_BYTES):
            n, known, base, own = scorer.score(part.column("text"))
            made = [pa.array(x) for x in (n, known, np.full(len(n), model.n_tokens), base, own, 10.0 ** np.minimum(-own / n, 300))]
            yield pa.RecordBatch.from_arrays([part.column(c) for c in carry] + made, names=names)

    schema = ", ".join([f"`{c}` {kinds[c]}" for c in carry] + ["n_tokens long, n_known long, train_tokens long, base_score double, score double, perplexity double"])
    return df.select(*dict.fromkeys([*carry, "text"])).mapInArrow(scored, schema)


def held_out() -> Column:
    return F.coalesce(F.crc32(F.col("doc_id").cast("string").cast("binary")) % 7 == 2, F.lit(False))


def score_documents(documents: DataFrame, *, order: int = ORDER) -> DataFrame:
    """Score all documents with a model of those whose checksum of doc_id doesn't hold them out; a null id trains."""
    marked = documents.withColumn("held_out", held_out())
    model = train(documents.filter(~held_out()), order=order)
    out = score(marked.select("doc_id", "held_out", "text"), model, carry=("doc_id", "held_out"))
    return out.select("doc_id", "held_out", "n_tokens", "n_known", "train_tokens", "base_score", "score", "perplexity")
