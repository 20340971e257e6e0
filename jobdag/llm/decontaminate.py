"""Benchmark decontamination with a generalised suffix automaton over words.

The automaton of all items holds every word sequence that occurs in any of them. A document's words stream through
it; after each word the state and the length of the longest match that ends there are known. Where that length
reaches the window (13 words, or a whole shorter item), the words of the window are hit, and the state tells which
items hold it. Runs of words that no item uses can't match and are skipped before the automaton sees them.

Automata are built on the driver and broadcast, each from at most ``MAX_ITEM_WORDS`` item words (a longer item comes in
parts that share all but one word of a window); a larger benchmark is split into several that follow each other over the
same pass of the documents. A worker keeps the automaton it used last.

Cases: null text has no words; null and wordless items match nothing; equal item_ids count once, a null item_id reads
as the empty string; an empty benchmark hits nothing; an empty table stays empty; very long texts stream whole.
"""

from __future__ import annotations

import hashlib
import pickle
import uuid
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark import cloudpickle
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from jobdag.llm.common import raw, slices

WINDOW = 13
#: 20 * hits >= words: a document with hits on a twentieth of its words is contaminated.
COVERAGE = 20
#: Of one automaton: about two states a word, some 300 bytes each in Python.
MAX_ITEM_WORDS = 1_000_000

#: Bytes that part words become blanks, A-Z become a-z; digits, letters and all bytes of longer characters stay.
_FOLD = bytes(c + 32 if 0x41 <= c <= 0x5A else c if 0x30 <= c <= 0x39 or 0x61 <= c <= 0x7A or c >= 0x80 else 0x20 for c in range(256))


def words_of(data: bytes | None) -> list[bytes]:
    return (data or b"").translate(_FOLD).split()


class Automaton:
    """Suffix automaton of several word sequences, with the items of each window."""

    def __init__(self, items: list[tuple[str, list[bytes]]], window: int = WINDOW):
        self.window, self.ids = window, {}
        self.go: list[dict[int, int]] = [{}]
        self.link, self.long = [-1], [0]
        coded = [(name, [self.ids.setdefault(w, len(self.ids)) for w in words]) for name, words in items if words]
        for _, seq in coded:
            last = 0
            for c in seq:
                last = self._extend(last, c)
        #: state -> items whose window of full length it holds; (state, length) -> items that are that short sequence
        self.windows: dict[int, set[str]] = {}
        self.shorts: dict[tuple[int, int], set[str]] = {}
        for name, seq in coded:
            at = 0
            for i, c in enumerate(seq):
                at = self.go[at][c]
                if len(seq) >= window and i + 1 >= window:
                    self.windows.setdefault(self.holder(at, window), set()).add(name)
            if len(seq) < window:
                self.shorts.setdefault((self.holder(at, len(seq)), len(seq)), set()).add(name)
        self.short_lengths = sorted({m for _, m in self.shorts})
        self.least = min([window] * bool(self.windows) + self.short_lengths, default=0)

    def holder(self, state: int, length: int) -> int:
        """The state, among this one and its suffixes, that holds the suffix of this length."""
        while self.long[self.link[state]] >= length:
            state = self.link[state]
        return state

    def _split(self, parent: int, c: int) -> int:
        old = self.go[parent][c]
        new = len(self.go)
        self.go.append(dict(self.go[old]))
        self.link.append(self.link[old])
        self.long.append(self.long[parent] + 1)
        self.link[old] = new
        while parent >= 0 and self.go[parent].get(c) == old:
            self.go[parent][c] = new
            parent = self.link[parent]
        return new

    def _extend(self, last: int, c: int) -> int:
        if (known := self.go[last].get(c)) is not None:  # an earlier item has this prefix
            return known if self.long[known] == self.long[last] + 1 else self._split(last, c)
        new, at = len(self.go), last
        self.go.append({})
        self.link.append(0)
        self.long.append(self.long[last] + 1)
        while at >= 0 and c not in self.go[at]:
            self.go[at][c] = new
            at = self.link[at]
        if at >= 0:
            known = self.go[at][c]
            self.link[new] = known if self.long[known] == self.long[at] + 1 else self._split(at, c)
        return new

    def match(self, words: list[bytes]) -> tuple[list[tuple[int, int]], set[str]]:
        """The hit [start, end) ranges of words, in order of their ends and perhaps overlapping, and the items hit."""
        spans: list[tuple[int, int]] = []
        items: set[str] = set()
        if not self.least or len(words) < self.least:
            return spans, items
        get = self.ids.get
        codes = np.fromiter((get(w, -1) for w in words), dtype=np.int64, count=len(words))
        known = np.flatnonzero(np.diff(np.concatenate(([0], (codes >= 0).view(np.int8), [0]))))
        go, link, long, window = self.go, self.link, self.long, self.window
        for start, end in zip(known[::2].tolist(), known[1::2].tolist(), strict=True):
            if end - start < self.least:
                continue
            state = matched = 0
            for i, c in enumerate(codes[start:end].tolist(), start + 1):
                while state and c not in go[state]:
                    state = link[state]
                    matched = long[state]
                if c in go[state]:
                    state, matched = go[state][c], matched + 1
                if matched >= self.least:
                    if matched >= window and (found := self.windows.get(self.holder(state, window))):
                        spans.append((i - window, i))
                        items |= found
                    for m in self.short_lengths:
                        if m > matched:
                            break
                        if found := self.shorts.get((self.holder(state, m), m)):
                            spans.append((i - m, i))
                            items |= found
        return spans, items


def merged(spans: list[tuple[int, int]]) -> list[list[int]]:
    """Disjoint [start, end) ranges, in order."""
    out: list[list[int]] = []
    for a, b in sorted(spans):
        if out and a <= out[-1][1]:
            out[-1][1] = max(out[-1][1], b)
        else:
            out.append([a, b])
    return out


def automata(benchmark: DataFrame, window: int = WINDOW, max_words: int = MAX_ITEM_WORDS) -> list:
    """Broadcast automata, each with a name, that together hold all items."""
    sc, out, block, held = benchmark.sparkSession.sparkContext, [], [], 0
    send = lambda: (uuid.uuid4().hex, sc.broadcast(cloudpickle.dumps(Automaton(block, window))))
    rows = benchmark.select(F.col("item_id").cast("string"), F.col("text").cast("string")).toLocalIterator()
    for name, text in rows:
        words = words_of(text.encode() if text is not None else None)
        most = max(max_words, window)
        for at in range(0, max(1, len(words) - window + 1), most - window + 1):
            part = words[at : at + most]
            if block and held + len(part) > max_words:
                out.append(send())
                block, held = [], 0
            block.append((name or "", part))
            held += len(part)
    return [*out, send()]


_HITS = "n_words long, spans array<array<int>>, items array<string>"


#: The automaton that this worker used last, by its name.
_KEPT: dict[str, Automaton] = {}


def _unpacked(name: str, sent) -> Automaton:
    if name not in _KEPT:
        _KEPT.clear()
        _KEPT[name] = pickle.loads(sent.value)
    return _KEPT[name]


def _streamed(batches: Iterator[pa.RecordBatch], automaton, text: str, carried: list[str], prefix: str, first: bool) -> Iterator[pa.RecordBatch]:
    machine = _unpacked(*automaton)
    names = [*carried, *(prefix + x for x in ("n_words", "spans", "items"))]
    for part in slices(batches):
        before = [None] * part.num_rows if first else list(zip(part.column(prefix + "spans").to_pylist(), part.column(prefix + "items").to_pylist(), strict=True))
        n, spans, items = [], [], []
        for data, had in zip(raw(part, text), before, strict=True):
            words = words_of(data)
            own, found = machine.match(words)
            n.append(len(words))
            spans.append(merged(own + [tuple(x) for x in had[0]]) if had else merged(own))
            items.append(sorted(found | set(had[1])) if had else sorted(found))
        made = [pa.array(n, pa.int64()), pa.array(spans, pa.list_(pa.list_(pa.int32()))), pa.array(items, pa.list_(pa.string()))]
        yield pa.RecordBatch.from_arrays([part.column(c) for c in carried] + made, names=names)


def find_hits(df: DataFrame, benchmark: DataFrame, *, text: str = "text", carry: tuple[str, ...] = ("doc_id",), window: int = WINDOW, max_item_words: int = MAX_ITEM_WORDS, prefix: str = "") -> DataFrame:
    """The carried columns with n_words, the hit word ranges and the items hit of each row's whole text."""
    kinds = {f.name: f.dataType.simpleString() for f in df.schema}
    held = list(dict.fromkeys([*carry, text]))
    hits = ", ".join(f"`{prefix}{x.split()[0]}` {x.split()[1]}" for x in _HITS.split(", "))
    out = df.select(*held)
    machines = automata(benchmark, window, max_item_words)
    for k, machine in enumerate(machines):
        keep = list(carry) if k == len(machines) - 1 else held
        schema = ", ".join([f"`{c}` {kinds[c]}" for c in keep] + [hits])
        out = out.mapInArrow(lambda it, m=machine, keep=keep, first=not k: _streamed(it, m, text, keep, prefix, first), schema)
    return out


def hit_words(spans) -> F.Column:
    return F.aggregate(spans, F.lit(0).cast("long"), lambda s, x: s + (x[1] - x[0]))


def contaminated(n_hit, n_words, coverage: int = COVERAGE):
    return (n_hit > 0) & (coverage * n_hit >= n_words)


def decontaminate(df: DataFrame, benchmark: DataFrame, *, text: str = "text", window: int = WINDOW, coverage: int = COVERAGE, max_span: int | None = None, max_item_words: int = MAX_ITEM_WORDS) -> DataFrame:
    """``df`` without its contaminated rows: those whose hits reach the coverage limit or, if ``max_span`` is given,
    that have a hit run longer than so many words. Columns stay as they are."""
    prefix = "hit_"
    while any(c.lower().startswith(prefix) for c in df.columns):
        prefix = "_" + prefix
    found = find_hits(df, benchmark, text=text, carry=tuple(df.columns), window=window, max_item_words=max_item_words, prefix=prefix)
    spans = F.col(prefix + "spans")
    bad = contaminated(hit_words(spans), F.col(prefix + "n_words"), coverage)
    if max_span is not None:
        bad = bad | F.exists(spans, lambda x: x[1] - x[0] > max_span)
    return found.filter(~bad).select(*df.columns)


def remove_spans(df: DataFrame, benchmark: DataFrame, *, text: str = "text", window: int = WINDOW, max_item_words: int = MAX_ITEM_WORDS) -> DataFrame:
    """``df`` with every hit word range longer than or equal to the window cut out of its text, words and what parts them alike."""
    prefix = "hit_"
    while any(c.lower().startswith(prefix) for c in df.columns):
        prefix = "_" + prefix
    found = find_hits(df, benchmark, text=text, carry=tuple(df.columns), window=window, max_item_words=max_item_words, prefix=prefix)
    kinds, columns = {f.name: f.dataType.simpleString() for f in df.schema}, list(df.columns)

    def cut_out(batches):
        for part in slices(batches):
            texts = []
            for data, spans in zip(raw(part, text), part.column(prefix + "spans").to_pylist(), strict=True):
                if spans:
                    folded = np.frombuffer(data.translate(_FOLD), dtype=np.uint8) != 0x20
                    edges = np.flatnonzero(np.diff(np.concatenate(([0], folded.view(np.int8), [0]))))
                    starts, ends, kept, at = edges[::2], edges[1::2], [], 0
                    for a, b in spans:
                        kept.append(data[at : starts[a]])
                        at = int(ends[b - 1])
                    data = b"".join([*kept, data[at:]])
                texts.append(data)
            column = pa.array(texts, pa.binary()).cast(pa.string())
            yield pa.RecordBatch.from_arrays([column if c == text else part.column(c) for c in columns], names=columns)

    return found.mapInArrow(cut_out, ", ".join(f"`{c}` {kinds[c]}" for c in columns))


def _digest(items) -> F.Column:
    return F.sha2(F.concat_ws(",", items), 256)


def judge_documents(documents: DataFrame, benchmark: DataFrame) -> DataFrame:
    """One row per document: its words, the hit ones, the items with occurring windows, and the verdict."""
    found = find_hits(documents, benchmark).withColumn("n_hit", hit_words(F.col("spans")))
    return found.select(
        "doc_id", "n_words", "n_hit", F.size("items").cast("long").alias("n_items"), _digest(F.col("items")).alias("items_sha256"),
        contaminated(F.col("n_hit"), F.col("n_words")).alias("contaminated"),
    )


def sha256_of(items: list[str]) -> str:
    return hashlib.sha256(",".join(sorted(items)).encode()).hexdigest()


#: The contract's figures in DuckDB: windows of each length as strings, matched by equality.
ORACLE = r"""
with d as (select doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+') w from documents),
b as (select cast(item_id as varchar) item_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+') w from benchmark),
win as (select item_id, least(13, len(w)) m, unnest(list_transform(range(1, greatest(len(w) - 12, 1) + 1), lambda i: array_to_string(w[i:i + least(13, len(w)) - 1], ' '))) g from b where len(w) > 0),
ms as (select distinct m from win),
pos as (select doc_id, m, unnest(range(1, len(w) - m + 2)) i, w from d, ms where len(w) >= m),
hit as (select p.doc_id, p.m, p.i, x.item_id from (select doc_id, m, i, array_to_string(w[i:i + m - 1], ' ') g from pos) p join win x on p.m = x.m and p.g = x.g),
words as (select doc_id, count(distinct j) n from (select doc_id, unnest(range(i, i + m)) j from (select distinct doc_id, m, i from hit)) group by doc_id),
its as (select doc_id, count(distinct item_id) n, array_to_string(list_sort(list(distinct item_id)), ',') s from hit group by doc_id)
select d.doc_id, cast(len(d.w) as bigint) n_words, cast(coalesce(words.n, 0) as bigint) n_hit, cast(coalesce(its.n, 0) as bigint) n_items,
  sha256(coalesce(its.s, '')) items_sha256, coalesce(words.n, 0) > 0 and 20 * coalesce(words.n, 0) >= len(d.w) contaminated
from d left join words using (doc_id) left join its using (doc_id)
"""
