"""Quality rules by zstandard compression bands.

A document's compressed share (compressed bytes / bytes) is taken for the whole text and for fixed chunks. Repetitive
text falls under the lower limit of its length, encoded or random text exceeds the upper one; short texts have wider
bands because a frame's fixed cost and the cold dictionary weigh more there.

Cases: null and empty texts have no words, so the word rule rejects them; very long texts are cut into chunks of
``CHUNK`` bytes, never shortened; other columns pass through ``keep_good`` untouched, an empty table stays empty.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import zstandard
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from jobdag.llm.common import BLANKS, name_not_in, raw, slices

#: (from this many bytes on, least share, greatest share); texts under the first length have no band. The greatest shares
#: come from the 240,152 documents of check_l and sf0.1 that pass the word rule: over nearly all of a length's ordinary
#: text (its 99.9% quantile at least) and, where the two do not overlap, under random text of that length. Base64 is out
#: from 128 bytes on, random letters from 1024, hex words from 3072; shorter ones share their ratio with ordinary text.
BANDS = (
    (64, 0.00, 1.05), (96, 0.00, 1), (128, 0.16, 0.958), (160, 0.16, 0.948), (192, 0.16, 0.9), (224, 0.16, 0.88),
    (256, 0.20, 0.85), (320, 0.20, 0.83), (384, 0.20, 0.8), (448, 0.20, 0.77), (512, 0.22, 0.735), (576, 0.22, 0.72),
    (640, 0.22, 0.71), (704, 0.22, 0.695), (768, 0.22, 0.69), (896, 0.22, 0.65), (1024, 0.22, 0.612), (1152, 0.22, 0.608),
    (1280, 0.22, 0.602), (1536, 0.22, 0.59), (1792, 0.22, 0.575), (2048, 0.24, 0.57), (2560, 0.24, 0.55), (3072, 0.24, 0.522),
    (4096, 0.24, 0.52), (6144, 0.24, 0.512), (8192, 0.24, 0.5), (12288, 0.24, 0.49), (16384, 0.22, 0.478),
)
CHUNK = 2048
#: A document goes when chunks outside their band hold more than this share of its bytes.
BAD_CHUNK_SHARE = 0.5
LEVEL = 3
SYMBOLS = b"#*$%&|<>"
WINDOW = 8
MIN_WORDS = 20

SCHEMA = (
    "n_bytes long, n_words long, word_chars long, n_symbols long, n_dup_lines long, n_repeat_words long, base_failed boolean, "
    "whole_ratio double, n_chunks long, n_bad_chunks long, bad_chunk_share double, verdict string, kept boolean"
)
_TYPES = {"long": pa.int64(), "double": pa.float64(), "boolean": pa.bool_(), "string": pa.string()}


def in_band(n_bytes: int, ratio: float, bands=BANDS) -> int:
    """-1 under the band of this length, 1 over it, else 0."""
    low, high = 0.0, float("inf")
    for start, least, greatest in bands:
        if n_bytes >= start:
            low, high = least, greatest
    return -1 if ratio < low else 1 if ratio > high else 0


_ODD = np.array([(0x9E3779B97F4A7C15 * (2 * i + 1) ** 3) & 0xFFFFFFFFFFFFFFFF for i in range(WINDOW)], dtype=np.uint64) | np.uint64(1)


def repeated_words(words: list[bytes]) -> int:
    """Words inside 8-word windows that occur twice or more, first occurrences included."""
    n = len(words) - WINDOW + 1
    if n < 2 or len(set(words)) == len(words):
        return 0
    ids = np.fromiter(map(hash, words), dtype=np.int64, count=len(words)).view(np.uint64)
    keys = np.zeros(n, dtype=np.uint64)
    for i in range(WINDOW):
        keys += (ids[i : i + n] ^ (ids[i : i + n] >> np.uint64(29))) * _ODD[i]
    order = np.argsort(keys, kind="stable")
    same = keys[order[1:]] == keys[order[:-1]]
    if not same.any():
        return 0
    twice = np.zeros(n + 1, dtype=bool)
    twice[order[1:][same]] = True
    twice[order[:-1][same]] = True
    edges = np.zeros(len(words) + 1, dtype=np.int64)
    np.add.at(edges, np.flatnonzero(twice), 1)
    np.add.at(edges, np.flatnonzero(twice) + WINDOW, -1)
    return int((np.cumsum(edges[:-1]) > 0).sum())


def measure(data: bytes, packer: zstandard.ZstdCompressor) -> tuple:
    words = data.split()
    lines = [x for x in data.split(b"\n") if x.strip()]
    n = len(words)
    repeated = repeated_words(words)
    base_failed = n < MIN_WORDS or 100 * repeated > 30 * n
    whole = len(packer.compress(data)) / len(data) if data else None
    chunks = bad = bad_bytes = 0
    for at in range(0, len(data), CHUNK):
        part = data[at : at + CHUNK]
        chunks += 1
        if in_band(len(part), len(packer.compress(part)) / len(part)):
            bad, bad_bytes = bad + 1, bad_bytes + len(part)
    share = bad_bytes / len(data) if data else 0.0
    side = in_band(len(data), whole) if data else 0
    verdict = "words" if base_failed else "repetitive" if side < 0 else "incompressible" if side > 0 else "chunks" if share > BAD_CHUNK_SHARE else "kept"
    return (
        len(data), n, len(data.translate(None, BLANKS).decode("utf-8", "replace")), len(data) - len(data.translate(None, SYMBOLS)), len(lines) - len(set(lines)), repeated,
        base_failed, whole, chunks, bad, share, verdict, verdict == "kept",
    )


def _measured(batches: Iterator[pa.RecordBatch], text: str, fields: list[tuple[str, pa.DataType]], carried: list[str]) -> Iterator[pa.RecordBatch]:
    packer = zstandard.ZstdCompressor(level=LEVEL)
    for part in slices(batches):
        rows = [measure(x or b"", packer) for x in raw(part, text)]
        made = [pa.array(column, type=kind) for column, (_, kind) in zip(zip(*rows, strict=True), fields, strict=True)]
        yield pa.RecordBatch.from_arrays([part.column(c) for c in carried] + made, names=carried + [f for f, _ in fields])


def measure_quality(df: DataFrame, *, text: str = "text", carry: tuple[str, ...] = ("doc_id",), prefix: str = "") -> DataFrame:
    """The carried columns and every measure of each row's whole text, in one Arrow pass without a shuffle."""
    named = [tuple(x.split()) for x in SCHEMA.split(", ")]
    fields = [(prefix + name, _TYPES[kind]) for name, kind in named]
    kinds = {f.name: f.dataType.simpleString() for f in df.schema}
    schema = ", ".join([f"`{c}` {kinds[c]}" for c in carry] + [f"`{prefix}{name}` {kind}" for name, kind in named])
    carried = list(carry)
    return df.select(*dict.fromkeys([*carried, text])).mapInArrow(lambda it: _measured(it, text, fields, carried), schema)


def keep_good(df: DataFrame, *, text: str = "text") -> DataFrame:
    """The rows that pass, with the columns they came with."""
    prefix = name_not_in(df.columns, "quality_")
    while any(c.lower().startswith(prefix.lower()) for c in df.columns):
        prefix = "_" + prefix
    judged = measure_quality(df, text=text, carry=tuple(df.columns), prefix=prefix)
    return judged.filter(F.col(f"{prefix}kept")).select(*df.columns)


def judge_documents(documents: DataFrame) -> DataFrame:
    return measure_quality(documents)
