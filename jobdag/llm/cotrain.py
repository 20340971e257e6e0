"""Quality classifier by co-training: what a text says and how it is written, against what is known from outside it.

View one, content, sees which words and word stems occur (case folded, presence only) and the text's own figures: the
shares of character classes, its lines, distinct words and ends of sentences. View two, metadata, sees the row's other
columns: source, language and the length it states (n_chars). A document is good if its label says quality and not
toxic. Each view is a logistic regression. Over rounds, each labels the unlabelled documents it is surest about (as many
of each class as keeps the labelled mix, equal ones once) for the other one's training set. At last both are calibrated on
labelled rows that neither saw, and a further regression over the two calibrated log odds gives every document's score.

Fitting uses at most ``max_labelled`` labelled documents (of lowest seeded hash, among those that exist); content features
are the ``n_words`` words of greatest chi-square in them. Pseudo-labels are sought among all other documents: their
features are written once, as places of the chosen words, and each round ranks them all; only the chosen reach the driver.

Cases: null text reads as empty; a null source, language or length is a value of its own; labels of absent documents,
and rows with a null label or doc_id, are ignored; of rows with one doc_id the one of least checksum is the labelled
one; with fewer than ``LEAST_LABELLED`` labelled documents or one class only there is nothing to fit, and every document
gets the base rate (0.5 without labels); an empty table stays empty; a carried column named like a result raises an error.
"""

from __future__ import annotations

import pickle
from collections import Counter
from collections.abc import Iterator, Sequence
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
import pyarrow.compute
import xxhash
from pyspark import cloudpickle
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from jobdag.llm.common import raw, shared_path, slices

MAX_LABELLED = 8000
#: A word, source or language in fewer fitting rows has no indicator of its own.
LEAST_ROWS = 4
LEAST_LABELLED = 20
N_WORDS = 1024
ROUNDS = 4
#: The log odds from which a view is sure enough to label a document.
SURE = 2.5
#: The score from which a document is kept: the strictest of these that keeps this share of the good calibration rows.
THRESHOLDS = (0.5, 0.55, 0.6, 0.65, 0.7, 0.75, 0.8)
KEEP_GOOD = 0.985

#: Character classes of ASCII bytes: upper case, lower case, digits, sentence marks, other marks; the rest is not ASCII.
_CLASSES = (bytes(range(65, 91)), bytes(range(97, 123)), b"0123456789", b".,;:!?'\"()-", b"#*$%&|<>{}[]=+~^_\\/@`")
N_SHAPE = 15
#: Lengths of the word stems that are features.
STEMS = (5, 6, 7)


def shape(data: bytes, words: list[bytes]) -> list[float]:
    n = max(1, len(data))
    shares = [(len(data) - len(data.translate(None, c))) / n for c in _CLASSES]
    lines = data.split(b"\n")
    distinct = len(set(words))
    ends = sum(w[-1:] in b".!?" for w in words) if words else 0
    return [
        np.log1p(len(data)), np.log1p(len(words)), *[float(np.sqrt(x)) for x in shares], 1 - sum(shares),
        len(data) / max(1, len(words)) / 10, distinct / max(1, len(words)), len(set(lines)) / max(1, len(lines)), np.log1p(len(data) / max(1, len(lines))),
        ends / max(1, len(words)), float(not words), data.count(b"!!") / max(1, len(words)),
    ]


def content(text: str) -> list[str]:
    """The content features that hold: each distinct word, and each word stem (the 5, 6 or 7 first letters of a longer word)
    with how many distinct words share it, up to three."""
    words = {w.strip(".,;:!?'\"()#*$%&|<>") for w in text.lower().split()}
    words.discard("")
    stems: dict[str, int] = {}
    for w in words:
        for n in STEMS:
            if len(w) > n:
                stems[w[:n]] = stems.get(w[:n], 0) + 1
    out = list(words)
    for stem, n in stems.items():
        out.append(stem + "\t1")
        if n > 1:
            out.append(stem + "\t2")
            if n > 2:
                out.append(stem + "\t3")
    return out


def _code(feature: str) -> int:
    return xxhash.xxh32_intdigest(feature)


def _lengths(column) -> list[float]:
    """The logarithm of the stated lengths; -1 for none."""
    return [-1.0 if n is None else float(np.log1p(max(0, n))) for n in column.to_pylist()]


def _features(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for part in slices(batches):
        held, shapes = [], []
        for data in raw(part, "text"):
            data = data or b""
            found = content(data.decode("utf-8", "replace"))
            held.append(np.unique(np.fromiter(map(_code, found), dtype=np.uint32, count=len(found))).tobytes())
            shapes.append(shape(data, data.split()))
        made = [pa.array(held, pa.binary()), pa.array(shapes, pa.list_(pa.float64())), pa.array(_lengths(part.column("n_chars")))]
        yield pa.RecordBatch.from_arrays([part.column(c) for c in ("source", "lang", "good")] + made, names=["source", "lang", "good", "words", "shape", "stated"])


def _outside(documents: DataFrame) -> list:
    """The metadata columns, null where the table lacks one."""
    has = {c.lower() for c in documents.columns}
    return [(F.col(c).cast(k) if c in has else F.lit(None).cast(k)).alias(c) for c, k in (("source", "string"), ("lang", "string"), ("n_chars", "long"))]


def _known(labels: DataFrame) -> DataFrame:
    known = labels.filter(F.col("quality").isNotNull() & F.col("toxic").isNotNull() & F.col("doc_id").isNotNull())
    return known.groupBy("doc_id").agg(((F.min("quality") == 1) & (F.max("toxic") == 0)).cast("int").alias("good"))


def _sample(documents: DataFrame, labels: DataFrame, max_labelled: int, seed: int):
    """Features of the labelled sample, on the driver: (source, lang, good, word hashes, shape, stated length)."""
    rank = F.xxhash64("doc_id", F.lit(seed))
    rows = documents.select("doc_id", "text", *_outside(documents))
    checksum = F.xxhash64("text", "source", "lang", "n_chars")
    there = rows.filter(F.col("doc_id").isNotNull()).groupBy("doc_id").agg(F.min(checksum).alias("least"))
    chosen = there.join(_known(labels), "doc_id").orderBy(rank, "doc_id").limit(max_labelled)
    # At most max_labelled ids: small enough to broadcast, so the texts stay where they are.
    wanted = rows.withColumn("least", checksum).join(F.broadcast(chosen), ["doc_id", "least"]).dropDuplicates(["doc_id"])
    return wanted.select("source", "lang", "n_chars", "good", "text").mapInArrow(_features, "source string, lang string, good int, words binary, shape array<double>, stated double").toArrow()


def _compact(documents: DataFrame, labels: DataFrame, words: dict[int, int]) -> DataFrame:
    """Every row's features, written: doc_id, metadata, places of the chosen words, shape, whether it has a label."""
    spark = documents.sparkSession
    sent = spark.sparkContext.broadcast(words)

    def made(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        place: dict[str, int] = {}
        known = sent.value
        for part in slices(batches):
            held, shapes = [], []
            for data in raw(part, "text"):
                data = data or b""
                own = []
                for f in content(data.decode("utf-8", "replace")):
                    if (at := place.get(f)) is None:
                        at = place[f] = known.get(_code(f), -1)
                    if at >= 0:
                        own.append(at)
                if len(place) > 300_000:
                    place.clear()
                held.append(np.unique(np.array(own, dtype=np.uint16)).tobytes())
                shapes.append(np.array(shape(data, data.split()), dtype=np.float32).tobytes())
            out = [part.column(c) for c in ("doc_id", "source", "lang")] + [pa.array(_lengths(part.column("n_chars")), pa.float32()), pa.array(held, pa.binary()), pa.array(shapes, pa.binary())]
            yield pa.RecordBatch.from_arrays(out, names=["doc_id", "source", "lang", "stated", "words", "shape"])

    kind = documents.schema["doc_id"].dataType.simpleString()
    rows = documents.select("doc_id", "text", *_outside(documents)).mapInArrow(made, f"doc_id {kind}, source string, lang string, stated float, words binary, shape binary")
    path = shared_path(spark, "cotrain-features")
    rows.join(_known(labels).select("doc_id", F.lit(True).alias("labelled")), "doc_id", "left").write.parquet(path)
    return spark.read.parquet(path)


def _fit(x: np.ndarray, y: np.ndarray, l2: float, weight: np.ndarray | None = None, steps: int = 60) -> np.ndarray:
    """Logistic regression by accelerated gradient descent; the last column of x is the intercept and not penalised."""
    w = np.ones(len(y)) if weight is None else weight
    w = w / w.sum()
    scale = (w[:, None] * x.astype(np.float64) ** 2).sum(0) if x.shape[1] < 64 else None
    x64 = x if x.dtype == np.float64 else x.astype(np.float32)
    penalty = np.full(x.shape[1], l2)
    penalty[-1] = 0
    bound = 0.25 * float((w * (x64.astype(np.float32) ** 2).sum(1)).sum()) + l2 if scale is None else 0.25 * float(scale.sum()) + l2
    beta = look = np.zeros(x.shape[1])
    t = 1.0
    for _ in range(steps):
        p = 1 / (1 + np.exp(-np.clip(x64 @ look.astype(x64.dtype), -30, 30)))
        grad = (w * (p - y)).astype(x64.dtype) @ x64 + penalty * look
        new = look - grad / bound
        t_new = (1 + np.sqrt(1 + 4 * t * t)) / 2
        look = new + (t - 1) / t_new * (new - beta)
        beta, t = new, t_new
    return beta.astype(np.float64)


def own_kinds(source, lang) -> dict[tuple[str, str | None], int]:
    """The places of the metadata indicators: sources and languages of ``LEAST_ROWS`` fitting rows; the others of a kind share one."""
    found = Counter([("source", s) for s in source] + [("lang", g) for g in lang])
    own = {k if n >= LEAST_ROWS else ("other", k[0]) for k, n in found.items()}
    return {k: i for i, k in enumerate(sorted(own, key=repr))}


@dataclass
class Model:
    """What a worker needs to score a document, and how well it did on rows held out from all fitting."""

    base: float = 0.5
    threshold: float = 0.5
    words: dict[int, int] = field(default_factory=dict)
    kinds: dict[tuple[str, str | None], int] = field(default_factory=dict)
    mean: np.ndarray | None = None
    spread: np.ndarray | None = None
    beta: dict[str, np.ndarray] = field(default_factory=dict)
    platt: tuple = ()
    stack: np.ndarray | None = None
    report: dict = field(default_factory=dict)

    def figures(self, shapes: np.ndarray) -> np.ndarray:
        """The dense part of the content view."""
        z = np.clip((shapes - self.mean) / self.spread, -4, 4)
        return np.hstack([z, z**2 / 4, np.ones((len(shapes), 1))])

    def content(self, places: Sequence[np.ndarray], shapes: np.ndarray) -> np.ndarray:
        """Rows of the content view: an indicator for each chosen word, then the dense part."""
        known = np.zeros((len(places), len(self.words)), dtype=np.float32)
        for i, at in enumerate(places):
            known[i, at] = 1
        return np.hstack([known, self.figures(shapes).astype(np.float32)])

    def content_score(self, places: Sequence[np.ndarray], shapes: np.ndarray) -> np.ndarray:
        """As content(...) @ beta, without the indicators."""
        beta, n = self.beta["a"], len(self.words)
        own = np.repeat(np.arange(len(places)), [len(p) for p in places])
        flat = np.concatenate(places) if len(own) else np.zeros(0, dtype=np.int64)
        return self.figures(shapes) @ beta[n:] + np.bincount(own, weights=beta[:n][flat], minlength=len(places))

    def meta(self, source, lang, stated) -> np.ndarray:
        known = np.zeros((len(source), len(self.kinds)))
        for i, (s, g) in enumerate(zip(source, lang, strict=True)):
            for k in (("source", s), ("lang", g)):
                if (at := self.kinds.get(k, self.kinds.get(("other", k[0])))) is not None:
                    known[i, at] = 0.5
        n = np.asarray(stated, dtype=np.float64)
        length = np.where(n < 0, 0.0, (n - 6.0) / 2.0)
        return np.column_stack([length, length**2 / 4, n < 0, known, np.ones(len(source))])

    def views(self, part: pa.RecordBatch) -> tuple[np.ndarray, np.ndarray]:
        """Both views' raw scores of rows of the feature table."""
        places = [np.frombuffer(b, dtype=np.uint16) for b in part.column("words").to_pylist()]
        shapes = np.frombuffer(b"".join(part.column("shape").to_pylist()), dtype=np.float32).reshape(-1, N_SHAPE).astype(np.float64)
        meta = self.meta(part.column("source").to_pylist(), part.column("lang").to_pylist(), part.column("stated").to_numpy(zero_copy_only=False))
        return self.content_score(places, shapes), meta @ self.beta["b"]

    def combine(self, a: np.ndarray, b: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        (a1, a0), (b1, b0) = self.platt
        za, zb = np.clip(a1 * a + a0, -8, 8), np.clip(b1 * b + b0, -8, 8)
        joint = self.stack[0] * za + self.stack[1] * zb + self.stack[2] * np.minimum(za, zb) + self.stack[3]
        sig = lambda z: 1 / (1 + np.exp(-z))
        return sig(za), sig(zb), sig(joint)

    def calibrate(self, a: np.ndarray, b: np.ndarray, y: np.ndarray) -> None:
        platt = []
        for z in (a, b):
            s = max(1e-6, float(z.std()))
            c = _fit(np.stack([z / s, np.ones(len(z))], 1), y, 1e-4, steps=300)
            platt.append((float(c[0] / s), float(c[1])))
        self.platt = tuple(platt)
        za, zb = (np.clip(p[0] * z + p[1], -8, 8) for p, z in zip(platt, (a, b), strict=True))
        self.stack = _fit(np.stack([za, zb, np.minimum(za, zb), np.ones(len(za))], 1), y, 1e-3, steps=500)
        sure = self.combine(a, b)[2][y == 1]
        self.threshold = max([t for t in THRESHOLDS if len(sure) and (sure >= t).mean() >= KEEP_GOOD], default=THRESHOLDS[0])

    def judged(self, a: np.ndarray, b: np.ndarray, y: np.ndarray) -> dict:
        """Measures on rows that no fitting saw."""
        p_a, p_b, p = self.combine(a, b)
        right = lambda q, t=0.5: float(((q >= t) == (y == 1)).mean())
        bad = y == 0
        return {"n_test": len(y), "threshold": self.threshold, "accuracy": right(p, self.threshold), "content_alone": right(p_a), "metadata_alone": right(p_b), "bad_caught": float((p[bad] < self.threshold).mean()), "good_kept": float((p[~bad] >= self.threshold).mean())}


@dataclass
class _Rows:
    """Fitting rows of one view: features, targets."""

    x: np.ndarray
    y: np.ndarray

    def grown(self, x: np.ndarray, y: np.ndarray) -> _Rows:
        return _Rows(np.vstack([self.x, x.astype(self.x.dtype)]), np.concatenate([self.y, y]))


def _surest(features: DataFrame, model: Model, used: set[int], most: int) -> pa.Table:
    """Of all rows without a label, the surest of each view (content 0, metadata 1) and class, ``most`` of each and equal ones once."""
    sent = features.sparkSession.sparkContext.broadcast((cloudpickle.dumps(model), frozenset(used)))
    columns = ["source", "lang", "stated", "words", "shape"]

    def ranked(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        data, before = sent.value
        m: Model = pickle.loads(data)
        best: dict[tuple[int, int], dict[int, tuple]] = {(v, c): {} for v in (0, 1) for c in (0, 1)}
        for part in slices(batches, max_rows=4096):
            scores = m.views(part)
            signs = [xxhash.xxh64_intdigest(repr((s, g, n)).encode() + w + f) - (1 << 63) for s, g, n, w, f in zip(*(part.column(c).to_pylist() for c in columns), strict=True)]
            for (v, c), held in best.items():
                z = scores[v] if c else -scores[v]
                for i in np.flatnonzero(z > SURE).tolist():
                    if signs[i] not in before:
                        held[signs[i]] = (float(z[i]), *(part.column(k)[i].as_py() for k in columns))
                if len(held) > 2 * most:
                    best[v, c] = dict(sorted(held.items(), key=lambda e: (-e[1][0], e[0]))[:most])
        rows = [(v, c, sign, *row) for (v, c), held in best.items() for sign, row in sorted(held.items(), key=lambda e: (-e[1][0], e[0]))[:most]]
        names = ["view", "good", "sign", "z", *columns]
        kinds = (pa.int32(), pa.int32(), pa.int64(), pa.float64(), pa.string(), pa.string(), pa.float32(), pa.binary(), pa.binary())
        yield pa.RecordBatch.from_arrays([pa.array([r[k] for r in rows], t) for k, t in enumerate(kinds)], names=names)

    schema = "view int, good int, sign long, z double, source string, lang string, stated float, words binary, shape binary"
    free = features.filter("labelled is null").select(*columns).mapInArrow(ranked, schema).dropDuplicates(["view", "good", "sign"])
    order = Window.partitionBy("view", "good").orderBy(F.desc("z"), "sign")
    # A partition sends ``most`` rows a view and class at most, and the window keeps as many of each group before it is sorted whole.
    return free.withColumn("at", F.row_number().over(order)).filter(F.col("at") <= most).orderBy("view", "good", "at").toArrow()


def train(documents: DataFrame, labels: DataFrame, *, max_labelled: int = MAX_LABELLED, n_words: int = N_WORDS, rounds: int = ROUNDS, seed: int = 7) -> tuple[Model, DataFrame | None]:
    """The model, and the feature table of all documents (None where there was nothing to fit)."""
    rows = _sample(documents, labels, max_labelled, seed)
    target = np.array(rows.column("good").to_pylist(), dtype=np.int64)
    model = Model()
    if len(target) < LEAST_LABELLED or len(set(target.tolist())) < 2:
        model.base = float(target.mean()) if len(target) else 0.5
        return model, None
    # The order of collected rows is not fixed: fix it by their content.
    held = [np.frombuffer(b, dtype=np.uint32) for b in rows.column("words").to_pylist()]
    order = sorted(range(len(target)), key=lambda i: (xxhash.xxh64_intdigest(held[i].size.to_bytes(8, "big") + held[i].tobytes(), seed), target[i]))
    fold = {name: np.array([i for k, i in enumerate(order) if (k % 5 == 3, k % 5 == 4) == told]) for name, told in (("fit", (False, False)), ("calibrate", (True, False)), ("test", (False, True)))}
    fit = fold["fit"]
    y = target.astype(float)
    model.base = float(y[fit].mean())
    if len(set(target[fit].tolist())) < 2:
        return model, None

    counts: dict[int, list[int]] = {}
    for i in fit.tolist():
        for h in held[i].tolist():
            counts.setdefault(h, [0, 0])[target[i]] += 1
    n1, n0 = int(target[fit].sum()), int((1 - target[fit]).sum())

    def chi(c0: int, c1: int) -> float:
        n, k = n0 + n1, c0 + c1
        return n * (c1 * (n0 - c0) - c0 * (n1 - c1)) ** 2 / (max(1, k * (n - k)) * n1 * n0)

    best = sorted(((-chi(*c), h) for h, c in counts.items() if sum(c) >= LEAST_ROWS))[: min(n_words, 1 << 16)]
    model.words = {h: k for k, (_, h) in enumerate(best)}
    shapes = np.array(rows.column("shape").to_pylist(), dtype=np.float32).astype(np.float64).reshape(len(target), N_SHAPE)
    model.mean, model.spread = shapes[fit].mean(0), shapes[fit].std(0) + 1e-6
    source, lang, stated = (rows.column(c).to_pylist() for c in ("source", "lang", "stated"))
    model.kinds = own_kinds([source[i] for i in fit], [lang[i] for i in fit])
    places = [np.array([k for h in hs.tolist() if (k := model.words.get(h)) is not None], dtype=np.int64) for hs in held]
    a, b = model.content(places, shapes), model.meta(source, lang, stated)

    features = _compact(documents, labels, model.words)
    sets = {"a": _Rows(a[fit], y[fit]), "b": _Rows(b[fit], y[fit])}
    settings = {"a": (2e-5, 1000), "b": (1e-4, 400)}
    most, used, pseudo = max(1, len(fit) // (4 * rounds or 1)), set(), [0, 0]
    quota = {1: round(most * model.base), 0: round(most * (1 - model.base))}
    cal, test = fold["calibrate"], fold["test"]
    for k in range(rounds + 1):
        model.beta = {v: _fit(sets[v].x, sets[v].y, l2, steps=steps) for v, (l2, steps) in settings.items()}
        raw_a, raw_b = a @ model.beta["a"], b @ model.beta["b"]
        if k in (0, rounds):
            model.calibrate(raw_a[cal], raw_b[cal], y[cal])
            told = model.judged(raw_a[test], raw_b[test], target[test])
            model.report = told | {"without_rounds": model.report.get("accuracy", told["accuracy"]), "pseudo": pseudo}
        if k == rounds:
            break
        found = _surest(features, model, used, most)
        for v, other in ((0, "b"), (1, "a")):
            own = found.filter(pa.compute.equal(found.column("view"), v)).to_pylist()
            own = [r for c in (0, 1) for r in [x for x in own if x["good"] == c][: quota[c]]]
            if not own:
                continue
            goal = np.array([float(r["good"]) for r in own])
            if other == "a":
                x = model.content([np.frombuffer(r["words"], dtype=np.uint16) for r in own], np.array([np.frombuffer(r["shape"], dtype=np.float32) for r in own], dtype=np.float64))
            else:
                x = model.meta([r["source"] for r in own], [r["lang"] for r in own], [r["stated"] for r in own])
            sets[other] = sets[other].grown(x, goal)
            used |= {r["sign"] for r in own}
            pseudo["ab".index(other)] += len(own)
    return model, features


_RESULT = "p_text double, p_meta double, score double, kept boolean"


def _scored(batches: Iterator[pa.RecordBatch], sent, carry: list[str]) -> Iterator[pa.RecordBatch]:
    m: Model = pickle.loads(sent.value)
    for part in slices(batches, max_rows=4096):
        p = m.combine(*m.views(part))
        made = [*(pa.array(x) for x in p), pa.array(p[2] >= m.threshold)]
        yield pa.RecordBatch.from_arrays([part.column(c) for c in carry] + made, names=[*carry, "p_text", "p_meta", "score", "kept"])


def score(documents: DataFrame, model: Model, *, carry: tuple[str, ...] = ("doc_id",), threshold: float | None = None) -> DataFrame:
    """Every document with p_text, p_meta, score and kept, from its whole text."""
    if clash := {c.lower() for c in carry} & {"p_text", "p_meta", "score", "kept"}:
        raise ValueError(f"carried columns clash with the result's: {sorted(clash)}")
    spark = documents.sparkSession
    sent = spark.sparkContext.broadcast(cloudpickle.dumps(model))
    kinds = {f.name: f.dataType.simpleString() for f in documents.schema}
    schema = ", ".join([f"`{c}` {kinds[c]}" for c in carry] + [_RESULT])
    held = list(carry)
    view = documents.select(*[F.col(c).alias(f"c{i}") for i, c in enumerate(held)], F.col("text").alias("text"), *_outside(documents))

    def scored(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        m: Model = pickle.loads(sent.value)
        least = m.threshold if threshold is None else threshold
        for part in slices(batches):
            data = [x or b"" for x in raw(part, "text")]
            if m.stack is None:
                p = [np.full(len(data), m.base)] * 3
            else:
                places = [np.array([at for f in set(map(_code, content(t.decode("utf-8", "replace")))) if (at := m.words.get(f)) is not None], dtype=np.int64) for t in data]
                shapes = np.array([shape(t, t.split()) for t in data], dtype=np.float32).astype(np.float64).reshape(len(data), N_SHAPE)
                za = m.content_score(places, shapes)
                zb = m.meta(part.column("source").to_pylist(), part.column("lang").to_pylist(), _lengths(part.column("n_chars"))) @ m.beta["b"]
                p = m.combine(za, zb)
            made = [*(pa.array(x) for x in p), pa.array(p[2] >= least)]
            yield pa.RecordBatch.from_arrays([part.column(i) for i in range(len(held))] + made, names=[*held, "p_text", "p_meta", "score", "kept"])

    return view.mapInArrow(scored, schema)


def judge_documents(documents: DataFrame, labels: DataFrame) -> DataFrame:
    """Every document with p_text, p_meta, score and kept; the features that co-training wrote are scored, not the texts again."""
    model, features = train(documents, labels)
    if features is None:
        return score(documents, model)
    sent = documents.sparkSession.sparkContext.broadcast(cloudpickle.dumps(model))
    kind = documents.schema["doc_id"].dataType.simpleString()
    return features.drop("labelled").mapInArrow(lambda it: _scored(it, sent, ["doc_id"]), f"doc_id {kind}, {_RESULT}")
