"""A quality classifier by co-training: a content view and a metadata view teach each other.

The content view sees words and word shapes; the metadata view sees language, source, length and layout. Both are logistic
models. In each round either view labels the unlabelled documents that it is surest of, and the other view learns from them too. Afterwards each
view is calibrated on labelled rows that neither has learned from, and the calibrated log odds are combined by weights fitted there.

The models are fitted on a bounded sample: `labelled` rows of the labels and `unlabelled` other documents, both the first by a hash of the id.
Every document is scored, whole.

Defined cases: null or empty text has no words and is judged by the metadata; null language or source is a value of its own; a null length is counted from the text;
repeated rows and null ids are scored like others; without labels of both kinds every document is kept with the share of good labels (or 1);
an empty table gives an empty result; further columns are ignored.
"""

from __future__ import annotations

import math
import re
import zlib
from collections.abc import Iterator
from dataclasses import dataclass, field
from operator import eq

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import sliced, text_of, through_arrow
from .pieces import Memory

SCORES = "doc_id bigint, p_content double, p_metadata double, p_quality double, kept boolean"
WIDTH = 1 << 17
#: Three further inputs of the content view: share of words equal to the one before, share of distinct words, and one.
REPEATS, DISTINCT, ONE = WIDTH, WIDTH + 1, WIDTH + 2
META = 1 << 10
_UPPER = bytes(range(65, 91))
_LETTERS = bytes([*range(65, 91), *range(97, 123), *range(128, 256), 32, 10])


def _bucket(text: str, width: int) -> int:
    return zlib.crc32(text.encode("utf-8", "replace")) % width


def shape(word: str) -> str:
    """Letters as a or A, digits as 0, other characters as they are, runs as one."""
    kinds = re.sub(r"[^\W\d_]", lambda m: "A" if m[0].isupper() else "a", word[:40])
    return re.sub(r"(.)\1+", r"\1", re.sub(r"\d", "0", kinds))


def word_inputs(word: str) -> tuple[int, int]:
    return _bucket(word.lower(), WIDTH), _bucket("\x00" + shape(word), WIDTH)


def content_counts(text: str) -> tuple[np.ndarray, np.ndarray]:
    """Inputs and values of a text in the content view; words count by their share."""
    words = text.split()
    n = max(len(words), 1)
    found, times = np.unique(np.array([i for w in words for i in word_inputs(w)], dtype=np.int32), return_counts=True)
    extra = [sum(map(eq, words, words[1:])) / n, len(set(words)) / n, 1.0]
    return np.append(found, [REPEATS, DISTINCT, ONE]).astype(np.int32), np.append(times / n, extra)


def metadata_numbers(text: str, n_chars: int | None) -> list[float]:
    """Length and layout, each on a scale where bins make sense."""
    data = text.encode("utf-8", "replace")
    size = len(data) + 1
    lines = text.count("\n") + 1
    return [
        math.log1p(max(len(text) if n_chars is None else n_chars, 0)),
        math.log(lines),
        math.log(size / lines),
        (len(data) - len(data.translate(None, _UPPER))) / size,
        len(data.translate(None, _LETTERS)) / size,
        data.count(b" ") / size,
    ]


def _sigmoid(x: np.ndarray) -> np.ndarray:
    return 1 / (1 + np.exp(-np.clip(x, -30, 30)))


class Sparse:
    """Rows of (inputs, values)."""

    def __init__(self, rows: list[tuple[np.ndarray, np.ndarray]]) -> None:
        self.n = len(rows)
        self.row = np.repeat(np.arange(self.n), [len(i) for i, _ in rows]) if rows else np.zeros(0, dtype=np.int64)
        self.at = np.concatenate([i for i, _ in rows]) if rows else np.zeros(0, dtype=np.int64)
        self.value = np.concatenate([v for _, v in rows]) if rows else np.zeros(0)

    def dot(self, w: np.ndarray) -> np.ndarray:
        return np.bincount(self.row, weights=w[self.at] * self.value, minlength=self.n)

    def fit(self, y: np.ndarray, weight: np.ndarray, width: int, steps: int = 80, decay: float = 1e-4) -> np.ndarray:
        """Weighted logistic regression by Adam over all rows; rows of weight 0 only take part in scoring."""
        w, m, v = np.zeros(width), np.zeros(width), np.zeros(width)
        share = weight / max(weight.sum(), 1e-9)
        for t in range(1, steps + 1):
            error = (_sigmoid(self.dot(w)) - y) * share
            g = np.bincount(self.at, weights=self.value * error[self.row], minlength=width) + decay * w / len(y)
            m, v = 0.9 * m + 0.1 * g, 0.999 * v + 0.001 * g * g
            w -= 0.3 * (m / (1 - 0.9**t)) / (np.sqrt(v / (1 - 0.999**t)) + 1e-9)
        return w


@dataclass
class Model:
    """What scoring needs; a few megabytes whatever the input."""

    content: np.ndarray | None = None
    metadata: np.ndarray | None = None
    bins: list[np.ndarray] = field(default_factory=list)
    scale: tuple[float, float, float] = (1.0, 1.0, 0.0)
    prior: float = 1.0
    threshold: float = 0.3  # a document goes only if it is more likely bad than that leaves open: clean ones are to stay

    def metadata_inputs(self, lang: str | None, source: str | None, numbers: list[float]) -> list[int]:
        """One input per attribute: hashed names, and numbers by their bin."""
        out = [_bucket(f"lang\x00{lang}", META), _bucket(f"source\x00{source}", META)]
        return out + [_bucket(f"{k}\x00{int(np.searchsorted(b, x))}", META) for k, (b, x) in enumerate(zip(self.bins, numbers, strict=True))]


def _platt(score: np.ndarray, y: np.ndarray, prior: float, firm: float) -> tuple[np.ndarray, float]:
    """Weights and offset of a logistic model of a few scores, drawn to a prior weight: Newton steps, halved until the penalised loss falls."""
    x = np.column_stack([score, np.ones(len(y))])
    start = np.append(np.full(score.shape[1], prior), 0.0)
    loss = lambda w: np.logaddexp(0, -(2 * y - 1) * (x @ w)).sum() + firm / 2 * ((w - start) ** 2).sum()
    w = start.copy()
    for _ in range(100):
        p = _sigmoid(x @ w)
        h = (x * (p * (1 - p))[:, None]).T @ x + firm * np.eye(x.shape[1])
        step = np.linalg.solve(h, x.T @ (p - y) + firm * (w - start))
        size = 1.0
        while size > 1e-6 and loss(w - size * step) > loss(w):
            size /= 2
        w = w - size * step
        if np.abs(size * step).max() < 1e-8:
            break
    return w[:-1], float(w[-1])


def train(rows: list[tuple], rounds: int = 4, per_round: int = 200, threshold: float = 0.3) -> Model:
    """Co-training over rows of (quality or None, inputs, values, lang, source, numbers). Of the labelled rows every fourth is left for calibration."""
    y = np.array([np.nan if r[0] is None else float(r[0]) for r in rows])
    known = np.flatnonzero(~np.isnan(y))
    model = Model(prior=float(y[known].mean()) if len(known) else 1.0, threshold=threshold)
    if len(known) < 8 or len(set(y[known])) < 2:
        return model
    held = known[::4]
    learn = np.setdiff1d(known, held)
    numbers = np.array([r[5] for r in rows])
    model.bins = [np.unique(np.quantile(numbers[:, k], np.linspace(0.05, 0.95, 19))) for k in range(numbers.shape[1])]
    views = [
        (Sparse([(r[1], r[2]) for r in rows]), WIDTH + 3),
        (Sparse([(np.array(model.metadata_inputs(r[3], r[4], r[5])), np.ones(2 + numbers.shape[1])) for r in rows]), META),
    ]
    labels = [np.nan_to_num(y), np.nan_to_num(y)]
    weights = [np.zeros(len(rows)), np.zeros(len(rows))]
    for w in weights:
        w[learn] = 1
    pool = np.isnan(y)
    bad = 1 - y[learn].mean()
    fitted = [v.fit(labels[k], weights[k], width) for k, (v, width) in enumerate(views)]
    for _ in range(rounds):
        for k, (view, _) in enumerate(views):
            other = 1 - k
            p = _sigmoid(view.dot(fitted[k]))
            free = np.flatnonzero(pool & (weights[other] == 0))
            if not len(free):
                continue
            order = free[np.argsort(p[free], kind="stable")]
            few = order[: max(1, round(per_round * bad))]
            many = order[::-1][: max(1, round(per_round * (1 - bad)))]
            for chosen, value in ((few[p[few] < 0.1], 0.0), (many[p[many] > 0.9], 1.0)):
                labels[other][chosen], weights[other][chosen] = value, 0.5
        fitted = [v.fit(labels[k], weights[k], width) for k, (v, width) in enumerate(views)]
    model.content, model.metadata = fitted
    scores = np.column_stack([view.dot(w) for (view, _), w in zip(views, fitted, strict=True)])
    odds = []
    for k in (0, 1):
        slope, offset = _platt(scores[held][:, [k]], y[held], 0.0, 1e-2)
        odds.append(scores[:, k] * slope[0] + offset)
        model.scale = (*model.scale, float(slope[0]), offset) if k else (float(slope[0]), offset)
    slopes, offset = _platt(np.column_stack(odds)[held], y[held], 0.5, 1.0)
    model.scale = (*model.scale, float(slopes[0]), float(slopes[1]), offset)
    return model


def fit(docs: DataFrame, labels: DataFrame, labelled: int = 4000, unlabelled: int = 2000, seed: int = 7, threshold: float = 0.3) -> Model:
    """Fit on the bounded sample. Its ids are the only rows broadcast, and what comes to the driver are a few kilobytes a document."""
    order = F.xxhash64("doc_id", F.lit(seed))
    marks = labels.select(F.col("doc_id").cast("bigint"), F.col("quality").cast("int")).where("doc_id IS NOT NULL AND quality IN (0, 1)")
    chosen = marks.groupBy("doc_id").agg(F.min("quality").alias("quality")).orderBy(order, "doc_id").limit(labelled)
    others = docs.select(F.col("doc_id").cast("bigint")).where("doc_id IS NOT NULL").orderBy(F.xxhash64("doc_id", F.lit(seed + 1)), "doc_id").limit(unlabelled)
    sample = chosen.union(others.select("doc_id", F.lit(None).cast("int"))).groupBy("doc_id").agg(F.max("quality").alias("quality"))
    rows = docs.select(F.col("doc_id").cast("bigint"), text_of().alias("text"), F.col("lang").cast("string"), F.col("source").cast("string"), F.col("n_chars").cast("bigint")).join(F.broadcast(sample), "doc_id")

    def kernel(batches: Iterator[pa.RecordBatch]) -> Iterator[dict]:
        for batch in batches:
            _, texts, langs, sources, sizes, marks = (c.to_pylist() for c in batch.columns)
            counted = [content_counts(t) for t in texts]
            yield {
                "doc_id": batch.column(0), "quality": marks, "inputs": [i.tobytes() for i, _ in counted], "shares": [v.astype(np.float32).tobytes() for _, v in counted],
                "lang": langs, "source": sources, "numbers": [metadata_numbers(t, n) for t, n in zip(texts, sizes, strict=True)],
            }

    found = through_arrow(rows.select("doc_id", "text", "lang", "source", "n_chars", "quality"), kernel, "doc_id bigint, quality int, inputs binary, shares binary, lang string, source string, numbers array<double>")
    rows = sorted(found.collect(), key=lambda r: (r.doc_id, r.inputs))
    return train([(r.quality, np.frombuffer(r.inputs, dtype=np.int32), np.frombuffer(r.shares, dtype=np.float32).astype(float), r.lang, r.source, r.numbers) for r in rows], threshold=threshold)


class Scorer:
    """Probabilities of good quality of rows (text, lang, source, n_chars): by content, by metadata, by both."""

    def __init__(self, model: Model) -> None:
        self.model = model
        if model.content is not None:
            w = self.weights = model.content.tolist()

            def weight(word: str) -> float:
                a, b = word_inputs(word)
                return w[a] + w[b]

            self.memory = Memory(weight, 400_000)

    def __call__(self, texts: list, langs: list, sources: list, sizes: list) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        model = self.model
        if model.content is None:
            same = np.full(len(texts), model.prior)
            return same, same, np.maximum(same, model.threshold)
        a1, b1, a2, b2, c1, c2, c0 = model.scale
        w, get = self.weights, self.memory.__getitem__
        content, metadata = [], []
        for text, lang, source, size in zip(texts, langs, sources, sizes, strict=True):
            words = text.split()
            n = max(len(words), 1)
            content.append((sum(map(get, words)) + w[REPEATS] * sum(map(eq, words, words[1:])) + w[DISTINCT] * len(set(words))) / n + w[ONE])
            metadata.append(model.metadata[model.metadata_inputs(lang, source, metadata_numbers(text, size))].sum())
        first, second = a1 * np.array(content) + b1, a2 * np.array(metadata) + b2
        return _sigmoid(first), _sigmoid(second), _sigmoid(c1 * first + c2 * second + c0)


def score(docs: DataFrame, model: Model) -> DataFrame:
    """doc_id, the probability of good quality by content, by metadata and by both, and kept."""

    def kernel(batches: Iterator[pa.RecordBatch]) -> Iterator[dict]:
        scorer = Scorer(model)
        for batch in batches:
            first, second, both = scorer(*(c.to_pylist() for c in batch.columns[1:]))
            yield {"doc_id": batch.column(0), "p_content": first, "p_metadata": second, "p_quality": both, "kept": both >= model.threshold}

    rows = docs.select(F.col("doc_id").cast("bigint"), text_of().alias("text"), F.col("lang").cast("string"), F.col("source").cast("string"), F.col("n_chars").cast("bigint"))
    return through_arrow(rows, kernel, SCORES)


def keep_good(docs: DataFrame, model: Model) -> DataFrame:
    """The rows of the documents that the model keeps, with all their columns, in one pass."""
    names = docs.columns
    at = [names.index(c) for c in ("text", "lang", "source", "n_chars")]

    def kernel(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        scorer = Scorer(model)
        for batch in sliced(batches):
            texts, langs, sources, sizes = (batch.column(i).to_pylist() for i in at)
            good = scorer([t or "" for t in texts], langs, sources, sizes)[2] >= model.threshold
            yield batch.filter(pa.array(good))

    return docs.mapInArrow(kernel, docs.schema)


def classify(docs: DataFrame, labels: DataFrame, **options: object) -> DataFrame:
    """Fit on the bounded sample and score every document."""
    return score(docs, fit(docs, labels, **options))
