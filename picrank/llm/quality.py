"""Quality classifier: random-indexing word vectors pooled per document, under a two-layer network.

Every token has a sparse random index vector that follows from its hash. A token's word vector is the sum of the
index vectors seen beside it in the training sample; a document is the mean of its tokens' word vectors, with the
share of different tokens and the logarithm of their number. Tokens that the sample does not have often enough
count as their shape (lower, Title, UPPER, mixed, number, or the kind of sign), and a token that repeats the one
before it counts as a repeat. A tanh layer and a logistic layer
score it, and a temperature fitted on a part of the sample that the network has not seen calibrates the score.

Bounds of the fit, all parameters: `sample_rows` labelled rows (those with the smallest hash of their id), of which
texts of more than `row_chars` characters are not learnt from; `max_words` word vectors. No text is cut, and scoring
reads every whole text.

Edge cases: null and empty texts have a score like any other (no tokens: the vector of zeros); ids without label, or
with labels other than 0 and 1, are not learnt from; repeated rows each get their score; with no labelled row every
score is 0.5; an empty table gives an empty one; extra columns are ignored.
"""

from __future__ import annotations

import operator
import re
from collections import Counter
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import importable, non_null_text, text_batches, trim_memory

TOKEN = re.compile(r"[^\W\d_]+|\d+|(?:[^\w\s]|_)+|\n")
AGAIN = "<again>"
DIMENSIONS, NONZERO, REACH = 96, 6, 2


def shape(token: str) -> str:
    if token[0].isalpha():
        return "<lower>" if token.islower() else "<UPPER>" if token.isupper() and len(token) > 1 else "<Title>" if token.istitle() else "<mixed>"
    if token[0].isdigit():
        return "<number>"
    return f"<{token[0]}+>" if len(token) > 1 and len(set(token)) == 1 else "<signs>"


def index_vector(token: str) -> np.ndarray:
    rng = np.random.Generator(np.random.PCG64(xxhash.xxh64_intdigest(token, 7)))
    v = np.zeros(DIMENSIONS, np.float32)
    at = rng.permutation(DIMENSIONS)[:NONZERO]
    v[at] = rng.choice([-1.0, 1.0], NONZERO)
    return v


class Places(dict):
    """Token -> row of its word vector; a token without one has its shape's row. Emptied of those at a bound."""

    LIMIT = 100_000

    def __init__(self, rows: dict[str, int]):
        super().__init__(rows)
        self.rows = rows

    def __missing__(self, token: str) -> int:
        if len(self) > self.LIMIT:
            self.clear()
            self.update(self.rows)
        self[token] = at = self.rows.get(shape(token), 0)
        return at

    def of(self, tokens: list[str]) -> np.ndarray:
        """Rows of the tokens in a row; one that repeats the token before it has the row of repeats."""
        at = np.fromiter(map(self.__getitem__, tokens), np.int64, len(tokens))
        again = np.fromiter(map(operator.eq, tokens[1:], tokens), bool, max(0, len(tokens) - 1))
        at[1:][again] = self.rows.get(AGAIN, 0)
        return at


class Model:
    """rows: token -> row; vectors: word vectors; then the standardisation, the two layers and the temperature."""

    def __init__(self, rows: dict[str, int], vectors: np.ndarray):
        self.rows, self.vectors = rows, vectors
        self.layers: tuple | None = None
        self.temperature = 1.0

    def pooled(self, text: str, places: Places) -> np.ndarray:
        tokens = TOKEN.findall(text)
        out = np.zeros(DIMENSIONS + 2, np.float32)
        if tokens:
            at = places.of(tokens)
            count = np.bincount(at, minlength=len(self.vectors))
            some = np.flatnonzero(count)
            out[:DIMENSIONS] = (count[some].astype(np.float32) @ self.vectors[some]) / len(at)
            out[DIMENSIONS] = len(set(tokens)) / len(at)
            out[DIMENSIONS + 1] = np.log1p(len(at))
        return out

    def logits(self, x: np.ndarray) -> np.ndarray:
        if self.layers is None:
            return np.zeros(len(x))
        mean, scale, w1, b1, w2, b2 = self.layers
        return np.tanh((x - mean) / scale @ w1 + b1) @ w2 + b2

    def scores(self, x: np.ndarray) -> np.ndarray:
        return 1 / (1 + np.exp(-np.clip(self.logits(x) / self.temperature, -30, 30)))


def word_vectors(texts: list[str], max_words: int, least: int = 5) -> Model:
    counts: Counter[str] = Counter()
    split = [TOKEN.findall(t) for t in texts]
    for tokens in split:
        counts.update(tokens)
    frequent = [w for w, c in sorted(counts.items(), key=lambda x: (-x[1], x[0]))[:max_words] if c >= least]
    shapes = sorted({shape(w) for w in counts} - set(frequent))
    rows = {w: i for i, w in enumerate(["<none>", AGAIN, *frequent, *shapes])}
    index = np.stack([index_vector(w) for w in rows])
    vectors = np.zeros_like(index)
    places = Places(rows)
    for tokens in split:
        at = places.of(tokens)
        for d in range(1, REACH + 1):
            np.add.at(vectors, at[d:], index[at[:-d]])
            np.add.at(vectors, at[:-d], index[at[d:]])
    size = np.linalg.norm(vectors, axis=1, keepdims=True)
    # what stands beside a token, and the token itself
    return Model(rows, vectors / np.maximum(size, 1e-9) + index / np.sqrt(NONZERO))


def fit(texts: list[str], labels: list[int], max_words: int = 20_000, hidden: int = 24, epochs: int = 150, seed: int = 5) -> Model:
    model = word_vectors(texts, max_words)
    if not texts:
        return model
    places = Places(model.rows)
    x, y = np.stack([model.pooled(t, places) for t in texts]), np.array(labels, np.float64)
    rng = np.random.default_rng(seed)
    order = rng.permutation(len(x))
    held, used = order[: len(x) // 5], order[len(x) // 5 :]
    mean, scale = x[used].mean(axis=0), x[used].std(axis=0) + 1e-4
    w = [rng.normal(0, 1 / np.sqrt(x.shape[1]), (x.shape[1], hidden)), np.zeros(hidden), rng.normal(0, 1 / np.sqrt(hidden), hidden), np.zeros(1)]
    m, v, t = [np.zeros_like(a) for a in w], [np.zeros_like(a) for a in w], 0
    z = (x - mean) / scale
    for _ in range(epochs):
        for lot in np.array_split(rng.permutation(used), max(1, len(used) // 64)):
            a = np.tanh(z[lot] @ w[0] + w[1])
            e = (1 / (1 + np.exp(-np.clip(a @ w[2] + w[3], -30, 30))) - y[lot]) / len(lot)
            back = np.outer(e, w[2]) * (1 - a * a)
            grads = [z[lot].T @ back + 1e-3 * w[0], back.sum(axis=0), a.T @ e + 1e-3 * w[2], np.array([e.sum()])]
            t += 1
            for k, g in enumerate(grads):
                m[k] = 0.9 * m[k] + 0.1 * g
                v[k] = 0.999 * v[k] + 0.001 * g * g
                w[k] = w[k] - 0.003 * (m[k] / (1 - 0.9**t)) / (np.sqrt(v[k] / (1 - 0.999**t)) + 1e-8)
    model.layers = mean, scale, w[0], w[1], w[2], w[3]
    if len(held):
        logit, truth = model.logits(x[held]), y[held]
        loss = lambda s: np.mean(np.logaddexp(0, np.where(truth > 0, -logit, logit) / s))
        model.temperature = float(min(np.geomspace(0.25, 8, 61), key=loss))
    return model


def held_out(id_col: str = "doc_id", folds: int = 5):
    return F.crc32(F.col(id_col).cast("string")) % folds == 0


def train(docs: DataFrame, labels: DataFrame, sample_rows: int = 4000, row_chars: int = 50_000, **options) -> Model:
    """Fit on a bounded sample of labelled rows outside the held-out fold."""
    known = labels.where(F.col("quality").isin(0, 1) & ~held_out()).groupBy("doc_id").agg(F.max("quality").alias("quality"))
    sample = known.withColumn("h", F.xxhash64("doc_id")).orderBy("h", "doc_id").limit(sample_rows).select("doc_id", "quality")  # its size is bounded: fit to broadcast
    rows = docs.select("doc_id", non_null_text().alias("text")).where(F.length("text") <= row_chars).join(F.broadcast(sample), "doc_id").orderBy(F.xxhash64("doc_id"), "doc_id", "text").limit(sample_rows).collect()
    model = fit([r["text"] for r in rows], [r["quality"] for r in rows], **options)
    del rows
    trim_memory()  # the driver's Python lives on through the stages that follow
    return model


def score(docs: DataFrame, model: Model, threshold: float = 0.3, extra: list[str] | None = None) -> DataFrame:
    """(doc_id, score double, predicted int[, extra columns]) of every whole text."""
    importable(docs.sparkSession)
    shared = docs.sparkSession.sparkContext.broadcast(model)
    extra = extra or []
    others = [c for c in extra if c != "text"]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        model = shared.value
        places = Places(model.rows)
        for batch in text_batches(batches):
            got = model.scores(np.stack([model.pooled(x.as_py() or "", places) for x in batch.column(1)]))
            kept = dict(zip(["doc_id", "text", *others], batch.columns, strict=True))
            yield pa.RecordBatch.from_arrays([*(kept[c] for c in ["doc_id", *extra]), pa.array(got), pa.array((got >= threshold).astype(np.int32))], names=["doc_id", *extra, "score", "predicted"])

    schema = "doc_id long" + "".join(f", `{c}` {docs.schema[c].dataType.simpleString()}" for c in extra) + ", score double, predicted int"
    return docs.select(F.col("doc_id").cast("long"), F.col("text").cast("string"), *others).mapInArrow(run, schema)


def quality_scores(docs: DataFrame, labels: DataFrame, threshold: float = 0.3) -> DataFrame:
    """(doc_id, held_out, score, predicted)."""
    return score(docs, train(docs, labels), threshold).withColumn("held_out", F.coalesce(held_out(), F.lit(False)))
