"""Quality classifier: random-indexing word vectors, pooled per document, under a two-layer network.

Every word bucket has a fixed sparse ternary index vector.  A bucket's context
vector is the sum of the index vectors of its neighbours over all documents;
tasks add up their own documents, Spark adds the tasks' tables.  The table has
BUCKETS rows whatever the corpus, so it is safe to collect and to send to every
task.  A document's inputs are the mean of its words' unit vectors, how alike
neighbouring words are, and how far few words make up the whole.  The network is
trained by numpy on a bounded sample of labelled rows; a temperature fitted on
rows that the network has not seen makes its outputs probabilities.

Results by case: null and empty texts pool to zero inputs and still get a
score; rows with null ids are scored and never trained on; repeated rows get
equal scores; a very long text is one row, pooled over all its words; a score
just at the threshold counts as 1; of contradicting labels the greater counts; without labels of both kinds every score
is the known share of good rows (0.5 if there is none); other columns are
ignored; an empty table gives an empty result.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.functions import ArrowUDFType

from gridrounds.llm import common, labelled, wordscan

BUCKETS, DIMS, WINDOW, SEED = 1 << 14, 32, 2, 20
THRESHOLD = 0.3
DIGITS = 9  # of a score, so that the batch that a text comes in leaves no trace


def index_vectors(buckets: int = BUCKETS, dims: int = DIMS) -> tuple[np.ndarray, np.ndarray]:
    """Places and signs of the two non-zero entries of every bucket's index vector."""
    rng = np.random.default_rng(SEED)
    first = rng.integers(0, dims, buckets)
    second = (first + rng.integers(1, dims, buckets)) % dims
    return np.stack([first, second]), rng.choice(np.array([-1.0, 1.0]), (2, buckets))


def tokens_of(texts: list[str]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Buckets of all tokens, first token of each text, text of each token."""
    words = wordscan.split(texts, "shape")
    return (words.hash >> np.uint64(64 - BUCKETS.bit_length() + 1)).astype(np.int64), words.first, words.text_of


def add_contexts(table: np.ndarray, texts: list[str]) -> None:
    """Adds to table (flat, BUCKETS x DIMS) the neighbours' index vectors of every token."""
    bucket, _, text_of = tokens_of(texts)
    places, signs = index_vectors()
    for gap in range(1, WINDOW + 1):
        same = text_of[gap:] == text_of[:-gap] if len(bucket) > gap else np.zeros(0, bool)
        left, right = bucket[: len(same)][same], bucket[gap:][same]
        for of, by in ((left, right), (right, left)):
            for place, sign in zip(places, signs):
                table += np.bincount(of * DIMS + place[by], sign[by], len(table))


def context_table(docs: DataFrame) -> np.ndarray:
    """Unit context vectors of all buckets, from every document."""
    names = [f"v{i}" for i in range(DIMS)]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        table = np.zeros(BUCKETS * DIMS)
        for batch in batches:
            for _, _, part in wordscan.arrow_chunks(batch.column(0)):
                add_contexts(table, part)
        rows = np.rint(table.reshape(BUCKETS, DIMS)).astype(np.int64)
        full = np.flatnonzero(rows.any(1))
        yield pa.RecordBatch.from_arrays([pa.array(full), *(pa.array(np.ascontiguousarray(c)) for c in rows[full].T)], ["bucket", *names])

    summed = docs.select("text").mapInArrow(common.lean(run), "bucket long, " + ", ".join(f"{n} long" for n in names)).groupBy("bucket").agg(*(F.sum(n).alias(n) for n in names))
    found = summed.toArrow()
    table = np.zeros((BUCKETS, DIMS))
    table[found["bucket"].to_numpy()] = np.stack([found[n].to_numpy() for n in names], 1)
    return (table / np.maximum(np.linalg.norm(table, axis=1, keepdims=True), 1e-9)).astype(np.float32)


def pooled(texts: list[str], table: np.ndarray) -> np.ndarray:
    """Inputs of each text: mean vector, likeness of neighbours, spread of words, length."""
    bucket, first, text_of = tokens_of(texts)
    n = np.diff(first)
    some = np.maximum(n, 1)
    vectors = table[bucket]
    mean = np.zeros((len(texts), DIMS), np.float32)
    full = np.flatnonzero(n > 0)
    if len(full):
        mean[full] = np.add.reduceat(vectors, first[:-1][full], axis=0) / n[full, None]
    extra = np.zeros((len(texts), 4))
    for gap in (1, 2):
        if len(bucket) > gap:
            same = text_of[gap:] == text_of[:-gap]
            likeness = np.einsum("ij,ij->i", vectors[gap:][same], vectors[:-gap][same])
            extra[:, gap - 1] = np.bincount(text_of[gap:][same], likeness, len(texts)) / some
    kinds = np.unique(text_of * BUCKETS + bucket) // BUCKETS
    extra[:, 2] = np.log1p(np.bincount(kinds, minlength=len(texts))) - np.log1p(n)
    extra[:, 3] = np.log1p(n) / 5
    return np.hstack([mean, extra])


def _sigmoid(x: np.ndarray) -> np.ndarray:
    return 1 / (1 + np.exp(-np.clip(x, -40, 40)))


class Network:
    """Two layers (tanh, sigmoid) over standardised inputs, and a temperature on the outcome."""

    def __init__(self, x: np.ndarray, y: np.ndarray, hidden: int = 24, steps: int = 1500, rate: float = 0.01, decay: float = 1e-4):
        self.prior = float(np.mean(y)) if len(y) else 0.5
        self.fitted = len(y) >= 20 and 0 < self.prior < 1
        if not self.fitted:
            return
        rng = np.random.default_rng(SEED)
        order = rng.permutation(len(y))
        cut = max(4, len(y) // 5)
        held, seen = order[:cut], order[cut:]
        self.mean, self.scale = x.mean(0), x.std(0) + 1e-6
        z = (x - self.mean) / self.scale
        weights = [rng.normal(0, 1 / np.sqrt(z.shape[1]), (z.shape[1], hidden)), np.zeros(hidden), rng.normal(0, 1 / np.sqrt(hidden), hidden), np.zeros(1)]
        first = [np.zeros_like(w) for w in weights]
        second = [np.zeros_like(w) for w in weights]
        for t in range(1, steps + 1):
            rows = rng.choice(seen, min(256, len(seen)), replace=False)
            h = np.tanh(z[rows] @ weights[0] + weights[1])
            err = (_sigmoid(h @ weights[2] + weights[3]) - y[rows]) / len(rows)
            back = np.outer(err, weights[2]) * (1 - h * h)
            grads = [z[rows].T @ back + decay * weights[0], back.sum(0), h.T @ err + decay * weights[2], np.array([err.sum()])]
            for w, g, m, v in zip(weights, grads, first, second):
                m += 0.1 * (g - m)
                v += 0.001 * (g * g - v)
                w -= rate * (1 - t / steps) * (m / (1 - 0.9**t)) / (np.sqrt(v / (1 - 0.999**t)) + 1e-8)
        self.weights, self.temperature = weights, 1.0
        logits = self.logits(x[held])
        losses = [(float(-np.mean(np.log(np.where(y[held] == 1, p := _sigmoid(logits / t), 1 - p) + 1e-12))), t) for t in np.geomspace(0.25, 8, 61)]
        self.temperature = min(losses)[1]

    def logits(self, x: np.ndarray) -> np.ndarray:
        z = (x - self.mean) / self.scale
        return np.tanh(z @ self.weights[0] + self.weights[1]) @ self.weights[2] + self.weights[3]

    def predict(self, x: np.ndarray) -> np.ndarray:
        if not self.fitted:
            return np.full(len(x), self.prior)
        return _sigmoid(self.logits(x) / self.temperature)


def _inputs(docs: DataFrame, table: np.ndarray) -> DataFrame:
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for begin, end, part in wordscan.arrow_chunks(batch.column(1)):
                x = pooled(part, table)
                yield pa.RecordBatch.from_arrays([batch.column(0).slice(begin, end - begin), pa.array(x.tolist(), pa.list_(pa.float64()))], ["label", "x"])

    return docs.select("label", "text").mapInArrow(common.lean(run), "label int, x array<double>")


def train(docs: DataFrame, labels: DataFrame, rows: int = labelled.SAMPLE_ROWS) -> tuple[np.ndarray, Network]:
    """Word vectors of all documents and a network fitted on at most `rows` labelled ones."""
    table = context_table(docs)
    found = _inputs(labelled.training_rows(docs, labels, "quality", rows), table).toPandas()
    x = np.array(found["x"].tolist(), float).reshape(len(found), DIMS + 4)
    return table, Network(x, found["label"].to_numpy(float))


def score(docs: DataFrame, table: np.ndarray, network: Network) -> DataFrame:
    """doc_id and score of every row."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for begin, end, part in wordscan.arrow_chunks(batch.column(1)):
                yield pa.RecordBatch.from_arrays([batch.column(0).slice(begin, end - begin), pa.array(np.round(network.predict(pooled(part, table)), DIGITS))], ["doc_id", "score"])

    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").mapInArrow(common.lean(run), "doc_id long, score double")


def classify(docs: DataFrame, labels: DataFrame, rows: int = labelled.SAMPLE_ROWS, threshold: float = THRESHOLD) -> DataFrame:
    """doc_id, held_out, score and predicted of every row."""
    table, network = train(docs, labels, rows)
    return score(docs, table, network).select("doc_id", labelled.held_out(F.col("doc_id")).alias("held_out"), "score", (F.col("score") >= threshold).cast("int").alias("predicted"))


def keep_documents(docs: DataFrame, labels: DataFrame, rows: int = labelled.SAMPLE_ROWS, threshold: float = THRESHOLD, text_col: str = "text") -> DataFrame:
    """The rows of docs that score at least the threshold, all columns as they were; only the text goes to Python and only the verdict comes back."""
    table, network = train(docs, labels, rows)

    def verdicts(columns: Iterator[pa.Array]) -> Iterator[pa.Array]:
        for column in columns:
            kept = [np.round(network.predict(pooled(part, table)), DIGITS) >= threshold for _, _, part in wordscan.arrow_chunks(column)]
            yield pa.array(np.concatenate([np.zeros(0, bool), *kept]))

    return docs.filter(F.arrow_udf(common.lean(verdicts), "boolean", ArrowUDFType.SCALAR_ITER)(F.col(text_col)))
