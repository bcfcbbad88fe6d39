"""Toxicity by a chain of linear classifiers over terms found in labelled rows.

Terms are words and word beginnings of three to six letters, lower case, as
hashes.  Those that mark toxic labelled rows (by the standard score of their
document shares) become the inputs.  The chain predicts, in this order, three
categories that the labels tell of: `poor` (of low quality), `unfit` (poor or
toxic) and `toxic`; each model also sees the earlier categories' probabilities.
In training these come from models that had not seen the row: for every fold
the terms are chosen, and the models fitted, on the other folds alone.

Every term of three toxic training rows or more is scored, in Spark; the
model's size, at most TERMS inputs of the best score, is its one bound.
Training uses a bounded sample of labelled rows; every document is scored.

Results by case: null and empty texts have no terms and get the score of a text
without any; rows with null ids are scored and never trained on; repeated rows
get equal scores; very long texts are one row of term counts; of equally good
terms those with the lesser hash come first; without labels of both kinds every
score is the known share of toxic rows (0 if there is none); other columns are
ignored; an empty table gives an empty result.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from gridrounds.llm import common, labelled, wordscan

CATEGORIES = ("poor", "unfit", "toxic")
PREFIXES = (3, 4, 5, 6)
TERMS, FOLDS, THRESHOLD = 256, 5, 0.5
DIGITS = 9  # of a probability, so that the batch that a text comes in leaves no trace


def term_hashes(texts: list[str]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Terms of all texts (signed 64-bit), the text of each, and words per text."""
    words = wordscan.split([t.lower() for t in texts], "letters")
    text_of, found, owner = words.text_of, [words.hash ^ np.uint64(0x5BD1E995)], [words.text_of]
    for n in PREFIXES:
        long = words.length > n
        found.append((wordscan.mix(words.prefix_hash(n) + np.uint64(n)))[long])
        owner.append(text_of[long])
    return np.concatenate(found).view(np.int64), np.concatenate(owner), words.counts


def distinct_terms(texts: list[str]) -> tuple[np.ndarray, np.ndarray]:
    """(text, term) pairs without repetition."""
    terms, owner, _ = term_hashes(texts)
    order = np.lexsort((terms, owner))
    terms, owner = terms[order], owner[order]
    new = np.ones(len(terms), bool)
    new[1:] = (terms[1:] != terms[:-1]) | (owner[1:] != owner[:-1])
    return terms[new], owner[new]


def _share_table(rows: DataFrame) -> DataFrame:
    """term, and by fold the rows (d0, d1, ...) and toxic rows (t0, t1, ...) that hold it, over labelled rows."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            labels, folds = (batch.column(i).to_numpy(zero_copy_only=False) for i in (0, 1))
            for begin, end, part in wordscan.arrow_chunks(batch.column(2)):
                terms, owner = distinct_terms(part)
                for fold in range(FOLDS):
                    mine = folds[begin:end][owner] == fold
                    kinds, inverse = np.unique(terms[mine], return_inverse=True)
                    toxic = np.bincount(inverse, labels[begin:end][owner[mine]], len(kinds)).astype(np.int64)
                    yield pa.RecordBatch.from_arrays([pa.array(kinds), pa.array(np.full(len(kinds), fold, np.int32)), pa.array(np.bincount(inverse, minlength=len(kinds)).astype(np.int64)), pa.array(toxic)], ["term", "fold", "docs", "toxic_docs"])

    made = rows.select("label", "fold", "text").mapInArrow(common.lean(run), "term long, fold int, docs long, toxic_docs long")
    of = lambda c, k: F.sum(F.when(F.col("fold") == k, F.col(c)).otherwise(0))
    return made.groupBy("term").agg(*(of("docs", k).alias(f"d{k}") for k in range(FOLDS)), *(of("toxic_docs", k).alias(f"t{k}") for k in range(FOLDS)))


def standard_score(docs: Column, toxic_docs: Column, n_docs: int, n_toxic: int) -> Column:
    """How far a term's share among toxic rows exceeds that among the others; null for terms that mark too few."""
    n_clean = max(n_docs - n_toxic, 1)
    p1, p0, p = toxic_docs / max(n_toxic, 1), (docs - toxic_docs) / n_clean, docs / max(n_docs, 1)
    score = (p1 - p0) / F.sqrt(p * (1 - p) * (1 / max(n_toxic, 1) + 1 / n_clean) + 1e-12)
    return F.when((score > 4) & (toxic_docs >= 3) & (p1 > 2.5 * p0), score)


def choose_terms(shares: DataFrame, n_docs: list[int], n_toxic: list[int], most: int = TERMS) -> list[np.ndarray]:
    """Sorted terms for each fold left out, and last for all rows; at most `most` each reach the driver."""
    every = range(FOLDS)
    sums = {c: sum((F.col(f"{c}{k}") for k in every), F.lit(0)) for c in "dt"}
    scores = [standard_score(sums["d"] - F.col(f"d{k}"), sums["t"] - F.col(f"t{k}"), sum(n_docs) - n_docs[k], sum(n_toxic) - n_toxic[k]) for k in every]
    scores.append(standard_score(sums["d"], sums["t"], sum(n_docs), sum(n_toxic)))
    scored = shares.select("term", F.posexplode(F.array(*scores)).alias("chosen", "score")).filter("score is not null")
    best = scored.withColumn("place", F.row_number().over(Window.partitionBy("chosen").orderBy(F.desc("score"), "term"))).filter(F.col("place") <= most)
    found = best.select("term", "chosen").toArrow()
    terms, chosen = found["term"].to_numpy(), found["chosen"].to_numpy()
    return [np.sort(terms[chosen == k]) for k in range(FOLDS + 1)]


def counts_of(texts: list[str], terms: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Occurrences of every (sorted) term in every text, and words per text."""
    found, owner, words = term_hashes(texts)
    k = len(terms)
    if not k:
        return np.zeros((len(texts), 0)), words
    at = np.minimum(np.searchsorted(terms, found), k - 1)
    known = terms[at] == found
    return np.bincount(owner[known] * k + at[known], minlength=len(texts) * k).reshape(len(texts), k).astype(float), words


def inputs_of(counts: np.ndarray, words: np.ndarray) -> np.ndarray:
    """Input matrix from term counts and words."""
    total = counts.sum(1)
    extra = np.stack([np.log1p(total), np.minimum(1, 10 * total / np.maximum(words, 1)), np.log1p(words) / 5, np.log1p((counts > 0).sum(1))], 1)
    return np.hstack([np.minimum(np.log1p(counts), 2), extra])


def _sigmoid(x: np.ndarray) -> np.ndarray:
    return 1 / (1 + np.exp(-np.clip(x, -40, 40)))


def logistic(x: np.ndarray, y: np.ndarray, penalty: float = 1.0, steps: int = 25, block: int = 2048) -> np.ndarray:
    """Weights of a ridge logistic model by Newton steps, block by block of rows; the last is the intercept."""
    w = np.zeros(x.shape[1] + 1)
    if not len(y) or not 0 < y.mean() < 1:
        w[-1] = 8.0 if len(y) and y.mean() >= 1 else -8.0
        return w
    ridge = np.full(len(w), penalty)
    ridge[-1] = 1e-6
    for _ in range(steps):
        curve, slope = np.diag(ridge + 1e-9), -ridge * w
        for k in range(0, len(x), block):
            part = np.hstack([x[k : k + block].astype(float), np.ones((len(x[k : k + block]), 1))])
            p = _sigmoid(part @ w)
            curve += (part * (p * (1 - p))[:, None]).T @ part
            slope += part.T @ (y[k : k + block] - p)
        step = np.linalg.solve(curve, slope)
        w += step
        if np.abs(step).max() < 1e-6:
            break
    return w


class Chain:
    """One linear model per category; inputs are the text's terms and the earlier categories' probabilities.

    `x` holds the inputs of all rows; `unseen(k)` makes those by the terms of fold k, chosen without it, for all rows too.
    """

    def __init__(self, x: np.ndarray, targets: dict[str, np.ndarray], folds: np.ndarray, unseen: Callable[[int], np.ndarray] | None = None):
        self.names = tuple(targets)
        self.models: list[tuple[str, np.ndarray]] = []
        self.prior = float(targets[self.names[-1]].mean()) if len(x) else 0.0
        self.fitted = len(x) >= 20 and 0 < self.prior < 1
        if not self.fitted:
            return
        guesses = np.zeros((len(x), 0), x.dtype)
        for name in self.names:
            y = targets[name].astype(float)
            self.models.append((name, logistic(np.hstack([x, guesses]), y)))
            guess = np.zeros((len(x), 1), x.dtype)
            for k in range(FOLDS):
                out = folds == k
                apart = np.hstack([unseen(k) if unseen else x, guesses])
                w = logistic(apart[~out], y[~out])
                guess[out, 0] = _sigmoid(apart[out] @ w[:-1] + w[-1])
            guesses = np.hstack([guesses, guess])

    def predict(self, x: np.ndarray) -> np.ndarray:
        """Probabilities, a column for each category."""
        if not self.fitted:
            return np.full((len(x), len(self.names)), self.prior)
        for _, w in self.models:
            x = np.hstack([x, _sigmoid(x @ w[:-1] + w[-1])[:, None]])
        return x[:, -len(self.names) :]


def targets_of(toxic: np.ndarray, poor: np.ndarray) -> dict[str, np.ndarray]:
    """The categories' truth, by the labels alone."""
    return {"poor": poor, "unfit": poor | toxic, "toxic": toxic}


def train(docs: DataFrame, labels: DataFrame, rows: int = labelled.SAMPLE_ROWS) -> tuple[np.ndarray, Chain]:
    """Terms and chain from at most `rows` labelled documents."""
    sample = labelled.training_rows(docs, labels, "toxic", rows, ("quality",)).withColumn("fold", F.pmod(F.xxhash64("doc_id"), F.lit(FOLDS)).cast("int"))
    kinds = sample.groupBy("fold").agg(F.count("*").alias("docs"), F.sum("label").alias("toxic")).collect()
    n_docs, n_toxic = ([next((r[c] for r in kinds if r["fold"] == k), 0) for k in range(FOLDS)] for c in ("docs", "toxic"))
    chosen = choose_terms(_share_table(sample), n_docs, n_toxic) if sum(n_docs) else [np.zeros(0, np.int64)] * (FOLDS + 1)
    every = np.unique(np.concatenate(chosen))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for begin, end, part in wordscan.arrow_chunks(batch.column(3)):
                counts, words = counts_of(part, every)
                yield pa.RecordBatch.from_arrays([batch.column(i).slice(begin, end - begin) for i in range(3)] + [pa.array(words), pa.array([r.tobytes() for r in np.minimum(counts, 65535).astype(np.uint16)], pa.binary())], ["label", "quality", "fold", "words", "counts"])

    found = sample.select("label", "quality", "fold", "text").mapInArrow(common.lean(run), "label int, quality int, fold int, words long, counts binary").toArrow()
    counts = np.frombuffer(b"".join(found["counts"].to_pylist()), np.uint16).reshape(found.num_rows, len(every))
    words = found["words"].to_numpy()
    inputs = lambda k: inputs_of(counts[:, np.searchsorted(every, chosen[k])].astype(np.float32), words).astype(np.float32)
    toxic, poor = found["label"].to_numpy() == 1, np.array([q == 0 for q in found["quality"].to_pylist()], bool)
    return chosen[-1], Chain(inputs(FOLDS), targets_of(toxic, poor), found["fold"].to_numpy(), inputs)


def score(docs: DataFrame, terms: np.ndarray, chain: Chain) -> DataFrame:
    """doc_id and the probability of every category."""
    names = [f"p_{c}" for c in CATEGORIES]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for begin, end, part in wordscan.arrow_chunks(batch.column(1)):
                p = np.round(chain.predict(inputs_of(*counts_of(part, terms))), DIGITS)
                yield pa.RecordBatch.from_arrays([batch.column(0).slice(begin, end - begin), *(pa.array(np.ascontiguousarray(c)) for c in p.T)], ["doc_id", *names])

    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").mapInArrow(common.lean(run), "doc_id long, " + ", ".join(f"{n} double" for n in names))


def detect(docs: DataFrame, labels: DataFrame, rows: int = labelled.SAMPLE_ROWS, threshold: float = THRESHOLD) -> DataFrame:
    """Per document: held_out, category probabilities, score (of toxic), predicted and toxic."""
    terms, chain = train(docs, labels, rows)
    scored = score(docs, terms, chain).withColumn("score", F.col("p_toxic"))
    return scored.select("doc_id", labelled.held_out(F.col("doc_id")).alias("held_out"), "p_poor", "p_unfit", "score", (F.col("score") >= threshold).cast("int").alias("predicted"), (F.col("score") >= threshold).alias("toxic"))
