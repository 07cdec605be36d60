"""Quality classifier: supervised subword embeddings.

A document is the average of the vectors of its words, its word pairs and its words' character n-grams,
all hashed into one table, under a softmax; table and softmax are trained together by stochastic gradient
descent in numpy. The softmax is linear in the average, so for prediction each bucket of the table
becomes one small row of logits, and a word's own part is remembered once seen.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from entity_engine.llm.common import Vocabulary, crc_mod, grown, hashed_grams, load, map_texts, split, training_texts

BUCKETS, DIMENSIONS, EPOCHS, RATE = 1 << 18, 12, 12, 0.25
#: Character n-grams of a word with its end marks.
LENGTHS = (3, 4)
#: Labelled rows of each label that the model is trained on: the documented bound of the sample.
PER_LABEL = 1500
_P1, _P2 = 0x9E3779B1, 0x85EBCA6B


def pair_features(heads: np.ndarray, buckets: int) -> np.ndarray:
    """Buckets of neighbouring words, one for the pair and, for a word that follows itself, one in common."""
    a, b = heads[:-1].astype(np.uint64), heads[1:].astype(np.uint64)
    pair = (a * np.uint64(_P1) + b * np.uint64(_P2)) % np.uint64(buckets)
    return np.where(a == b, np.uint64(1), pair).astype(np.int64)


@dataclass
class SubwordModel:
    """``table``: a row of logits for each bucket; ``bias``: logits added to every document."""

    table: np.ndarray
    bias: np.ndarray
    labels: list

    def reader(self) -> Reader:
        """One for each worker process, which serves many tasks."""
        if not hasattr(self, "_reader"):
            self._reader = Reader(self)
        return self._reader

    def __getstate__(self):
        return {k: v for k, v in self.__dict__.items() if k != "_reader"}


class Reader(Vocabulary):
    """Scores texts; words seen before cost a lookup."""

    def __init__(self, model: SubwordModel):
        self.model = model
        super().__init__()

    def clear(self) -> None:
        super().clear()
        self.head, self.part, self.size = np.zeros(0, np.int64), np.zeros((0, self.model.table.shape[1])), np.zeros(0)

    def learn(self, tokens: list[str]) -> None:
        buckets, places, own = hashed_grams(tokens, LENGTHS, len(self.model.table))
        self.known.update(zip(tokens, range(len(self.head), len(self.head) + len(tokens)), strict=True))
        self.head = grown(self.head, own)
        self.size = grown(self.size, np.bincount(places, minlength=len(tokens)).astype(float))
        part = [np.bincount(places, self.model.table[buckets, k], len(tokens)) for k in range(self.model.table.shape[1])]
        self.part = grown(self.part, np.stack(part, axis=1))

    def __call__(self, texts: pa.Array | list) -> list[np.ndarray]:
        """Probabilities of the labels, for each text."""
        out, table = [], self.model.table
        for rows in self.rows(split(texts)):
            mean = 0.0
            if len(rows):
                total, size = self.part[rows].sum(axis=0), self.size[rows].sum() + len(rows) - 1
                if len(rows) > 1:
                    total = total + table[pair_features(self.head[rows], len(table))].sum(axis=0)
                mean = total / size
            out.append(softmax(self.model.bias + mean))
        return out


def softmax(z: np.ndarray) -> np.ndarray:
    e = np.exp(z - z.max())
    return e / e.sum()


def document_features(text: str, buckets: int) -> tuple[np.ndarray, np.ndarray]:
    """(buckets, weights that add up to 1) of a text."""
    words = text.split()
    if not words:
        return np.zeros(0, np.int64), np.zeros(0)
    number: dict[str, int] = {}
    ids = np.array([number.setdefault(w, len(number)) for w in words])
    f, places, own = hashed_grams(list(number), LENGTHS, buckets)
    pairs = pair_features(own[ids], buckets)
    weights = np.concatenate((np.bincount(ids)[places], np.ones(len(pairs))))
    found, inverse = np.unique(np.concatenate((f, pairs)), return_inverse=True)
    return found, np.bincount(inverse, weights) / weights.sum()


def train(rows: list[tuple[str, object]], prior: dict | None = None, buckets: int = BUCKETS, dims: int = DIMENSIONS, epochs: int = EPOCHS, rate: float = RATE, seed: int = 7) -> SubwordModel:
    """From (text, label) rows. ``prior`` has the labels' shares in the population that the sample was drawn from."""
    labels = sorted({y for _, y in rows})
    prior = prior or {y: sum(r[1] == y for r in rows) for y in labels}
    shares = np.array([float(prior.get(y, 0)) + 1e-9 for y in labels])
    if len(labels) < 2:
        return SubwordModel(np.zeros((buckets, max(1, len(labels)))), np.zeros(max(1, len(labels))), labels)
    rng = np.random.default_rng(seed)
    x = [document_features(t, buckets) for t, _ in rows]
    y = np.array([labels.index(r[1]) for r in rows])
    vectors = rng.normal(0, 1 / dims, (buckets, dims)).astype(np.float32)
    squares = np.full(buckets, 1e-6, np.float32)
    out, bias = rng.normal(0, 0.3, (dims, len(labels))), np.zeros(len(labels))
    out_squares = np.full_like(out, 1e-4)
    for epoch in range(epochs):
        for i in rng.permutation(len(x)):
            f, w = x[i]
            if not len(f):
                continue
            mean = w @ vectors[f]
            p = softmax(mean @ out + bias)
            p[y[i]] -= 1
            back = out @ p
            grad = np.outer(mean, p)
            out_squares += grad**2
            out -= 0.1 * grad / np.sqrt(out_squares)
            bias -= 0.02 * p
            step = w[:, None] * back[None, :]
            squares[f] += (step**2).mean(axis=1)
            vectors[f] -= (rate * (1 - epoch / epochs)) * step / np.sqrt(squares[f])[:, None]
    counts = np.bincount(y, minlength=len(labels))
    bias = bias + np.log(shares / shares.sum()) - np.log(counts / counts.sum())
    return SubwordModel((vectors @ out).astype(np.float32), bias, labels)


def fit(docs: DataFrame, labelled: DataFrame, label: str, per_label: int = PER_LABEL) -> SubwordModel:
    """Trained on at most ``per_label`` rows of each label of ``labelled`` (doc_id, label); shares are counted over all."""
    rows = labelled.filter(F.col(label).isNotNull())
    shares = {r[0]: r[1] for r in rows.groupBy(label).count().collect()}
    return train(training_texts(docs, rows, label, per_label), shares)


def classify(docs: DataFrame, model: SubwordModel, positive) -> DataFrame:
    """doc_id and score, the probability of ``positive``, of every document's whole text.

    ``docs`` has doc_id and text; other columns are ignored. Null and empty texts get the label's share. Repeated rows are
    each scored. An empty table gives an empty result; with no training rows every score is 0.5.
    """
    shared = docs.sparkSession.sparkContext.broadcast(model)

    def run(batches) -> Iterator[dict]:
        reader = shared.value.reader()
        place = shared.value.labels.index(positive) if positive in shared.value.labels else None
        alone = 0.5 if not shared.value.labels else 0.0
        for batch in batches:
            yield {"doc_id": batch.column(0), "score": [float(p[place]) if place is not None else alone for p in reader(batch.column(1))]}

    return map_texts(docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text")), run, "doc_id bigint, score double")


def op7_quality_classifier(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs, labels = load(spark, sf_dir, "documents"), load(spark, sf_dir, "labels")
    model = fit(docs, labels.filter(crc_mod("doc_id", 5) != 0), "quality")
    scored = classify(docs, model, 1)
    return scored.select("doc_id", (crc_mod("doc_id", 5) == 0).alias("held_out"), "score", (F.col("score") >= 0.3).cast("int").alias("predicted"))
