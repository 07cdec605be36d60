"""Language identification, word by word, with a linear-chain conditional random field.

A word's features are its affixes, its character n-grams and whether it is in a language's lexicon of frequent
words; hashed, each has a weight for each language. Between neighbouring words transitions are learned, so
that a passage keeps its language until the words speak against it. Forward-backward gives each word's
posterior; a text's language is the one with most posterior mass, its share the score.
"""

from __future__ import annotations

from collections import Counter
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from entity_engine.llm.common import Vocabulary, crc_mod, grown, hashed_grams, load, map_texts, split, training_texts

BUCKETS = 1 << 16
#: Labelled rows of each language that the model is trained on, and their bytes: the documented bound of the sample.
PER_LABEL, PER_BYTES = 400, 3 << 19
#: Words of the pieces in which a text is trained on, all of them.
PIECE = 600
#: Frequent words of each language that are its lexicon.
LEXICON = 150
EPOCHS, BATCH, RATE = 5, 32, 0.5
UNKNOWN = "und"


def plain(token: str) -> str:
    """A token's letters (str.isalpha) in lower case."""
    token = token.lower()
    return token if token.isalpha() else "".join(filter(str.isalpha, token))


def word_features(words: list[str], lexicon: dict[str, int], buckets: int) -> tuple[np.ndarray, np.ndarray]:
    """(bucket, word's place) of all words' features."""
    found, places, _ = hashed_grams(words, (2, 3), buckets, affixes=3)
    listed = [(i, lexicon[w]) for i, w in enumerate(words) if w in lexicon]
    of, langs = (np.array(x, np.int64) for x in zip(*listed, strict=True)) if listed else (np.zeros(0, np.int64),) * 2
    # a word of a lexicon bears its language's feature twice
    return np.concatenate((found, langs, langs)), np.concatenate((places, of, of))


def ragged(lengths: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Layout by step for texts of falling ``lengths``: (texts still running at each step, where each step
    starts, the place of each word in text order)."""
    running = len(lengths) - np.searchsorted(lengths[::-1], np.arange(lengths[0]), side="right")
    starts = np.concatenate(([0], np.cumsum(running)))
    step = np.arange(lengths.sum()) - np.repeat(np.cumsum(lengths) - lengths, lengths)
    return running, starts, starts[step] + np.repeat(np.arange(len(lengths)), lengths)


def forward_backward(emission: np.ndarray, transition: np.ndarray, lengths: np.ndarray, want_pairs: bool = False):
    """Posteriors in the layout of :func:`ragged`, the log partition of each text and, if wanted, the expected
    transitions. ``emission`` (log) is in that layout; all texts advance together."""
    running, starts, _ = ragged(lengths)
    peak = emission.max(axis=1, keepdims=True)
    e = np.exp(emission - peak)
    p = np.exp(transition)
    alpha, scale = np.empty_like(e), np.ones(len(e), e.dtype)
    last = None
    for t, n in enumerate(running.tolist()):
        a, b = starts[t], starts[t] + n
        x = e[a:b] if last is None else (last[:n] @ p) * e[a:b]
        s = x.sum(axis=1, keepdims=True)
        last = x / s
        alpha[a:b], scale[a:b] = last, s[:, 0]
    post, pairs = np.empty_like(e), np.zeros_like(transition)
    beta = np.ones((len(lengths), e.shape[1]), e.dtype)
    for t in range(len(running) - 1, -1, -1):
        n, a = int(running[t]), starts[t]
        x = alpha[a : a + n] * beta[:n]
        post[a : a + n] = x / x.sum(axis=1, keepdims=True)
        if t:
            back = beta[:n] * e[a : a + n] / scale[a : a + n, None]
            if want_pairs:
                before = alpha[starts[t - 1] : starts[t - 1] + n]
                pairs += (before.T @ back) * p
            beta[:n] = back @ p.T
    return post, pairs


@dataclass
class CrfModel:
    labels: list[str]
    lexicon: dict[str, int]
    weights: np.ndarray
    transition: np.ndarray

    def reader(self) -> Reader:
        """One for each worker process, which serves many tasks."""
        if not hasattr(self, "_reader"):
            self._reader = Reader(self)
        return self._reader

    def __getstate__(self):
        return {k: v for k, v in self.__dict__.items() if k != "_reader"}


class Reader(Vocabulary):
    """Posteriors of texts; the emission of a word seen before costs a lookup."""

    def __init__(self, model: CrfModel):
        self.model = model
        super().__init__()

    def clear(self) -> None:
        super().clear()
        self.words: dict[str, int] = {"": 0}
        self.emission = np.zeros((1, len(self.model.labels)), np.float32)  # row 0: no letter

    def learn(self, tokens: list[str]) -> None:
        cores = [plain(t) for t in tokens]
        new = sorted(set(cores) - self.words.keys())
        if new:
            buckets, places = word_features(new, self.model.lexicon, len(self.model.weights))
            self.words.update(zip(new, range(len(self.emission), len(self.emission) + len(new)), strict=True))
            rows = [np.bincount(places, self.model.weights[buckets, k], len(new)) for k in range(len(self.model.labels))]
            self.emission = grown(self.emission, np.stack(rows, axis=1).astype(np.float32)) if rows else np.zeros((len(self.emission) + len(new), 0), np.float32)
        self.known.update(zip(tokens, map(self.words.__getitem__, cores), strict=True))

    def __call__(self, texts: pa.Array | list) -> list[tuple[np.ndarray, np.ndarray] | None]:
        """(posterior of each word, which words have letters) of each text; None without any letter."""
        ids = self.rows(split(texts))
        out: list = [None] * len(texts)
        live = sorted((i for i, x in enumerate(ids) if x.any()), key=lambda i: -len(ids[i]))
        if not live or not self.model.labels:
            return out
        lengths = np.array([len(ids[i]) for i in live])
        flat = np.concatenate([ids[i] for i in live])
        _, _, place = ragged(lengths)
        emission = np.empty((len(flat), len(self.model.labels)), np.float32)
        emission[place] = self.emission[flat]
        post, _ = forward_backward(emission, self.model.transition.astype(np.float32), lengths)
        post = post[place]
        at = np.concatenate(([0], np.cumsum(lengths)))
        for k, i in enumerate(live):
            out[i] = (post[at[k] : at[k + 1]], ids[i] > 0)
        return out


def train(rows: list[tuple[str, str]], buckets: int = BUCKETS, epochs: int = EPOCHS, seed: int = 5) -> CrfModel:
    """From (text, language) rows: log-likelihood ascent by AdaGrad on small batches of texts."""
    labels = sorted({y for _, y in rows})
    counts: dict[str, Counter] = {y: Counter() for y in labels}
    texts = []
    for text, y in rows:
        words = [w for w in map(plain, text.split()) if w]
        texts += [(words[at : at + PIECE], labels.index(y)) for at in range(0, len(words), PIECE)]
        counts[y].update(words)
    lexicon = {}
    totals = {y: max(1, sum(c.values())) for y, c in counts.items()}
    for y in labels:
        for w, _ in counts[y].most_common(LEXICON):
            lexicon[w] = max(range(len(labels)), key=lambda k: counts[labels[k]][w] / totals[labels[k]])
    n = len(labels)
    weights, squares = np.zeros((buckets, n)), np.full((buckets, n), 1e-3)
    transition, transition_squares = np.eye(n) * 1.0, np.full((n, n), 1e-3)
    rng = np.random.default_rng(seed)
    for _ in range(epochs if n > 1 else 0):
        order = rng.permutation(len(texts))
        for start in range(0, len(order), BATCH):
            batch = sorted((texts[i] for i in order[start : start + BATCH]), key=lambda x: -len(x[0]))
            lengths = np.array([len(x[0]) for x in batch])
            types: dict[str, int] = {}
            ids = np.array([types.setdefault(w, len(types)) for words, _ in batch for w in words])
            every, places = word_features(list(types), lexicon, buckets)
            emission_of = np.stack([np.bincount(places, weights[every, k], len(types)) for k in range(n)], axis=1)
            _, _, place = ragged(lengths)
            emission = np.empty((len(ids), n))
            emission[place] = emission_of[ids]
            post, pairs = forward_backward(emission, transition, lengths, want_pairs=True)
            gold = np.repeat([y for _, y in batch], lengths)
            grad = -post[place]
            grad[np.arange(len(ids)), gold] += 1
            by_type = np.stack([np.bincount(ids, grad[:, k], len(types)) for k in range(n)], axis=1)
            by_feature = by_type[places]
            touched, inverse = np.unique(every, return_inverse=True)
            g = np.stack([np.bincount(inverse, by_feature[:, k], len(touched)) for k in range(n)], axis=1) / len(ids) - 1e-6 * weights[touched]
            squares[touched] += g**2
            weights[touched] += RATE * 0.2 * g / np.sqrt(squares[touched])
            gold_pairs = np.diag(np.bincount([y for _, y in batch], lengths - 1, n))
            g = (gold_pairs - pairs) / len(ids)
            transition_squares += g**2
            transition = np.clip(transition + 0.1 * g / np.sqrt(transition_squares), -4, 4)
    return CrfModel(labels, lexicon, weights.astype(np.float32), transition)


def fit(docs: DataFrame, per_label: int = PER_LABEL) -> CrfModel:
    """Trained on at most ``per_label`` rows (and PER_BYTES of text) of each non-null ``lang`` of ``docs``."""
    return train(training_texts(docs, docs.select("doc_id", "lang"), "lang", per_label, PER_BYTES))


def identify(docs: DataFrame, model: CrfModel) -> DataFrame:
    """doc_id, lang_pred, score and ``passages`` (runs of words of one language: lang, first word, end) of every text.

    ``docs`` has doc_id and text; other columns are ignored. Null texts and texts without a letter (and every text, if
    the model has learned no language) get 'und', score 0 and no passage. Repeated rows are each labelled. An empty
    table gives an empty result. Equal shares go to the language that sorts first.
    """
    shared = docs.sparkSession.sparkContext.broadcast(model)

    def run(batches) -> Iterator[dict]:
        model = shared.value
        reader = model.reader()
        for batch in batches:
            langs, scores, passages = [], [], []
            for found in reader(batch.column(1)):
                if found is None:
                    langs.append(UNKNOWN)
                    scores.append(0.0)
                    passages.append([])
                    continue
                post, letters = found
                share = post[letters].mean(axis=0, dtype=np.float64)
                best = int(share.argmax())
                langs.append(model.labels[best])
                scores.append(float(min(1.0, share[best])))
                top = post.argmax(axis=1)
                cuts = np.concatenate(([0], np.flatnonzero(np.diff(top)) + 1, [len(top)])).tolist()
                passages.append([{"lang": model.labels[top[a]], "start": a, "end": b} for a, b in zip(cuts[:-1], cuts[1:], strict=True)])
            yield {"doc_id": batch.column(0), "lang_pred": langs, "score": scores, "passages": passages}

    texts = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))
    return map_texts(texts, run, "doc_id bigint, lang_pred string, score double, passages array<struct<lang:string,start:bigint,end:bigint>>")


def op4_language_id(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = load(spark, sf_dir, "documents")
    model = fit(docs.filter(crc_mod("doc_id", 4) != 2))
    return identify(docs, model).select("doc_id", (crc_mod("doc_id", 4) == 2).alias("held_out"), "lang_pred", "score")
