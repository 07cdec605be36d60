"""Quality rules: repetition and length rules, and perplexity bands of an n-gram model.

The model is byte n-grams with modified Kneser-Ney smoothing, counted over all documents by Spark. Documents fall in two
halves by a checksum of their text (so copies share a half), and each is scored by the model of its language that the
other half gave: no text is judged by its own n-grams. A text's figure is its negative log-probability for each letter or
digit, so that marks between the words are paid for by the words. N-grams of up to seven bytes pack exactly into
an integer; the model's tables are hash arrays, sorted, with a directory of the leading bits.
"""

from __future__ import annotations

import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from entity_engine.llm.common import added, load, map_texts, mixed, raw
from entity_engine.sources.tables import discard, materialize

ORDER = 5
#: Bands in robust deviations (interquartile range / 1.349) below and above a language's median.
LOWER_BAND, UPPER_BAND = 8.0, 8.0
#: Documents that the mean deviation of all languages counts for in a language's own.
PRIOR_DOCUMENTS = 20
#: Rows (of 18 bytes in a worker) that a broadcast model may hold; a larger one is joined (score_by_join).
MAX_MODEL_ROWS = 16_000_000
#: Rows that one task packs into an array on its way to the driver.
PACKED_ROWS = 500_000
#: Bytes counted at a time in a task, and n-grams after which it hands its counts on.
BLOCK_BYTES, HELD_GRAMS = 2 << 20, 3 << 20
#: Log-probabilities are whole multiples of this, so sums are exact and do not depend on how they are computed.
STEP = 1 / 2048
SYMBOLS = np.frombuffer(b"#*$%&|<>", np.uint8)
_LETTERS = np.zeros(256, bool)
_LETTERS[[*range(0x30, 0x3A), *range(0x41, 0x5B), *range(0x61, 0x7B), *range(0xC0, 0x100)]] = True


def grams(text: bytes, order: int) -> np.ndarray:
    """Packed keys of every position: ``order`` bytes, zero bytes before the text's start."""
    padded = np.concatenate((np.zeros(order - 1, np.uint8), np.frombuffer(text, np.uint8)))
    key = np.zeros(len(text), np.int64)
    for k in range(order):
        key = key << 8 | padded[k : k + len(text)]
    return key


def _prepared(text: bytes) -> bytes:
    return text.replace(b"\0", b" ")


def half(text: bytes) -> int:
    return zlib.crc32(text) & 1


def letters(text: bytes) -> int:
    """Letters and digits: those of ASCII, and each further code point as one."""
    return int(np.count_nonzero(_LETTERS[np.frombuffer(text, np.uint8)]))


class _Counts:
    """Counts of a task: (language, half) -> sorted keys and counts, grown block by block."""

    def __init__(self, order: int):
        self.order, self.blocks, self.size, self.held, self.total = order, {}, 0, {}, 0

    def add(self, lang: str, text: bytes) -> None:
        self.blocks.setdefault((lang, half(text)), []).append(text)
        self.size += len(text)
        if self.size >= BLOCK_BYTES:
            self.settle()

    def settle(self) -> None:
        for of, texts in self.blocks.items():
            keys, n = np.unique(np.concatenate([grams(t, self.order) for t in texts]), return_counts=True)
            self.held[of] = added(self.held.get(of), keys, n)
        self.blocks, self.size = {}, 0
        self.total = sum(len(k) for k, _ in self.held.values())

    def rows(self) -> Iterator[dict]:
        self.settle()
        for (lang, part), (keys, n) in self.held.items():
            for at in range(0, len(keys), 1 << 18):
                k = keys[at : at + (1 << 18)]
                yield {"lang": [lang] * len(k), "half": np.full(len(k), part), "key": k, "n": n[at : at + (1 << 18)]}
        self.held, self.total = {}, 0


def count_ngrams(docs: DataFrame, order: int = ORDER) -> DataFrame:
    """(lang, half, key, n): occurrences of each byte n-gram, over all documents; null lang is ''.

    A task adds up its own counts before the shuffle, which so carries each task's distinct n-grams only.
    """

    def run(batches) -> Iterator[dict]:
        counts = _Counts(order)
        for batch in batches:
            for lang, text in zip(batch.column(0).to_pylist(), raw(batch.column(1)), strict=True):
                if text:
                    counts.add(lang, _prepared(text))
            if counts.total >= HELD_GRAMS:
                yield from counts.rows()
        yield from counts.rows()

    rows = map_texts(docs.select(F.coalesce(F.col("lang").cast("string"), F.lit("")).alias("lang"), F.col("text").cast("string").alias("text")), run, "lang string, half int, key bigint, n bigint")
    return rows.groupBy("lang", "half", "key").agg(F.sum("n").alias("n"))


def kneser_ney(counts: DataFrame, order: int = ORDER) -> DataFrame:
    """(lang, half, level, key, value): a model of modified Kneser-Ney log-probabilities for each language and half.

    Level k from 0 to ``order``: the log-probability of the last of k bytes after the others. Level -k: the log-weight
    with which a context of k - 1 bytes falls back to the level below. All in DataFrame steps: the top order uses counts,
    each lower one the number of distinct bytes that precede the n-gram; three discounts for counts of 1, 2
    and more come from the counts of counts of each model and order; below single bytes all 257 are alike.
    """
    of = ["lang", "half"]
    levels = [None] * (order + 1)
    levels[order] = materialize(counts.select(*of, "key", "n"), "ngrams")
    for k in range(order - 1, 0, -1):
        mask = (1 << (8 * k)) - 1
        levels[k] = materialize(levels[k + 1].groupBy(*of, F.col("key").bitwiseAND(F.lit(mask)).alias("key")).agg(F.count(F.lit(1)).alias("n")), "ngrams")
    below, parts = None, []
    for k in range(1, order + 1):
        level = levels[k].select(*of, "key", F.shiftright("key", 8).alias("context"), F.col("n").cast("double").alias("c"))
        n = [F.sum((F.col("c") == i).cast("double")) for i in range(1, 5)]
        cc = level.groupBy(*of).agg(*[x.alias(f"n{i + 1}") for i, x in enumerate(n)])
        y = F.when(F.col("n1") + 2 * F.col("n2") > 0, F.col("n1") / (F.col("n1") + 2 * F.col("n2"))).otherwise(F.lit(0.5))

        def discount(i: int, y=y):
            ratio = F.when(F.col(f"n{i}") > 0, F.col(f"n{i + 1}") / F.col(f"n{i}")).otherwise(F.lit(1.0))
            return F.least(F.greatest(i - (i + 1) * y * ratio, F.lit(0.1)), F.lit(i - 0.05))

        cc = cc.select(*of, *[discount(i).alias(f"d{i}") for i in (1, 2, 3)])
        level = level.join(F.broadcast(cc), of).withColumn("d", F.when(F.col("c") == 1, F.col("d1")).when(F.col("c") == 2, F.col("d2")).otherwise(F.col("d3")))
        # a context has 257 continuations at most, so its rows are a small window
        context = Window.partitionBy(*of, "context")
        total, mass = F.sum("c").over(context), F.sum("d").over(context)
        level = level.select(*of, "key", "context", ((F.col("c") - F.col("d")) / total).alias("p"), (mass / total).alias("gamma"), (F.col("key") == F.min("key").over(context)).alias("first"))
        if below is None:
            level = level.withColumn("p", F.col("p") + F.col("gamma") / 257)
        else:
            mask = (1 << (8 * (k - 1))) - 1
            level = level.withColumn("lower", F.col("key").bitwiseAND(F.lit(mask))).join(below, [*of, "lower"]).withColumn("p", F.col("p") + F.col("gamma") * F.col("below"))
        level = materialize(level.select(*of, "key", "context", "p", "gamma", "first"), "ngrams")
        discard(levels[k])
        below = level.select(*of, F.col("key").alias("lower"), F.col("p").alias("below"))
        parts.append(level.select(*of, F.lit(k).alias("level"), "key", F.log("p").alias("value")))
        parts.append(level.filter("first").select(*of, F.lit(-k).alias("level"), F.col("context").alias("key"), F.log("gamma").alias("value")))
    known = level.select(*of).distinct()
    parts.append(known.select(*of, F.lit(0).alias("level"), F.lit(0).cast("long").alias("key"), F.lit(float(np.log(1 / 257))).alias("value")))
    model = parts[0]
    for part in parts[1:]:
        model = model.unionByName(part)
    return model.withColumn("value", F.round(F.col("value") / STEP) * STEP)


class HashArray:
    """Keys to small whole numbers: hashes of the keys, sorted, and a directory of where each run of leading bits begins."""

    def __init__(self, keys: np.ndarray, values: np.ndarray):
        h = mixed(keys.astype(np.uint64))
        order = np.argsort(h)
        self.hashes, self.values = h[order], values[order].astype(np.int16)
        bits = max(1, int(len(keys)).bit_length())
        self.shift = np.uint64(64 - bits)
        self.starts = np.searchsorted(self.hashes, np.arange(1 << bits, dtype=np.uint64) << self.shift).astype(np.int32)
        self.hashes = np.append(self.hashes, self.hashes[-1:] if len(keys) else np.zeros(1, np.uint64))

    def find(self, keys: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(values, found) of ``keys``; a value not found is 0."""
        h = mixed(keys.astype(np.uint64))
        at = self.starts[h >> self.shift]
        seen = self.hashes[at]
        left = np.flatnonzero(seen < h)
        while len(left):
            at[left] += 1
            seen[left] = self.hashes[np.minimum(at[left], len(self.hashes) - 1)]
            left = left[(seen[left] < h[left]) & (at[left] < len(self.values))]
        found = (seen == h) & (at < len(self.values))
        return np.where(found, self.values[np.minimum(at, len(self.values) - 1)], np.int16(0)), found


class SortedModel:
    """(lang, half) -> level -> :class:`HashArray`. Travels as packed arrays, which a worker unpacks once."""

    def __init__(self, blobs: list[tuple[str, int, int, bytes, bytes]], order: int):
        self.blobs, self.order = blobs, order
        self._unpack()

    def __getstate__(self):
        return self.blobs, self.order

    def __setstate__(self, state):
        self.blobs, self.order = state
        self._unpack()

    def _unpack(self) -> None:
        parts: dict = {}
        for lang, part, level, keys, values in self.blobs:
            one = np.cumsum(np.frombuffer(zlib.decompress(keys), "<i8")), np.frombuffer(zlib.decompress(values), "<i2")
            parts.setdefault((lang, part), {}).setdefault(level, []).append(one)
        self.tables = {of: {level: HashArray(*map(np.concatenate, zip(*some, strict=True))) for level, some in levels.items()} for of, levels in parts.items()}

    def nats(self, lang: str, text: bytes) -> float | None:
        """Negative log-probability of a text under its language's model from the other half."""
        tables = self.tables.get((lang, 1 - half(text)))
        if not text or tables is None:
            return None
        total, q = 0.0, grams(text, self.order)
        for k in range(self.order, -1, -1):
            values, found = tables[k].find(q)
            total -= STEP * int(values.sum(dtype=np.int64))
            q = q[~found]
            if not len(q):
                break
            weights, _ = tables[-k].find(q >> 8)
            total -= STEP * int(weights.sum(dtype=np.int64))
            q = q & ((1 << (8 * (k - 1))) - 1)
        return total


def packed_model(model: DataFrame, rows: int, order: int) -> SortedModel:
    """The model on the driver, packed by the tasks: differences of sorted keys, and values in multiples of STEP."""

    def pack(table: pa.Table) -> pa.Table:
        keys, values = table["key"].to_numpy(), table["value"].to_numpy()
        at = np.argsort(keys)
        out = {c: [table[c][0].as_py()] for c in ("lang", "half", "level")}
        steps = np.diff(keys[at], prepend=np.int64(0)).astype("<i8"), np.rint(values[at] / STEP).astype("<i2")
        return pa.table(out | {"keys": [zlib.compress(steps[0].tobytes(), 1)], "packed": [zlib.compress(steps[1].tobytes(), 1)]}, pa.schema([("lang", pa.string()), ("half", pa.int32()), ("level", pa.int32()), ("keys", pa.binary()), ("packed", pa.binary())]))

    shard = F.pmod(F.xxhash64("key"), F.lit(rows // PACKED_ROWS + 1)).alias("shard")
    found = model.groupBy("lang", "half", "level", shard).applyInArrow(pack, "lang string, half int, level int, keys binary, packed binary")
    return SortedModel([(r[0], r[1], r[2], bytes(r[3]), bytes(r[4])) for r in found.collect()], order)


def base_counts(text: bytes) -> tuple[int, int, int, int, int]:
    """(n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words) of a text in UTF-8."""
    words = text.split()
    n = len(words)
    joined = np.frombuffer(b"".join(words), np.uint8)
    chars = int(np.count_nonzero((joined & 0xC0) != 0x80))
    symbols = sum(text.count(x) for x in _SYMBOLS)
    seen, dup = set(), 0
    for line in text.split(b"\n"):
        if line in seen:
            dup += bool(line.split())
        else:
            seen.add(line)
    repeat = 0
    if n >= 3:
        number: dict[bytes, int] = {}
        ids = np.fromiter((number.setdefault(w, len(number)) for w in words), np.int64, n)
        if len(number) < n:
            size = len(number)
            if size < 2_000_000:
                windows = (ids[:-2] * size + ids[1:-1]) * size + ids[2:]
            else:
                _, windows = np.unique(np.stack((ids[:-2], ids[1:-1], ids[2:])), axis=1, return_inverse=True)
            order = np.argsort(windows, kind="stable")
            same = np.diff(windows[order]) == 0
            twice = np.zeros(n - 2, bool)
            twice[order] = np.concatenate((same, [False])) | np.concatenate(([False], same))
            inside = np.zeros(n, bool)
            for k in range(3):
                inside[k : n - 2 + k] |= twice
            repeat = int(inside.sum())
    return n, chars, symbols, dup, repeat


_SYMBOLS = [bytes([x]) for x in SYMBOLS.tolist()]
BASE = "n_words bigint, word_chars bigint, n_symbols bigint, n_dup_lines bigint, n_repeat_words bigint"


def _counted(texts: list[bytes]) -> dict:
    names = ("n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words")
    return dict(zip(names, map(list, zip(*map(base_counts, texts), strict=True)), strict=True))


def score(docs: DataFrame, model: DataFrame, order: int = ORDER, most: int = MAX_MODEL_ROWS) -> DataFrame:
    """doc_id, lang, text_key (a digest of the text), the base counts and ``log_ppl`` (nats for each letter or digit of the text; null without text and
    where the language has no model of the other half) of every document."""
    rows = model.count()
    if rows > most:
        return score_by_join(docs, model, order)
    shared = docs.sparkSession.sparkContext.broadcast(packed_model(model, rows, order))

    def run(batches) -> Iterator[dict]:
        for batch in batches:
            texts, langs = raw(batch.column(1)), batch.column(2).to_pylist()
            nats = [shared.value.nats(lang, _prepared(t)) for lang, t in zip(langs, texts, strict=True)]
            ppl = [None if x is None else x / max(1, letters(t)) for x, t in zip(nats, texts, strict=True)]
            yield {c: batch.column(c) for c in ("doc_id", "lang", "text_key")} | _counted(texts) | {"log_ppl": ppl}

    return map_texts(_input(docs), run, f"doc_id bigint, lang string, text_key bigint, {BASE}, log_ppl double")


def _input(docs: DataFrame) -> DataFrame:
    text = F.col("text").cast("string")
    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), text.alias("text"), F.coalesce(F.col("lang").cast("string"), F.lit("")).alias("lang"), F.xxhash64(text).alias("text_key"))


def score_by_join(docs: DataFrame, model: DataFrame, order: int = ORDER) -> DataFrame:
    """As :func:`score`, for a model too large to broadcast: the n-grams of each text join the model, level by level."""
    rows = materialize(_input(docs).withColumn("row", F.monotonically_increasing_id()), "scored")

    def ngrams(batches) -> Iterator[dict]:
        for batch in batches:
            for row, text, lang in zip(batch.column(0).to_pylist(), raw(batch.column(1)), batch.column(2).to_pylist(), strict=True):
                text = _prepared(text)
                keys, n = np.unique(grams(text, order), return_counts=True)
                yield {"row": [row] * len(keys), "lang": [lang] * len(keys), "half": [1 - half(text)] * len(keys), "key": keys, "n": n}

    def base(batches) -> Iterator[dict]:
        for batch in batches:
            texts = raw(batch.column(1))
            yield {c: batch.column(c) for c in ("doc_id", "lang", "text_key", "row")} | _counted(texts) | {"letters": [max(1, letters(t)) for t in texts]}

    of = ["lang", "half", "key"]
    known = model.filter("level = 0").select("lang", "half")
    open_ = map_texts(rows.select("row", "text", "lang"), ngrams, "row bigint, lang string, half int, key bigint, n bigint").join(F.broadcast(known), ["lang", "half"], "left_semi")
    sums = None
    for k in range(order, -1, -1):
        met = materialize(open_.join(model.filter(F.col("level") == k).select(*of, "value"), of, "left"), "scored")
        hits = met.filter("value IS NOT NULL").groupBy("row").agg(F.sum(F.col("n") * F.col("value")).alias("s"))
        sums = hits if sums is None else sums.unionByName(hits)
        if k:
            missed = met.filter("value IS NULL").drop("value").withColumn("whole", F.col("key")).withColumn("key", F.shiftright("key", 8))
            missed = missed.join(model.filter(F.col("level") == -k).select(*of, "value"), of, "left")
            sums = sums.unionByName(missed.filter("value IS NOT NULL").groupBy("row").agg(F.sum(F.col("n") * F.col("value")).alias("s")))
            open_ = missed.select("row", "lang", "half", F.col("whole").bitwiseAND(F.lit((1 << (8 * (k - 1))) - 1)).alias("key"), "n")
    sums = sums.groupBy("row").agg(F.sum("s").alias("s"))
    counted = map_texts(rows.select("doc_id", "text", "lang", "text_key", "row"), base, f"doc_id bigint, lang string, text_key bigint, row bigint, {BASE}, letters bigint")
    return counted.join(sums, "row", "left").withColumn("log_ppl", -F.col("s") / F.col("letters")).drop("row", "letters", "s")


def bands(scored: DataFrame, lower: float = LOWER_BAND, upper: float = UPPER_BAND, prior: float = PRIOR_DOCUMENTS) -> DataFrame:
    """(lang, low, high): bands of ``log_ppl`` around a language's median, over the documents that pass the base rules.

    A language's deviation is drawn towards that of all languages (the mean, each document counting alike) as if ``prior``
    documents had shown it, so a language of few documents has bands too, about as wide as others'.
    """
    passed = scored.filter(~_base_failed() & F.col("log_ppl").isNotNull())
    q = passed.groupBy("lang").agg(F.percentile_approx("log_ppl", F.array(F.lit(0.25), F.lit(0.5), F.lit(0.75)), 10000).alias("q"), F.count(F.lit(1)).alias("n"))
    q = q.select("lang", "n", F.col("q")[1].alias("median"), ((F.col("q")[2] - F.col("q")[0]) / 1.349).alias("own"))
    mean = q.agg((F.sum(F.col("n") * F.col("own")) / F.sum("n")).alias("mean"))
    q = q.crossJoin(F.broadcast(mean)).withColumn("wide", F.greatest((F.col("n") * F.col("own") + prior * F.col("mean")) / (F.col("n") + prior), F.lit(0.01)))
    return q.select("lang", (F.col("median") - lower * F.col("wide")).alias("low"), (F.col("median") + upper * F.col("wide")).alias("high"))


def _base_failed():
    return (F.col("n_words") < 50) | (100 * F.col("n_repeat_words") > 50 * F.col("n_words"))


def quality_rules(docs: DataFrame, order: int = ORDER) -> DataFrame:
    """Every document with its counts, ``text_key``, ``log_ppl``, ``base_failed`` and ``kept``.

    ``docs`` has doc_id, text and, if languages are known, lang; other columns are ignored. Null and empty texts
    have no words, so they fail the base rules. A null language is one of its own (''). Repeated rows stay. An empty
    table gives an empty result. Where the other half of the documents has none in a text's language there is no
    model to judge by, and the base rules alone decide.
    """
    if "lang" not in docs.columns:
        docs = docs.withColumn("lang", F.lit(None).cast("string"))
    model = materialize(kneser_ney(count_ngrams(docs, order), order), "ngrams")
    scored = materialize(score(docs, model, order), "scored")
    judged = scored.withColumn("base_failed", _base_failed()).join(F.broadcast(materialize(bands(scored), "bands")), "lang", "left")
    inside = F.coalesce((F.col("log_ppl") >= F.col("low")) & (F.col("log_ppl") <= F.col("high")), F.lit(True))
    return judged.withColumn("kept", ~F.col("base_failed") & inside)


def op9_quality_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    judged = quality_rules(load(spark, sf_dir, "documents"))
    return judged.select("doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", "kept", "log_ppl", "lang")
