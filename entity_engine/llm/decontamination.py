"""Benchmark decontamination with an FM-index for each training shard.

A shard's documents become one integer string. Its symbols are the benchmark's words; every run of
other words is one separator, since no occurrence can cross it, and so is a run of benchmark words
shorter than the shortest window. The string's suffix order gives the Burrows-Wheeler transform, held
in a wavelet tree for rank; windows are searched backwards, located by sampled suffix positions, and
their spans merged for each document.
"""

from __future__ import annotations

import re
from collections.abc import Iterator
from itertools import repeat

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from entity_engine.llm.common import load, map_texts, raw, schema_of
from entity_engine.sources.tables import materialize

WINDOW = 10
#: Every so many positions of a shard's string, the suffix position is kept.
SAMPLE = 16
#: Words of documents that make up a shard.
SHARD_WORDS = 1 << 19
#: Benchmark text that one pass over the documents holds: a larger benchmark takes several passes, each with a part of its items.
PART_BYTES = 4 << 20

_OUT = [c for r in (range(0x00, 0x30), range(0x3A, 0x61), range(0x7B, 0x80)) for c in r if not 0x41 <= c <= 0x5A]
#: Bytes to bytes: A-Z in lower case, what is no part of a word to a blank. UTF-8 bytes from 0x80 stay.
TABLE = bytes(c + 32 if 0x41 <= c <= 0x5A else 32 if c in _OUT else c for c in range(256))


def words(text: bytes) -> list[bytes]:
    return text.translate(TABLE).split()


class WaveletTree:
    """rank(symbol, i) over an integer array, as a wavelet matrix: one bit vector a level, counts each 64 bits."""

    def __init__(self, symbols: np.ndarray, sigma: int):
        self.levels = max(1, int(sigma - 1).bit_length())
        self.bits, self.zeros = [], []
        current = symbols
        for level in reversed(range(self.levels)):
            bit = (current >> level & 1).astype(bool)
            self.bits.append(np.concatenate(([0], np.cumsum(bit, dtype=np.int32))))
            self.zeros.append(int(len(bit) - self.bits[-1][-1]))
            current = np.concatenate((current[~bit], current[bit]))

    def rank(self, symbol: np.ndarray, at: np.ndarray) -> np.ndarray:
        """How often each symbol stands before each position."""
        start = np.zeros_like(at)
        for k, level in enumerate(reversed(range(self.levels))):
            ones, one = self.bits[k], (symbol >> level & 1).astype(bool)
            at = np.where(one, self.zeros[k] + ones[at], at - ones[at])
            start = np.where(one, self.zeros[k] + ones[start], start - ones[start])
        return at - start

    def access(self, at: np.ndarray) -> np.ndarray:
        out = np.zeros_like(at)
        for k in range(self.levels):
            ones = self.bits[k]
            bit = ones[at + 1] - ones[at]
            out = out << 1 | bit
            at = np.where(bit == 1, self.zeros[k] + ones[at], at - ones[at])
        return out


def suffix_array(s: np.ndarray) -> np.ndarray:
    """By prefix doubling; settled suffixes are left out of later rounds."""
    n = len(s)
    order = np.argsort(s, kind="stable")
    rank = np.empty(n, np.int64)
    sorted_s = s[order]
    head = np.concatenate(([0], np.flatnonzero(sorted_s[1:] != sorted_s[:-1]) + 1))
    rank[order] = np.repeat(head, np.diff(np.append(head, n)))
    k = 1
    while True:
        counts = np.diff(np.append(head, n))
        open_heads = head[counts > 1]
        if not len(open_heads):
            return order
        sizes = counts[counts > 1]
        at = np.repeat(open_heads, sizes) + (np.arange(sizes.sum()) - np.repeat(np.cumsum(sizes) - sizes, sizes))
        who = order[at]
        nxt = who + k
        second = np.where(nxt < n, rank[np.minimum(nxt, n - 1)] + 1, 0)
        first = np.repeat(open_heads, sizes)
        by = np.lexsort((second, first))
        who, first, second = who[by], first[by], second[by]
        order[at] = who
        new = np.concatenate(([True], (first[1:] != first[:-1]) | (second[1:] != second[:-1])))
        rank[who] = np.repeat(at[new], np.diff(np.append(np.flatnonzero(new), len(at))))
        head = np.unique(np.concatenate((head[counts == 1], at[new])))
        k *= 2


_SEPARATOR = np.array([1], np.int32)


class FMIndex:
    """Over an integer string whose symbols are 1..sigma-1; 0 ends it."""

    def __init__(self, s: np.ndarray, sigma: int, sample: int = SAMPLE):
        s = np.append(s, 0).astype(np.int64)
        sa = suffix_array(s)
        self.n = len(s)
        self.tree = WaveletTree(s[sa - 1], sigma)
        self.first = np.concatenate(([0], np.cumsum(np.bincount(s, minlength=sigma))))
        kept = sa % sample == 0
        self.kept = np.concatenate(([0], np.cumsum(kept, dtype=np.int64)))
        self.positions = sa[kept]

    def search(self, patterns: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """[low, high) for each row of ``patterns``, searched backwards together."""
        low, high = np.zeros(len(patterns), np.int64), np.full(len(patterns), self.n, np.int64)
        for column in patterns.T[::-1]:
            open_ = high > low
            if not open_.any():
                break
            c = column[open_]
            low[open_] = self.first[c] + self.tree.rank(c, low[open_])
            high[open_] = self.first[c] + self.tree.rank(c, high[open_])
        return low, np.maximum(high, low)

    def locate(self, rows: np.ndarray) -> np.ndarray:
        """Positions in the string: walk back to a sampled one."""
        out, steps, todo, at = np.zeros(len(rows), np.int64), 0, np.arange(len(rows)), rows.copy()
        while len(todo):
            hit = self.kept[at + 1] > self.kept[at]
            out[todo[hit]] = self.positions[self.kept[at[hit]]] + steps
            todo, at = todo[~hit], at[~hit]
            if len(todo):
                c = self.tree.access(at)
                at = self.first[c] + self.tree.rank(c, at)
            steps += 1
        return out


class Phrases:
    """The benchmark's windows as symbol rows, grouped by length, each with the items it stands in."""

    def symbols(self, text: bytes) -> np.ndarray:
        """A document's words as symbols, 1 for each word that the benchmark lacks."""
        found = words(text)
        return np.fromiter(map(self.vocabulary.get, found, repeat(1)), np.int32, len(found))

    def __init__(self, items: list[tuple], window: int):
        vocabulary: dict[bytes, int] = {}
        found: dict[tuple, set] = {}
        for item_id, text in items:
            row = [vocabulary.setdefault(w, len(vocabulary) + 2) for w in words(text)]
            width = min(window, len(row))
            for i in range(len(row) - width + 1) if row else ():
                found.setdefault(tuple(row[i : i + width]), set()).add(str(item_id))
        self.vocabulary, self.sigma = vocabulary, len(vocabulary) + 2
        self.groups = []
        for width in sorted({len(k) for k in found}):
            keys = sorted(k for k in found if len(k) == width)
            self.groups.append((width, np.array(keys, np.int64), [found[k] for k in keys]))
        self.shortest = min((g[0] for g in self.groups), default=0)


def shard_hits(texts: list[np.ndarray], phrases: Phrases) -> list[tuple[np.ndarray, set]]:
    """(merged spans [start, end) of words, item ids) for each document (its symbols) of a shard."""
    parts, places, docs = [], [], []
    for k, symbols in enumerate(texts):
        if not phrases.shortest or len(symbols) < phrases.shortest:
            continue
        other = np.flatnonzero(symbols == 1)
        starts, ends = np.concatenate(([0], other + 1)), np.append(other, len(symbols))
        long = ends - starts >= phrases.shortest
        for a, b in zip(starts[long].tolist(), ends[long].tolist(), strict=True):
            parts += [symbols[a:b], _SEPARATOR]
            places.append(np.arange(a, b + 1))
            docs.append((k, b - a + 1))
    out = [(np.zeros((0, 2), np.int64), set()) for _ in texts]
    if not parts:
        return out
    place = np.concatenate(places)
    doc = np.repeat([d for d, _ in docs], [n for _, n in docs])
    index = FMIndex(np.concatenate(parts), phrases.sigma)
    spans = []
    for width, rows, items in phrases.groups:
        low, high = index.search(rows)
        hit = np.flatnonzero(high > low)
        counts = high[hit] - low[hit]
        at = np.repeat(low[hit], counts) + (np.arange(counts.sum()) - np.repeat(np.cumsum(counts) - counts, counts))
        where = index.locate(at)
        who = doc[where]
        spans.append(np.stack((who, place[where], place[where] + width), axis=1))
        for d, p in np.unique(np.stack((who, np.repeat(hit, counts)), axis=1), axis=0).tolist():
            out[d][1].update(items[p])
    spans = np.concatenate(spans)
    spans = spans[np.lexsort((spans[:, 1], spans[:, 0]))]
    for d in np.unique(spans[:, 0]).tolist():
        of = spans[spans[:, 0] == d, 1:]
        reach = np.maximum.accumulate(of[:, 1])
        new = np.concatenate(([True], of[1:, 0] > reach[:-1]))
        last = np.append(np.flatnonzero(new)[1:] - 1, len(of) - 1)
        out[d] = (np.stack((of[new, 0], reach[last]), axis=1), out[d][1])
    return out


def _parts(benchmark: DataFrame) -> list[DataFrame]:
    """(item_id, text) in parts of about PART_BYTES or less; an item lies in one part."""
    bench = benchmark.select(F.col("item_id"), F.coalesce(F.col("text"), F.lit("")).alias("text")).filter(F.col("item_id").isNotNull())
    size = bench.agg(F.sum(F.octet_length("text"))).first()[0] or 0
    n = size // PART_BYTES + 1
    return [bench.filter(F.pmod(F.xxhash64("item_id", "text"), F.lit(n)) == k) for k in range(n)] if n > 1 else [bench]


def merged(spans: list) -> list:
    """Spans [start, end) as a sorted list in which none overlap or touch."""
    out: list = []
    for start, end in sorted(spans):
        if out and start <= out[-1][1]:
            out[-1][1] = max(out[-1][1], end)
        else:
            out.append([start, end])
    return out


SCHEMA = "doc_id bigint, n_words bigint, n_hit bigint, items array<string>, spans array<array<bigint>>"


def decontaminate(docs: DataFrame, benchmark: DataFrame, window: int = WINDOW, keep: tuple = (), clean: bool = False) -> DataFrame:
    """One row a document: n_words, n_hit (words inside any occurrence), items (ids, sorted as text) and spans
    (merged, in words, end exclusive); with ``clean`` also clean_text, the text without the spans.

    ``docs`` has doc_id and text, ``benchmark`` item_id and text; further columns are ignored unless named in
    ``keep``. Null and empty texts have no words and no hits; an item without words has no window; repeated rows
    and items are each kept. Items of fewer words than ``window`` are one window. The benchmark is broadcast,
    in parts of about PART_BYTES and one pass over the documents for each: a pass adds its part's items and spans to
    what the passes before found. Documents are not shuffled, a task indexes its rows in shards of about SHARD_WORDS words.
    """
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"), *keep)
    parts = _parts(benchmark)
    for k, part in enumerate(parts[:-1]):
        rows = materialize(_one_pass(rows, part, window, keep, k > 0, False, True), "decontaminated")
    return _one_pass(rows, parts[-1], window, keep, len(parts) > 1, clean, False)


def _one_pass(rows: DataFrame, items: DataFrame, window: int, keep: tuple, before: bool, clean: bool, text: bool) -> DataFrame:
    """One part of the benchmark against all documents. ``before``: ``rows`` has __items and __spans of earlier parts, which are
    added to; ``text``: the result goes to another pass, as (doc_id, text, kept columns, __items, __spans)."""
    shared = rows.sparkSession.sparkContext.broadcast(Phrases([(r[0], r[1].encode()) for r in items.toLocalIterator()], window))
    found = ("__items", "__spans")

    def run(batches) -> Iterator[dict]:
        phrases, held, n = shared.value, [], 0

        def column(name) -> pa.ChunkedArray:
            return pa.chunked_array([batch.column(name) for batch, _ in held])

        def flush() -> dict:
            split = [t for _, texts in held for t in texts]
            hits = shard_hits(split, phrases)
            ids, spans = [sorted(x) for _, x in hits], [s.tolist() for s, _ in hits]
            if before:
                ids = [sorted({*a, *b}) for a, b in zip(column("__items").to_pylist(), ids, strict=True)]
                spans = [merged(a + b) for a, b in zip(column("__spans").to_pylist(), spans, strict=True)]
            out = {name: column(name) for name in ("doc_id", *keep)}
            if text:
                return out | {"text": column("text"), "__items": ids, "__spans": spans}
            out |= {"n_words": [len(t) for t in split], "n_hit": [sum(e - s for s, e in of) for of in spans], "items": ids, "spans": spans}
            if clean:
                out["clean_text"] = [remove_spans(t, of) for t, of in zip(column("text").to_pylist(), spans, strict=True)]
            return out

        for batch in batches:
            texts = [phrases.symbols(t) for t in raw(batch.column(1))]
            held.append((batch, texts))
            n += sum(map(len, texts))
            if n >= SHARD_WORDS:
                yield flush()
                held, n = [], 0
        if held:
            yield flush()

    rows = rows.select("doc_id", "text", *keep, *found * before)
    kept = schema_of(SCHEMA + ", clean_text string" * clean, rows, keep)
    if text:
        kept = schema_of("doc_id bigint, text string, __items array<string>, __spans array<array<bigint>>", rows, keep)
    return map_texts(rows, run, kept)


#: A word in a text whose letters keep their case.
_CASED = re.compile(r"[^\x00-\x2F\x3A-\x40\x5B-\x60\x7B-\x7F]+")


def remove_spans(text: str | None, spans: list) -> str | None:
    """The text without the words of ``spans`` and what stands between them."""
    if not text or not spans:
        return text
    places = [m.span() for m in _CASED.finditer(text)]
    out, at = [], 0
    for start, end in spans:
        out.append(text[at : places[start][0]])
        at = places[end - 1][1]
    return "".join([*out, text[at:]])


def op8_decontamination(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = decontaminate(load(spark, sf_dir, "documents"), load(spark, sf_dir, "benchmark"))
    return found.select(
        "doc_id", "n_words", "n_hit", F.size("items").cast("long").alias("n_items"),
        F.sha2(F.array_join("items", ",").cast("binary"), 256).alias("items_sha256"), (F.col("n_hit") > 0).alias("contaminated"),
    )


#: The same rows in DuckDB: windows of every item length, joined on their words.
OP8_SQL = r"""
WITH dw AS (SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+') AS w FROM documents),
bw AS (SELECT item_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+') AS w FROM benchmark),
bi AS (SELECT item_id, w, least(10, len(w)) AS k FROM bw WHERE len(w) > 0),
win AS (SELECT DISTINCT item_id, k, array_to_string(w[i : i + k - 1], ' ') AS s FROM (SELECT item_id, w, k, unnest(range(1, len(w) - k + 2)) AS i FROM bi)),
dwin AS (SELECT doc_id, i, k, array_to_string(w[i : i + k - 1], ' ') AS s FROM (SELECT doc_id, w, k, unnest(range(1, len(w) - k + 2)) AS i FROM dw, (SELECT DISTINCT k FROM bi) WHERE len(w) >= k)),
hit AS (SELECT DISTINCT doc_id, i, dwin.k, item_id FROM dwin JOIN win ON dwin.s = win.s AND dwin.k = win.k),
pos AS (SELECT doc_id, count(DISTINCT p) AS n_hit FROM (SELECT doc_id, unnest(range(i, i + k)) AS p FROM hit) GROUP BY doc_id),
it AS (SELECT doc_id, count(*) AS n_items, string_agg(item_id, ',' ORDER BY item_id) AS ids FROM (SELECT DISTINCT doc_id, CAST(item_id AS VARCHAR) AS item_id FROM hit) GROUP BY doc_id)
SELECT dw.doc_id, CAST(len(w) AS BIGINT) AS n_words, CAST(coalesce(n_hit, 0) AS BIGINT) AS n_hit, CAST(coalesce(n_items, 0) AS BIGINT) AS n_items,
  sha256(coalesce(ids, '')) AS items_sha256, coalesce(n_hit, 0) > 0 AS contaminated
FROM dw LEFT JOIN pos ON pos.doc_id = dw.doc_id LEFT JOIN it ON it.doc_id = dw.doc_id
"""
