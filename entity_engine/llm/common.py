"""Shared pieces of the text operators."""

from __future__ import annotations

import contextlib
import ctypes
import gc
from collections import Counter
from collections.abc import Callable, Iterator
from itertools import chain

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from entity_engine.sources.tables import materialize

#: Rows of an Arrow batch on its way to Python: texts are long, and a task holds several batches at a time.
BATCH_ROWS = 700
#: Rows a slice of an Arrow batch may have, and bytes of text after which a slice ends.
SLICE_ROWS, SLICE_BYTES = 2048, 8 << 20
#: Entries after which a word memo starts afresh. A memo only saves time: its content never changes a result.
MEMO_ENTRIES = 300_000


def load(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


class Memo(dict):
    """word -> value by ``make``; starts afresh beyond MEMO_ENTRIES so that memory stays bounded."""

    def __init__(self, make: Callable, entries: int = MEMO_ENTRIES):
        super().__init__()
        self.make, self.entries = make, entries

    def __missing__(self, key):
        value = self.make(key)
        if len(self) >= self.entries:
            self.clear()
        self[key] = value
        return value


class Vocabulary:
    """token -> row of tables that a subclass keeps. Tokens new in a slice of texts are learned together, so that
    the work on them is vectorised; rows are forgotten, between slices only, beyond ``entries``."""

    def __init__(self, entries: int = MEMO_ENTRIES):
        self.known, self.entries = {}, entries
        self.clear()

    def clear(self) -> None:
        self.known.clear()

    def learn(self, tokens: list) -> None:
        """Give each token a row (an entry in ``known``)."""
        raise NotImplementedError

    def rows(self, tokens: pa.ListArray) -> list[np.ndarray]:
        """The rows of each text's tokens, empty tokens left out. Tokens are numbered by Arrow; Python sees each
        different token of the slice once."""
        if len(self.known) > self.entries:
            self.clear()
        coded = tokens.flatten().dictionary_encode()
        unique = coded.dictionary.to_pylist()
        fresh = list(set(unique) - self.known.keys() - {""})
        if fresh:
            self.learn(fresh)
        place = np.fromiter((self.known.get(t, -1) for t in unique), np.int32, len(unique))
        flat_rows = place[coded.indices.to_numpy(zero_copy_only=False)] if len(unique) else np.zeros(0, np.int32)
        offsets = tokens.offsets.to_numpy() - (tokens.offsets[0].as_py() if len(tokens.offsets) else 0)
        filled = flat_rows >= 0
        if not filled.all():
            offsets = np.concatenate(([0], np.cumsum(filled)))[offsets]
            flat_rows = flat_rows[filled]
        return [flat_rows[a:b] for a, b in zip(offsets[:-1].tolist(), offsets[1:].tolist(), strict=True)]


def split(texts: pa.Array | list) -> pa.ListArray:
    """Tokens of each text, by white space. Nulls have none."""
    return pc.utf8_split_whitespace(pc.fill_null(texts if isinstance(texts, pa.Array) else pa.array(texts, pa.string()), ""))


def grown(table: np.ndarray, rows: np.ndarray) -> np.ndarray:
    return np.concatenate((table, rows)) if len(rows) else table


def added(held: tuple[np.ndarray, np.ndarray] | None, keys: np.ndarray, n: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Sorted different keys with their counts, and more of the same, as one."""
    if held is None or not len(held[0]):
        return keys, n
    both = np.concatenate((held[0], keys))
    order = np.argsort(both, kind="stable")
    both, counts = both[order], np.concatenate((held[1], n))[order]
    starts = np.flatnonzero(np.concatenate(([True], both[1:] != both[:-1])))
    return both[starts], np.add.reduceat(counts, starts)


_K1, _K2, _K3 = (np.uint64(x) for x in (0x9E3779B97F4A7C15, 0xBF58476D1CE4E5B9, 0x94D049BB133111EB))


def mixed(x: np.ndarray) -> np.ndarray:
    x = (x ^ (x >> np.uint64(30))) * _K2
    x = (x ^ (x >> np.uint64(27))) * _K3
    return x ^ (x >> np.uint64(31))


def hashed_grams(words: list[str], lengths: tuple, buckets: int, affixes: int = 0) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(bucket, word's place) of the features of all ``words``, and each word's own bucket, all computed together:
    the word, its character n-grams of ``lengths`` with end marks, and its prefixes and suffixes up to ``affixes``."""
    codes = np.frombuffer("".join(f"\x02{w}\x03" for w in words).encode("utf-32-le", "surrogatepass"), np.uint32).astype(np.uint64)
    sizes = np.fromiter(map(len, words), np.int64, len(words)) + 2
    starts = np.cumsum(sizes) - sizes
    word = np.repeat(np.arange(len(words)), sizes)
    at = np.arange(len(codes)) - starts[word]
    left = sizes[word] - at

    def bucket(h: np.ndarray) -> np.ndarray:
        return (mixed(h) % np.uint64(buckets)).astype(np.int64)

    def sums(of: np.ndarray) -> np.ndarray:
        """A hash of each word's characters (those where ``of`` holds) and their places."""
        parts = np.where(of, mixed(codes * _K1 + at.astype(np.uint64)), np.uint64(0))
        return np.add.reduceat(parts, starts)

    own = bucket(sums(np.ones(len(codes), bool)) + _K3) if len(words) else np.zeros(0, np.int64)
    found, places = [own], [np.arange(len(words))]
    for n in lengths:
        ok = np.flatnonzero(left >= n)
        h = np.full(len(ok), n, np.uint64)
        for k in range(n):
            h = mixed(h * _K1 + codes[ok + k])
        found.append(bucket(h))
        places.append(word[ok])
    for k in range(1, affixes + 1 if len(words) else 0):
        inner = (at > 0) & (left > 1)
        found.append(bucket(sums(inner & (at <= k)) * _K1 + np.uint64(100 + k)))
        # suffix characters are placed from the word's end
        tail = np.where(inner & (left <= k + 1), mixed(codes * _K1 + left.astype(np.uint64)), np.uint64(0))
        found.append(bucket(np.add.reduceat(tail, starts) * _K1 + np.uint64(200 + k)))
        places += [np.arange(len(words))] * 2
    return np.concatenate(found), np.concatenate(places), own


def crc_mod(column: str, n: int) -> Column:
    """crc32 of the id as text, modulo ``n``; null ids count as the empty text."""
    return F.pmod(F.crc32(F.coalesce(F.col(column).cast("string"), F.lit("")).cast("binary")), F.lit(n))


def slices(batches: Iterator[pa.RecordBatch], text: int = 1) -> Iterator[pa.RecordBatch]:
    """Batches cut by rows and by bytes of the text column, so that a run of long texts stays small."""
    for batch in batches:
        column, start, held = batch.column(text), 0, 0
        sizes = pc.fill_null(pc.binary_length(column), 0).to_pylist()
        for i, size in enumerate(sizes):
            if i > start and (i - start >= SLICE_ROWS or held + size > SLICE_BYTES):
                yield batch.slice(start, i - start)
                start, held = i, 0
            held += size
        if start < len(sizes):
            yield batch.slice(start)


def strings(column: pa.Array) -> list[str]:
    """Texts, null as the empty one."""
    return [x or "" for x in column.to_pylist()]


def raw(column: pa.Array) -> list[bytes]:
    """UTF-8 bytes, null as the empty ones."""
    return [x or b"" for x in column.cast(pa.binary() if pa.types.is_string(column.type) else pa.large_binary()).to_pylist()]


def flat(parts):
    return chain.from_iterable(parts)


#: The column that carries a whole input row through an operator, out of the way of its own columns.
ROW = "__row"


def packed(docs: DataFrame) -> DataFrame:
    """doc_id, text, lang (null if ``docs`` has none) and the whole row as a struct."""
    lang = F.col("lang") if "lang" in docs.columns else F.lit(None).cast("string").alias("lang")
    return docs.select("doc_id", "text", lang, F.struct(*[F.col(f"`{c}`") for c in docs.columns]).alias(ROW))


def unpacked(df: DataFrame, text: Column | None = None) -> DataFrame:
    """The rows that :func:`packed` carries, with another text (and its length in n_chars) if given."""
    fields = {f.name: F.col(ROW)[f.name].alias(f.name) for f in df.schema[ROW].dataType.fields}
    if text is not None:
        fields["text"] = text.alias("text")
        if "n_chars" in fields:
            kind = df.schema[ROW].dataType["n_chars"].dataType
            changed = ~text.eqNullSafe(F.col(ROW)["text"])
            fields["n_chars"] = F.when(changed, F.length(text).cast(kind)).otherwise(F.col(ROW)["n_chars"]).alias("n_chars")
    return df.select(*fields.values())


def schema_of(ddl: str, df: DataFrame | None = None, keep: tuple | list = ()) -> T.StructType:
    """The columns of ``ddl`` and those of ``df`` named in ``keep``."""
    return T.StructType([*T._parse_datatype_string(ddl).fields, *[T.StructField(c, df.schema[c].dataType) for c in keep]])


_KEPT: dict = {}


def kept(key: tuple, make: Callable):
    """What ``make`` gives, made once in a worker process for the tasks of one map. A worker serves many tasks and, in a pipeline,
    one operator after the other: see :func:`_begin`."""
    if key not in _KEPT:
        _KEPT[key] = make()
    return _KEPT[key]


def _begin(name: str) -> None:
    """What a worker keeps of the last map goes when another one begins; Arrow's memory comes from where it can be given back to."""
    pa.set_memory_pool(pa.system_memory_pool())
    if _KEPT.get("map") != name:
        _KEPT.clear()
        _KEPT["map"] = name
        _release()


def _release() -> None:
    """Give the memory that a task has freed back to the system: the worker lives on."""
    gc.collect()
    pa.default_memory_pool().release_unused()
    with contextlib.suppress(OSError, AttributeError):
        ctypes.CDLL("libc.so.6").malloc_trim(0)


def map_texts(df: DataFrame, fn: Callable[[Iterator[pa.RecordBatch]], Iterator[dict]], schema: str | T.StructType) -> DataFrame:
    """``df`` through an Arrow map. ``fn`` gets slices (see :func:`slices`; the text is column 1) and yields
    dicts of columns."""
    schema = schema_of(schema) if isinstance(schema, str) else schema
    rows = "spark.sql.execution.arrow.maxRecordsPerBatch"  # a run-time setting; a lower one of the session stays
    if not 0 < int(df.sparkSession.conf.get(rows)) <= BATCH_ROWS:
        df.sparkSession.conf.set(rows, str(BATCH_ROWS))
    arrow = pa.schema([(f.name, _arrow(f.dataType)) for f in schema.fields])

    name = f"{fn.__module__}.{fn.__qualname__}"

    def run(batches):
        _begin(name)
        for out in fn(slices(batches)):
            yield pa.RecordBatch.from_arrays([_as(out[f.name], f.type) for f in arrow], schema=arrow)
        _release()

    return df.mapInArrow(run, schema)


def _as(values, kind: pa.DataType) -> pa.Array:
    if isinstance(values, pa.ChunkedArray):
        values = values.combine_chunks()
    return values.cast(kind) if isinstance(values, pa.Array) else pa.array(values, kind)


def _arrow(kind: T.DataType) -> pa.DataType:
    from pyspark.sql.pandas.types import to_arrow_type

    return to_arrow_type(kind)


#: Labelled rows of all labels together, and bytes of text of each label, that a training sample may have.
SAMPLE_ROWS, SAMPLE_BYTES = 50_000, 8 << 20


def training_texts(docs: DataFrame, labelled: DataFrame, label: str, per_label: int, per_bytes: int = SAMPLE_BYTES) -> list[tuple]:
    """The bounded training sample, whole texts with their labels, on the driver.

    Of each label the ``per_label`` rows (fewer, if the labels are so many that they would be more than SAMPLE_ROWS) whose ids have the lowest
    hashes, leaving out a row whose text no longer fits in ``per_bytes``. The labels' counts tell up to which hash rows can be among
    them, so no window or sort sees all rows of a label; an id counts once, with its least label.
    """
    spark = docs.sparkSession
    rows = labelled.filter(F.col("doc_id").isNotNull() & F.col(label).isNotNull()).select(F.col("doc_id").cast("long").alias("doc_id"), F.col(label).alias("label"))
    counts = rows.groupBy("label").agg(F.approx_count_distinct("doc_id", 0.02).alias("n"))
    many = max(1, counts.count())
    few = max(1, min(per_label, SAMPLE_ROWS // many))
    cut = counts.select("label", F.least(F.lit(1.0), (1.15 * few + 6 * few**0.5 + 20) / F.col("n")).alias("cut"))
    place = F.pmod(F.xxhash64("doc_id", F.lit(11)), F.lit(1 << 30))
    near = rows.join(F.broadcast(cut), "label").withColumn("place", place).filter(F.col("place") <= F.col("cut") * (1 << 30))
    near = near.groupBy("doc_id", "place").agg(F.min("label").alias("label"))
    chosen, taken = {}, Counter()
    for r in sorted(near.collect(), key=lambda r: (r["place"], r["doc_id"])):
        if taken[r["label"]] < few:
            taken[r["label"]] += 1
            chosen[r["doc_id"]] = r["label"]
    if not chosen:
        return []
    ids = spark.createDataFrame([(k,) for k in chosen], "doc_id bigint")
    text = F.coalesce(F.col("text").cast("string"), F.lit(""))
    got = docs.select(F.col("doc_id").cast("long").alias("doc_id"), text.alias("text")).join(F.broadcast(ids), "doc_id", "left_semi").groupBy("doc_id").agg(F.min("text").alias("text"))
    got = materialize(got.withColumn("size", F.octet_length("text")), "sample")
    size = {r["doc_id"]: r["size"] for r in got.select("doc_id", "size").collect()}
    fits, held = [], Counter()
    for i, y in chosen.items():
        if i in size and held[y] + size[i] <= per_bytes:
            held[y] += size[i]
            fits.append((i,))
    if not fits:
        return []
    texts = {r["doc_id"]: r["text"] for r in got.join(F.broadcast(spark.createDataFrame(fits, "doc_id bigint")), "doc_id", "left_semi").select("doc_id", "text").collect()}
    return [(texts[i], chosen[i]) for i in sorted(texts)]


def has_letter(word: str) -> bool:
    """By the definition of str.isalpha, which is narrower than that of regular expressions (no fractions, no circled digits)."""
    return word.isalpha() or any(map(str.isalpha, word))
