"""Words of a record and the integers that stand for them."""

from __future__ import annotations

import hashlib
import re

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

_WORD = re.compile("[a-z0-9]+")


class _Digests(dict):
    """Words and their :func:`h8`; forgotten when there are too many to hold."""

    def __missing__(self, word: str) -> int:
        if len(self) >= 1 << 19:
            self.clear()
        self[word] = found = int.from_bytes(hashlib.md5(word.encode()).digest()[:4], "big")
        return found


_KNOWN = _Digests()


def _digests(texts: pa.Array) -> pa.Array:
    """The sorted different word integers of each text."""
    sets = [np.array(sorted({_KNOWN[w] for w in set(_WORD.findall(text.lower()))}), dtype=np.int64) if text else np.empty(0, np.int64) for text in texts.to_pylist()]
    offsets = np.cumsum([0, *map(len, sets)], dtype=np.int32)
    return pa.ListArray.from_arrays(pa.array(offsets), pa.array(np.concatenate(sets) if sets else np.empty(0, np.int64)))


def h8(text: Column) -> Column:
    """The first 32 bits of md5 as a long: stateless, equal in any engine."""
    return F.conv(F.substring(F.md5(text), 1, 8), 16, 10).cast("long")


def words(text: Column) -> Column:
    """Distinct ASCII words of a lower-cased text; null gives an empty array."""
    return F.array_distinct(F.regexp_extract_all(F.lower(F.coalesce(text, F.lit(""))), F.lit("([a-z0-9]+)"), 1))


def word_ids(df: DataFrame, mode: str = "digest") -> DataFrame:
    """``(rid, text)`` to ``(rid, words ARRAY<BIGINT>)``.

    ``digest`` hashes each word by itself, without a shuffle, in Python, where a worker keeps the digests of words it has met. ``dictionary`` numbers the
    distinct words densely, which needs the corpus vocabulary: one shuffle and a join.
    """
    if mode == "digest":
        return df.select("rid", F.arrow_udf(_digests, "array<bigint>")("text").alias("words"))
    exploded = df.select("rid", F.explode_outer(words(F.col("text"))).alias("word"))
    joined = exploded.join(word_dictionary(df), "word", "left")
    return joined.groupBy("rid").agg(F.array_sort(F.collect_set("wid")).alias("words"))


def word_dictionary(df: DataFrame) -> DataFrame:
    """``(word, wid)``: each distinct word with a unique integer.

    The integer joins the range partition's ordinal with the row inside it, so numbering is parallel.
    """
    distinct = df.select(F.explode(words(F.col("text"))).alias("word")).distinct()
    return distinct.repartitionByRange("word").sortWithinPartitions("word").select("word", F.monotonically_increasing_id().alias("wid"))


def jaccard(a: Column, b: Column) -> Column:
    """Jaccard similarity of two duplicate-free arrays; 0 when both are empty."""
    both = F.size(F.array_intersect(a, b))
    union = F.size(a) + F.size(b) - both
    return F.when(union == 0, F.lit(0.0)).otherwise(both / union)
