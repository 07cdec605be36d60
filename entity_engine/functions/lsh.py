"""Min-hash signatures and their banding into bucket ids."""

from __future__ import annotations

import hashlib
from collections.abc import Iterator
from dataclasses import dataclass
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

#: The first prime above 2**32: distinct 32-bit word integers stay distinct.
MODULUS = 4294967311


def _h8(text: str) -> int:
    return int(hashlib.md5(text.encode()).hexdigest()[:8], 16)


@dataclass(frozen=True)
class HashFamily:
    """``a`` hashes in each of ``b`` bands, drawn from ``seed``."""

    a: int = 3
    b: int = 30
    seed: int = 42

    @property
    def coefficients(self) -> list[tuple[int, int]]:
        return [(_h8(f"s:{self.seed}:{k}") % 2147483647 + 1, _h8(f"z:{self.seed}:{k}") % 2147483648) for k in range(self.a * self.b)]


def collision_probability(j: float, a: int, b: int) -> float:
    """Chance that two sets of Jaccard similarity ``j`` meet in some band."""
    return 1 - (1 - j**a) ** b


def minhash_native(words: Column, family: HashFamily) -> Column:
    """The signature as one expression: no shuffle and no Python, but interpreted lambdas."""


    def least(s: int, z: int) -> Column:
        return F.array_min(F.transform(words, lambda x: (x * F.lit(s) + F.lit(z)) % F.lit(MODULUS)))

    return F.array(*[least(s, z) for s, z in family.coefficients])


@lru_cache
def _draws(family: HashFamily) -> tuple[np.ndarray, np.ndarray]:
    s, z = (np.array(x, dtype=np.uint64)[:, None] for x in zip(*family.coefficients, strict=True))
    return s, z


def signature(x: np.ndarray, family: HashFamily) -> np.ndarray:
    """The least of each hash over word integers (uint64, at least one); blocks keep the matrix small for very long records."""
    s, z = _draws(family)
    parts = [((s * x[None, i : i + 4096] + z) % np.uint64(MODULUS)).min(axis=1) for i in range(0, len(x), 4096)]
    return np.minimum.reduce(parts)


def _least(words: np.ndarray, starts: np.ndarray, family: HashFamily) -> np.ndarray:
    """A row of least hashes for each record; the words of all stand one after another and a record's begin at its start."""
    if len(starts) == 1:
        return signature(words, family)[None, :].astype(np.int64)
    different, at = np.unique(words, return_inverse=True)
    s, z = _draws(family)
    hashes = (different[:, None] * s.T + z.T) % np.uint64(MODULUS)
    return np.minimum.reduceat(hashes[at], starts, axis=0).astype(np.int64)


def minhash(df: DataFrame, family: HashFamily) -> DataFrame:
    """``(rid, words)`` to ``(rid, sig)``; a record without words has a null signature.

    Reductions over many records at once inside an Arrow map: nothing is shuffled.
    """
    def signatures(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            lists = batch.column(1)
            ends = lists.offsets.to_numpy()
            words = lists.values.to_numpy(zero_copy_only=False).astype(np.uint64)
            some = np.flatnonzero(np.diff(ends))
            out = np.empty((len(some), family.a * family.b), dtype=np.int64)
            step = 0
            while step < len(some):  # as many records as have some 16384 words, one at least
                stop = max(step + 1, int(np.searchsorted(ends[some + 1], ends[some[step]] + 16384, side="right")))
                out[step:stop] = _least(words[ends[some[step]] : ends[some[stop - 1] + 1]], ends[some[step:stop]] - ends[some[step]], family)
                step = stop
            sizes = np.zeros(len(lists) + 1, dtype=np.int32)
            sizes[some + 1] = out.shape[1]
            sigs = pa.ListArray.from_arrays(pa.array(np.cumsum(sizes, dtype=np.int32)), pa.array(out.reshape(-1)), mask=pa.array(sizes[1:] == 0))
            yield pa.RecordBatch.from_arrays([batch.column(0), sigs], ["rid", "sig"])

    return df.select("rid", "words").mapInArrow(signatures, "rid bigint, sig array<bigint>")


def band_buckets(sigs: DataFrame, family: HashFamily, keys: str = "text") -> DataFrame:
    """``(rid, sig)`` to edges ``(bucket_id, band, rid)``: ids only.

    ``text`` keys read ``band:h1:h2:..`` and equal those of another engine; ``hash`` keys are
    8-byte digests of the same, for production. Further columns go along.
    """
    band, n = F.col("band"), family.a
    pieces = [F.get("sig", band * n + i) for i in range(n)]
    key = F.xxhash64(band, *pieces) if keys == "hash" else F.concat_ws(":", band.cast("string"), *[h.cast("string") for h in pieces])
    along = [c for c in sigs.columns if c not in ("rid", "sig")]
    # one short expression for all bands: written out for each, it is too long for the JVM to compile
    each = sigs.filter(F.col("sig").isNotNull()).select("*", F.explode(F.sequence(F.lit(0), F.lit(family.b - 1))).alias("band"))
    return each.select(key.alias("bucket_id"), "band", "rid", *along)
