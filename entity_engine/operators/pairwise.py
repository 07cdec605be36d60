"""Other pairwise work on the same blocks: lean joins, similarity joins, near duplicates, canopies, vector search."""

from __future__ import annotations

from collections.abc import Iterator
from functools import reduce

import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from entity_engine.functions.lsh import HashFamily
from entity_engine.functions.tokens import h8, word_ids
from entity_engine.operators.blocking import bucket_edges
from entity_engine.operators.components import connected_components
from entity_engine.operators.distinct import head_matches
from entity_engine.sources.tables import materialize


def lean_join(tables: list[DataFrame], key: str) -> DataFrame:
    """Inner join of tables with heavy columns: keys first, then the heavy columns of surviving keys alone.

    Keys without a partner somewhere are dropped by semi-joins on key columns; only then is payload fetched.
    """
    keys = tables[0].select(key).distinct()
    for t in tables[1:]:
        keys = keys.join(t.select(key), key, "left_semi")
    out = tables[0].join(keys, key, "left_semi")
    for t in tables[1:]:
        out = out.join(t.join(keys, key, "left_semi"), key)
    return out


def eager_join(tables: list[DataFrame], key: str) -> DataFrame:
    """The baseline: complete rows joined in a chain."""
    out = tables[0]
    for t in tables[1:]:
        out = out.join(t, key)
    return out


def lean_join_savings(tables: list[DataFrame], key: str, heavy: str) -> DataFrame:
    """One row: bytes of the heavy column that each form moves from the first table."""
    keys = tables[0].select(key).distinct()
    for t in tables[1:]:
        keys = keys.join(t.select(key), key, "left_semi")
    size = F.coalesce(F.sum(F.octet_length(heavy)), F.lit(0)).cast("long")
    every = tables[0].agg(size.alias("eager_bytes"))
    kept = tables[0].join(keys, key, "left_semi").agg(size.alias("lean_bytes"))
    return every.crossJoin(F.broadcast(kept))


def similarity_join(left: DataFrame, right: DataFrame, family: HashFamily, theta: float = 0.5, measure: str = "containment") -> DataFrame:
    """(left_id, right_id, score) of (rid, text) tables: candidates share a bucket, the measure on word sets decides."""
    a, b = (materialize(word_ids(x), "words") for x in (left, right))
    ea, eb = bucket_edges(a, family, "hash"), bucket_edges(b, family, "hash")
    pairs = ea.select("bucket_id", F.col("rid").alias("left_id")).join(eb.select("bucket_id", F.col("rid").alias("right_id")), "bucket_id").select("left_id", "right_id").distinct()
    return _scored(pairs, a, b, measure).filter(F.col("score") >= theta)


def _scored(pairs: DataFrame, a: DataFrame, b: DataFrame, measure: str) -> DataFrame:
    met = pairs.join(a.select(F.col("rid").alias("left_id"), F.col("words").alias("wa")), "left_id").join(b.select(F.col("rid").alias("right_id"), F.col("words").alias("wb")), "right_id")
    both = F.size(F.array_intersect("wa", "wb"))
    whole = F.size("wa") + F.size("wb") - both if measure == "jaccard" else F.least(F.size("wa"), F.size("wb"))
    return met.select("left_id", "right_id", F.round(F.when(whole > 0, both / whole).otherwise(0.0), 6).alias("score"))


def contained_phrases(docs: DataFrame, phrases: DataFrame, theta: float) -> DataFrame:
    """(left_id, right_id, score): share of a phrase's words that a document holds, at least ``theta``; exact, through an inverted
    list of words with partial counts, for (rid, words) tables."""
    a = docs.select(F.col("rid").alias("left_id"), F.explode("words").alias("w"))
    b = phrases.select(F.col("rid").alias("right_id"), F.size("words").alias("n"), F.explode("words").alias("w"))
    hit = a.join(b, "w").groupBy("left_id", "right_id", "n").agg(F.count(F.lit(1)).alias("both"))
    return hit.select("left_id", "right_id", F.round(F.col("both") / F.col("n"), 6).alias("score")).filter(F.col("both") >= theta * F.col("n"))


def containment_join(left: DataFrame, right: DataFrame, theta: float) -> DataFrame:
    """(left_id, right_id, score) of (rid, text) tables: share of the smaller word set that the other one holds, at least
    ``theta``; exact. Sets that hold so much of the smaller one hold one of its rarest words, as many as it may lack and one more."""
    a, b = (materialize(word_ids(x).withColumn("n", F.size("words")).filter("n > 0"), "words") for x in (left, right))
    listed = [materialize(x.select("rid", "n", F.explode("words").alias("w")), "words") for x in (a, b)]
    often = listed[0].union(listed[1]).groupBy("w").agg(F.count(F.lit(1)).alias("times"))
    rank = F.row_number().over(Window.partitionBy("rid").orderBy("times", "w"))
    # a score is rounded to six places before it is compared
    rare = [x.join(often, "w").withColumn("rank", rank).filter(F.col("rank") <= F.col("n") - F.ceil((theta - 1e-6) * F.col("n")) + 1) for x in listed]

    def met(x: DataFrame, y: DataFrame, smaller: str) -> DataFrame:
        x, y = (d.select("w", F.col("rid").alias(f"{end}_id"), F.col("n").alias(f"{end}_n")) for d, end in ((x, "left"), (y, "right")))
        return x.join(y, "w").filter(smaller).select("left_id", "right_id")

    pairs = met(rare[0], listed[1], "left_n <= right_n").union(met(listed[0], rare[1], "right_n < left_n")).distinct()
    return _scored(pairs, a, b, "containment").filter(F.col("score") >= theta)


def near_duplicates(records: DataFrame, heads: DataFrame, members: DataFrame, theta: float = 0.8) -> DataFrame:
    """(rid, comp) of records in groups of two or more, from tables of operators.distinct."""
    comps = connected_components(head_matches(records, heads, theta))
    alone = members.filter("m > 1").select(F.col("head").alias("rid")).distinct().join(comps, "rid", "left_anti").withColumn("comp", F.col("rid"))
    return members.join(comps.unionByName(alone).withColumnRenamed("rid", "head"), "head").select("rid", "comp")


def exact_copies(df: DataFrame, id_: str, text: str) -> DataFrame:
    """(digest, first, copies) of texts that occur more than once."""
    return df.filter(F.col(text).isNotNull()).groupBy(F.md5(text).alias("digest")).agg(F.min(id_).alias("first"), F.count(F.lit(1)).alias("copies")).filter("copies > 1")


def canopy(edges: DataFrame, records: DataFrame, t1: float, t2: float) -> DataFrame:
    """(bucket_id, rid): canopies as another grouping of records.

    In each block the record with the least hash is a centre; records at least ``t1`` like it join its canopy. Centres
    whose canopy holds a lesser centre at least ``t2`` like them give way to that one.
    """
    order = h8(F.col("rid").cast("string"))
    centre = edges.groupBy("bucket_id").agg(F.min_by("rid", order).alias("centre"))
    pairs = edges.join(centre, "bucket_id").select(F.col("centre").alias("left_id"), F.col("rid").alias("right_id")).distinct()
    like = materialize(_scored(pairs, records, records, "jaccard"), "canopy")
    centres = pairs.select(F.col("left_id").alias("right_id")).distinct()
    lesser = h8(F.col("left_id").cast("string")) < h8(F.col("right_id").cast("string"))
    covered = like.join(centres, "right_id", "left_semi").filter((F.col("score") >= t2) & lesser).select(F.col("right_id").alias("left_id")).distinct()
    return like.join(covered, "left_id", "left_anti").filter(F.col("score") >= t1).select(F.col("left_id").alias("bucket_id"), F.col("right_id").alias("rid"))


def cosine(a: Column, b: Column) -> Column:
    def dot(x: Column, y: Column) -> Column:
        return F.aggregate(F.zip_with(x, y, lambda p, q: p.cast("double") * q.cast("double")), F.lit(0.0), lambda s, v: s + v)

    return dot(a, b) / F.sqrt(dot(a, a) * dot(b, b))


#: Vectors of queries that one broadcast holds.
QUERY_BYTES = 32 << 20


def search(queries: DataFrame, corpus: DataFrame, k: int, planes: int = 0, tables: int = 8, dims: int = 0) -> DataFrame:
    """(query_id, vec_id, score, rank): the k most similar vectors of each query, of (vec_id, embedding) tables.

    Without ``planes`` every query meets every row (a stated query set, broadcast in blocks of about QUERY_BYTES; the
    rows are read once a block). With ``planes`` sign bits of random projections group vectors first, in ``tables`` groupings: a query
    meets the rows that share its code in one of them, inside the task that reads the rows (see :func:`_hashed`).
    """
    q = queries.select(F.col("vec_id").alias("query_id"), F.col("embedding").alias("qe"))
    rows = corpus.select("vec_id", "embedding")
    if planes:
        q, rows = q.filter("qe IS NOT NULL"), rows.filter("embedding IS NOT NULL")
    held = q.agg(F.sum(8 + 4 * F.size("qe"))).first()[0] or 0
    blocks = held // (QUERY_BYTES // 4 if planes else QUERY_BYTES) + 1
    parts = [q.filter(F.pmod(F.xxhash64("query_id"), F.lit(blocks)) == b) if blocks > 1 else q for b in range(blocks)]
    if planes:
        met = reduce(DataFrame.unionByName, [_hashed(part, rows, k, planes, tables, dims) for part in parts])
    else:
        met = reduce(DataFrame.unionByName, [rows.join(F.broadcast(part), F.col("query_id") != F.col("vec_id")) for part in parts])
    scored = met.filter("query_id != vec_id").select("query_id", "vec_id", F.round(cosine(F.col("qe"), F.col("embedding")), 6).alias("score"))
    rank = F.row_number().over(Window.partitionBy("query_id").orderBy(F.desc("score"), "vec_id"))
    return scored.withColumn("rank", rank).filter(F.col("rank") <= k)


#: Scores of one block of a task's product matrix.
SCORES = 4 << 20


def _hashed(queries: DataFrame, rows: DataFrame, k: int, planes: int, tables: int, dims: int) -> DataFrame:
    """(query_id, qe, vec_id, embedding): of the rows that a task reads and that share a code with a query, its best ``k``.

    No vector is shuffled: the queries are broadcast, codes and scores are products of matrices, and a task gives back the rows that
    can still be among the best, those that tie after rounding to six places included. Of equal vectors (by a 64-bit hash) the ``k`` least ids do.
    """
    import numpy as np

    normals = np.random.default_rng(11).normal(size=(tables * planes, dims)).T

    def codes(x: np.ndarray) -> np.ndarray:
        return ((x @ normals >= 0).reshape(-1, tables, planes) << np.arange(planes)).sum(axis=2).astype(np.int8 if planes < 8 else np.int32)

    def matrix(column: pa.Array) -> np.ndarray:
        return np.array(column.to_pylist(), dtype=float).reshape(len(column), dims)

    held = queries.toArrow().combine_chunks()
    sent = queries.sparkSession.sparkContext.broadcast((held["query_id"].to_numpy(), matrix(held["qe"])))

    def unit(x: np.ndarray) -> np.ndarray:
        with np.errstate(invalid="ignore", divide="ignore"):
            return x / np.sqrt((x * x).sum(axis=1, keepdims=True))

    def best(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        ids, vectors = sent.value
        n = len(ids)
        own, mine = unit(vectors), codes(vectors)
        least = np.full(n, -np.inf)  # the k-th best score so far of each query
        found = [np.empty(0, np.int64), np.empty(0, np.int64), np.empty(0), np.empty(0, np.int64), np.empty((0, dims), np.float32)]  # query, row, score, digest, vector

        def pruned(query, row, score, digest, vector):
            order = np.lexsort((row, digest, query))
            query, digest = query[order], digest[order]
            start = np.flatnonzero(np.r_[True, (query[1:] != query[:-1]) | (digest[1:] != digest[:-1])][: len(query)])
            turn = np.arange(len(query)) - np.repeat(start, np.diff(np.r_[start, len(query)]))
            order = order[turn < k]
            query, score = query[turn < k], score[order]
            order = order[(by := np.lexsort((-score, query)))]
            query, row, score, digest, vector = query[by], row[order], score[by], digest[turn < k][by], vector[order]
            first = np.searchsorted(query, np.arange(n))
            full = np.flatnonzero(np.bincount(query, minlength=n) >= k)
            least[full] = score[first[full] + k - 1]
            stay = score >= least[query] - 2e-6
            return [query[stay], row[stay], score[stay], digest[stay], vector[stay]]

        for batch in batches:
            every, named = matrix(batch.column(1)), batch.column(0).to_numpy()
            near, theirs, step = unit(every), codes(every), max(1, SCORES // max(1, n))
            every = every.astype(np.float32)
            digest = np.array([hash(x.tobytes()) for x in every], dtype=np.int64)
            for at in range(0, len(named), step):
                score = own @ near[at : at + step].T
                shared = np.zeros(score.shape, bool)
                for t in range(tables):
                    shared |= mine[:, t, None] == theirs[None, at : at + step, t]
                shared &= (score >= least[:, None] - 2e-6) & (ids[:, None] != named[None, at : at + step])
                q, r = np.nonzero(shared)
                found = pruned(*[np.concatenate(x) for x in zip(found, (q, named[at + r], score[q, r], digest[at + r], every[at + r]), strict=True)])
        for at in range(0, len(found[0]), 4096):
            q, row, _, _, vector = (x[at : at + 4096] for x in found)
            lists = [pa.FixedSizeListArray.from_arrays(pa.array(x.ravel()), dims).cast(pa.list_(pa.float32())) for x in (vectors[q].astype(np.float32), vector)]
            yield pa.RecordBatch.from_arrays([pa.array(ids[q]), lists[0], pa.array(row), lists[1]], ["query_id", "qe", "vec_id", "embedding"])

    return rows.mapInArrow(best, "query_id bigint, qe array<float>, vec_id bigint, embedding array<float>")
