"""Different pairs of records that share a bucket, counted without being listed or shuffled."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from entity_engine.operators.blocking import bucket_sizes

#: Pairs of a tile met before that are told one by one; with more, they are bits.
LISTED = 4096


def _starts(*columns: np.ndarray) -> np.ndarray:
    """Where a run of rows equal in all columns begins."""
    other = np.zeros(len(columns[0]), dtype=bool)
    other[:1] = True
    for x in columns:
        other[1:] |= x[1:] != x[:-1]
    return np.flatnonzero(other)


def _places(counts: np.ndarray) -> np.ndarray:
    """0, 1, .. inside each of runs that have so many rows."""
    return np.arange(counts.sum()) - np.repeat(np.cumsum(counts) - counts, counts)


def _weight_in_bits(bits: np.ndarray, weight: np.ndarray) -> np.ndarray:
    """The weights of the columns set in each row: rows of uint64, a column's bit as numpy packs it."""
    total = np.zeros(len(bits), dtype=np.int64)
    for k in range(int(weight.max()).bit_length()):
        plane = np.zeros(bits.shape[1] * 64, dtype=np.uint8)
        plane[: len(weight)] = weight >> k & 1
        total += np.bitwise_count(bits & np.packbits(plane).view(np.uint64)).sum(axis=1, dtype=np.int64) << k
    return total


def _met_in_bits(row: np.ndarray, group: np.ndarray, left: np.ndarray, right: np.ndarray, weights: np.ndarray, same: bool) -> np.ndarray:
    """For each weight, the products of pairs that have a group in common, of a tile whose rows are ``left`` or ``right`` (both where ``same``)."""
    wide = -(-len(left) // 64) * 64
    put = right[row]
    code = np.sort(group[put] * wide + row[put])
    at = _starts(code >> 3)
    packed = np.zeros((int(group.max()) + 1) * wide // 8, dtype=np.uint8)
    if len(at):
        packed[code[at] >> 3] = np.bitwise_or.reduceat((128 >> (code & 7)).astype(np.uint8), at)
    packed = packed.view(np.uint64).reshape(-1, wide // 64)
    taken = left[row]
    order = np.argsort(row[taken], kind="stable")
    row, group = row[taken][order], group[taken][order]
    at = _starts(row)
    named = row[at]
    place = np.repeat(np.arange(len(at)), np.diff(np.append(at, len(row))))
    rank = np.arange(len(row)) - at[place]
    met = np.zeros((len(named), wide // 64), dtype=np.uint64)
    for k in range(int(rank.max()) + 1 if len(rank) else 0):
        now = rank == k
        met[place[now]] |= packed[group[now]]
    out = []
    for w in weights:
        both = int((w[named] * _weight_in_bits(met, w)).sum())
        out.append((both - int((w[named] ** 2).sum())) // 2 if same else both)
    return np.array(out, dtype=np.int64)


def _of_tiles(bucket, i, j, c, weights: np.ndarray, counts: np.ndarray, lesser: np.ndarray) -> np.ndarray:
    """For each weight (a row of ``weights``), the products of all pairs of the tiles, less those of pairs that have one of their lesser
    buckets in common and so were counted there. Rows of a tile stand together; ``lesser`` has ``counts`` buckets for each row."""
    begins = _starts(bucket, i, j)
    sizes = np.diff(np.append(begins, len(bucket)))
    tile, same = np.repeat(np.arange(len(begins)), sizes), (i == j)[begins]
    left, right = c == i, c == j
    total = np.zeros(len(weights), dtype=np.int64)
    for k, w in enumerate(weights):
        a, b, own = (np.add.reduceat(x, begins) for x in (w * left, w * right, w * w))
        total[k] = np.where(same, (a * a - own) // 2, a * b).sum()

    row = np.repeat(np.arange(len(bucket)), counts)
    key = (lesser.view(np.uint64) ^ (tile[row].astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15))) * np.uint64(0xD6E8FEB86659FD93)
    order = np.argsort(key)
    at = _starts(key[order])
    many = np.diff(np.append(at, len(order)))
    kept = np.repeat(many > 1, many)
    row, many = row[order][kept], many[many > 1]
    if not len(row):
        return total
    group, first = np.repeat(np.arange(len(many)), many), np.cumsum(many) - many
    whose = tile[row]
    told = np.bincount(whose[first], many * (many - 1) // 2, len(begins))
    short = told[whose] <= LISTED

    after = np.where(short, np.repeat(first + many, many) - np.arange(len(row)) - 1, 0)
    x = np.repeat(np.arange(len(row)), after)
    y = row[x + 1 + _places(after)]
    x = row[x]
    apart = same[tile[x]] | (c[x] != c[y])
    pairs = np.unique(np.minimum(x, y)[apart] * len(bucket) + np.maximum(x, y)[apart])
    x, y = pairs // len(bucket), pairs % len(bucket)
    total -= (weights[:, x] * weights[:, y]).sum(axis=1)

    order = np.argsort(whose[~short], kind="stable")
    row, group, whose = row[~short][order], group[~short][order], whose[~short][order]
    ends = np.append(_starts(whose), len(whose)) if len(whose) else []
    for a, b in zip(ends[:-1], ends[1:]):
        t = whose[a]
        s = slice(begins[t], begins[t] + sizes[t])
        total -= _met_in_bits(row[a:b] - begins[t], np.unique(group[a:b], return_inverse=True)[1], left[s], right[s], weights[:, s], bool(same[t]))
    return total


def count_pairs(edges: DataFrame, *weights: str, chunk: int = 8000) -> DataFrame:
    """One row: for each of ``weights`` (of a record, whole, not negative) the sum of both sides' product over the different pairs of
    records that share a bucket. ``edges``: (bucket_id bigint, rid, weights), once each.

    A pair counts in the least bucket that it shares. A record goes to its buckets with the lesser ones that others have too; of all pairs of a
    bucket, known from its weights, those with a lesser bucket in common are taken off, which are bits of a bitmap where they are many.
    Buckets beyond ``chunk`` members are cut in chunks that meet under keys of their own.
    """
    sizes = bucket_sizes(edges).filter("x > 1").select("bucket_id", F.ceil(F.col("x") / chunk).cast("int").alias("chunks"))
    own = F.array_sort(F.collect_list(F.struct("bucket_id", "chunks")))
    named, weights = weights, [f"w{k}" for k in range(len(weights))]
    lists = edges.join(sizes, "bucket_id").groupBy("rid").agg(*[F.first(x).cast("long").alias(w) for x, w in zip(named, weights, strict=True)], own.alias("own"))
    slots = lists.select("rid", *weights, F.col("own.bucket_id").alias("every"), F.posexplode("own").alias("at", "slot"))
    slots = slots.select("rid", *weights, "slot.*", F.slice("every", F.lit(1), F.col("at")).alias("lesser"))
    slots = slots.withColumn("c", F.pmod(F.xxhash64("rid"), F.col("chunks")).cast("int"))
    met = F.transform(F.sequence(F.lit(0), F.col("chunks") - 1), lambda k: F.struct(F.least("c", k).alias("i"), F.greatest("c", k).alias("j")))
    tiles = slots.select("bucket_id", "c", *weights, "lesser", F.explode(met).alias("tile")).select("bucket_id", "tile.*", "c", *weights, "lesser")

    def sums(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total, waiting, seen = np.zeros(len(weights), dtype=np.int64), [], None

        def add(table: pa.Table) -> None:
            if table.num_rows:
                of = table.combine_chunks()
                lists = of["lesser"].combine_chunks()
                at = lists.offsets.to_numpy()
                values = lists.values.to_numpy(zero_copy_only=False)[at[0] : at[-1]]
                columns = [of[x].to_numpy() for x in ("bucket_id", "i", "j", "c")]
                total[:] += _of_tiles(*columns, np.array([of[w].to_numpy() for w in weights]), np.diff(at), values)

        for batch in batches:
            if not batch.num_rows:
                continue
            keys = [batch.column(x).to_numpy() for x in ("bucket_id", "i", "j")]
            last = int(_starts(*keys)[-1])
            if last or seen != tuple(x[0] for x in keys):  # what waits is whole tiles, with the rows up to the last tile here
                add(pa.Table.from_batches([*waiting, batch.slice(0, last)]))
                waiting = []
            waiting.append(batch.slice(last))
            seen = tuple(x[-1] for x in keys)
        if waiting:
            add(pa.Table.from_batches(waiting))
        yield pa.RecordBatch.from_arrays([pa.array([x], pa.int64()) for x in total], weights)

    tasks = max(int(edges.sparkSession.conf.get("spark.sql.shuffle.partitions")), 4 * edges.sparkSession.sparkContext.defaultParallelism)
    ordered = tiles.repartition(tasks, "bucket_id", "i", "j").sortWithinPartitions("bucket_id", "i", "j")
    told = ordered.mapInArrow(sums, ", ".join(f"{w} bigint" for w in weights))
    return told.agg(*[F.coalesce(F.sum(w), F.lit(0)).cast("long").alias(x) for x, w in zip(named, weights, strict=True)])
