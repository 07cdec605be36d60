"""Different word sets in place of records: copies are one, and most pairs of a bucket are ruled out before they are listed."""

from __future__ import annotations

import hashlib
import math
from collections.abc import Iterator
from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from entity_engine.functions.lsh import HashFamily, signature
from entity_engine.operators.blocking import bucket_sizes
from entity_engine.operators.components import connected_components
from entity_engine.operators.pair_counts import count_pairs
from entity_engine.sources.tables import discard, materialize

#: 64-bit pieces of a word set's parity bitmap, and of the folded one that goes to every bucket.
PIECES, FOLDED = 16, 8


def _mixed(x: np.ndarray) -> np.ndarray:
    x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


def sketches(records: DataFrame, family: HashFamily) -> DataFrame:
    """``(rid, words)`` to (rid, n, digest, buckets, p0, p1, ..): for each record with words their number, a 16-byte digest of the set, an
    8-byte key for each band, and the parity bitmap: bit w mod 1024 is whether an odd number of words have it."""

    def keyed(x: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        key = np.arange(family.b, dtype=np.uint64)
        for h in signature(x, family).reshape(family.b, family.a).T:
            key = _mixed(key * np.uint64(0x9E3779B97F4A7C15) + h)
        odd = (np.bincount((x % np.uint64(64 * PIECES)).astype(np.int64), minlength=64 * PIECES) & 1).astype(np.uint8)
        return key.astype(np.int64), np.packbits(odd).view(np.int64)

    def rows(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        known: dict[bytes, tuple[np.ndarray, np.ndarray]] = {}  # of copies, one is hashed
        for batch in batches:
            rids, counts, digests, keys, maps = [], [], [], [], []
            offsets = batch.column(1).offsets.to_numpy()
            values, named = batch.column(1).values.to_numpy(zero_copy_only=False), batch.column(0).to_numpy()
            for i, rid in enumerate(named):
                x = np.sort(values[offsets[i] : offsets[i + 1]]).astype(np.uint64)
                if not len(x):
                    continue
                digest = hashlib.blake2b(x.tobytes(), digest_size=16).digest()
                if digest not in known:
                    if len(known) >= 1 << 15:
                        known.clear()
                    known[digest] = keyed(x)
                key, bits = known[digest]
                rids.append(rid)
                counts.append(len(x))
                digests.append(digest)
                keys.append(key)
                maps.append(bits)
            bits = np.array(maps, dtype=np.int64).reshape(-1, PIECES).T
            columns = [pa.array(rids, pa.int64()), pa.array(counts, pa.int32()), pa.array(digests, pa.binary()), pa.array(keys, pa.list_(pa.int64())), *map(pa.array, bits)]
            yield pa.RecordBatch.from_arrays(columns, ["rid", "n", "digest", "buckets", *(f"p{i}" for i in range(PIECES))])

    return records.select("rid", "words").mapInArrow(rows, "rid bigint, n int, digest binary, buckets array<bigint>, " + ", ".join(f"p{i} bigint" for i in range(PIECES)))


def heads_and_members(records: DataFrame, family: HashFamily) -> tuple[DataFrame, DataFrame]:
    """heads: the sketch of each different word set under its least record id, and m, the number of its records; members (rid, head, m) of records with words."""
    every = materialize(sketches(records, family), "sketches")
    least = every.groupBy("digest").agg(F.min("rid").alias("head"), F.count(F.lit(1)).alias("m"))
    members = materialize(every.select("rid", "digest").join(least, "digest").select("rid", "head", "m"), "members")
    heads = every.drop("digest").join(members.filter("rid = head").select("rid", "m"), "rid")
    heads = materialize(heads, "heads")
    discard(every)
    return heads, members


def head_edges(heads: DataFrame) -> DataFrame:
    """(bucket_id, rid) of the heads."""
    return heads.select(F.explode("buckets").alias("bucket_id"), "rid")


def bits_apart(a: str, b: str, name: str = "p", pieces: int = PIECES) -> Column:
    """How many bits of two bitmaps differ."""
    return reduce(Column.__add__, [F.bit_count(F.col(f"{a}.{name}{i}").bitwiseXOR(F.col(f"{b}.{name}{i}"))) for i in range(pieces)])


def feasible(a: str, b: str, theta: float) -> Column:
    """Whether two word sets can be as similar as ``theta``, by their sizes and bitmaps: these differ in at most as many bits as the sets
    in words, and similar sets of m and n words differ in at most (m + n)(1 - theta) / (1 + theta) words."""
    n1, n2 = F.col(f"{a}.n"), F.col(f"{b}.n")
    apart = bits_apart(a, b)
    return (n1 >= (theta - 1e-9) * n2) & (n2 >= (theta - 1e-9) * n1) & (apart <= (n1 + n2) * ((1 - theta) / (1 + theta) + 1e-9))


def tiles(edges: DataFrame, chunk: int = 2000, least: int = 2) -> DataFrame:
    """``edges`` of buckets with x members, ``least`` or more; a bucket beyond ``chunk`` members is cut in chunks (c) and its rows are repeated under
    each (i, j), the chunks that meet there: no pair is lost and none is met twice in a bucket."""
    sizes = bucket_sizes(edges).filter(F.col("x") >= least).select("bucket_id", "x", F.ceil(F.col("x") / chunk).cast("int").alias("chunks"))
    cut = edges.join(sizes, "bucket_id").withColumn("c", F.pmod(F.xxhash64("rid"), F.col("chunks")).cast("int"))
    met = F.explode(F.transform(F.sequence(F.lit(0), F.col("chunks") - 1), lambda j: F.struct(F.least("c", j).alias("i"), F.greatest("c", j).alias("j"))))
    return cut.select("*", met.alias("tile")).select("bucket_id", F.col("tile.i").alias("i"), F.col("tile.j").alias("j"), *[x for x in cut.columns if x not in ("bucket_id", "chunks")])


def met_in_tiles(tiled: DataFrame) -> DataFrame:
    """The rows of ``tiled`` with themselves, as a and b, a.rid < b.rid."""
    a, b = tiled.alias("a"), tiled.alias("b")
    same = reduce(Column.__and__, [F.col(f"a.{k}") == F.col(f"b.{k}") for k in ("bucket_id", "i", "j")])
    return a.join(b, same & (F.col("a.rid") < F.col("b.rid")) & ((F.col("a.i") == F.col("a.j")) | (F.col("a.c") != F.col("b.c"))))


def folded(heads: DataFrame) -> DataFrame:
    """``heads`` with a shorter bitmap, f0, f1, ..: pieces of the bitmap one over another, so that bits apart are no more than those of the whole."""
    over = [reduce(Column.bitwiseXOR, [F.col(f"p{i}") for i in range(k, PIECES, FOLDED)]).alias(f"f{k}") for k in range(FOLDED)]
    return heads.select(*[c for c in heads.columns if c not in {"buckets", "m", "digest", *(f"p{i}" for i in range(PIECES))}], *over)


def _near_slots(heads: DataFrame, theta: float, wanted: Column | None, least: int) -> DataFrame:
    """(bucket_id, x, lo, hi) that sizes and folded bitmaps allow."""
    met = met_in_tiles(tiles(head_edges(heads), least=least).join(folded(heads), "rid"))
    n1, n2 = F.col("a.n"), F.col("b.n")
    apart = bits_apart("a", "b", "f", FOLDED)
    met = met.filter((n1 >= (theta - 1e-9) * n2) & (n2 >= (theta - 1e-9) * n1) & (apart <= (n1 + n2) * ((1 - theta) / (1 + theta) + 1e-9)))
    return (met if wanted is None else met.filter(wanted)).select("a.bucket_id", "a.x", F.col("a.rid").alias("lo"), F.col("b.rid").alias("hi"))


def _by_whole_bitmaps(pairs: DataFrame, heads: DataFrame, theta: float) -> DataFrame:
    """``pairs`` (lo, hi, ..) that the whole bitmaps allow."""
    maps = heads.select("rid", "n", *[f"p{i}" for i in range(PIECES)])
    met = pairs.join(maps.alias("a"), F.col("lo") == F.col("a.rid")).join(maps.alias("b"), F.col("hi") == F.col("b.rid"))
    return met.filter(feasible("a", "b", theta)).select(*pairs.columns)


def close_slots(heads: DataFrame, theta: float = 0.8, wanted: Column | None = None, least: int = 2) -> DataFrame:
    """(bucket_id, x, lo, hi): in each bucket of x heads, those that can be as similar as ``theta``, of rows a and b of ``heads`` as ``wanted``.
    Sketches with folded bitmaps travel to buckets of ``least`` heads or more; whole bitmaps are asked for what these allow."""
    return _by_whole_bitmaps(_near_slots(heads, theta, wanted, least), heads, theta)


def close_pairs(heads: DataFrame, theta: float = 0.8, wanted: Column | None = None) -> DataFrame:
    """(lo, hi), once each: heads that share a bucket and can be as similar as ``theta``."""
    return _by_whole_bitmaps(_near_slots(heads, theta, wanted, 2).select("lo", "hi").distinct(), heads, theta)


def needed_words(records: DataFrame, *ids: DataFrame) -> DataFrame:
    """(rid, words) of the records in columns of ids, in words of 4 bytes, which only serve to be compared."""
    every = reduce(DataFrame.union, [x.select(F.col(c).alias("rid")) for x in ids for c in x.columns]).distinct()
    short = F.transform("words", lambda w: (w - 2147483648).cast("int"))
    return materialize(records.select("rid", short.alias("words")).join(every, "rid", "left_semi"), "needed")


def similar(pairs: DataFrame, needed: DataFrame, theta: float) -> DataFrame:
    """(lo, hi) of the pairs whose word sets reach ``theta``. Words are dealt to all cores: the work is in comparing, not in their bytes."""
    lo, hi = needed.select(F.col("rid").alias("lo"), F.col("words").alias("a")), needed.select(F.col("rid").alias("hi"), F.col("words").alias("b"))
    spark = needed.sparkSession
    tasks = max(int(spark.conf.get("spark.sql.shuffle.partitions")), 4 * spark.sparkContext.defaultParallelism)
    met = pairs.join(lo, "lo").repartition(tasks, "hi").join(hi.repartition(tasks, "hi"), "hi")

    def reached(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            (a, b), kept = batch.columns[2:], []
            at, to = a.offsets.to_numpy(), b.offsets.to_numpy()
            a, b = a.values.to_numpy(zero_copy_only=False), b.values.to_numpy(zero_copy_only=False)
            for i in range(batch.num_rows):
                both = len(np.intersect1d(a[at[i] : at[i + 1]], b[to[i] : to[i + 1]], assume_unique=True))
                union = int(at[i + 1] - at[i] + to[i + 1] - to[i]) - both
                kept.append(union > 0 and both / union >= theta)
            yield batch.select(["lo", "hi"]).filter(pa.array(kept, pa.bool_()))

    return met.select("lo", "hi", "a", "b").mapInArrow(reached, "lo bigint, hi bigint")


def head_matches(records: DataFrame, heads: DataFrame, theta: float = 0.8, wanted: Column | None = None) -> DataFrame:
    """(lo, hi): heads that share a bucket and whose word sets reach ``theta``. Only words of records in some close pair travel."""
    pairs = materialize(close_pairs(heads, theta, wanted), "pairs")
    needed = needed_words(records, pairs)
    found = materialize(similar(pairs, needed, theta), "matches")
    discard(pairs, needed)
    return found


#: Cells in which words are counted, by their last bits.
CELLS = 1 << 22


def _frequency(records: DataFrame) -> np.ndarray:
    """For each cell about 16 times the binary logarithm of the records that have a word of it, counted in all records: 0 is exactly one at most."""

    def counts(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total = np.zeros(CELLS, dtype=np.int64)
        for batch in batches:
            at = batch.column(0).offsets.to_numpy()
            values = batch.column(0).values.to_numpy(zero_copy_only=False)[at[0] : at[-1]]
            total += np.bincount(values % CELLS, minlength=CELLS)
        cells = np.flatnonzero(total > 0)
        yield pa.RecordBatch.from_arrays([pa.array(cells), pa.array(total[cells])], ["cell", "n"])

    told = records.select("words").mapInArrow(counts, "cell bigint, n bigint").groupBy("cell").agg(F.sum("n").alias("n")).filter("n > 1")
    found = told.select(F.col("cell").cast("int").alias("cell"), F.least(F.round(16 * F.log2("n")), F.lit(255)).cast("short").alias("k")).toArrow()
    out = np.zeros(CELLS, dtype=np.uint8)
    out[found["cell"].to_numpy()] = found["k"].to_numpy()
    return out


def by_rare_words(records: DataFrame, heads: DataFrame, theta: float = 0.8) -> DataFrame:
    """``heads`` with their rarest words in place of buckets, so many that two sets as similar as ``theta`` have one of these in common: no similar
    pair is left out. Of n words, n - ceil(theta n) + 1 in one order of all words, rare ones first; those that no other record has are dropped."""
    frequency = _frequency(records)

    def rarest(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            at = batch.column(1).offsets.to_numpy()
            values, kept, ends = batch.column(1).values.to_numpy(zero_copy_only=False), [], [0]
            for a, b in zip(at[:-1], at[1:]):
                words, n = values[a:b], int(b - a)
                some = min(n, n - math.ceil(theta * n - 1e-6) + 1)
                order = frequency[words % CELLS].astype(np.int64) << 32 | words
                if some < n:
                    order = np.partition(order, some)[:some]
                order = order[order >> 32 > 0] & 0xFFFFFFFF
                kept.append(order)
                ends.append(ends[-1] + len(order))
            lists = pa.ListArray.from_arrays(pa.array(ends, pa.int32()), pa.array(np.concatenate(kept) if kept else np.empty(0, np.int64)))
            yield pa.RecordBatch.from_arrays([batch.column(0), lists], ["rid", "buckets"])

    rare = records.select("rid", "words").mapInArrow(rarest, "rid bigint, buckets array<bigint>").filter(F.size("buckets") > 0)
    return materialize(heads.drop("buckets").join(rare, "rid"), "rare")


def head_components(records: DataFrame, heads: DataFrame, theta: float = 0.8) -> DataFrame:
    """(rid, comp) of heads, without blocking: the components of all pairs that reach ``theta``, which are what the sequential kernel leaves.
    Pairs that have a rare word in common are held against sizes and bitmaps; words of pairs that these allow are compared."""
    rare = by_rare_words(records, heads, theta)
    comps = materialize(connected_components(head_matches(records, rare, theta), heads), "comps")
    discard(rare)
    return comps


def record_components(heads_comps: DataFrame, members: DataFrame, records: DataFrame) -> DataFrame:
    """(rid, comp) of all records, from (rid, comp) of heads: the least id of a component is a head's."""
    known = members.join(heads_comps.select(F.col("rid").alias("head"), "comp"), "head", "left").select("rid", F.coalesce("comp", "head").alias("comp"))
    return records.select("rid").join(known, "rid", "left").select("rid", F.coalesce("comp", "rid").alias("comp"))


def shared_head_edges(heads: DataFrame) -> DataFrame:
    """(bucket_id, rid) of the heads, without buckets that hold one record."""
    edges = heads.select(F.explode("buckets").alias("bucket_id"), "rid", "m")
    return edges.join(edges.groupBy("bucket_id").agg(F.sum("m").alias("x")).filter("x > 1"), "bucket_id", "left_semi").select("bucket_id", "rid")


def record_pairs(matches: DataFrame, members: DataFrame) -> DataFrame:
    """(lo, hi) of records, from matches of heads: all copies of two matching sets match, and so do the copies of one."""
    own = members.filter("m > 1").select("head", "rid")
    copies = own.alias("a").join(own.alias("b"), (F.col("a.head") == F.col("b.head")) & (F.col("a.rid") < F.col("b.rid"))).select(F.col("a.rid").alias("lo"), F.col("b.rid").alias("hi"))
    x, y = members.select(F.col("head").alias("lo"), F.col("rid").alias("x")), members.select(F.col("head").alias("hi"), F.col("rid").alias("y"))
    across = matches.join(x, "lo").join(y, "hi").select(F.least("x", "y").alias("lo"), F.greatest("x", "y").alias("hi"))
    return across.unionByName(copies)


def neighbourhoods(matches: DataFrame, heads: DataFrame, members: DataFrame) -> DataFrame:
    """(rid, near, buckets): each matched record's partners and itself, and the number of shared buckets that are told."""
    lists = members.groupBy("head").agg(F.collect_list("rid").alias("copies"))
    meets = matches.select(F.col("lo").alias("rid"), F.col("hi").alias("head")).union(matches.select("hi", "lo")).union(heads.select("rid", F.col("rid").alias("head")))
    near = meets.join(lists, "head").groupBy("rid").agg(F.array_sort(F.flatten(F.collect_list("copies"))).alias("near")).filter(F.size("near") > 1)
    buckets = shared_head_edges(heads).groupBy("rid").agg(F.count(F.lit(1)).alias("buckets"))
    return near.join(buckets, "rid").withColumnRenamed("rid", "head").join(members.select("head", "rid"), "head").select("rid", "near", "buckets")


def shared_pairs(heads: DataFrame) -> DataFrame:
    """(u), numbers that add up to the different pairs of records that share a bucket: pairs of heads are counted once each, as the
    records behind them; copies share every bucket."""
    across = count_pairs(heads.select(F.explode("buckets").alias("bucket_id"), "rid", "m"), "m")
    return across.select(F.col("m").alias("u")).union(heads.agg(F.sum(F.expr("m * (m - 1) div 2"))))


#: Bands up to which pairs are counted by inclusion and exclusion, over each choice of bands.
FEW_BANDS = 4


def set_stats(heads: DataFrame, n_records: DataFrame, b: int) -> DataFrame:
    """The row of :func:`blocking.block_stats` from heads: a bucket's size is the number of its heads' records.

    Different pairs (u): with few bands no pair is listed, the pairs that share each choice of bands are counted from group sizes, those of
    odd choices added and of even ones taken off. With more, each bucket's pairs are counted, less those met in a lesser bucket (see pair_counts).
    """
    keyed = heads.select("rid", "m", F.posexplode("buckets").alias("band", "bucket_id"))
    sizes = keyed.groupBy("bucket_id").agg(F.sum("m").alias("x"))
    stats = sizes.agg(F.count(F.lit(1)).alias("buckets"), F.sum(F.expr("x * (x - 1) div 2")).cast("long").alias("t"), F.max("x").alias("largest"), F.sum(F.when(F.col("x") > 1, F.col("x")).otherwise(0)).cast("long").alias("slots"))
    if b <= FEW_BANDS:
        chosen = [[F.when(F.lit(c >> k & 1 == 1), F.col("buckets")[k]) for k in range(b)] for c in range(1, 1 << b)]
        choices = F.array(*[F.struct(F.lit(c).alias("c"), *[k.alias(f"k{i}") for i, k in enumerate(keys)]) for c, keys in enumerate(chosen, 1)])
        groups = heads.select("m", F.explode(choices).alias("g")).groupBy("g").agg(F.sum("m").alias("x"))
        u = groups.agg(F.coalesce(F.sum(F.when(F.bit_count(F.col("g.c")) % 2 == 1, F.expr("x * (x - 1) div 2")).otherwise(-F.expr("x * (x - 1) div 2"))), F.lit(0)).cast("long").alias("u"))
    else:
        u = shared_pairs(heads).agg(F.coalesce(F.sum("u"), F.lit(0)).cast("long").alias("u"))
    n = n_records.agg(F.count(F.lit(1)).alias("n"))
    row = stats.crossJoin(F.broadcast(u)).crossJoin(F.broadcast(n))
    return row.select("n", F.lit(b).cast("long").alias("b"), "buckets", "t", "u", F.round((F.col("t") - F.col("u")) / F.col("t"), 6).alias("f"), "largest", F.round(F.col("slots") / (F.col("n") * b), 6).alias("k1"), "slots")
