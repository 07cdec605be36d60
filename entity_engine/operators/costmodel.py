"""Loads of processors, their skew, and the cost of the two ways to resolve."""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from entity_engine.functions.tokens import h8
from entity_engine.operators.blocking import bucket_sizes, drop_singletons

KINDS = ("bucket_compute", "bucket_comm", "record_compute", "record_comm_recv", "record_comm_send")


def round_factor(d: int) -> float:
    """k2: rounds halve a bucket's records and so quarter its pairs, for entities of up to ``d`` records."""
    return 4 / 3 * (1 - 4.0 ** -(d - 1))


def remote_fraction(p: int) -> float:
    """Chance that a message leaves its processor."""
    return (p - 1) / p


@dataclass(frozen=True)
class CostParams:
    """n records, b buckets each, t pairs with repetition, u different pairs, k1 share of slots in buckets of two or more, d records of
    an entity at most, w cost of a comparison, r cost of sending a record."""

    n: int
    b: int
    t: float
    u: float
    k1: float = 1.0
    d: int = 5
    w: float = 1.0
    r: float = 1.0
    k2: float | None = None

    @property
    def f(self) -> float:
        return (self.t - self.u) / self.t if self.t else 0.0

    def factor(self) -> float:
        return round_factor(self.d) if self.k2 is None else self.k2


def predicted_comparisons(c: CostParams, approach: str) -> float:
    return c.t if approach == "bucket" else (1 - c.f) * c.factor() * c.t


def predicted_messages(c: CostParams, approach: str) -> float:
    """Payload rows; ids and the final fusion are left out."""
    return c.k1 * c.n * c.b if approach == "bucket" else (1 - c.f) * c.factor() * c.t


def ideal_time(c: CostParams, approach: str, p: int) -> float:
    return predict_time(c, approach, p, 1.0, 1.0)


def predict_time(c: CostParams, approach: str, p: int, s1: float, s2: float) -> float:
    """Compute inflated by its skew plus communication inflated by its own, over ``p`` processors."""
    return (s1 * c.w * predicted_comparisons(c, approach) + s2 * c.r * predicted_messages(c, approach)) / p


def choose_strategy(c: CostParams, p: int, bucket_skew: tuple[float, float], record_skew: tuple[float, float]) -> str:
    return "record" if predict_time(c, "record", p, *record_skew) < predict_time(c, "bucket", p, *bucket_skew) else "bucket"


def break_even_skew(c: CostParams, s2: float, record_skew: tuple[float, float]) -> float:
    """The compute skew of the bucket way from which the record way is cheaper."""
    record = (record_skew[0] * c.w + record_skew[1] * c.r) * predicted_comparisons(c, "record")
    return (record - s2 * c.r * predicted_messages(c, "bucket")) / (c.w * c.t)


def pair_skew(base: float, giant: float, small: float) -> float:
    """Two processors with the same base load, one with a giant bucket on top, one with a small one."""
    return (base + giant * (giant - 1) / 2) / (base + small * (small - 1) / 2)


def giant_bucket_effect(x: int) -> dict[str, float]:
    """Of one bucket of ``x`` records: all comparisons on one processor, or spread over x - 1 records."""
    return {"bucket_comparisons": x * (x - 1) / 2, "record_receivers": x - 1, "record_payloads_average": x / 2, "record_payloads_most": x - 1}


def processor_loads(edges: DataFrame, p: int, kind: str) -> DataFrame:
    """(processor, load), processors without load included.

    Record-side loads come from a record's ordinal in its bucket: x - ordinal mates above it, ordinal - 1 below. No pair is listed.
    """
    if kind.startswith("bucket"):
        sizes = bucket_sizes(edges).filter("x > 1")
        load = F.expr("x * (x - 1) div 2") if kind == "bucket_compute" else F.col("x")
        rows = sizes.select(F.pmod(h8(F.col("bucket_id")), F.lit(p)).alias("processor"), load.alias("load"))
    else:
        ordinal = F.row_number().over(Window.partitionBy("bucket_id").orderBy("rid"))
        ranked = drop_singletons(edges).withColumn("i", ordinal)
        if kind == "record_comm_send":
            ranked = ranked.join(bucket_sizes(edges), "bucket_id").withColumn("load", F.col("x") - F.col("i"))
        else:
            ranked = ranked.withColumn("load", F.col("i") - 1)
        rows = ranked.select(F.pmod(h8(F.col("rid").cast("string")), F.lit(p)).alias("processor"), "load")
    every = edges.sparkSession.range(p).select(F.col("id").alias("processor"))
    return every.join(rows.groupBy("processor").agg(F.sum("load").cast("long").alias("load")), "processor", "left").select("processor", F.coalesce("load", F.lit(0)).cast("long").alias("load"))


def skew(loads: DataFrame) -> DataFrame:
    """One row: most, average, skew (their ratio)."""
    return loads.agg(F.max("load").alias("most"), F.round(F.avg("load"), 6).alias("average"), F.round(F.max("load") / F.avg("load"), 6).alias("skew"))


def owner(c: Column, p: int) -> Column:
    """The processor that a record or bucket falls to."""
    return F.pmod(h8(c.cast("string")), F.lit(p))


def _loads_in_order(batches: Iterator[pa.RecordBatch], p: int) -> Iterator[pa.RecordBatch]:
    """Loads (bucket_compute, bucket_comm, record_compute, record_comm_send) of each processor, from (bucket_id, rid, home, owner) in the order of buckets and records.

    Of a bucket that goes on in the next batch, only numbers for each processor are kept: its records so far, and the sum of their ordinals.
    """
    loads = np.zeros((4, p), dtype=np.int64)
    key, home, x, counts, ordinals = None, 0, 0, np.zeros(p, dtype=np.int64), np.zeros(p, dtype=np.int64)

    def add(kind: int, places: np.ndarray, values: np.ndarray) -> None:
        loads[kind] += np.bincount(places, values, p).astype(np.int64)  # sums of one batch, exact as doubles

    def close() -> None:
        if x > 1:
            loads[0, home] += x * (x - 1) // 2
            loads[1, home] += x
            loads[2] += ordinals - counts
            loads[3] += counts * x - ordinals

    for batch in batches:
        keys, homes, owners = (batch.column(c).to_numpy() for c in ("bucket_id", "home", "owner"))
        if not len(keys):
            continue
        starts = np.flatnonzero(np.concatenate([[True], keys[1:] != keys[:-1]]))
        sizes = np.diff(np.append(starts, len(keys)))
        i = np.arange(1, len(keys) + 1) - np.repeat(starts, sizes)
        for run in dict.fromkeys((0, len(starts) - 1)):  # the first may have begun before, the last may go on
            if keys[starts[run]] != key:
                close()
                key, home, x = keys[starts[run]], homes[starts[run]], 0
                counts[:], ordinals[:] = 0, 0
            at = slice(starts[run], starts[run] + sizes[run])
            counts += np.bincount(owners[at], minlength=p)
            ordinals += np.bincount(owners[at], i[at] + x, p).astype(np.int64)
            x += int(sizes[run])
        if len(starts) > 2:
            inner, rows = slice(1, -1), slice(starts[1], starts[-1])
            several = sizes[inner] > 1
            n, at = sizes[inner][several], homes[starts[inner]][several]
            add(0, at, n * (n - 1) // 2)
            add(1, at, n)
            add(2, owners[rows], i[rows] - 1)
            add(3, owners[rows], np.repeat(sizes[inner], sizes[inner]) - i[rows])
    close()
    yield pa.RecordBatch.from_arrays([pa.array(np.arange(p)), *map(pa.array, loads)], ["processor", *LOADS])


#: What edges are counted for in one pass. A comparison takes place where its record is received, so that these two loads are one.
LOADS = ("bucket_compute", "bucket_comm", "record_compute", "record_comm_send")


def every_load(edges: DataFrame, p: int) -> DataFrame:
    """(processor, and a column for each of :data:`KINDS`) from one shuffle and one sort of the edges, under 8-byte keys.

    A bucket's place is that of its key as given. ``edges`` may carry a record's place as ``owner``, found once a record instead of once an edge.
    """
    place = F.col("owner") if "owner" in edges.columns else owner(F.col("rid"), p)
    key = F.col("bucket_id") if edges.schema["bucket_id"].dataType.typeName() == "long" else F.xxhash64("bucket_id")
    slots = edges.select(key.alias("bucket_id"), "rid", owner(F.col("bucket_id"), p).cast("int").alias("home"), place.cast("int").alias("owner"))
    tasks = max(int(edges.sparkSession.conf.get("spark.sql.shuffle.partitions")), 16 * edges.sparkSession.sparkContext.defaultParallelism)
    ordered = slots.repartition(tasks, "bucket_id").sortWithinPartitions("bucket_id", "rid").drop("rid")
    told = ordered.mapInArrow(lambda batches: _loads_in_order(batches, p), "processor bigint, " + ", ".join(f"{k} bigint" for k in LOADS))
    sums = told.groupBy("processor").agg(*[F.sum(k).alias(k) for k in LOADS])
    every = edges.sparkSession.range(p).select(F.col("id").alias("processor")).join(sums, "processor", "left").withColumn("record_comm_recv", F.col("record_compute"))
    return every.select("processor", *[F.coalesce(k, F.lit(0)).cast("long").alias(k) for k in KINDS])


def skew_table(edges: DataFrame, p: int) -> DataFrame:
    """(kind, most, average, skew) of all kinds of load."""
    loads = every_load(edges, p)
    rows = loads.select(F.explode(F.array(*[F.struct(F.lit(k).alias("kind"), F.col(k).alias("load")) for k in KINDS])).alias("r")).select("r.*")
    return rows.groupBy("kind").agg(F.max("load").alias("most"), F.round(F.avg("load"), 6).alias("average"), F.round(F.max("load") / F.avg("load"), 6).alias("skew"))
