"""Entities from assignments, and how good they are."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def assign_all(records: DataFrame, comps: DataFrame) -> DataFrame:
    """(rid, entity_id) for every record; one in no match is an entity of its own."""
    return records.select("rid").join(comps, "rid", "left").select("rid", F.coalesce("comp", "rid").alias("entity_id"))


def entity_sizes(assigned: DataFrame) -> DataFrame:
    return assigned.groupBy("entity_id").agg(F.count(F.lit(1)).alias("n"))


def materialize_entities(assigned: DataFrame, records: DataFrame, **merges: Column) -> DataFrame:
    """(entity_id, members, n, ...): contents of each entity's records fused by ``merges`` (name -> aggregate)."""
    joined = assigned.join(records, "rid")
    return joined.groupBy("entity_id").agg(F.array_sort(F.collect_set("rid")).alias("members"), F.count(F.lit(1)).alias("n"), *[c.alias(k) for k, c in merges.items()])


def coverage_audit(records: DataFrame, assigned: DataFrame) -> DataFrame:
    """One row: records, assigned ones, missing, repeated. A sound resolution has the last two at 0."""
    times = records.select("rid").join(assigned.groupBy("rid").agg(F.count(F.lit(1)).alias("times")), "rid", "left")
    return times.agg(F.count(F.lit(1)).alias("records"), F.count("times").alias("assigned"), F.count_if(F.col("times").isNull()).alias("missing"), F.count_if(F.col("times") > 1).alias("repeated"))


def _pairs(n: Column) -> Column:
    return F.sum(n * (n - 1) / 2)


def pair_quality(pred: DataFrame, truth: DataFrame) -> DataFrame:
    """One row: precision, recall and f1 over record pairs, and purity, from (rid, entity_id) and (rid, true_entity).

    Pairs are counted from group sizes; none is listed.
    """
    both = pred.join(truth, "rid")
    cells = both.groupBy("entity_id", "true_entity").agg(F.count(F.lit(1)).alias("n"))
    hit = cells.agg(_pairs(F.col("n")).alias("tp"), F.sum("n").alias("all"))
    said = both.groupBy("entity_id").agg(F.count(F.lit(1)).alias("n")).agg(_pairs(F.col("n")).alias("said"))
    real = both.groupBy("true_entity").agg(F.count(F.lit(1)).alias("n")).agg(_pairs(F.col("n")).alias("real"))
    pure = cells.groupBy("entity_id").agg(F.max("n").alias("m")).agg(F.sum("m").alias("pure"))
    row = hit.crossJoin(F.broadcast(said)).crossJoin(F.broadcast(real)).crossJoin(F.broadcast(pure))
    p = F.when(F.col("said") > 0, F.col("tp") / F.col("said")).otherwise(1.0)
    r = F.when(F.col("real") > 0, F.col("tp") / F.col("real")).otherwise(1.0)
    row = row.select(p.alias("precision"), r.alias("recall"), (F.col("pure") / F.col("all")).alias("purity"))
    f1 = F.when(F.col("precision") + F.col("recall") > 0, 2 * F.col("precision") * F.col("recall") / (F.col("precision") + F.col("recall"))).otherwise(0.0)
    return row.select(*[F.round(c, 6).alias(c) for c in ("precision", "recall", "purity")], F.round(f1, 6).alias("f1"))


def blocking_quality(pairs: DataFrame, truth: DataFrame, n: int) -> DataFrame:
    """One row: reduction ratio and pair completeness of candidate pairs (lo, hi)."""
    real = truth.groupBy("true_entity").agg(F.count(F.lit(1)).alias("n")).agg(_pairs(F.col("n")).alias("real"))
    t1, t2 = truth.select(F.col("rid").alias("lo"), F.col("true_entity").alias("e1")), truth.select(F.col("rid").alias("hi"), F.col("true_entity").alias("e2"))
    found = pairs.join(t1, "lo").join(t2, "hi").agg(F.count(F.lit(1)).alias("u"), F.count_if(F.col("e1") == F.col("e2")).alias("found"))
    return found.crossJoin(F.broadcast(real)).select(F.round(1 - F.col("u") / (n * (n - 1) / 2), 6).alias("reduction_ratio"), F.round(F.col("found") / F.col("real"), 6).alias("pair_completeness"))


def set_blocking_quality(heads: DataFrame, comps: DataFrame, n: int) -> DataFrame:
    """The row of :func:`blocking_quality` from heads (see operators.distinct) and their true components (rid, comp).

    Pairs of heads that share a bucket are counted once each, as the records behind them; copies share every bucket. Those of one
    component are the pairs that share a bucket's part with that component.
    """
    from entity_engine.operators.pair_counts import count_pairs

    told = heads.select("rid", "m", "buckets").join(comps.select("rid", "comp"), "rid")
    edges = told.select("rid", "m", "comp", F.explode("buckets").alias("bucket_id"))
    listed = count_pairs(edges, "m").select(F.col("m").alias("u"))
    inside = count_pairs(edges.select(F.xxhash64("bucket_id", "comp").alias("bucket_id"), "rid", "m"), "m").select(F.col("m").alias("found"))
    copies = told.agg(F.sum(F.expr("m * (m - 1) div 2")).alias("copies"))
    found = listed.crossJoin(F.broadcast(inside)).crossJoin(F.broadcast(copies)).select((F.col("u") + F.col("copies")).alias("u"), (F.col("found") + F.col("copies")).alias("found"))
    real = told.groupBy("comp").agg(F.sum("m").alias("n")).agg(_pairs(F.col("n")).alias("real"))
    return found.crossJoin(F.broadcast(real)).select(F.round(1 - F.col("u") / (n * (n - 1) / 2), 6).alias("reduction_ratio"), F.round(F.col("found") / F.col("real"), 6).alias("pair_completeness"))
