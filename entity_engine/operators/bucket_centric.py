"""Resolution inside the buckets: records travel to every bucket that holds them."""

from __future__ import annotations


import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from entity_engine.operators.blocking import BlockGraph, bucket_sizes, short_keys
from entity_engine.operators.components import connected_components
from entity_engine.operators.distinct import close_slots, needed_words, similar
from entity_engine.operators.kernel import match_merge
from entity_engine.sources.tables import discard, materialize

#: Members up to which a bucket is resolved inside one task; larger ones go through the record-wise path.
MAX_BUCKET = 2_000


def _kernel(theta: float):
    def any_match(a, b) -> bool:
        for x in a[1]:
            for y in b[1]:
                both = len(x & y)
                union = len(x) + len(y) - both
                if union and both / union >= theta:
                    return True
        return False

    def fuse(a, b):
        return a[0] + b[0], a[1] + b[1]

    def resolve(frame: pd.DataFrame) -> pd.DataFrame:
        frame = frame.sort_values("rid")
        start = [([r], [frozenset(np.asarray(w).tolist())]) for r, w in zip(frame["rid"], frame["words"], strict=True)]
        found = match_merge(start, any_match, fuse)
        return pd.DataFrame({"bucket_id": frame["bucket_id"].iloc[0], "members": [sorted(e[0]) for e in found.entities], "n_comparisons": [found.n_comparisons] + [0] * (len(found.entities) - 1)})

    return resolve


def resolve_buckets(edges: DataFrame, records: DataFrame, theta: float = 0.8) -> DataFrame:
    """(bucket_id, members, n_comparisons): partial entities of each bucket, its comparisons on its first row."""
    shipped = edges.select("bucket_id", "rid").join(records.select("rid", "words"), "rid")
    return shipped.groupBy("bucket_id").applyInPandas(_kernel(theta), f"bucket_id {edges.schema['bucket_id'].dataType.simpleString()}, members array<bigint>, n_comparisons bigint")


def star_edges(partials: DataFrame, central: str = "min", seed: int = 0) -> DataFrame:
    """(a, b): one member of each partial entity linked to the others. Any choice of centre gives the same components."""
    centre = F.array_min("members") if central == "min" else F.element_at("members", (F.pmod(F.xxhash64("bucket_id", F.array_min("members"), F.lit(seed)), F.size("members")) + 1).cast("int"))
    return partials.select(centre.alias("a"), F.explode("members").alias("b")).filter("a != b")


def clique_edges(partials: DataFrame) -> DataFrame:
    """(a, b), a < b: any two members of a partial entity linked; the form that stars replace."""
    return partials.select("members", F.explode("members").alias("a")).select("a", F.explode("members").alias("b")).filter("a < b").distinct()


def _resolved(edges: DataFrame, records: DataFrame, theta: float) -> DataFrame:
    edges = short_keys(edges)
    # a bucket beyond MAX_BUCKET would not fit a task: its pairs are compared one by one instead
    sizes = bucket_sizes(edges)
    large = sizes.filter(F.col("x") > MAX_BUCKET).select("bucket_id")
    partials = resolve_buckets(edges.join(large, "bucket_id", "left_anti"), records, theta)
    links = star_edges(materialize(partials, "partials"))
    if not large.isEmpty():
        from entity_engine.operators.blocking import tiled_pairs
        from entity_engine.operators.record_centric import matched_pairs

        pairs = tiled_pairs(edges.join(large, "bucket_id", "left_semi")).select("lo", "hi").distinct()
        links = links.union(matched_pairs(pairs, records, theta))
    return links


def _live(close: DataFrame) -> DataFrame:
    """(bucket_id, rid): the members of close pairs (bucket_id, lo, hi), of one of the buckets that have the same ones."""
    live = close.select("bucket_id", F.col("lo").alias("rid")).union(close.select("bucket_id", "hi")).distinct()
    prints = live.groupBy("bucket_id").agg(F.count(F.lit(1)).alias("n"), *[F.bit_xor(F.xxhash64(F.lit(i), "rid")).alias(f"f{i}") for i in (0, 1)])
    once = prints.groupBy("n", "f0", "f1").agg(F.min("bucket_id").alias("bucket_id"))
    return materialize(live.join(once, "bucket_id", "left_semi"), "live")


def head_partials(records: DataFrame, heads: DataFrame, theta: float = 0.8) -> DataFrame:
    """(bucket_id, members, n_comparisons): the partial entities of heads (see :func:`bucket_links`), those of one head left out."""
    live = _live(close_slots(heads, theta))
    return materialize(resolve_buckets(live, needed_words(records, live.select("rid")), theta).filter(F.size("members") > 1), "partials")


def bucket_links(records: DataFrame, heads: DataFrame, theta: float = 0.8, below: int = MAX_BUCKET + 1, least: int = 2) -> DataFrame:
    """(a, b) between heads (see operators.distinct): stars of the partial entities of buckets of less than ``below`` heads, and matching
    pairs of larger buckets.

    A bucket gets the words of its live members alone, those that can match another one there by size and bitmap: every other member
    would stay an entity of its own. Of buckets with the same live members one is resolved. ``least``: heads of a bucket that sketches are
    sent to; with 1, one-record buckets get theirs too, as in the baseline.
    """
    close = materialize(close_slots(heads, theta, least=least), "close")
    live = _live(close.filter(F.col("x") < below))
    pairs = close.filter(F.col("x") >= below).select("lo", "hi").distinct()
    needed = needed_words(records, live.select("rid"), pairs)
    stars = star_edges(resolve_buckets(live, needed, theta))
    links = materialize(stars.union(similar(pairs, needed, theta)), "links")
    discard(close, live, needed)
    return links


def bucket_centric_graph(graph: BlockGraph, theta: float = 0.8) -> DataFrame:
    """(rid, comp): one-record buckets are gone before any record moves; stars of partial entities; components."""
    return connected_components(_resolved(graph.edges, graph.records, theta), graph.records)


def bucket_centric_mr(edges: DataFrame, records: DataFrame, theta: float = 0.8) -> DataFrame:
    """(rid, comp), with records sent to every bucket, one-record ones included: the baseline."""
    return connected_components(_resolved(edges, records, theta), records)


def assign_buckets(sizes: DataFrame, p: int, policy: str = "hash", heavy: int = 4096) -> DataFrame:
    """(bucket_id, x, processor) under a placement policy.

    ``hash`` by the id; ``round_robin`` by falling size; ``snake`` the same with every other round reversed;
    ``greedy_largest_first`` puts each of the ``heavy`` largest buckets on the least loaded processor (a bounded
    list on the driver) and hashes the rest.
    """
    from entity_engine.functions.tokens import h8

    hashed = F.pmod(h8(F.col("bucket_id")), F.lit(p)).cast("int")
    if policy == "hash":
        return sizes.select("bucket_id", "x", hashed.alias("processor"))
    if policy in ("round_robin", "snake"):
        # ordinals by size class first: a global order needs the classes' counts only
        klass = sizes.groupBy("x").agg(F.count(F.lit(1)).alias("n")).withColumn("before", F.sum("n").over(Window.orderBy(F.desc("x")).rowsBetween(Window.unboundedPreceding, -1)))
        rank = F.row_number().over(Window.partitionBy("x").orderBy("bucket_id")) - 1
        placed = sizes.withColumn("i", rank).join(F.broadcast(klass.drop("n")), "x").withColumn("i", F.col("i") + F.coalesce("before", F.lit(0)))
        at = F.pmod("i", F.lit(p))
        turn = F.pmod(F.floor(F.col("i") / p), F.lit(2)) if policy == "snake" else F.lit(0)
        return placed.select("bucket_id", "x", F.when(turn == 1, p - 1 - at).otherwise(at).cast("int").alias("processor"))
    if policy != "greedy_largest_first":
        raise ValueError(policy)
    import heapq

    loads, chosen = [(0, k) for k in range(p)], []
    for row in sizes.orderBy(F.desc("x"), "bucket_id").limit(heavy).collect():
        load, k = heapq.heappop(loads)
        chosen.append((row["bucket_id"], k))
        heapq.heappush(loads, (load + row["x"] * (row["x"] - 1) // 2, k))
    listed = sizes.sparkSession.createDataFrame(chosen, "bucket_id string, placed int")
    return sizes.join(F.broadcast(listed), "bucket_id", "left").select("bucket_id", "x", F.coalesce("placed", hashed).alias("processor"))


def resolve_exact(records: DataFrame, theta: float = 0.8, max_rows: int = 20_000) -> DataFrame:
    """(rid, comp): the sequential kernel over the whole table, without blocking. The quadratic reference; more than ``max_rows``
    records are refused, as one task would hold them all."""
    if records.count() > max_rows:
        raise ValueError(f"the unblocked kernel compares every pair: more than {max_rows} records")
    every = records.filter(F.size("words") > 0).select(F.lit(0).cast("long").alias("bucket_id"), "rid")
    found = resolve_buckets(every, records, theta).select(F.array_min("members").alias("comp"), F.explode("members").alias("rid"))
    return records.select("rid").join(found, "rid", "left").select("rid", F.coalesce("comp", "rid").alias("comp"))


def partial_entities(graph: BlockGraph, theta: float = 0.8) -> DataFrame:
    """The partial entities of all buckets, before components."""
    return resolve_buckets(graph.edges, graph.records, theta)


