"""Connected components over record-record edges."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from entity_engine.sources.tables import materialize


def _fingerprint(edges: DataFrame) -> tuple:
    row = edges.agg(F.count(F.lit(1)), F.sum(F.xxhash64("a", "b").cast("decimal(38,0)"))).first()
    return tuple(row)


def _star(edges: DataFrame, large: bool) -> DataFrame:
    """Link each node's larger (or smaller) neighbours to the least id around it."""
    both = edges if not large else edges.unionByName(edges.select(F.col("b").alias("a"), F.col("a").alias("b")))
    # rows (a, b): with ``large`` both directions, else a > b, so that b are a's smaller neighbours
    least = both.groupBy("a").agg(F.min("b").alias("least")).select("a", F.least("a", "least").alias("least"))
    joined = both.join(least, "a")
    if large:
        return joined.filter("b > a").select(F.col("b").alias("a"), F.col("least").alias("b")).filter("a > b").distinct()
    linked = joined.select(F.col("b").alias("a"), F.col("least").alias("b")).unionByName(least.select("a", F.col("least").alias("b")))
    return linked.filter("a > b").distinct()


def connected_components(edges: DataFrame, vertices: DataFrame | None = None, algo: str = "star", max_rounds: int = 60) -> DataFrame:
    """``(rid, comp)`` with comp the least id reachable.

    ``edges`` has two bigint columns; ``vertices`` (``rid``) adds lone nodes. ``star`` contracts
    by alternating large and small stars in about log-many rounds; ``minlabel`` passes the least
    label along the edges, in as many rounds as the longest shortest path. Each round is
    written to the shared folder; only a count and a checksum reach the driver.
    """
    if algo not in ("star", "minlabel"):
        raise ValueError(algo)
    x, y = edges.columns[:2]
    pairs = edges.select(F.greatest(x, y).cast("long").alias("a"), F.least(x, y).cast("long").alias("b")).filter("a > b").distinct()
    current = materialize(pairs, "cc")
    if algo == "star":
        seen = _fingerprint(current)
        for _ in range(max_rounds):
            current = materialize(_star(_star(current, True), False), "cc")
            now = _fingerprint(current)
            if now == seen:
                break
            seen = now
        else:
            raise RuntimeError("components did not settle")
        labels = current.select(F.col("a").alias("rid"), F.col("b").alias("comp"))
        labels = labels.unionByName(current.select(F.col("b").alias("rid"), F.col("b").alias("comp")).distinct())
        labels = labels.groupBy("rid").agg(F.min("comp").alias("comp"))
    else:
        both = materialize(current.unionByName(current.select(F.col("b").alias("a"), F.col("a").alias("b"))), "cc")
        labels = both.select(F.col("a").alias("rid")).distinct().withColumn("comp", F.col("rid"))
        for _ in range(max_rounds):
            told = both.join(labels, both.b == labels.rid).groupBy("a").agg(F.min("comp").alias("told"))
            new = materialize(labels.join(told, labels.rid == told.a).select("rid", F.least("comp", "told").alias("comp"), (F.col("told") < F.col("comp")).alias("moved")), "cc")
            labels = new.select("rid", "comp")
            if new.filter("moved").isEmpty():
                break
        else:
            raise RuntimeError("components did not settle")
    if vertices is None:
        return labels
    ids = vertices.select(F.col(vertices.columns[0]).alias("rid"))
    return ids.join(labels, "rid", "left").select("rid", F.coalesce("comp", "rid").alias("comp"))
