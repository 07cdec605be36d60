"""Block graphs: records, the buckets they fall in, and statistics of both."""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from entity_engine.functions.lsh import HashFamily, band_buckets, minhash
from entity_engine.functions.tokens import word_ids
from entity_engine.sources.tables import materialize


@dataclass(frozen=True)
class RecordSpec:
    """Which column names a record, which columns are compared, which only travel at the end."""

    id: str
    relevant: tuple[str, ...]
    payload: tuple[str, ...] = ()


#: Text of a part: its name, brand, type and size.
PART_TEXT = "concat_ws(' ', p_name, p_brand, p_type, concat('s', p_size))"


@dataclass
class BlockGraph:
    """``edges`` (bucket_id, band, rid) without one-record buckets; ``records`` (rid, words)."""

    edges: DataFrame
    records: DataFrame
    family: HashFamily = field(default_factory=HashFamily)


def canonical(df: DataFrame, spec: RecordSpec) -> DataFrame:
    """``(rid, text)``: the relevant columns as one text. Payload columns never enter matching plans."""
    return df.select(F.col(spec.id).alias("rid"), F.concat_ws(" ", *[F.col(c).cast("string") for c in spec.relevant]).alias("text"))


def bucket_edges(records: DataFrame, family: HashFamily, keys: str = "text") -> DataFrame:
    """``(rid, words)`` to all edges, one-record buckets included: ids only."""
    return band_buckets(minhash(records, family), family, keys)


def bucket_sizes(edges: DataFrame) -> DataFrame:
    """(bucket_id, x)."""
    return edges.groupBy("bucket_id").agg(F.count(F.lit(1)).alias("x"))


def drop_singletons(edges: DataFrame, form: str = "join") -> DataFrame:
    """Edges of buckets with two records or more.

    ``join`` counts with map-side aggregation, so a giant bucket arrives as one number a task, and semi-joins;
    ``window`` needs one exchange only and sends each row of a bucket to one task.
    """
    if form == "window":
        return edges.withColumn("x", F.count(F.lit(1)).over(Window.partitionBy("bucket_id"))).filter("x > 1").drop("x")
    return edges.join(bucket_sizes(edges).filter("x > 1"), "bucket_id", "left_semi")


def build_graph(df: DataFrame, spec: RecordSpec, family: HashFamily | None = None, keys: str = "text", mode: str = "digest") -> BlockGraph:
    """Words, min-hashes and buckets of a table; words and edges are written once and read by every later step."""
    family = family or HashFamily()
    records = materialize(word_ids(canonical(df, spec), mode), "records")
    edges = materialize(bucket_edges(records, family, keys), "edges")
    return BlockGraph(materialize(drop_singletons(edges), "edges"), records, family)


def scheduled_pairs(edges: DataFrame, frontier: DataFrame | None = None) -> DataFrame:
    """(lo, hi, bucket_id): each bucket tells the record with the higher id about the lower one."""
    if frontier is not None:
        edges = edges.join(frontier, "bucket_id", "left_semi")
    lo, hi = edges.select("bucket_id", F.col("rid").alias("lo")), edges.select("bucket_id", F.col("rid").alias("hi"))
    return lo.join(hi, "bucket_id").filter("lo < hi").select("lo", "hi", "bucket_id")


def short_keys(edges: DataFrame) -> DataFrame:
    """(bucket_id, rid), once each, with 8-byte bucket keys: a text key is digested."""
    key = F.col("bucket_id") if edges.schema["bucket_id"].dataType.typeName() == "long" else F.xxhash64("bucket_id")
    return edges.select(key.alias("bucket_id"), "rid").distinct()


def tiled_pairs(edges: DataFrame, chunk: int = 2000) -> DataFrame:
    """As :func:`scheduled_pairs`, with every bucket cut in chunks of about ``chunk`` members.

    A chunk meets each chunk not before it under a key of its own, (bucket, chunk, chunk), so a giant bucket's pairs spread over
    as many tasks as it has tiles. No count is capped and no pair is lost.
    """
    sized = edges.join(bucket_sizes(edges).withColumn("chunks", F.ceil(F.col("x") / chunk).cast("int")), "bucket_id")
    member = sized.withColumn("c", F.pmod(F.xxhash64("rid"), F.col("chunks")).cast("int"))
    first = member.select("bucket_id", F.col("rid").alias("r1"), F.col("c").alias("i"), F.explode(F.sequence(F.col("c"), F.col("chunks") - 1)).alias("j"))
    second = member.select("bucket_id", F.col("rid").alias("r2"), F.col("c").alias("j"), F.explode(F.sequence(F.lit(0), F.col("c"))).alias("i"))
    met = first.join(second, ["bucket_id", "i", "j"]).filter((F.col("r1") != F.col("r2")) & ((F.col("i") < F.col("j")) | (F.col("r1") < F.col("r2"))))
    return met.select(F.least("r1", "r2").alias("lo"), F.greatest("r1", "r2").alias("hi"), "bucket_id")


def unique_pairs(edges: DataFrame) -> DataFrame:
    """(lo, hi), once each. Tiles spread the pairs of a giant bucket; each task drops the pairs it meets again before the shuffle."""
    return tiled_pairs(short_keys(edges)).select("lo", "hi").distinct()


def smallest_common_bucket_pairs(edges: DataFrame) -> DataFrame:
    """(lo, hi), once each and without a shuffle of pairs: a bucket emits a pair only if it is the least the two share.

    Each edge carries its record's bucket list, so this pays when records share many buckets (copies).
    """
    lists = edges.groupBy("rid").agg(F.array_sort(F.collect_set("bucket_id")).alias("own"))
    rich = edges.join(lists, "rid")
    lo, hi = rich.select("bucket_id", F.col("rid").alias("lo"), F.col("own").alias("own_lo")), rich.select("bucket_id", F.col("rid").alias("hi"), F.col("own").alias("own_hi"))
    met = lo.join(hi, "bucket_id").filter("lo < hi")
    return met.filter(F.array_min(F.array_intersect("own_lo", "own_hi")) == F.col("bucket_id")).select("lo", "hi")


def bucket_histogram(edges: DataFrame) -> DataFrame:
    """(x, buckets): how many buckets hold x records."""
    return bucket_sizes(edges).groupBy("x").agg(F.count(F.lit(1)).alias("buckets"))


def bucket_profile(edges: DataFrame) -> DataFrame:
    """One row: buckets, singleton, up to 30, over 100, over 1000, the two largest."""
    hist = materialize(bucket_histogram(edges), "histogram")  # edges are computed and counted once
    # the largest two sizes, one of them twice where two buckets have it
    both = F.flatten(F.transform(F.collect_list(F.struct("x", "buckets")), lambda s: F.array_repeat(s["x"], F.least(s["buckets"], F.lit(2)).cast("int"))))
    large = hist.orderBy(F.desc("x")).limit(2).agg(F.sort_array(both, asc=False).alias("top"))

    def number(c: Column) -> Column:
        return F.coalesce(F.sum(F.when(c, F.col("buckets"))), F.lit(0)).cast("long")

    x = F.col("x")
    counts = hist.agg(number(F.lit(True)).alias("buckets"), *[number(c).alias(n) for n, c in (("singleton", x == 1), ("upto30", x <= 30), ("over100", x > 100), ("over1000", x > 1000))])
    return counts.crossJoin(F.broadcast(large)).select("*", F.get("top", F.lit(0)).alias("largest"), F.get("top", F.lit(1)).alias("second")).drop("top")


def block_stats(edges: DataFrame, n_records: DataFrame, b: int) -> DataFrame:
    """One row: n, b, buckets, t (pairs with repetition), u (distinct pairs), f, largest, k1."""
    sizes = bucket_sizes(edges).agg(F.count(F.lit(1)).alias("buckets"), F.sum(F.expr("x * (x - 1) div 2")).cast("long").alias("t"), F.max("x").alias("largest"), F.sum(F.when(F.col("x") > 1, F.col("x")).otherwise(0)).cast("long").alias("slots"))
    u = unique_pairs(drop_singletons(edges)).agg(F.count(F.lit(1)).alias("u"))
    n = n_records.agg(F.count(F.lit(1)).alias("n"))
    row = sizes.crossJoin(F.broadcast(u)).crossJoin(F.broadcast(n))
    return row.select("n", F.lit(b).cast("long").alias("b"), "buckets", "t", "u", F.round((F.col("t") - F.col("u")) / F.col("t"), 6).alias("f"), "largest", F.round(F.col("slots") / (F.col("n") * b), 6).alias("k1"))


def fit_power_law(hist: DataFrame, method: str = "regression") -> DataFrame:
    """(r): buckets of x records fall as x to the power -r. By least squares on logarithms, or the discrete maximum-
    likelihood estimate from x = 1."""
    if method == "mle":
        return hist.agg(F.round(1 + F.sum("buckets") / F.sum(F.col("buckets") * F.log(F.col("x") / 0.5)), 6).alias("r"))
    return hist.agg(F.round(-F.regr_slope(F.log(F.col("buckets").cast("double")), F.log(F.col("x").cast("double"))), 6).alias("r"))
