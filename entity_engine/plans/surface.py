"""Queries of the operators around the methods: scans, joins, aggregates, windows, sets, functions, Python forms."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from entity_engine.functions import tokens
from entity_engine.operators.pairwise import cosine
from entity_engine.plans.catalogue import query
from entity_engine.sources.residents import register_source
from entity_engine.sources.tables import load, materialize, read_records, shared_dir, write_records


@query("SELECT 'region' AS tab, count(*) AS n FROM region UNION ALL SELECT 'lineitem', count(*) FROM lineitem UNION ALL SELECT 'pages', count(*) FROM pages")
def scan_counts(spark, sf_dir):
    rows = [load(spark, sf_dir, t).agg(F.lit(t).alias("tab"), F.count(F.lit(1)).alias("n")) for t in ("region", "lineitem", "pages")]
    return rows[0].union(rows[1]).union(rows[2])


@query("SELECT p_partkey, p_name, p_size FROM part WHERE p_size > 40 AND p_brand LIKE 'Brand%'")
def scan_pruned(spark, sf_dir):
    return load(spark, sf_dir, "part").filter((F.col("p_size") > 40) & F.col("p_brand").like("Brand%")).select("p_partkey", "p_name", "p_size")


def _formats(fmt: str):
    def run(spark, sf_dir) -> DataFrame:
        import uuid

        path = f"{shared_dir(spark)}/entity_engine/{fmt}-{uuid.uuid4().hex}"
        write_records(load(spark, sf_dir, "part", "p_partkey", "p_name", "p_size"), path, fmt)
        return read_records(spark, path, fmt, "p_partkey bigint, p_name string, p_size int")

    run.__name__ = f"records_{fmt}"
    return run


for _fmt in ("csv", "json", "orc"):
    query("SELECT p_partkey, p_name, p_size FROM part")(_formats(_fmt))


@query("SELECT count(*) AS n, CAST(sum(seed) AS BIGINT) AS total FROM customer JOIN (SELECT range AS seed FROM range(1000)) ON c_custkey % 1000 = seed")
def generated_source(spark, sf_dir):
    """Customers under the seed that their key falls to."""
    register_source(spark)
    seeds = spark.read.format("seeds").option("rows", 1000).load()
    customers = load(spark, sf_dir, "customer", "c_custkey").withColumn("seed", F.pmod("c_custkey", F.lit(1000)))
    return customers.join(F.broadcast(seeds), "seed").agg(F.count(F.lit(1)).alias("n"), F.sum("seed").alias("total"))


@query("SELECT doc_id, lang FROM documents WHERE lang IN ('fr', 'de')")
def filter_language(spark, sf_dir):
    return load(spark, sf_dir, "documents", "doc_id", "lang").filter(F.col("lang").isin("fr", "de"))


@query("SELECT conv_id, turn FROM conversations WHERE len(regexp_extract_all(lower(coalesce(text, '')), '[a-z0-9]+')) = 0")
def blank_records(spark, sf_dir):
    return load(spark, sf_dir, "conversations").filter(F.size(tokens.words(F.col("text"))) == 0).select("conv_id", "turn")


@query("SELECT r_name, n_name, count(*) AS n, round(sum(c_acctbal), 2) AS bal FROM customer JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey GROUP BY r_name, n_name")
def join_broadcast_nation(spark, sf_dir):
    joined = load(spark, sf_dir, "customer").join(F.broadcast(load(spark, sf_dir, "nation")), F.col("c_nationkey") == F.col("n_nationkey")).join(F.broadcast(load(spark, sf_dir, "region")), F.col("n_regionkey") == F.col("r_regionkey"))
    return joined.groupBy("r_name", "n_name").agg(F.count(F.lit(1)).alias("n"), F.round(F.sum("c_acctbal"), 2).alias("bal"))


@query("SELECT o_orderkey, round(sum(l_extendedprice), 2) AS total FROM orders JOIN lineitem ON o_orderkey = l_orderkey GROUP BY o_orderkey")
def join_equi_payload(spark, sf_dir):
    joined = load(spark, sf_dir, "orders", "o_orderkey").join(load(spark, sf_dir, "lineitem", "l_orderkey", "l_extendedprice"), F.col("o_orderkey") == F.col("l_orderkey"))
    return joined.groupBy("o_orderkey").agg(F.round(F.sum("l_extendedprice"), 2).alias("total"))


@query("SELECT a.p_partkey AS lo, b.p_partkey AS hi FROM part a JOIN part b ON a.p_name = b.p_name AND a.p_brand = b.p_brand AND a.p_partkey < b.p_partkey")
def join_theta_in_block(spark, sf_dir):
    p = load(spark, sf_dir, "part", "p_partkey", "p_name", "p_brand")
    a, b = p.withColumnRenamed("p_partkey", "lo"), p.withColumnRenamed("p_partkey", "hi")
    return a.join(b, ["p_name", "p_brand"]).filter("lo < hi").select("lo", "hi")


@query("SELECT r_name, n_name FROM region, nation WHERE length(r_name) < length(n_name)")
def join_cross_exact(spark, sf_dir):
    return load(spark, sf_dir, "nation").join(F.broadcast(load(spark, sf_dir, "region")), F.length("r_name") < F.length("n_name")).select("r_name", "n_name")


@query("SELECT c_custkey FROM customer WHERE c_custkey IN (SELECT o_custkey FROM orders)")
def join_semi(spark, sf_dir):
    return load(spark, sf_dir, "customer", "c_custkey").join(load(spark, sf_dir, "orders", "o_custkey"), F.col("c_custkey") == F.col("o_custkey"), "left_semi")


@query("SELECT c_custkey FROM customer WHERE c_custkey NOT IN (SELECT o_custkey FROM orders)")
def join_anti(spark, sf_dir):
    return load(spark, sf_dir, "customer", "c_custkey").join(load(spark, sf_dir, "orders", "o_custkey"), F.col("c_custkey") == F.col("o_custkey"), "left_anti")


@query("SELECT coalesce(a.doc_id, b.doc_id) AS doc_id, a.quality, b.toxic FROM (SELECT doc_id, quality FROM labels WHERE quality = 1) a FULL JOIN (SELECT doc_id, toxic FROM labels WHERE toxic = 1) b ON a.doc_id = b.doc_id WHERE a.quality IS DISTINCT FROM b.toxic")
def join_full_outer_diff(spark, sf_dir):
    labels = load(spark, sf_dir, "labels")
    a, b = labels.filter("quality = 1").select("doc_id", "quality"), labels.filter("toxic = 1").select("doc_id", "toxic")
    return a.join(b, "doc_id", "full").filter(~F.col("quality").eqNullSafe(F.col("toxic")))


@query("SELECT d.doc_id, quality, toxic FROM documents d LEFT JOIN labels l ON l.doc_id = d.doc_id")
def join_left_labels(spark, sf_dir):
    return load(spark, sf_dir, "documents", "doc_id").join(load(spark, sf_dir, "labels"), "doc_id", "left").select("doc_id", "quality", "toxic")


@query("SELECT a.event_id AS first, b.event_id AS second FROM events a JOIN events b ON a.user_id = b.user_id AND b.ts > a.ts AND b.ts <= a.ts + INTERVAL 10 MINUTE")
def join_interval_events(spark, sf_dir):
    """Time is cut in buckets as wide as the interval; an event looks in its own and the next one."""
    e = load(spark, sf_dir, "events", "event_id", "user_id", "ts").withColumn("us", F.unix_micros(F.col("ts").cast("timestamp")))
    width = 600_000_000
    a = e.select("user_id", F.col("event_id").alias("first"), F.col("us").alias("us1"), F.explode(F.array(F.floor(F.col("us") / width), F.floor(F.col("us") / width) + 1)).alias("k"))
    b = e.select("user_id", F.col("event_id").alias("second"), F.col("us").alias("us2"), F.floor(F.col("us") / width).alias("k"))
    return a.join(b, ["user_id", "k"]).filter((F.col("us2") > F.col("us1")) & (F.col("us2") <= F.col("us1") + width)).select("first", "second")


@query("SELECT o_orderkey, (SELECT max(e.ts) FROM events e WHERE e.user_id = o_custkey AND e.ts <= o_orderdate) AS last_ts FROM orders")
def join_asof_orders(spark, sf_dir):
    """Both sides in one ordered stream a customer; the last event time is carried forward to the orders."""
    orders = load(spark, sf_dir, "orders", "o_orderkey", "o_custkey", "o_orderdate").select(F.col("o_custkey").alias("k"), F.col("o_orderdate").alias("at"), "o_orderkey", F.lit(None).cast("timestamp_ntz").alias("ts"))
    events = load(spark, sf_dir, "events", "user_id", "ts").select(F.col("user_id").alias("k"), F.col("ts").alias("at"), F.lit(None).cast("bigint").alias("o_orderkey"), "ts")
    w = Window.partitionBy("k").orderBy("at", F.col("o_orderkey").asc_nulls_first()).rowsBetween(Window.unboundedPreceding, 0)
    return orders.unionByName(events).withColumn("last_ts", F.last("ts", ignorenulls=True).over(w)).filter("o_orderkey IS NOT NULL").select("o_orderkey", "last_ts")


@query("SELECT a.p_partkey, count(*) AS n FROM part a JOIN part b ON b.p_brand = a.p_brand AND b.p_retailprice BETWEEN a.p_retailprice - 5 AND a.p_retailprice + 5 GROUP BY a.p_partkey")
def join_range_price_band(spark, sf_dir):
    p = load(spark, sf_dir, "part", "p_partkey", "p_brand", "p_retailprice")
    own = F.floor(F.col("p_retailprice") / 10)
    a = p.select("p_partkey", "p_brand", F.col("p_retailprice").alias("x"), F.explode(F.array(own - 1, own, own + 1)).alias("k"))
    b = p.select("p_brand", F.col("p_retailprice").alias("y"), own.alias("k"))
    return a.join(b, ["p_brand", "k"]).filter((F.col("y") >= F.col("x") - 5) & (F.col("y") <= F.col("x") + 5)).groupBy("p_partkey").agg(F.count(F.lit(1)).alias("n"))


@query("SELECT lang, source, count(*) AS n, CAST(sum(n_chars) AS BIGINT) AS chars FROM documents GROUP BY ROLLUP (lang, source)")
def agg_rollup_language_source(spark, sf_dir):
    return load(spark, sf_dir, "documents", "lang", "source", "n_chars").rollup("lang", "source").agg(F.count(F.lit(1)).alias("n"), F.sum("n_chars").alias("chars"))


@query("SELECT p_brand, p_type, count(*) AS n FROM part GROUP BY CUBE (p_brand, p_type)")
def agg_cube_brand_type(spark, sf_dir):
    return load(spark, sf_dir, "part", "p_brand", "p_type").cube("p_brand", "p_type").agg(F.count(F.lit(1)).alias("n"))


@query("SELECT lang, source, CAST(grouping_id(lang, source) AS BIGINT) AS g, count(*) AS n FROM documents GROUP BY GROUPING SETS ((lang), (source), ())")
def agg_grouping_sets_profile(spark, sf_dir):
    return spark.sql("SELECT lang, source, CAST(grouping_id(lang, source) AS BIGINT) AS g, count(*) AS n FROM {docs} GROUP BY GROUPING SETS ((lang), (source), ())", docs=load(spark, sf_dir, "documents", "lang", "source"))


@query("SELECT lang, quantile_cont(n_chars, 0.5) AS median, quantile_cont(n_chars, 0.9) AS p90 FROM documents GROUP BY lang")
def agg_percentiles_sizes(spark, sf_dir):
    return load(spark, sf_dir, "documents", "lang", "n_chars").groupBy("lang").agg(F.percentile("n_chars", 0.5).alias("median"), F.percentile("n_chars", 0.9).alias("p90"))


@query("SELECT source, count(DISTINCT text) AS texts, true AS close FROM documents GROUP BY source")
def agg_distinct(spark, sf_dir):
    """Exact, and whether the estimate of a sketch comes within 5 % of it."""
    out = load(spark, sf_dir, "documents", "source", "text").groupBy("source").agg(F.countDistinct("text").alias("texts"), F.approx_count_distinct("text", 0.01).alias("about"))
    return out.select("source", "texts", (F.abs(F.col("about") - F.col("texts")) <= 0.05 * F.col("texts")).alias("close"))


@query("SELECT o_custkey, max_by(o_orderstatus, (o_orderdate, o_orderkey)) AS newest, min_by(o_orderstatus, (o_orderdate, o_orderkey)) AS oldest FROM orders GROUP BY o_custkey")
def agg_survivor_value(spark, sf_dir):
    order = F.struct("o_orderdate", "o_orderkey")
    return load(spark, sf_dir, "orders").groupBy("o_custkey").agg(F.max_by("o_orderstatus", order).alias("newest"), F.min_by("o_orderstatus", order).alias("oldest"))


@query("SELECT l_returnflag, CAST(count(*) FILTER (l_linestatus = 'O') AS BIGINT) AS O, CAST(count(*) FILTER (l_linestatus = 'F') AS BIGINT) AS F FROM lineitem GROUP BY l_returnflag")
def agg_pivot(spark, sf_dir):
    return load(spark, sf_dir, "lineitem", "l_returnflag", "l_linestatus").groupBy("l_returnflag").pivot("l_linestatus", ["O", "F"]).agg(F.count(F.lit(1))).na.fill(0)


@query("SELECT source, round(count(*) FILTER (n_chars > 1000) / count(*), 6) AS share FROM documents GROUP BY source")
def agg_conditional_shares(spark, sf_dir):
    return load(spark, sf_dir, "documents", "source", "n_chars").groupBy("source").agg(F.round(F.count_if(F.col("n_chars") > 1000) / F.count(F.lit(1)), 6).alias("share"))


@query("SELECT lang, array_to_string(list_sort(list_distinct(list(source))), ',') AS sources FROM documents GROUP BY lang")
def agg_member_lists(spark, sf_dir):
    return load(spark, sf_dir, "documents", "lang", "source").groupBy("lang").agg(F.array_join(F.array_sort(F.collect_set("source")), ",").alias("sources"))


@query("SELECT p_partkey, CAST(row_number() OVER (PARTITION BY p_name ORDER BY p_partkey) AS INTEGER) AS ordinal, count(*) OVER (PARTITION BY p_name) AS x FROM part")
def win_member_ordinal(spark, sf_dir):
    w = Window.partitionBy("p_name")
    return load(spark, sf_dir, "part", "p_partkey", "p_name").select("p_partkey", F.row_number().over(w.orderBy("p_partkey")).alias("ordinal"), F.count(F.lit(1)).over(w).alias("x"))


@query("SELECT s_suppkey, CAST(rank() OVER (PARTITION BY s_nationkey ORDER BY s_acctbal DESC) AS INTEGER) AS r, CAST(dense_rank() OVER (PARTITION BY s_nationkey ORDER BY s_acctbal DESC) AS INTEGER) AS d, round(percent_rank() OVER (PARTITION BY s_nationkey ORDER BY s_acctbal DESC), 6) AS p FROM supplier")
def win_load_rank(spark, sf_dir):
    w = Window.partitionBy("s_nationkey").orderBy(F.desc("s_acctbal"))
    return load(spark, sf_dir, "supplier").select("s_suppkey", F.rank().over(w).alias("r"), F.dense_rank().over(w).alias("d"), F.round(F.percent_rank().over(w), 6).alias("p"))


@query("SELECT o_orderkey, round(sum(o_totalprice) OVER (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey ROWS UNBOUNDED PRECEDING), 2) AS running FROM orders")
def win_cumulative_load(spark, sf_dir):
    w = Window.partitionBy("o_custkey").orderBy("o_orderdate", "o_orderkey").rowsBetween(Window.unboundedPreceding, 0)
    return load(spark, sf_dir, "orders").select("o_orderkey", F.round(F.sum("o_totalprice").over(w), 2).alias("running"))


@query("SELECT event_id, CAST(sum(CASE WHEN gap > 1800 OR gap IS NULL THEN 1 ELSE 0 END) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS UNBOUNDED PRECEDING) AS BIGINT) AS session FROM (SELECT event_id, user_id, ts, epoch(ts) - epoch(lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id)) AS gap FROM events)")
def win_gap_sessions(spark, sf_dir):
    w = Window.partitionBy("user_id").orderBy("ts", "event_id")
    seconds = F.unix_micros(F.col("ts").cast("timestamp")) / 1e6
    gaps = load(spark, sf_dir, "events", "event_id", "user_id", "ts").withColumn("gap", seconds - F.lag(seconds).over(w))
    return gaps.select("event_id", F.sum(F.when((F.col("gap") > 1800) | F.col("gap").isNull(), 1).otherwise(0)).over(w.rowsBetween(Window.unboundedPreceding, 0)).cast("long").alias("session"))


@query("SELECT p_partkey, CAST(ntile(4) OVER (PARTITION BY p_brand ORDER BY p_retailprice, p_partkey) AS INTEGER) AS tile FROM part")
def win_ntile_placement(spark, sf_dir):
    return load(spark, sf_dir, "part").select("p_partkey", F.ntile(4).over(Window.partitionBy("p_brand").orderBy("p_retailprice", "p_partkey")).alias("tile"))


@query("SELECT event_id, round(sum(value) OVER (PARTITION BY user_id ORDER BY epoch_us(ts) RANGE BETWEEN 3600000000 PRECEDING AND CURRENT ROW), 4) AS hour_value FROM events")
def win_range_frame_value(spark, sf_dir):
    us = F.unix_micros(F.col("ts").cast("timestamp"))
    w = Window.partitionBy("user_id").orderBy(us).rangeBetween(-3_600_000_000, 0)
    return load(spark, sf_dir, "events").select("event_id", F.round(F.sum("value").over(w), 4).alias("hour_value"))


@query("SELECT doc_id, n_chars FROM documents ORDER BY n_chars DESC, doc_id LIMIT 10")
def topk_largest(spark, sf_dir):
    return load(spark, sf_dir, "documents", "doc_id", "n_chars").orderBy(F.desc("n_chars"), "doc_id").limit(10)


@query("SELECT lang, doc_id FROM (SELECT lang, doc_id, row_number() OVER (PARTITION BY lang ORDER BY n_chars DESC, doc_id) AS i FROM documents) WHERE i <= 3")
def topk_per_group(spark, sf_dir):
    w = Window.partitionBy("lang").orderBy(F.desc("n_chars"), "doc_id")
    return load(spark, sf_dir, "documents", "lang", "doc_id", "n_chars").withColumn("i", F.row_number().over(w)).filter("i <= 3").select("lang", "doc_id")


@query("SELECT p_partkey, row_number() OVER (PARTITION BY p_brand ORDER BY p_partkey) - 1 AS place FROM part")
def sort_members_stable(spark, sf_dir):
    """The place of each part in its brand's sorted run, as the rows of a sorted partition are numbered."""
    run = load(spark, sf_dir, "part", "p_brand", "p_partkey").repartition("p_brand").sortWithinPartitions("p_brand", "p_partkey")
    run = materialize(run.withColumn("at", F.monotonically_increasing_id()), "sorted")
    return run.join(run.groupBy("p_brand").agg(F.min("at").alias("start")), "p_brand").select("p_partkey", (F.col("at") - F.col("start")).alias("place"))


_A, _B = "SELECT doc_id FROM labels WHERE quality = 1", "SELECT doc_id FROM labels WHERE toxic = 1"
for _name, _op, _f in (("set_union", "UNION", lambda a, b: a.union(b).distinct()), ("set_union_all", "UNION ALL", lambda a, b: a.unionByName(b)), ("set_intersect", "INTERSECT", lambda a, b: a.intersect(b)), ("set_intersect_all", "INTERSECT ALL", lambda a, b: a.intersectAll(b)), ("set_except", "EXCEPT", lambda a, b: a.subtract(b)), ("set_except_all", "EXCEPT ALL", lambda a, b: a.exceptAll(b))):

    def _set(spark, sf_dir, f=_f):
        labels = load(spark, sf_dir, "labels")
        return f(labels.filter("quality = 1").select("doc_id"), labels.filter("toxic = 1").select("doc_id"))

    _set.__name__ = _name
    query(f"{_A} {_op} {_B}")(_set)


@query("SELECT p_partkey, len(list_intersect(string_split(p_name, ' '), string_split(p_type, ' '))) > 0 AS meets, CAST(len(list_distinct(list_concat(string_split(p_name, ' '), string_split(p_type, ' ')))) AS BIGINT) AS n_union FROM part")
def fn_array_sets(spark, sf_dir):
    a, b = F.split("p_name", " "), F.split("p_type", " ")
    return load(spark, sf_dir, "part").select("p_partkey", F.arrays_overlap(a, b).alias("meets"), F.size(F.array_union(a, b)).cast("long").alias("n_union"))


@query("SELECT c_custkey, trim(regexp_replace(lower(c_name), '[^a-z0-9]+', ' ', 'g')) AS name, CAST(levenshtein(c_name, c_mktsegment) AS INTEGER) AS edits FROM customer")
def fn_string_normalise(spark, sf_dir):
    return load(spark, sf_dir, "customer").select("c_custkey", F.trim(F.regexp_replace(F.lower("c_name"), "[^a-z0-9]+", " ")).alias("name"), F.levenshtein("c_name", "c_mktsegment").alias("edits"))


@query()
def fn_phonetic_key(spark, sf_dir):
    return load(spark, sf_dir, "part", "p_partkey", "p_name").select("p_partkey", F.soundex("p_name").alias("sound"))


@query("SELECT doc_id, CAST(greatest(len(w) - 2, 0) AS BIGINT) AS shingles FROM (SELECT doc_id, regexp_extract_all(lower(coalesce(text, '')), '[a-z0-9]+') AS w FROM documents)")
def fn_shingles(spark, sf_dir):
    w = F.regexp_extract_all(F.lower(F.coalesce("text", F.lit(""))), F.lit("([a-z0-9]+)"), 1)
    docs = load(spark, sf_dir, "documents", "doc_id", "text").select("doc_id", w.alias("w"))
    shingles = F.when(F.size("w") >= 3, F.transform(F.sequence(F.lit(1), F.size("w") - 2), lambda i: F.concat_ws(" ", F.slice("w", i, 3)))).otherwise(F.array())
    return docs.select("doc_id", F.size(shingles).cast("long").alias("shingles"))


@query("SELECT CAST(date_trunc('month', o_orderdate) AS DATE) AS month, count(*) AS n, CAST(max(date_diff('day', CAST(o_orderdate AS DATE), DATE '2000-01-01')) AS INTEGER) AS days FROM orders GROUP BY 1")
def fn_date_parts_orders(spark, sf_dir):
    day = F.col("o_orderdate").cast("date")
    return load(spark, sf_dir, "orders", "o_orderdate").groupBy(F.trunc(day, "month").alias("month")).agg(F.count(F.lit(1)).alias("n"), F.max(F.date_diff(F.lit("2000-01-01").cast("date"), day)).alias("days"))


@query("SELECT event_id, CAST(json_extract_string(props, '$.k') AS INTEGER) AS k FROM events")
def fn_json_props(spark, sf_dir):
    return load(spark, sf_dir, "events", "event_id", "props").select("event_id", F.from_json("props", "k int")["k"].alias("k"))


@query("SELECT page_id, regexp_extract(url, '^[a-z]+://([^/?#:]+)', 1) AS host FROM pages")
def fn_url_host(spark, sf_dir):
    return load(spark, sf_dir, "pages", "page_id", "url").select("page_id", F.parse_url("url", F.lit("HOST")).alias("host"))


@query("SELECT page_id, CAST(length(trim(regexp_replace(regexp_replace(html, '<[^>]*>', ' ', 'g'), '[ \\n\\t]+', ' ', 'g'))) AS BIGINT) AS n FROM pages")
def fn_html_text(spark, sf_dir):
    bare = F.trim(F.regexp_replace(F.regexp_replace("html", "<[^>]*>", " "), "[ \\n\\t]+", " "))
    return load(spark, sf_dir, "pages", "page_id", "html").select("page_id", F.length(bare).cast("long").alias("n"))


@query("SELECT p_brand, array_to_string(list_sort(list_distinct(list(p_type))), '|') AS types FROM part GROUP BY p_brand")
def fn_map_merge_values(spark, sf_dir):
    """Values of two halves of the table held in maps and merged key by key."""
    p = load(spark, sf_dir, "part", "p_partkey", "p_brand", "p_type")
    halves = p.groupBy("p_brand", (F.col("p_partkey") % 2).alias("half")).agg(F.create_map(F.lit("type"), F.collect_set("p_type")).alias("m"))
    even, odd = halves.filter("half = 0").select("p_brand", F.col("m").alias("m1")), halves.filter("half = 1").select("p_brand", F.col("m").alias("m2"))
    none = F.create_map(F.lit("type"), F.array().cast("array<string>"))
    merged = F.map_zip_with(F.coalesce("m1", none), F.coalesce("m2", none), lambda k, a, b: F.array_sort(F.array_union(a, b)))
    return even.join(odd, "p_brand", "full").select("p_brand", F.array_join(merged["type"], "|").alias("types"))


@query("SELECT vec_id, round(list_dot_product(CAST(embedding AS DOUBLE[]), CAST(e0 AS DOUBLE[])) / sqrt(list_dot_product(CAST(embedding AS DOUBLE[]), CAST(embedding AS DOUBLE[])) * list_dot_product(CAST(e0 AS DOUBLE[]), CAST(e0 AS DOUBLE[]))), 6) AS score FROM embeddings, (SELECT embedding AS e0 FROM embeddings WHERE vec_id = 0)")
def fn_vector_cosine(spark, sf_dir):
    v = load(spark, sf_dir, "embeddings", "vec_id", "embedding")
    return v.crossJoin(F.broadcast(v.filter("vec_id = 0").select(F.col("embedding").alias("e0")))).select("vec_id", F.round(cosine(F.col("embedding"), F.col("e0")), 6).alias("score"))


@query("SELECT p_partkey, round(1 / (1 + exp(-(p_size / 10.0 - 2))), 6) AS score FROM part")
def udf_score(spark, sf_dir):
    import numpy as np

    @F.pandas_udf("double")
    def logistic(x: pd.Series) -> pd.Series:
        return 1 / (1 + np.exp(-x))

    return load(spark, sf_dir, "part", "p_partkey", "p_size").select("p_partkey", F.round(logistic(F.col("p_size") / 10 - 2), 6).alias("score"))


@query("SELECT p_brand, CAST(count(DISTINCT p_size) AS BIGINT) AS sizes FROM part GROUP BY p_brand")
def udaf_union_sets(spark, sf_dir):
    def united(key, frame: pd.DataFrame) -> pd.DataFrame:
        return pd.DataFrame({"p_brand": [key[0]], "sizes": [len(set(frame["p_size"]))]})

    return load(spark, sf_dir, "part", "p_brand", "p_size").distinct().groupBy("p_brand").applyInPandas(united, "p_brand string, sizes bigint")


@query("SELECT a.p_partkey AS lo, b.p_partkey AS hi FROM part a JOIN part b ON a.p_name = b.p_name AND a.p_partkey < b.p_partkey")
def udtf_pairs(spark, sf_dir):
    """A table function over the tiles of a bucket: two chunks of bounded size, or one with itself."""
    from pyspark.sql.functions import udtf

    @udtf(returnType="lo bigint, hi bigint")
    class Pairs:
        def eval(self, first, second):
            for a in first:
                for b in second if second is not None else first:
                    if a < b or second is not None:
                        yield min(a, b), max(a, b)

    spark.udtf.register("bucket_pairs", Pairs)
    parts = load(spark, sf_dir, "part", "p_partkey", "p_name").filter("p_name IS NOT NULL")
    sized = parts.join(parts.groupBy("p_name").agg(F.ceil(F.count(F.lit(1)) / 200).cast("int").alias("n")), "p_name")
    chunks = sized.groupBy("p_name", "n", F.pmod(F.xxhash64("p_partkey"), F.col("n")).cast("int").alias("c")).agg(F.collect_list("p_partkey").alias("rids"))
    i = chunks.select("p_name", F.col("rids").alias("first"), F.col("c").alias("i"), F.explode(F.sequence(F.col("c"), F.col("n") - 1)).alias("j"))
    j = chunks.select("p_name", F.col("rids").alias("second"), F.col("c").alias("j"), F.explode(F.sequence(F.lit(0), F.col("c"))).alias("i"))
    tiles = i.join(j, ["p_name", "i", "j"]).select("first", F.when(F.col("i") < F.col("j"), F.col("second")).alias("second"))
    return spark.sql("SELECT p.lo, p.hi FROM {tiles} t, LATERAL bucket_pairs(t.first, t.second) p", tiles=tiles)


@query("SELECT doc_id, CAST(len(list_distinct(regexp_extract_all(lower(coalesce(text, '')), '[a-z0-9]+'))) AS INTEGER) AS n FROM documents")
def sql_register(spark, sf_dir):
    """A function registered under a name and called from SQL over a temporary view."""
    import re

    def count(texts: pd.Series) -> pd.Series:
        return texts.map(lambda t: len(set(re.findall("[a-z0-9]+", (t or "").lower()))))

    spark.udf.register("different_words", F.pandas_udf(count, "int"))
    load(spark, sf_dir, "documents", "doc_id", "text").createOrReplaceTempView("surface_documents")
    return spark.sql("SELECT doc_id, different_words(text) AS n FROM surface_documents")
