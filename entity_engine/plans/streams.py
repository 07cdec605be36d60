"""Queries of the streaming forms, run over what the tables hold."""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from entity_engine.functions.lsh import HashFamily
from entity_engine.plans import sql as S
from entity_engine.plans.blocks import FAMILY, edges, texts
from entity_engine.plans.catalogue import query
from entity_engine.sources.tables import load, materialize, shared_dir
from entity_engine.streaming import resolve as R


def _events(spark, sf_dir) -> DataFrame:
    """Events as a stream that comes in one batch."""
    rows = load(spark, sf_dir, "events")
    path = f"{shared_dir(spark)}/entity_engine/events-{uuid.uuid4().hex}"
    R.timed(rows).write.parquet(path)
    return R.file_stream(spark, path, R.timed(rows).schema, None)


def _name(kind: str) -> str:
    return f"{kind}_{uuid.uuid4().hex[:8]}"


@query("SELECT date_trunc('hour', ts) AS start, event_type, count(*) AS n FROM events GROUP BY ALL")
def stream_tumbling(spark, sf_dir):
    out = R.drain(R.tumbling(_events(spark, sf_dir)), _name("tumbling"), "complete")
    return out.select(F.col("window.start").cast("timestamp_ntz").alias("start"), "event_type", "n")


@query("SELECT start, event_type, count(*) AS n FROM (SELECT event_type, unnest([date_trunc('hour', ts), date_trunc('hour', ts) - INTERVAL 1 HOUR]) AS start FROM events) GROUP BY ALL")
def stream_sliding(spark, sf_dir):
    out = R.drain(R.sliding(_events(spark, sf_dir)), _name("sliding"), "complete")
    return out.select(F.col("window.start").cast("timestamp_ntz").alias("start"), "event_type", "n")


#: Sessions that the watermark, an hour behind the last event, has closed.
SESSIONS = """WITH gaps AS (SELECT user_id, ts, CASE WHEN ts <= lag(ts) OVER (PARTITION BY user_id ORDER BY ts) + INTERVAL 30 MINUTE THEN 0 ELSE 1 END AS fresh FROM events),
numbered AS (SELECT user_id, ts, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS k FROM gaps)
SELECT min(ts) AS start, user_id, count(*) AS n FROM numbered GROUP BY user_id, k HAVING max(ts) + INTERVAL 30 MINUTE <= (SELECT max(ts) - INTERVAL 1 HOUR FROM events)"""


@query(SESSIONS)
def stream_session(spark, sf_dir):
    out = R.drain(R.sessions(_events(spark, sf_dir)), _name("sessions"), "append")
    return out.select(F.col("session_window.start").cast("timestamp_ntz").alias("start"), "user_id", "n")


@query("SELECT count(DISTINCT event_id) AS n FROM events")
def stream_dedup(spark, sf_dir):
    events = _events(spark, sf_dir)
    out = R.drain(R.deduplicated(events.union(events), ["event_id"], "10 days"), _name("dedup"))
    return out.agg(F.count(F.lit(1)).alias("n"))


@query("SELECT event_id, c_mktsegment FROM events LEFT JOIN customer ON c_custkey = user_id")
def stream_static_lookup(spark, sf_dir):
    customers = load(spark, sf_dir, "customer", "c_custkey", "c_mktsegment").withColumnRenamed("c_custkey", "user_id")
    return R.drain(R.looked_up(_events(spark, sf_dir), customers, "user_id"), _name("lookup")).select("event_id", "c_mktsegment")


@query("SELECT a.event_id AS first, b.event_id AS second FROM events a JOIN events b ON a.user_id = b.user_id AND b.ts > a.ts AND b.ts <= a.ts + INTERVAL 1 HOUR")
def stream_stream_interval(spark, sf_dir):
    return R.drain(R.followed(_events(spark, sf_dir), _events(spark, sf_dir)), _name("interval")).select("first", "second")


@query(S.block("SELECT bucket_id FROM sizes WHERE x > 5"))
def stream_bucket_state(spark, sf_dir):
    e = materialize(edges(spark, sf_dir).select("bucket_id", "rid"), "edges")
    path = e.inputFiles()[0].rsplit("/", 1)[0]
    out = R.drain(R.bucket_alarms(R.file_stream(spark, path, e.schema, 1000), 5), _name("alarms"))
    return out.select("bucket_id")


@query("SELECT count(*) AS n, (SELECT count(*) FROM events WHERE ts < (SELECT max(ts) FROM events) - INTERVAL 2 DAY) AS late FROM events")
def stream_late_rows(spark, sf_dir):
    """Every event, then old ones again under new ids: these come behind the watermark, are dropped and counted."""
    rows = R.timed(load(spark, sf_dir, "events"))
    path = f"{shared_dir(spark)}/entity_engine/late-{uuid.uuid4().hex}"
    rows.repartition(1).write.parquet(path)
    last = rows.join(F.broadcast(rows.agg(F.max("ts").alias("last"))), F.lit(True))
    # a batch is judged by the watermark of the one before the last: the newest events come once more in between
    last.filter("ts = last").drop("last").repartition(1).write.mode("append").parquet(path)
    old = last.filter(F.col("ts") < F.col("last") - F.expr("INTERVAL 2 DAYS")).drop("last")
    old.withColumn("event_id", -1 - F.col("event_id")).repartition(1).write.mode("append").parquet(path)
    seen = R.deduplicated(R.file_stream(spark, path, rows.schema, 1), ["event_id"], "1 hour")
    progress: list = []
    kept = R.drain(seen, _name("late"), progress=progress)
    late = sum(op["numRowsDroppedByWatermark"] for p in progress for op in p["stateOperators"])
    return kept.agg(F.count(F.lit(1)).alias("n"), F.lit(late).cast("long").alias("late"))


@query(S.block("SELECT rid, entity_id FROM comp", ctes=S.components(), recursive=True, family=FAMILY))
def stream_incremental_resolve(spark, sf_dir):
    """Documents in four batches; entities equal those of one batch."""
    docs = texts(spark, sf_dir)
    path = f"{shared_dir(spark)}/entity_engine/arrivals-{uuid.uuid4().hex}"
    for k in range(4):
        docs.filter(F.pmod("rid", F.lit(4)) == k).write.mode("append").parquet(path)
    resolver = R.IncrementalResolver(spark, HashFamily())
    files = max(1, -(-len(spark.read.schema(docs.schema).parquet(path).inputFiles()) // 4))
    resolver.attach(R.file_stream(spark, path, docs.schema, files)).awaitTermination()
    return resolver.entities().select("rid", F.col("comp").alias("entity_id"))
