"""Queries of match predicates, merges, baselines and measures that stand beside the methods of blocks."""

from __future__ import annotations

import uuid
from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from entity_engine.functions import tokens
from entity_engine.functions.lsh import HashFamily, minhash_native
from entity_engine.operators import blocking as B
from entity_engine.operators import bucket_centric as BC
from entity_engine.operators import costmodel as C
from entity_engine.operators import distinct as D
from entity_engine.operators import entities as E
from entity_engine.operators import matching as M
from entity_engine.operators import record_centric as RC
from entity_engine.operators.profiles import pair_profiles
from entity_engine.plans import sql as S
from entity_engine.plans.blocks import FAMILY, _add, _set_stats, edges, graph, sets, texts, words
from entity_engine.plans.catalogue import query
from entity_engine.sources.residents import RELEVANT, residents
from entity_engine.sources.tables import load, load_graph, materialize, save_entities, save_graph, shared_dir

_SINGLE = HashFamily(1, 3)


@query(S.block("SELECT rid, CAST(k AS INTEGER) AS k, h FROM mh", family=_SINGLE))
def minhash_native_signature(spark, sf_dir):
    signed = words(spark, sf_dir).filter(F.size("words") > 0).select("rid", minhash_native(F.col("words"), _SINGLE).alias("sig"))
    return signed.select("rid", F.posexplode("sig").alias("k", "h"))


# Match predicates on pairs of parts of one brand and size.
_BASE = B.PART_TEXT


def _parts(spark, sf_dir) -> DataFrame:
    p = load(spark, sf_dir, "part", "p_partkey", "p_name", "p_brand", "p_type", "p_size")
    first = F.split("p_name", " ")
    return p.select(F.col("p_partkey").alias("rid"), "p_name", "p_brand", "p_type", "p_size", first[0].alias("x"), F.get(first, F.lit(1)).alias("y"), tokens.words(F.expr(_BASE)).alias("words"))


def _candidates(parts: DataFrame) -> DataFrame:
    block = parts.select(F.xxhash64("p_brand", "p_size").alias("bucket_id"), "rid")
    return B.tiled_pairs(block).select("lo", "hi")


_PAIR = f"""WITH p AS (SELECT p_partkey AS rid, p_brand, p_size, p_name, p_type, string_split(p_name, ' ')[1] AS x, string_split(p_name, ' ')[2] AS y,
 list_distinct(regexp_extract_all(lower({_BASE}), '[a-z0-9]+')) AS ws FROM part),
pr AS (SELECT a.rid AS lo, b.rid AS hi, a.p_name AS n1, b.p_name AS n2, a.p_type AS t1, b.p_type AS t2, a.x AS x1, b.x AS x2, a.y AS y1, b.y AS y2,
 len(list_intersect(a.ws, b.ws)) AS i, len(a.ws) AS s1, len(b.ws) AS s2 FROM p a JOIN p b ON a.p_brand = b.p_brand AND a.p_size = b.p_size AND a.rid < b.rid)
SELECT lo, hi FROM pr WHERE """
_TYPE, _EDIT, _OVERLAP = "lower(t1) = lower(t2)", "levenshtein(lower(n1), lower(n2)) <= 5", "i >= 5"
_JACCARD = "CAST(i AS DOUBLE) / (s1 + s2 - i)"


def _similarity(a, b):
    return tokens.jaccard(a("words"), b("words"))


def _same_type(a, b):
    return M.ExactKeys(("p_type",))(a, b)


SPECS = {
    "exact_keys": (M.ExactKeys(("p_type",)), _TYPE),
    "exact_keys_null_safe": (M.ExactKeys(("p_type", "y"), null_safe=True), f"{_TYPE} AND lower(y1) IS NOT DISTINCT FROM lower(y2)"),
    "jaccard": (M.JaccardAtLeast("words", 0.6), f"{_JACCARD} >= 0.6"),
    "containment": (M.ContainmentAtLeast("words", 0.7), "i >= 0.7 * least(s1, s2)"),
    "overlap": (M.OverlapAtLeast("words", 5), _OVERLAP),
    "edit_within": (M.EditWithin("p_name", 5), _EDIT),
    "unordered_equal": (M.UnorderedEqual(("x", "y")), "y1 IS NOT NULL AND y2 IS NOT NULL AND list_sort([lower(x1), lower(y1)]) = list_sort([lower(x2), lower(y2)])"),
    "rules_vote": (M.Rules((M.ExactKeys(("p_type",)), M.EditWithin("p_name", 5), M.OverlapAtLeast("words", 5)), 2), f"CAST({_TYPE} AS INTEGER) + CAST({_EDIT} AS INTEGER) + CAST({_OVERLAP} AS INTEGER) >= 2"),
    "logistic": (M.ScoreModel((_similarity, _same_type), (6.0, 1.5), -4.25, 0.5), f"1 / (1 + exp(-(-4.25 + 6.0 * {_JACCARD} + 1.5 * CAST({_TYPE} AS INTEGER)))) >= 0.5"),
}

for _name, (_spec, _where) in SPECS.items():

    def _matched(spark, sf_dir, spec=_spec):
        parts = materialize(_parts(spark, sf_dir), "parts")
        return M.matched_by(_candidates(parts), parts, spec)

    _add(f"match_{_name}", _matched, _PAIR + _where)


_ENTITIES = S.block("SELECT rid, entity_id FROM comp", ctes=S.components(), recursive=True)


@query(_ENTITIES)
def record_centric_spec_entities(spark, sf_dir):
    """Record-centric resolution under a predicate of the caller's."""
    g = graph(spark, sf_dir)
    g.records = materialize(g.records.withColumn("bag", F.col("words")), "records")
    return RC.record_centric(g, match=M.JaccardAtLeast("bag", 0.8)).entities


@query()
def residents_rules_quality(spark, sf_dir):
    """Residents by rules (equal birthday, names in either order, equal phone, nearly equal address of mail; two of them), against the truth."""
    people = residents(spark, sf_dir)
    g = B.build_graph(people, B.RecordSpec("rid", RELEVANT), HashFamily(4, 20))
    g.records = materialize(g.records.join(people.select("rid", "first", "last", "dob", "phone", "email"), "rid"), "records")
    rules = M.Rules((M.ExactKeys(("dob",)), M.UnorderedEqual(("first", "last")), M.ExactKeys(("phone",)), M.EditWithin("email", 1)), 2)
    found = RC.record_centric(g, match=rules).entities
    return E.pair_quality(found, people.select("rid", "true_entity"))


def _judged_people(people: DataFrame) -> DataFrame:
    """Residents for :func:`pair_profiles`: marked where the customer's key is even; keys are birthday, phone, names in either order, and the truth."""

    def key(*columns):
        values = [M.normalised(F.col(c)) for c in columns]
        return F.when(reduce(Column.__and__, [F.col(c).isNotNull() for c in columns]), F.xxhash64(F.array_sort(F.array(*values))))

    words = F.transform(tokens.words(F.concat_ws(" ", *RELEVANT)), lambda w: F.xxhash64(w))
    blocks = F.array(F.when(F.col("dob").isNotNull(), F.xxhash64("dob")), F.when(F.col("last").isNotNull(), F.xxhash64("last", "street")))
    return people.select("rid", F.expr("int(true_entity div 10 % 2 = 0)").alias("mark"), words.alias("words"), F.array(key("dob"), key("phone"), key("first", "last"), F.col("true_entity")).alias("keys"), blocks.alias("blocks"))


@query()
def learned_match_quality(spark, sf_dir):
    """A logistic classifier trained on pairs of customers whose key is even, judged by pairs of all."""
    profiles = materialize(pair_profiles(_judged_people(residents(spark, sf_dir)), 4), "profiles")
    union = F.col("size") - F.col("shared")
    rows = profiles.withColumn("similarity", F.when(union == 0, F.lit(0.0)).otherwise(F.col("shared") / union)).withColumn("truth", F.getbit("equal", F.lit(3)).cast("int"))
    features = (lambda a, b: F.col("similarity"), *[lambda a, b, k=k: F.getbit("equal", F.lit(k)) for k in range(3)])
    model = M.train_match_model(rows.filter("mark = 1"), features, weight="n")
    judged = rows.withColumn("said", model(M.side("a_"), M.side("b_")).cast("int"))
    hit = F.sum(F.col("said") * F.col("truth") * F.col("n"))
    return judged.agg(F.coalesce(F.sum("n"), F.lit(0)).alias("pairs"), F.round(hit / F.sum(F.col("said") * F.col("n")), 6).alias("precision"), F.round(hit / F.sum(F.col("truth") * F.col("n")), 6).alias("recall"))


@query("SELECT o_custkey, arg_min(o_orderpriority, ((CASE o_orderstatus WHEN 'F' THEN 0 WHEN 'O' THEN 1 ELSE 2 END), o_orderpriority)) AS preferred, arg_max(o_orderstatus, (o_orderdate, o_orderstatus)) AS newest, list_sort(list_distinct(list(o_orderpriority)))[1] AS first_value FROM orders GROUP BY o_custkey")
def merge_survivors(spark, sf_dir):
    """Fused values by source priority, by date, and by union."""
    orders = load(spark, sf_dir, "orders", "o_custkey", "o_orderpriority", "o_orderstatus", "o_orderdate")
    return orders.groupBy("o_custkey").agg(M.prefer_source("o_orderpriority", "o_orderstatus", ("F", "O")).alias("preferred"), M.newest("o_orderstatus", "o_orderdate").alias("newest"), M.union_values("o_orderpriority")[0].alias("first_value"))


# The quadratic reference, and what blocking loses against it.
_ALL_PAIRS = """RECURSIVE rec AS MATERIALIZED (SELECT doc_id AS rid, list_distinct(regexp_extract_all(lower(coalesce(text, '')), '[a-z0-9]+')) AS ws FROM documents),
m AS MATERIALIZED (SELECT lo, hi FROM (SELECT a.rid AS lo, b.rid AS hi, len(list_intersect(a.ws, b.ws)) AS i, len(a.ws) AS na, len(b.ws) AS nb FROM rec a JOIN rec b ON a.rid < b.rid AND len(a.ws) >= 0.8 * len(b.ws) AND len(b.ws) >= 0.8 * len(a.ws)) WHERE na + nb - i > 0 AND i / (na + nb - i) >= 0.8),
l AS (SELECT lo AS a, hi AS b FROM m UNION ALL SELECT hi, lo FROM m),
reach AS (SELECT rid AS v, rid AS c FROM rec UNION SELECT l.b, reach.c FROM reach JOIN l ON l.a = reach.v),
exact AS (SELECT v AS rid, min(c) AS entity_id FROM reach GROUP BY v)"""


@query(f"WITH {_ALL_PAIRS} SELECT rid, entity_id FROM exact")
def unblocked_kernel_entities(spark, sf_dir):
    return BC.resolve_exact(words(spark, sf_dir)).withColumnRenamed("comp", "entity_id")


@query(f"WITH {_ALL_PAIRS}, {S.front()}, {S.PAIRS} ".replace("rec AS MATERIALIZED (SELECT doc_id AS rid, list_distinct(regexp_extract_all(lower(coalesce(text, '')), '[a-z0-9]+')) AS ws FROM documents),\nwid", "wid").replace("rec AS MATERIALIZED (SELECT doc_id AS rid, list_distinct(regexp_extract_all(lower(coalesce(text, '')), '[a-z0-9]+')) AS ws FROM documents),\nwid", "wid") + """SELECT round(1 - (SELECT count(*) FROM pairs) / (SELECT count(*) * (count(*) - 1) / 2 FROM rec), 6) AS reduction_ratio,
 round((SELECT count(*) FROM pairs JOIN exact x ON x.rid = lo JOIN exact y ON y.rid = hi AND x.entity_id = y.entity_id) / (SELECT sum(n * (n - 1) / 2) FROM (SELECT count(*) AS n FROM exact GROUP BY entity_id)), 6) AS pair_completeness""")
def blocking_quality_documents(spark, sf_dir):
    """How many pairs blocking saves, and which share of the pairs that the unblocked kernel puts together it lists."""
    records, heads, _ = sets(spark, sf_dir)
    return E.set_blocking_quality(heads, D.head_components(records, heads), records.count())


# Partial entities of the kernel inside buckets, as stars and as cliques.
_IN_BUCKETS = f"""{S.matches()},
bl AS (SELECT x.bucket_id, lo AS a, hi AS b FROM matches JOIN ns x ON x.rid = lo JOIN ns y ON y.rid = hi AND y.bucket_id = x.bucket_id),
bb AS (SELECT * FROM bl UNION ALL SELECT bucket_id, b, a FROM bl),
br AS (SELECT bucket_id, rid AS v, rid AS c FROM ns UNION SELECT br.bucket_id, bb.b, br.c FROM br JOIN bb ON bb.bucket_id = br.bucket_id AND bb.a = br.v),
part_ AS (SELECT bucket_id, v, min(c) AS centre FROM br GROUP BY bucket_id, v)"""


@query(S.block("SELECT DISTINCT centre AS a, v AS b FROM part_ WHERE centre <> v", ctes=_IN_BUCKETS, recursive=True))
def star_edges(spark, sf_dir):
    return BC.star_edges(BC.partial_entities(graph(spark, sf_dir))).distinct()


@query(S.block("SELECT DISTINCT x.v AS a, y.v AS b FROM part_ x JOIN part_ y ON x.bucket_id = y.bucket_id AND x.centre = y.centre AND x.v < y.v", ctes=_IN_BUCKETS, recursive=True))
def clique_edges(spark, sf_dir):
    records, heads, members = sets(spark, sf_dir)
    linked = BC.clique_edges(BC.head_partials(records, heads)).select(F.col("a").alias("lo"), F.col("b").alias("hi"))
    return D.record_pairs(linked, members).select(F.col("lo").alias("a"), F.col("hi").alias("b"))


# Placement of buckets on processors, the policies whose order SQL can repeat.
_AT = {
    "hash": "CAST('0x' || substr(md5(bucket_id), 1, 8) AS BIGINT) % {p}",
    "round_robin": "(row_number() OVER (ORDER BY x DESC, bucket_id) - 1) % {p}",
    "snake": "CASE WHEN ((row_number() OVER (ORDER BY x DESC, bucket_id) - 1) // {p}) % 2 = 1 THEN {p} - 1 - (row_number() OVER (ORDER BY x DESC, bucket_id) - 1) % {p} ELSE (row_number() OVER (ORDER BY x DESC, bucket_id) - 1) % {p} END",
}
for _policy in (*_AT, "greedy_largest_first"):
    for _p in (4, 16, 160):

        def _placed(spark, sf_dir, policy=_policy, p=_p):
            placed = BC.assign_buckets(B.bucket_sizes(B.drop_singletons(edges(spark, sf_dir, "part"))), p, policy)
            return C.skew(placed.groupBy("processor").agg(F.sum(F.expr("x * (x - 1) div 2")).cast("long").alias("load"))).select(F.lit(policy).alias("policy"), "most", "average", "skew")

        _sql = None
        if _policy in _AT:
            _sql = S.block(f"SELECT '{_policy}' AS policy, max(load) AS most, round(avg(load), 6) AS average, round(max(load) / avg(load), 6) AS skew FROM (SELECT processor, CAST(sum(x * (x - 1) // 2) AS BIGINT) AS load FROM (SELECT x, {_AT[_policy].format(p=_p)} AS processor FROM sizes WHERE x > 1) GROUP BY processor)", "part")
        _add(f"placement_{_policy}_{_p}", _placed, _sql)

for _kind in C.KINDS:
    _add(f"loads_{_kind}_documents_4", lambda spark, sf_dir, k=_kind: C.processor_loads(edges(spark, sf_dir), 4, k), S.block(S.loads(4, _kind)))


@query(S.block("SELECT t, slots, round(t / slots, 6) AS ratio, bigger FROM (SELECT CAST(sum(x * (x - 1) // 2) AS BIGINT) AS t, CAST((SELECT count(*) FROM rec) * 30 AS BIGINT) AS slots, count(*) FILTER (x >= 3 AND x * (x - 1) // 2 >= x) AS bigger FROM sizes)", "part"))
def pairs_against_slots(spark, sf_dir):
    """Pairs against n b slots: pairs win as soon as buckets of three records are common."""
    e = edges(spark, sf_dir, "part")
    n = texts(spark, sf_dir, "part").agg((F.count(F.lit(1)) * FAMILY.b).alias("slots"))
    t = B.bucket_sizes(e).agg(F.sum(F.expr("x * (x - 1) div 2")).cast("long").alias("t"), F.count_if((F.col("x") >= 3) & (F.expr("x * (x - 1) div 2") >= F.col("x"))).alias("bigger"))
    return t.crossJoin(F.broadcast(n)).select("t", "slots", F.round(F.col("t") / F.col("slots"), 6).alias("ratio"), "bigger")


@query("SELECT DISTINCT x, x * (x - 1) / 2 AS bucket_comparisons, CAST(x - 1 AS DOUBLE) AS record_receivers, x / 2 AS record_payloads_average, CAST(x - 1 AS DOUBLE) AS record_payloads_most FROM (SELECT count(*) AS x FROM orders GROUP BY o_custkey) WHERE x > 1")
def giant_bucket_effect(spark, sf_dir):
    """Of the sizes that buckets have, orders of one customer being a bucket."""
    sizes = B.bucket_sizes(load(spark, sf_dir, "orders").select(F.col("o_custkey").alias("bucket_id"))).filter("x > 1").select("x").distinct()
    return sizes.select("x", *[c.cast("double").alias(name) for name, c in C.giant_bucket_effect(F.col("x")).items()])


@query(S.block("SELECT approach, p, round(time / p, 3) AS time FROM (SELECT 'bucket' AS approach, (SELECT sum(x * (x - 1) // 2) FROM sizes) + (SELECT sum(x) FROM sizes WHERE x > 1) AS time UNION ALL SELECT 'record', 2 * 1.328125 * (SELECT count(*) FROM pairs)), (VALUES (4), (16), (160)) t(p)", "part", ctes=S.PAIRS))
def ideal_times(spark, sf_dir):
    """Both ways' time without any skew, by processors."""
    stats = _set_stats(spark, sf_dir, "part").first()
    cost = C.CostParams(stats["n"], FAMILY.b, stats["t"], stats["u"], stats["slots"] / (stats["n"] * FAMILY.b))
    return spark.createDataFrame([(a, p, round(C.ideal_time(cost, a, p), 3)) for a in ("bucket", "record") for p in (4, 16, 160)], "approach string, p int, time double")


# What each idea saves: singleton removal and pair de-duplication on and off, skew over (a, b).
@query(S.block("SELECT (SELECT count(*) FROM edges) AS slots, (SELECT count(*) FROM ns) AS slots_without_singletons, (SELECT CAST(sum(x * (x - 1) // 2) AS BIGINT) FROM sizes) AS comparisons, (SELECT count(*) FROM pairs) AS comparisons_without_repeats", ctes=S.PAIRS))
def ablation_savings(spark, sf_dir):
    e = edges(spark, sf_dir)
    kept = materialize(B.drop_singletons(e), "edges")
    out = e.agg(F.count(F.lit(1)).alias("slots"))
    for part in (kept.agg(F.count(F.lit(1)).alias("slots_without_singletons")), B.bucket_sizes(e).agg(F.sum(F.expr("x * (x - 1) div 2")).cast("long").alias("comparisons")), B.unique_pairs(kept).agg(F.count(F.lit(1)).alias("comparisons_without_repeats"))):
        out = out.crossJoin(F.broadcast(part))
    return out


@query()
def ablation_compared_pairs(spark, sf_dir):
    """Comparisons of each round with and without the memory of compared pairs."""
    told = RC.record_centric_sets(*sets(spark, sf_dir), ledger=True).ledger
    rows = [(on, r["round"], r["comparisons" if on else "every_comparison"]) for on in (True, False) for r in told]
    return spark.createDataFrame(rows, "remembers boolean, round int, comparisons bigint")


for _a, _b in ((1, 3), (3, 10), (5, 20)):
    _f = HashFamily(_a, _b)
    _row = f"SELECT max(load) AS most, round(avg(load), 6) AS average, round(max(load) / avg(load), 6) AS skew FROM ({S.loads(16, 'bucket_compute')})"
    _add(f"bucket_skew_{_a}_{_b}", lambda spark, sf_dir, f=_f: C.skew(C.processor_loads(edges(spark, sf_dir, "part", f), 16, "bucket_compute")), S.block(_row, "part", family=_f))


@query(S.block("SELECT bucket_id, band, rid FROM ns"))
def graph_files(spark, sf_dir):
    """Adjacency and record files, written and read again."""
    g, path = graph(spark, sf_dir), f"{shared_dir(spark)}/entity_engine/graph-{uuid.uuid4().hex}"
    save_graph(g.edges, g.records, path)
    found, records = load_graph(spark, path)
    return found.join(records.select("rid"), "rid", "left_semi").select("bucket_id", "band", "rid")


@query("SELECT doc_id AS rid, CASE WHEN doc_id % 3 = 0 THEN -1 ELSE doc_id END AS entity_id FROM documents")
def entity_files(spark, sf_dir):
    """Entities written by slices; a second write replaces the slices that it has, and no other."""
    path = f"{shared_dir(spark)}/entity_engine/entities-{uuid.uuid4().hex}"
    first = load(spark, sf_dir, "documents", "doc_id").select(F.col("doc_id").alias("rid"), F.when(F.pmod("doc_id", F.lit(3)) == 0, F.lit(-1)).otherwise(F.col("doc_id")).cast("long").alias("entity_id"))
    save_entities(first, path)
    save_entities(first.filter("entity_id = -1 OR pmod(xxhash64(entity_id), 8) = (SELECT pmod(xxhash64(CAST(-1 AS BIGINT)), 8))"), path)
    return spark.read.parquet(path).select("rid", "entity_id")
