"""Registered queries against their SQL, and their plans."""

import pytest

from entity_engine.operators.pairwise import lean_join
from entity_engine.plans.registry import ORACLES, QUERIES
from tests.conftest import MEDIUM, SMALL

CHOSEN = ["doc_words", "band_buckets", "block_stats_part", "scheduled_pairs", "matched_pairs", "record_centric_entities", "bucket_centric_entities", "entity_fused_values", "skew_table_documents_16", "predicted_times", "join_asof_orders", "join_interval_events", "agg_grouping_sets_profile", "win_range_frame_value", "vector_search_topk", "stream_incremental_resolve", "stream_stream_interval", "stream_late_rows", "minhash_native_signature", "record_centric_spec_entities", "unblocked_kernel_entities", "blocking_quality_documents", "star_edges", "clique_edges", "match_rules_vote", "match_logistic", "merge_survivors", "placement_snake_16", "graph_files", "entity_files", "predicted_ratios", "sort_members_stable"]


@pytest.mark.parametrize("name", CHOSEN)
def test_equals_sql(name, compare):
    compare(QUERIES[name], ORACLES[name])


def test_every_query_is_wired():
    import __spark_entry__ as entry

    assert set(QUERIES) <= set(entry.queries()) and set(entry.oracle_sql()) <= set(entry.queries())


def test_residents_have_truth(spark):
    rows = QUERIES["resident_records"](spark, SMALL).toPandas()
    assert len(rows) > 1000 and rows.rid.is_unique and not rows.duplicated(["true_entity", "domain"]).any()
    quality = QUERIES["residents_pair_quality"](spark, SMALL).first()
    assert quality["precision"] > 0.9 and quality["recall"] > 0.9


def test_skew_is_worse_inside_buckets(spark):
    skew = {r["kind"]: r["skew"] for r in QUERIES["residents_skew_table"](spark, SMALL).collect()}
    assert skew["bucket_compute"] > 2 * skew["record_compute"]


def test_keys_come_before_heavy_columns(spark):
    docs = spark.read.parquet(f"{SMALL}/documents.parquet")
    labels = spark.read.parquet(f"{SMALL}/labels.parquet")
    plan = lean_join([docs.select("doc_id", "text"), labels.select("doc_id", "toxic")], "doc_id")._jdf.queryExecution().executedPlan().toString()
    assert "LeftSemi" in plan and "CartesianProduct" not in plan


@pytest.mark.parametrize("name", ["doc_benchmark_similarity_join", "udtf_pairs"])
def test_every_pair_is_found(name, compare):
    compare(QUERIES[name], ORACLES[name], MEDIUM)


def test_hashed_search_recall(spark):
    every, hashed = ({(r["query_id"], r["vec_id"]) for r in QUERIES[f"vector_search_{x}"](spark, MEDIUM).collect()} for x in ("topk", "hashed"))
    assert len(every & hashed) >= 0.9 * len(every)


def test_predicates_find_the_people(spark):
    """Rules lifted to fused records, and a classifier trained on half of the people."""
    rules, learned = QUERIES["residents_rules_quality"](spark, SMALL).first(), QUERIES["learned_match_quality"](spark, SMALL).first()
    assert rules["precision"] > 0.95 and rules["recall"] > 0.9
    assert learned["precision"] > 0.95 and learned["recall"] > 0.95


def test_memory_of_compared_pairs_saves_comparisons(spark):
    told = {(r["remembers"], r["round"]): r["comparisons"] for r in QUERIES["ablation_compared_pairs"](spark, SMALL).collect()}
    assert told[True, 1] == told[False, 1] and told[True, 2] < told[False, 2]


@pytest.mark.parametrize(("name", "table"), [('generated_source', 'customer'), ('giant_bucket_effect', 'orders'), ('kernel_bounds', 'lineitem'), ('predicted_ratios', 'orders'), ('round_factor', 'lineitem')])
def test_reads_a_given_table(name, table, spark, compare, monkeypatch):
    """Rows come from the table: its own SQL, and the scan that Spark plans."""
    from entity_engine.plans import blocks, matches, surface

    seen = []
    for module in (blocks, matches, surface):
        monkeypatch.setattr(module, "load", lambda s, d, t, *c, real=module.load: (seen.append(t), real(s, d, t, *c))[1])
    compare(QUERIES[name], ORACLES[name])
    assert seen == [table]


def test_blocking_quality_of_any_number_of_records(spark, tmp_path):
    """F16: more records than the sequential kernel takes, against pairs counted one by one from the 120 different texts behind them."""
    import itertools
    import random
    from collections import Counter

    import numpy as np
    import pyarrow as pa

    from entity_engine.functions.lsh import HashFamily, signature
    from entity_engine.functions.tokens import _digests

    rng = random.Random(7)
    texts = [" ".join(rng.sample("abcdefghijklmnopqrst", rng.randint(4, 12))) for _ in range(90)]
    texts += [t + " z" for t in texts[:30]]
    rows = [(i, texts[i % 120]) for i in range(20_200)] + [(20_200, None), (20_201, "--")]
    spark.createDataFrame(rows, "doc_id bigint, text string").write.parquet(f"{tmp_path}/documents.parquet")
    got = QUERIES["blocking_quality_documents"](spark, str(tmp_path)).first()

    sets = [frozenset(w) for w in _digests(pa.array([t for _, t in rows])).to_pylist()]
    many = Counter(s for s in sets if s)
    family, heads = HashFamily(), list(many)
    keys = {s: signature(np.array(sorted(s), dtype=np.uint64), family).reshape(family.b, family.a) for s in heads}
    root = {s: s for s in heads}

    def top(s):
        while root[s] != s:
            s = root[s]
        return s

    for a, b in itertools.combinations(heads, 2):
        if len(a & b) >= 0.8 * len(a | b):
            root[top(a)] = top(b)
    listed = found = sum(m * (m - 1) // 2 for m in many.values())
    for a, b in itertools.combinations(heads, 2):
        if (keys[a] == keys[b]).all(axis=1).any():
            listed += many[a] * many[b]
            found += many[a] * many[b] * (top(a) == top(b))
    size = Counter()
    for s in heads:
        size[top(s)] += many[s]
    n = len(rows)
    assert got["reduction_ratio"] == round(1 - listed / (n * (n - 1) / 2), 6)
    assert got["pair_completeness"] == round(found / sum(m * (m - 1) / 2 for m in size.values()), 6)


def test_baseline_sends_words_where_they_can_match(compare, monkeypatch):
    """sketches go to every bucket, one-record ones included; words only to buckets where their record can match."""
    from entity_engine.operators import bucket_centric as BC
    from entity_engine.operators import distinct as D

    least, sent, slots = [], [], []
    real_tiles, real_resolve = D.tiles, BC.resolve_buckets
    monkeypatch.setattr(D, "tiles", lambda e, chunk=2000, least=2, seen=least: (seen.append(least), slots.append(e.count()), real_tiles(e, chunk, least))[2])
    monkeypatch.setattr(BC, "resolve_buckets", lambda e, *a: (sent.append(e.count()), real_resolve(e, *a))[1])
    compare(QUERIES["bucket_centric_mr_entities"], ORACLES["bucket_centric_mr_entities"])
    assert least == [1] and 0 < sent[0] < slots[0] / 5
