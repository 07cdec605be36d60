"""Pairs that share a bucket, counted without being listed, against pairs told one by one."""

import itertools
import random

import numpy as np
import pytest

from entity_engine.operators import distinct as D
from entity_engine.operators import pair_counts as P
from entity_engine.plans.registry import ORACLES, QUERIES


def _buckets(seed: int, n: int, buckets: int) -> tuple[dict, dict]:
    rng = random.Random(seed)
    own = {r: sorted(rng.sample(range(-buckets, buckets), rng.randint(1, 8))) for r in range(n)}
    return own, {r: (rng.randint(1, 9), rng.randint(0, 1)) for r in own}


def _one_by_one(own: dict, weight: dict) -> list[int]:
    met = [(a, b) for a, b in itertools.combinations(own, 2) if set(own[a]) & set(own[b])]
    return [sum(weight[a][k] * weight[b][k] for a, b in met) for k in (0, 1)]


@pytest.mark.parametrize("chunk", [7, 8000])
def test_counts_of_tables(spark, chunk):
    own, weight = _buckets(3, 150, 30)
    edges = spark.createDataFrame([(b, r, *weight[r]) for r in own for b in own[r]], "bucket_id bigint, rid bigint, m bigint, asleep bigint")
    assert list(P.count_pairs(edges, "m", "asleep", chunk=chunk).first()) == _one_by_one(own, weight)
    assert list(P.count_pairs(edges.limit(0), "m").first()) == [0]


@pytest.mark.parametrize("listed", [0, 5, 4096])
@pytest.mark.parametrize("chunk", [4, 1000])
def test_counts_of_tiles(listed, chunk, monkeypatch):
    """Pairs met before are told one by one or as bits: same counts."""
    monkeypatch.setattr(P, "LISTED", listed)
    own, weight = _buckets(listed + chunk, 90, 12)
    rows = []
    for b in sorted({b for x in own.values() for b in x}):
        members = [r for r in own if b in own[r]]
        chunks = -(-len(members) // chunk)
        rows += [(b, min(r % chunks, k), max(r % chunks, k), r % chunks, r) for r in members for k in range(chunks)]
    rows.sort()
    lesser = [[x for x in own[r[4]] if x < r[0]] for r in rows]
    columns = [np.array(x, dtype=np.int64) for x in zip(*[r[:4] for r in rows])]
    weights = np.array([[weight[r[4]][k] for r in rows] for k in (0, 1)])
    got = P._of_tiles(*columns, weights, np.array([len(x) for x in lesser]), np.array(sum(lesser, []), dtype=np.int64))
    assert got.tolist() == _one_by_one(own, weight)


def _refuse(*_):
    raise AssertionError("pairs are listed")


def test_block_stats_list_no_pairs(compare, monkeypatch):
    """F3"""
    monkeypatch.setattr(D, "met_in_tiles", _refuse)
    compare(QUERIES["block_stats_part"], ORACLES["block_stats_part"])


def test_ideal_times_list_no_pairs(compare, monkeypatch):
    """F4"""
    monkeypatch.setattr(D, "met_in_tiles", _refuse)
    compare(QUERIES["ideal_times"], ORACLES["ideal_times"])


def test_blocking_quality_meets_rare_words_only(compare, monkeypatch):
    """without blocking, documents meet where they share rare words, in small groups; size classes hold many more pairs."""
    listed, real = [], D.met_in_tiles
    monkeypatch.setattr(D, "met_in_tiles", lambda tiled: (listed.append(real(tiled).count()), real(tiled))[1])
    compare(QUERIES["blocking_quality_documents"], ORACLES["blocking_quality_documents"])
    assert len(listed) == 1 and listed[0] < 1500


def test_rare_words_lose_no_pair(spark):
    rng = random.Random(11)
    base = [sorted(rng.sample(range(300), rng.randint(1, 40))) for _ in range(60)]
    rows = [(i, sorted(set(w) ^ set(rng.sample(range(300), rng.randint(0, 4))))) for i, w in enumerate(base * 4)]
    records = spark.createDataFrame(rows, "rid bigint, words array<bigint>")
    from entity_engine.functions.lsh import HashFamily

    heads, _ = D.heads_and_members(records, HashFamily())
    words = dict(rows)
    want = {(a, b) for a, b in itertools.combinations(sorted(r["rid"] for r in heads.collect()), 2) if len(set(words[a]) & set(words[b])) / len(set(words[a]) | set(words[b])) >= 0.8}
    got = {tuple(r) for r in D.head_matches(records, D.by_rare_words(records, heads)).collect()}
    assert want and got == want


def test_compared_pairs_are_not_listed(spark, monkeypatch):
    """pairs are met where they can match only; those that are counted are not."""
    from entity_engine.operators import record_centric as RC
    from tests.conftest import SMALL

    want = {(r["remembers"], r["round"]): r["comparisons"] for r in QUERIES["ablation_compared_pairs"](spark, SMALL).collect()}
    met, real = [], D.met_in_tiles
    monkeypatch.setattr(D, "met_in_tiles", lambda tiled: (met.append("n" in tiled.columns or "far" in tiled.columns), real(tiled))[1])
    trace = {r["round"]: r for r in RC.record_centric(_graph(spark, SMALL)).ledger}
    got = {(r["remembers"], r["round"]): r["comparisons"] for r in QUERIES["ablation_compared_pairs"](spark, SMALL).collect()}
    assert met and all(met) and got == want
    assert got[True, 1] == trace[1]["comparisons"] and got[True, 2] == trace[2]["comparisons"]


def _graph(spark, sf_dir):
    from entity_engine.plans.blocks import graph

    return graph(spark, sf_dir)
