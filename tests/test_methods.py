"""Worked examples, bounds, invariants and arithmetic of the methods."""

import itertools
import random

import pytest
from pyspark.sql import functions as F

from entity_engine.functions.lsh import HashFamily, collision_probability, minhash, minhash_native
from entity_engine.operators import blocking as B
from entity_engine.operators import bucket_centric as BC
from entity_engine.operators import costmodel as C
from entity_engine.operators import entities as E
from entity_engine.operators import record_centric as RC
from entity_engine.operators.components import connected_components
from entity_engine.operators.kernel import kernel_comparison_bounds, match_merge


def block_graph(spark, buckets: dict, words: dict) -> B.BlockGraph:
    edges = spark.createDataFrame([(b, 0, r) for b, rs in buckets.items() for r in rs], "bucket_id string, band int, rid bigint")
    records = spark.createDataFrame(list(words.items()), "rid bigint, words array<bigint>")
    return B.BlockGraph(B.drop_singletons(edges), records)


FOUR = {"b1": [1, 2, 4], "b2": [2, 3], "s1": [1], "s2": [3]}
SAME = {r: [1, 2, 3] for r in range(1, 5)}


def pairs(df):
    return sorted(tuple(r) for r in df.collect())


def test_four_records_bucket_centric(spark):
    g = block_graph(spark, FOUR, SAME)
    assert {r["bucket_id"] for r in g.edges.collect()} == {"b1", "b2"}
    partials = BC.partial_entities(g)
    assert sorted((r["bucket_id"], r["members"]) for r in partials.collect()) == [("b1", [1, 2, 4]), ("b2", [2, 3])]
    assert pairs(BC.star_edges(partials)) == [(1, 2), (1, 4), (2, 3)]
    assert pairs(BC.bucket_centric_graph(g)) == [(r, 1) for r in range(1, 5)]
    for stars in (BC.clique_edges(partials), BC.star_edges(partials, "random", 3)):
        assert pairs(connected_components(stars)) == [(r, 1) for r in range(1, 5)]


def test_four_records_record_centric(spark):
    g = block_graph(spark, FOUR, SAME)
    told = B.scheduled_pairs(g.edges)
    assert pairs(told.select("lo", "hi", "bucket_id")) == [(1, 2, "b1"), (1, 4, "b1"), (2, 3, "b2"), (2, 4, "b1")]
    matches = RC.matched_pairs(told.select("lo", "hi").distinct(), g.records)
    near = {(r["rid"], r["bucket_id"]): r["near"] for r in RC.match_neighbourhoods(matches, g.edges).collect()}
    assert near == {(1, "b1"): [1, 2, 4], (2, "b1"): [1, 2, 3, 4], (2, "b2"): [1, 2, 3, 4], (3, "b2"): [2, 3], (4, "b1"): [1, 2, 4]}
    merged = RC.consolidate_bucket(RC.match_neighbourhoods(matches, g.edges))
    assert sorted((r["bucket_id"], r["members"]) for r in merged.collect()) == [("b1", [1, 2, 3, 4]), ("b2", [1, 2, 3, 4])]
    for mode in ("global", "bucket"):
        found = RC.record_centric(g, consolidate=mode)
        assert pairs(found.entities) == [(r, 1) for r in range(1, 5)]
        assert found.rounds == 1
        assert (found.ledger[0]["comparisons"], found.ledger[0]["payload_rows"], found.ledger[0]["id_rows"]) == (4, 4, 4)


def test_chain_needs_a_second_round_bucket_by_bucket(spark):
    chain = {1: [1, 2, 3], 2: [1, 2, 3, 4], 3: [2, 3, 4, 5], 4: [3, 4, 5]}
    g = block_graph(spark, {"b1": [1, 2], "b2": [2, 3], "b3": [3, 4]}, chain)
    rounds = {}
    for mode in ("global", "bucket"):
        found = RC.record_centric(g, theta=0.6, consolidate=mode)
        assert len({r["entity_id"] for r in found.entities.collect()}) == 1
        rounds[mode] = found.rounds
    assert rounds == {"global": 1, "bucket": 2}


def test_rounds_that_do_not_end_raise(spark):
    chain = {1: [1, 2, 3], 2: [1, 2, 3, 4], 3: [2, 3, 4, 5], 4: [3, 4, 5]}
    g = block_graph(spark, {"b1": [1, 2], "b2": [2, 3], "b3": [3, 4]}, chain)
    with pytest.raises(RuntimeError):
        RC.record_centric(g, theta=0.6, consolidate="bucket", max_rounds=1)


def test_compared_pairs_are_not_compared_again(spark):
    g = block_graph(spark, {"b": [1, 2, 3, 4]}, {1: [1, 2], 2: [1, 2], 3: [7, 8], 4: [8, 9]})
    ledger = RC.record_centric(g).ledger
    assert [r["comparisons"] for r in ledger] == [6, 2]
    assert [r["comparisons"] for r in RC.record_centric(g, exclude_compared=False).ledger] == [6, 3]


def test_kernel_bounds():
    for x in range(2, 6):
        for code in range(2 ** (x * (x - 1) // 2)):
            linked = {p for i, p in enumerate(itertools.combinations(range(x), 2)) if code >> i & 1}
            got = match_merge([frozenset([i]) for i in range(x)], lambda a, b, m=linked: any((min(p, q), max(p, q)) in m for p in a for q in b), lambda a, b: a | b)
            bounds = kernel_comparison_bounds(x, len(got.entities))
            assert x - 1 <= got.n_comparisons <= bounds["worst"]
            if x == 5 and code > 200:
                break


def test_random_graphs_both_ways_agree(spark):
    rng = random.Random(4)
    for _ in range(3):
        words = {r: sorted(rng.sample(range(8), 4)) for r in range(1, 9)}
        buckets = {f"b{i}": rng.sample(range(1, 9), rng.randint(2, 5)) for i in range(4)}
        g = block_graph(spark, buckets, words)
        matches = RC.matched_pairs(B.unique_pairs(g.edges), g.records, 0.6)
        want = pairs(connected_components(matches, g.records))
        assert pairs(BC.bucket_centric_graph(g, 0.6)) == want
        assert pairs(RC.hybrid(g, 3, 0.6)) == want
        coarse = dict(pairs(RC.record_centric(g, 0.6).entities))
        for r, c in want:
            assert coarse[r] == coarse[c]
        audit = E.coverage_audit(g.records, E.assign_all(g.records, connected_components(matches))).first()
        assert audit["missing"] == audit["repeated"] == 0


def test_tiles_and_common_buckets_lose_nothing(spark):
    g = block_graph(spark, {"a": list(range(1, 40)), "b": list(range(30, 50))}, {r: [r] for r in range(1, 50)})
    want = pairs(B.scheduled_pairs(g.edges))
    assert pairs(B.tiled_pairs(g.edges, 7)) == want
    assert pairs(B.smallest_common_bucket_pairs(g.edges)) == pairs(B.unique_pairs(g.edges))
    assert pairs(B.drop_singletons(g.edges, "window").select("bucket_id", "rid")) == pairs(g.edges.select("bucket_id", "rid"))


def test_published_arithmetic():
    assert C.round_factor(5) == 1.328125
    assert round(2 * 1.11 * 4 / 3, 2) == 2.96
    assert round(C.pair_skew(64_000 * 435, 18_000, 300), 2) == 6.81
    assert round(158_039 / 6_864, 2) == 23.02 and round(7_629 / 6_864, 2) == 1.11
    cost = C.CostParams(1_200_000, 30, 1.098e9, 1.098e9, 1.0, k2=4 / 3)
    assert C.choose_strategy(cost, 160, (23.02, 1.11), (1.11, 1.11)) == "record"
    assert C.choose_strategy(cost, 160, (1.1, 1.1), (1.1, 1.1)) == "bucket"
    assert C.predict_time(cost, "bucket", 160, 23.02, 1.11) / C.predict_time(cost, "record", 160, 1.11, 1.11) == pytest.approx(7.8, abs=0.1)
    assert C.break_even_skew(cost, 1.11, (1.11, 1.11)) == pytest.approx(2.92, abs=0.01)
    assert C.remote_fraction(160) == 159 / 160


def test_minhash_forms_agree_and_collide_as_computed(spark):
    family = HashFamily(2, 4)
    df = spark.createDataFrame([(1, [1, 5, 9]), (2, []), (3, [4294967295])], "rid bigint, words array<bigint>")
    native = df.select("rid", F.when(F.size("words") > 0, minhash_native(F.col("words"), family)).alias("sig"))
    assert sorted(map(tuple, native.collect())) == sorted(map(tuple, minhash(df, family).collect()))
    assert collision_probability(1.0, 3, 30) == 1.0 and collision_probability(0.8, 3, 30) > 0.9999


def test_loads_add_up(spark):
    g = block_graph(spark, {"a": [1, 2, 3, 4], "b": [3, 4, 5]}, {r: [r] for r in range(1, 6)})
    for kind in ("bucket_compute", "record_compute", "record_comm_recv", "record_comm_send"):
        assert C.processor_loads(g.edges, 4, kind).agg(F.sum("load")).first()[0] == 9
    for policy in ("hash", "round_robin", "snake", "greedy_largest_first"):
        assert BC.assign_buckets(B.bucket_sizes(g.edges), 2, policy).count() == 2


def test_hashed_search_shuffles_no_vectors(spark):
    """Rows meet queries where they are read; a task keeps the least ids of equal vectors, so copies do not pile up."""
    from entity_engine.operators.pairwise import search

    rng = random.Random(3)
    near = [[rng.gauss(0, 1) for _ in range(8)] for _ in range(40)]
    rows = [(i, near[i]) for i in range(40)] + [(i, near[0]) for i in range(40, 400)] + [(999, None)]
    vectors = spark.createDataFrame(rows, "vec_id bigint, embedding array<float>").repartition(3)
    queries = vectors.filter("vec_id % 50 = 0")
    found = search(queries, vectors, 5, planes=1, tables=12, dims=8)
    plan = found._jdf.queryExecution().executedPlan().toString()
    assert "Join" not in plan and "Exchange hashpartitioning(query_id" in plan
    got = {(r["query_id"], r["rank"]): (r["vec_id"], r["score"]) for r in found.collect()}
    want = {(r["query_id"], r["rank"]): (r["vec_id"], r["score"]) for r in search(queries, vectors.filter("embedding IS NOT NULL"), 5).collect()}
    assert got == want and got[0, 1] == (40, 1.0) and got[50, 1] == (0, 1.0)


def test_sets_that_cannot_match_are_not_listed(spark):
    """Copies are one head, pairs ruled out by size or bitmap never leave their bucket, and no match is lost: in chunks, in batches, inside buckets."""
    from entity_engine.operators import distinct as D
    from entity_engine.streaming.resolve import IncrementalResolver

    rng = random.Random(5)
    texts, family = {}, HashFamily(1, 12)
    for r in range(160):
        base = [f"w{rng.randrange(60)}" for _ in range(30)] if r % 4 else texts[rng.choice(list(texts))].split()[: rng.randint(28, 30)] if texts else ["w1"] * 30
        texts[r] = " ".join(base)
    texts |= {r: "the same words here" for r in range(200, 300)} | {300: "", 301: "the same words HERE again"}
    df = spark.createDataFrame([*texts.items(), (302, None)], "rid bigint, text string")
    g = B.build_graph(df, B.RecordSpec("rid", ("text",)), family)
    heads, members = D.heads_and_members(g.records, family)
    want = pairs(RC.matched_pairs(B.unique_pairs(g.edges), g.records))
    matches = D.head_matches(g.records, heads)
    assert pairs(D.record_pairs(matches, members)) == want
    assert D.close_pairs(heads).count() * 10 < B.unique_pairs(g.edges).count()
    assert pairs(D.met_in_tiles(D.tiles(D.head_edges(heads), 3)).select("a.rid", "b.rid").distinct()) == pairs(B.unique_pairs(D.head_edges(heads)))
    entities = pairs(connected_components(spark.createDataFrame(want, "lo bigint, hi bigint"), g.records))
    for links in (matches, *(BC.bucket_links(g.records, heads, below=x) for x in (1, 8, 999))):
        assert pairs(D.record_components(connected_components(links), members, g.records)) == entities
    resolver = IncrementalResolver(spark, family)
    for k in range(3):
        resolver.add(df.filter(F.pmod("rid", F.lit(3)) == k), k)
    assert pairs(resolver.entities()) == entities
    assert sum(r["matches"] for r in resolver.ledger) < len(want) / 10


def test_pairs_behind_copies_are_counted(spark):
    """The statistics of different sets equal those of all records, with few bands (inclusion and exclusion) and with many."""
    from entity_engine.operators import distinct as D

    rng = random.Random(6)
    rows = [(r, " ".join(rng.choice("abcdefgh") for _ in range(4))) for r in range(80)] + [(r, "a b c d") for r in range(80, 200)] + [(200, "")]
    df = spark.createDataFrame(rows, "rid bigint, text string")
    for family in (HashFamily(1, 3), HashFamily(1, 6)):
        g = B.build_graph(df, B.RecordSpec("rid", ("text",)), family)
        heads, _ = D.heads_and_members(g.records, family)
        want = B.block_stats(B.bucket_edges(g.records, family), g.records, family.b).first()
        assert D.set_stats(heads, g.records, family.b).drop("slots").first() == want
        assert heads.count() < 81


def test_rounds_over_sets_equal_rounds_over_records(spark):
    """the same entities and counts of comparisons as with every record and every pair, through several rounds, with few pairs listed."""
    from entity_engine.operators import distinct as D

    rng = random.Random(2)
    letters = "abcdefghijklmnopqrstuvwxyz"
    texts, theta, family = [], 0.6, HashFamily(2, 2)
    for _ in range(8):
        word = rng.sample(letters, 8)
        for _ in range(6):
            texts.append(" ".join(word))
            word = [*word[1:], rng.choice(letters)]
    rows = [*enumerate(texts), *((100 + i, texts[i]) for i in range(20)), (200, ""), (201, None)]
    df = spark.createDataFrame(rows, "rid bigint, text string")
    g = B.build_graph(df, B.RecordSpec("rid", ("text",)), family)
    heads, members = D.heads_and_members(g.records, family)
    later = 0
    for on in ("any_pair", "fused"):
        found, plain = RC.record_centric_sets(g.records, heads, members, theta, on, ledger=True), RC.record_centric(g, theta, on)
        assert pairs(found.entities) == pairs(plain.entities) and found.rounds == plain.rounds
        assert [(r["round"], r["comparisons"], r["matches"]) for r in found.ledger] == [(r["round"], r["comparisons"], r["matches"]) for r in plain.ledger]
        later += sum(r["matches"] for r in plain.ledger[1:])
        if on == "any_pair":
            again = RC.record_centric(g, theta, exclude_compared=False).ledger
            assert [r["every_comparison"] for r in found.ledger] == [r["comparisons"] for r in again]
    assert later


def test_rounds_over_sets_send_few_words(spark, monkeypatch):
    """a bucket of sets that cannot match sends none of their words."""
    from entity_engine.operators import distinct as D
    from entity_engine.plans.registry import QUERIES
    from tests.conftest import SMALL

    sent = []
    real = D.similar
    monkeypatch.setattr(D, "similar", lambda p, n, t: (sent.append(p.count()), real(p, n, t))[1])
    monkeypatch.setattr(RC, "matched_pairs", None)
    monkeypatch.setattr(RC, "_matches", None)
    for name in ("record_centric_entities", "record_centric_fused_content"):
        sent.clear()
        QUERIES[name](spark, SMALL).count()
        assert 0 < sum(sent) < 200


def test_profile_counts_edges_once(spark):
    """the largest two and all counts come from one pass over the edges."""
    for sizes in ([5, 5, 3, 1], [7], [200, 40, 1, 1], [3, 2, 2]):
        rows = [(f"b{i}", r) for i, x in enumerate(sizes) for r in range(x)]
        passes = spark.sparkContext.accumulator(0)

        def tell(batches, passes=passes):
            for batch in batches:
                passes.add(batch.num_rows)
                yield batch

        got = B.bucket_profile(spark.createDataFrame(rows, "bucket_id string, rid long").mapInArrow(tell, "bucket_id string, rid long")).first()
        want = sorted(sizes, reverse=True)
        assert tuple(got) == (len(sizes), sizes.count(1), sum(x <= 30 for x in sizes), sum(x > 100 for x in sizes), 0, want[0], want[1] if len(want) > 1 else None)
        assert passes.value == len(rows)


def test_loads_of_all_kinds_in_one_pass(spark):
    """each load as counted by itself, with buckets that go on through several batches, from one reading of the edges and from many tasks."""
    from entity_engine.sources.residents import residents
    from tests.conftest import SMALL

    rng = random.Random(4)
    rows = [(f"b{min(int(rng.paretovariate(0.4)), 400)}", r) for r in range(600) for _ in range(2)]
    reads = spark.sparkContext.accumulator(0)

    def tell(batches):
        for batch in batches:
            reads.add(batch.num_rows)
            yield batch

    distinct = sorted(set(rows))
    edges = spark.createDataFrame(distinct, "bucket_id string, rid long")
    spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", "7")
    try:
        got = C.every_load(edges.mapInArrow(tell, "bucket_id string, rid long"), 5).toPandas().set_index("processor")
    finally:
        spark.conf.unset("spark.sql.execution.arrow.maxRecordsPerBatch")
    assert reads.value == len(distinct)
    for kind in C.KINDS:
        assert {r["processor"]: r["load"] for r in C.processor_loads(edges, 5, kind).collect()} == dict(got[kind])
    assert residents(spark, SMALL).rdd.getNumPartitions() >= spark.sparkContext.defaultParallelism


def test_signatures_of_many_records_at_once(spark):
    """as one record after another, records without words and long ones among them."""
    import numpy as np

    from entity_engine.functions import lsh

    rng = random.Random(5)
    sets = [sorted(rng.sample(range(2**32), rng.choice((0, 1, 9, 30)))) for _ in range(200)] + [list(range(20000)), []]
    got = lsh.minhash(spark.createDataFrame(list(enumerate(sets)), "rid bigint, words array<bigint>"), HashFamily()).collect()
    assert {r["rid"]: r["sig"] for r in got} == {i: lsh.signature(np.array(x, dtype=np.uint64), HashFamily()).tolist() if x else None for i, x in enumerate(sets)}


@pytest.mark.parametrize(("n", "blocks", "chunk", "rows", "width"), [(120, 7, 4, 15, 6), (1700, 1, 4000, 20000, 4), (60, 3, 100, 20, 700)])
def test_pairs_are_counted_by_what_is_seen(spark, n, blocks, chunk, rows, width):
    """against pairs listed one by one; blocks in chunks, in parts and through several batches, records without words, keys or blocks."""
    from collections import Counter

    from entity_engine.operators.profiles import pair_profiles

    rng = random.Random(7)

    def maybe(x):
        return None if rng.random() < 0.15 else x

    people = [(r, rng.randrange(2), sorted(rng.sample(range(2 * width), rng.randrange(width + 1))), [maybe(rng.randrange(3)), maybe(1)], [maybe(rng.randrange(blocks)), maybe(rng.randrange(3 * blocks))]) for r in range(n)]
    want = Counter()
    sets = [set(p[2]) for p in people]
    for x, y in itertools.combinations(people, 2):
        if any(a is not None and a == b for a, b in zip(x[4], y[4])):
            equal = sum((a is not None and a == b) << k for k, (a, b) in enumerate(zip(x[3], y[3])))
            want[x[1], equal, len(sets[x[0]] & sets[y[0]]), len(x[2]) + len(y[2])] += 1
    df = spark.createDataFrame(rng.sample(people, n), "rid bigint, mark int, words array<bigint>, keys array<bigint>, blocks array<bigint>")
    assert {(r["mark"], r["equal"], r["shared"], r["size"]): r["n"] for r in pair_profiles(df, 2, chunk, rows).collect()} == want


def test_weights_are_repetitions(spark):
    """a classifier of counted pairs is that of the pairs themselves."""
    from entity_engine.operators import matching as M

    rng = random.Random(8)
    rows = [(float(x), int(rng.random() < x / 4), rng.choice((1, 1, 2, 500))) for x in (0, 1, 2, 3, 4) for _ in range(4)]
    feature = (lambda a, b: F.col("x"),)
    df = spark.createDataFrame(rows, "x double, truth int, n int")
    counted = M.train_match_model(df, feature, weight="n")
    listed = M.train_match_model(df.withColumn("each", F.explode(F.sequence(F.lit(1), F.col("n")))), feature)
    assert counted.coefficients == pytest.approx(listed.coefficients, rel=1e-3) and counted.intercept == pytest.approx(listed.intercept, rel=1e-3, abs=1e-3)
