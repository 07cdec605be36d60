"""Resolution at the records: buckets only say which records should meet.

A round: buckets tell pairs of ids; a pair met in several buckets is kept once; the lower record's content is sent to the
higher one and compared there; matches of the round are consolidated; fused records take over the buckets of their
parts and wake them. Rounds go on until nothing fuses.
"""

from __future__ import annotations

from dataclasses import dataclass, field

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from entity_engine.functions.lsh import HashFamily
from entity_engine.functions.tokens import jaccard
from entity_engine.operators import distinct as D
from entity_engine.operators.blocking import BlockGraph, short_keys, tiled_pairs
from entity_engine.operators.components import connected_components
from entity_engine.operators.matching import any_pair, lifted, matched_by
from entity_engine.operators.pair_counts import count_pairs
from entity_engine.sources.tables import materialize


@dataclass
class Resolution:
    """``entities`` (rid, entity_id) over all base records; ``ledger`` one dict a round; ``rounds`` that fused something."""

    entities: DataFrame
    rounds: int
    ledger: list[dict] = field(default_factory=list)


def ship_low_payload(pairs: DataFrame, records: DataFrame, columns: tuple[str, ...] = ("words",)) -> DataFrame:
    """(lo, hi, lo_words, ..): the lower record's content on its way to the higher one."""
    return pairs.join(records.select(F.col("rid").alias("lo"), *[F.col(c).alias(f"lo_{c}") for c in columns]), "lo")


def matched_pairs(pairs: DataFrame, records: DataFrame, theta: float = 0.8) -> DataFrame:
    """(lo, hi) of the pairs whose word sets reach the threshold; lengths that rule it out are dropped early."""
    sizes = records.select("rid", F.size("words").alias("n"))
    near = pairs.select("lo", "hi").join(sizes.select(F.col("rid").alias("lo"), F.col("n").alias("n1")), "lo").join(sizes.select(F.col("rid").alias("hi"), F.col("n").alias("n2")), "hi")
    near = near.filter((F.col("n1") >= theta * F.col("n2")) & (F.col("n2") >= theta * F.col("n1"))).select("lo", "hi")
    met = ship_low_payload(near, records).join(records.select(F.col("rid").alias("hi"), F.col("words").alias("hi_words")), "hi")
    return met.filter(jaccard(F.col("lo_words"), F.col("hi_words")) >= theta).select("lo", "hi")


def match_neighbourhoods(matches: DataFrame, edges: DataFrame) -> DataFrame:
    """(rid, near, bucket_id): each matched record's partners and itself, told to each of its buckets."""
    both = matches.select(F.col("lo").alias("rid"), F.col("hi").alias("mate")).union(matches.select(F.col("hi"), F.col("lo")))
    near = both.groupBy("rid").agg(F.array_sort(F.array_union(F.collect_set("mate"), F.array(F.first("rid")))).alias("near"))
    return near.join(edges.select("rid", "bucket_id").distinct(), "rid").select("rid", "near", "bucket_id")


def consolidate_bucket(told: DataFrame) -> DataFrame:
    """(bucket_id, members): the neighbourhoods a bucket was told, united where they intersect, until disjoint."""

    def unite(frame: pd.DataFrame) -> pd.DataFrame:
        sets: list[set] = []
        for near in frame["near"]:
            joined = set(int(x) for x in near)
            apart = []
            for s in sets:
                if s & joined:
                    joined |= s
                else:
                    apart.append(s)
            sets = [*apart, joined]
        return pd.DataFrame({"bucket_id": frame["bucket_id"].iloc[0], "members": [sorted(s) for s in sorted(sets, key=min)]})

    key = told.schema["bucket_id"].dataType.simpleString()
    # equal neighbourhoods, as all members of a dense group tell, are one
    return told.select("bucket_id", "near").distinct().groupBy("bucket_id").applyInPandas(unite, f"bucket_id {key}, members array<bigint>")


def rewire(edges: DataFrame, assigned: DataFrame) -> DataFrame:
    """Edges after fusion: a fused record takes over all buckets of its parts, once each."""
    moved = edges.select("bucket_id", "rid").join(assigned, "rid", "left")
    return moved.select("bucket_id", F.coalesce("to", "rid").alias("rid")).distinct()


def _matches(pairs: DataFrame, records: DataFrame, theta: float, on: str) -> DataFrame:
    columns = ("words" if on == "fused" else "bases", "contents")
    met = ship_low_payload(pairs, records, columns).join(records.select(F.col("rid").alias("hi"), *[F.col(c).alias(f"hi_{c}") for c in columns]), "hi")
    shared = F.arrays_overlap("lo_contents", "hi_contents")
    if on == "fused":
        hit = jaccard(F.col("lo_words"), F.col("hi_words")) >= theta
    else:
        hit = any_pair(F.col("lo_bases"), F.col("hi_bases"), theta)
    return met.filter(shared | hit).select("lo", "hi")


def record_centric(graph: BlockGraph, theta: float = 0.8, on: str = "any_pair", consolidate: str = "global", max_rounds: int = 100, exclude_compared: bool = True, match=None) -> Resolution:
    """Resolve ``graph`` record by record.

    ``match``: a predicate of operators.matching over further columns of ``graph.records``, lifted to fused records (any two base records
    of theirs), in place of the similarity of word sets.

    ``on``: ``any_pair`` - fused records match if base records of theirs do or are shared; ``fused`` - the united
    word sets are compared. ``consolidate``: ``global`` unites all matches of a round by connected components; ``bucket``
    unites inside each bucket only, so a record can go into several fused ones, which then meet in a later round.
    ``exclude_compared``: a pair is compared again only if one of its sides is new. Records in no bucket with a mate come out as
    entities of their own. Rounds go on until nothing fuses; beyond ``max_rounds`` that is an error. Every round is written to the shared folder, so lineage does not grow.
    """
    base = graph.records
    records = materialize(base.select("rid", "words", F.array("words").alias("bases"), F.array("rid").alias("contents"), F.array("rid").alias("names"), F.lit(True).alias("new")), "records")
    edges = materialize(short_keys(graph.edges), "edges")
    frontier, ledger, productive = None, [], 0
    for turn in range(max_rounds):
        awake = edges if frontier is None else edges.join(frontier, "bucket_id", "left_semi")
        # pairs met in several buckets are added up before and after the shuffle; giant buckets are cut in tiles
        scheduled = tiled_pairs(awake).groupBy("lo", "hi").agg(F.count(F.lit(1)).alias("times"))
        if exclude_compared and turn:
            state = records.select("rid", "new")
            scheduled = scheduled.join(state.select(F.col("rid").alias("lo"), F.col("new").alias("n1")), "lo").join(state.select(F.col("rid").alias("hi"), F.col("new").alias("n2")), "hi").filter("n1 OR n2").select("lo", "hi", "times")
        pairs = materialize(scheduled, "pairs")
        if match is not None:
            matches = matched_by(pairs, base.drop("words"), match) if not turn else lifted(pairs, records, base.drop("words"), match)
        elif not turn:
            matches = matched_pairs(pairs, records, theta)  # base records: sizes tell most misses before any content travels
        else:
            matches = _matches(pairs, records, theta, on)
        matches = materialize(matches, "matches")
        told = pairs.agg(F.coalesce(F.sum("times"), F.lit(0)).alias("id_rows"), F.count(F.lit(1)).alias("comparisons")).first()
        row = {"round": turn + 1, "id_rows": told["id_rows"], "comparisons": told["comparisons"], "payload_rows": told["comparisons"], "matches": matches.count()}
        if not row["matches"]:
            ledger.append(row | {"merged": 0, "active_buckets": 0})
            break
        if consolidate == "global":
            comps = connected_components(matches.select("lo", "hi"))
            assigned = materialize(comps.select("rid", F.col("comp").alias("to")), "assigned")
        else:
            assigned = materialize(_assign_by_bucket(matches, edges, records), "assigned")
        records, edges, frontier, changed = _fuse(records, edges, assigned)
        ledger.append(row | {"merged": assigned.select("rid").distinct().count(), "active_buckets": frontier.count()})
        if not changed:
            break
        productive += 1
    else:
        raise RuntimeError(f"still fusing after {max_rounds} rounds")
    entities = records.select(F.explode("contents").alias("rid"), F.col("rid").alias("entity")).groupBy("rid").agg(F.min("entity").alias("entity"))
    least = records.select(F.col("rid").alias("entity"), F.array_min("contents").alias("entity_id"))
    return Resolution(entities.join(least, "entity").select("rid", "entity_id"), productive, ledger)


def _assign_by_bucket(matches: DataFrame, edges: DataFrame, records: DataFrame) -> DataFrame:
    """(rid, to, names): the fused records each bucket asks for. A fused record's id stands for the set of base ids in its name,
    so equal sets asked for by several buckets are one record, and a record named like its own parts' union survives."""
    partials = consolidate_bucket(match_neighbourhoods(matches, edges)).select("members").distinct()
    told = partials.withColumn("set", F.monotonically_increasing_id()).select("set", F.explode("members").alias("rid"))
    named = told.join(records.select("rid", "names"), "rid")
    names = named.groupBy("set").agg(F.array_sort(F.array_distinct(F.flatten(F.collect_list("names")))).alias("names"))
    fresh = F.xxhash64("names").bitwiseAND(F.lit((1 << 61) - 1)).bitwiseOR(F.lit(1 << 61))
    return named.select("set", "rid").join(names, "set").select("rid", fresh.alias("to"), "names").distinct()


def _fuse(records: DataFrame, edges: DataFrame, assigned: DataFrame) -> tuple[DataFrame, DataFrame, DataFrame, bool]:
    """Contents go to their fused records; these inherit edges and wake their buckets; the parts are gone."""
    has_names = "names" in assigned.columns
    moved = records.drop("new").join(assigned.select("rid", "to"), "rid")
    fused = moved.groupBy("to").agg(
        F.array_sort(F.array_distinct(F.flatten(F.collect_list("words")))).alias("words"), F.array_distinct(F.flatten(F.collect_list("bases"))).alias("bases"),
        F.array_sort(F.array_distinct(F.flatten(F.collect_list("contents")))).alias("contents"), F.array_sort(F.array_distinct(F.flatten(F.collect_list("names")))).alias("names"),
    )
    before = records.select(F.col("rid").alias("to"), F.size("contents").alias("held"))
    fused = fused.join(before, "to", "left").withColumn("new", F.col("held").isNull() | (F.size("contents") > F.col("held")))
    fused = fused.select(F.col("to").alias("rid"), "words", "bases", "contents", "names", "new")
    rest = records.join(assigned.select("rid").distinct(), "rid", "left_anti").withColumn("new", F.lit(False))
    # a survivor takes the place of its old self
    records_ = materialize(rest.join(fused.select("rid"), "rid", "left_anti").unionByName(fused), "records")
    edges_ = materialize(rewire(edges, assigned.select("rid", "to") if has_names else assigned), "edges")
    frontier = materialize(edges_.join(records_.filter("new").select("rid"), "rid", "left_semi").select("bucket_id").distinct(), "frontier")
    changed = bool(records_.filter("new").limit(1).count()) or records_.count() != records.count()
    return records_, edges_, frontier, changed


def record_centric_sets(records: DataFrame, heads: DataFrame, members: DataFrame, theta: float = 0.8, on: str = "any_pair", ledger: bool = False, max_rounds: int = 100) -> Resolution:
    """As :func:`record_centric` with global consolidation, on different word sets (see operators.distinct).

    A pair of a bucket is listed only if sizes and bitmaps allow a match, and words of such pairs alone travel. From the second round on
    a bucket holds entities; those that grew by another word set meet the others there, by any of their sets (``any_pair``) or by the
    united one (``fused``). ``ledger`` also counts the comparisons that the records would have had: all pairs of the buckets that are awake
    (``every_comparison``), and those of which a side is new (``comparisons``).
    """
    matches = D.head_matches(records, heads, theta)
    count, told = matches.count(), []
    if ledger:
        told.append({"round": 1, **_pairs_of_records(heads), "matches": _matches_of_records(matches, heads)})
    comps = matches.select("lo", "hi")
    state = heads.select(F.col("rid").alias("head"), "m", F.col("rid").alias("entity"))
    productive = 0
    for turn in range(2, max_rounds + 2):
        if not count and (turn > 2 or heads.filter("m > 1").isEmpty()):
            break
        if turn > max_rounds:
            raise RuntimeError(f"still fusing after {max_rounds} rounds")
        productive += 1
        state = _grown(state, connected_components(comps), copies=turn == 2)
        matches = materialize(_entity_matches(records, heads, state, theta, on), "matches")
        count = matches.count()
        if ledger:
            told.append({"round": turn, **_pairs_of_entities(heads, state), "matches": count})
        comps = matches
    entities = D.record_components(state.select(F.col("head").alias("rid"), F.col("entity").alias("comp")), members, records)
    return Resolution(entities.withColumnRenamed("comp", "entity_id"), productive, told)


def _grown(state: DataFrame, comps: DataFrame, copies: bool) -> DataFrame:
    """(head, m, entity, grown, new) after entities fused by ``comps`` (rid, comp): whether one of another word set came in, and whether any
    record did, which with ``copies`` counts those behind one head."""
    to = comps.select(F.col("rid").alias("entity"), F.col("comp").alias("to"))
    moved = state.select("head", "m", "entity").join(to, "entity", "left").select("head", "m", F.coalesce("to", "entity").alias("entity"), F.col("to").isNotNull().alias("grown"))
    return materialize(moved.withColumn("new", (F.col("grown") | (F.col("m") > 1)) if copies else F.col("grown")), "state")


def _inherited(heads: DataFrame, state: DataFrame, awake: str) -> DataFrame:
    """(bucket_id, entity): a fused record is in all buckets of its parts; of buckets that hold an entity with ``awake``."""
    edges = D.shared_head_edges(heads).join(state.select(F.col("head").alias("rid"), "entity", F.col(awake).alias("awake")), "rid")
    edges = edges.groupBy("bucket_id", "entity").agg(F.max("awake").alias("awake"))
    return edges.join(edges.filter("awake").select("bucket_id").distinct(), "bucket_id", "left_semi")


def _entity_matches(records: DataFrame, heads: DataFrame, state: DataFrame, theta: float, on: str) -> DataFrame:
    """(lo, hi): entities that share a bucket and match, one of them grown in the last round. Others have met before.

    An entity goes to its buckets as one row: the folded bitmap of its first set, the farthest that those of its other sets are from it, and
    its least and largest set. Bitmaps of two entities' sets are no closer than those of the first sets, less both distances.
    """
    maps = [f"p{i}" for i in range(D.PIECES)]
    probes, content = state.join(heads.select(F.col("rid").alias("head"), "n", *maps), "head").select("entity", "grown", F.col("head").alias("rid"), "n", *maps), records
    if on == "fused":
        several = state.groupBy("entity").agg(F.count(F.lit(1)).alias("k")).filter("k > 1").select("entity")
        parts = state.join(several, "entity", "left_semi").join(records.select(F.col("rid").alias("head"), "words"), "head")
        united = parts.select("entity", F.explode("words").alias("w")).distinct().groupBy("entity").agg(F.array_sort(F.collect_list("w")).alias("words"))
        united = materialize(united.select(F.col("entity").alias("rid"), "words"), "united")
        flags = state.groupBy("entity").agg(F.max("grown").alias("grown"))
        fresh = D.sketches(united, HashFamily(1, 1)).select(F.col("rid").alias("entity"), "rid", "n", *maps).join(flags, "entity")
        probes = probes.join(several, "entity", "left_anti").select("entity", "grown", "rid", "n", *maps).unionByName(fresh)
        content = records.join(united.select("rid"), "rid", "left_anti").select("rid", "words").unionByName(united)
    probes = materialize(probes, "probes")
    thin, short = D.folded(probes), [f"f{i}" for i in range(D.FOLDED)]
    first = thin.filter("rid = entity")
    if on == "fused":
        rows = first.select("entity", "grown", F.col("n").alias("least"), F.col("n").alias("most"), F.lit(0).alias("far"), *short)
    else:
        a, b = thin.alias("a"), first.alias("b")
        met = a.join(b, F.col("a.entity") == F.col("b.entity"))
        far = met.groupBy("a.entity").agg(F.min("a.n").alias("least"), F.max("a.n").alias("most"), F.max(D.bits_apart("a", "b", "f", D.FOLDED)).alias("far"))
        rows = first.select("entity", "grown", *short).join(far, "entity")
    edges = materialize(_inherited(heads, state, "grown").select("bucket_id", F.col("entity").alias("rid")), "edges")
    slots = D.met_in_tiles(D.tiles(edges).join(rows.withColumnRenamed("entity", "rid"), "rid"))
    ratio = (1 - theta) / (1 + theta) + 1e-9
    fits = (F.col("a.most") >= (theta - 1e-9) * F.col("b.least")) & (F.col("b.most") >= (theta - 1e-9) * F.col("a.least"))
    fits = fits & (D.bits_apart("a", "b", "f", D.FOLDED) <= (F.col("a.most") + F.col("b.most")) * ratio + F.col("a.far") + F.col("b.far"))
    close = slots.filter((F.col("a.grown") | F.col("b.grown")) & fits).select(F.col("a.rid").alias("a_entity"), F.col("b.rid").alias("b_entity")).distinct()
    x, y = probes.drop("grown").alias("x"), probes.drop("grown").alias("y")
    each = materialize(close, "close").join(x, F.col("a_entity") == F.col("x.entity")).join(y, F.col("b_entity") == F.col("y.entity")).filter(D.feasible("x", "y", theta))
    each = materialize(each.select(F.col("x.rid").alias("lo"), F.col("y.rid").alias("hi"), "a_entity", "b_entity"), "each")
    found = D.similar(each.select("lo", "hi"), D.needed_words(content, each.select("lo", "hi")), theta)
    return each.join(found, ["lo", "hi"]).select(F.col("a_entity").alias("lo"), F.col("b_entity").alias("hi")).distinct()


def _pairs_of_records(heads: DataFrame) -> dict:
    """Different pairs of records that share a bucket: of heads, each times the records behind both, and of copies."""
    n = D.shared_pairs(heads).agg(F.coalesce(F.sum("u"), F.lit(0)).cast("long")).first()[0]
    return {"comparisons": n, "every_comparison": n}


def _pairs_of_entities(heads: DataFrame, state: DataFrame) -> dict:
    """Different pairs of entities in buckets where one is new: those of which a side is new, and all."""
    edges = _inherited(heads, state, "new").select("bucket_id", F.col("entity").alias("rid"), F.lit(1).alias("every"), (~F.col("awake")).cast("long").alias("asleep"))
    row = count_pairs(materialize(edges, "edges"), "every", "asleep").first()  # an entity is new in all its buckets or in none
    return {"comparisons": row["every"] - row["asleep"], "every_comparison": row["every"]}


def _matches_of_records(matches: DataFrame, heads: DataFrame) -> int:
    m = heads.select("rid", "m")
    across = matches.join(m.select(F.col("rid").alias("lo"), F.col("m").alias("m1")), "lo").join(m.select(F.col("rid").alias("hi"), F.col("m").alias("m2")), "hi").select((F.col("m1") * F.col("m2")).alias("u"))
    return across.union(heads.select(F.expr("m * (m - 1) div 2"))).agg(F.coalesce(F.sum("u"), F.lit(0)).cast("long")).first()[0]


def hybrid(graph: BlockGraph, x0: int, theta: float = 0.8) -> DataFrame:
    """(rid, comp): buckets below ``x0`` are resolved inside, larger ones record-wise, with one components pass over both."""
    from entity_engine.operators.blocking import bucket_sizes, tiled_pairs
    from entity_engine.operators.bucket_centric import resolve_buckets, star_edges

    large = bucket_sizes(graph.edges).filter(F.col("x") >= x0).select("bucket_id")
    inside = star_edges(resolve_buckets(graph.edges.join(large, "bucket_id", "left_anti"), graph.records, theta))
    pairs = tiled_pairs(graph.edges.join(large, "bucket_id", "left_semi")).select("lo", "hi").distinct()
    return connected_components(inside.union(matched_pairs(pairs, graph.records, theta)), graph.records)
