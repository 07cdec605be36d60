"""Exact Jaccard join of documents in metric space.

The symmetric difference of two shingle sets is a metric, and a pair of Jaccard similarity t or more is
near in it: |A ^ B| <= (1-t)/(1+t) (|A|+|B|). Three steps use that.

1. Rings around a pivot, the empty set, whose distance is a set's size. A ring joins itself and the ring
   below; by the triangle inequality only a window at the ring's lower edge can hold partners above, so
   only sets in that window are replicated.
2. Voronoi regions inside a ring. Shingle space is cut into K coordinate classes, K being more than any
   joinable pair can differ in; two partners agree exactly in at least one class. Each content of a class
   is a pivot at distance zero from its members: a region (class, content). Pivots picked among
   documents would not do at this level: unrelated texts all lie at the same distance from each other,
   and every boundary window would take in everything.
3. Inside a region, its least set is the pivot. Members near it link at once; in a large region so do those
   near a second pivot, the member nearest to the first. Members of one component are done with each other;
   what the triangle inequality leaves open around the first pivot is joined again with
   the pivot as the origin (see _open_pairs). So a group of thousands of near copies costs a few
   comparisons a member, not one a pair, and no link between components is missed.
"""

from __future__ import annotations

from collections.abc import Iterator
from math import floor

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from entity_engine.llm.common import Memo, kept, load, map_texts, raw
from entity_engine.operators.components import connected_components
from entity_engine.sources.tables import discard, materialize

#: Ratio of one ring's upper edge to the last one's.
RING = 1.7
#: Members up to which a cell's open pairs are listed directly.
SMALL = 32
#: Sets from which a region is not left to one task, and the share of all sets (one in SHARE) that tells which regions are so large.
HOT_REGION, SHARE = 1_000_000, 64
#: Shingles of a larger cell's members that one task reads at a time.
CHUNK_SHINGLES = 1_000_000
#: A difference that every OFTEN-th member of a chunk has is frequent there.
OFTEN = 64
#: Links that one task reduces to a spanning forest.
FOREST_LINKS = 50_000
#: 64-bit words of a set's parity sketch.
PARITY_WORDS = 8

_LOWER = bytes(c + 32 if 0x41 <= c <= 0x5A else c for c in range(256))
_M1, _M2, _M3 = np.uint64(0x9E3779B97F4A7C15), np.uint64(0xBF58476D1CE4E5B9), np.uint64(0x94D049BB133111EB)


def _mix(x: np.ndarray) -> np.ndarray:
    x = (x ^ (x >> np.uint64(30))) * _M2
    x = (x ^ (x >> np.uint64(27))) * _M3
    return x ^ (x >> np.uint64(31))


def _set_id(shingles: np.ndarray) -> int:
    whole = np.array([shingles.sum(dtype=np.uint64)], np.uint64) * _M1 + np.uint64(len(shingles))
    return int(_mix(whole).astype(np.int64)[0])


class Shingler:
    """Sorted distinct 64-bit hashes of a text's ``n``-word shingles."""

    def __init__(self, n: int):
        import xxhash

        self.n = n
        self.memo = Memo(xxhash.xxh64_intdigest)

    def __call__(self, text: bytes) -> np.ndarray:
        words = text.translate(_LOWER).split()
        if not words:
            return np.zeros(0, np.uint64)
        ids = np.fromiter(map(self.memo.__getitem__, words), np.uint64, len(words))
        width = min(self.n, len(ids))
        h = np.full(len(ids) - width + 1, width, np.uint64)
        for k in range(width):
            h = _mix(h * _M1 + ids[k : len(ids) - width + 1 + k])
        return np.unique(h)


def rings(size: int, t: float) -> list[tuple[int, int, int]]:
    """(ring, classes, most) for a set of ``size`` shingles: its own ring, and the next one if a partner may be
    there. A partner in the ring differs from the set in ``most`` shingles at most."""
    own = ring_of(size)
    largest = min(edge(own) - 1, floor(size / t + 1e-9))
    out = [(own, classes_of(own, t), floor((1 - t) / (1 + t) * (size + largest) + 1e-9))]
    if floor(size / t + 1e-9) >= edge(own):
        out.append((own + 1, classes_of(own + 1, t), floor((1 - t) / t * size + 1e-9)))
    return out


def edge(ring: int) -> int:
    """The least size beyond ``ring``."""
    return floor(2 * RING**ring) + 1


def ring_of(size: int) -> int:
    ring = 0
    while edge(ring) <= size:
        ring += 1
    return ring


def classes_of(ring: int, t: float) -> int:
    """One class more than a pair whose larger set is in the ring can differ in."""
    return floor((1 - t) / (1 + t) * 2 * (edge(ring) - 1) + 1e-9) + 1


def region_keys(shingles: np.ndarray, t: float) -> np.ndarray:
    """64-bit keys of the regions (ring, class, content) that the set joins.

    Partners differ in at most ``most`` of the K classes, so they agree in K - most or more. Each set leaves out
    the K - most - 1 classes that rank lowest by their content (fewest shingles first): of the classes in which two
    partners agree, the one that ranks highest has so many below it on both sides that neither leaves it out.
    So empty and nearly empty classes, which unrelated texts share, are no regions.
    """
    out = []
    for ring, k, most in rings(len(shingles), t):
        # shingles are mixed hashes: a class's sum of remixed ones tells its content
        klass = ((shingles >> np.uint64(8)) % np.uint64(k)).astype(np.int64)
        count = np.bincount(klass, minlength=k)
        order = np.argsort(klass, kind="stable")
        filled = np.flatnonzero(count)
        sums = np.zeros(k, np.uint64)
        sums[filled] = np.add.reduceat(_mix(shingles[order] * _M1 + np.uint64(ring)), np.concatenate(([0], np.cumsum(count[filled])[:-1])))
        keys = _mix(sums * _M1 + np.arange(k, dtype=np.uint64) * _M3 + np.uint64(ring))
        if most + 1 < k:
            keys = keys[np.lexsort((keys, count))[k - most - 1 :]]
        out.append(keys)
    return np.concatenate(out)


def _texts(docs: DataFrame) -> DataFrame:
    """doc_id, text and ``text_key``, a digest of the text: with the id it tells a set's row again, whatever the ids are."""
    text = F.col("text").cast("string")
    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), text.alias("text"), F.xxhash64(text).alias("text_key"))


def signatures(docs: DataFrame, n: int, t: float) -> DataFrame:
    """doc_id, text_key, n_shingles, set_id (a digest of the set, null for an empty one) and the region keys.

    A task writes the keys of a set once; copies it meets again carry none.
    """

    def run(batches) -> Iterator[dict]:
        shingle, seen = _shingler(n), set()
        for batch in batches:
            sizes, ids, values, offsets, total = [], [], [], [0], 0
            for text in raw(batch.column(1)):
                s = shingle(text)
                sizes.append(len(s))
                ids.append(_set_id(s) if len(s) else None)
                if len(s) and ids[-1] not in seen:
                    seen.add(ids[-1])
                    values.append(region_keys(s, t).astype(np.int64))
                    total += len(values[-1])
                offsets.append(total)
            keys = pa.ListArray.from_arrays(pa.array(offsets, pa.int32()), pa.array(np.concatenate(values) if values else np.zeros(0, np.int64)))
            yield {"doc_id": batch.column(0), "text_key": batch.column(2), "n_shingles": sizes, "set_id": ids, "keys": keys}

    return map_texts(_texts(docs), run, "doc_id bigint, text_key bigint, n_shingles bigint, set_id bigint, keys array<bigint>")


def parities(shingles: np.ndarray) -> np.ndarray:
    """A set's sketch: for each of 64 * PARITY_WORDS bits, whether an odd number of its shingles falls on it. The sketch of a
    symmetric difference is the exclusive or of the two sketches, so the bits in which sketches differ never exceed it."""
    bits = np.bincount((shingles >> np.uint64(20)) % np.uint64(64 * PARITY_WORDS), minlength=64 * PARITY_WORDS) & 1
    return np.packbits(bits.astype(np.uint8)).view(">i8").astype(np.int64)


def shingle_sets(docs: DataFrame, n: int) -> DataFrame:
    """set_id, shingles, parities of each row of ``docs`` (doc_id: the set's id, text)."""

    def run(batches) -> Iterator[dict]:
        shingle = _shingler(n)
        for batch in batches:
            found = [shingle(t) for t in raw(batch.column(1))]
            yield {"set_id": batch.column(0), "shingles": [s.astype(np.int64) for s in found], "parities": [parities(s) for s in found]}

    return map_texts(docs, run, "set_id bigint, shingles array<bigint>, parities array<bigint>")


def _shingler(n: int) -> Shingler:
    return kept(("shingler", n), lambda: Shingler(n))


def spanning(links: DataFrame) -> DataFrame:
    """A part of ``links`` (a, b) with the same components: in a task of about FOREST_LINKS links, those that join
    nothing new are left out. Dense groups come down to a few times their members."""
    listed = materialize(links, "links")

    def forest(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        root: dict[int, int] = {}

        def find(x: int) -> int:
            top = x
            while root.setdefault(top, top) != top:
                top = root[top]
            while root[x] != top:
                root[x], x = top, root[x]
            return top

        for batch in batches:
            kept = []
            for i, (a, b) in enumerate(zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True)):
                x, y = find(a), find(b)
                if x != y:
                    root[max(x, y)] = min(x, y)
                    kept.append(i)
            yield batch.take(pa.array(kept, pa.int64()))

    return materialize(listed.repartition(listed.count() // FOREST_LINKS + 1).mapInArrow(forest, "a bigint, b bigint"), "links")


def _pivot_pairs(filled: DataFrame) -> DataFrame:
    """(a, b), once each: a region's pivot, which is its least set, with each other set of the region.

    A region is one sorted run of 16-byte rows in a task. Regions of about HOT_REGION sets or more, told from a SHARE-th of the sets, do
    not pass through one task: their least set is found by an aggregate that each task begins on its own rows.
    """
    rows = filled.select("set_id", F.explode("keys").alias("key"))
    sample = rows.filter(F.pmod("set_id", F.lit(SHARE)) == 0).groupBy("key").agg(F.count(F.lit(1)).alias("n"))
    hot = materialize(sample.filter(F.col("n") >= HOT_REGION // SHARE).select("key"), "hot")
    crowded = not hot.isEmpty()
    region = Window.partitionBy("key")
    usual = rows.join(hot, "key", "left_anti") if crowded else rows
    usual = usual.withColumn("pivot", F.min("set_id").over(region)).filter("set_id > pivot").select("pivot", "set_id")
    if crowded:
        few = rows.join(hot, "key", "left_semi")
        least = few.groupBy("key").agg(F.min("set_id").alias("pivot"))
        usual = usual.union(few.join(least, "key").filter("set_id > pivot").select("pivot", "set_id"))
    return usual.select(F.col("pivot").alias("a"), F.col("set_id").alias("b")).distinct()


def _similar(inter: Column, a: Column, b: Column, percent: int) -> Column:
    return 100 * inter >= percent * (a + b - inter)


def _verified(pairs: DataFrame, sets: DataFrame, percent: int) -> DataFrame:
    """(a, b, inter, na, nb, linked) of each pair."""
    left = sets.select(F.col("set_id").alias("a"), F.col("shingles").alias("sa"))
    right = sets.select(F.col("set_id").alias("b"), F.col("shingles").alias("sb"))
    got = pairs.join(right, "b").join(left, "a")
    inter = F.size(F.array_intersect("sa", "sb")).cast("long")
    got = got.select("a", "b", inter.alias("inter"), F.size("sa").cast("long").alias("na"), F.size("sb").cast("long").alias("nb"))
    return got.withColumn("linked", _similar(F.col("inter"), F.col("na"), F.col("nb"), percent))


def _centre_pairs(near: DataFrame) -> DataFrame:
    """(a, b): the centre of each cell of more than SMALL members with those members that its pivot leaves alone.

    The pivot is any member of a region. In a group of edited copies it is mostly a copy, about twice as far from the
    other copies as from their common text, so few link with it. The member nearest to the pivot is taken for the
    centre: in such a group it is the common text, or close to it, and one comparison a member links most of them.
    A poor centre costs those comparisons; no link depends on it.
    """
    cell = near.select(F.col("a").alias("pivot"), F.col("b").alias("set_id"), (F.col("na") + F.col("nb") - 2 * F.col("inter")).alias("d"), "linked")
    nearest = F.min(F.struct("d", "set_id", "linked")).alias("nearest")
    centre = cell.groupBy("pivot").agg(nearest, F.count(F.lit(1)).alias("n"), F.min("linked").alias("all_linked"))
    centre = centre.filter((F.col("n") > SMALL) & ~F.col("all_linked")).select("pivot", F.col("nearest.set_id").alias("centre"), F.col("nearest.linked").alias("known"))
    alone = cell.join(centre, "pivot").filter((~F.col("linked") | ~F.col("known")) & (F.col("set_id") != F.col("centre")))
    return alone.select(F.least("set_id", "centre").alias("a"), F.greatest("set_id", "centre").alias("b")).distinct()


def _reach(t: float) -> Column:
    return F.lit((1 - t) / (1 + t)) * (F.col("size_a") + F.col("size_b")) + 1e-6


def _apart(t: float) -> Column:
    """Whether two members of a cell, of different components, may be partners as far as their distances to the pivot tell."""
    return (F.col("comp_a") != F.col("comp_b")) & (F.abs(F.col("d_a") - F.col("d_b")) <= _reach(t)) & (F.abs(F.col("size_a") - F.col("size_b")) <= _reach(t))


def _side(df: DataFrame, end: str, *keys) -> DataFrame:
    return df.select(*keys, *[F.col(c).alias(f"{c}_{end}") for c in ("set_id", "comp", "d", "size")])


def _open_pairs(near: DataFrame, comps: DataFrame, sets: DataFrame, t: float) -> DataFrame:
    """(a, b): the pairs that the pivots leave open, once each.

    A cell is a pivot with the sets it was compared with; its members' distances to it are known. Open are
    pairs of different components whose distances the triangle inequality does not part. A cell of up to SMALL
    members gives them directly. A larger one is moved so that its pivot becomes the origin (see _prefixes). Pairs whose
    parity sketches differ too much are left out.
    """
    cell = near.select(F.col("a").alias("pivot"), F.col("b").alias("set_id"), (F.col("na") + F.col("nb") - 2 * F.col("inter")).cast("int").alias("d"), F.col("nb").cast("int").alias("size"))
    cell = cell.join(comps, cell.set_id == comps.rid, "left").select("pivot", "set_id", "d", "size", F.coalesce("comp", "set_id").alias("comp"))
    several = cell.groupBy("pivot").agg(F.min("comp").alias("c1"), F.max("comp").alias("c2"), F.count(F.lit(1)).alias("n"), F.sum("size").alias("shingles"))
    several = several.filter("c1 < c2").select("pivot", "n", F.ceil(F.col("shingles") / CHUNK_SHINGLES).cast("int").alias("chunks"))
    cell = materialize(cell.join(several, "pivot"), "open")

    small = cell.filter(F.col("n") <= SMALL)
    direct = _side(small, "a", "pivot").join(_side(small, "b", "pivot"), "pivot").filter((F.col("set_id_a") < F.col("set_id_b")) & _apart(t))

    ranked = materialize(_prefixes(cell.filter(F.col("n") > SMALL), sets, t), "ranked")
    inner = (F.col("d_a") < F.col("d_b")) | ((F.col("d_a") == F.col("d_b")) & (F.col("set_id_a") < F.col("set_id_b")))
    # the first difference that two partners share stands early in both: what follows it must hold the rest of their overlap
    most = F.floor(_reach(t))
    early = (2 * F.col("rank_a") <= F.col("d_a") - F.col("d_b") + most + 2) & (2 * F.col("rank_b") <= F.col("d_b") - F.col("d_a") + most + 2)
    met = _side(ranked.filter("inner"), "a", "key", F.col("rank").alias("rank_a")).join(_side(ranked, "b", "key", F.col("rank").alias("rank_b")), "key").filter(inner & _apart(t) & early)

    both = direct.select("set_id_a", "set_id_b", "size_a", "size_b").union(met.select("set_id_a", "set_id_b", "size_a", "size_b"))
    pairs = both.select(F.least("set_id_a", "set_id_b").alias("a"), F.greatest("set_id_a", "set_id_b").alias("b"), F.floor(_reach(t)).alias("most")).distinct()
    left, right = (sets.select(F.col("set_id").alias(x), F.col("parities").alias(f"p{x}")) for x in "ab")
    words = F.zip_with("pa", "pb", lambda x, y: F.bit_count(x.bitwiseXOR(y)))
    return pairs.join(left, "a").join(right, "b").filter(F.aggregate(words, F.lit(0), lambda x, y: x + y) <= F.col("most")).select("a", "b")


def _prefixes(cell: DataFrame, sets: DataFrame, t: float) -> DataFrame:
    """(key, rank, inner, set_id, comp, d, size): where the members of large cells look for each other.

    Symmetric difference does not change when the pivot is made the origin, where a set is the few shingles by which it
    differs from the pivot. Two sets that are near and not both near the origin share most of those, so they meet in a
    rare one: the set nearer the origin looks under its D/2 + 1 rarest differences (``inner``), the other one under its
    D + 1 rarest, D being the most by which it can differ from a partner. A cell is read in chunks of about CHUNK_SHINGLES
    shingles. Any order of the differences that all members share finds the same pairs: in a cell of several
    chunks, those frequent in some chunk come last.
    """
    member = cell.withColumn("chunk", F.pmod(F.xxhash64("set_id"), F.col("chunks")).cast("int")).select("pivot", "chunks", "chunk", "set_id", "comp", "d", "size")
    pivots = cell.select("pivot", "chunks").distinct().withColumn("chunk", F.explode(F.sequence(F.lit(0), F.col("chunks") - 1)))
    pivots = pivots.select("pivot", "chunks", "chunk", F.col("pivot").alias("set_id"), F.lit(None).cast("bigint").alias("comp"), F.lit(0).alias("d"), F.lit(0).alias("size"))
    rows = member.unionByName(pivots).join(sets.select("set_id", "shingles"), "set_id").withColumn("times", F.lit(None).cast("array<bigint>"))

    def differences(table: pa.Table) -> tuple[pa.Table, np.ndarray, np.ndarray, pa.Table]:
        """Members, their differences from the pivot and the number of each one's, and the rows that tell frequencies."""
        told = pc.is_valid(table["times"])
        centre = pc.and_(pc.invert(told), pc.is_null(table["comp"]))
        its = _values(table.filter(centre)["shingles"])
        members = table.filter(pc.is_valid(table["comp"]))
        found = [np.setxor1d(_values(x), its, assume_unique=True) for x in _singles(members["shingles"])]
        return members, np.concatenate([*found, np.zeros(0, np.int64)]), np.array([len(x) for x in found], np.int64), table.filter(told)

    def frequent(table: pa.Table) -> pa.Table:
        members, values, _, _ = differences(table)
        e, n = np.unique(values, return_counts=True)
        often = n >= max(2, len(members) // OFTEN)
        return pa.table({"pivot": pa.array([table["pivot"][0].as_py()] * int(often.sum()), pa.int64()), "e": e[often], "n": n[often]})

    def prefixes(table: pa.Table) -> pa.Table:
        members, values, sizes, told = differences(table)
        e, code, n = np.unique(values, return_inverse=True, return_counts=True)
        whole = table["chunks"][0].as_py() == 1
        if not whole:
            n = np.zeros(len(e), np.int64)
            for row in told.to_pylist():
                at = np.searchsorted(e, row["shingles"])
                ok = (at < len(e)) & (e[np.minimum(at, len(e) - 1)] == row["shingles"]) if len(e) else np.zeros(len(at), bool)
                n[at[ok]] = np.array(row["times"], np.int64)[ok]
        place = np.empty(len(e), np.int64)
        place[np.lexsort((e, n))] = np.arange(len(e))
        owner = np.repeat(np.arange(len(members)), sizes)
        order = np.lexsort((place[code], owner))
        rank = np.arange(len(values)) - np.repeat(np.cumsum(sizes) - sizes, sizes) + 1
        code, most = code[order], np.floor((1 - t) / t * members["size"].to_numpy() + 1e-9).astype(np.int64)[owner]
        kept = (rank <= most + 1) & ((n[code] > 1) if whole else True)
        owner, code, rank, most = owner[kept], code[kept], rank[kept], most[kept]
        seed = _mix(np.array([table["pivot"][0].as_py()], np.int64).view(np.uint64))[0]
        out = {"key": _mix((e[code].view(np.uint64) ^ seed) * _M1).view(np.int64), "rank": rank.astype(np.int32), "inner": rank <= most // 2 + 1}
        taken = members.select(["set_id", "comp", "d", "size"]).take(pa.array(owner, pa.int64()))
        return pa.table(out | {c: taken[c] for c in taken.column_names})

    split = rows.filter("chunks > 1")
    if not split.isEmpty():
        often = split.groupBy("pivot", "chunk").applyInArrow(frequent, "pivot bigint, e bigint, n bigint")
        often = often.groupBy("pivot", "e").agg(F.sum("n").alias("n")).groupBy("pivot").agg(F.collect_list(F.struct("e", "n")).alias("often"))
        told = pivots.drop("comp", "set_id", "d", "size").filter("chunks > 1").join(often, "pivot")
        rows = rows.unionByName(told.select("pivot", "chunks", "chunk", F.col("often.e").alias("shingles"), F.col("often.n").alias("times")), allowMissingColumns=True)
    return rows.groupBy("pivot", "chunk").applyInArrow(prefixes, "key bigint, rank int, inner boolean, set_id bigint, comp bigint, d int, size int")


def _values(column: pa.ChunkedArray | pa.Array) -> np.ndarray:
    """All values of a list column."""
    flat = column.combine_chunks().flatten() if isinstance(column, pa.ChunkedArray) else column.flatten()
    return flat.to_numpy(zero_copy_only=False).astype(np.int64, copy=False)


def _singles(column: pa.ChunkedArray) -> Iterator[pa.Array]:
    for chunk in column.chunks:
        for i in range(len(chunk)):
            yield chunk.slice(i, 1)


def jaccard_components(docs: DataFrame, n: int = 5, percent: int = 80) -> DataFrame:
    """doc_id, n_shingles and component_id (the least doc_id reachable by links) of every document.

    Two documents link when their sets of ``n``-word shingles (a shorter text: all its words as one) have
    100 * intersection >= percent * union. Documents without words are linked with nothing. ``docs`` has doc_id
    and text; other columns are ignored. Rows with the same text are one set, whatever their number; rows with the
    same doc_id come out once for each row. Null ids get component_id null unless a link reaches an id. An
    empty table gives an empty result. Sets are compared by 64-bit hashes of their shingles.
    """
    t = percent / 100
    keyed = materialize(signatures(docs, n, t), "signatures")
    pairs = materialize(_pivot_pairs(keyed.filter(F.size("keys") > 0)), "pairs")
    # the keys are done with: the narrow columns take the table's place
    sig = materialize(keyed.drop("keys"), "signatures")
    discard(keyed)
    filled = sig.filter("set_id IS NOT NULL")
    firsts = filled.groupBy("set_id").agg(F.min("doc_id").alias("first"), F.max("n_shingles").alias("size"))
    wanted = pairs.select("a").union(pairs.select("b")).distinct().withColumnRenamed("a", "set_id")
    # a set's text is that of one of its rows, one with an id where there is any; ids may be null or stand for several texts
    one = F.min(F.struct(F.col("doc_id").isNull().alias("none"), "doc_id", "text_key")).alias("one")
    ids = filled.join(wanted, "set_id", "left_semi").groupBy("set_id").agg(one).select("set_id", F.col("one.doc_id").alias("id"), F.col("one.text_key").alias("key"))
    rows = _texts(docs)
    texts = rows.join(ids, rows.doc_id.eqNullSafe(ids.id) & (rows.text_key == ids.key)).select(F.col("set_id").alias("doc_id"), "text").dropDuplicates(["doc_id"])
    sets = materialize(shingle_sets(texts, n), "sets")

    near = materialize(_verified(pairs, sets, percent), "verified")
    central = _verified(_centre_pairs(near), sets, percent)
    links = spanning(near.union(central).filter("linked").select("a", "b"))
    comps = materialize(connected_components(links), "components")

    rest = materialize(_open_pairs(near, comps, sets, t), "pairs")
    if not rest.isEmpty():
        more = spanning(_verified(rest, sets, percent).filter("linked").select("a", "b"))
        comps = materialize(connected_components(links.union(more)), "components")
    discard(sets)

    grouped = firsts.join(comps, firsts.set_id == comps.rid, "left").select("set_id", "first", F.coalesce("comp", "set_id").alias("comp"))
    least = grouped.groupBy("comp").agg(F.min("first").alias("component_id"))
    of_set = grouped.join(least, "comp").select("set_id", "component_id")
    out = sig.select("doc_id", "n_shingles", "set_id").join(of_set, "set_id", "left")
    return out.select("doc_id", "n_shingles", F.coalesce("component_id", "doc_id").alias("component_id"))


def op2_ngram_jaccard(spark: SparkSession, sf_dir: str) -> DataFrame:
    return jaccard_components(load(spark, sf_dir, "documents"), n=4, percent=85)


#: The same rows in DuckDB: all pairs that share a shingle.
OP2_SQL = r"""
WITH RECURSIVE w AS (SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x20\x09-\x0D]+') AS w FROM documents),
s AS (SELECT doc_id, list_distinct(CASE WHEN len(w) = 0 THEN CAST([] AS VARCHAR[]) WHEN len(w) < 4 THEN [array_to_string(w, ' ')] ELSE [array_to_string(w[i : i + 3], ' ') FOR i IN range(1, len(w) - 2)] END) AS s FROM w),
n AS (SELECT doc_id, s, len(s) AS n FROM s),
e AS MATERIALIZED (SELECT doc_id, n, md5(unnest(s)) AS x FROM n),
l AS MATERIALIZED (SELECT a.doc_id AS a, b.doc_id AS b FROM e a JOIN e b ON a.x = b.x AND a.doc_id <> b.doc_id AND a.n * 100 >= 85 * b.n AND b.n * 100 >= 85 * a.n
  GROUP BY a.doc_id, b.doc_id, a.n, b.n HAVING 100 * count(*) >= 85 * (a.n + b.n - count(*))),
r AS (SELECT doc_id AS v, doc_id AS c FROM n UNION SELECT l.b, r.c FROM r JOIN l ON l.a = r.v )
SELECT doc_id, CAST(n AS BIGINT) AS n_shingles, least(doc_id, min(c)) AS component_id FROM n JOIN r ON r.v = n.doc_id GROUP BY doc_id, n
"""
