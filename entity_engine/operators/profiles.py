"""Pairs of records that share a block, counted by what a classifier sees of them: no pair is written or shuffled."""

from __future__ import annotations

from collections import Counter
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

#: Pairs that a task holds at a time, and the members on each side of a part of a larger block.
CELLS, SIDE = 1 << 20, 1000


def _within(sizes: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """All pairs of places (first < second) inside runs of these sizes that stand one after another."""
    later = np.repeat(np.cumsum(sizes), sizes) - np.arange(sizes.sum()) - 1
    first = np.repeat(np.arange(len(later)), later)
    return first, first + 1 + np.arange(len(first)) - np.repeat(np.cumsum(later) - later, later)


def _mixed(x: np.ndarray) -> np.ndarray:
    x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
    return x ^ (x >> np.uint64(27))


class _Members:
    """Rows in the order of their groups, and what they can have in common: words, keys and earlier blocks, each with its weight in a pair's code.

    A pair's code is the number of shared words, then a bit for each equal key, then the number of shared earlier blocks.
    """

    def __init__(self, table: pa.Table, keys: int, told: Counter):
        self.rid, self.mark, self.told, self.keys = table["rid"].to_numpy(), table["mark"].to_numpy().astype(np.int64), told, keys
        self.n, self.base = len(self.rid), 1
        rows, values, weights = [], [], []
        for name in ("words", "keys", "earlier"):
            lists = table[name].combine_chunks()
            lengths = np.diff(lists.offsets.to_numpy())
            flat = lists.flatten()
            place = np.arange(len(flat)) - np.repeat(np.cumsum(lengths) - lengths, lengths)
            if name == "words":
                self.size, self.base = lengths.astype(np.int64), int(lengths.max(initial=0)) + 1
                kind, weight = np.zeros_like(place), np.ones_like(place)
            elif name == "keys":
                kind, weight = 1 + place, self.base << place
            else:
                kind, weight = 1 + keys + place, np.full_like(place, self.base << keys)
            known = flat.is_valid().to_numpy(zero_copy_only=False)
            rows.append(np.repeat(np.arange(self.n), lengths)[known])
            values.append(_mixed(flat.fill_null(0).to_numpy(zero_copy_only=False).astype(np.int64).view(np.uint64) + kind.astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15))[known])
            weights.append(weight[known])
            self.radix = (self.base << keys) * (int(lengths.max(initial=0)) + 1)
        order = np.argsort(np.concatenate(rows), kind="stable")
        self.row, self.value, self.weight = (np.concatenate(x)[order] for x in (rows, values, weights))
        self.at = np.searchsorted(self.row, np.arange(self.n + 1))

    def count(self, codes: np.ndarray, sizes: np.ndarray, marks: np.ndarray) -> None:
        whole = codes + self.radix * (2 * sizes + marks)
        if self.radix * 4 * self.base < 1 << 22:
            n = np.bincount(whole)
            whole = np.flatnonzero(n)
            n = n[whole]
        else:
            whole, n = np.unique(whole, return_counts=True)
        code, rest = whole % self.radix, whole // self.radix
        new = code < self.base << self.keys  # the others are told in an earlier block
        for key in zip(*(x[new].tolist() for x in (rest % 2, code // self.base, code % self.base, rest // 2, n)), strict=True):
            self.told[key[:4]] += key[4]

    def inside(self, start: int, sizes: np.ndarray) -> None:
        """Pairs inside groups of these sizes, the first of which begins at ``start``; members stand by rid."""
        stop = start + int(sizes.sum())
        first, second = _within(sizes)
        group = np.repeat(np.arange(len(sizes)), sizes)
        begin, cells = np.cumsum(sizes) - sizes, sizes * (sizes - 1) // 2
        base = np.cumsum(cells) - cells
        own = slice(self.at[start], self.at[stop])
        row, weight = self.row[own] - start, self.weight[own]
        value = self.value[own] + group[row].astype(np.uint64) * np.uint64(0xD1B54A32D192ED03)
        order = np.argsort(value)
        row, weight, value = row[order], weight[order], value[order]
        starts = np.flatnonzero(np.concatenate([[True], value[1:] != value[:-1]])) if len(value) else np.empty(0, np.int64)
        runs = np.diff(np.append(starts, len(value)))
        everyone = runs == sizes[group[row[starts]]]  # what all members of a group have is added once
        common = np.zeros(len(sizes), dtype=np.int64)
        np.add.at(common, group[row[starts[everyone]]], weight[starts[everyone]])
        codes = np.repeat(common, cells)
        some = np.repeat(~everyone & (runs > 1), runs)
        row, weight = row[some], weight[some]
        a, b = _within(runs[~everyone & (runs > 1)])
        lo, hi, g = np.minimum(row[a], row[b]), np.maximum(row[a], row[b]), group[row[a]]
        r, c = lo - begin[g], hi - begin[g]
        np.add.at(codes, base[g] + r * (2 * sizes[g] - r - 1) // 2 + c - r - 1, weight[a])
        first, second = first + start, second + start
        self.count(codes, self.size[first] + self.size[second], self.mark[first])

    def between(self, a: slice, b: slice) -> None:
        """Pairs of a member in ``a`` with one in ``b``."""
        rows, columns = a.stop - a.start, b.stop - b.start
        x, y = slice(self.at[a.start], self.at[a.stop]), slice(self.at[b.start], self.at[b.stop])
        order = np.argsort(self.value[y])
        there, column = self.value[y][order], self.row[y][order] - b.start
        different, back, n = np.unique(self.value[x], return_inverse=True, return_counts=True)
        left = np.searchsorted(there, different)
        met = np.searchsorted(there, different, side="right") - left
        everyone = (n == rows) & (met == columns)
        common = self.weight[x][everyone[back] & (self.row[x] == a.start)].sum()
        met[everyone] = 0
        count = met[back]
        which = np.repeat(np.arange(len(back)), count)
        c = column[left[back][which] + np.arange(len(which)) - np.repeat(np.cumsum(count) - count, count)]
        codes = np.full(rows * columns, common, dtype=np.int64)
        np.add.at(codes, (self.row[x][which] - a.start) * columns + c, self.weight[x][which])
        marks = np.where(self.rid[a][:, None] < self.rid[b][None, :], self.mark[a][:, None], self.mark[b][None, :])
        self.count(codes, (self.size[a][:, None] + self.size[b][None, :]).ravel(), marks.ravel())


def _count_groups(table: pa.Table, starts: np.ndarray, keys: int, told: Counter) -> None:
    members = _Members(table, keys, told)
    stops = np.append(starts[1:], members.n)
    c, crossed = table["c"].to_numpy(), (table["i"].to_numpy() != table["j"].to_numpy())[starts]
    sizes = stops - starts
    large = crossed | (sizes * (sizes - 1) // 2 > CELLS)
    for g in np.flatnonzero(large):
        middle = starts[g] + int(np.searchsorted(c[starts[g] : stops[g]], c[starts[g]], side="right")) if crossed[g] else stops[g]
        if crossed[g] and table["i"][int(starts[g])] != table["c"][int(starts[g])]:
            continue  # one of the chunks has no member
        sides = [[slice(s, min(s + SIDE, e)) for s in range(int(f), int(e), SIDE)] for f, e in ((starts[g], middle), (middle, stops[g]))]
        if crossed[g]:
            for a in sides[0]:
                for b in sides[1]:
                    members.between(a, b)
        else:
            for k, a in enumerate(sides[0]):
                members.inside(a.start, np.array([a.stop - a.start]))
                for b in sides[0][k + 1 :]:
                    members.between(a, b)
    # the others, as many neighbours at a time as have CELLS pairs
    cells = np.cumsum(np.where(large, 0, sizes * (sizes - 1) // 2))
    part = np.where(large, -1, cells // CELLS)
    bounds = np.flatnonzero(np.concatenate([[True], part[1:] != part[:-1]]))
    for f, e in zip(bounds, np.append(bounds[1:], len(part)), strict=True):
        if part[f] >= 0:
            members.inside(int(starts[f]), sizes[f:e])


def pair_profiles(records: DataFrame, keys: int, chunk: int = 4000, rows: int = 20000) -> DataFrame:
    """(mark, equal, shared, size, n): how many different pairs of records that share a block have ``shared`` words in common, ``size`` words with
    both counted, a bit of ``equal`` for each equal key, and ``mark`` at the record of lower id.

    ``records`` (rid, mark, words ARRAY<BIGINT> without repeats, keys and blocks ARRAY<BIGINT>, null where a record has none). A pair counts in the first
    block that it shares. A block of more than ``chunk`` members is cut in chunks, and each two of them meet under a key of their own.
    """
    each = records.select("*", F.posexplode("blocks").alias("k", "block")).filter("block IS NOT NULL")
    large = each.groupBy("k", "block").agg(F.count(F.lit(1)).alias("x")).filter(F.col("x") > chunk).select("k", "block", F.ceil(F.col("x") / chunk).cast("int").alias("chunks"))
    cut = each.join(F.broadcast(large), ["k", "block"], "left").withColumn("chunks", F.coalesce("chunks", F.lit(1))).withColumn("c", F.pmod(F.xxhash64("rid"), F.col("chunks")).cast("int"))
    tile = F.explode(F.transform(F.sequence(F.lit(0), F.col("chunks") - 1), lambda j: F.struct(F.least("c", j).alias("i"), F.greatest("c", j).alias("j")))).alias("t")
    met = cut.select("k", "block", tile, "c", "rid", "mark", "words", "keys", F.slice("blocks", F.lit(1), F.col("k")).alias("earlier")).select("k", "block", "t.i", "t.j", "c", "rid", "mark", "words", "keys", "earlier")
    spark = records.sparkSession
    tasks = max(int(spark.conf.get("spark.sql.shuffle.partitions")), 16 * spark.sparkContext.defaultParallelism)
    group = ["k", "block", "i", "j"]

    def profiles(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        told: Counter = Counter()

        def take(held: list[pa.RecordBatch], last: bool) -> list[pa.RecordBatch]:
            """Counts the groups that are complete and gives back the rest."""
            table = pa.Table.from_batches(held).combine_chunks()
            new = np.concatenate([[True], np.logical_or.reduce([(x := table[c].to_numpy())[1:] != x[:-1] for c in group])])
            starts = np.flatnonzero(new)
            stop = table.num_rows if last else int(starts[-1])
            if stop:
                _count_groups(table.slice(0, stop).combine_chunks(), starts if last else starts[:-1], keys, told)
            return table.slice(stop).to_batches()

        held: list[pa.RecordBatch] = []
        waiting = 0
        for batch in batches:
            held.append(batch)
            waiting += batch.num_rows
            if waiting >= rows:
                held = take(held, False)
                waiting = 0
        if any(b.num_rows for b in held):
            take(held, True)
        columns = list(zip(*((*k, n) for k, n in told.items()), strict=True)) or [()] * 5
        yield pa.RecordBatch.from_arrays([pa.array(x, pa.int64()) for x in columns], ["mark", "equal", "shared", "size", "n"])

    told = met.repartition(tasks, *group).sortWithinPartitions(*group, "c", "rid").mapInArrow(profiles, "mark bigint, equal bigint, shared bigint, size bigint, n bigint")
    return told.groupBy("mark", "equal", "shared", "size").agg(F.sum("n").alias("n"))
