"""Packing token sequences by minimum bin slack.

Each window (a sequence of ``capacity`` tokens) is filled by the multiset of remaining lengths whose
sum comes closest to the room left: a bitset holds the reachable sums, one shift-or for each group of
equal lengths (split in powers of two), and the counts are read back from the bitsets passed on the way.
"""

from __future__ import annotations

from collections import defaultdict
from collections.abc import Iterator
from heapq import heapify, heappop, heappush

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from entity_engine.llm.common import Vocabulary, flat, grown, kept, load, map_texts

CAPACITY, END_ID = 4096, 2
#: Tokens gathered before windows are closed: the memory bound of a task.
BLOCK_TOKENS = 1 << 19
SCHEMA = "doc_id bigint, start bigint, length bigint, ids_le binary, doc_tokens bigint, sequence_id bigint, offset bigint"


def fill(room: int, lengths: dict[int, int]) -> dict[int, int]:
    """length -> count: the multiset of at most ``lengths`` (length -> count) with the largest sum <= room.

    >>> fill(10, {7: 1, 4: 1, 3: 2})
    {3: 2, 4: 1}
    """
    want, reach, steps = 1 << room, 1, []
    mask = (want << 1) - 1
    for length in sorted(lengths, reverse=True):
        if length > room:
            continue
        left, part = min(lengths[length], room // length), 1
        while left > 0:
            part = min(part, left)
            steps.append((reach, length, part))
            reach |= (reach << (length * part)) & mask
            if reach & want:
                break
            left -= part
            part *= 2
        if reach & want:
            break
    total, counts = reach.bit_length() - 1, defaultdict(int)
    for before, length, part in reversed(steps):
        if not before >> total & 1:
            counts[length] += part
            total -= length * part
    return dict(counts)


class Packer:
    """Pieces of documents into sequences; every sequence but those of the tail is full.

    Where the best multiset still leaves slack, one document is cut to fill it, and the rest of that
    document goes back to the pool. What is left at the end is cut into sequences of power-of-two
    lengths, which need no padding.
    """

    def __init__(self, capacity: int, base: int):
        self.capacity, self.next, self.rows = capacity, base, []
        self.pool: dict[int, list] = defaultdict(list)
        self.counts: dict[int, int] = {}
        self.heap: list[int] = []
        self.total = 0

    def add(self, doc) -> None:
        """doc: (doc_id, ids, n). Whole windows of it close at once."""
        n, at = doc[2], 0
        while n - at >= self.capacity:
            self._close([(doc, at, self.capacity)])
            at += self.capacity
        if at < n:
            self._put((doc, at, n - at))

    def _put(self, piece) -> None:
        length = piece[2]
        if not self.counts.get(length):
            heappush(self.heap, -length)
        self.pool[length].append(piece)
        self.counts[length] = self.counts.get(length, 0) + 1
        self.total += length

    def _take(self, length: int):
        self.total -= length
        self.counts[length] -= 1
        if not self.counts[length]:
            del self.counts[length]
        return self.pool[length].pop()

    def _longest(self) -> int:
        while -self.heap[0] not in self.counts:
            heappop(self.heap)
        return -self.heap[0]

    def _close(self, pieces) -> None:
        offset = 0
        for doc, start, length in pieces:
            self.rows.append((doc, start, length, self.next, offset))
            offset += length
        self.next += 1

    def drain(self) -> None:
        """Close windows while the pool can fill one."""
        while self.total >= self.capacity:
            pieces = [self._take(self._longest())]
            room = self.capacity - pieces[0][2]
            for length, count in fill(room, self.counts).items():
                for _ in range(count):
                    pieces.append(self._take(length))
                    room -= length
            if room:
                doc, start, length = self._take(self._longest())
                if length <= room:  # cannot be: the best multiset would hold it
                    raise AssertionError("slack left beside a piece that fits")
                pieces.append((doc, start, room))
                self._put((doc, start + room, length - room))
            self._close(pieces)
        self.heap = [-x for x in self.counts]
        heapify(self.heap)

    def finish(self) -> None:
        """The tail: sequences of falling power-of-two lengths."""
        self.drain()
        left = [p for length in sorted(self.counts, reverse=True) for p in self.pool[length]]
        size, current = 1 << (self.total.bit_length() - 1) if self.total else 0, []
        total = self.total
        for doc, start, length in left:
            while length:
                take = min(length, size)
                current.append((doc, start, take))
                start, length, size = start + take, length - take, size - take
                if not size:
                    self._close(current)
                    total -= sum(p[2] for p in current)
                    size, current = 1 << (total.bit_length() - 1) if total else 0, []
        self.pool.clear()
        self.counts, self.total = {}, 0

    def emit(self) -> dict:
        rows, self.rows = self.rows, []
        return {
            "doc_id": [r[0][0] for r in rows], "start": [r[1] for r in rows], "length": [r[2] for r in rows],
            "ids_le": [r[0][1][r[1] : r[1] + r[2]].tobytes() for r in rows], "doc_tokens": [r[0][2] for r in rows],
            "sequence_id": [r[3] for r in rows], "offset": [r[4] for r in rows],
        }


def tokenizer_path() -> str:
    from entity_engine import _tokenizer_assets

    return _tokenizer_assets.path("word_bpe_49k.json")


#: Marks (no apostrophe, no '>' that ends a special token) after a letter that every step of the tokenizer treats alone.
_TAIL = r"([A-Za-zÀ-ÖØ-öø-ÿ])([!-&(-/:-=?@\[-`{-~]+)( |$)"


class Encoder(Vocabulary):
    """Ids of texts. The tokenizer puts letters in lower case, drops white space, never joins across it, and parts a
    letter from marks after it. So texts are put in lower case (A-Z), cut at blanks and before such marks, and their ids are
    those of the parts in turn. Texts that may hold a special token keep their case."""

    def __init__(self, path: str):
        import os

        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        from tokenizers import Tokenizer

        self.tokenizer = Tokenizer.from_file(path)
        super().__init__()

    def clear(self) -> None:
        super().clear()
        self.flat, self.starts, self.sizes = np.zeros(0, "<u4"), np.zeros(0, np.int64), np.zeros(0, np.int64)

    def learn(self, tokens: list[str]) -> None:
        ids = [x.ids for x in self.tokenizer.encode_batch_fast(tokens, add_special_tokens=False)]
        self.known.update(zip(tokens, range(len(self.sizes), len(self.sizes) + len(tokens)), strict=True))
        sizes = np.fromiter(map(len, ids), np.int64, len(ids))
        self.starts = grown(self.starts, len(self.flat) + np.cumsum(sizes) - sizes)
        self.sizes = grown(self.sizes, sizes)
        self.flat = grown(self.flat, np.fromiter(flat(ids), "<u4", int(sizes.sum())))

    def parts(self, texts: pa.Array | list) -> pa.ListArray:
        column = pc.fill_null(texts if isinstance(texts, pa.Array) else pa.array(texts, pa.string()), "")
        column = pc.if_else(pc.match_substring(column, "<|"), column, pc.ascii_lower(column))
        column = pc.replace_substring_regex(pc.replace_substring(column, "\n", " "), _TAIL, r"\1 \2\3")
        return pc.split_pattern(column, " ")

    def __call__(self, texts: pa.Array | list, end: int | None = END_ID) -> list[np.ndarray]:
        out = []
        for rows in self.rows(self.parts(texts)):
            sizes = self.sizes[rows]
            stop = np.cumsum(sizes)
            n = int(stop[-1]) if len(stop) else 0
            ids = np.empty(n + (end is not None), "<u4")
            ids[:n] = self.flat[np.repeat(self.starts[rows] - stop + sizes, sizes) + np.arange(n)]
            if end is not None:
                ids[n] = end
            out.append(ids)
        return out


def encoder(path: str) -> Encoder:
    """One for each worker process, which serves many tasks."""
    return kept(("encoder", path), lambda: Encoder(path))


def pack(docs: DataFrame, path: str | None = None, capacity: int = CAPACITY, end_id: int | None = END_ID) -> DataFrame:
    """Pieces of all documents, each with its place in a sequence.

    ``docs`` has doc_id and text; other columns are ignored. A null or empty text is the end id alone.
    Repeated rows are packed each for itself. Columns: doc_id, start, length, ids_le (the piece's ids,
    little-endian unsigned 32 bit), doc_tokens, sequence_id, offset. Each task packs the rows of its own
    partition in blocks of about BLOCK_TOKENS tokens, without a shuffle; sequence ids hold the partition's
    number, so a task that is run again gives the same rows. An empty table gives no row.
    """
    path = path or tokenizer_path()

    def run(batches) -> Iterator[dict]:
        encode = encoder(path)
        packer = Packer(capacity, TaskContext.get().partitionId() << 36)
        for batch in batches:
            for doc_id, ids in zip(batch.column(0).to_pylist(), encode(batch.column(1), end_id), strict=True):
                packer.add((doc_id, ids, len(ids)))
            if packer.total >= BLOCK_TOKENS:
                packer.drain()
            if len(packer.rows) >= 256:
                yield packer.emit()
        packer.finish()
        yield packer.emit()

    return map_texts(docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text")), run, SCHEMA)


def padding(pieces: DataFrame, capacity: int = CAPACITY) -> DataFrame:
    """One row: sequences, tokens, and padded tokens (a power-of-two length needs none)."""
    lengths = pieces.groupBy("sequence_id").agg(F.sum("length").alias("n"))
    pad = F.when(F.expr("bit_count(n) = 1"), 0).otherwise(capacity - F.col("n"))
    return lengths.agg(F.count(F.lit(1)).alias("sequences"), F.sum("n").alias("tokens"), F.sum(pad).alias("padded"))


def op1_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    pieces = pack(load(spark, sf_dir, "documents"))
    return pieces.select("doc_id", "start", "length", F.crc32("ids_le").alias("ids_crc32"), "doc_tokens", "sequence_id", "offset")
