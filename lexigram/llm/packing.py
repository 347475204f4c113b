"""Operator 10: best-fit packing with exact complements.

Documents are encoded and cut into pieces of at most ``capacity`` tokens in one pass without a shuffle. What the packer needs
is only the histogram of piece lengths, at most ``capacity`` counters, so it runs on the driver on counts, never on pieces:

1. a length meets its exact complement: one length, else a pair, else a triple whose sum fills the gap, found by hashing sums
   and consumed as often as all the members are available;
2. what is left goes to the open sequence with the least room that still takes it (best fit, longest first).

The plan is a list of patterns (lengths, repetitions). Pieces of one length are interchangeable, so each gets its rank among
those of its length from prefix sums over input partitions, and a range join against the patterns turns ranks into places.
Every step of 1 uses up a length of which something was left, so that part of the table has at most ``4 * capacity`` patterns;
its size is checked before it is broadcast.

Defined results: a null text is an empty text and gives one piece that holds the end id; repeated rows are packed each;
an empty table gives no rows; other columns are ignored; a document is cut only when longer than ``capacity``.
"""

from __future__ import annotations

import zlib
from bisect import bisect_left, insort
from collections import defaultdict
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from lexigram.llm.shared import bounded_batches, claim, materialize, release_memory, table, text_or_empty
from lexigram.llm.token_files import default_vocabulary, encoder

#: Rows of the pattern table up to which it is broadcast; a larger one is joined by a shuffle on length.
BROADCAST_PATTERNS = 200_000
#: The encoder's memo in the pipeline, where executors hold what the stages before have left in their heaps.
STAGE_MEMO_BYTES = 24 << 20


class ComplementPacker:
    """Packs a histogram of lengths into patterns ``(lengths, repetitions)`` of at most ``capacity`` tokens."""

    def __init__(self, histogram: dict[int, int], capacity: int):
        self.capacity = capacity
        self.left = np.zeros(capacity + 1, np.int64)
        for length, n in histogram.items():
            if not 0 < length <= capacity:
                raise ValueError(f"length {length} outside 1..{capacity}")
            self.left[length] += n
        self.patterns: list[tuple[tuple[int, ...], int]] = []
        there = (self.left > 0).astype(np.float64)
        size = 1 << (2 * capacity + 1).bit_length()
        spectrum = np.fft.rfft(there, size)
        self.pair_sums = np.fft.irfft(spectrum * spectrum, size)[: capacity + 1] > 0.5  # sums that some pair had at the start; counts only fall, so none is added

    def _take(self, lengths: tuple[int, ...]) -> None:
        need = {x: lengths.count(x) for x in lengths}
        times = min(int(self.left[x]) // k for x, k in need.items())
        for x, k in need.items():
            self.left[x] -= k * times
        self.patterns.append((lengths, times))

    def _has(self, *lengths: int) -> bool:
        return all(self.left[x] >= lengths.count(x) for x in lengths)

    def _pair(self, total: int, *beside: int) -> tuple[int, int] | None:
        """The pair of available lengths with this sum whose larger member is largest."""
        if total < 2 or not self.pair_sums[total]:
            return None
        low = np.arange(1, total // 2 + 1)
        found = np.flatnonzero((self.left[low] > 0) & (self.left[total - low] > 0))
        for a in low[found]:
            if self._has(int(a), int(total - a), *beside):
                return int(total - a), int(a)
        if not len(found):
            self.pair_sums[total] = False
        return None

    def _complement(self, length: int) -> tuple[int, ...] | None:
        gap = self.capacity - length
        if self._has(gap, length):
            return (gap,)
        if pair := self._pair(gap, length):
            return pair
        third = np.arange(gap - 2, gap // 3 - 1, -1)
        third = third[third > 0]
        for c in third[(self.left[third] > 0) & self.pair_sums[gap - third]]:
            if self._has(int(c), length) and (pair := self._pair(int(gap - c), int(c), length)):
                return (int(c), *pair)
        return None

    def exact(self) -> None:
        if n := int(self.left[self.capacity]):
            self.patterns.append(((self.capacity,), n))
            self.left[self.capacity] = 0
        for length in range(self.capacity - 1, 0, -1):
            while self.left[length] and (rest := self._complement(length)):
                self._take((length, *rest))

    def best_fit(self) -> None:
        """Longest first into the open sequences with the least sufficient room; sequences alike are handled as one."""
        open_: dict[int, list[list]] = defaultdict(list)  # room -> [lengths, repetitions]
        rooms: list[int] = []

        def put(lengths: tuple[int, ...], times: int) -> None:
            room = self.capacity - sum(lengths)
            if room not in open_:
                insort(rooms, room)
            open_[room].append([lengths, times])

        for length in map(int, np.flatnonzero(self.left)[::-1]):
            n, self.left[length] = int(self.left[length]), 0
            while n:
                at = bisect_left(rooms, length)
                if at == len(rooms):  # open new ones, each filled with this length
                    fits = self.capacity // length
                    if n >= fits:
                        put((length,) * fits, n // fits)
                        n %= fits
                    if n:
                        put((length,) * n, 1)
                    break
                room = rooms[at]
                lengths, times = open_[room].pop()
                if not open_[room]:
                    del open_[room], rooms[at]
                used, k = min(times, n), 1
                if used == times:  # more of this length may fit in each
                    k = max(1, min(room // length, n // used))
                else:
                    put(lengths, times - used)
                put(lengths + (length,) * k, used)
                n -= used * k
        self.patterns += [(tuple(lengths), times) for room in rooms for lengths, times in open_[room]]

    def pack(self) -> list[tuple[tuple[int, ...], int]]:
        self.exact()
        self.best_fit()
        return self.patterns


def cut_pieces(docs: DataFrame, capacity: int = 4096, vocabulary: str | None = None, end_id: int = 1, with_ids: bool = False, memo_bytes: int | None = None) -> DataFrame:
    """Encode and cut: ``part, doc_id, piece, start, length, ids_crc32`` and, if asked for, ``ids``; ``memo_bytes`` trades a worker's memory for time."""
    spark, vocabulary = docs.sparkSession, vocabulary or default_vocabulary()
    bounded_batches(spark)
    schema = "part int, doc_id long, piece int, start long, length long, ids_crc32 long" + ", ids array<long>" * with_ids

    def cut(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        claim("encoder")
        code, pid = encoder(vocabulary, end_id, memo_bytes), TaskContext.get().partitionId()
        for batch in batches:
            rows = []
            for doc_id, coded in zip(batch.column(0).to_pylist(), code.encode_all(batch.column(1).to_pylist()), strict=True):
                for piece, at in enumerate(range(0, len(coded), 4 * capacity)):
                    own = coded[at : at + 4 * capacity]
                    rows.append((pid, doc_id, piece, at // 4, len(own) // 4, zlib.crc32(own), *([np.frombuffer(own, "<u4").tolist()] if with_ids else [])))
            if rows:
                kinds = [pa.int32(), pa.int64(), pa.int32(), pa.int64(), pa.int64(), pa.int64(), pa.list_(pa.int64())]
                names = ["part", "doc_id", "piece", "start", "length", "ids_crc32", "ids"]
                cols = list(zip(*rows, strict=True))
                yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(cols, kinds, strict=False)], names[: len(cols)])
        release_memory(memos=False)

    return docs.select(F.col("doc_id").cast("long"), text_or_empty().alias("text")).mapInArrow(cut, schema)


def pattern_table(spark: SparkSession, patterns: list[tuple[tuple[int, ...], int]]) -> DataFrame:
    """``p_length, first_rank, end_rank, first_sequence, offset``: where the pieces of each rank of a length go."""
    rank: dict[int, int] = defaultdict(int)
    rows, sequence = [], 0
    for lengths, times in patterns:
        at = 0
        for x in lengths:
            rows.append((x, rank[x], rank[x] + times, sequence, at))
            rank[x] += times
            at += x
        sequence += times
    return spark.createDataFrame(rows, "p_length long, first_rank long, end_rank long, first_sequence long, offset long")


def pack_pieces(pieces: DataFrame, capacity: int = 4096) -> DataFrame:
    """Add ``sequence_id`` and ``offset`` to materialised ``pieces(part, doc_id, piece, length, ...)``."""
    spark = pieces.sparkSession
    by_part = pieces.groupBy("part", "length").agg(F.count("*").alias("n"))
    before = Window.partitionBy("length").orderBy("part").rowsBetween(Window.unboundedPreceding, -1)
    bases = by_part.withColumn("base", F.coalesce(F.sum("n").over(before), F.lit(0)))
    histogram = {r.length: r.n for r in by_part.groupBy("length").agg(F.sum("n").alias("n")).collect()}  # at most `capacity` rows
    patterns = ComplementPacker(histogram, capacity).pack()
    places = pattern_table(spark, patterns)
    if sum(len(lengths) for lengths, _ in patterns) <= BROADCAST_PATTERNS:
        places = F.broadcast(places)
    local = Window.partitionBy("part", "length").orderBy("doc_id", "piece", "start", "ids_crc32")
    ranked = pieces.withColumn("nth", F.row_number().over(local) - 1).join(bases.drop("n"), ["part", "length"])
    ranked = ranked.withColumn("rank", F.col("base") + F.col("nth"))
    here = (F.col("length") == F.col("p_length")) & (F.col("rank") >= F.col("first_rank")) & (F.col("rank") < F.col("end_rank"))
    placed = ranked.join(places, here)
    return placed.withColumn("sequence_id", F.col("first_sequence") + F.col("rank") - F.col("first_rank")).drop("part", "nth", "base", "rank", "p_length", "first_rank", "end_rank", "first_sequence")


def assemble(packed: DataFrame) -> DataFrame:
    """The sequences themselves, from ``pack_pieces`` of pieces with ids: ``sequence_id, ids, doc_ids``; a group holds at most ``capacity`` ids."""
    parts = F.array_sort(F.collect_list(F.struct("offset", "doc_id", "ids")))
    return packed.groupBy("sequence_id").agg(parts.alias("p")).select("sequence_id", F.flatten(F.col("p.ids")).alias("ids"), F.col("p.doc_id").alias("doc_ids"))


def pack_documents(docs: DataFrame, capacity: int = 4096, vocabulary: str | None = None, end_id: int = 1, with_ids: bool = False, memo_bytes: int | None = None) -> DataFrame:
    """Encode, cut and pack ``docs(doc_id, text)``; a row per piece with its sequence and its place there."""
    return pack_pieces(materialize(cut_pieces(docs, capacity, vocabulary, end_id, with_ids, memo_bytes), "pieces"), capacity)


def op10_best_fit_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Pack every whole text of ``documents`` into sequences of 4096 tokens."""
    out = pack_documents(table(spark, sf_dir, "documents"))
    return out.select("doc_id", "piece", "start", "length", "ids_crc32", "sequence_id", "offset")


def pack_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pipeline stage: the packed pieces of all documents; copies of a document are packed each."""
    return pack_documents(docs, memo_bytes=STAGE_MEMO_BYTES).select("doc_id", "piece", "start", "length", "ids_crc32", "sequence_id", "offset")
