"""Packing token pieces into sequences of fixed capacity: dominance reduction, then best fit.

Piece lengths are whole numbers from 1 to the capacity, so an instance is a histogram with at most `capacity`
entries however many documents there are. The planner works on that histogram only. Its plan is a short list of
runs: "the next items of this length go into bins b0.. with q items a bin at this offset". A second pass ranks
the pieces inside their length and looks up the run of each.

Reduction (Martello and Toth): a set of items that fills a bin with j dominates another one if the other's items can
be dealt to its items so that each takes the place of what it is dealt. Lengths are gone through from the longest
one. With k the longest companion that fits, {j, k} dominates all bins of j if they fill one exactly or if no items,
however many, take more than k and fit beside j. Where a bin of j has room for two others at most, {j, k, l} with
the longest l that still fits is tried as well. Such sets are fixed for as many copies as there are; a length without
one stays in the instance and the next is tried, until nothing more can be fixed. What remains goes by best fit,
longest first.

Defined results: a null text is the empty text and becomes a piece of one end token. Repeated rows become
separate pieces with the same doc_id. A null doc_id is kept. An empty table gives an empty table.
"""

from __future__ import annotations

import zlib
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

from tierules.llm.common import materialize
from tierules.llm.tokens import by_ranks, encoder

CAPACITY = 1024
END_ID = 2
BLOCK_ROWS = 20_000


@dataclass(frozen=True)
class Run:
    """Items of `length` ranked rank_lo..rank_hi-1 go to bins from bin_lo on, `per_bin` a bin, from offset on."""

    length: int
    rank_lo: int
    rank_hi: int
    bin_lo: int
    per_bin: int
    offset: int


class Planner:
    """Plans the packing of a histogram {length: count}."""

    def __init__(self, counts: dict[int, int], capacity: int = CAPACITY):
        if any(not 1 <= s <= capacity for s in counts):
            raise ValueError("lengths must lie between 1 and the capacity")
        self.capacity = capacity
        self.left = {s: int(c) for s, c in counts.items() if c > 0}
        self.used = dict.fromkeys(self.left, 0)
        self.runs: list[Run] = []
        self.bins = 0
        self.reduced_bins = 0
        self.reduced_items = 0

    def _take(self, length: int, n: int, bin_lo: int, per_bin: int, offset: int) -> None:
        lo = self.used[length]
        self.runs.append(Run(length, lo, lo + n, bin_lo, per_bin, offset))
        self.used[length] = lo + n
        self.left[length] -= n
        if not self.left[length]:
            del self.left[length]

    def _open(self, n: int) -> int:
        self.bins += n
        return self.bins - n

    def reduce(self) -> None:
        """Fix dominating sets of up to three items, longest first; a length without one stays and the next is tried.

        What is fixed leaves less beside the others, so the lengths are gone through until none is fixed any more.
        """
        fixed = True
        while fixed:
            fixed = False
            for j in sorted(self.left, reverse=True):
                while self.left.get(j) and (mates := self._dominating(j)) is not None:
                    self._fix((j, *mates))
                    fixed = True
        self.reduced_bins = self.bins
        self.reduced_items = sum(self.used.values())

    def _fix(self, items: tuple[int, ...]) -> None:
        """As many bins with these items as there are; a set that dominates still does when fewer items are left."""
        each = {s: items.count(s) for s in items}
        n = min(self.left[s] // c for s, c in each.items())
        first, at = self._open(n), 0
        for s, c in each.items():
            self._take(s, n * c, first, c, at)
            at += s * c

    def _dominating(self, j: int) -> tuple[int, ...] | None:
        """The items that with j dominate every other bin of j, None where none or one or two do."""
        room = self.capacity - j
        beside = {s: c - (s == j) for s, c in self.left.items() if s <= room and c > (s == j)}
        if not beside:
            return ()
        k = max(beside)
        if k == room or not self._reaches(beside, k, room):
            return (k,)
        beside[k] -= 1
        second = max((s for s, c in beside.items() if c and s <= room - k), default=None)
        beside[k] += 1
        if second is None or self._shortest(beside, 3) <= room:
            return None
        # bins of j hold two others at most: k takes the place of the longer one, the second that of the shorter one
        lengths = sorted(s for s in beside if s > second)
        for at, s in enumerate(lengths):
            for t in lengths[at if beside[s] > 1 else at + 1 :]:
                if s + t > room:
                    break
                if s + t > k:
                    return None
        return (k, second)

    @staticmethod
    def _shortest(beside: dict[int, int], n: int) -> float:
        """What the n shortest items take, infinite if there are fewer."""
        total = 0
        for s in sorted(beside):
            c = min(n, beside[s])
            total, n = total + s * c, n - c
            if not n:
                return total
        return float("inf")

    @staticmethod
    def _reaches(beside: dict[int, int], k: int, room: int) -> bool:
        """Whether some of the items, however many, take more than k and fit into room."""
        sums, mask = 1, (1 << (room + 1)) - 1
        for s in sorted(beside, reverse=True):
            c, step = min(beside[s], room // s), 1
            while c > 0:
                step = min(step, c)
                sums |= (sums << (s * step)) & mask
                c, step = c - step, step * 2
            if sums >> (k + 1):
                return True
        return False

    def best_fit(self) -> None:
        """The rest by best fit, longest first; equal bins are handled together."""
        open_bins: dict[int, list[tuple[int, int]]] = {}
        for s in sorted(self.left, reverse=True):
            while s in self.left:
                c = self.left[s]
                room = min((r for r in open_bins if r >= s), default=None)
                if room is None:
                    per = self.capacity // s
                    n = -(-c // per)
                    lo, room = self._open(n), self.capacity
                else:
                    lo, n = open_bins[room].pop()
                    if not open_bins[room]:
                        del open_bins[room]
                per = room // s
                full = min(n, c // per)
                if full:
                    self._take(s, full * per, lo, per, self.capacity - room)
                    self._keep(open_bins, room - per * s, lo, full)
                if full < n:
                    rest = min(c - full * per, per)
                    if rest:
                        self._take(s, rest, lo + full, rest, self.capacity - room)
                        self._keep(open_bins, room - rest * s, lo + full, 1)
                    gone = full + (rest > 0)
                    self._keep(open_bins, room, lo + gone, n - gone)

    @staticmethod
    def _keep(open_bins, room: int, lo: int, n: int) -> None:
        if n > 0 and room > 0:
            open_bins.setdefault(room, []).append((lo, n))

    def plan(self, reduce: bool = True) -> list[Run]:
        if reduce:
            self.reduce()
        self.best_fit()
        return self.runs


def lower_bound(counts: dict[int, int], capacity: int = CAPACITY) -> int:
    """The usual lower bound: for each alpha, items over capacity - alpha stand alone, the middle shares the rest."""
    best = 0
    for alpha in range(0, capacity // 2 + 1):
        big = sum(c for s, c in counts.items() if s > capacity - alpha)
        half = {s: c for s, c in counts.items() if capacity / 2 < s <= capacity - alpha}
        small = sum(s * c for s, c in counts.items() if alpha <= s <= capacity / 2)
        free = sum((capacity - s) * c for s, c in half.items())
        best = max(best, big + sum(half.values()) + max(0, -(-(small - free) // capacity)))
    return best


def piece_bounds(n: int, capacity: int = CAPACITY) -> list[tuple[int, int]]:
    """(start, length) of each piece: the first may be shorter, the others are full."""
    first = n % capacity or capacity
    if n <= capacity:
        return [(0, n)]
    return [(0, first)] + [(s, capacity) for s in range(first, n, capacity)]


PIECE_SCHEMA = "doc_id long, piece int, start long, length long, ids_crc32 long"


def token_pieces(docs: DataFrame, path: str, capacity: int = CAPACITY, end_id: int = END_ID) -> DataFrame:
    """One row per piece with the CRC-32 of its ids; the ids themselves stay in the worker."""
    end, ranked = np.asarray([end_id], "<u4").tobytes(), by_ranks(path)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        enc = encoder(path, ranked)
        for batch in batches:
            doc_ids, rows = batch.column(0).to_pylist(), []
            for doc, ids in zip(doc_ids, enc.ids([t or "" for t in batch.column(1).to_pylist()])):
                ids += end
                for k, (s, n) in enumerate(piece_bounds(len(ids) // 4, capacity)):
                    rows.append((doc, k, s, n, zlib.crc32(ids[4 * s : 4 * (s + n)])))
            columns = zip(*rows) if rows else [()] * 5
            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(columns, (pa.int64(), pa.int32(), pa.int64(), pa.int64(), pa.int64()))], ["doc_id", "piece", "start", "length", "ids_crc32"])

    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text")).mapInArrow(run, PIECE_SCHEMA)


RUN_SCHEMA = T.StructType([T.StructField(n, T.LongType()) for n in ("run_length", "rank_lo", "rank_hi", "bin_lo", "per_bin", "offset0")])


def pack(pieces: DataFrame, capacity: int = CAPACITY, block_rows: int = BLOCK_ROWS) -> DataFrame:
    """pieces with sequence_id and offset.

    Only the histogram of lengths (at most `capacity` rows) and the offsets of rank blocks reach the driver or a
    window; the ranks inside a length come from blocks of about block_rows pieces, so that a length that a third
    of all pieces have does not land in one task.
    """
    spark: SparkSession = pieces.sparkSession
    pieces = materialize(pieces, "pieces")
    counts = {int(r["length"]): int(r["n"]) for r in pieces.groupBy("length").agg(F.count("*").alias("n")).collect()}
    planner = Planner(counts, capacity)
    runs = planner.plan()
    total = sum(counts.values())
    blocks = max(1, -(-total // block_rows))
    dealt = pieces.withColumn("block", F.pmod(F.xxhash64("doc_id", "piece", "ids_crc32"), F.lit(blocks)))
    sums = dealt.groupBy("length", "block").agg(F.count("*").alias("n"))
    before = Window.partitionBy("length").orderBy("block").rowsBetween(Window.unboundedPreceding, -1)
    starts = sums.select("length", "block", F.coalesce(F.sum("n").over(before), F.lit(0)).alias("before"))
    inside = Window.partitionBy("length", "block").orderBy("doc_id", "piece", "ids_crc32")
    ranked = dealt.withColumn("at", F.row_number().over(inside) - 1).join(starts, ["length", "block"]).withColumn("rank", F.col("before") + F.col("at"))
    plan = spark.createDataFrame([(r.length, r.rank_lo, r.rank_hi, r.bin_lo, r.per_bin, r.offset) for r in runs], RUN_SCHEMA)
    place = (F.col("length") == F.col("run_length")) & (F.col("rank") >= F.col("rank_lo")) & (F.col("rank") < F.col("rank_hi"))
    # at most a few thousand runs, whatever the input: lengths x open residuals
    placed = ranked.join(F.broadcast(plan), place)
    nth = F.col("rank") - F.col("rank_lo")
    return placed.select(
        "doc_id", "piece", "start", "length", "ids_crc32",
        (F.col("bin_lo") + F.expr("(rank - rank_lo) div per_bin")).cast("long").alias("sequence_id"),
        (F.col("offset0") + (nth % F.col("per_bin")) * F.col("length")).cast("long").alias("offset"),
    )


def pack_documents(docs: DataFrame, path: str, capacity: int = CAPACITY, end_id: int = END_ID) -> DataFrame:
    """Tokenise, cut and pack whole documents."""
    return pack(token_pieces(docs, path, capacity, end_id), capacity)
