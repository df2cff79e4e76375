"""Best-fit packing with dominance reduction, solved on piece-size counts.

A document's ids plus a separator are cut into pieces of at most ``capacity`` ids; only
longer documents are cut.  Pieces differ for the packer by size alone, so the bin-packing
instance is the histogram of sizes: at most ``capacity`` numbers, whatever the corpus.

1. Dominance reduction (Martello and Toth): for the largest size, a set of one, two or
   three pieces that provably dominates every alternative is fixed for good, in bulk for
   all pieces of those sizes; this shrinks the instance and keeps its optimum.
2. Best-fit decreasing packs what is left, again by runs of equal bins.

Both write *segments*: ranks [lo, hi) of one size go to consecutive sequences, ``per``
pieces each, from a given offset.  A piece finds its place from its rank among pieces of
its size: its rank within the task that cut it plus a prefix sum over tasks.  No text and
no list of pieces is shuffled to one place.

Defined cases: null text is empty (one separator); null ids and repeated rows are packed
as documents of their own; an empty table gives an empty result; other columns are ignored.
"""

from __future__ import annotations

import bisect
import zlib
from collections import Counter
from collections.abc import Iterator
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from . import common, tokens

CAPACITY = 2048
SEPARATOR_ID = 0
#: Segments that are broadcast; there are a few per distinct size.
BROADCAST_SEGMENTS = 100_000


@dataclass
class Segment:
    size: int
    lo: int
    hi: int
    first_bin: int
    per: int
    offset: int


@dataclass
class Plan:
    """How sizes go to bins; ``fixed_bins`` of ``bins`` come from dominance."""

    capacity: int
    segments: list[Segment] = field(default_factory=list)
    bins: int = 0
    fixed_bins: int = 0
    lower_bound: int = 0


class _Counts:
    """Remaining pieces by size, with the sizes present kept sorted."""

    def __init__(self, counts: dict[int, int]):
        self.n = Counter({s: c for s, c in counts.items() if c > 0})
        self.sizes = sorted(self.n)

    def take(self, size: int, k: int) -> None:
        self.n[size] -= k
        if not self.n[size]:
            del self.n[size]
            self.sizes.pop(bisect.bisect_left(self.sizes, size))

    def largest_at_most(self, limit: int) -> int | None:
        at = bisect.bisect_right(self.sizes, limit)
        return self.sizes[at - 1] if at else None

    def smallest_fitting(self, room: int) -> int:
        """How many pieces fit into ``room`` when the smallest go first (3 stands for more)."""
        found = 0
        for s in self.sizes[:3]:
            for _ in range(min(self.n[s], 3)):
                room -= s
                if room < 0 or found == 3:
                    return found
                found += 1
        return found

    def best_pair(self, room: int) -> tuple[int, int] | None:
        """Two pieces of largest total within ``room``; of equal totals the most uneven."""
        best, lo, hi = None, 0, len(self.sizes) - 1
        while lo <= hi:
            a, b = self.sizes[hi], self.sizes[lo]
            if a + b > room or (lo == hi and self.n[a] < 2):
                hi -= 1
                continue
            if best is None or a + b > sum(best):
                best = (a, b)
            lo += 1
        return best

    def two_above(self, size: int) -> list[int]:
        """The two pieces next larger than ``size``, smaller first."""
        out, at = [], bisect.bisect_right(self.sizes, size)
        while at < len(self.sizes) and len(out) < 2:
            out += [self.sizes[at]] * min(2 - len(out), self.n[self.sizes[at]])
            at += 1
        return out


def lower_bound(counts: dict[int, int], capacity: int) -> int:
    """Martello and Toth's L2: over thresholds k, big pieces alone, middle ones by volume."""
    sizes = np.zeros(capacity + 1, np.int64)
    for s, c in counts.items():
        sizes[s] += c
    number, volume = np.cumsum(sizes), np.cumsum(sizes * np.arange(capacity + 1))
    half, best = capacity // 2, -(-int(volume[-1]) // capacity)
    for k in range(half + 1):
        n1 = int(number[capacity] - number[capacity - k])
        n2 = int(number[capacity - k] - number[half])
        v2 = int(volume[capacity - k] - volume[half])
        v3 = int(volume[half] - (volume[k - 1] if k else 0))
        best = max(best, n1 + n2 + max(0, -(-(v3 - (n2 * capacity - v2)) // capacity)))
    return best


def plan_packing(counts: dict[int, int], capacity: int = CAPACITY) -> Plan:
    """Pack a histogram {size: pieces}; work and the number of segments depend on distinct sizes only."""
    plan, used = Plan(capacity, lower_bound=lower_bound(counts, capacity)), Counter()

    def put(size: int, pieces: int, first: int, per: int, offset: int) -> None:
        plan.segments.append(Segment(size, used[size], used[size] + pieces, first, per, offset))
        used[size] += pieces

    left = _Counts(counts)

    def fix(group: tuple[int, ...]) -> None:
        """As often as its pieces last.

        What dominates stays so while pieces go: fewer fit, no pair grows, and the pieces next above b only get
        larger.  So every fixing ends a size, but for one odd piece of it.
        """
        offset, sizes = 0, Counter(group)
        times = min(left.n[size] // per for size, per in sizes.items())
        for size, per in sizes.items():
            put(size, times * per, plan.bins, per, offset)
            left.take(size, times * per)
            offset += size * per
        plan.bins += times

    def dominant(w: int) -> tuple[int, ...] | None:
        """A dominating set that holds a piece w."""
        room = capacity - w
        left.take(w, 1)
        try:
            fits = left.smallest_fitting(room)
            if not fits:
                return (w,)
            p = left.largest_at_most(room)
            if fits == 1 or p == room:
                return (w, p)
            if fits == 2:
                a, b = left.best_pair(room) or (0, 0)
                if not a or p >= a + b:
                    return (w, p)
                above = left.two_above(b)
                between = left.n[b] <= 1 and sum(left.n[s] for s in left.sizes if b < s < a) <= 1
                if p == a and a > b and (between or len(above) < 2 or w + sum(above) > capacity):
                    return (w, a, b)
            return None
        finally:
            if w not in left.n:
                bisect.insort(left.sizes, w)
            left.n[w] += 1

    again = True
    while again:
        again = False
        for w in sorted(left.sizes, reverse=True):
            while w in left.n and (found := dominant(w)):
                fix(found)
                again = True
    plan.fixed_bins = plan.bins

    open_bins: dict[int, list[tuple[int, int]]] = {}  # free room: runs of bins (first, how many)
    rooms: list[int] = []

    def opened(room: int, first: int, many: int) -> None:
        if room and many:
            if room not in open_bins:
                bisect.insort(rooms, room)
            open_bins.setdefault(room, []).append((first, many))

    for size in sorted(left.sizes, reverse=True):
        todo = left.n[size]
        while todo:
            at = bisect.bisect_left(rooms, size)
            if at < len(rooms):
                room = rooms[at]
                first, many = open_bins[room].pop()
                if not open_bins[room]:
                    del open_bins[room]
                    rooms.pop(at)
            else:
                room, per = capacity, capacity // size
                first, many = plan.bins, -(-todo // per)
                plan.bins += many
            per = room // size
            whole, rest = min(many, todo // per), 0
            if whole:
                put(size, whole * per, first, per, capacity - room)
                opened(room - per * size, first, whole)
            if whole < many and todo - whole * per:
                rest = todo - whole * per
                put(size, rest, first + whole, rest, capacity - room)
                opened(room - rest * size, first + whole, 1)
            opened(room, first + whole + bool(rest), many - whole - bool(rest))
            todo -= whole * per + rest
    return plan



def cut_pieces(docs: DataFrame, tokenizer: str, capacity: int = CAPACITY, keep_ids: bool = False) -> DataFrame:
    """doc_id, piece, start, length, ids_crc32, task, nth (rank among the task's pieces of that length)[, ids]."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        encoder, task = tokens.WordEncoder.get(tokenizer), TaskContext.get().partitionId()
        seen, step = Counter(), 4 * capacity
        tail = SEPARATOR_ID.to_bytes(4, "little")
        for batch in common.small_slices(batches, "text", tokens.BATCH_BYTES):
            rows: list[tuple] = []
            for doc_id, own in zip(batch.column(0).to_pylist(), encoder.encode(batch.column(1)), strict=True):
                ids = own.tobytes() + tail
                for piece, at in enumerate(range(0, len(ids), step)):
                    part = ids[at : at + step]
                    length = len(part) // 4
                    rows.append((doc_id, piece, at // 4, length, zlib.crc32(part), task, seen[length], *([part] if keep_ids else [])))
                    seen[length] += 1
            types = [pa.int64(), pa.int32(), pa.int64(), pa.int64(), pa.int64(), pa.int32(), pa.int64(), pa.binary()]
            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows, strict=True), types, strict=False)], names=names)

    schema = "doc_id long, piece int, start long, length long, ids_crc32 long, task int, nth long" + ", ids binary" * keep_ids
    names = [f.split()[0] for f in schema.split(", ")]
    return common.arrow_stage(docs.select(F.col("doc_id").cast("long"), "text"), run, schema)


def pack(docs: DataFrame, tokenizer: str | None = None, capacity: int = CAPACITY, keep_ids: bool = False) -> tuple[DataFrame, Plan]:
    """Pack documents; the frame has a row per piece with sequence_id and offset."""
    spark = docs.sparkSession
    scratch = common.Scratch(spark, "packing")
    pieces = scratch.keep(cut_pieces(docs, tokenizer or tokens.default_tokenizer(), capacity, keep_ids), "pieces")
    by_task = pieces.groupBy("length", "task").agg(F.count("*").alias("n"))
    # At most `capacity` rows reach the driver: the histogram of sizes.
    counts = {r["length"]: r["n"] for r in by_task.groupBy("length").agg(F.sum("n").alias("n")).collect()}
    plan = plan_packing(counts, capacity)
    before = Window.partitionBy("length").orderBy("task").rowsBetween(Window.unboundedPreceding, -1)
    base = by_task.select("length", "task", F.coalesce(F.sum("n").over(before), F.lit(0)).alias("base"))
    ranked = pieces.join(base, ["length", "task"]).withColumn("rank", F.col("base") + F.col("nth"))
    segments = common.local_frame(
        spark,
        [(s.size, s.lo, s.hi, s.first_bin, s.per, s.offset) for s in plan.segments],
        "length long, lo long, hi long, first_bin long, per long, from_offset long",
    )
    within = (ranked["length"] == segments["length"]) & (F.col("rank") >= F.col("lo")) & (F.col("rank") < F.col("hi"))
    nth = F.col("rank") - F.col("lo")
    if len(plan.segments) <= BROADCAST_SEGMENTS:
        segments = F.broadcast(segments)
    placed = ranked.join(segments, within).select(
        "doc_id", "piece", "start", ranked["length"], "ids_crc32",
        (F.col("first_bin") + F.floor(nth / F.col("per"))).cast("long").alias("sequence_id"),
        (F.col("from_offset") + nth % F.col("per") * ranked["length"]).cast("long").alias("offset"),
        *(["ids"] if keep_ids else []),
    )
    return placed, plan


def sequences(packed: DataFrame) -> DataFrame:
    """Token sequences from ``pack(..., keep_ids=True)``: sequence_id, length, ids (uint32 bytes)."""
    parts = F.array_sort(F.collect_list(F.struct("offset", "ids")))  # at most `capacity` ids
    return packed.groupBy("sequence_id").agg(F.sum("length").alias("length"), parts.alias("parts")).select(
        "sequence_id", "length", F.expr("aggregate(parts, X'', (a, p) -> concat(a, p.ids))").alias("ids")
    )


def op1_pack_best_fit(spark: SparkSession, sf_dir: str) -> DataFrame:
    return pack(common.documents(spark, sf_dir))[0]
