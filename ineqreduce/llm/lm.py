"""Language-model scoring by context-tree weighting over bytes.

A byte is eight binary decisions, each coded given the decisions before it and a context
of up to ``DEPTH`` preceding bytes.  Every node of the binary context trees has a
Krichevsky-Trofimov estimate from its own counts; weighting mixes them over all depths: the
weight of a node against its children is the usual ratio of what each would have paid for
the training text.  A text starts after ``DEPTH`` zero bytes and ends with a byte that UTF-8
never has.

The tree is exact and grows with the corpus: every context that occurs has its nodes.

1. *Windows*: each byte with its context is one number; tasks add up equal ones before the
   shuffle.  Windows of texts that are only scored take part with a count of zero.
2. *Subtrees*: windows are dealt out by the three bytes nearest to the coded one.  Each such
   subtree is weighted by itself, from its deepest contexts up; its windows keep what it
   predicts for their eight decisions, and its nodes' code lengths are added up per two bytes.
3. *Top*: what is above, 65,536 contexts of 255 nodes at most, is weighted on the driver and
   broadcast, and gives every window its log probability.

Scoring looks windows up.  The most used ones are broadcast as a hash table of fixed size;
the others meet their documents in a join, as tokens outside the most frequent ones do for
the unigram base score.  Both sizes bear on speed alone.

Defined cases: null text is empty and is one end token; a null id trains as crc32 of the
empty text says; with no training rows the base and model scores are those of no counts;
repeated rows are counted and scored each; other columns are ignored.
"""

from __future__ import annotations

import math
from collections import Counter
from collections.abc import Iterator
from itertools import repeat

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import common

DEPTH = 5
#: Bytes nearest to the coded one that make a subtree.
SUBTREE = 3
END = b"\xff"
#: Most frequent tokens, and most used windows, that are broadcast; the rest is joined.
BROADCAST_TOKENS, BROADCAST_WINDOWS = 50_000, 1 << 20
_FLUSH = 400_000
#: Windows that a task adds up, or weighs, at a time.
_HELD = 4_000_000


def lowered(text: bytes | None) -> bytes:
    return text.translate(common.LOWER) if text else b""


def windows(texts: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
    """Each byte (lowest) with the bytes before it (the nearest one highest) as a number; where texts begin and end."""
    pad = bytes(DEPTH)
    joined = np.frombuffer(b"".join(pad + t + END for t in texts), np.uint8).astype(np.int64)
    sizes = np.array([len(t) + DEPTH + 1 for t in texts], np.int64)
    firsts = np.cumsum(sizes) - sizes
    code = joined.copy()
    for k in range(1, DEPTH + 1):
        code[k:] |= joined[:-k] << (8 * (DEPTH + 1 - k))
    own = np.ones(len(code), bool)
    for k in range(DEPTH):
        own[firsts + k] = False
    return code[own], np.concatenate([[0], np.cumsum(sizes - DEPTH)])


# ---- counting ----


class Tally:
    """Distinct windows with how often each was learnt from and used."""

    def __init__(self):
        self.parts: list[tuple[np.ndarray, ...]] = []
        self.held = 0

    def add(self, code: np.ndarray, learn: bool) -> None:
        key, n = np.unique(code, return_counts=True)
        self.parts.append((key, n if learn else np.zeros_like(n), n))
        self.held += len(key)
        if self.held > _HELD:
            self.merge()

    def merge(self) -> None:
        if len(self.parts) > 1:
            key, at = np.unique(np.concatenate([p[0] for p in self.parts]), return_inverse=True)
            n, uses = (np.bincount(at, np.concatenate([p[k] for p in self.parts]), len(key)).astype(np.int64) for k in (1, 2))
            self.parts = [(key, n, uses)]
        self.held = sum(len(p[0]) for p in self.parts)


def _counts(docs: DataFrame) -> DataFrame:
    """kind (0: hash of a training token, 1: window), key, n in training texts, uses in all texts."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from xxhash import xxh64_intdigest

        tokens, tally = Counter(), Tally()

        def flush() -> Iterator[pa.RecordBatch]:
            tally.merge()
            for key, n, uses in tally.parts:
                yield pa.RecordBatch.from_arrays([pa.array(np.ones(len(key), np.int8)), pa.array(key), pa.array(n), pa.array(uses)], names)
            if tokens:
                key = np.fromiter(map(xxh64_intdigest, tokens), np.uint64, len(tokens)).view(np.int64)
                n = pa.array(np.fromiter(tokens.values(), np.int64, len(tokens)))
                yield pa.RecordBatch.from_arrays([pa.array(np.zeros(len(key), np.int8)), pa.array(key), n, n], names)

        for batch in common.small_slices(batches, "text"):
            held_out = np.asarray(batch.column(0).to_numpy(zero_copy_only=False), bool)
            texts = [lowered(t) for t in common.binary_values(batch, "text")]
            for learn in (True, False):
                some = [t for t, out in zip(texts, held_out.tolist(), strict=True) if out != learn]
                if some:
                    tally.add(windows(some)[0], learn)
                if learn and some:
                    for t in some:
                        tokens.update(t.split())
                    tokens[END] += len(some)
            if len(tokens) > _FLUSH or tally.held > _HELD // 2:
                tally.merge()
                if len(tokens) > _FLUSH or tally.held > _HELD // 2:
                    yield from flush()
                    tokens, tally = Counter(), Tally()
        yield from flush()

    names = ["kind", "key", "n", "uses"]
    rows = common.arrow_stage(docs.select(held_out(), "text"), run, "kind tinyint, key long, n long, uses long")
    return rows.groupBy("kind", "key").agg(F.sum("n").alias("n"), F.sum("uses").alias("uses"))


def held_out():
    return (common.crc32_of_id() % 7 == 2).alias("held_out")


# ---- the weighted tree ----

_HALF = math.log(0.5)


def _lgamma(x: np.ndarray) -> np.ndarray:
    """log Gamma for x >= 1/2."""
    shift = np.log(x * (x + 1) * (x + 2) * (x + 3) * (x + 4) * (x + 5))
    y = x + 6
    return (y - 0.5) * np.log(y) - y + 0.5 * math.log(2 * math.pi) + 1 / (12 * y) - 1 / (360 * y**3) + 1 / (1260 * y**5) - shift


def _log_kt(zeros: np.ndarray, ones: np.ndarray) -> np.ndarray:
    """Log probability that the Krichevsky-Trofimov estimator gives to so many zeros and ones."""
    return _lgamma(zeros + 0.5) + _lgamma(ones + 0.5) - _lgamma(zeros + ones + 1) - math.log(math.pi)


def _kt_one(zeros: np.ndarray, ones: np.ndarray) -> np.ndarray:
    """Probability of a one next."""
    return (ones + 0.5) / (zeros + ones + 1)


def _weigh(own: np.ndarray, below: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Log of the half-half mixture of a node's own estimate and its children's, and the own one's share in it."""
    pay = np.logaddexp(own, below) + _HALF
    return pay, np.exp(own + _HALF - pay)


class Levels:
    """Windows of whole subtrees, sorted, and the contexts above them down to ``top`` bytes."""

    def __init__(self, key: np.ndarray, n: np.ndarray, top: int):
        context, byte, count = key >> 8, key & 255, n.astype(np.float64)
        self.rows = [(context, byte, count)]  # deepest first
        self.up: list[np.ndarray] = []
        for _ in range(DEPTH - top):
            gram, up = np.unique((context >> 8) << 8 | byte, return_inverse=True)
            context, byte, count = gram >> 8, gram & 255, np.bincount(up, count)
            self.rows.append((context, byte, count))
            self.up.append(up)

    def weigh(self, decision: int) -> tuple[np.ndarray, tuple[np.ndarray, ...]]:
        """What the subtrees predict for a one at this decision of each window; of their roots: context, node, zeros, ones, pay."""
        nodes, first, zeros, ones = [], [], [], []
        for context, byte, count in self.rows:
            prefix, bit = byte >> (8 - decision), (byte >> (7 - decision)) & 1
            new = np.ones(len(byte), bool)
            new[1:] = (context[1:] != context[:-1]) | (prefix[1:] != prefix[:-1])
            nodes.append(np.cumsum(new) - 1)
            first.append(np.flatnonzero(new))
            ones.append(np.bincount(nodes[-1], count * bit, len(first[-1])))
            zeros.append(np.bincount(nodes[-1], count * (1 - bit), len(first[-1])))
        pay, stay, parent = _log_kt(zeros[0], ones[0]), [np.ones(len(first[0]))], []
        for k in range(1, len(self.rows)):
            parent.append(nodes[k][self.up[k - 1][first[k - 1]]])
            pay, share = _weigh(_log_kt(zeros[k], ones[k]), np.bincount(parent[-1], pay, len(first[k])))
            stay.append(share)
        said, rest = stay[-1] * _kt_one(zeros[-1], ones[-1]), 1 - stay[-1]
        for k in range(len(self.rows) - 2, -1, -1):
            said = said[parent[k]] + rest[parent[k]] * stay[k] * _kt_one(zeros[k], ones[k])
            rest = rest[parent[k]] * (1 - stay[k])
        context, byte, _ = self.rows[-1]
        node = (1 << decision) - 1 + (byte[first[-1]] >> (8 - decision))
        return said[nodes[0]], (context[first[-1]], node, zeros[-1], ones[-1], pay)


def _weighed(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Sorted windows of whole subtrees to windows with predictions, and sums per node of the contexts one byte shorter."""

    def solve(key: np.ndarray, n: np.ndarray, uses: np.ndarray) -> Iterator[pa.RecordBatch]:
        levels = Levels(key, n, SUBTREE)
        said, roots = zip(*(levels.weigh(j) for j in range(8)), strict=True)
        size, none = len(key), pa.nulls(len(key), pa.float64())
        flat = pa.array(np.stack(said, axis=1).astype(np.float32).reshape(-1))
        lists = pa.ListArray.from_arrays(pa.array(np.arange(0, 8 * size + 1, 8, dtype=np.int32)), flat)
        yield pa.RecordBatch.from_arrays([pa.array(np.ones(size, bool)), pa.array(key), pa.array(uses), lists, none, none, none], names)
        context, node, *sums = (np.concatenate(x) for x in zip(*roots, strict=True))
        above, at = np.unique((context >> 8) << 8 | node, return_inverse=True)
        sums = [pa.array(np.bincount(at, x)) for x in sums]
        yield pa.RecordBatch.from_arrays([pa.array(np.zeros(len(above), bool)), pa.array(above), pa.nulls(len(above), pa.int64()), pa.nulls(len(above), lists.type), *sums], names)

    names = ["window", "key", "uses", "said", "zeros", "ones", "below"]
    held: list[tuple[np.ndarray, ...]] = []
    many, root = 0, 8 * (DEPTH + 1 - SUBTREE)
    for batch in batches:
        if not batch.num_rows:
            continue
        held.append(tuple(np.asarray(c) for c in batch.columns))
        many += batch.num_rows
        if many >= _HELD // 8:
            key, n, uses = (np.concatenate(x) for x in zip(*held, strict=True))
            cut = int(np.searchsorted(key, key[-1] >> root << root))  # the last subtree may go on
            if cut:
                yield from solve(key[:cut], n[:cut], uses[:cut])
            held, many = [(key[cut:], n[cut:], uses[cut:])], len(key) - cut
    if held:
        yield from solve(*(np.concatenate(x) for x in zip(*held, strict=True)))


class Top:
    """Contexts shorter than a subtree's root: what they say at each node, and the share left to what is below."""

    def __init__(self, key: np.ndarray, zeros: np.ndarray, ones: np.ndarray, below: np.ndarray):
        """Nodes (context << 8 | node) one byte above the subtrees, with the sum of what is paid below."""
        order = np.argsort(key)
        key, zeros, ones, below = key[order], zeros[order], ones[order], below[order]
        steps = []
        for depth in range(SUBTREE - 1, -1, -1):
            pay, stay = _weigh(_log_kt(zeros, ones), below)
            above, at = np.unique((key >> 16) << 8 | (key & 255), return_inverse=True)
            steps.append((key, stay, _kt_one(zeros, ones), at))
            key, (zeros, ones, below) = above, (np.bincount(at, x, len(above)) for x in (zeros, ones, pay))
        said, rest = np.zeros(len(key)), np.ones(len(key))
        for own, stay, one, at in reversed(steps):
            said, rest = said[at] + rest[at] * stay * one, rest[at] * (1 - stay)
            self.key = own
        self.said, self.rest = said, rest

    def logs(self, key: np.ndarray, said: np.ndarray) -> np.ndarray:
        """log10 probability of each window's byte from what its subtree says of the eight decisions."""
        context, byte, out = key >> (8 * (DEPTH + 2 - SUBTREE)), key & 255, np.zeros(len(key))
        for j in range(8):
            at = np.searchsorted(self.key, context << 8 | ((1 << j) - 1 + (byte >> (8 - j))))
            one = self.said[at] + self.rest[at] * said[:, j]
            out += np.log10(np.where((byte >> (7 - j)) & 1, one, 1 - one))
        return out


def fit(counts: DataFrame, scratch: common.Scratch) -> DataFrame:
    """key, uses, log (log10 probability) of every window."""
    sorted_windows = counts.where("kind = 1").select("key", "n", "uses").repartition(F.shiftright("key", 8 * (DEPTH + 1 - SUBTREE))).sortWithinPartitions("key")
    schema = "window boolean, key long, uses long, said array<float>, zeros double, ones double, below double"
    weighed = scratch.keep(common.arrow_stage(sorted_windows, _weighed, schema), "weighed")
    sums = weighed.where("not window").groupBy("key").agg(*[F.sum(c).alias(c) for c in ("zeros", "ones", "below")]).toArrow()  # 65,536 contexts of 255 nodes at most
    shared = counts.sparkSession.sparkContext.broadcast(Top(*(np.asarray(sums[c]) for c in ("key", "zeros", "ones", "below"))))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        top = shared.value
        for batch in batches:
            if batch.num_rows:
                key = np.asarray(batch.column(0))
                said = np.asarray(batch.column(2).flatten()).reshape(-1, 8).astype(np.float64)
                yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(top.logs(key, said))], ["key", "uses", "log"])

    logs = scratch.keep(common.arrow_stage(weighed.where("window").select("key", "uses", "said"), run, "key long, uses long, log double"), "logs")
    scratch.drop("weighed")
    return logs


# ---- scoring ----


class Lookup:
    """Open addressing for whole numbers (none below zero) with a value each."""

    def __init__(self, key: np.ndarray, value: np.ndarray):
        self.bits = max(4, int(3 * len(key)).bit_length())
        self.key, self.value = np.full(1 << self.bits, -1, np.int64), np.zeros(1 << self.bits, np.float32)
        self.steps, slot = 0, self._slot(key)
        while len(key):
            slot &= (1 << self.bits) - 1
            free = np.flatnonzero(self.key[slot] < 0)
            _, one = np.unique(slot[free], return_index=True)  # one for each free slot
            taken = free[one]
            self.key[slot[taken]], self.value[slot[taken]] = key[taken], value[taken]
            left = np.ones(len(key), bool)
            left[taken] = False
            key, value, slot = key[left], value[left], slot[left] + 1
            self.steps += 1

    def _slot(self, key: np.ndarray) -> np.ndarray:
        return ((key.view(np.uint64) * np.uint64(0x9E3779B97F4A7C15)) >> np.uint64(64 - self.bits)).astype(np.int64)

    def find(self, key: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Values, zero where a key is not here, and the places of those that are not."""
        slot = self._slot(key)
        hit = self.key[slot] == key
        out = np.where(hit, self.value[slot], np.float32(0))
        left = np.flatnonzero(~hit)
        for _ in range(self.steps - 1):
            if not len(left):
                break
            slot = (slot if len(slot) == len(left) else slot[left]) + 1 & (1 << self.bits) - 1
            hit = self.key[slot] == key[left]
            out[left[hit]] = self.value[slot[hit]]
            left, slot = left[~hit], slot[~hit]
        return out, left


_lookups: dict[str, Lookup] = {}


def _lookup(tag: str, key: np.ndarray, value: np.ndarray) -> Lookup:
    """One table per worker process and run."""
    if tag not in _lookups:
        _lookups.clear()
        _lookups[tag] = Lookup(key, value)
    return _lookups[tag]


def _most(table: DataFrame, by: str, many: int) -> tuple[pa.Table, DataFrame]:
    """The rows of largest ``by``, ``many`` at most and cut at a class of like values, and the other rows; nothing is sorted."""
    level = F.floor(8 * F.log2(by))
    total, cut = 0, None
    for r in sorted(table.groupBy(level.alias("level")).agg(F.count("*").alias("n")).collect(), key=lambda r: -r["level"]):  # 8 * 63 rows at most
        if total + r["n"] > many:
            break
        total, cut = total + r["n"], r["level"]
    best = table.where("false") if cut is None else table.where(level >= cut)
    return best.toArrow(), table if cut is None else table.where(level < cut)


def _score(docs: DataFrame, tag: str, frequent: dict[int, int], key: np.ndarray, value: np.ndarray) -> DataFrame:
    """row, doc_id, held_out, n_tokens, sums over frequent tokens and windows, and the other tokens' hashes and windows."""
    shared = docs.sparkSession.sparkContext.broadcast((frequent, key, value))  # BROADCAST_TOKENS and BROADCAST_WINDOWS

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from pyspark import TaskContext
        from xxhash import xxh64_intdigest

        known, *arrays = shared.value
        table = _lookup(tag, *arrays)
        row = TaskContext.get().partitionId() << 33
        for batch in common.small_slices(batches, "text"):
            texts = [lowered(t) for t in common.binary_values(batch, "text")]
            total, logs, many, rare = [], [], [], []
            for t in texts:
                words = t.split()
                words.append(END)
                n = np.fromiter(map(known.get, map(xxh64_intdigest, words), repeat(0)), np.int64, len(words))
                seen = n > 0
                total.append(len(words))
                many.append(int(seen.sum()))
                logs.append(float(np.log10(n[seen] + 1.0).sum()))
                rare.append(np.fromiter((xxh64_intdigest(words[k]) for k in np.flatnonzero(~seen).tolist()), np.uint64, len(words) - many[-1]).view(np.int64))
            code, starts = windows(texts)
            found, missing = table.find(code)
            edges = np.searchsorted(missing, starts).astype(np.int32)
            offsets = np.cumsum([0] + [len(r) for r in rare]).astype(np.int32)
            yield pa.RecordBatch.from_arrays(
                [pa.array(np.arange(row, row + len(texts))), batch.column(0), batch.column(1), pa.array(total, pa.int64()), pa.array(np.add.reduceat(found, starts[:-1], dtype=np.float64)), pa.array(many, pa.int64()), pa.array(logs),
                 pa.ListArray.from_arrays(pa.array(offsets), pa.array(np.concatenate([np.zeros(0, np.int64), *rare]))), pa.ListArray.from_arrays(pa.array(edges), pa.array(code[missing]))],
                ["row", "doc_id", "held_out", "n_tokens", "score", "known", "logs", "rare", "others"],
            )
            row += len(texts)

    schema = "row long, doc_id long, held_out boolean, n_tokens long, score double, known long, logs double, rare array<long>, others array<long>"
    return common.arrow_stage(docs.select(F.col("doc_id").cast("long"), held_out(), "text"), run, schema)


def op6_context_tree_scores(spark: SparkSession, sf_dir: str) -> DataFrame:
    return score(common.documents(spark, sf_dir))


def score(docs: DataFrame) -> DataFrame:
    spark = docs.sparkSession
    scratch = common.Scratch(spark, "lm")
    counts = scratch.keep(_counts(docs), "counts")
    tokens = counts.where("kind = 0").select("key", "n")
    total, distinct = tokens.agg(F.coalesce(F.sum("n"), F.lit(0)), F.count("*")).first()
    frequent, rare = _most(tokens, "n", BROADCAST_TOKENS)
    known = dict(zip((k & (2**64 - 1) for k in frequent["key"].to_pylist()), frequent["n"].to_pylist(), strict=True))
    used, others = _most(fit(counts, scratch), "uses", BROADCAST_WINDOWS)
    rows = scratch.keep(_score(docs, scratch.root, known, np.asarray(used["key"]), np.asarray(used["log"]).astype(np.float32)), "rows")
    tail = rare.select(F.lit(0).alias("kind"), "key", F.log10(F.col("n") + 1.0).alias("log")).unionByName(others.select(F.lit(1).alias("kind"), "key", "log"))
    asked = rows.select("row", F.lit(0).alias("kind"), F.explode("rare").alias("key")).unionByName(rows.select("row", F.lit(1).alias("kind"), F.explode("others").alias("key")))
    met = asked.join(tail, ["kind", "key"])  # unknown tokens add log10(1); every window is in the table
    found = met.groupBy("row").agg(F.count_if(F.col("kind") == 0).alias("k"), *[F.sum(F.when(F.col("kind") == k, F.col("log")).otherwise(0.0)).alias(n) for k, n in enumerate(("l", "w"))])
    per_token = math.log10(total + distinct + 1)
    return rows.join(found, "row", "left").select(
        "doc_id", "held_out", "n_tokens", (F.col("known") + F.coalesce("k", F.lit(0))).cast("long").alias("n_known"),
        F.lit(total).cast("long").alias("train_tokens"),
        (F.col("logs") + F.coalesce("l", F.lit(0.0)) - F.col("n_tokens") * F.lit(per_token)).alias("base_score"), (F.col("score") + F.coalesce("w", F.lit(0.0))).alias("score"),
    )
