"""SimHash near-duplicates found with a perfect Golay code.

A document's 64-bit fingerprint takes each bit by majority over the XXH64 values of its
three-word shingles.  Fingerprints link at three or fewer differing bits.

Search: a fingerprint is cut into three segments, each a shortened word of the binary
[23, 12] Golay code, which puts every word within three bits of exactly one codeword.
A segment's own key is that codeword's index; its nearby keys are the indices of all words
one bit away (about five).  Of three differing bits over three segments some two segments
have at most one each - and if no two have at most one together, all three have one.  So a
linked pair meets in a key made of two segments: own against nearby in either segment for
every two segments, nearby in both for the first two.  Each key's rows are compared with
its own-key rows bit by bit; what leaves a task is a spanning forest of the links it
found, so a dense group gives a row per fingerprint and not per pair.  A key with very many
own rows is split into a grid of tasks, a part of its own rows against a part of its others.

Only different fingerprints take part: equal ones are one class from the start.  Classes
are joined through connected components.

Defined cases: texts without a word (null ones too) have fingerprint zero and link like any
other; shorter texts are one shingle; repeated rows are kept; a null id never names a
component unless nothing else does; other columns, whatever their names, are ignored by the
query and kept by :func:`first_of_each`.
"""

from __future__ import annotations

from collections.abc import Iterator
from functools import cache
from itertools import repeat

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import common
from .components import components, forest

SEED = 42
MAX_BITS = 3
SHINGLE = 3
#: Own rows of a key above which its rows go to a grid of tasks.
HEAVY_KEY = 20_000

#: Fixed value: a generator polynomial of the [23, 12] Golay code.
_GENERATOR = 0b110001110101
_WIDTHS = (22, 21, 21)
_PAIRS = ((0, 1), (0, 2), (1, 2))


# ---- fingerprints ----


@cache
def _spread() -> np.ndarray:
    """Byte to its eight bits in the eight bytes of a number."""
    bits = np.unpackbits(np.arange(256, dtype=np.uint8)[:, None], axis=1, bitorder="little")
    return np.ascontiguousarray(bits).view("<u8").reshape(256)


def fingerprints(texts: list[bytes | None]) -> np.ndarray:
    from xxhash import xxh64_intdigest

    values, counts = [], []
    for text in texts:
        words = text.translate(common.LOWER).split() if text else []
        if len(words) < SHINGLE:
            shingles = [b" ".join(words)] if words else []
        else:
            shingles = list(map(b" ".join, zip(*(words[k:] for k in range(SHINGLE)), strict=False)))
        counts.append(len(shingles))
        values.append(np.fromiter(map(xxh64_intdigest, shingles, repeat(SEED)), np.uint64, len(shingles)))
    counts = np.array(counts)
    out = np.zeros(len(texts), np.uint64)
    filled = np.flatnonzero(counts)
    if not len(filled):
        return out
    h = np.concatenate(values)
    starts = np.cumsum(counts) - counts
    # runs of at most 255 shingles add up in single bytes
    runs = np.concatenate([np.arange(s, s + n, 255) for s, n in zip(starts[filled].tolist(), counts[filled].tolist(), strict=True)])
    per_run = np.add.reduceat(_spread()[h.astype("<u8").view(np.uint8).reshape(-1, 8)], runs, axis=0)
    ones = np.ascontiguousarray(per_run).view(np.uint8).reshape(len(runs), 64)
    first_run = np.searchsorted(runs, starts[filled])
    totals = np.add.reduceat(ones, first_run, axis=0, dtype=np.int64)
    bits = (2 * totals > counts[filled][:, None]).astype(np.uint8)
    out[filled] = np.packbits(bits, axis=1, bitorder="little").view("<u8").reshape(-1)
    return out


def fingerprint_table(docs: DataFrame, carry: list[str]) -> DataFrame:
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in common.small_slices(batches, "__text"):
            fp = fingerprints(common.binary_values(batch, "__text"))
            yield pa.RecordBatch.from_arrays([*batch.columns[: len(carry)], pa.array(fp.view(np.int64))], [*carry, "__fp"])

    from pyspark.sql import types as T

    schema = T.StructType([docs.schema[c] for c in carry] + [T.StructField("__fp", T.LongType())])
    return common.arrow_stage(docs.select(*carry, F.col("text").alias("__text")), run, schema)


# ---- keys ----


@cache
def _decoder() -> np.ndarray:
    """Syndrome to the error of weight three or less that causes it."""
    error = np.zeros(1 << 11, np.uint32)
    words = np.arange(1 << 23, dtype=np.uint32)
    light = words[np.bitwise_count(words) <= 3]
    error[_syndrome(light)] = light
    return error


def _syndrome(words: np.ndarray) -> np.ndarray:
    rest = words.copy()
    for k in range(22, 10, -1):
        rest ^= ((rest >> np.uint32(k)) & np.uint32(1)) * np.uint32(_GENERATOR << (k - 11))
    return rest


@cache
def _index() -> np.ndarray:
    """Every 23-bit word to the index of its codeword."""
    words = np.arange(1 << 23, dtype=np.uint32)
    return ((words ^ _decoder()[_syndrome(words)]) >> np.uint32(11)).astype(np.uint16)


def segments(fp: np.ndarray) -> list[np.ndarray]:
    out, shift = [], 0
    for width in _WIDTHS:
        out.append((fp >> np.uint64(shift)).astype(np.uint32) & np.uint32((1 << width) - 1))
        shift += width
    return out


def _nearby(words: np.ndarray, width: int) -> tuple[np.ndarray, np.ndarray]:
    """Own index, and a (rows, 1 + width) table of indices one bit away, the own one first; repeats are -1."""
    table = np.empty((len(words), width + 1), np.int32)
    table[:, 0] = _index()[words]
    for k in range(width):
        table[:, k + 1] = _index()[words ^ np.uint32(1 << k)]
    order = np.argsort(table, axis=1, kind="stable")
    ranked = np.take_along_axis(table, order, 1)
    repeated = np.zeros(table.shape, bool)
    np.put_along_axis(repeated, order[:, 1:], ranked[:, 1:] == ranked[:, :-1], 1)
    table[repeated] = -1
    return table[:, 0].copy(), table


def own_keys(fp: np.ndarray) -> np.ndarray:
    """(rows, 3): the key of each two segments from the codewords themselves."""
    own = [_index()[s].astype(np.int32) for s in segments(fp)]
    return np.stack([(k << 24) | (own[a] << 12) | own[b] for k, (a, b) in enumerate(_PAIRS)], axis=1)


def all_keys(fp: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Keys under which a fingerprint is looked up: row, key, whether it is an own key."""
    near = [_nearby(s, w) for s, w in zip(segments(fp), _WIDTHS, strict=True)]
    rows, keys, owns = [], [], []

    def add(k: int, left: np.ndarray, right: np.ndarray, skip_own: bool) -> None:
        row, i, j = np.nonzero((left[:, :, None] >= 0) & (right[:, None, :] >= 0))
        keys.append((k << 24) | (left[row, i] << 12) | right[row, j])
        own = (i == 0) & (j == 0)
        drop = own & skip_own
        rows.append(row)
        owns.append(own)
        if skip_own:
            rows[-1], keys[-1], owns[-1] = row[~drop], keys[-1][~drop], own[~drop]

    for k, (a, b) in enumerate(_PAIRS):
        if k == 0:
            add(k, near[a][1], near[b][1], False)
        else:
            add(k, near[a][1][:, :1], near[b][1], False)
            add(k, near[a][1], near[b][1][:, :1], True)
    return np.concatenate(rows), np.concatenate(keys), np.concatenate(owns)


# ---- links ----


def _linked(fp: np.ndarray, own: np.ndarray, start: np.ndarray, size: np.ndarray) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """Linked pairs of rows, own rows against all rows of their key; some pairs at a time."""
    cuts = np.concatenate([[0], np.flatnonzero(np.diff(np.cumsum(size) // 1_000_000)) + 1, [len(own)]])
    for lo, hi in zip(cuts[:-1].tolist(), cuts[1:].tolist(), strict=True):
        for at in range(lo, hi):
            if size[at] <= 1_000_000:
                continue
            for part in range(int(start[at]), int(start[at] + size[at]), 1_000_000):
                other = np.arange(part, min(part + 1_000_000, int(start[at] + size[at])))
                good = np.bitwise_count(fp[other] ^ fp[own[at]]) <= MAX_BITS
                yield np.full(int(good.sum()), own[at]), other[good]
        few = np.arange(lo, hi)
        few = few[size[few] <= 1_000_000]
        many = size[few]
        left = np.repeat(own[few], many)
        right = np.repeat(start[few] - (np.cumsum(many) - many), many) + np.arange(many.sum())
        good = (np.bitwise_count(fp[left] ^ fp[right]) <= MAX_BITS) & (left != right)
        yield left[good], right[good]


def _forest_of_keys(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Rows key, fp, own in key order: a spanning forest of the links within keys."""

    def solve(key: np.ndarray, fp: np.ndarray, own: np.ndarray) -> Iterator[pa.RecordBatch]:
        begin = np.flatnonzero(np.concatenate([[True], key[1:] != key[:-1]]))
        count = np.diff(np.append(begin, len(key)))
        group = np.repeat(np.arange(len(begin)), count)
        at = np.flatnonzero(own & (count[group] > 1))
        for left, right in _linked(fp, at, begin[group[at]], count[group[at]]):
            if len(left):
                child, root = forest(fp[left].view(np.int64), fp[right].view(np.int64))
                yield pa.RecordBatch.from_arrays([pa.array(child), pa.array(root)], ["u", "v"])

    held: list[tuple[np.ndarray, ...]] = []
    for batch in batches:
        if not batch.num_rows:
            continue
        part = (np.asarray(batch.column(0)), np.asarray(batch.column(1)).view(np.uint64), np.asarray(batch.column(2).to_numpy(zero_copy_only=False)))
        if held and held[0][0][-1] == part[0][-1]:
            held.append(part)
            continue
        held.append(part)
        key, fp, own = (np.concatenate(x) for x in zip(*held, strict=True))
        cut = int(np.searchsorted(key, key[-1], "left"))  # the last key may go on
        yield from solve(key[:cut], fp[:cut], own[:cut])
        held = [(key[cut:], fp[cut:], own[cut:])]
    if held:
        yield from solve(*(np.concatenate(x) for x in zip(*held, strict=True)))


def links(classes: DataFrame, heavy_key: int = HEAVY_KEY) -> DataFrame:
    """u, v: links between different fingerprints that span every group of linked ones."""
    spark = classes.sparkSession

    def own(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            keys = own_keys(np.asarray(batch.column(0)).view(np.uint64))
            yield pa.RecordBatch.from_arrays([pa.array(keys.reshape(-1).astype(np.int64))], ["key"])

    counted = common.arrow_stage(classes.select("__fp"), own, "key long").groupBy("key").agg(F.count("*").alias("n"))
    # one key in `heavy_key` fingerprints at most is heavy
    heavy = {r["key"]: -(-r["n"] // heavy_key) for r in counted.where(F.col("n") > heavy_key).collect()}
    shared = spark.sparkContext.broadcast(heavy)

    def grid(key: int, value: np.ndarray, mine: np.ndarray, n: int) -> Iterator[tuple[np.ndarray, ...]]:
        """Rows of a heavy key in n x n cells: (p, q) compares own rows of part p with all rows of part q."""
        part = (value % np.uint64(n)).astype(np.int64)
        for p in range(n):
            for q in range(n):
                here = (part == q) | (mine & (part == p))
                yield np.full(int(here.sum()), key | (1 + p * n + q) << 26), value[here], mine[here] & (part[here] == p)

    def expand(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        parts = shared.value
        big = np.array(sorted(parts), np.int64)
        for whole in batches:
            for at in range(0, whole.num_rows, 5_000):
                fp = np.asarray(whole.slice(at, 5_000).column(0)).view(np.uint64)
                row, key, mine = all_keys(fp)
                key, value = key.astype(np.int64), fp[row]
                if len(big):
                    hot = np.isin(key, big)
                    extra = [(key[~hot], value[~hot], mine[~hot])]
                    for k in np.unique(key[hot]).tolist():
                        here = np.flatnonzero(key == k)
                        extra += grid(k, value[here], mine[here], parts[k])
                    key, value, mine = (np.concatenate(x) for x in zip(*extra, strict=True))
                yield pa.RecordBatch.from_arrays([pa.array(key), pa.array(value.view(np.int64)), pa.array(mine)], ["key", "fp", "own"])

    rows = common.arrow_stage(classes.select("__fp"), expand, "key long, fp long, own boolean")
    return common.arrow_stage(rows.repartition("key").sortWithinPartitions("key"), _forest_of_keys, "u long, v long")


def classified(docs: DataFrame, carry: list[str], scratch: common.Scratch) -> DataFrame:
    """``carry`` columns of every document with __fp, __root (one per group) and __component (smallest linked doc_id)."""
    table = scratch.keep(fingerprint_table(docs, carry), "fingerprints")
    classes = scratch.keep(table.groupBy("__fp").agg(F.min("doc_id").alias("__first")), "classes")
    roots = components(scratch.keep(links(classes), "links"), scratch)  # written: a task then runs one Python worker at a time
    roots = classes.join(roots, classes["__fp"] == roots["node"], "left").select("__fp", "__first", F.coalesce("root", "__fp").alias("__root"))
    roots = scratch.keep(roots, "roots")
    # summed before the shuffle and written, so that the join with a large group's classes can be split
    grouped = scratch.keep(roots.groupBy("__root").agg(F.min("__first").alias("__component")), "grouped")
    named = roots.join(grouped, "__root").select("__fp", "__root", "__component")
    named = scratch.keep(named, "named")
    return table.join(named, "__fp")


def op9_simhash_groups(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = common.documents(spark, sf_dir)
    got = classified(docs, ["doc_id"], common.Scratch(spark, "simhash"))
    return got.select("doc_id", F.lower(F.lpad(F.hex("__fp"), 16, "0")).alias("fingerprint"), F.col("__component").alias("component_id"))


@common.keeps_columns
def first_of_each(docs: DataFrame) -> DataFrame:
    """One row of each component, with its columns: a row that carries the smallest doc_id and is itself of the component.

    Of several such rows the one of least hash stays, and of rows equal in every column one.
    """
    scratch = common.Scratch(docs.sparkSession, "near-dedup")
    keyed = docs.withColumn("__key", F.xxhash64(*docs.columns))
    got = classified(keyed, ["doc_id", "__key"], scratch).where(F.col("doc_id").eqNullSafe(F.col("__component")))
    rows = got.groupBy("__root", F.col("doc_id").alias("__id"), F.col("__key").alias("__row")).agg(F.count("*").alias("__n"))
    best = F.min(F.struct("__row", "__id", "__n")).alias("best")
    kept = scratch.keep(rows.groupBy("__root").agg(best).select("best.*"), "kept")
    found = keyed.join(kept, keyed["__key"].eqNullSafe(kept["__row"]) & keyed["doc_id"].eqNullSafe(kept["__id"]))
    once = found.where("__n = 1").select(*docs.columns)
    if kept.where("__n > 1").isEmpty():
        return once
    return once.unionByName(found.where("__n > 1").dropDuplicates(["__key", "__id"]).select(*docs.columns))
