"""Benchmark decontamination as a prefix-filtered containment join.

Each item is cut into windows of 13 consecutive words (one shorter window if it has
fewer).  A window is the record to be contained; its tokens are word shingles, ordered
by their frequency over all documents.  For whole containment the necessary prefix is
one token, the rarest shingle, so only documents with that shingle are candidates.  The
shingle's place in the window gives the one start that could match: the positional bound
(the start lies inside the text) and the length bound (the window ends inside it) drop
most candidates, and the words of the others are compared one by one.

The item side is collected in blocks whose windows are counted first; every block is run
against all documents, so a benchmark of any size is held exactly (an item with more windows
than a block is a block of its own).  Documents are mapped in place: nothing of them is
shuffled unless there are several blocks.  With several, documents are written once with a
row number, and the hits of all blocks meet by that number.

Defined cases: null or wordless texts have no words and are clean; null texts or ids of
items are left out; repeated item ids count once; repeated documents, different texts under
one id and null ids are judged each by itself; an empty benchmark hits nothing; other columns,
whatever their names, are carried untouched by :func:`clean`.
"""

from __future__ import annotations

from collections import defaultdict
from collections.abc import Iterator
from itertools import chain, repeat

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from . import common

WINDOW = 13
SHINGLE = 5
#: Windows of a block of items; a window takes some 300 bytes while its block is prepared.
BLOCK_WINDOWS = 500_000

#: Lower-cased; bytes outside digits, letters and non-ASCII become spaces.
_WORDS = bytes(c if 48 <= c <= 57 or 97 <= c <= 122 or c >= 128 else 32 for c in common.LOWER)
_MIX = np.array([0x9E3779B97F4A7C15, 0xBF58476D1CE4E5B9, 0x94D049BB133111EB, 0xD6E8FEB86659FD93, 0xA0761D6478BD642F], np.uint64)


def words_of(text: bytes | None) -> list[bytes]:
    return text.translate(_WORDS).split() if text else []


def _codes(ids: np.ndarray, k: int) -> np.ndarray:
    """Hash of the k ids from each place; 0 where one of them is no item word."""
    n = len(ids) - k + 1
    if n <= 0:
        return np.zeros(0, np.uint64)
    known = np.ones(n, bool)
    for j in range(k):
        known &= ids[j : j + n] > 0
    return np.where(known, _mixed([ids[j : j + n] for j in range(k)]) | np.uint64(1), np.uint64(0))


def _mixed(words: list[np.ndarray]) -> np.ndarray:
    out = np.zeros(len(words[0]), np.uint64)
    for j, w in enumerate(words):
        out = (out ^ w.astype(np.uint64)) * _MIX[j % len(_MIX)]
        out ^= out >> np.uint64(29)
    return out


class ItemIndex:
    """Distinct windows of a block of items with their words, shingles and items."""

    def __init__(self, items: list[tuple[str, bytes]], window: int, shingle: int):
        self.vocabulary: dict[bytes, int] = {}
        self.shingle = shingle
        place: dict[bytes, int] = {}
        owners: list[set[str]] = []
        for item, text in items:
            ids = np.array([self.vocabulary.setdefault(w, len(self.vocabulary) + 1) for w in words_of(text)], np.int32)
            for at in range(max(1, len(ids) - window + 1) if len(ids) else 0):
                w = place.setdefault(ids[at : at + window].tobytes(), len(owners))
                if w == len(owners):
                    owners.append(set())
                owners[w].add(item)
        self.owners = [sorted(o) for o in owners]
        self.size = np.array([len(k) // 4 for k in place] or [0])
        self.words = np.zeros((len(place), window), np.int32)
        if place:
            self.words[np.arange(window) < self.size[:, None]] = np.frombuffer(b"".join(place), np.int32)
        # shingles by length: those of whole windows, and of the shorter ones by their own length
        self.of_length = {k: np.flatnonzero(np.minimum(self.size, shingle) == k) for k in np.unique(np.minimum(self.size, shingle)).tolist() if k}
        self.shingles = {k: np.unique(np.concatenate([c[ok] for c, ok in self._offsets(k)])) for k in self.of_length}

    def _offsets(self, k: int) -> Iterator[tuple[np.ndarray, np.ndarray]]:
        """For each offset the codes of the windows with shingles of k words, and which windows have one there."""
        of = self.of_length[k]
        for o in range(self.words.shape[1] - k + 1):
            part = self.words[of, o : o + k]
            yield _mixed([part[:, j] for j in range(k)]) | np.uint64(1), o + k <= self.size[of]

    def choose_prefixes(self, frequency: dict[int, np.ndarray]) -> None:
        """For each window its rarest shingle (then the least code): by shingle length, sorted codes with (window, offset)."""
        self.prefix = {}
        for k, of in self.of_length.items():
            best = np.full(len(of), np.iinfo(np.int64).max)
            code, offset = np.zeros(len(of), np.uint64), np.zeros(len(of), np.int64)
            for o, (c, ok) in enumerate(self._offsets(k)):
                n = frequency[k][np.minimum(np.searchsorted(self.shingles[k], c), len(self.shingles[k]) - 1)]
                better = ok & ((n < best) | ((n == best) & (c < code)))
                best[better], code[better], offset[better] = n[better], c[better], o
            order = np.lexsort((of, code))
            self.prefix[k] = code[order], of[order], offset[order]

    def line_up(self, texts: list[bytes | None]) -> tuple[np.ndarray, np.ndarray]:
        """Word ids of all texts, a 0 after each; where each text begins and the end."""
        words = [words_of(t) for t in texts]
        starts = np.cumsum([0] + [len(w) + 1 for w in words])
        stop = [b"\n"]  # never a word
        flat = chain.from_iterable(chain.from_iterable(zip(words, repeat(stop))))
        return np.fromiter(map(self.vocabulary.get, flat, repeat(0)), np.int32, int(starts[-1])), starts

    def matches(self, ids: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Starts and windows of all occurrences; no window spans a 0."""
        starts, found = [np.zeros(0, np.int64)], [np.zeros(0, np.int64)]
        for k, (codes, windows, offsets) in self.prefix.items():
            here = _codes(ids, k)
            at = np.flatnonzero(here)
            lo, hi = np.searchsorted(codes, here[at], "left"), np.searchsorted(codes, here[at], "right")
            many = hi - lo
            pick = np.repeat(lo - (np.cumsum(many) - many), many) + np.arange(many.sum())
            window, begin = windows[pick], np.repeat(at, many) - offsets[pick]
            inside = (begin >= 0) & (begin + self.size[window] <= len(ids))
            window, begin = window[inside], begin[inside]
            for part in range(0, len(window), 200_000):
                w, b = window[part : part + 200_000], begin[part : part + 200_000]
                columns = np.arange(self.words.shape[1])
                own = columns[None, :] < self.size[w][:, None]
                same = (ids[np.minimum(b[:, None] + columns, len(ids) - 1)] == self.words[w]) | ~own
                good = same.all(1)
                starts.append(b[good])
                found.append(w[good])
        return np.concatenate(starts), np.concatenate(found)


def _frequencies(docs: DataFrame, index: ItemIndex) -> dict[int, np.ndarray]:
    """How often each item shingle occurs in all documents, by shingle length; as many rows as the block has shingles."""
    shared = docs.sparkSession.sparkContext.broadcast(index)  # one block of items, BLOCK_WINDOWS windows at most

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        own = shared.value
        total = {k: np.zeros(len(v), np.int64) for k, v in own.shingles.items()}
        for batch in common.small_slices(batches, "text"):
            ids, _ = own.line_up(common.binary_values(batch, "text"))
            for k, codes in own.shingles.items():
                here = _codes(ids, k)
                here = here[here > 0]
                at = np.minimum(np.searchsorted(codes, here), len(codes) - 1)
                total[k] += np.bincount(at[codes[at] == here], minlength=len(codes))
        for k, n in total.items():
            seen = np.flatnonzero(n)
            yield pa.RecordBatch.from_arrays([pa.array(np.full(len(seen), k, np.int32)), pa.array(seen), pa.array(n[seen])], ["k", "place", "n"])

    rows = common.arrow_stage(docs.select("text"), count, "k int, place long, n long").groupBy("k", "place").agg(F.sum("n").alias("n")).toArrow()
    out = {k: np.zeros(len(v), np.int64) for k, v in index.shingles.items()}
    k, place, n = (np.asarray(rows[c]) for c in ("k", "place", "n"))
    for length, counts in out.items():
        counts[place[k == length]] = n[k == length]
    return out


_EXTRA = "__n_words long, __spans array<struct<start:long,stop:long>>, __items array<string>"


def _mark(docs: DataFrame, index: ItemIndex, carry: list[str], all_rows: bool = True) -> DataFrame:
    """``carry`` columns with what a block of items hits; without ``all_rows`` only documents that are hit."""
    shared = docs.sparkSession.sparkContext.broadcast(index)
    schema = T.StructType([docs.schema[c] for c in carry] + list(T.StructType.fromDDL(_EXTRA)))

    def mark(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        own = shared.value
        for batch in common.small_slices(batches, "__text"):
            ids, starts = own.line_up(common.binary_values(batch, "__text"))
            n_words = np.diff(starts) - 1
            begin, window = own.matches(ids)
            edge = np.zeros(len(ids) + 1, np.int32)
            np.add.at(edge, begin, 1)
            np.add.at(edge, begin + own.size[window], -1)
            inside = np.concatenate([[0], (np.cumsum(edge) > 0).astype(np.int8)])
            turn = np.flatnonzero(np.diff(inside))
            spans: dict[int, list] = defaultdict(list)
            for a, b in zip(turn[::2].tolist(), turn[1::2].tolist(), strict=True):
                doc = int(np.searchsorted(starts, a, "right")) - 1
                spans[doc].append({"start": a - int(starts[doc]), "stop": b - int(starts[doc])})
            items: dict[int, set[str]] = defaultdict(set)
            pairs = np.unique(np.stack([np.searchsorted(starts, begin, "right") - 1, window]), axis=1)
            for doc, w in zip(*pairs.tolist(), strict=True):
                items[doc].update(own.owners[w])
            rows = range(batch.num_rows) if all_rows else sorted(spans)
            if not all_rows:
                batch, n_words = batch.take(pa.array(rows, pa.int64())), n_words[np.array(rows, np.int64)]
            span_type = pa.list_(pa.struct([("start", pa.int64()), ("stop", pa.int64())]))
            yield pa.RecordBatch.from_arrays(
                [*batch.columns[: len(carry)], pa.array(n_words, pa.int64()), pa.array([spans.get(r, []) for r in rows], span_type), pa.array([sorted(items.get(r, ())) for r in rows], pa.list_(pa.string()))],
                [*carry, "__n_words", "__spans", "__items"],
            )

    return common.arrow_stage(docs.select(*carry, F.col("text").alias("__text")), mark, schema)


def _merged(marks: list[DataFrame]) -> DataFrame:
    """One row per document number from the marks of several blocks; the first block has every document."""
    union = marks[0]
    for m in marks[1:]:
        union = union.unionByName(m)
    joined = union.groupBy("__row").agg(
        F.first("__n_words").alias("__n_words"),
        F.array_sort(F.array_distinct(F.flatten(F.collect_list("__spans")))).alias("__all"),
        F.array_sort(F.array_distinct(F.flatten(F.collect_list("__items")))).alias("__items"),
    )
    merge = """aggregate(__all, cast(array() as array<struct<start:bigint,stop:bigint>>), (a, s) ->
        if(size(a) > 0 and element_at(a, -1).stop >= s.start,
           concat(slice(a, 1, size(a) - 1), array(named_struct('start', element_at(a, -1).start, 'stop', greatest(element_at(a, -1).stop, s.stop)))),
           concat(a, array(s))))"""
    return joined.select("__row", "__n_words", F.expr(merge).alias("__spans"), "__items")


def annotate(docs: DataFrame, benchmark: DataFrame, carry: list[str], window: int = WINDOW, shingle: int = SHINGLE, block_windows: int = BLOCK_WINDOWS) -> DataFrame:
    """``carry`` columns of every document with __n_words, __spans (hit words) and __items."""
    items = benchmark.where(F.col("item_id").isNotNull() & F.col("text").isNotNull()).select(F.col("item_id").cast("string").alias("item"), F.col("text").cast("binary").alias("text"))
    # a word and its separator take two bytes at least
    size = items.agg(F.coalesce(F.sum(F.length("text")), F.lit(0)).alias("bytes")).first()["bytes"]
    blocks = max(1, -(-size // (2 * block_windows)))
    if blocks > 1:
        scratch = common.Scratch(docs.sparkSession, "decontaminate")
        docs = scratch.keep(docs.select(*carry, *({"text"} - set(carry))).withColumn("__row", F.monotonically_increasing_id()), "numbered")
    marks = []
    for block in range(blocks):
        own = items if blocks == 1 else items.where(F.pmod(F.xxhash64("item", "text"), F.lit(blocks)) == block)
        index = ItemIndex([(r["item"], bytes(r["text"])) for r in own.collect()], window, shingle)  # a measured block
        index.choose_prefixes(_frequencies(docs, index) if index.shingles else {})
        marks.append(_mark(docs, index, carry) if blocks == 1 else scratch.keep(_mark(docs, index, ["__row"], all_rows=not block), f"block{block}"))
    return marks[0] if blocks == 1 else docs.drop(*({"text"} - set(carry))).join(_merged(marks), "__row").drop("__row")


def n_hit() -> "F.Column":
    return F.expr("aggregate(__spans, 0L, (n, s) -> n + s.stop - s.start)")


def contaminated(hit, words):
    return (hit > 0) & (20 * hit >= words)


def op2_decontaminate(spark: SparkSession, sf_dir: str) -> DataFrame:
    marks = annotate(common.documents(spark, sf_dir), spark.read.parquet(f"{sf_dir}/benchmark.parquet"), ["doc_id"])
    out = marks.select("doc_id", F.col("__n_words").alias("n_words"), n_hit().alias("n_hit"), F.size("__items").cast("long").alias("n_items"), F.sha2(F.concat_ws(",", "__items").cast("binary"), 256).alias("items_sha256"))
    return out.withColumn("contaminated", contaminated(F.col("n_hit"), F.col("n_words")))


@common.keeps_columns
def clean(docs: DataFrame, benchmark: DataFrame) -> DataFrame:
    """The documents that are not contaminated, with their columns."""
    marks = annotate(docs, benchmark, docs.columns)
    return marks.where(~contaminated(n_hit(), F.col("__n_words")))
