"""Exact substring deduplication by difference-cover anchors.

A run of 50 consecutive words is removed from a document if the same run starts in a
document with a smaller id.  Finding it by hashing every run of every document would ship
a row per word; instead

1. *Anchors*: runs of 20 words are hashed only at places whose index modulo 31 lies in a
   perfect difference cover of six residues.  Any two places where the same 50 words
   start have a common shift of at most 30 words that puts both on the cover, so the two
   texts share an anchor inside the run.  Anchors of a single text are dropped.
2. *Extension*: in texts with shared anchors (fetched once), the 50-word runs around those
   anchors - and no others - are hashed with 96 bits, and the smallest id of each run is
   found by a pre-aggregated group.
3. Runs with a smaller id elsewhere, joined back by a splittable join, give the removed
   words of each document.

Equal texts are one class throughout: only the class's smallest id is searched, the copies
lose whatever a whole copy must lose.  Texts are equal if their length and two 64-bit hashes
are; the first hash stands for a text from then on, and where different texts share it, the
second one does.  Statistics travel as a row per anchor or run and
are combined before each shuffle; a passage in a third of all documents is one group with
one minimum.

Defined cases: null text has no words and stays null; texts under 50 words lose nothing;
a null id counts as larger than every id; repeated rows (same id, same text) are equal and
lose nothing to each other; different texts under one id are documents of their own; other
columns, whatever their names, are carried by :func:`without_repeats`.
"""

from __future__ import annotations

import hashlib
import re
from collections.abc import Iterator
from itertools import chain

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from . import common

RUN = 50
PERIOD = 31
ANCHOR = RUN - PERIOD + 1
#: Fixed value: a perfect difference cover modulo 31.
COVER = (0, 1, 3, 8, 12, 18)

_BASES = (0x9E3779B97F4A7C15, 0xD6E8FEB86659FD93)
_LAST = 2**63 - 1
_WORD = re.compile(rb"[^\x20\x09-\x0D]+")


class _Powers:
    """Powers of an odd base modulo 2**64 and of its inverse, grown as needed."""

    def __init__(self, base: int):
        self.base, self.up, self.down = base, np.ones(1, np.uint64), np.ones(1, np.uint64)

    def to(self, n: int) -> tuple[np.ndarray, np.ndarray]:
        if len(self.up) < n:
            grow = 1 << n.bit_length()
            one = np.ones(1, np.uint64)
            self.up = np.cumprod(np.concatenate([one, np.full(grow, self.base, np.uint64)]), dtype=np.uint64)
            self.down = np.cumprod(np.concatenate([one, np.full(grow, pow(self.base, -1, 1 << 64), np.uint64)]), dtype=np.uint64)
        return self.up[:n], self.down[:n]


_POWERS = [_Powers(b) for b in _BASES]


def _mix(h: np.ndarray) -> np.ndarray:
    h = (h ^ (h >> np.uint64(31))) * np.uint64(0xBF58476D1CE4E5B9)
    return h ^ (h >> np.uint64(29))


class Words:
    """Word hashes of a batch of texts in a row."""

    def __init__(self, texts: list[bytes | None]):
        from xxhash import xxh64_intdigest

        words = [t.split() if t else [] for t in texts]
        self.counts = np.array([len(w) for w in words], np.int64)
        self.starts = np.cumsum(self.counts) - self.counts
        n = int(self.counts.sum())
        self.hashes = np.fromiter(map(xxh64_intdigest, chain.from_iterable(words)), np.uint64, n)
        self.sums: dict[int, np.ndarray] = {}

    def runs(self, at: np.ndarray, length: int, which: int = 0) -> np.ndarray:
        """Hash of the ``length`` words from each place."""
        n = len(self.hashes)
        up, down = _POWERS[which].to(n + 1)
        if which not in self.sums:
            values = self.hashes if not which else _mix(self.hashes)
            self.sums[which] = np.concatenate([np.zeros(1, np.uint64), np.cumsum(values * up[:n], dtype=np.uint64)])
        s = self.sums[which]
        return _mix((s[at + length] - s[at]) * down[at])


_ON_COVER = np.isin(np.arange(PERIOD), COVER)


#: Clashing keys that may be broadcast; a thousandth of one is expected among a hundred million texts.
_FEW_CLASHES = 100_000


def _hashes() -> tuple[Column, Column]:
    return F.xxhash64("text"), F.xxhash64(F.lit("second"), "text")


class TextKeys:
    """A number per different text: its 64-bit hash, or a second one where different texts share the first."""

    def __init__(self, docs: DataFrame, scratch: common.Scratch):
        first, second = _hashes()
        rows = docs.select(identity().alias("id"), first.alias("h1"), second.alias("h2"), F.octet_length("text").alias("size"))
        texts = scratch.keep(rows.groupBy("h1", "h2", "size").agg(F.min("id").alias("first")), "texts")
        clashes = texts.groupBy("h1").agg(F.count("*").alias("n")).where("n > 1").select(F.col("h1").alias("__clash"))
        self.clashes = None if clashes.isEmpty() else scratch.keep(clashes, "clashes")
        self.few = self.clashes is None or self.clashes.count() <= _FEW_CLASHES
        #: text_key and the smallest id of each different text
        self.firsts = self._chosen(texts, F.col("h1"), F.col("h2"), "text_key").select("text_key", "first")

    def _chosen(self, rows: DataFrame, first: Column, second: Column, name: str) -> DataFrame:
        if self.clashes is None:
            return rows.withColumn(name, first)
        small = F.broadcast(self.clashes) if self.few else self.clashes
        met = rows.withColumn("__first", first).join(small, F.col("__first") == F.col("__clash"), "left")
        return met.withColumn(name, F.when(F.col("__clash").isNull(), F.col("__first")).otherwise(second)).drop("__first", "__clash")

    def on(self, docs: DataFrame, name: str = "text_key") -> DataFrame:
        """The documents with their text's key."""
        return self._chosen(docs, *_hashes(), name)


def _anchors(keyed: DataFrame) -> DataFrame:
    """anchor, text_key, place for every text of 50 words or more, once per task and text."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        seen: set[int] = set()
        for batch in common.small_slices(batches, "text"):
            if len(seen) > 1_000_000:
                seen.clear()
            keys, texts = [], []
            for key, text in zip(batch.column(0).to_pylist(), common.binary_values(batch, "text"), strict=True):
                if key not in seen:
                    seen.add(key)
                    keys.append(key)
                    texts.append(text)
            words = Words(texts)
            long = np.flatnonzero(words.counts >= RUN)
            place = np.concatenate([np.zeros(0, np.int64), *(np.flatnonzero(np.resize(_ON_COVER, n - ANCHOR + 1)) for n in words.counts[long].tolist())])
            many = np.array([_on_cover(n - ANCHOR + 1) for n in words.counts[long].tolist()], np.int64)
            owner = np.repeat(long, many)
            h = words.runs(words.starts[owner] + place, ANCHOR)
            yield pa.RecordBatch.from_arrays(
                [pa.array(h.view(np.int64)), pa.array(np.array(keys, np.int64)[owner]), pa.array(place.astype(np.int32))], ["anchor", "text_key", "place"]
            )

    return common.arrow_stage(keyed.select("text_key", "text"), run, "anchor long, text_key long, place int")


def _on_cover(n: int) -> int:
    return len(COVER) * (n // PERIOD) + int(_ON_COVER[: n % PERIOD].sum())


def _windows(found: DataFrame) -> DataFrame:
    """h1, h2, id, text_key, start: the 50-word runs around each text's shared anchors."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in common.small_slices(batches, "text"):
            words = Words(common.binary_values(batch, "text"))
            starts, owner = [np.zeros(0, np.int64)], []
            for row, places in enumerate(batch.column(batch.schema.get_field_index("places")).to_pylist()):
                last = int(words.counts[row]) - RUN
                edge = np.zeros(max(last + 2, 0), np.int32)
                p = np.array(places, np.int64)
                p = p[p <= last + RUN - ANCHOR]
                lo, hi = np.maximum(p - (RUN - ANCHOR), 0), np.minimum(p, last) + 1
                np.add.at(edge, lo[lo < hi], 1)
                np.add.at(edge, hi[lo < hi], -1)
                starts.append(np.flatnonzero(np.cumsum(edge) > 0))
                owner.append(np.full(len(starts[-1]), row))
            start, owner = np.concatenate(starts), np.concatenate(owner)
            at = words.starts[owner] + start
            yield pa.RecordBatch.from_arrays(
                [pa.array(words.runs(at, RUN).view(np.int64)), pa.array((words.runs(at, RUN, 1) >> np.uint64(32)).astype(np.uint32).view(np.int32)), batch.column(0).take(pa.array(owner)), batch.column(1).take(pa.array(owner)), pa.array(start.astype(np.int32))],
                ["h1", "h2", "id", "text_key", "start"],
            )

    return common.arrow_stage(found.select("id", "text_key", "text", "places"), run, "h1 long, h2 int, id long, text_key long, start int")


def identity() -> Column:
    return F.coalesce(F.col("doc_id").cast("long"), F.lit(_LAST))


def duplicated_runs(docs: DataFrame, keys: TextKeys, scratch: common.Scratch) -> tuple[DataFrame, DataFrame]:
    """(found: id, text_key, text of texts with shared anchors), (starts: id, text_key, starts of runs to remove)."""
    keyed = keys.on(docs.select(identity().alias("id"), "text"))
    anchors = _anchors(keyed)
    shared = anchors.groupBy("anchor").agg(F.min("text_key").alias("a"), F.max("text_key").alias("b")).where("a <> b").select("anchor")
    shared = scratch.keep(shared, "shared")
    places = anchors.join(shared, "anchor").groupBy("text_key").agg(F.array_sort(F.collect_set("place")).alias("places"))
    places = scratch.keep(places, "places")
    scratch.drop("shared")
    wanted = keys.firsts.join(places, "text_key").select("text_key", F.col("first").alias("id"), "places")
    found = keyed.join(wanted, ["text_key", "id"]).dropDuplicates(["id", "text_key"]).select("id", "text_key", "text", "places")
    found = scratch.keep(found, "found")
    scratch.drop("places")
    runs = _windows(found)
    least = runs.groupBy("h1", "h2").agg(F.min("id").alias("least"), F.max("id").alias("most")).where("least < most").select("h1", "h2", "least")
    least = scratch.keep(least, "least")
    starts = runs.join(least, ["h1", "h2"]).where("id > least").groupBy("id", "text_key").agg(F.array_sort(F.collect_list("start")).alias("starts"))
    starts = scratch.keep(starts, "starts")
    scratch.drop("least")
    return found, starts


def removed_words(n: int, starts: list[int]) -> np.ndarray:
    """Which of n words are covered by the 50-word runs at ``starts``."""
    edge = np.zeros(n + 1, np.int32)
    at = np.array(starts, np.int64)
    np.add.at(edge, at, 1)
    np.add.at(edge, at + RUN, -1)
    return np.cumsum(edge[:n]) > 0


def _digest(docs: DataFrame) -> DataFrame:
    """id, text_key, n_words, n_removed, kept_sha256 from doc_id, text_key, text and, where there are any, starts."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in common.small_slices(batches, "text"):
            rows = []
            starts = batch.column(3).to_pylist() if batch.num_columns > 3 else [None] * batch.num_rows
            for text, cut in zip(common.binary_values(batch, "text"), starts, strict=True):
                words = text.split() if text else []
                gone = 0
                if cut:
                    removed = removed_words(len(words), cut)
                    gone = int(removed.sum())
                    kept = [words[k] for k in np.flatnonzero(~removed).tolist()]
                else:
                    kept = words
                rows.append((len(words), gone, hashlib.sha256(b" ".join(kept)).hexdigest()))
            columns = list(zip(*rows, strict=True))
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(columns[0], pa.int64()), pa.array(columns[1], pa.int64()), pa.array(columns[2])], names)

    schema = f"{docs.columns[0]} long, text_key long, n_words long, n_removed long, kept_sha256 string"
    names = [f.split()[0] for f in schema.split(", ")]
    return common.arrow_stage(docs, run, schema)


_EMPTY = hashlib.sha256(b"").hexdigest()


def op3_substring_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    scratch, docs = common.Scratch(spark, "substring"), common.documents(spark, sf_dir)
    keys = TextKeys(docs, scratch)
    found, starts = duplicated_runs(docs, keys, scratch)
    changed = _digest(found.join(starts, ["id", "text_key"]).select("id", "text_key", "text", "starts"))
    changed = scratch.keep(changed.select("text_key", F.col("n_removed").alias("gone"), F.col("kept_sha256").alias("left")), "changed")
    scratch.drop("found", "starts")
    plain = _digest(keys.on(docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text")).select("doc_id", "text_key", "text"))
    # a row per text, written, so that the join with the copies of one text can be split
    verdicts = scratch.keep(keys.firsts.join(changed, "text_key", "left"), "verdicts")
    scratch.drop("changed", "texts")
    rows = plain.withColumn("id", identity()).join(verdicts, "text_key")
    copy = (F.col("first") < F.col("id")) & (F.col("n_words") >= RUN)
    return rows.select(
        "doc_id", "n_words",
        F.when(copy, F.col("n_words")).otherwise(F.coalesce("gone", "n_removed")).alias("n_removed"),
        F.when(copy, F.lit(_EMPTY)).otherwise(F.coalesce("left", "kept_sha256")).alias("kept_sha256"),
    )


def kept_text(text: bytes, starts: list[int]) -> str:
    """The text without its removed words; what lay between two kept words stays as it was."""
    spans = [m.span() for m in _WORD.finditer(text)]
    keep = np.flatnonzero(~removed_words(len(spans), starts))
    parts = [text[spans[g[0]][0] : spans[g[-1]][1]] for g in np.split(keep, np.flatnonzero(np.diff(keep) > 1) + 1) if len(g)]
    return b"\n".join(parts).decode("utf-8", "replace")


@common.keeps_columns
def without_repeats(docs: DataFrame) -> DataFrame:
    """Documents without repeated passages, with their columns; those left without a word go."""
    scratch = common.Scratch(docs.sparkSession, "substring-stage")
    keys = TextKeys(docs, scratch)
    found, starts = duplicated_runs(docs, keys, scratch)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in common.small_slices(batches, "text"):
            texts = [kept_text(t, s) for t, s in zip(common.binary_values(batch, "text"), batch.column(1).to_pylist(), strict=True)]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(texts)], ["text_key", "left"])

    left = common.arrow_stage(found.join(starts, ["id", "text_key"]).select("text_key", "starts", "text"), run, "text_key long, left string")
    left = scratch.keep(left, "left")
    scratch.drop("found", "starts")
    # one row per text: who has it first, and what is left of it there
    verdicts = keys.firsts.join(left, "text_key", "left").select(F.col("text_key").alias("__key"), F.col("first").alias("__first"), F.col("left").alias("__left"))
    verdicts = scratch.keep(verdicts, "verdicts")
    scratch.drop("left", "texts")
    rows = keys.on(docs.withColumn("__id", identity()), "__own").join(verdicts, F.col("__own") == F.col("__key"))
    copy = (F.col("__first") < F.col("__id")) & (F.size(F.expr(r"regexp_extract_all(text, '[^\\x20\\x09-\\x0D]+', 0)")) >= RUN)
    rows = rows.where(~F.coalesce(copy, F.lit(False)) & (F.col("__left").isNull() | (F.col("__left") != "") | (F.col("__first") < F.col("__id"))))
    changes = {"text": F.coalesce("__left", "text")}
    if "n_chars" in docs.columns:
        changes["n_chars"] = F.when(F.col("__left").isNotNull(), F.length("__left")).otherwise(F.col("n_chars")).cast(docs.schema["n_chars"].dataType)
    return rows.withColumns(changes)
