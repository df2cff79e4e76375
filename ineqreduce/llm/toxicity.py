"""Toxicity: FTRL-proximal logistic regression over hashed word n-grams and skip-grams.

Features of a text are which hashed words, word pairs and pairs with one word between
occur in it.  The model learns one document at a time with its own learning rate per
coordinate; the L1 term leaves few weights other than zero, which are broadcast as a
dense table of fixed size.  It learns from a sample of labelled documents that is bounded
in rows and in bytes, at an equal quota per label, in an order fixed by a hash; the intercept
is then set back to the labels' true odds.

Defined cases: null and empty texts get the intercept's score; labels without a document,
labels other than 0 and 1 (null ones too) and held-out ids are never learned from; a label
given twice counts as the larger; with nothing to learn from every score is 0; repeated documents are scored each.
"""

from __future__ import annotations

import math
import zlib
from collections.abc import Iterator
from itertools import chain

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import common
from .decontaminate import words_of

# The bounds on learning: documents to learn from, about, and MB of their features, which one task holds.
SAMPLE_ROWS, SAMPLE_MB = 16_000, 192
BITS = 20
THRESHOLD = 0.3
ALPHA, BETA, L1, L2 = 1.0, 1.0, 5.0, 0.1
EPOCHS = 5
MIN_DOCS = 4  # a feature enters once so many sampled documents have it

_DOWN = np.uint32(32 - BITS)
_K = [np.uint32(k) for k in (0x9E3779B1, 0x85EBCA77, 0xC2B2AE3D, 0x27D4EB2F, 0x165667B1)]
INTERCEPT = 0  # the first slot; features use the others


def _hashes(texts: list[bytes | None]) -> tuple[np.ndarray, np.ndarray]:
    words = [words_of(t) for t in texts]
    starts = np.cumsum([0] + [len(w) for w in words])
    return np.fromiter(map(zlib.crc32, chain.from_iterable(words)), np.uint32, int(starts[-1])), starts


def _slots(h: np.ndarray, starts: np.ndarray) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """Slots of words, pairs and skip pairs by place, and which lie within one text."""
    for back, a, b in ((0, _K[0], None), (1, _K[1], _K[2]), (2, _K[3], _K[4])):
        n = max(0, len(h) - back)
        mixed = h[:n] * a if b is None else (h[:n] * a) ^ (h[back:] * b)
        mixed = (mixed ^ (mixed >> np.uint32(16))) * _K[0]
        ok = np.ones(n, bool)
        for k in range(1, back + 1):
            at = starts[1:-1] - k
            ok[at[(at >= 0) & (at < n)]] = False
        yield np.maximum(mixed >> _DOWN, 1), ok


def features(text: bytes | None) -> np.ndarray:
    h, starts = _hashes([text])
    return np.unique(np.concatenate([np.array([INTERCEPT], np.uint32), *(s[ok] for s, ok in _slots(h, starts))]))


class Ftrl:
    """Per-coordinate FTRL-proximal state for yes/no features."""

    def __init__(self):
        self.z, self.n = np.zeros(1 << BITS), np.zeros(1 << BITS)

    def weights(self, at: np.ndarray) -> np.ndarray:
        z = self.z[at]
        l1 = np.where(at == INTERCEPT, 0.0, L1)
        return np.where(np.abs(z) <= l1, 0.0, -(z - np.sign(z) * l1) / ((BETA + np.sqrt(self.n[at])) / ALPHA + L2))

    def learn(self, at: np.ndarray, label: int) -> None:
        w = self.weights(at)
        p = 1 / (1 + math.exp(-max(-35.0, min(35.0, float(w.sum())))))
        g = p - label
        root = np.sqrt(self.n[at])
        self.n[at] += g * g
        self.z[at] += g - (np.sqrt(self.n[at]) - root) / ALPHA * w


def _sample(labels: DataFrame, sample_rows: int) -> tuple[DataFrame, list[int]]:
    """Labelled ids by quota, and how many there are of each label in all."""
    usable = labels.where(F.col("toxic").isin(0, 1) & F.col("doc_id").isNotNull() & (common.crc32_of_id() % 4 != 2))
    usable = usable.groupBy("doc_id").agg(F.max("toxic").cast("int").alias("label"))
    per = {r["label"]: r["n"] for r in usable.groupBy("label").agg(F.count("*").alias("n")).collect()}  # two rows
    quota, full = sample_rows // 2, 1 << 30
    rate = F.when(F.col("label") == 1, min(1.0, quota / max(1, per.get(1, 0)))).otherwise(min(1.0, quota / max(1, per.get(0, 0))))
    return usable.where(F.pmod(F.xxhash64("doc_id", F.lit("toxic")), F.lit(full)) < rate * full), [per.get(0, 0), per.get(1, 0)]


def train(docs: DataFrame, labels: DataFrame, sample_rows: int = SAMPLE_ROWS, sample_mb: float = SAMPLE_MB) -> dict[int, float] | None:
    """Non-zero weights by slot."""
    ids, (no, yes) = _sample(labels, sample_rows)
    if not no or not yes:
        return None
    sample = docs.select("doc_id", "text").join(F.broadcast(ids), "doc_id")  # SAMPLE_ROWS pairs of numbers, about
    chosen = sample.select("label", F.xxhash64("doc_id", "text").alias("turn"), "text")

    def extract(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in common.small_slices(batches, "text"):
            rows = [features(t).tobytes() for t in common.binary_values(batch, "text")]
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(rows, pa.binary())], ["label", "turn", "slots"])

    def fit(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        w = learned(((np.frombuffer(s, np.uint32), y) for b in batches for y, s in zip(b.column(0).to_pylist(), b.column(2).to_pylist(), strict=True)), no, yes)
        at = np.flatnonzero(w)
        yield pa.RecordBatch.from_arrays([pa.array(at), pa.array(w[at])], ["slot", "w"])

    scratch = common.Scratch(docs.sparkSession, "toxicity")
    rows = scratch.keep(common.arrow_stage(chosen, extract, "label int, turn long, slots binary"), "features")
    size = rows.agg(F.coalesce(F.sum(F.length("slots")), F.lit(0)).alias("bytes")).first()["bytes"]
    if size > sample_mb * 2**20:  # long documents: fewer of them, by a hash, alike for both labels
        rows = rows.where(F.pmod(F.xxhash64("turn", F.lit("bytes")), F.lit(1 << 30)) < int((1 << 30) * sample_mb * 2**20 / size))
    one = rows.repartition(1).sortWithinPartitions("turn", "label")
    return {r["slot"]: r["w"] for r in common.arrow_stage(one, fit, "slot long, w double").collect()}  # 2**BITS slots at most


def learned(rows: Iterator[tuple[np.ndarray, int]], no: int, yes: int) -> np.ndarray:
    """Weights of all slots from (features, label) in order; ``no`` and ``yes`` are the labels' numbers in the whole."""
    rows, model, seen, held = list(rows), Ftrl(), [0, 0], np.zeros(1 << BITS, np.int32)
    for at, label in rows:
        held[at] += 1
        seen[label] += 1
    rows = [(at[held[at] >= MIN_DOCS], y) for at, y in rows]
    for epoch in range(EPOCHS):
        for at, label in rows if epoch % 2 == 0 else reversed(rows):
            model.learn(at, label)
    w = model.weights(np.arange(1 << BITS))
    if all(seen):
        w[INTERCEPT] += math.log(yes / no) - math.log(seen[1] / seen[0])
    return w


def score(docs: DataFrame, weights: dict[int, float] | None) -> DataFrame:
    """doc_id and score of every document."""
    dense = None
    if weights is not None:
        dense = np.zeros(1 << BITS, np.float32)
        dense[list(weights)] = list(weights.values())
    shared = docs.sparkSession.sparkContext.broadcast(dense)  # 2**BITS floats

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        own = shared.value
        for batch in common.small_slices(batches, "text"):
            out = np.zeros(batch.num_rows)
            if own is not None:
                h, starts = _hashes(common.binary_values(batch, "text"))
                logit = np.full(batch.num_rows, float(own[INTERCEPT]))
                keys = [np.zeros(0, np.int64)]
                for slot, ok in _slots(h, starts):
                    at = np.flatnonzero((own[slot] != 0) & ok)
                    doc = np.searchsorted(starts, at, "right") - 1
                    keys.append((doc << BITS) | slot[at].astype(np.int64))
                keys = np.unique(np.concatenate(keys))  # each feature of a text once
                np.add.at(logit, keys >> BITS, own[keys & ((1 << BITS) - 1)])
                out = 1 / (1 + np.exp(-np.clip(logit, -500, 500)))
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(out)], ["doc_id", "score"])

    return common.arrow_stage(docs.select(F.col("doc_id").cast("long"), "text"), run, "doc_id long, score double")


def op7_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = common.documents(spark, sf_dir)
    got = score(docs, train(docs, spark.read.parquet(f"{sf_dir}/labels.parquet")))
    return got.select("doc_id", (common.crc32_of_id() % 4 == 2).alias("held_out"), "score", (F.col("score") >= THRESHOLD).cast("int").alias("predicted"))
