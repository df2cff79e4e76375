"""Language identification: multinomial naive Bayes over hashed character n-grams.

N-grams of one to three characters of the lower-cased text are hashed into buckets;
bucket counts by language come from a bounded sample of labelled documents, drawn by a
hash of the id at an equal quota per language.  The log-probability matrix (buckets x
languages) is broadcast, and a batch of texts is scored in numpy: each text is the sparse
sum of the matrix rows of its n-grams.

Defined cases: null, empty or letterless text is ``und`` with score 0, as is every text
when there is nothing to learn from; documents without a language are scored but never
learned from; values of ``lang`` with less than ``MIN_SHARE`` of the documents to learn from
are not learned; repeated rows are scored each; null ids are learned from and scored; other
columns, whatever their names, are carried by :func:`known_language`.
"""

from __future__ import annotations

import re
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from . import common

UNKNOWN = "und"
# The bounds on learning: documents to learn from, about, and the least share of them that makes a language.
SAMPLE_ROWS = 20_000
MIN_SHARE = 0.002
BITS = 16
ORDERS = (1, 2, 3)
ALPHA = 0.5

_MIX = np.array([0x9E3779B1, 0x85EBCA77, 0xC2B2AE3D], np.uint32)
_SALT = {1: np.uint32(0x27D4EB2F), 2: np.uint32(0x165667B1), 3: np.uint32(0x5BD1E995)}
_ASCII_LETTER = re.compile(r"[A-Za-z]")


def has_letter(text: str | None) -> bool:
    return bool(text) and (_ASCII_LETTER.search(text) is not None or any(c.isalpha() for c in text))


def line_up(texts: list[str]) -> tuple[np.ndarray, np.ndarray]:
    """Code points of all lower-cased texts in a row, and where each begins and ends."""
    low = [t.lower() for t in texts]
    starts = np.cumsum([0] + [len(t) for t in low])
    return np.frombuffer("".join(low).encode("utf-32-le", "surrogatepass"), "<u4"), starts


def buckets(points: np.ndarray, order: int) -> np.ndarray:
    """Hash bucket of the n-gram from each place (the last ones run over the end of a text)."""
    n = max(0, len(points) - order + 1)
    h = np.full(n, _SALT[order], np.uint32)
    for j in range(order):
        h = (h ^ points[j : j + n]) * _MIX[j]
    h ^= h >> np.uint32(15)
    return (h * _MIX[0]) >> np.uint32(32 - BITS)


def inside(starts: np.ndarray, order: int, n: int) -> np.ndarray:
    """Which places begin an n-gram that ends within the same text."""
    ok = np.ones(n, bool)
    for back in range(1, order):
        at = starts[1:-1] - back
        ok[at[(at >= 0) & (at < n)]] = False
    return ok


@dataclass
class Model:
    languages: list[str]
    prior: np.ndarray
    table: np.ndarray  # languages x buckets, log probabilities

    def score(self, texts: list[str]) -> tuple[np.ndarray, np.ndarray]:
        """Log likelihood with prior by text and language; n-grams by text."""
        points, starts = line_up(texts)
        total = np.tile(self.prior, (len(texts), 1))
        grams = np.zeros(len(texts))
        for order in ORDERS:
            at = buckets(points, order)
            ok = inside(starts, order, len(at))
            cut = np.minimum(starts, len(at))
            ends = np.concatenate([[0], np.cumsum(ok)])
            grams += ends[cut[1:]] - ends[cut[:-1]]
            for k, row in enumerate(self.table):
                got = row[at]
                got[~ok] = 0
                whole = np.concatenate([[0.0], np.cumsum(got, dtype=np.float64)])
                total[:, k] += whole[cut[1:]] - whole[cut[:-1]]
        return total, grams


def learnable(docs: DataFrame) -> DataFrame:
    """Labelled documents outside the held-out quarter."""
    return docs.where(F.col("lang").isNotNull() & F.col("text").isNotNull() & (common.crc32_of_id() % 4 != 2))


def train(docs: DataFrame, sample_rows: int = SAMPLE_ROWS) -> Model | None:
    spark = docs.sparkSession
    found = learnable(docs)
    whole = found.count()
    per = {r["lang"]: r["n"] for r in found.groupBy("lang").agg(F.count("*").alias("n")).where(F.col("n") >= MIN_SHARE * whole).collect()}  # 1 / MIN_SHARE rows
    if not per:
        return None
    languages = sorted(per)
    quota = max(1, sample_rows // len(languages))
    rates = common.local_frame(spark, [(k, i, min(1.0, quota / per[k])) for i, k in enumerate(languages)], "lang string, k int, rate double")
    draw = F.pmod(F.xxhash64("doc_id", "lang", F.length("text")), F.lit(1 << 30)) < F.col("rate") * (1 << 30)
    sample = found.select("doc_id", "lang", "text").join(F.broadcast(rates), "lang").where(draw).select("k", "text")  # rates: a row per language
    many = len(languages)

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        table = np.zeros((many, 1 << BITS), np.int64)
        for batch in common.small_slices(batches, "text"):
            owner = np.asarray(batch.column(0))
            points, starts = line_up(batch.column(1).to_pylist())
            for order in ORDERS:
                at = buckets(points, order)
                ok = inside(starts, order, len(at))
                lang = np.repeat(owner, np.diff(starts))[: len(at)]
                table += np.bincount((lang[ok].astype(np.int64) << BITS) | at[ok], minlength=many << BITS).reshape(many, -1)
        k, b = np.nonzero(table)
        yield pa.RecordBatch.from_arrays([pa.array(k.astype(np.int32)), pa.array(b.astype(np.int32)), pa.array(table[k, b])], ["k", "bucket", "n"])

    sums = common.arrow_stage(sample, count, "k int, bucket int, n long").groupBy("k", "bucket").agg(F.sum("n").alias("n")).toArrow()
    counts = np.zeros((many, 1 << BITS))
    counts[np.asarray(sums["k"]), np.asarray(sums["bucket"])] = np.asarray(sums["n"])
    table = np.log((counts + ALPHA) / (counts.sum(1, keepdims=True) + ALPHA * (1 << BITS))).astype(np.float32)
    prior = np.log(np.array([per[k] for k in languages], float) / sum(per.values()))
    return Model(languages, prior, table)


def predict(docs: DataFrame, model: Model | None, carry: list[str]) -> DataFrame:
    """``carry`` columns of every document with __lang and __score."""
    shared = docs.sparkSession.sparkContext.broadcast(model)  # 1 / MIN_SHARE languages x 2**BITS floats
    schema = T.StructType([docs.schema[c] for c in carry] + list(T.StructType.fromDDL("__lang string, __score double")))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        own = shared.value
        for batch in common.small_slices(batches, "__text"):
            texts = [b.decode("utf-8", "replace") if b else "" for b in common.binary_values(batch, "__text")]
            lang, score = [UNKNOWN] * len(texts), np.zeros(len(texts))
            if own is not None:
                total, grams = own.score(texts)
                # evidence grows with the root of the length: neighbouring n-grams are not independent
                odds = (total - total.max(1, keepdims=True)) / np.sqrt(np.maximum(grams, 1))[:, None]
                share = np.exp(odds)
                share /= share.sum(1, keepdims=True)
                best = total.argmax(1)
                for k, text in enumerate(texts):
                    if has_letter(text):
                        lang[k], score[k] = own.languages[best[k]], share[k, best[k]]
            yield pa.RecordBatch.from_arrays([*batch.columns[: len(carry)], pa.array(lang), pa.array(score)], [*carry, "__lang", "__score"])

    return common.arrow_stage(docs.select(*carry, F.col("text").alias("__text")), run, schema)


def op10_language_id(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = common.documents(spark, sf_dir)
    got = predict(docs, train(docs), ["doc_id"])
    return got.select("doc_id", (common.crc32_of_id() % 4 == 2).alias("held_out"), F.col("__lang").alias("lang_pred"), F.col("__score").alias("score"))


@common.keeps_columns
def known_language(docs: DataFrame) -> DataFrame:
    """The documents with a recognised language, or just with a letter if there is nothing to learn from; with their columns."""
    model = train(docs)
    if model is None:
        return lettered(docs)
    return predict(docs, model, docs.columns).where(F.col("__lang") != UNKNOWN)


def lettered(docs: DataFrame) -> DataFrame:
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in common.small_slices(batches, "text"):
            texts = common.binary_values(batch, "text")
            yield batch.filter(pa.array([has_letter(b.decode("utf-8", "replace") if b else "") for b in texts], pa.bool_()))

    return common.arrow_stage(docs, run, docs.schema)
