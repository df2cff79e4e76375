"""Token-id files coded with a static range asymmetric numeral system.

One frequency table, counted over all documents, is shared by all blocks.  A block holds
whole documents (about ``BLOCK_SYMBOLS`` ids, or one longer document) and decodes by
itself: its ids are dealt over interleaved lanes whose states advance together as numpy
vectors.  Every ``CHECKPOINT_STEPS`` steps the lane states and the place in the word
stream are stored, so that a part of a block can be decoded from the nearest checkpoint;
a checksum guards each payload.

Layout of a dataset: ``table`` (symbol, freq) and ``blocks``, one Parquet row per block
with its place in the order (part, first), its index of documents and its payload.  Files
ascend by doc_id (null ids first, equal ids by a hash of the text), so ``start`` is a
running sum within a part plus the sum of the parts before it.

Defined cases: null text is empty and holds the end id alone; repeated rows are kept as
documents of their own; an empty table gives an empty dataset; other columns are ignored.
"""

from __future__ import annotations

import struct
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import common, tokens

END_ID = 2
SCALE = 20
LANES = 2048
BLOCK_SYMBOLS = 1 << 20
CHECKPOINT_STEPS = 128

_LOW = np.uint64(1 << 31)
_HEAD = struct.Struct("<4sIQQIII")
_MAGIC = b"IRA1"
_S, _32, _MASK = np.uint64(SCALE), np.uint64(32), np.uint64((1 << SCALE) - 1)
_TOP = np.uint64(63 - SCALE)


class Table:
    """Quantised frequencies of the symbols seen; they sum to 2**SCALE."""

    def __init__(self, freq: np.ndarray):
        self.freq = freq.astype(np.uint64)
        self.cum = np.concatenate([[0], np.cumsum(freq)[:-1]]).astype(np.uint64)
        self.symbol = np.repeat(np.arange(len(freq), dtype=np.uint32), freq)
        self.common = int(np.argmax(freq))

    @classmethod
    def of_counts(cls, counts: dict[int, int]) -> Table:
        seen, total, whole = len(counts), sum(counts.values()), 1 << SCALE
        if seen > whole:
            raise ValueError(f"{seen} symbols do not fit a table of {whole}")
        freq = np.zeros(max(counts, default=0) + 1, np.int64)
        for symbol, n in counts.items():
            freq[symbol] = 1 + n * (whole - seen) // total
        freq[int(np.argmax(freq))] += whole - int(freq.sum())
        return cls(freq)


def encode_block(symbols: np.ndarray, table: Table) -> bytes:
    n = len(symbols)
    lanes = max(1, min(LANES, -(-n // 256)))
    steps = -(-n // lanes)
    grid = np.full(steps * lanes, table.common, np.int64)
    grid[:n] = symbols
    grid = grid.reshape(steps, lanes)
    x, words, marks, count = np.full(lanes, _LOW), [], [], 0
    for t in range(steps - 1, -1, -1):
        f, c = table.freq[grid[t]], table.cum[grid[t]]
        over = x >= (f << _TOP)
        out = x[over].astype(np.uint32)  # the low half
        words.append(out)
        count += len(out)
        x = np.where(over, x >> _32, x)
        q = x // f
        x = (q << _S) + (x - q * f) + c
        if t and t % CHECKPOINT_STEPS == 0:
            marks.append((count, x))
    stream = np.concatenate(words[::-1]) if words else np.zeros(0, np.uint32)
    body = [x.astype("<u8").tobytes()]
    for at, states in marks[::-1]:
        body += [struct.pack("<Q", count - at), states.astype("<u8").tobytes()]
    body.append(stream.astype("<u4").tobytes())
    payload = b"".join(body)
    return _HEAD.pack(_MAGIC, lanes, n, len(stream), CHECKPOINT_STEPS, len(marks), zlib.crc32(payload)) + payload


def decode_block(block: bytes, table: Table, first: int = 0, last: int | None = None) -> np.ndarray:
    """Symbols [first, last) of a block; starts at the checkpoint before ``first``."""
    magic, lanes, n, n_words, every, marks, crc = _HEAD.unpack_from(block)
    payload = memoryview(block)[_HEAD.size :]
    if magic != _MAGIC or zlib.crc32(payload) != crc:
        raise ValueError("damaged block")
    last = n if last is None else min(last, n)
    if first >= last:
        return np.zeros(0, np.uint32)
    mark = min(first // lanes // every, marks)
    size = 8 + 8 * lanes
    at = 8 * lanes + (mark - 1) * size if mark else 0
    pos = struct.unpack_from("<Q", payload, at)[0] if mark else 0
    x = np.frombuffer(payload, "<u8", lanes, at + 8 * bool(mark)).astype(np.uint64)
    words = np.frombuffer(payload, "<u4", n_words, 8 * lanes + marks * size).astype(np.uint64)
    begin, stop = mark * every, -(-last // lanes)
    out = np.empty((stop - begin, lanes), np.uint32)
    for t in range(stop - begin):
        slot = x & _MASK
        s = table.symbol[slot]
        out[t] = s
        x = table.freq[s] * (x >> _S) + slot - table.cum[s]
        need = np.flatnonzero(x < _LOW)
        x[need] = (x[need] << _32) | words[pos : pos + len(need)]
        pos += len(need)
    return out.reshape(-1)[first - begin * lanes : last - begin * lanes]


def _ordered_ids(docs: DataFrame, tokenizer: str, dtype: str) -> DataFrame:
    """part, nth, doc_id, local_start, n_tokens, ids: documents in ascending order, encoded once."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        encoder, part = tokens.WordEncoder.get(tokenizer), TaskContext.get().partitionId()
        nth, at = 0, 0
        tail = np.array([END_ID], "<u4")
        for batch in common.small_slices(batches, "text", tokens.BATCH_BYTES):
            ids = [np.concatenate([x, tail]) for x in encoder.encode(batch.column(1))]
            lengths = np.array([len(x) for x in ids], np.int64)
            starts = at + np.cumsum(lengths) - lengths
            yield pa.RecordBatch.from_arrays(
                [pa.array(np.full(len(ids), part, np.int32)), pa.array(np.arange(nth, nth + len(ids))), batch.column(0), pa.array(starts), pa.array(lengths), pa.array([x.astype(dtype).tobytes() for x in ids], pa.binary())],
                ["part", "nth", "doc_id", "local_start", "n_tokens", "ids"],
            )
            nth += len(ids)
            at += int(lengths.sum())

    order = ["doc_id", "__tie"]
    rows = docs.select(F.col("doc_id").cast("long"), "text", F.xxhash64("text").alias("__tie"))
    rows = rows.repartitionByRange(*order).sortWithinPartitions(*order).select("doc_id", "text")
    return common.arrow_stage(rows, run, "part int, nth long, doc_id long, local_start long, n_tokens long, ids binary")


def _counts(ids: DataFrame, dtype: str) -> dict[int, int]:
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total = np.zeros(0, np.int64)
        for batch in batches:
            got = np.bincount(np.frombuffer(b"".join(batch.column(0).to_pylist()), dtype))
            if len(got) > len(total):
                got, total = total, got
            total[: len(got)] += got
        seen = np.flatnonzero(total)
        yield pa.RecordBatch.from_arrays([pa.array(seen), pa.array(total[seen])], ["symbol", "n"])

    got = common.arrow_stage(ids.select("ids"), run, "symbol long, n long").groupBy("symbol").agg(F.sum("n").alias("n"))
    return {r["symbol"]: r["n"] for r in got.collect()}  # as many rows as the vocabulary has ids


def _blocks(ids: DataFrame, table: Table, dtype: str) -> DataFrame:
    shared = docs_broadcast(ids, table)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        own, rows, size = shared.value, [], 0

        def block() -> pa.RecordBatch:
            symbols = np.frombuffer(b"".join(r["ids"] for r in rows), dtype)
            index = [{k: r[k] for k in ("doc_id", "local_start", "n_tokens")} for r in rows]
            kind = pa.list_(pa.struct([("doc_id", pa.int64()), ("local_start", pa.int64()), ("n_tokens", pa.int64())]))
            return pa.RecordBatch.from_arrays(
                [pa.array([rows[0]["part"]], pa.int32()), pa.array([rows[0]["nth"]], pa.int64()), pa.array([index], kind), pa.array([encode_block(symbols, own)], pa.binary())],
                ["part", "first", "docs", "payload"],
            )

        for batch in common.small_slices(batches, "ids"):
            for row in batch.to_pylist():
                if rows and (size + row["n_tokens"] > BLOCK_SYMBOLS or row["part"] != rows[0]["part"]):
                    yield block()
                    rows, size = [], 0
                rows.append(row)
                size += row["n_tokens"]
        if rows:
            yield block()

    return common.arrow_stage(ids, run, "part int, first long, docs array<struct<doc_id:long,local_start:long,n_tokens:long>>, payload binary")


def docs_broadcast(df: DataFrame, table: Table):
    return df.sparkSession.sparkContext.broadcast(table)  # 2**SCALE slots, whatever the corpus


def write_tokens(docs: DataFrame, scratch: common.Scratch, tokenizer: str | None = None, name: str = "tokens") -> None:
    """Encode and code all documents into the dataset ``name`` of the scratch folder."""
    dtype = "<u4"
    path = tokenizer or tokens.default_tokenizer()
    if tokens.WordEncoder.get(path).tokenizer.get_vocab_size() <= 1 << 16:
        dtype = "<u2"
    ids = scratch.keep(_ordered_ids(docs, path, dtype), f"{name}-ids")
    counts = _counts(ids, dtype)
    table = Table.of_counts(counts) if counts else Table(np.array([1 << SCALE]))
    seen = np.flatnonzero(table.freq)
    scratch.keep(common.local_frame(docs.sparkSession, [(int(s), int(table.freq[s])) for s in seen], "symbol long, freq long").coalesce(1), f"{name}/table")
    scratch.keep(_blocks(ids, table, dtype), f"{name}/blocks")
    scratch.drop(f"{name}-ids")


def read_tokens(spark: SparkSession, path: str, with_ids: bool = True) -> DataFrame:
    """doc_id, start, n_tokens, ids_crc32[, ids] from the files alone, in parallel by block."""
    freq = {r["symbol"]: r["freq"] for r in spark.read.parquet(f"{path}/table").collect()}  # vocabulary-sized
    dense = np.zeros(max(freq) + 1, np.int64)
    for symbol, f in freq.items():
        dense[symbol] = f
    blocks = spark.read.parquet(f"{path}/blocks")
    shared = docs_broadcast(blocks, Table(dense))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        own = shared.value
        for batch in common.small_slices(batches, "payload"):
            for row in batch.to_pylist():
                raw = decode_block(row["payload"], own).astype("<u4").tobytes()
                at, rows = 0, []
                for d in row["docs"]:
                    mine = raw[at : at + 4 * d["n_tokens"]]
                    at += len(mine)
                    rows.append((row["part"], d["doc_id"], d["local_start"], d["n_tokens"], zlib.crc32(mine), *([mine] if with_ids else [])))
                types = [pa.int32(), pa.int64(), pa.int64(), pa.int64(), pa.int64(), pa.binary()]
                yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows, strict=True), types, strict=False)], names)

    schema = "part int, doc_id long, local_start long, n_tokens long, ids_crc32 long" + ", ids binary" * with_ids
    names = [f.split()[0] for f in schema.split(", ")]
    per_part = blocks.select("part", F.expr("aggregate(docs, 0L, (n, d) -> n + d.n_tokens)").alias("n")).groupBy("part").agg(F.sum("n").alias("n"))
    before, bases = 0, []
    for r in sorted(per_part.collect(), key=lambda r: r["part"]):  # a row per written part
        bases.append((r["part"], before))
        before += r["n"]
    base = common.local_frame(spark, bases, "part int, base long")
    got = common.arrow_stage(blocks.select("part", "docs", "payload"), run, schema).join(F.broadcast(base), "part")
    return got.select("doc_id", (F.col("base") + F.col("local_start")).alias("start"), "n_tokens", "ids_crc32", *(["ids"] if with_ids else []))


def op8_token_files(spark: SparkSession, sf_dir: str) -> DataFrame:
    scratch = common.Scratch(spark, "token-files")
    write_tokens(common.documents(spark, sf_dir), scratch)
    return read_tokens(spark, f"{scratch.root}/tokens", with_ids=False)
