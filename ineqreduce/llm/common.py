"""Shared plumbing: Arrow batch helpers, byte-level words, the documents table."""

from __future__ import annotations

from collections.abc import Callable, Iterator
from functools import wraps

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..sources.workspace import Scratch, local_frame, ship

__all__ = ["LOWER", "Scratch", "arrow_stage", "binary_values", "crc32_of_id", "documents", "keeps_columns", "local_frame", "ship", "small_slices"]

#: A-Z to a-z on UTF-8 bytes; every other byte stays.
LOWER = bytes(b + 32 if 65 <= b <= 90 else b for b in range(256))


def binary_values(batch: pa.RecordBatch, name: str) -> list[bytes | None]:
    """A string column as UTF-8 bytes, without decoding."""
    column = batch.column(batch.schema.get_field_index(name))
    return column.cast(pa.large_binary() if pa.types.is_large_string(column.type) else pa.binary()).to_pylist()


def small_slices(batches: Iterator[pa.RecordBatch], column: str, limit: int = 2 << 20) -> Iterator[pa.RecordBatch]:
    """Batches joined and cut so that the texts of each hold about ``limit`` bytes (or one long text)."""
    held: list[pa.RecordBatch] = []
    room = limit
    for batch in batches:
        if not batch.num_rows:
            continue
        values = batch.column(batch.schema.get_field_index(column))
        sizes = values.cast(pa.large_binary() if pa.types.is_large_string(values.type) else pa.binary())
        ends = np.cumsum(np.asarray(pc.binary_length(sizes).fill_null(0)), dtype=np.int64)
        at = base = 0
        while at < batch.num_rows:
            stop = int(np.searchsorted(ends, base + room, side="right"))
            if stop == at and not held:
                stop += 1  # one text of any length
            if stop > at:
                held.append(batch.slice(at, stop - at))
                room -= int(ends[stop - 1]) - base
                at, base = stop, int(ends[stop - 1])
            if at < batch.num_rows:
                yield _joined(held)
                held, room = [], limit
    if held:
        yield _joined(held)


def _joined(parts: list[pa.RecordBatch]) -> pa.RecordBatch:
    return parts[0] if len(parts) == 1 else pa.concat_batches(parts)


def arrow_stage(df: DataFrame, fn: Callable, schema: str) -> DataFrame:
    """``mapInArrow`` over a projected frame; ``fn`` maps an iterator of batches."""
    ship(df.sparkSession)
    return df.mapInArrow(fn, schema)


def keeps_columns(stage: Callable[..., DataFrame]) -> Callable[..., DataFrame]:
    """A stage over documents that gives its input columns back, whatever they are called.

    Within the stage only the columns that operators read have names of their own; the others are numbered, so that
    none of them is taken for one of the stage's.
    """

    @wraps(stage)
    def run(docs: DataFrame, *args, **options) -> DataFrame:
        names = docs.columns
        inner = [n if n in ("doc_id", "text", "lang", "n_chars") else f"other{k}" for k, n in enumerate(names)]
        out = stage(docs.toDF(*inner), *args, **options)
        return out.select(*[F.col(i).alias(n) for i, n in zip(inner, names, strict=True)])

    return run


def crc32_of_id(id_column: str = "doc_id") -> Column:
    """crc32 of the id's decimal text; null ids hash as the empty text."""
    return F.crc32(F.coalesce(F.col(id_column).cast("string"), F.lit("")).cast("binary"))


def documents(spark: SparkSession, sf_dir: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/documents.parquet")
