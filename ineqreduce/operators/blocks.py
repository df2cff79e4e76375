"""Rows against rows under several comparisons at once, block by block.

Neither side is held whole anywhere.  Both are cut into blocks of about equal numbers of rows,
ranges of the first column and within them of the others.  The least and greatest values of a
block's columns, a row per block, tell which blocks can have partners at all; only those pairs
meet, each in a group of its own.  Before that a few rows of the one side, the same number
whatever its size, settle most rows of the other.

Values are compared as whole numbers in their order: integers, dates and times as they are,
floating numbers by their bits with NaN as the greatest, strings and decimals by their rank
within the two blocks.  So neighbouring large integers stay apart, and no time zone takes part.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..plans.query import QueryError
from ..sources.workspace import Scratch, ship
from .sweep import no_nulls

On = list[tuple[str, str, str]]

#: Rows of a block where partners are only looked for, and where they are joined.
BLOCK_ROWS, JOIN_BLOCK_ROWS = 20_000, 2_000
#: Rows of a block where the nearest rows above are looked for.
COVER_BLOCK_ROWS = 2_000
#: Rows that every task may hold of the other side.
HELD_ROWS = 100_000
#: Rows of the other side that settle what they can beforehand.
FIRST_ROWS = 2_000

_MOST = np.iinfo(np.int64).max


def codes(*columns: pa.Array | pa.ChunkedArray) -> list[np.ndarray]:
    """Whole numbers in the order of the values, by one measure for all given columns of a type."""
    kind = columns[0].type
    if pa.types.is_floating(kind):
        out = []
        for c in columns:
            x = np.asarray(c.cast(pa.float64())) + 0.0  # one zero
            bits = x.view(np.int64)
            out.append(np.where(np.isnan(x), _MOST, np.where(bits < 0, bits ^ _MOST, bits)))
        return out
    if pa.types.is_integer(kind) or pa.types.is_boolean(kind):
        return [np.asarray(c.cast(pa.int64())) for c in columns]
    if pa.types.is_date32(kind):
        return [np.asarray(c.cast(pa.int32()).cast(pa.int64())) for c in columns]
    if pa.types.is_timestamp(kind) or pa.types.is_duration(kind):
        return [np.asarray(c.cast(pa.int64())) for c in columns]
    if not (pa.types.is_decimal(kind) or pa.types.is_string(kind) or pa.types.is_large_string(kind) or pa.types.is_binary(kind)):
        raise QueryError(f"values of type {kind} are not compared by several inequalities")
    chunks = [k for c in columns for k in (c.chunks if isinstance(c, pa.ChunkedArray) else [c])]
    coded = pc.dictionary_encode(pa.concat_arrays(chunks))
    rank = np.empty(len(coded.dictionary), np.int64)
    rank[np.asarray(pc.sort_indices(coded.dictionary))] = np.arange(len(coded.dictionary))
    every = rank[np.asarray(coded.indices)]
    return np.split(every, np.cumsum([len(c) for c in columns])[:-1])


def dominated(mine: np.ndarray, others: np.ndarray, strict: np.ndarray, differ: bool | None = None) -> np.ndarray:
    """Which rows of ``mine`` have one of ``others`` that is smaller, or not larger, in every column.

    ``differ``: it must not be equal throughout, which is taken for granted where no column is strict.
    """
    differ = not strict.any() if differ is None else differ
    out = np.zeros(len(mine), bool)
    others = others[np.argsort(others[:, 0], kind="stable")]
    order = np.argsort(mine[:, 0], kind="stable")
    for lo in range(0, len(mine), 512):
        todo = order[lo : lo + 512]
        reach = int(np.searchsorted(others[:, 0], mine[todo[-1], 0], "right"))
        for at in range(0, reach, 2048):
            hit = _pairs(mine[todo], others[at : min(at + 2048, reach)], strict, differ).any(1)
            out[todo[hit]] = True
            todo = todo[~hit]
            if not len(todo):
                break
    return out


def _pairs(mine: np.ndarray, others: np.ndarray, strict: np.ndarray, differ: bool = False) -> np.ndarray:
    good = np.ones((len(mine), len(others)), bool)
    unequal = np.zeros_like(good) if differ else None
    for k in range(mine.shape[1]):
        a, b = mine[:, k][:, None], others[:, k][None, :]
        good &= (b < a) if strict[k] else (b <= a)
        if differ:
            unequal |= a != b
    return good & unequal if differ else good


def pareto(points: np.ndarray, strict: np.ndarray) -> np.ndarray:
    """Places of the rows that no other row beats; without a strict column equal rows all stay."""
    order = np.lexsort(points.T[::-1])
    kept, places = points[:0], [np.zeros(0, np.int64)]
    for at in range(0, len(order), 1024):
        block = order[at : at + 1024]
        mine = points[block]
        left = ~dominated(mine, kept, strict)
        left[left] = ~dominated(mine[left], mine[left], strict)
        kept = np.concatenate([kept, mine[left]])
        places.append(block[left])
    return np.concatenate(places)


def _sides(left: list, right: list, ops: list[str]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Points in which a partner of a left row is a right row that is smaller (or not larger) in every column."""
    mine, others, strict = [], [], []
    for a, b, op in zip(left, right, ops, strict=True):
        x, y = codes(a, b)
        for turned in (False, True) if op == "=" else (op[0] == "<",):
            mine.append(~x if turned else x)
            others.append(~y if turned else y)
            strict.append(op in ("<", ">"))
    return np.stack(mine, axis=1), np.stack(others, axis=1), np.array(strict)


def _common(left: DataFrame, right: DataFrame, on: On) -> list[T.DataType]:
    """For each comparison the type in which both sides are compared."""
    out = []
    for a, _, b in on:
        x, y = left.schema[a].dataType, right.schema[b].dataType
        if x != y and isinstance(x, T.NumericType) and isinstance(y, T.NumericType):
            floating = isinstance(x, (T.FloatType, T.DoubleType)) or isinstance(y, (T.FloatType, T.DoubleType))
            x = T.DoubleType() if floating else T.LongType() if not (isinstance(x, T.DecimalType) or isinstance(y, T.DecimalType)) else T.DecimalType(38, 10)
        elif x != y:
            x = T.TimestampType()
        out.append(x)
    return out


def _blocks(rows: DataFrame, columns: list[str], block_rows: int, scratch: Scratch, name: str) -> DataFrame:
    """Written rows with the number of their block: ranges of the first column, cut by ranges of the others."""
    many = max(1, -(-rows.count() // block_rows))
    if many == 1:
        return scratch.keep(rows.withColumn("__block", F.lit(0)), name)
    slices = rows.repartitionByRange(max(2, round(many**0.5)), columns[0]).withColumn("__slice", F.spark_partition_id())
    others = columns[1:] or columns
    ranged = slices.repartitionByRange(many, "__slice", *others, columns[0]).withColumn("__block", F.spark_partition_id()).drop("__slice")
    return scratch.keep(ranged, name)


def _meeting(left: DataFrame, right: DataFrame, ops: list[str], scratch: Scratch, name: str) -> DataFrame:
    """i, j: blocks of the left and the right side that can hold partners, from a row per block."""
    ends = lambda df, side: df.groupBy(F.col("__block").alias(side)).agg(*[f(f"__{side}{k}").alias(f"{n}_{side}{k}") for k in range(len(ops)) for n, f in (("least", F.min), ("most", F.max))])
    test = F.lit(True)
    for k, op in enumerate(ops):
        if op != ">" and op != ">=":  # some left value lies below some right one
            test = test & ((F.col(f"least_l{k}") < F.col(f"most_r{k}")) if op == "<" else (F.col(f"least_l{k}") <= F.col(f"most_r{k}")))
        if op != "<" and op != "<=":
            test = test & ((F.col(f"most_l{k}") > F.col(f"least_r{k}")) if op == ">" else (F.col(f"most_l{k}") >= F.col(f"least_r{k}")))
    met = ends(left, "l").join(ends(right, "r"), test).select(F.col("l").alias("__i"), F.col("r").alias("__j"))
    return scratch.keep(met, f"{name}-meeting")


def _cogrouped(left: DataFrame, right: DataFrame, meeting: DataFrame):
    a = left.join(meeting, left["__block"] == meeting["__i"]).drop("__block")
    same = meeting.select(F.col("__i").alias("__p"), F.col("__j").alias("__q"))
    b = right.join(same, right["__block"] == same["__q"]).drop("__block")
    return a.groupBy("__i", "__j").cogroup(b.groupBy("__p", "__q"))


def with_partner(left: DataFrame, right: DataFrame, on: On, scratch: Scratch, name: str, differ: bool = False) -> DataFrame:
    """Distinct compared rows of ``left`` (its columns in ``on``) that have a partner in ``right``; ``differ``: an unequal one."""
    ops, kinds = [op for _, op, _ in on], _common(left, right, on)
    mine, theirs = [f"__l{k}" for k in range(len(on))], [f"__r{k}" for k in range(len(on))]
    rows = left.select(*[F.col(a).cast(t).alias(n) for (a, *_), t, n in zip(on, kinds, mine, strict=True)]).distinct()
    rows = scratch.keep(no_nulls(rows), f"{name}-asking")
    others = right.select(*[F.col(b).cast(t).alias(n) for (*_, b), t, n in zip(on, kinds, theirs, strict=True)]).distinct()
    others = scratch.keep(no_nulls(others), f"{name}-asked")
    ship(left.sparkSession)
    back = [F.col(n).alias(a) for a, n in dict(zip((a for a, *_ in on), mine, strict=True)).items()]

    def settled(rows: DataFrame, some: pa.Table, has: bool) -> DataFrame:
        shared = rows.sparkSession.sparkContext.broadcast(some)  # HELD_ROWS at most

        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            held = shared.value
            for batch in batches:
                if batch.num_rows:
                    a, b, strict = _sides([batch.column(n) for n in mine], [held.column(n) for n in theirs], ops)
                    yield batch.filter(pa.array(dominated(a, b, strict, differ) == has))

        return rows.mapInArrow(run, rows.schema)

    if others.count() <= HELD_ROWS:
        return settled(rows, others.toArrow(), True).select(*back)
    first = others.orderBy(F.xxhash64(*theirs), *theirs).limit(FIRST_ROWS).toArrow()
    open_rows = scratch.keep(settled(rows, first, False), f"{name}-open")
    a = _blocks(open_rows, mine, BLOCK_ROWS, scratch, f"{name}-left")
    b = _blocks(others, theirs, BLOCK_ROWS, scratch, f"{name}-right")

    def pair(own: pa.Table, other: pa.Table) -> pa.Table:
        x, y, strict = _sides([own.column(n) for n in mine], [other.column(n) for n in theirs], ops)
        return own.select(mine).filter(pa.array(dominated(x, y, strict, differ))) if len(own) and len(other) else own.select(mine).slice(0, 0)

    met = _cogrouped(a, b, _meeting(a, b, ops, scratch, name)).applyInArrow(pair, open_rows.schema).distinct()
    return settled(rows, first, True).unionByName(met).select(*back)


def joined(left: DataFrame, right: DataFrame, on: On, scratch: Scratch, name: str) -> DataFrame:
    """Inner join of two frames without a common column name on comparisons, where neither side may be broadcast."""
    ops, kinds = [op for _, op, _ in on], _common(left, right, on)
    mine, theirs = [f"__l{k}" for k in range(len(on))], [f"__r{k}" for k in range(len(on))]
    a = left.select("*", *[F.col(x).cast(t).alias(n) for (x, *_), t, n in zip(on, kinds, mine, strict=True)])
    b = right.select("*", *[F.col(y).cast(t).alias(n) for (*_, y), t, n in zip(on, kinds, theirs, strict=True)])
    a, b = no_nulls(a, mine), no_nulls(b, theirs)
    a = _blocks(scratch.keep(a, f"{name}-l"), [*mine, *left.columns], JOIN_BLOCK_ROWS, scratch, f"{name}-left")
    b = _blocks(scratch.keep(b, f"{name}-r"), [*theirs, *right.columns], JOIN_BLOCK_ROWS, scratch, f"{name}-right")
    ship(left.sparkSession)
    lefts, rights = left.columns, right.columns

    def pair(own: pa.Table, other: pa.Table) -> pa.Table:
        found = [np.zeros((2, 0), np.int64)]
        if len(own) and len(other):
            x, y, strict = _sides([own.column(n) for n in mine], [other.column(n) for n in theirs], ops)
            for lo in range(0, len(x), 512):
                some = np.stack(np.nonzero(_pairs(x[lo : lo + 512], y, strict)))
                found.append(some + np.array([[lo], [0]]))
        i, j = np.concatenate(found, axis=1)
        return pa.table([*own.select(lefts).take(pa.array(i)).columns, *other.select(rights).take(pa.array(j)).columns], names=[*lefts, *rights])

    schema = T.StructType(left.schema.fields + right.schema.fields)
    return _cogrouped(a, b, _meeting(a, b, ops, scratch, name)).applyInArrow(pair, schema)


def _nearest(own: np.ndarray, all_rows: np.ndarray, group: np.ndarray, all_group: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Places (i, j): row j of ``all_rows`` is unlike row i of ``own``, not smaller in any column, of its group, and nothing lies between."""
    order = np.lexsort(all_rows.T[::-1])
    there, there_group, found = all_rows[order], all_group[order], [np.zeros((2, 0), np.int64)]
    flat = there.shape[1] <= 2
    if flat:  # in this order a row has nothing below it among those seen before unless one of them is as small in the second column
        height = np.unique(there[:, 1], return_inverse=True)[1].astype(np.int32) if there.shape[1] == 2 else np.zeros(len(there), np.int32)
        top = np.int32(len(there))
    for lo in range(0, len(own), 256):
        mine = own[lo : lo + 256]
        above = (group[lo : lo + 256][:, None] == there_group[None, :]) & _pairs(-mine, -there, np.zeros(own.shape[1], bool), True)
        if flat:
            held = np.where(above, height[None, :], top)
            least = np.minimum.accumulate(held, axis=1)
            above[:, 1:] &= held[:, 1:] < least[:, :-1]
        else:
            for k in range(len(mine)):
                places = np.flatnonzero(above[k])
                above[k] = False
                above[k, places[pareto(there[places], np.zeros(own.shape[1], bool))]] = True
        i, j = np.nonzero(above)
        found.append(np.stack([i + lo, order[j]]))
    i, j = np.concatenate(found, axis=1)
    return i, j


def covers(rows: DataFrame, eq: list[str], ineqs: list[tuple[str, bool]], scratch: Scratch, name: str) -> tuple[DataFrame, bool]:
    """(lower columns ``__l<k>``, upper columns ``__r<k>``) of distinct rows, and whether nothing lies between in any of them.

    ``ineqs`` names a column and whether the lower row has the smaller value.  Blocks are compared in pairs; a pair is left out
    where a third block lies wholly between.  With one block the result is final, otherwise what other blocks hold is still to be tested.
    """
    names, n = [*eq, *[a for a, _ in ineqs]], len(eq)
    mine, theirs = [f"__l{k}" for k in range(len(names))], [f"__r{k}" for k in range(len(names))]
    cut = _blocks(scratch.keep(rows.select(*names), f"{name}-rows"), names, COVER_BLOCK_ROWS, scratch, f"{name}-blocks")
    a = cut.select(*[F.col(c).alias(x) for c, x in zip(names, mine, strict=True)], "__block")
    b = cut.select(*[F.col(c).alias(x) for c, x in zip(names, theirs, strict=True)], "__block")
    ops = ["="] * n + ["<=" if small else ">=" for _, small in ineqs]
    met = _meeting(a, b, ops, scratch, name)
    single = met.count() <= 1
    if not single:
        ends = scratch.keep(cut.groupBy("__block").agg(*[f(c).alias(f"{side}{k}") for k, c in enumerate(names) for side, f in (("least", F.min), ("most", F.max))]), f"{name}-ends")
        i, k, j = (ends.select(*[F.col(c).alias(f"{side}_{c}") for c in ends.columns]) for side in "ikj")
        test = (F.col("k___block") != F.col("i___block")) & (F.col("k___block") != F.col("j___block"))
        for at, op in enumerate(ops):
            low, high = (("most", "least") if op == "<=" else ("least", "most")) if op != "=" else (None, None)
            for x, y in (("i", "k"), ("k", "j")):
                if op == "=":  # one value in all three
                    test = test & (F.col(f"{x}_least{at}") == F.col(f"{y}_most{at}")) & (F.col(f"{x}_most{at}") == F.col(f"{y}_least{at}"))
                else:
                    left, right = F.col(f"{x}_{low}{at}"), F.col(f"{y}_{high}{at}")
                    test = test & ((left <= right) if op == "<=" else (left >= right))
        wide = met.join(i, F.col("__i") == F.col("i___block")).join(j, F.col("__j") == F.col("j___block"))
        met = scratch.keep(wide.join(k, test, "left_anti").select("__i", "__j"), f"{name}-near")
    ship(rows.sparkSession)

    def pair(own: pa.Table, other: pa.Table) -> pa.Table:
        i = j = np.zeros(0, np.int64)
        if len(own) and len(other):
            coded = [np.concatenate(codes(own.column(x), other.column(y))) for x, y in zip(mine, theirs, strict=True)]
            points = np.stack([np.unique(c if small else ~c, return_inverse=True)[1] for c, (_, small) in zip(coded[n:], ineqs, strict=True)], axis=1)
            group = np.zeros(len(points), np.int64)
            for c in coded[:n]:
                value = np.unique(c, return_inverse=True)[1]
                group = np.unique(group * (int(value.max()) + 1) + value, return_inverse=True)[1]
            cut = len(own) if own.column("__i")[0] == own.column("__j")[0] else 0  # a block that meets itself is there twice
            i, j = _nearest(points[: len(own)], points[cut:], group[: len(own)], group[cut:])
            j = j + cut - len(own)
            i, j = i[j >= 0], j[j >= 0]
        return pa.table([*own.select(mine).take(pa.array(i)).columns, *other.select(theirs).take(pa.array(j)).columns], names=[*mine, *theirs])

    schema = T.StructType(a.select(*mine).schema.fields + b.select(*theirs).schema.fields)
    return _cogrouped(a, b, met).applyInArrow(pair, schema), single
