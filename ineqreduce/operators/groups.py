"""The best value under one or two inequalities within equality groups, in one pass over both sides.

Rows that ask and rows that give are dealt out by their equality values and sorted by them, so a task
meets group after group; some groups at a time are swept in memory, by whole numbers in the order of the
values as in :mod:`blocks`.  No pair is formed, and rows that ask keep their other columns, so nothing is
joined back.  A group too large to be held is handed on as it is, for sweeps over written tables.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..sources.workspace import Scratch, ship
from .blocks import _common, codes
from .sweep import no_nulls

On = list[tuple[str, str, str]]

#: Rows of whole groups that a task sweeps at a time.
CHUNK_ROWS = 200_000
#: Rows of one group, of both sides together, up to which it is held.
GROUP_ROWS = 500_000

_KEYS = (T.IntegralType, T.DateType, T.TimestampType, T.TimestampNTZType)
_VALUES = (*_KEYS, T.FloatType, T.DoubleType, T.DecimalType)
#: Marks of a row: gives, asks, has got its value.
_GIVES, _ASKS, _DONE = 0, 1, 2


def sweepable(target: DataFrame, source: DataFrame, on: On, value: str) -> bool:
    """Whether these comparisons have equalities, one or two inequalities, and types that are swept here.

    Floating keys are not: a shuffle tells the two zeros apart, an equality does not.
    """
    unequal = [c for c in on if c[1] != "="]
    if len(unequal) == len(on) or not 1 <= len(unequal) <= 2:
        return False
    text = lambda t: t == T.StringType()
    plain = lambda t: isinstance(t, T.NumericType) and not isinstance(t, T.DecimalType)
    for a, _, b in on:
        x, y = target.schema[a].dataType, source.schema[b].dataType
        if x != y and not (plain(x) and plain(y)):
            return False
    kinds = list(zip(on, _common(target, source, on), strict=True))
    value_kind = source.schema[value].dataType
    return all(isinstance(k, _KEYS if op == "=" else _VALUES) or text(k) for (_, op, _), k in kinds) and (isinstance(value_kind, _VALUES) or text(value_kind))


def best_places(group: np.ndarray, ask: np.ndarray, sides: list[tuple[np.ndarray, bool]], worth: np.ndarray) -> np.ndarray:
    """For each row that asks the place of the best row of its group that comes before it on all sides, else -1.

    ``group`` rises.  A side is (code, whether equal codes count); ``worth`` is one code per row that gives, in their order.
    """
    n = len(group)
    gives = np.flatnonzero(~ask)
    by_worth = gives[np.argsort(worth, kind="stable")]
    rank = np.zeros(n, np.int64)  # 0: gives nothing
    rank[by_worth] = np.arange(1, len(by_worth) + 1)
    order = [np.lexsort((ask if equal else ~ask, code, group if k == 0 else -group)) for k, (code, equal) in enumerate(sides)]
    rank, asked = rank[order[0]], ask[order[0]]
    best = np.zeros(n, np.int64)
    if len(sides) == 1:
        behind = group[order[0]] * (n + 1)  # running extremes that start anew with each group
        best = np.maximum.accumulate(rank + behind) - behind
    else:
        # groups fall along the second side: what comes before on both is of the same group.  Blocks of the first side are
        # halved down to single rows, each in the order of the second: a left half gives to the right one.
        place = np.empty(n, np.int64)
        place[order[0]] = np.arange(n)
        rows, at = place[order[1]], np.arange(n)
        for level in range((n - 1).bit_length(), 0, -1):
            block, half = rows >> level, 1 << (level - 1)
            left = (rows & half) == 0
            behind = block * (n + 1)
            seen = np.maximum.accumulate(np.where(left, rank[rows], 0) + behind) - behind
            hit = ~left & asked[rows]
            best[rows[hit]] = np.maximum(best[rows[hit]], seen[hit])
            start = block << level
            lefts = np.cumsum(left) - left - block * half  # of this block, before this row
            to = np.where(left, start + lefts, at - lefts + np.minimum(half, n - start))
            halved = np.empty_like(rows)
            halved[to] = rows
            rows = halved
    out = np.full(n, -1, np.int64)
    found = np.flatnonzero(asked & (best > 0))
    out[order[0][found]] = by_worth[best[found] - 1]
    return out


def _starts(table: pa.Table, keys: list[str]) -> np.ndarray:
    """Places where another group begins, the first row's included."""
    new = np.zeros(len(table), bool)
    new[0] = True
    for k in keys:
        code = codes(table.column(k))[0]
        new[1:] |= code[1:] != code[:-1]
    return np.flatnonzero(new)


def _swept(table: pa.Table, group: np.ndarray, sides: list[str], ops: list[str], direction: int) -> pa.Table:
    ask = np.asarray(table.column("__mark")) == _ASKS
    if ask.all() or not ask.any():
        return table.slice(0, 0)
    along = []
    for name, op in zip(sides, ops, strict=True):
        code = codes(table.column(name))[0]
        along.append((code if op[0] == ">" else ~code, "=" in op))
    worth = codes(table.column("__got").filter(pa.array(~ask)))[0]
    places = best_places(group, ask, along, worth if direction > 0 else ~worth)
    met = np.flatnonzero(places >= 0)
    out = table.take(pa.array(met))
    new = {"__got": table.column("__got").take(pa.array(places[met])), "__mark": pa.array(np.full(len(met), _DONE), pa.int32())}
    return pa.table([new.get(n, out.column(n)) for n in out.schema.names], schema=table.schema)  # fields as they came


def _runner(keys: list[str], sides: list[str], ops: list[str], direction: int, chunk_rows: int, group_rows: int):
    def whole(table: pa.Table, starts: np.ndarray, opened: tuple | None) -> Iterator[pa.Table]:
        """Groups that end within the table; ``opened`` is one whose first rows have been handed on."""
        sizes = np.diff(np.append(starts, len(table)))
        large = sizes > group_rows
        large[0] |= opened is not None and opened == key(table, 0)
        group = np.repeat(np.arange(len(sizes)), sizes)
        if large.any():
            apart = large[group]
            yield table.filter(pa.array(apart))
            table, group = table.filter(pa.array(~apart)), group[~apart]
        if len(table):
            yield _swept(table, group, sides, ops, direction)

    def key(table: pa.Table, at: int) -> tuple:
        return tuple(table.column(k)[at].as_py() for k in keys)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held, rows, due, opened = [], 0, chunk_rows, None
        for batch in batches:
            held.append(batch)
            rows += batch.num_rows
            if rows < due:
                continue
            table = pa.Table.from_batches(held).combine_chunks()
            starts = _starts(table, keys)
            cut = int(starts[-1])  # the last group may go on
            if cut:
                for done in whole(table.slice(0, cut), starts[:-1], opened):
                    yield from done.to_batches(max_chunksize=20_000)
            rest = table.slice(cut)
            if len(rest) > group_rows or opened == key(rest, 0):
                opened = key(rest, 0)
                yield from rest.to_batches(max_chunksize=20_000)
                rest = rest.slice(0, 0)
            held, rows = rest.to_batches(), len(rest)
            due = rows + chunk_rows
        if rows:
            table = pa.Table.from_batches(held).combine_chunks()
            for done in whole(table, _starts(table, keys), opened):
                yield from done.to_batches(max_chunksize=20_000)

    return run


def carry_best(target: DataFrame, source: DataFrame, on: On, value: str, direction: int, kept: list[str], scratch: Scratch, name: str) -> tuple[DataFrame, tuple[DataFrame, DataFrame] | None]:
    """Columns ``kept`` of target rows with a partner, and ``__got``: the best ``value`` of their partners (least for -1, greatest for +1).

    Beside it the rows of both sides that lie in groups too large to be held, if there are any.
    """
    on = [c for c in on if c[1] == "="] + [c for c in on if c[1] != "="]
    ops = [op for _, op, _ in on if op != "="]
    names = [f"__c{k}" for k in range(len(on))]
    keys, sides = names[: len(on) - len(ops)], names[len(on) - len(ops) :]
    kinds = _common(target, source, on)
    # a target column that is compared as it is need not go twice
    own = {a: n for (a, *_), n, k in zip(on, names, kinds, strict=True) if target.schema[a].dataType == k}
    beside = {c: f"__p{k}" for k, c in enumerate(dict.fromkeys([*kept, *[a for a, *_ in on]])) if c not in own}
    given = {b: n for (*_, b), n, k in zip(on, names, kinds, strict=True) if source.schema[b].dataType == k}
    loose = {b: f"__s{k}" for k, (*_, b) in enumerate(on) if b not in given}
    empty = lambda df, cols: [F.lit(None).cast(df.schema[c].dataType).alias(n) for c, n in cols.items()]
    plain = lambda cols: [F.col(c).alias(n) for c, n in cols.items()]

    def compared(df: DataFrame, columns: list[str]) -> list[Column]:
        return [F.col(c).cast(k).alias(n) for c, k, n in zip(columns, kinds, names, strict=True)]

    asks = no_nulls(target, list(dict.fromkeys(a for a, *_ in on)))
    asks = asks.select(*compared(target, [a for a, *_ in on]), *plain(beside), *empty(source, loose), *empty(source, {value: "__got"}), F.lit(_ASKS).alias("__mark"))
    gives = no_nulls(source, list(dict.fromkeys([*[b for *_, b in on], value])))
    gives = gives.select(*compared(source, [b for *_, b in on]), *empty(target, beside), *plain(loose), F.col(value).alias("__got"), F.lit(_GIVES).alias("__mark"))
    both = asks.unionByName(gives)
    ship(both.sparkSession)
    dealt = both.repartition(*keys).sortWithinPartitions(*keys)
    swept = scratch.keep(dealt.mapInArrow(_runner(keys, sides, ops, direction, CHUNK_ROWS, GROUP_ROWS), both.schema), f"{name}-groups")
    found = swept.where(F.col("__mark") == _DONE).select(*[F.col((own | beside)[c]).alias(c) for c in kept], "__got")
    if swept.where(F.col("__mark") != _DONE).isEmpty():
        return found, None
    left = swept.where(F.col("__mark") == _ASKS).select(*[F.col(n).alias(c) for c, n in (own | beside).items()])
    right = swept.where(F.col("__mark") == _GIVES).select(*[F.col(n).alias(c) for c, n in (given | loose | {value: "__got"}).items()])
    return found, (left, right)
