"""Inequality projection: the minimal projected rows under a projection qualification.

A qualification is a list of (column, operator): ``<`` and ``<=`` prefer small values, ``>``
and ``>=`` large ones, ``=`` makes rows comparable only within a group.  In *tight* mode a
row goes if another is at least as good everywhere; in *literal* mode strict operators
compare strictly, which keeps a few more rows.  Either may stand in for the whole relation
in a semi-join.

Law used for parallel and incremental work: the frontier of a union is the frontier of the
union of the parts' frontiers.
"""

from __future__ import annotations

from collections.abc import Iterable, Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..plans.query import CLOSED, MIRROR, OPERATORS, Clause, QueryError
from ..sources.workspace import Scratch, ship
from .blocks import codes, covers, dominated, pareto, with_partner
from .sweep import best, no_nulls, running_best


__all__ = ["ProjectionQual", "direction_of", "dominance_covers", "dominated", "frontier_agg", "frontier_levels", "inequality_projection", "pareto", "staircase"]


def direction_of(op: str) -> int:
    """-1 where small values matter, +1 where large ones do, 0 for equality."""
    return 0 if op == "=" else -1 if op[0] == "<" else 1


@dataclass(frozen=True)
class ProjectionQual:
    parts: tuple[tuple[str, str], ...]

    def __post_init__(self):
        for _, op in self.parts:
            if op not in OPERATORS:
                raise QueryError(f"operator {op!r} in a projection qualification")

    @classmethod
    def of(cls, clauses: Iterable[Clause], relation: str) -> ProjectionQual:
        """The qualification under which ``relation`` is shipped for these clauses."""
        return cls(tuple((c.attr(relation), c.op_from(relation)) for c in clauses))

    def mirrored(self) -> ProjectionQual:
        return ProjectionQual(tuple((a, MIRROR[op]) for a, op in self.parts))

    @property
    def columns(self) -> list[str]:
        return list(dict.fromkeys(a for a, _ in self.parts))

    def split(self) -> tuple[list[str], list[tuple[str, str]]]:
        """Equality columns, and the remaining (column, operator) with one entry per column.

        A column that is compared both ways has no preferred side and counts as equality.
        """
        ops: dict[str, str] = {}
        for a, op in self.parts:
            if a not in ops:
                ops[a] = op
            elif direction_of(ops[a]) != direction_of(op):
                ops[a] = "="
            elif op in ("<", ">"):
                ops[a] = op
        return [a for a, op in ops.items() if op == "="], [(a, op) for a, op in ops.items() if op != "="]


def _local(df: DataFrame, eq: list[str], ineqs: list[tuple[str, str]], strict: np.ndarray) -> DataFrame:
    """Rows that are minimal within each batch of their task."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            if not batch.num_rows:
                continue
            sides = [(codes(batch.column(a))[0], direction_of(op)) for a, op in ineqs]
            points = np.stack([c if d < 0 else ~c for c, d in sides], axis=1)
            group = np.zeros(batch.num_rows, np.int64)
            for column in eq:
                own = np.unique(codes(batch.column(column))[0], return_inverse=True)[1]
                group = np.unique(group * (int(own.max()) + 1) + own, return_inverse=True)[1]
            order = np.argsort(group, kind="stable")
            edges = np.flatnonzero(np.diff(group[order])) + 1
            keep = [part[pareto(points[part], strict)] for part in np.split(order, edges)]
            yield batch.take(pa.array(np.sort(np.concatenate(keep))))

    ship(df.sparkSession)
    return df.mapInArrow(run, df.schema)


def _many_dimensions(df: DataFrame, eq: list[str], ineqs: list[tuple[str, str]], ops: list[str], scratch: Scratch, name: str) -> DataFrame:
    """Minimal rows of each batch, less those that some row of another batch beats."""
    strict = np.array([op in ("<", ">") for op in ops])
    left = scratch.keep(_local(df, eq, ineqs, strict), f"{name}-local")
    # `o op t` says that o beats t: of t's side the mirrored comparison
    on = [(a, "=", a) for a in eq] + [(a, MIRROR[op], a) for (a, _), op in zip(ineqs, ops, strict=True)]
    worse = with_partner(left, left, on, scratch, f"{name}-beaten", differ=not strict.any())
    worse = scratch.keep(worse, f"{name}-worse")
    return left.join(worse, left.columns, "left_anti").select(*df.columns)


def inequality_projection(df: DataFrame, qual: ProjectionQual | list[tuple[str, str]], scratch: Scratch, mode: str = "tight", name: str = "frontier") -> DataFrame:
    """Distinct minimal rows of ``df`` on the qualification's columns; rows with a null among them are left out."""
    qual = qual if isinstance(qual, ProjectionQual) else ProjectionQual(tuple(qual))
    eq, ineqs = qual.split()
    rows = no_nulls(df.select(*qual.columns))
    if not ineqs:
        return rows.distinct()
    if len(ineqs) == 1:  # strict or not, the extreme of a group is what is minimal
        a, op = ineqs[0]
        rows = rows.groupBy(*eq).agg(best(a, direction_of(op)).alias(a)) if eq else no_nulls(rows.agg(best(a, direction_of(op)).alias(a)))
        return rows.select(*qual.columns)
    ops = [op if mode == "literal" else CLOSED[op] for _, op in ineqs]
    strict = np.array([op in ("<", ">") for op in ops])
    if len(ineqs) == 2 and not strict.any():
        (a, op_a), (b, op_b) = ineqs
        steps = rows.groupBy(*eq, a).agg(best(b, direction_of(op_b)).alias(b))
        swept = running_best(steps, eq, a, direction_of(op_a) < 0, b, direction_of(op_b), None, "__before", scratch, name)
        better = F.col(b) > F.col("__before") if direction_of(op_b) > 0 else F.col(b) < F.col("__before")
        return swept.where(F.col("__before").isNull() | better).select(*qual.columns)
    if len(ineqs) == 2:
        return _two_strict(rows, eq, ineqs, ops, scratch, name).select(*qual.columns)
    return _many_dimensions(rows.distinct(), eq, ineqs, ops, scratch, name)


def _two_strict(rows: DataFrame, eq: list[str], ineqs: list[tuple[str, str]], ops: list[str], scratch: Scratch, name: str) -> DataFrame:
    """Two columns, one of them strict at least: swept along that one, a row is beaten by the best value strictly before it."""
    (a, op_a), (b, op_b) = sorted(zip([c for c, _ in ineqs], ops, strict=True), key=lambda c: c[1] not in ("<", ">"))
    steps = rows.groupBy(*eq, a).agg(best(b, direction_of(op_b)).alias("__best"))
    swept = running_best(steps, eq, a, direction_of(op_a) < 0, "__best", direction_of(op_b), None, "__before", scratch, name)
    beats = {"<": F.col("__before") < F.col(b), ">": F.col("__before") > F.col(b), "<=": F.col("__before") <= F.col(b), ">=": F.col("__before") >= F.col(b)}[op_b]
    return rows.join(swept.drop("__best"), [*eq, a]).where(F.col("__before").isNull() | ~beats).distinct()


def dominance_covers(df: DataFrame, qual: ProjectionQual | list[tuple[str, str]]) -> DataFrame:
    """Hasse diagram of the partial order on distinct projected rows: (lower, upper) structs with nothing between.

    Neither all pairs nor chains of three are formed: a block of rows looks in those blocks alone that can hold something next
    above it, and of what it finds there the minimal rows of each lower row stay.
    """
    qual = qual if isinstance(qual, ProjectionQual) else ProjectionQual(tuple(qual))
    eq, ineqs = qual.split()
    rows, scratch = no_nulls(df.select(*qual.columns)).distinct(), Scratch(df.sparkSession, "covers")
    if ineqs:
        names = [*eq, *[a for a, _ in ineqs]]
        found, final = covers(rows, eq, [(a, direction_of(op) < 0) for a, op in ineqs], scratch, "covers")
        if not final:
            parts = [(f"__l{k}", "=") for k in range(len(names))] + [(f"__r{k}", "=") for k in range(len(eq))] + [(f"__r{len(eq) + k}", CLOSED[op]) for k, (_, op) in enumerate(ineqs)]
            found = inequality_projection(found, ProjectionQual(tuple(parts)), scratch, name="covers-front")
        at = {a: k for k, a in enumerate(names)}
    else:  # equal rows are one row
        found, at = rows.where(F.lit(False)), {}
    side = lambda s, out: F.struct(*[(F.col(f"__{s}{at[a]}") if at else F.col(a)).alias(a) for a in qual.columns]).alias(out)
    return found.select(side("l", "lower"), side("r", "upper"))


def frontier_agg(df: DataFrame, qual: ProjectionQual, scratch: Scratch, out: str = "frontier", name: str = "agg") -> DataFrame:
    """An aggregate: per equality group its frontier as a sorted array of structs, merged from the tasks' own frontiers."""
    eq, ineqs = qual.split()
    front = inequality_projection(df, qual, scratch, name=name)
    return front.groupBy(*eq).agg(F.array_sort(F.collect_list(F.struct(*[a for a, _ in ineqs]))).alias(out))


def frontier_levels(df: DataFrame, qual: ProjectionQual, levels: int, scratch: Scratch, name: str = "levels") -> DataFrame:
    """Rows with their ``level``: 1 on the frontier, 2 on the frontier of what is left, and so on up to ``levels``."""
    left, out = scratch.keep(no_nulls(df.select(*qual.columns)).distinct(), f"{name}-0"), None
    for k in range(1, levels + 1):
        front = scratch.keep(inequality_projection(left, qual, scratch, name=f"{name}-{k}").withColumn("level", F.lit(k)), f"{name}-{k}-front")
        out = front if out is None else out.unionByName(front)
        left = scratch.keep(left.join(front, qual.columns, "left_anti"), f"{name}-{k}-left")
    return out


def staircase(front: DataFrame, qual: ProjectionQual) -> DataFrame:
    """A two-sided frontier as steps: per group in order the place of each point and how much both sides change to the next one."""
    eq, ((x, op), (y, _)) = qual.split()
    order = Window.partitionBy(*eq).orderBy(F.col(x).asc() if direction_of(op) < 0 else F.col(x).desc())  # a group's frontier
    return front.select(*eq, x, y, F.row_number().over(order).cast("long").alias("place"), (F.lead(x).over(order) - F.col(x)).alias("step"), (F.lead(y).over(order) - F.col(y)).alias("rise"))
