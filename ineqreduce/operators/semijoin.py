"""Semi-joins: single-attribute, multi-attribute through a frontier, and generalized.

Columns are compared by triples (target column, operator, source column).
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..plans.query import MIRROR
from ..sources.workspace import Scratch
from .blocks import joined, with_partner
from .groups import carry_best, sweepable
from .projection import ProjectionQual, direction_of, inequality_projection
from .sweep import SURE_BYTES, best, expected_bytes, lookup_best, lookup_best_of_two, no_nulls, placed

On = list[tuple[str, str, str]]

#: Bytes of shipped rows up to which they may be broadcast for a nested-loop comparison.
BROADCAST_BYTES = 16 << 20
#: Bytes that Catalyst expects at most of a source whose frontier is broadcast without being counted first, or shipped
#: whole where a frontier of three or more inequalities would take more jobs than it saves rows.
TINY_BYTES = 256 << 10
#: Bytes that Catalyst expects at most of a source whose frontier of two inequalities is broadcast: beyond, a sweep asks once
#: per target row, where a broadcast compares it with every point of the frontier.
FEW_BYTES = 8 << 10
#: Rows of the largest equality group up to which a source is shipped whole where its frontier has three sides or more: the join
#: meets a group at a time, and finding such a frontier compares the rows of many groups.
WHOLE_GROUP_ROWS = 1_000
#: Pairs within equality groups, for each row of both sides, up to which two inequalities with an extreme to carry are joined where
#: groups are not swept in memory: a sweep over blocks writes a row some ten times, where a join compares it with all of its group.
PAIRS_PER_ROW = 50
#: Before the name of a carried column: the place, in the table of its sets, of the last row of a target row's set.
LAST = "__last_"


def compare(a: Column, op: str, b: Column) -> Column:
    return {"=": a == b, "<": a < b, ">": a > b, "<=": a <= b, ">=": a >= b}[op]


def theta_join(left: DataFrame, right: DataFrame, on: On, how: str = "inner", hint: str | None = None) -> DataFrame:
    """Plain join on a conjunction (a cross join without one), of any kind; Spark picks the strategy unless ``hint`` names one for the right side."""
    right = right.hint(hint) if hint else right
    if not on and how in ("inner", "cross"):
        return left.crossJoin(right)
    test = F.lit(True)
    for a, op, b in on:
        test = test & compare(left[a], op, right[b])
    return left.join(right, test, how)


def source_qual(on: On) -> ProjectionQual:
    """The qualification under which the source side is shipped."""
    return ProjectionQual(tuple((s, MIRROR[op]) for _, op, s in on))


def row_bytes(df: DataFrame) -> int:
    return sum(24 if f.dataType.typeName() == "string" else 8 for f in df.schema.fields) + 16


def tiny(source: DataFrame, limit: int | None = None) -> bool:
    return expected_bytes(source) <= min(TINY_BYTES, BROADCAST_BYTES, *([] if limit is None else [limit]))


def _small_groups(source: DataFrame, equal: On) -> bool:
    keys = list(dict.fromkeys(s for *_, s in equal))
    return bool(keys) and (source.groupBy(*keys).count().agg(F.max("count")).first()[0] or 0) <= WHOLE_GROUP_ROWS


def _many_pairs(target: DataFrame, source: DataFrame, equal: On) -> bool:
    """Whether a join on the equalities alone would compare many times as many pairs as there are rows."""
    sides = []
    for df, columns, n in ((target, [a for a, *_ in equal], "__mine"), (source, [b for *_, b in equal], "__theirs")):
        sides.append(df.groupBy(*[F.col(c).alias(f"__k{k}") for k, c in enumerate(columns)]).agg(F.count("*").cast("double").alias(n)))
    mine, theirs = F.col("__mine"), F.col("__theirs")
    pairs, rows = sides[0].join(sides[1], [f"__k{k}" for k in range(len(equal))]).agg(F.sum(mine * theirs), F.sum(mine + theirs)).first()
    return (pairs or 0) > PAIRS_PER_ROW * (rows or 0)


def _split(on: On) -> tuple[On, On]:
    return [c for c in on if c[1] == "="], [c for c in on if c[1] != "="]


def semi_join(target: DataFrame, source: DataFrame, on: On, scratch: Scratch, via: str = "frontier", name: str = "semijoin") -> DataFrame:
    """Rows of ``target`` with a partner in ``source`` for all comparisons at once.

    ``via='frontier'`` ships only minimal source rows; ``'full'`` ships every distinct one.
    """
    equal, unequal = _split(on)
    if via == "full":
        return _probe(target, no_nulls(source.select(*dict.fromkeys(s for *_, s in on))).distinct(), equal, unequal, scratch, name)
    if not unequal:
        keys = no_nulls(source.select(*dict.fromkeys(s for *_, s in on))).distinct()
        return theta_join(target, keys, on, "left_semi")
    if len(unequal) == 1:
        t, op, s = unequal[0]
        direction = direction_of(MIRROR[op])
        if not equal:
            # one value is shipped; over no rows it is null and nothing passes
            least = source.agg(best(s, direction).alias("__edge"))
            return target.join(F.broadcast(least), compare(F.col(t), op, F.col("__edge")), "left_semi")
        keys = list(dict.fromkeys(k for *_, k in equal))
        edges = no_nulls(source.select(*keys, s)).groupBy(*keys).agg(best(s, direction).alias("__edge"))
        test = compare(target[t], op, edges["__edge"])
        for a, _, b in equal:
            test = test & (target[a] == edges[b])
        return target.join(edges, test, "left_semi")
    if len(unequal) == 2 and not equal and tiny(source, FEW_BYTES):
        return theta_join(target, F.broadcast(inequality_projection(source, source_qual(on), scratch, name=f"{name}-front")), on, "left_semi")
    if len(unequal) == 2:
        return _two_sided(target, source, equal, unequal, scratch, name)
    if not equal and tiny(source):
        return theta_join(target, F.broadcast(no_nulls(source.select(*dict.fromkeys(s for *_, s in on))).distinct()), on, "left_semi")
    if len(source_qual(on).split()[1]) > 2 and _small_groups(source, equal):
        return _probe(target, no_nulls(source.select(*dict.fromkeys(s for *_, s in on))).distinct(), equal, unequal, scratch, name)
    shipped = inequality_projection(source, source_qual(on), scratch, name=f"{name}-front")
    return _probe(target, scratch.keep(shipped, f"{name}-shipped"), equal, unequal, scratch, name)


def _renamed(source: DataFrame, equal: On) -> tuple[DataFrame, list[str]]:
    """Source with its equality columns under the target's names."""
    out = source
    for a, _, b in equal:
        out = out.withColumn(f"__k_{a}", F.col(b))
    return out, [f"__k_{a}" for a, _, _ in equal]


def _two_sided(target: DataFrame, source: DataFrame, equal: On, unequal: On, scratch: Scratch, name: str) -> DataFrame:
    """Sweep along the first inequality for the best value of the second, and compare with that."""
    (t1, op1, s1), (t2, op2, s2) = unequal
    rows, keys = _renamed(no_nulls(source.select(*dict.fromkeys(s for *_, s in equal + unequal))), equal)
    asks = target
    for a, _, _ in equal:
        asks = asks.withColumn(f"__k_{a}", F.col(a))
    edges = lookup_best(asks, rows, keys, t1, op1, s1, s2, direction_of(MIRROR[op2]), "__edge", scratch, name)
    edges = edges.withColumnRenamed(t1, "__at")
    test = (target[t1] == edges["__at"]) & compare(target[t2], op2, edges["__edge"])
    for a, _, _ in equal:
        test = test & (target[a] == edges[f"__k_{a}"])
    return target.join(edges, test, "left_semi")


def _probe(target: DataFrame, shipped: DataFrame, equal: On, unequal: On, scratch: Scratch, name: str) -> DataFrame:
    on = equal + unequal
    if equal or shipped.count() * row_bytes(shipped) <= BROADCAST_BYTES:
        return theta_join(target, shipped if equal else F.broadcast(shipped), on, "left_semi")  # measured just above
    hits = scratch.keep(with_partner(target, shipped, on, scratch, name), f"{name}-hits")
    test = F.lit(True)
    for c in hits.columns:
        test = test & (target[c].cast(hits.schema[c].dataType) == hits[c])  # in the type of the comparison
    return target.join(hits, test, "left_semi")


def _all(on: On) -> Column:
    test = F.lit(True)
    for a, op, b in on:
        test = test & compare(F.col(a), op, F.col(b))
    return test


@dataclass(frozen=True)
class Carry:
    """A source column that the target takes over.

    ``direction``: -1 keeps the smallest per target row, +1 the largest, 0 every value.
    ``test``: (target column, operator) that a taken value must satisfy, or None.
    """

    source: str
    name: str
    direction: int
    test: tuple[str, str] | None = None


def generalized_semi_join(target: DataFrame, source: DataFrame, on: On, carry: list[Carry], scratch: Scratch, compact: bool = True, keep: list[str] | None = None, name: str = "gsj", sets: dict[str, DataFrame] | None = None) -> DataFrame:
    """``target`` rows that join ``source``, with the carried source columns.

    ``keep`` names the target columns of the result (all by default); a carried column
    that the target has already is replaced.  With ``compact`` only carried values that
    can decide a later test stay; without it all of them do.

    ``sets``, without ``compact``: a program's tables of whole sets by carried column.  Sets that come over one inequality are
    nested, so all of them are one table's first rows up to some place; a row then has that place, in a column named
    :data:`LAST` and the carried one's name, for its values.  Both frames may have such columns.
    """
    kept = [c for c in (keep if keep is not None else target.columns) if c not in {k.name for k in carry}]
    wanted = [k.name for k in carry if keep is None or k.name in keep]
    if sets is not None and not compact:
        met = _nested(target, source, on, carry, kept, wanted, scratch, name, sets)
        if met is not None:
            return met
        target, source = listed(target, sets, scratch, f"{name}-target"), listed(source, sets, scratch, f"{name}-source")
    equal, unequal = _split(on)
    if not carry:
        return semi_join(target, source, on, scratch, name=name).select(*kept)
    if not compact and not wanted:  # nothing goes on from here: whole sets are tested, not joined
        tests = [(k.test[0], k.test[1], k.source) for k in carry if k.test]
        return semi_join(target, source, [*on, *tests], scratch, name=name).select(*kept).distinct()
    if compact and one_each(on, carry):
        return _carry_one(target, source, equal, unequal, carry[0], kept, wanted, scratch, name)
    columns = list(dict.fromkeys([s for *_, s in on] + [k.source for k in carry]))
    banded = compact and _banded(source, on, carry)
    if banded and sweepable(target, source, on, carry[0].source):
        return _carry_one(target, source, equal, unequal, carry[0], kept, wanted, scratch, name)
    if banded:
        if not scratch.holds(source):  # counted and read
            source = scratch.keep(no_nulls(source.select(*columns)).distinct(), f"{name}-source")
        if _many_pairs(target, source, equal):
            return _carry_one(target, source, equal, unequal, carry[0], kept, wanted, scratch, name).distinct()
    parts = [(s, MIRROR[op]) for _, op, s in on]
    parts += [(k.source, {-1: "<=", 1: ">=", 0: "="}[k.direction if compact else 0]) for k in carry]
    qual = ProjectionQual(tuple(parts))
    if compact and (len(qual.split()[1]) <= 2 or not (banded or tiny(source) or _small_groups(source, equal))):
        shipped = inequality_projection(source, qual, scratch, name=f"{name}-front")
    else:
        shipped = no_nulls(source.select(*columns)).distinct()
    shipped = shipped.select(*[F.col(c).alias(f"__s_{c}") for c in columns])
    full = [(t, op, f"__s_{s}") for t, op, s in on] + [(k.test[0], k.test[1], f"__s_{k.source}") for k in carry if k.test]
    if equal:
        met = target.join(shipped, _all(full))
    else:
        shipped = scratch.keep(shipped, f"{name}-shipped")
        small = shipped.count() * row_bytes(shipped) <= BROADCAST_BYTES
        met = target.join(F.broadcast(shipped), _all(full)) if small else joined(target, shipped, full, scratch, name)
    out = met.select(*kept, *[F.col(f"__s_{k.source}").alias(k.name) for k in carry if k.name in wanted])
    return out.distinct()


def _nested(target: DataFrame, source: DataFrame, on: On, carry: list[Carry], kept: list[str], wanted: list[str], scratch: Scratch, name: str, sets: dict[str, DataFrame]) -> DataFrame | None:
    """A generalized semi-join on whole sets where they stay nested, None where they do not: then they have to be listed."""
    if len(carry) != 1 or carry[0].source != carry[0].name or not set(kept) <= set(target.columns):
        return None
    column, test = carry[0].name, carry[0].test
    last, shared = f"{LAST}{column}", f"{LAST}{column}" in source.columns
    if not test:
        if not wanted:
            return None
        if shared:  # of nested sets the largest is what all partners have together
            found = generalized_semi_join(target, source, on, [Carry(last, last, 1)], scratch, keep=[*kept, last], name=f"{name}-last")
        elif len(on) == 1 and on[0][1] != "=" and column not in sets:
            _, op, s = on[0]
            rows = scratch.keep(no_nulls(source.select(*dict.fromkeys([s, column]))).distinct(), f"{name}-values")
            sets[column] = placed(rows, [], s, op in (">", ">="), "__place", scratch, f"{name}-values")
            found = generalized_semi_join(target, sets[column], on, [Carry("__place", last, 1)], scratch, keep=[*kept, last], name=f"{name}-last")
        else:
            return None
        return scratch.keep(found, f"{name}-sets")
    mine, op = test
    held = f"{LAST}{mine}"
    if wanted or not (shared or held in target.columns) or (held in target.columns and op == "="):
        return None
    if shared:
        tested = dict.fromkeys([*kept, held if held in target.columns else mine])
        target = scratch.keep(generalized_semi_join(target, source, on, [Carry(last, last, 1)], scratch, keep=[*tested, last], name=f"{name}-last"), f"{name}-sets")
        if held not in target.columns:
            return semi_join(target, sets[column], [(last, ">=", "__place"), (mine, op, column)], scratch, name=name).select(*kept).distinct()
        source, on = sets[column], [(last, ">=", "__place")]
    # some value of the set stands so to some partner's value if it does to the best one
    edge = Carry(column, "__edge", direction_of(MIRROR[op]))
    found = scratch.keep(generalized_semi_join(target, source, on, [edge], scratch, keep=[*kept, held, "__edge"], name=f"{name}-edge"), f"{name}-edges")
    return semi_join(found, sets[mine], [(held, ">=", "__place"), ("__edge", MIRROR[op], mine)], scratch, name=name).select(*kept).distinct()


def listed(df: DataFrame, sets: dict[str, DataFrame], scratch: Scratch, name: str) -> DataFrame:
    """Rows with every value of their sets, a row for each, in place of the sets' last places."""
    for column, rows in sets.items():
        last = f"{LAST}{column}"
        if last in df.columns:
            kept = [c for c in df.columns if c != last]
            df = generalized_semi_join(df, rows, [(last, ">=", "__place")], [Carry(column, column, 0)], scratch, keep=[*kept, column], name=f"{name}-{column}")
    return df


def one_each(on: On, carry: list[Carry]) -> bool:
    """Whether the carried value is one extreme per target row."""
    return len(carry) == 1 and bool(carry[0].direction) and len(_split(on)[1]) <= 1


def _banded(source: DataFrame, on: On, carry: list[Carry]) -> bool:
    equal, unequal = _split(on)
    return bool(equal) and len(unequal) == 2 and len(carry) == 1 and bool(carry[0].direction) and not tiny(source)


def one_per_row(target: DataFrame, source: DataFrame, on: On, carry: list[Carry]) -> bool:
    """Whether a compact generalized semi-join gives a target row one value, so that there is nothing to compact."""
    return one_each(on, carry) or (_banded(source, on, carry) and sweepable(target, source, on, carry[0].source))


def _carry_one(target: DataFrame, source: DataFrame, equal: On, unequal: On, carry: Carry, kept: list[str], wanted: list[str], scratch: Scratch, name: str) -> DataFrame:
    """One extreme per target row: a grouped extreme or a sweep, within groups in memory where they can be held, so no target row is multiplied."""
    on = equal + unequal
    if sweepable(target, source, on, carry.source) and (len(unequal) == 2 or expected_bytes(target) + expected_bytes(source) > SURE_BYTES):
        tested = [carry.test[0]] if carry.test else []
        found, large = carry_best(target, source, on, carry.source, carry.direction, list(dict.fromkeys(kept + tested)), scratch, name)
        found = _tested(found, carry, kept, wanted)
        return found if large is None else found.unionByName(_carry_swept(*large, equal, unequal, carry, kept, wanted, scratch, name))
    return _carry_swept(target, source, equal, unequal, carry, kept, wanted, scratch, name)


def _tested(found: DataFrame, carry: Carry, kept: list[str], wanted: list[str]) -> DataFrame:
    if carry.test:
        found = found.where(compare(F.col(carry.test[0]), carry.test[1], F.col("__got")))
    return found.select(*kept, *[F.col("__got").alias(n) for n in wanted])


def _carry_swept(target: DataFrame, source: DataFrame, equal: On, unequal: On, carry: Carry, kept: list[str], wanted: list[str], scratch: Scratch, name: str) -> DataFrame:
    """By a grouped extreme, a sweep over a written table or, for two inequalities, sweeps over blocks."""
    rows = no_nulls(source.select(*dict.fromkeys([s for *_, s in equal + unequal] + [carry.source])))
    if not equal and not unequal:
        found = target.crossJoin(F.broadcast(no_nulls(rows.agg(best(carry.source, carry.direction).alias("__got")))))  # one row
    elif not unequal:
        renamed, keys = _renamed(rows, equal)
        edges = renamed.groupBy(*keys).agg(best(carry.source, carry.direction).alias("__got"))
        test = F.lit(True)
        for a, _, _ in equal:
            test = test & (target[a] == edges[f"__k_{a}"])
        found = target.join(edges, test)
    elif len(unequal) == 2:
        renamed, keys = _renamed(rows, equal)
        asks = target
        for a, _, _ in equal:
            asks = asks.withColumn(f"__k_{a}", F.col(a))
        edges = lookup_best_of_two(asks, renamed, keys, unequal, carry.source, carry.direction, "__got", scratch, name)
        test = (target[unequal[0][0]] == edges["__x1"]) & (target[unequal[1][0]] == edges["__x2"])
        for a, _, _ in equal:
            test = test & (target[a] == edges[f"__k_{a}"])
        found = target.join(edges, test)
    else:
        t, op, s = unequal[0]
        renamed, keys = _renamed(rows, equal)
        asks = target
        for a, _, _ in equal:
            asks = asks.withColumn(f"__k_{a}", F.col(a))
        value = carry.source
        if value == s:
            renamed, value = renamed.withColumn("__value", F.col(s)), "__value"
        edges = lookup_best(asks, renamed, keys, t, op, s, value, carry.direction, "__got", scratch, name).withColumnRenamed(t, "__at")
        test = target[t] == edges["__at"]
        for a, _, _ in equal:
            test = test & (target[a] == edges[f"__k_{a}"])
        found = target.join(edges, test)
    return _tested(found, carry, kept, wanted)


def compacted(df: DataFrame, core: list[str], carried: dict[str, int], scratch: Scratch, name: str) -> DataFrame:
    """Of rows with equal core columns only those whose carried values no other row's are at least as good as."""
    have = {c: d for c, d in carried.items() if c in df.columns}
    if not any(have.values()):
        return df.distinct()
    crowded = scratch.keep(df.groupBy(*core).count().where("count > 1").drop("count"), f"{name}-crowded")
    if crowded.isEmpty():
        return df
    parts = [(c, "=") for c in core] + [(c, {-1: "<=", 1: ">=", 0: "="}[d]) for c, d in have.items()]
    best_rows = inequality_projection(df.join(crowded, core, "left_semi"), ProjectionQual(tuple(parts)), scratch, name=name)
    return df.join(crowded, core, "left_anti").unionByName(best_rows)
