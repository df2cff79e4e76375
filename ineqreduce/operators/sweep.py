"""Running extremes along an order, in parallel: the ordered counterpart of a grouped min or max.

For every x the extreme of v over the rows whose y lies on one side of x.  Both sides are
first reduced to one row per value, so no value is hot.  Rows are then dealt out by ranges
of the order column and written; each range's own extreme (a row per key and range) gives
every range what comes before it, and a window within (key, range) does the rest.  Without
this, a window over the order column alone would put all rows in one task.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..sources.workspace import Scratch

#: Rows of one equality group (all rows, without equalities) up to which a plain window is used: one task's work.
GROUP_LIMIT = 1_000_000
#: Bytes that Catalyst expects at most up to which rows are not counted first: a row per value cannot be many then.
SURE_BYTES = 1 << 20


def no_nulls(df: DataFrame, columns: list[str] | None = None) -> DataFrame:
    """Rows without a null in these columns (all by default); NaN is a value."""
    for c in df.columns if columns is None else columns:
        df = df.where(F.col(c).isNotNull())
    return df


def best(column: str, direction: int):
    """min for direction -1, max for +1."""
    return F.max(column) if direction > 0 else F.min(column)


def expected_bytes(df: DataFrame) -> int:
    """Catalyst's own estimate, from file sizes upwards; no job runs."""
    return int(str(df._jdf.queryExecution().optimizedPlan().stats().sizeInBytes()))


def _largest_group(df: DataFrame, keys: list[str]) -> int:
    if not keys:
        return df.count()
    return df.groupBy(*keys).count().agg(F.max("count")).first()[0] or 0


def running_best(df: DataFrame, keys: list[str], order: str, ascending: bool, value: str, direction: int, peers: str | None, out: str, scratch: Scratch, name: str, group_limit: int = GROUP_LIMIT) -> DataFrame:
    """``df`` with ``out``: the best ``value`` over rows before each row within its keys.

    ``peers`` is a column that orders rows of equal ``order``; with it the frame ends at the
    row itself, without it rows of equal ``order`` are left out.
    """
    first = F.col(order).asc() if ascending else F.col(order).desc()
    before, rows, inner = None, df, keys or [F.lit(0)]
    sure = group_limit == GROUP_LIMIT and expected_bytes(df) <= SURE_BYTES
    if not sure:
        rows = df = scratch.keep(df, f"{name}-swept")  # read twice: counted here, swept below
    if not sure and _largest_group(df, keys) > group_limit:
        ranged = df.repartitionByRange(first).withColumn("__range", F.spark_partition_id())
        rows = scratch.keep(ranged, f"{name}-ranged")
        inner = [*keys, "__range"]
        each = rows.groupBy(*inner).agg(best(value, direction).alias("__own"))
        ahead = Window.partitionBy(*(keys or [F.lit(0)])).orderBy("__range").rowsBetween(Window.unboundedPreceding, -1)  # a row per range
        before = each.withColumn("__before", best("__own", direction).over(ahead)).select(*inner, "__before")
    window = Window.partitionBy(*inner).orderBy(*([first, F.col(peers)] if peers else [first]))
    if peers:
        here = best(value, direction).over(window.rowsBetween(Window.unboundedPreceding, Window.currentRow))
    else:
        # a row per order value within the keys, by the callers' grouping
        here = best(value, direction).over(window.rowsBetween(Window.unboundedPreceding, -1))
    rows = rows.withColumn("__here", here)
    if before is None:
        return rows.withColumnRenamed("__here", out)
    rows = rows.join(F.broadcast(before), inner, "left") if not keys else rows.join(before, inner, "left")
    pick = F.greatest if direction > 0 else F.least  # both skip nulls
    return rows.withColumn(out, pick("__here", "__before")).drop("__here", "__before", "__range")


def lookup_best(wanted: DataFrame, rows: DataFrame, keys: list[str], x: str, op: str, y: str, value: str, direction: int, out: str, scratch: Scratch, name: str, group_limit: int = GROUP_LIMIT) -> DataFrame:
    """keys, x, ``out``: for each distinct (keys, x) of ``wanted`` the best value over rows with ``x op y``.

    ``rows`` has keys, y and value; (keys, x) without a partner are left out.
    """
    asks = wanted.select(*keys, F.col(x).alias("__at")).distinct().select(*keys, "__at", F.lit(1).alias("__ask"), F.lit(None).cast(rows.schema[value].dataType).alias("__v"))
    gives = rows.groupBy(*keys, F.col(y).alias("__at")).agg(best(value, direction).alias("__v"))
    gives = gives.select(*keys, "__at", F.lit(0).alias("__ask"), "__v")
    # of equal values, rows that count come first where the comparison includes equality
    side = F.col("__ask") if "=" in op else -F.col("__ask")
    both = asks.unionByName(gives).withColumn("__side", side)
    swept = running_best(both, keys, "__at", op in (">", ">="), "__v", direction, "__side", out, scratch, name, group_limit)
    return swept.where((F.col("__ask") == 1) & F.col(out).isNotNull()).select(*keys, F.col("__at").alias(x), out)


def placed(df: DataFrame, keys: list[str], order: str, ascending: bool, out: str, scratch: Scratch, name: str, group_limit: int = GROUP_LIMIT) -> DataFrame:
    """Distinct rows ``df`` with ``out``: how many rows of the same keys come before, along ``order`` and, where that is equal, the other columns."""
    first = F.col(order).asc() if ascending else F.col(order).desc()
    along = [first, *[F.col(c) for c in df.columns if c != order and c not in keys]]
    place = F.row_number().over(Window.partitionBy(*(keys or [F.lit(0)])).orderBy(*along)).cast("long") - 1
    if _largest_group(df, keys) <= group_limit:
        return scratch.keep(df.withColumn(out, place), f"{name}-placed")
    rows = scratch.keep(df.repartitionByRange(*along).withColumn("__range", F.spark_partition_id()), f"{name}-dealt")
    inner = [*keys, "__range"]
    ahead = Window.partitionBy(*(keys or [F.lit(0)])).orderBy("__range").rowsBetween(Window.unboundedPreceding, -1)  # a row per range
    before = rows.groupBy(*inner).agg(F.count("*").alias("__own")).select(*inner, F.coalesce(F.sum("__own").over(ahead), F.lit(0)).alias("__before"))
    rows = rows.withColumn("__here", F.row_number().over(Window.partitionBy(*inner).orderBy(*along)) - 1)
    rows = rows.join(before, inner).withColumn(out, F.col("__here") + F.col("__before"))
    return scratch.keep(rows.select(*df.columns, out), f"{name}-placed")


def lookup_best_of_two(wanted: DataFrame, rows: DataFrame, keys: list[str], sides: list[tuple[str, str, str]], value: str, direction: int, out: str, scratch: Scratch, name: str, group_limit: int = GROUP_LIMIT) -> DataFrame:
    """keys, both x, ``out``: for each distinct (keys, x, x) of ``wanted`` the best value over rows that satisfy two ``(x, op, y)`` at once.

    No pairs are formed.  Along the first y the rows that satisfy the first comparison come first; so many rows are blocks of
    1, 2, 4 rows and so on, one for each binary digit of their number.  Within a block the second comparison is a sweep.
    A row lies in as many blocks as its group's size has digits, at most.
    """
    (x1, op1, y1), (x2, op2, y2) = sides
    asks = no_nulls(wanted.select(*keys, F.col(x1).alias("__x1"), F.col(x2).alias("__x2"))).distinct()
    gives = no_nulls(rows.select(*keys, F.col(y1).alias("__y1"), F.col(y2).alias("__y2"), F.col(value).alias("__v")))
    gives = scratch.keep(gives.groupBy(*keys, "__y1", "__y2").agg(best("__v", direction).alias("__v")), f"{name}-gives")
    gives = placed(gives, keys, "__y1", op1 in (">", ">="), "__place", scratch, name, group_limit)
    last = lookup_best(asks, gives, keys, "__x1", op1, "__y1", "__place", 1, "__last", scratch, f"{name}-first", group_limit)
    asks = scratch.keep(asks.join(last, [*keys, "__x1"]).withColumn("__many", F.col("__last") + 1).drop("__last"), f"{name}-asks")
    digit = F.explode(F.expr("filter(sequence(0, length(bin(__many)) - 1), d -> getbit(__many, d) = 1)")).alias("__digit")
    asked = asks.select("*", digit).withColumn("__block", F.expr("shiftright(__many, __digit)") - 1)
    # only blocks at even places, and none that reaches beyond the most that are asked for
    most = asks.groupBy(*keys).agg(F.max("__many").alias("__most"))
    gives = gives.join(most, keys) if keys else gives.crossJoin(F.broadcast(most))  # one row
    digit = F.explode(F.expr("filter(sequence(0, length(bin(__most)) - 1), d -> getbit(__place, d) = 0 and shiftleft(shiftright(__place, d) + 1, d) <= __most)")).alias("__digit")
    held = gives.select("*", digit).withColumn("__block", F.expr("shiftright(__place, __digit)"))
    inner = [*keys, "__digit", "__block"]
    held = held.groupBy(*inner, F.col("__y2").alias("__at")).agg(best("__v", direction).alias("__v"))
    nothing = {c: F.lit(None).cast(t.schema[c].dataType).alias(c) for t, c in ((asked, "__x1"), (held, "__v"))}
    both = asked.select(*inner, "__x1", F.col("__x2").alias("__at"), F.lit(1).alias("__ask"), nothing["__v"])
    both = both.unionByName(held.select(*inner, nothing["__x1"], "__at", F.lit(0).alias("__ask"), "__v"))
    both = both.withColumn("__side", F.col("__ask") if "=" in op2 else -F.col("__ask"))
    swept = running_best(both, inner, "__at", op2 in (">", ">="), "__v", direction, "__side", "__got", scratch, f"{name}-second", group_limit)
    swept = swept.where((F.col("__ask") == 1) & F.col("__got").isNotNull())
    return swept.groupBy(*keys, F.col("__x1"), F.col("__at").alias("__x2")).agg(best("__got", direction).alias(out))
