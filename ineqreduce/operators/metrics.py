"""Cost and accuracy measures of reductions."""

from __future__ import annotations

import time
from collections.abc import Iterator
from contextlib import contextmanager
from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..plans.query import InequalityQuery
from ..sources.workspace import local_frame
from .programs import Reduction

SHIPPING = "method string, step int, target string, source string, kind string, shipped_rows long, shipped_bytes long, full_rows long, frontier_ratio double, extended_rows long"
ACCURACY = "method string, relation string, input_rows long, kept_rows long, selectivity double, excess long, missed long"


def shipping(spark: SparkSession, reduction: Reduction) -> DataFrame:
    """Per step: rows and bytes shipped, what shipping whole join columns would take, rows of the extended relation."""
    rows = [
        (reduction.method, k, r.target, r.source, r.kind, r.shipped_rows, r.shipped_bytes, r.full_rows, r.shipped_rows / r.full_rows if r.full_rows else 0.0, r.rows)
        for k, r in enumerate(reduction.records)
    ]
    return local_frame(spark, rows, SHIPPING)


def totals(shipped: DataFrame) -> DataFrame:
    """Sums by method and kind of step, by each of them alone, and over all."""
    return shipped.cube("method", "kind").agg(
        F.count("*").alias("steps"), F.sum("shipped_rows").alias("shipped_rows"), F.sum("shipped_bytes").alias("shipped_bytes"),
        F.sum("full_rows").alias("full_rows"), F.max("extended_rows").alias("largest_extended"),
    )


def accuracy(spark: SparkSession, reduction: Reduction, exact: Reduction | None = None) -> DataFrame:
    """Per relation: rows kept; against an exact reduction also rows wrongly kept and rows missed."""
    out = []
    for r in reduction.exact:
        base = reduction.query.relations[r]
        kept, whole = reduction.solution(r), base.count()
        n = kept.count()
        excess = missed = 0
        if exact is not None:
            attrs = reduction.query.attributes(r)
            core, true = kept.select(*attrs), exact.solution(r).select(*attrs)
            excess, missed = core.exceptAll(true).count(), true.exceptAll(core).count()
        out.append((reduction.method, r, whole, n, n / whole if whole else 0.0, excess, missed))
    return local_frame(spark, out, ACCURACY)


@dataclass
class Cost:
    """What a piece of work took: wall seconds, and bytes that executors shuffled."""

    seconds: float = 0.0
    shuffle_written: int = 0
    shuffle_read: int = 0


def _shuffled(spark: SparkSession) -> tuple[int, int]:
    executors = spark.sparkContext._jsc.sc().statusStore().executorList(False)
    every = [executors.apply(k) for k in range(executors.size())]
    return sum(e.totalShuffleWrite() for e in every), sum(e.totalShuffleRead() for e in every)


@contextmanager
def cost(spark: SparkSession) -> Iterator[Cost]:
    """``with cost(spark) as c: ...`` fills ``c`` from Spark's own counters."""
    out, began, before = Cost(), time.time(), _shuffled(spark)
    yield out
    out.seconds = time.time() - began
    time.sleep(0.2)  # the counters come by events
    after = _shuffled(spark)
    out.shuffle_written, out.shuffle_read = after[0] - before[0], after[1] - before[1]


STATISTICS = "relation string, attribute string, kept_rows long, about_distinct long"


def plan_statistics(spark: SparkSession, query: InequalityQuery) -> DataFrame:
    """Per join attribute: rows with a value, and about how many different ones; one pass over each relation."""
    rows = []
    for r, df in query.relations.items():
        attrs = query.attributes(r)
        if attrs:
            got = df.agg(*[f(a).alias(f"{k}_{i}") for i, a in enumerate(attrs) for k, f in (("n", F.count), ("d", F.approx_count_distinct))]).first()
            rows += [(r, a, got[f"n_{i}"], got[f"d_{i}"]) for i, a in enumerate(attrs)]
    return local_frame(spark, rows, STATISTICS)
