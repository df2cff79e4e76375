"""Frontiers and reductions of append-only streams.

The frontier of a union is that of the union of frontiers, so a stream's frontier is a
small state that each micro-batch is merged into.  Partial solutions only grow with
appended rows: what was emitted is never taken back.

What a sink keeps from batch to batch lies in a folder that it is given, a table per batch
number.  A batch starts from the newest table before its own and writes its own anew, so a
batch that is repeated after a failure, or a stream that is started again from its
checkpoint, goes on where the last finished batch ended.
"""

from __future__ import annotations

import uuid
from collections.abc import Callable, Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming import StreamingQuery
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from ..operators.blocks import codes, pareto
from ..operators.projection import ProjectionQual, direction_of, inequality_projection
from ..operators.semijoin import On, semi_join
from ..operators.sweep import best, no_nulls
from ..sources.workspace import Scratch, ship


def streaming_extreme(stream: DataFrame, keys: list[str], column: str, op: str) -> DataFrame:
    """The frontier for equalities and one inequality: a streaming minimum or maximum (update or complete mode)."""
    return stream.groupBy(*keys).agg(best(column, direction_of(op)).alias(column))


def streaming_frontier(stream: DataFrame, qual: ProjectionQual) -> DataFrame:
    """Frontier per equality group, kept as state (update mode: a group's whole frontier whenever it changes).

    Rows with a null are left out; NaN is the greatest value.
    """
    eq, ineqs = qual.split()
    names, signs = [a for a, _ in ineqs], [direction_of(op) for _, op in ineqs]
    kinds = {f.name: f.dataType.simpleString() for f in stream.schema.fields}
    kept = ", ".join(f"{a} array<{kinds[a]}>" for a in names)
    output = ", ".join(f"{k} {kinds[k]}" for k in eq) + ", " + ", ".join(f"{a} {kinds[a]}" for a in names)

    def merge(key: tuple, parts: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        frames = [p[names] for p in parts]
        if state.exists:
            frames.append(pd.DataFrame(dict(zip(names, state.get, strict=True))).astype(frames[0].dtypes.to_dict()))
        rows = pd.concat(frames, ignore_index=True).drop_duplicates(ignore_index=True)
        own = [codes(pa.array(rows[a], from_pandas=False))[0] for a in names]
        points = np.stack([c if s < 0 else ~c for c, s in zip(own, signs, strict=True)], axis=1)
        front = rows.iloc[np.sort(pareto(points, np.zeros(len(names), bool)))]
        state.update(tuple(front[a].tolist() for a in names))
        out = front.copy()
        for k, v in zip(eq, key, strict=True):
            out[k] = v
        yield out[[*eq, *names]]

    ship(stream.sparkSession)
    out = no_nulls(stream.select(*eq, *names)).groupBy(*eq).applyInPandasWithState(merge, output, kept, "update", GroupStateTimeout.NoTimeout)
    # pandas hands NaN back as null, and no other null is in
    return out.select(*eq, *[F.coalesce(a, F.lit(float("nan")).cast(kinds[a])).alias(a) if kinds[a] in ("float", "double") else F.col(a) for a in names])


class BatchTables:
    """Tables by batch number in a folder; the newest finished one before a batch is what the batch starts from."""

    def __init__(self, spark: SparkSession, folder: str):
        self.spark, self.folder = spark, folder.rstrip("/")

    def _fs(self, path: str):
        hpath = self.spark._jvm.org.apache.hadoop.fs.Path(path)
        return hpath.getFileSystem(self.spark._jsc.hadoopConfiguration()), hpath

    def numbers(self) -> list[int]:
        """Batches whose table is finished."""
        fs, folder = self._fs(self.folder)
        if not fs.exists(folder):
            return []
        found = [s.getPath().getName() for s in fs.listStatus(folder)]
        done = [int(n[6:]) for n in found if n.startswith("batch-") and n[6:].isdigit()]
        return sorted(n for n in done if fs.exists(self._fs(f"{self.folder}/batch-{n}/_SUCCESS")[1]))

    def before(self, batch_id: int) -> DataFrame | None:
        earlier = [n for n in self.numbers() if n < batch_id]
        return self.spark.read.parquet(f"{self.folder}/batch-{earlier[-1]}") if earlier else None

    def latest(self) -> DataFrame | None:
        numbers = self.numbers()
        return self.spark.read.parquet(f"{self.folder}/batch-{numbers[-1]}") if numbers else None

    def write(self, df: DataFrame, batch_id: int, keep: int = 2) -> DataFrame:
        """The table of a batch, anew if there was one; of older ones the last ``keep`` stay."""
        path = f"{self.folder}/batch-{batch_id}"
        df.write.mode("overwrite").parquet(path)
        for n in [n for n in self.numbers() if n <= batch_id][: -keep - 1]:
            fs, old = self._fs(f"{self.folder}/batch-{n}")
            fs.delete(old, True)
        return self.spark.read.schema(df.schema).parquet(path)


class _Sink:
    """A foreachBatch sink with tables of its own."""

    def __init__(self, scratch: Scratch, folder: str | None = None):
        self.scratch = scratch
        self.tables = BatchTables(scratch.spark, folder or f"{scratch.root}/stream-state-{uuid.uuid4().hex}")
        self.batches = 0

    @property
    def state(self) -> DataFrame | None:
        """What the last finished batch left."""
        return self.tables.latest()

    def merge(self, batch: DataFrame, batch_id: int) -> None:
        """Take a batch in, again or for the first time."""
        work = Scratch(self.scratch.spark, f"stream-batch{batch_id}")
        self._merge(batch, batch_id, work)
        self.batches += 1
        work.clear()

    def _merge(self, batch: DataFrame, batch_id: int, work: Scratch) -> None:
        raise NotImplementedError

    def start(self, stream: DataFrame, checkpoint: str, mode: str = "append") -> StreamingQuery:
        return stream.writeStream.foreachBatch(self.merge).outputMode(mode).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()


class FrontierTable(_Sink):
    """A frontier merged batch by batch into a table: for qualifications of any kind, groups of any size."""

    def __init__(self, scratch: Scratch, qual: ProjectionQual, folder: str | None = None):
        super().__init__(scratch, folder)
        self.qual = qual

    def _merge(self, batch: DataFrame, batch_id: int, work: Scratch) -> None:
        rows, old = batch.select(*self.qual.columns), self.tables.before(batch_id)
        if old is not None:
            rows = rows.unionByName(old)
        self.tables.write(inequality_projection(rows, self.qual, work), batch_id)


class LatestGroups(_Sink):
    """Update-mode output folded into a table: of every group the rows of the latest batch that has it."""

    def __init__(self, scratch: Scratch, keys: list[str], folder: str | None = None):
        super().__init__(scratch, folder)
        self.keys = keys

    def _merge(self, batch: DataFrame, batch_id: int, work: Scratch) -> None:
        rows, old = work.keep(batch, "output"), self.tables.before(batch_id)
        if old is not None:
            changed = rows.select(*[F.col(k).alias(f"__{k}") for k in self.keys]).distinct()
            same = [F.col(k).eqNullSafe(F.col(f"__{k}")) for k in self.keys]
            rows = rows.unionByName(old.join(changed, same, "left_anti"))
        self.tables.write(rows, batch_id)


class ReducedStream(_Sink):
    """Stream rows that join a static relation; rows turned away wait, for the static side may grow.

    A batch looks at its own rows against the whole static side, and at the rows that wait
    against what the static side has gained since they were last looked at.  ``sink`` must
    take a repeated batch number as the same batch, as any foreachBatch sink.
    """

    def __init__(self, static: DataFrame, on: On, scratch: Scratch, sink: Callable[[DataFrame, int], None], folder: str | None = None):
        super().__init__(scratch, folder)
        self.static, self.on, self.sink = static, on, sink
        self.gained: DataFrame | None = None

    @property
    def waiting(self) -> DataFrame | None:
        return self.state

    def _merge(self, batch: DataFrame, batch_id: int, work: Scratch) -> None:
        old, gained = self.tables.before(batch_id), self.gained
        passed, left = self._split(batch, self.static, work, "new")
        if old is not None and gained is not None:
            more, still = self._split(old, gained, work, "old")
            passed, left = passed.unionByName(more), left.unionByName(still)
        elif old is not None:
            left = left.unionByName(old)
        self.sink(passed, batch_id)
        self.tables.write(left, batch_id)
        self.gained = None

    process = _Sink.merge

    def _split(self, rows: DataFrame, source: DataFrame, work: Scratch, name: str) -> tuple[DataFrame, DataFrame]:
        tagged = work.keep(rows.withColumn("__row", F.monotonically_increasing_id()), f"{name}-rows")
        passed = work.keep(semi_join(tagged, source, self.on, work, name=name), f"{name}-passed")
        return passed.drop("__row"), tagged.join(passed.select("__row"), "__row", "left_anti").drop("__row")

    def grow(self, rows: DataFrame) -> None:
        """More static rows; those waiting are held against them with the next batch."""
        self.static = self.static.unionByName(rows)
        self.gained = rows if self.gained is None else self.gained.unionByName(rows)

    def look_again(self) -> None:
        """After a restart it is not known what the static side has gained: hold waiting rows against all of it."""
        self.gained = self.static


def late_rows(query: StreamingQuery) -> int:
    """Rows that came later than the watermark and were dropped, over the batches that the query still reports."""
    return sum(int(op["numRowsDroppedByWatermark"]) for p in query.recentProgress for op in p["stateOperators"])


def windowed_frontier(stream: DataFrame, time: str, width: str, keys: list[str], column: str, op: str, watermark: str, slide: str | None = None) -> DataFrame:
    """Frontier for one inequality per tumbling or sliding window; rows later than the watermark are dropped."""
    frame = F.window(time, width, slide) if slide else F.window(time, width)
    return stream.withWatermark(time, watermark).groupBy(frame.alias("window"), *keys).agg(best(column, direction_of(op)).alias(column))


def session_frontier(stream: DataFrame, time: str, gap: str, keys: list[str], column: str, op: str, watermark: str) -> DataFrame:
    """The same per session of each key."""
    return stream.withWatermark(time, watermark).groupBy(F.session_window(time, gap).alias("session"), *keys).agg(best(column, direction_of(op)).alias(column))


def band_join(left: DataFrame, right: DataFrame, keys: list[str], time: str, width: str, watermark: str, how: str = "inner") -> DataFrame:
    """Stream-stream join: equal keys, right's time after left's by less than ``width``."""
    a = left.withWatermark(time, watermark).alias("a")
    b = right.withWatermark(time, watermark).alias("b")
    test = F.expr(f"b.{time} > a.{time} and b.{time} < a.{time} + interval {width}")
    for k in keys:
        test = test & (F.col(f"a.{k}") == F.col(f"b.{k}"))
    return a.join(b, test, how)
