"""Scratch tables on shared storage."""

from __future__ import annotations

import os
import tempfile
import uuid
from collections.abc import Iterable

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import types as T
from pyspark.sql.pandas.types import to_arrow_schema

REPO_ROOT = os.path.dirname(os.path.dirname(os.path.dirname(os.path.abspath(__file__))))
#: Runtime setting while a scratch table is written: its shuffle files go at once.
_WRITING = {"spark.sql.classic.shuffleDependency.fileCleanup.enabled": "true"}
#: Rows of an Arrow batch where the session sets none: a batch of long texts stays small on both sides.
_BATCH_ROWS = ("spark.sql.execution.arrow.maxRecordsPerBatch", "1000")
#: Python workers give freed memory back, for a JVM and several of them share an executor's limit.
_WORKER = {"ARROW_DEFAULT_MEMORY_POOL": "system", "MALLOC_ARENA_MAX": "1", "MALLOC_TRIM_THRESHOLD_": "16777216"}


def ship(spark: SparkSession) -> None:
    """Let Python workers import this package when the driver found it by sys.path only."""
    env = spark.sparkContext.environment
    have = env.get("PYTHONPATH", "").split(os.pathsep)
    if REPO_ROOT not in have:
        env["PYTHONPATH"] = os.pathsep.join([REPO_ROOT, *filter(None, have)])
    for name, value in _WORKER.items():
        env.setdefault(name, value)
    if spark.conf.get(_BATCH_ROWS[0], None) is None:
        spark.conf.set(*_BATCH_ROWS)


#: Folders made for local sessions, by application.
_LOCAL: dict[str, str] = {}


def shared_dir(spark: SparkSession) -> str:
    """The cluster's shared scratch folder; where none is configured a fresh local one, in local mode only."""
    base = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getConf().get("spark.checkpoint.dir")
    if base:
        return base.rstrip("/")
    master = spark.sparkContext.master
    if not master.startswith("local") or master.startswith("local-cluster"):
        raise ValueError("spark.checkpoint.dir must name a folder that the driver and all executors share")
    app = spark.sparkContext.applicationId
    if app not in _LOCAL:
        _LOCAL[app] = tempfile.mkdtemp(prefix="ineqreduce-")
    return _LOCAL[app]


def local_frame(spark: SparkSession, rows: list[tuple], ddl: str) -> DataFrame:
    """A frame of a few rows of the driver's, by way of Arrow: no Python worker takes part."""
    schema = T.StructType.fromDDL(ddl)
    columns = list(zip(*rows, strict=True)) or [()] * len(schema)
    arrow = to_arrow_schema(schema)
    table = pa.table([pa.array(list(c), f.type) for c, f in zip(columns, arrow, strict=True)], schema=arrow)
    return spark.createDataFrame(table, schema)


class Scratch:
    """Written tables that cut lineage: each is on shared storage, so lost executors cost nothing.

    Shuffle files of the job that writes a table are released once it is written.
    Tables go when the driver's JVM ends, or earlier through :meth:`drop`.
    """

    def __init__(self, spark: SparkSession, label: str):
        self.spark = spark
        self.root = f"{shared_dir(spark)}/ineqreduce/{label}-{uuid.uuid4().hex}"
        self._on_exit = False
        self.written: dict[str, None] = {}
        ship(spark)

    def _fs(self, path: str):
        jvm = self.spark._jvm
        hpath = jvm.org.apache.hadoop.fs.Path(path)
        return hpath.getFileSystem(self.spark._jsc.hadoopConfiguration()), hpath

    def keep(self, df: DataFrame, name: str) -> DataFrame:
        path = f"{self.root}/{name}"
        conf = self.spark.conf
        before = {key: conf.get(key, None) for key in _WRITING}
        for key, value in _WRITING.items():
            conf.set(key, value)
        try:
            df.write.option("compression", "zstd").parquet(path)
        finally:
            for key, value in before.items():
                conf.unset(key) if value is None else conf.set(key, value)
        self.written[name] = None
        if not self._on_exit:
            fs, hpath = self._fs(self.root)
            fs.deleteOnExit(hpath)
            self._on_exit = True
        return self.spark.read.schema(df.schema).parquet(path)

    def holds(self, df: DataFrame) -> bool:
        """Whether this frame is read from tables written here alone."""
        files, folder = df.inputFiles(), f"{self.root.rsplit('/', 1)[1]}/"
        return bool(files) and all(folder in f for f in files)

    def clear(self) -> None:
        """All of this folder, before the driver ends."""
        fs, hpath = self._fs(self.root)
        fs.delete(hpath, True)

    def retain(self, frames: Iterable[DataFrame]) -> None:
        """Drop every table that no plan of these frames reads."""
        used = {f.split(f"{self.root.rsplit('/', 1)[1]}/", 1)[-1].rsplit("/", 1)[0] for df in frames for f in df.inputFiles()}
        self.drop(*[name for name in self.written if name not in used])

    def drop(self, *names: str) -> None:
        for name in names:
            self.written.pop(name, None)
            fs, hpath = self._fs(f"{self.root}/{name}")
            fs.delete(hpath, True)
