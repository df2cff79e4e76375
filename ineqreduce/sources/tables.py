"""Readers and writers of relations, reduced relations and metrics."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import types as T

TABLES = ("region", "nation", "customer", "supplier", "part", "orders", "lineitem", "events", "documents", "embeddings", "pages", "benchmark", "labels", "conversations")
FORMATS = ("parquet", "orc", "csv", "json", "text")


def load(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """A given table; columns and filters are pushed to the Parquet scan by what follows."""
    if name not in TABLES:
        raise ValueError(f"no table {name!r}; there are {', '.join(TABLES)}")
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def read(spark: SparkSession, path: str, kind: str = "parquet", schema: T.StructType | str | None = None, **options) -> DataFrame:
    """A relation from files; formats without a schema of their own must be given one."""
    if kind not in FORMATS:
        raise ValueError(f"no format {kind!r}; there are {', '.join(FORMATS)}")
    if kind in ("csv", "json") and schema is None:
        raise ValueError(f"{kind} needs a schema: it is never inferred by a pass over the data")
    reader = spark.read.options(**options)
    return (reader.schema(schema) if schema is not None else reader).format(kind).load(path)


def from_view(spark: SparkSession, name: str) -> DataFrame:
    return spark.table(name)


def write_reduced(solutions: dict[str, DataFrame], path: str, mode: str = "error", partition_by: dict[str, list[str]] | None = None, kind: str = "parquet") -> None:
    """Each relation's partial solution below ``path``."""
    for name, df in solutions.items():
        writer = df.write.mode(mode).format(kind)
        if partition_by and name in partition_by:
            writer = writer.partitionBy(*partition_by[name])
        writer.save(f"{path}/{name}")


def write_bucketed(df: DataFrame, table: str, keys: list[str], buckets: int, mode: str = "overwrite") -> None:
    """A catalog table bucketed and sorted by join keys, so that later joins on them need no exchange."""
    df.write.mode(mode).bucketBy(buckets, *keys).sortBy(*keys).saveAsTable(table)


def stream_events(spark: SparkSession, sf_dir: str, files_per_trigger: int = 1) -> DataFrame:
    """The events table, one file or a folder of files, as a file stream."""
    schema = load(spark, sf_dir, "events").schema
    stream = spark.readStream.schema(schema).option("maxFilesPerTrigger", files_per_trigger)
    table = spark._jvm.org.apache.hadoop.fs.Path(f"{sf_dir}/events.parquet")
    if table.getFileSystem(spark._jsc.hadoopConfiguration()).getFileStatus(table).isDirectory():
        return stream.parquet(f"{sf_dir}/events.parquet")
    return stream.option("pathGlobFilter", "events.parquet").parquet(sf_dir)  # a stream's path must be a folder


def write_metrics(rows: DataFrame, path: str, mode: str = "append") -> None:
    rows.write.mode(mode).parquet(path)
