"""Connected components of a link table, by rounds of star contraction."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import common


def forest(a: np.ndarray, b: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Nodes of the links a-b that are no root, and the smallest node of their component."""
    nodes, at = np.unique(np.concatenate([a, b]), return_inverse=True)
    u, v = at[: len(a)], at[len(a) :]
    label = np.arange(len(nodes))
    while True:
        before = label.copy()
        np.minimum.at(label, u, label[v])
        np.minimum.at(label, v, label[u])
        np.minimum.at(label, before, label.copy())  # hook whole trees
        label = label[label]
        if (label == before).all():
            break
    child = np.flatnonzero(label != np.arange(len(nodes)))
    return nodes[child], nodes[label[child]]


def _contract(links: DataFrame) -> DataFrame:
    """Per task, a spanning forest of its links: at most one row per node."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            if batch.num_rows:
                child, root = forest(np.asarray(batch.column(0)), np.asarray(batch.column(1)))
                yield pa.RecordBatch.from_arrays([pa.array(child), pa.array(root)], ["u", "v"])

    return common.arrow_stage(links.select("u", "v"), run, "u long, v long")


def components(links: DataFrame, scratch: common.Scratch, name: str = "components") -> DataFrame:
    """node, root (smallest node of its component) for every node of a link u-v with another root.

    Each round points every node at the smallest neighbour it knows, first among larger
    neighbours, then among smaller ones; the links then form stars.  A hub's links are
    joined with its minimum by a splittable join, never gathered.
    """
    edges = _contract(links).where("u <> v").select(F.greatest("u", "v").alias("u"), F.least("u", "v").alias("v")).distinct()
    edges, state, k = scratch.keep(edges, f"{name}-0"), None, 0
    while True:
        now = edges.agg(F.count("*"), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)"))).first()
        if now == state or not now[0]:
            return edges.select(F.col("u").alias("node"), F.col("v").alias("root"))
        state, k = now, k + 1
        files = 1 + now[0] // 500_000  # links are few beside the documents: no file for every shuffle partition
        both = edges.select("u", "v").unionByName(edges.select(F.col("v").alias("u"), F.col("u").alias("v")))
        least = both.groupBy("u").agg(F.min("v").alias("m")).select("u", F.least("u", "m").alias("m"))
        large = both.join(least, "u").where("v > u and v <> m").select(F.col("v").alias("u"), F.col("m").alias("v")).distinct()
        large = scratch.keep(large.coalesce(files), f"{name}-{k}-large")
        least = large.groupBy("u").agg(F.min("v").alias("m"))
        small = large.join(least, "u").where("v <> m").select(F.col("v").alias("u"), F.col("m").alias("v"))
        small = small.unionByName(least.select("u", F.col("m").alias("v"))).distinct()
        edges = scratch.keep(small.coalesce(files), f"{name}-{k}")
        scratch.drop(f"{name}-{k - 1}", f"{name}-{k}-large")
