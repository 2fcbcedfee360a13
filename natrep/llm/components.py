"""Connected components of edge tables, without collecting them on the driver."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from natrep.session import checkpoint_dir

#: Edges (16 bytes each) that one task holds.
TASK_EDGES = 1_000_000


def forest(a: np.ndarray, b: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(node, smallest node of its component) for the nodes of these edges that are not smallest themselves."""
    nodes, flat = np.unique(np.concatenate([a, b]), return_inverse=True)
    x, y = flat[: len(a)], flat[len(a) :]
    label = np.arange(len(nodes))
    while True:
        low = np.minimum(label[x], label[y])
        new = label.copy()
        np.minimum.at(new, label[x], low)
        np.minimum.at(new, label[y], low)
        while True:
            jumped = new[new]
            if (jumped == new).all():
                break
            new = jumped
        if (new == label).all():
            keep = np.flatnonzero(label != np.arange(len(nodes)))
            return nodes[keep], nodes[label[keep]]
        label = new


def _forests(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """The edges of a partition, replaced by (node, smallest node) edges; no more than its nodes."""
    found = [(b.column("u").to_numpy(), b.column("v").to_numpy()) for b in batches if b.num_rows]
    if found:
        u, v = forest(*(np.concatenate([f[i] for f in found]) for i in (0, 1)))
        yield pa.RecordBatch.from_arrays([pa.array(u, pa.int64()), pa.array(v, pa.int64())], names=["u", "v"])


def _starred(pairs: DataFrame) -> DataFrame:
    """One round: larger neighbours of a node go to its smallest neighbour, then smaller ones do."""
    both = pairs.union(pairs.select(F.col("v").alias("u"), F.col("u").alias("v")))
    least = both.groupBy("u").agg(F.min("v").alias("m")).select("u", F.least("u", "m").alias("m"))
    up = both.join(least, "u").where("v > u").select(F.col("v").alias("u"), F.col("m").alias("v")).distinct()
    least = up.groupBy("u").agg(F.min("v").alias("m"))
    down = up.join(least, "u").where("v <> m").select(F.col("v").alias("u"), F.col("m").alias("v"))
    return down.union(least.select("u", F.col("m").alias("v"))).distinct()


def connected(edges: DataFrame, a: str = "a", b: str = "b", task_edges: int = TASK_EDGES) -> DataFrame:
    """node, label: the smallest node of its component, for every node of the edges.

    Partitions of at most about task_edges edges are contracted to forests. While there are several, their forests are joined
    in rounds that hang nodes on ever smaller neighbours until nothing changes: every step is an aggregation and a join on
    one key, minima are taken before the shuffle, and a hub's rows can be split by the adaptive skew join. Rounds are cut by
    checkpoint(); the driver sees counts only.
    """
    checkpoint_dir(edges.sparkSession)
    pairs = edges.where(F.col(a) != F.col(b)).select(F.greatest(a, b).alias("u"), F.least(a, b).alias("v")).checkpoint()
    before = None
    while True:
        tasks = max(1, -(-pairs.count() // task_edges))
        spread = pairs.coalesce(1) if tasks == 1 else pairs.repartition(tasks, "u")
        pairs = spread.mapInArrow(_forests, "u long, v long")
        if tasks == 1:
            break
        pairs = _starred(pairs).coalesce(4 * tasks).checkpoint()
        now = pairs.agg(F.count("*"), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)"))).collect()[0]
        if now == before:
            break
        before = now
    pairs = pairs.checkpoint()
    roots = pairs.select(F.col("v").alias("node")).distinct().select("node", F.col("node").alias("label"))
    return pairs.select(F.col("u").alias("node"), F.col("v").alias("label")).union(roots)
