"""Who sends to whom."""

from __future__ import annotations

from itertools import permutations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from natrep.operators.load import send
from natrep.schemas import expect


def effective_k(n: int, k: int) -> int:
    """There are no more homes than ranks."""
    return min(n, k)


def naive(spark: SparkSession, n: int, k: int) -> DataFrame:
    """src, dist, dst: the next K - 1 ranks."""
    k = effective_k(n, k)
    src = spark.range(n).select(F.col("id").cast("int").alias("src"))
    dist = spark.range(1, k).select(F.col("id").cast("int").alias("dist"))
    return src.crossJoin(dist).select("src", "dist", F.pmod(F.col("src") + F.col("dist"), F.lit(n)).cast("int").alias("dst"))


def identity(spark: SparkSession, n: int) -> DataFrame:
    return spark.range(n).select(F.col("id").cast("int").alias("rank"), F.col("id").cast("int").alias("pos"))


def shuffled(load: DataFrame, n: int, k: int, key: str = "send") -> DataFrame:
    """rank, pos: heavy senders in descending order, each followed by K - 1 of the lightest that are left.

    The heavy ones are the first ceil(N / K) of the descending order and stand K apart; the rest fill the gaps from the
    light end. key: send (all partners), send_max (the most to one), send_bytes. One window over as many rows as ranks.
    """
    expect(load, "rank", "dist", "chunks")
    k = effective_k(n, k)
    s = (F.row_number().over(Window.orderBy(F.desc(key), "rank")) - 1).cast("int")
    ordered = send(load).select("rank", s.alias("s"))
    if k < 2:
        return ordered.select("rank", F.col("s").alias("pos"))
    heads = -(-n // k)
    t = F.lit(n - 1) - F.col("s")
    pos = F.when(F.col("s") < heads, F.col("s") * k).otherwise(F.floor(t / (k - 1)) * k + 1 + t % (k - 1))
    return ordered.select("rank", pos.cast("int").alias("pos"))


def mapped(order: DataFrame, n: int, k: int) -> DataFrame:
    """src, dist, dst under an order of the ranks."""
    k = effective_k(n, k)
    expect(order, "rank", "pos")
    dist = order.sparkSession.range(1, k).select(F.col("id").cast("int").alias("dist"))
    ahead = order.crossJoin(F.broadcast(dist)).select(F.col("rank").alias("src"), "dist", F.pmod(F.col("pos") + F.col("dist"), F.lit(n)).cast("int").alias("pos"))
    return ahead.join(order.select(F.col("rank").alias("dst"), "pos"), "pos").select("src", "dist", "dst")


def best(load_rows: list[tuple[int, int, int]], n: int, k: int) -> tuple[tuple[int, ...], int]:
    """The order with the smallest largest receive, by trying all: a yardstick for up to eight ranks. load_rows: rank, dist,
    chunks."""
    if n > 8:
        raise ValueError("all orders are tried for up to eight ranks")
    cell = {(r, d): c for r, d, c in load_rows}

    def worst(order: tuple[int, ...]) -> int:
        return max(sum(cell.get((order[(p - d) % n], d), 0) for d in range(1, effective_k(n, k))) for p in range(n))

    return min(((order, worst(order)) for order in permutations(range(n))), key=lambda x: (x[1], x[0]))


def node_of(ranks_per_node: int | None = None, nodes: int | None = None) -> Column:
    """Node of a rank: neighbours share a node, or ranks are dealt to the nodes in turn."""
    if ranks_per_node:
        return F.floor(F.col("rank") / ranks_per_node).cast("int")
    if nodes:
        return F.pmod(F.col("rank"), F.lit(nodes)).cast("int")
    return F.col("rank")
