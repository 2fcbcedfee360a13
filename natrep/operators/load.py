"""Load vectors: chunks kept (distance 0) and sent to the partner at each distance, for every rank."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from natrep.schemas import expect


def grid(df: DataFrame, n: int, k: int) -> DataFrame:
    spark = df.sparkSession
    ranks = spark.range(n).select(F.col("id").cast("int").alias("rank"))
    return ranks.crossJoin(spark.range(k).select(F.col("id").cast("int").alias("dist")))


def matrix(keep: DataFrame, n: int, k: int) -> DataFrame:
    """rank, dist, chunks, bytes for all n * k cells. The chunks are summed by fan-out first, n * k rows at most, and only
    those are laid out over the distances; ranks without chunks get zeros."""
    expect(keep, "rank", "len", "fanout")
    sums = keep.groupBy("rank", "fanout").agg(F.count("*").alias("c"), F.sum(F.col("len").cast("bigint")).alias("b"))
    cells = grid(keep, n, k).alias("g").join(sums.alias("s"), (F.col("g.rank") == F.col("s.rank")) & (F.col("s.fanout") >= F.col("g.dist")), "left")
    return cells.groupBy("g.rank", "g.dist").agg(F.coalesce(F.sum("c"), F.lit(0)).cast("bigint").alias("chunks"), F.coalesce(F.sum("b"), F.lit(0)).cast("bigint").alias("bytes")).select("rank", "dist", "chunks", "bytes")


def send(load: DataFrame) -> DataFrame:
    """rank, send, send_bytes: what a rank sends to all partners."""
    sent = F.col("dist") >= 1
    return load.groupBy("rank").agg(F.coalesce(F.sum(F.when(sent, F.col("chunks"))), F.lit(0)).cast("bigint").alias("send"), F.coalesce(F.sum(F.when(sent, F.col("bytes"))), F.lit(0)).cast("bigint").alias("send_bytes"), F.coalesce(F.max(F.when(sent, F.col("chunks"))), F.lit(0)).cast("bigint").alias("send_max"))


def wide(load: DataFrame, k: int) -> DataFrame:
    """rank, load: array by distance."""
    cells = F.array_sort(F.collect_list(F.struct("dist", "chunks")))
    return load.where(F.col("dist") < k).groupBy("rank").agg(F.transform(cells, lambda x: x["chunks"]).alias("load"))


def pivoted(load: DataFrame, k: int) -> DataFrame:
    """rank, d0 .. d(k-1)."""
    table = load.groupBy("rank").pivot("dist", list(range(k))).agg(F.sum("chunks"))
    return table.select("rank", *(F.coalesce(F.col(f"`{i}`"), F.lit(0)).cast("bigint").alias(f"d{i}") for i in range(k)))


def unpivoted(table: DataFrame, k: int) -> DataFrame:
    """The long form again: rank, dist, chunks."""
    long = table.unpivot("rank", [f"d{i}" for i in range(k)], "name", "chunks")
    return long.select("rank", F.substring("name", 2, 9).cast("int").alias("dist"), "chunks")


def as_map(load: DataFrame) -> DataFrame:
    """One row: rank -> chunks kept. For the number of ranks, not of chunks."""
    return load.where("dist = 0").agg(F.map_from_entries(F.array_sort(F.collect_list(F.struct("rank", "chunks")))).alias("kept"))
