"""Where in its receiver's window each sender writes, agreed on without a message."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from natrep.schemas import expect


def compute(load: DataFrame, pmap: DataFrame) -> DataFrame:
    """dst, src, dist, off, slots: the nearest predecessor starts at 0, each farther one after the nearer ones."""
    expect(load, "rank", "dist", "chunks"), expect(pmap, "src", "dist", "dst")
    cells = pmap.join(load.select(F.col("rank").alias("src"), "dist", F.col("chunks").alias("slots"), F.col("bytes")), ["src", "dist"])
    nearer = Window.partitionBy("dst").orderBy("dist").rowsBetween(Window.unboundedPreceding, -1)
    return cells.select("dst", "src", "dist", F.coalesce(F.sum("slots").over(nearer), F.lit(0)).cast("bigint").alias("off"), "slots", "bytes")


def of_copies(copies: DataFrame, order: DataFrame, n: int) -> DataFrame:
    """The same for copies (src, dst, len) whose receivers were chosen one by one: senders stand in the order of their distance."""
    expect(copies, "src", "dst", "len"), expect(order, "rank", "pos")
    cells = copies.groupBy("dst", "src").agg(F.count("*").alias("slots"), F.sum(F.col("len").cast("bigint")).alias("bytes"))
    for side in ("src", "dst"):
        cells = cells.join(order.select(F.col("rank").alias(side), F.col("pos").alias(f"pos_{side}")), side)
    nearer = Window.partitionBy("dst").orderBy("dist").rowsBetween(Window.unboundedPreceding, -1)
    dist = F.pmod(F.col("pos_dst") - F.col("pos_src"), F.lit(n)).cast("int")
    return cells.withColumn("dist", dist).select("dst", "src", "dist", F.coalesce(F.sum("slots").over(nearer), F.lit(0)).cast("bigint").alias("off"), "slots", "bytes")


def windows(offsets: DataFrame, order: DataFrame | None = None) -> DataFrame:
    """dst, window_slots, window_bytes: the exact size of every receiver's window; with the order, also of those that get
    nothing."""
    sizes = _sizes(offsets)
    if order is None:
        return sizes
    return order.select(F.col("rank").alias("dst")).join(sizes, "dst", "left").fillna(0, ["window_slots", "window_bytes"])


def _sizes(offsets: DataFrame) -> DataFrame:
    return offsets.groupBy("dst").agg(F.sum("slots").cast("bigint").alias("window_slots"), F.sum("bytes").cast("bigint").alias("window_bytes"))


def locate(offsets: DataFrame, slots: DataFrame) -> DataFrame:
    """dst, slot, src: the sender whose part holds a slot."""
    inside = (F.col("slot") >= F.col("off")) & (F.col("slot") < F.col("off") + F.col("slots"))
    return slots.join(offsets, "dst").where(inside).select("dst", "slot", "src")
