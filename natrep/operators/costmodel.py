"""Modelled time and memory of a dump. Rates are parameters; the default network is Gigabit Ethernet."""

from __future__ import annotations

from math import ceil, log2

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def buffered_receive(windows: DataFrame) -> DataFrame:
    """dst, extra_bytes: what a receiver without offsets buffers before it writes: all that its senders stream."""
    return windows.select("dst", F.col("window_bytes").alias("extra_bytes"))


def message_bytes(f: int, k: int) -> int:
    """A reduction message: 20 bytes of fingerprint, 8 of frequency and 4 for each of K ranks, F times."""
    return f * (28 + 4 * k)


def estimate(load: DataFrame, windows: DataFrame, n: int, f: int, k: int, net: float = 125e6, disk: float = 100e6) -> DataFrame:
    """One row: seconds of the slowest rank by stage, and in total (sends, receives and writes do not overlap stages)."""
    sent = load.where("dist >= 1").groupBy("rank").agg(F.sum("bytes").alias("sent"))
    kept = load.where("dist = 0").select("rank", F.col("bytes").alias("kept"))
    got = windows.select(F.col("dst").alias("rank"), F.col("window_bytes").alias("received"))
    every = kept.join(sent, "rank", "left").join(got, "rank", "left").fillna(0)
    reduce_s = ceil(log2(n)) * message_bytes(f, k) / net if n > 1 else 0.0
    slowest = every.agg((F.greatest(F.max("sent"), F.max("received")) / net).alias("exchange_s"), (F.max(F.col("kept") + F.col("received")) / disk).alias("write_s"))
    return slowest.select(F.lit(reduce_s).alias("reduce_s"), "exchange_s", "write_s", (F.lit(reduce_s) + F.col("exchange_s") + F.col("write_s")).alias("total_s"))
