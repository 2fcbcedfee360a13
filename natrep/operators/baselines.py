"""The settings that the collective dump is compared with, as kept fingerprints with fan-outs."""

from __future__ import annotations

import time

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def full(fingerprinted: DataFrame, k: int) -> DataFrame:
    """Every chunk is kept and goes to K - 1 partners. Summed by content, which the loads need and no more."""
    return fingerprinted.select("rank", "fp", "len", F.lit("unlisted").alias("verdict"), F.lit(k - 1).alias("fanout"))


def local(local_sets: DataFrame, k: int) -> DataFrame:
    """Duplicates inside a rank go first."""
    places = [c for c in ("first_region", "first_chunk") if c in local_sets.columns]
    return local_sets.select("rank", "fp", "len", *places, F.lit("unlisted").alias("verdict"), F.lit(k - 1).alias("fanout"))


def two_phase(local_sets: DataFrame, k: int) -> DataFrame:
    """All duplicates go, and what is left is replicated afresh."""
    return local_sets.groupBy("fp").agg(F.min("rank").alias("rank"), F.max("len").alias("len")).select("rank", "fp", "len", F.lit("designated").alias("verdict"), F.lit(k - 1).alias("fanout"))


def no_dump(df: DataFrame) -> float:
    """Seconds to produce the buffers and do nothing with them."""
    began = time.perf_counter()
    df.write.format("noop").mode("overwrite").save()
    return time.perf_counter() - began
