"""Phase 1: a rank's distinct fingerprints."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from natrep.schemas import expect


def local_unique(fingerprinted: DataFrame) -> DataFrame:
    """rank, fp, len, copies, first_region, first_chunk. Partial aggregation leaves one row a rank and task to shuffle."""
    expect(fingerprinted, "rank", "region", "chunk_no", "len", "fp")
    first = F.min(F.struct("region", "chunk_no"))
    grouped = fingerprinted.groupBy("rank", "fp").agg(F.max("len").alias("len"), F.count("*").alias("copies"), first.alias("first"))
    return grouped.select("rank", "fp", "len", "copies", F.col("first.region").alias("first_region"), F.col("first.chunk_no").alias("first_chunk"))


def recipe(fingerprinted: DataFrame) -> DataFrame:
    """Which chunk stood where: what a rank needs to put its buffer together again."""
    return expect(fingerprinted, "rank", "region", "chunk_no", "fp").select("rank", "region", "chunk_no", "fp")
