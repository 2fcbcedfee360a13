"""Putting buffers together again, and what a set of failed homes would lose."""

from __future__ import annotations

from itertools import combinations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def rebuild(recipe: DataFrame, stored: DataFrame, failed: list[int], ranks: list[int] | None = None) -> DataFrame:
    """rank, region, payload from the homes that are left; a region of which a chunk is lost comes as null. Which home gives a
    chunk is settled without its bytes, which are fetched once."""
    left = stored.where(~F.col("home").isin(failed)) if failed else stored
    pick = left.groupBy("fp").agg(F.min(F.struct("home", "role", "slot")).alias("pick")).select("fp", "pick.*")
    one = left.select("fp", "home", "role", "slot", "data").join(pick, ["fp", "home", "role", "slot"]).select("fp", "data")
    wanted = recipe.where(F.col("rank").isin(ranks)) if ranks is not None else recipe
    whole = F.expr("listagg(data) WITHIN GROUP (ORDER BY chunk_no)")
    grouped = wanted.join(one, "fp", "left").groupBy("rank", "region").agg(whole.alias("payload"), F.max(F.col("data").isNull()).alias("gone"))
    return grouped.select("rank", "region", F.when(~F.col("gone"), F.col("payload")).alias("payload"))


def homes(stored: DataFrame) -> DataFrame:
    """fp, n_homes."""
    return stored.groupBy("fp").agg(F.count_distinct("home").alias("n_homes"))


def lost(stored: DataFrame, failed: list[int]) -> DataFrame:
    """fp: all of its homes failed."""
    alive = F.max(F.when(F.col("home").isin(failed), 0).otherwise(1)) if failed else F.lit(1)
    return stored.groupBy("fp").agg(alive.alias("alive")).where("alive = 0").select("fp")


def lost_by_failures(stored: DataFrame, n: int, size: int) -> DataFrame:
    """failed, n_lost for every set of this many ranks, most lost first; for small n."""
    sets = [(",".join(map(str, c)), list(c)) for c in combinations(range(n), size)]
    failures = stored.sparkSession.createDataFrame(sets, "failed string, ranks array<int>")
    where = stored.groupBy("fp").agg(F.collect_set("home").alias("homes"))
    dead = F.forall("homes", lambda h: F.array_contains("ranks", h)).cast("bigint")
    return F.broadcast(failures).crossJoin(where.groupBy(F.array_sort("homes").alias("homes")).agg(F.count("*").alias("n"))).groupBy("failed").agg(F.sum(dead * F.col("n")).cast("bigint").alias("n_lost"))


def checksum(stored: DataFrame) -> DataFrame:
    """home, n, low, high, total: equal for equal stores whatever the order of rows."""
    return stored.groupBy("home").agg(F.count("*").alias("n"), F.min("fp").alias("low"), F.max("fp").alias("high"), F.sum(F.crc32(F.encode("fp", "utf-8"))).cast("bigint").alias("total"))
