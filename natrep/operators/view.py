"""What a rank does with each of its fingerprints once the global view is known."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from natrep.functions import hex_number
from natrep.schemas import expect

#: Views of up to this many entries are broadcast; larger ones are joined by hash.
BROADCAST_ENTRIES = 1 << 17


def _hinted(view: DataFrame, strategy: str) -> DataFrame:
    if strategy == "auto":
        strategy = "broadcast" if view.limit(BROADCAST_ENTRIES + 1).count() <= BROADCAST_ENTRIES else "shuffle_hash"
    return view.hint(strategy) if strategy != "none" else view


def classify(local: DataFrame, view: DataFrame, strategy: str = "broadcast") -> DataFrame:
    """rank, fp, len, ranks, d, verdict: unlisted and designated fingerprints are kept, the others discarded.

    strategy: broadcast (for a view capped at F), shuffle_hash, merge, none, or auto, which counts the view first.
    """
    expect(local, "rank", "fp", "len")
    listed = _hinted(expect(view, "fp", "ranks", "d").select("fp", "ranks", "d"), strategy)
    joined = local.join(listed, "fp", "left")
    verdict = F.when(F.col("d").isNull(), "unlisted").when(F.array_contains("ranks", F.col("rank")), "designated").otherwise("discard")
    extra = [c for c in ("first_region", "first_chunk") if c in local.columns]
    return joined.select("rank", "fp", "len", *extra, "ranks", "d", verdict.alias("verdict"))


def kept(classified: DataFrame) -> DataFrame:
    return classified.where("verdict <> 'discard'")


def listed(local: DataFrame, view: DataFrame) -> DataFrame:
    return local.join(view, "fp", "left_semi")


def unlisted(local: DataFrame, view: DataFrame) -> DataFrame:
    return local.join(view, "fp", "left_anti")


def fanout_column(k: int, start: str = "zero") -> Column:
    """Copies that a designated rank sends: the K - D missing ones are dealt round-robin over the D ranks, from the first
    one or from one that the fingerprint's hash picks."""
    missing = F.greatest(F.lit(k) - F.col("d"), F.lit(0))
    index = F.array_position("ranks", F.col("rank")).cast("int") - 1
    if start == "hash":
        index = F.pmod(index + F.pmod(hex_number(F.col("fp"), 7), F.col("d")), F.col("d")).cast("int")
    elif start != "zero":
        raise ValueError(f"start is zero or hash, not {start}")
    own = F.floor(missing / F.col("d")).cast("int") + F.when(index < missing % F.col("d"), 1).otherwise(0)
    return F.when(F.col("verdict") == "unlisted", F.lit(k - 1)).otherwise(own).cast("int")


def fanout(classified: DataFrame, k: int, start: str = "zero") -> DataFrame:
    """The kept fingerprints with the number of partners that each goes to."""
    return kept(classified).withColumn("fanout", fanout_column(k, start))
