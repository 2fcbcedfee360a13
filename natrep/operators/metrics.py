"""Measures of a dump: unique content, sends, receives, storage, balance, selection quality."""

from __future__ import annotations

import time

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from natrep.functions import ratio
from natrep.operators import load as loads


def unique_content(fingerprinted: DataFrame, local: DataFrame, classified: DataFrame, view: DataFrame) -> DataFrame:
    """method, chunks, bytes, percent of full: all chunks; the local sets; the view and whatever it does not list."""
    full = fingerprinted.agg(F.count("*").alias("chunks"), F.sum(F.col("len").cast("bigint")).alias("bytes")).select(F.lit("full").alias("method"), "chunks", "bytes")
    own = local.agg(F.count("*").alias("chunks"), F.sum(F.col("len").cast("bigint")).alias("bytes")).select(F.lit("local").alias("method"), "chunks", "bytes")
    listed = classified.where("verdict <> 'unlisted'").groupBy("fp").agg(F.max("len").alias("len")).select("len")
    rest = classified.where("verdict = 'unlisted'").select("len")
    both = listed.unionByName(rest).agg(F.count("*").alias("chunks"), F.sum(F.col("len").cast("bigint")).alias("bytes")).select(F.lit("collective").alias("method"), "chunks", "bytes")
    every = full.unionByName(own).unionByName(both)
    return every.crossJoin(F.broadcast(full.select(F.col("chunks").alias("of")))).select("method", "chunks", "bytes", ratio(F.col("chunks") * 100, F.col("of")).alias("percent"))


def dedup_ratio(local: DataFrame, total: int) -> float:
    return local.count() / max(1, total)


def send_size(load: DataFrame) -> DataFrame:
    """One row: average and largest send of a rank, their gap, and the total (the network traffic)."""
    s = loads.send(load)
    return s.agg(F.round(F.avg("send"), 6).alias("avg_send"), F.max("send").alias("max_send"), F.round(F.max("send") - F.avg("send"), 6).alias("gap"), F.sum("send").cast("bigint").alias("traffic"), F.sum("send_bytes").cast("bigint").alias("traffic_bytes"))


def receive_size(windows: DataFrame) -> DataFrame:
    return windows.agg(F.round(F.avg("window_slots"), 6).alias("avg_receive"), F.max("window_slots").alias("max_receive"), F.max("window_bytes").alias("max_window_bytes"))


def shuffle_gain(plain: DataFrame, shuffled: DataFrame) -> DataFrame:
    """max_plain, max_shuffled, gain: percent by which the order lowers the largest receive."""
    a = plain.agg(F.max("window_slots").alias("max_plain"))
    b = shuffled.agg(F.max("window_slots").alias("max_shuffled"))
    gain = F.when(F.col("max_plain") > 0, F.round((F.col("max_plain") - F.col("max_shuffled")) * 100.0 / F.col("max_plain"), 6)).otherwise(0.0)
    return a.crossJoin(F.broadcast(b)).select("max_plain", "max_shuffled", gain.alias("gain"))


def stored(store: DataFrame) -> DataFrame:
    """home, kept, received, bytes."""
    part = lambda role: F.sum(F.when(F.col("role") == role, 1).otherwise(0)).cast("bigint").alias(role)
    return store.groupBy("home").agg(part("kept"), part("received"), F.sum(F.col("len").cast("bigint")).alias("bytes"))


def achieved_copies(store: DataFrame, want: int) -> DataFrame:
    """n_homes, n_fps, short: how many fingerprints have how many distinct homes, and whether that is too few."""
    homes = store.groupBy("fp").agg(F.count_distinct("home").alias("n_homes"))
    return homes.groupBy("n_homes").agg(F.count("*").alias("n_fps")).select("n_homes", "n_fps", (F.col("n_homes") < want).alias("short"))


def designation_balance(view: DataFrame, n: int) -> DataFrame:
    """One row: most, fewest and average designations of a rank."""
    ranks = view.sparkSession.range(n).select(F.col("id").cast("int").alias("rank"))
    per = ranks.join(view.select(F.explode("ranks").alias("rank")).groupBy("rank").agg(F.count("*").alias("n")), "rank", "left").select(F.coalesce("n", F.lit(0)).alias("n"))
    return per.agg(F.max("n").alias("most"), F.min("n").alias("fewest"), F.round(F.avg("n"), 6).alias("mean"))


def designation_histogram(view: DataFrame) -> DataFrame:
    return view.groupBy("d").agg(F.count("*").alias("n_fps"))


def frequency_histogram(entries: DataFrame) -> DataFrame:
    return entries.groupBy("freq").agg(F.count("*").alias("n_fps"))


def selection_quality(view: DataFrame, exact: DataFrame, f: int) -> DataFrame:
    """One row: n_listed, recall of the exact top F, undercount (sum of missed frequency), n_undercounted."""
    top = exact.orderBy(F.desc("freq"), "fp").limit(f).select("fp", F.lit(1).alias("top"))
    joined = view.select("fp", F.col("freq").alias("got")).join(exact.select("fp", "freq"), "fp").join(top, "fp", "left")
    size = top.agg(F.count("*").alias("n_top"))
    sums = joined.agg(F.count("*").alias("n_listed"), F.coalesce(F.sum("top"), F.lit(0)).alias("hits"), F.sum(F.col("freq") - F.col("got")).cast("bigint").alias("undercount"), F.sum((F.col("freq") > F.col("got")).cast("int")).cast("bigint").alias("n_undercounted"))
    return sums.crossJoin(F.broadcast(size)).select("n_listed", ratio(F.col("hits"), F.col("n_top")).alias("recall"), "undercount", "n_undercounted")


def load_ranks(load: DataFrame) -> DataFrame:
    """rank, send, place, dense, share, quarter."""
    order = Window.orderBy(F.desc("send"))
    s = loads.send(load).select("rank", "send")
    return s.select("rank", "send", F.rank().over(order).alias("place"), F.dense_rank().over(order).alias("dense"), F.round(F.percent_rank().over(order), 6).alias("share"), F.ntile(4).over(Window.orderBy(F.desc("send"), "rank")).alias("quarter"))


def load_quantiles(load: DataFrame) -> DataFrame:
    s = loads.send(load)
    return s.agg(F.median("send").alias("median"), F.round(F.percentile("send", F.lit(0.9)), 6).alias("p90"), F.max("send").alias("largest"))


def top_loaded(load: DataFrame, n: int, offset: int = 0) -> DataFrame:
    return loads.send(load).select("rank", "send").orderBy(F.desc("send"), "rank").offset(offset).limit(n)


def first_holder(local: DataFrame) -> DataFrame:
    """fp, first, second, last: lowest, second lowest and highest rank that holds it."""
    w = Window.partitionBy("fp").orderBy("rank").rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    return local.select("fp", F.first_value("rank").over(w).alias("first"), F.nth_value("rank", 2).over(w).alias("second"), F.last_value("rank").over(w).alias("last")).distinct()


def overlap(local: DataFrame, a: int, b: int) -> DataFrame:
    return local.where(F.col("rank") == a).select("fp").intersect(local.where(F.col("rank") == b).select("fp"))


def private(local: DataFrame, a: int) -> DataFrame:
    """fp: held by this rank alone."""
    return local.where(F.col("rank") == a).select("fp").exceptAll(local.where(F.col("rank") != a).select("fp").distinct())


def diff_views(a: DataFrame, b: DataFrame) -> DataFrame:
    """side, n: entries in one view only, in both with equal or with different lists."""
    x, y = (v.select("fp", F.concat_ws(",", F.transform("ranks", lambda r: r.cast("string"))).alias(c)) for v, c in ((a, "x"), (b, "y")))
    side = F.when(F.col("y").isNull(), "left").when(F.col("x").isNull(), "right").when(F.col("x") == F.col("y"), "equal").otherwise("different")
    return x.join(y, "fp", "full_outer").groupBy(side.alias("side")).agg(F.count("*").alias("n"))


def approx_unique(local: DataFrame, rsd: float = 0.02) -> DataFrame:
    return local.agg(F.approx_count_distinct("fp", rsd).alias("approx"))


def sampled_ratio(local: DataFrame, hex_prefix: str) -> DataFrame:
    """n_local, n_global, ratio over the fingerprints below a hex prefix: a sample that keeps duplicates together."""
    part = local.where(F.col("fp") < hex_prefix)
    return part.agg(F.count("*").alias("n_local"), F.count_distinct("fp").alias("n_global")).select("n_local", "n_global", ratio(F.col("n_global"), F.col("n_local")).alias("ratio"))


def cube_bytes(store: DataFrame) -> DataFrame:
    """home, role, bytes with all subtotals; null stands for all."""
    return store.cube("home", "role").agg(F.sum(F.col("len").cast("bigint")).alias("bytes"), F.grouping_id().cast("int").alias("level"))


def time_noop(df: DataFrame) -> float:
    began = time.perf_counter()
    df.write.format("noop").mode("overwrite").save()
    return time.perf_counter() - began


def speedup(none: float, slow: float, fast: float) -> float:
    """Ratio of the increases over a run without a dump."""
    return (slow - none) / (fast - none)


def k_growth(none: float, k1: float, k6: float) -> float:
    return (k6 - none) / (k1 - none)


def save(df: DataFrame, fmt: str, path: str) -> str:
    df.coalesce(1).write.format(fmt).mode("overwrite").save(path)
    return path
