"""Periodic dumps: windows of an event table or stream as dump epochs."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F
from pyspark.sql.streaming import StreamingQuery
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from natrep.operators import chunking

DAY = "1 day"


def epoch_of(ts: str = "ts", unit: str = "day") -> Column:
    return F.date_trunc(unit, F.col(ts))


def pages(events: DataFrame, n: int) -> DataFrame:
    """rank, fp, len and ts of event pages; the same for a table and a stream."""
    image = F.rpad(F.concat("event_type", "props"), 24, " ")
    base = events.select(F.pmod("user_id", F.lit(n)).cast("int").alias("rank"), F.col("event_id").cast("bigint").alias("region"), F.lit(0).alias("chunk_no"), F.encode(image, "utf-8").alias("data"), "ts")
    return chunking.fingerprint(base.withColumn("len", F.octet_length("data"))).drop("data")


def tumbling(prints: DataFrame, width: str = DAY) -> DataFrame:
    """epoch, rank, fp, copies: one dump a window."""
    return prints.groupBy(F.window("ts", width).alias("w"), "rank", "fp").agg(F.count("*").alias("copies")).select(F.col("w.start").alias("epoch"), "rank", "fp", "copies")


def sliding(prints: DataFrame, width: str, slide: str) -> DataFrame:
    return prints.groupBy(F.window("ts", width, slide).alias("w"), "rank").agg(F.count("*").alias("chunks"), F.approx_count_distinct("fp", 0.001).alias("approx")).select(F.col("w.start").alias("epoch"), "rank", "chunks")


def sessions(events: DataFrame, gap: str) -> DataFrame:
    """user_id, begin, n: irregular dumps, one a session of a user."""
    return events.groupBy("user_id", F.session_window("ts", gap).alias("s")).agg(F.count("*").alias("n")).select("user_id", F.col("s.start").alias("begin"), "n")


def new_chunks(epochs: DataFrame) -> DataFrame:
    """epoch, rank, fp: chunks that their rank did not hold in any earlier epoch."""
    first = epochs.groupBy("rank", "fp").agg(F.min("epoch").alias("epoch"))
    return epochs.select("epoch", "rank", "fp").join(first, ["epoch", "rank", "fp"], "left_semi")


def incremental(now: DataFrame, last: DataFrame) -> DataFrame:
    """Chunks of a dump that the last one did not hold."""
    return now.join(last.select("rank", "fp").distinct(), ["rank", "fp"], "left_anti")


def growth(epochs: DataFrame) -> DataFrame:
    """rank, epoch, chunks, change from the rank's last epoch."""
    per = epochs.groupBy("rank", "epoch").agg(F.count("*").alias("chunks"))
    return per.withColumn("change", F.col("chunks") - F.lag("chunks").over(Window.partitionBy("rank").orderBy("epoch")))


def recent_frequency(prints: DataFrame, seconds: int = 3600) -> DataFrame:
    """region, fp, recent: occurrences of the fingerprint in the time before and at each chunk."""
    at = F.floor(F.unix_micros(F.col("ts").cast("timestamp")) / 1_000_000)
    w = Window.partitionBy("fp").orderBy(at).rangeBetween(-seconds, 0)
    return prints.select("region", "fp", F.count("*").over(w).alias("recent"))


def asof_epoch(asked: DataFrame, epochs: DataFrame) -> DataFrame:
    """fp, at, epoch: the last epoch up to a time in which any rank stored the fingerprint. asked: fp, at.

    A window over the union of both sides, so no pair of a time and an earlier epoch is formed.
    """
    kind = epochs.schema["epoch"].dataType
    both = asked.select("fp", F.col("at").cast(kind).alias("at"), F.lit(1).alias("side"), F.lit(None).cast(kind).alias("epoch")).unionByName(epochs.select("fp", F.col("epoch").alias("at"), F.lit(0).alias("side"), "epoch").distinct())
    w = Window.partitionBy("fp").orderBy("at", "side").rowsBetween(Window.unboundedPreceding, 0)
    return both.withColumn("last", F.last("epoch", ignorenulls=True).over(w)).where("side = 1").select("fp", "at", F.col("last").alias("epoch"))


# --- streams ---------------------------------------------------------------------------------------------------------


def stream(spark: SparkSession, path: str, files_per_trigger: int = 1) -> DataFrame:
    """A table's files as a stream."""
    schema = spark.read.parquet(path).schema
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", files_per_trigger).parquet(path)


def with_lateness(events: DataFrame, delay: str = "1 hour") -> DataFrame:
    return events.withWatermark("ts", delay)


def dedup(prints: DataFrame, delay: str = "1 hour") -> DataFrame:
    """The first (rank, fp) within the watermark; ts is a time with zone, as watermarks ask for."""
    return prints.withWatermark("ts", delay).dropDuplicatesWithinWatermark(["rank", "fp"])


def classify(prints: DataFrame, view: DataFrame) -> DataFrame:
    """A stream of chunks joined with the last dump's view."""
    return prints.join(view.select("fp", "ranks"), "fp", "left").select("rank", "fp", "ts", F.when(F.col("ranks").isNull(), "unlisted").when(F.array_contains("ranks", F.col("rank")), "designated").otherwise("discard").alias("verdict"))


def shared_chunks(a: DataFrame, b: DataFrame, within: str = "1 day", delay: str = "1 hour") -> DataFrame:
    """Interval join of two streams of chunks: equal fingerprints whose times are near."""
    x = a.withWatermark("ts", delay).select(F.col("fp"), F.col("rank").alias("rank_a"), F.col("ts").alias("ts_a"))
    y = b.withWatermark("ts", delay).select(F.col("fp").alias("fp_b"), F.col("rank").alias("rank_b"), F.col("ts").alias("ts_b"))
    near = (F.col("fp") == F.col("fp_b")) & (F.col("ts_b") >= F.col("ts_a")) & (F.col("ts_b") <= F.col("ts_a") + F.expr(f"INTERVAL {within}"))
    return x.join(y, near).drop("fp_b")


def start(df: DataFrame, path: str, checkpoint: str, mode: str = "append") -> StreamingQuery:
    return df.writeStream.format("parquet").option("path", path).option("checkpointLocation", checkpoint).outputMode(mode).trigger(availableNow=True).start()


def dump_stream(events: DataFrame, n: int, path: str, checkpoint: str, width: str = DAY, delay: str = "1 hour") -> StreamingQuery:
    """Writes the local sets of each closed window under its epoch. A batch that is run again replaces the epochs it holds,
    so the result does not depend on failures."""
    epochs = tumbling(pages(events, n).withWatermark("ts", delay), width)

    def write(batch: DataFrame, _: int) -> None:
        dated = batch.withColumn("day", F.date_format("epoch", "yyyy-MM-dd-HH-mm"))
        dated.write.mode("overwrite").option("partitionOverwriteMode", "dynamic").partitionBy("day").parquet(path)

    return epochs.writeStream.foreachBatch(write).option("checkpointLocation", checkpoint).outputMode("append").trigger(availableNow=True).start()


def index(prints: DataFrame, n: int, k: int, ttl_ms: int | None = None) -> DataFrame:
    """fp, freq, ranks: a running index of a stream of chunks, a row whenever a fingerprint changes.

    A fingerprint's state is a bitmap of the n ranks that held it and its first k holders, so it does not grow with the
    stream; a state that no chunk touches for ttl_ms of processing time is dropped.
    """
    width = (n + 7) // 8

    def update(key: tuple, frames: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        if state.hasTimedOut:
            state.remove()
            return
        seen, ranks = (bytearray(state.get[0]), list(state.get[1])) if state.exists else (bytearray(width), [])
        before = bytes(seen)
        for frame in frames:
            for r in frame["rank"].tolist():
                if not seen[r // 8] >> (r % 8) & 1:
                    seen[r // 8] |= 1 << (r % 8)
                    if len(ranks) < k:
                        ranks.append(int(r))
        state.update((bytes(seen), ranks))
        if ttl_ms:
            state.setTimeoutDuration(ttl_ms)
        if bytes(seen) != before:
            yield pd.DataFrame({"fp": [key[0]], "freq": [sum(b.bit_count() for b in seen)], "ranks": [sorted(ranks)]})

    timeout = GroupStateTimeout.ProcessingTimeTimeout if ttl_ms else GroupStateTimeout.NoTimeout
    return prints.select("rank", "fp").groupBy("fp").applyInPandasWithState(update, "fp string, freq bigint, ranks array<int>", "seen binary, ranks array<int>", "update", timeout)


def start_memory(df: DataFrame, name: str, checkpoint: str, mode: str = "append") -> StreamingQuery:
    """Into an in-memory table; for results of a bounded size."""
    return df.writeStream.format("memory").queryName(name).option("checkpointLocation", checkpoint).outputMode(mode).trigger(availableNow=True).start()


def late_rows(events: DataFrame, closed: DataFrame, width: str = DAY) -> DataFrame:
    """Rows of a batch that belong to an epoch already closed: the side route for what the watermark drops. closed: epoch."""
    epochs = closed.select("epoch").distinct()
    return events.withColumn("epoch", F.window("ts", width)["start"]).join(epochs, "epoch", "left_semi")
