"""The experiment workloads on the given tables, and sweeps over their parameters."""

from __future__ import annotations

import time
from functools import reduce

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from natrep import sources
from natrep.operators import chunking, designate, frequency, localdedup, metrics
from natrep.plans.dump import collective_dump
from natrep.session import checkpoint_dir

#: Ranks, and chunk size in bytes (None: one region, one chunk), of each workload.
WORKLOADS = {"w1": (8, None), "w2": (8, None), "w3": (20, 64), "w4": (16, None), "w5": (6, None), "w6": (6, None), "w7": (8, None), "w8": (64, None), "w13": (16, 64), "w2_4k": (64, None), "w14_pages": (16, 32), "w14_conversations": (16, 32), "w15": (8, None), "w16": (16, None), "w18": (8, None)}


def _mod(column: str, n: int) -> Column:
    return F.pmod(F.col(column), F.lit(n))


def _digits(column: Column) -> Column:
    return F.lpad(F.round(column).cast("bigint").cast("string"), 4, "0")


def lineitem_pages(spark: SparkSession, sf_dir: str, n: int) -> DataFrame:
    df = sources.table(spark, sf_dir, "lineitem", "l_orderkey", "l_linenumber", "l_returnflag", "l_linestatus", "l_quantity", "l_tax")
    image = F.concat("l_returnflag", "l_linestatus", _digits(F.col("l_quantity")), _digits(F.col("l_tax") * 100))
    return sources.record_images(df, image, _mod("l_orderkey", n), F.col("l_orderkey") * 8 + F.col("l_linenumber"))


def event_pages(spark: SparkSession, sf_dir: str, n: int) -> DataFrame:
    df = sources.table(spark, sf_dir, "events", "event_id", "user_id", "event_type", "props")
    return sources.record_images(df, F.rpad(F.concat("event_type", "props"), 24, " "), _mod("user_id", n), F.col("event_id"))


def order_pages(spark: SparkSession, sf_dir: str, n: int) -> DataFrame:
    df = sources.table(spark, sf_dir, "orders", "o_orderkey", "o_orderstatus", "o_orderpriority", "o_orderdate")
    image = F.concat("o_orderstatus", F.rpad("o_orderpriority", 16, " "), F.date_format("o_orderdate", "yyyy-MM"))
    return sources.record_images(df, image, _mod("o_orderkey", n), F.col("o_orderkey"))


def nation_pages(spark: SparkSession, sf_dir: str, n: int, rows: int = 25) -> DataFrame:
    """The same rows on every rank."""
    df = sources.table(spark, sf_dir, "nation", "n_nationkey", "n_name").where(F.col("n_nationkey") < rows)
    every = df.crossJoin(spark.range(n).select(F.col("id").alias("r")))
    return sources.record_images(every, F.concat(F.lit("nation "), F.lpad(F.col("n_nationkey").cast("string"), 2, "0"), F.lit(" "), F.col("n_name")), F.col("r"), F.col("n_nationkey"))


def shared_and_private(spark: SparkSession, sf_dir: str, n: int) -> DataFrame:
    """20 rows that all ranks share, and 90 rows of their own on each of ranks 0 and 1."""
    orders = sources.table(spark, sf_dir, "orders", "o_orderkey").distinct().orderBy("o_orderkey").limit(180)
    numbered = orders.withColumn("i", F.row_number().over(_by("o_orderkey")) - 1)
    own = sources.record_images(numbered, F.concat(F.lit("order "), F.col("o_orderkey").cast("string")), F.floor(F.col("i") / 90), F.col("o_orderkey") + 1000)
    return nation_pages(spark, sf_dir, n, 20).unionByName(own)


def heavy_and_light(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The published example's proportions: of 24 orders ten go to each of ranks 0 and 1, one to each of ranks 2 to 5."""
    orders = sources.table(spark, sf_dir, "orders", "o_orderkey").withColumn("turn", _mod("o_orderkey", 24))
    rank = F.when(F.col("turn") < 20, F.floor(F.col("turn") / 10)).otherwise(F.col("turn") - 18)
    return sources.record_images(orders, F.concat(F.lit("order "), F.col("o_orderkey").cast("string")), rank, F.col("o_orderkey"))


def _by(column: str):
    return Window.orderBy(column)


def workload(name: str, spark: SparkSession, sf_dir: str, n: int | None = None) -> DataFrame:
    """Buffers of a workload."""
    ranks = n or WORKLOADS[name][0]
    if name in ("w1", "w4"):
        return lineitem_pages(spark, sf_dir, ranks)
    if name == "w2":
        return event_pages(spark, sf_dir, ranks)
    if name == "w2_4k":  # memory pages of four kilobytes, as alike as the records they are filled with
        return event_pages(spark, sf_dir, ranks).withColumn("payload", F.encode(F.repeat(F.decode("payload", "utf-8"), F.lit(170)), "utf-8"))
    if name == "w3":
        docs = sources.table(spark, sf_dir, "documents", "doc_id", "text", "source")
        own = F.regexp_extract("source", "([0-9]+)", 1).cast("int")
        return sources.text_buffers(docs, "doc_id", "text", F.pmod(own, F.lit(ranks)))
    if name == "w5":
        return shared_and_private(spark, sf_dir, ranks)
    if name == "w6":
        return heavy_and_light(spark, sf_dir)
    if name == "w7":
        return nation_pages(spark, sf_dir, ranks)
    if name == "w8":
        return lineitem_pages(spark, sf_dir, 64).where(F.col("rank") < ranks)
    if name in ("w13", "w16"):
        return sources.text_buffers(sources.table(spark, sf_dir, "documents", "doc_id", "text"), "doc_id", "text", _mod("doc_id", ranks))
    if name == "w14_pages":
        return sources.text_buffers(sources.table(spark, sf_dir, "pages", "page_id", "html"), "page_id", "html", _mod("page_id", ranks))
    if name == "w14_conversations":
        talk = sources.table(spark, sf_dir, "conversations", "conv_id", "turn", "text").withColumn("key", F.col("conv_id") * 10_000 + F.col("turn"))
        return sources.text_buffers(talk, "key", "text", _mod("conv_id", ranks))
    if name == "w15":
        return sources.vector_pages(sources.table(spark, sf_dir, "embeddings", "vec_id", "embedding"), "vec_id", "embedding", 16, _mod("vec_id", ranks))
    if name == "w18":
        return order_pages(spark, sf_dir, ranks)
    raise ValueError(f"unknown workload {name}: {sorted(WORKLOADS)}")


def figure_load(spark: SparkSession) -> DataFrame:
    """The published example as a load matrix: two ranks send 100 chunks to each partner, four send 10."""
    sends = (100, 100, 10, 10, 10, 10)
    return spark.createDataFrame([(r, d, c, c) for r, c in enumerate(sends) for d in range(3)], "rank int, dist int, chunks bigint, bytes bigint")


def fingerprints(name: str, spark: SparkSession, sf_dir: str, n: int | None = None, size: int | None = None, pad: bool = False) -> DataFrame:
    """Fingerprinted chunks of a workload, without the data."""
    buffers, size = workload(name, spark, sf_dir, n), size or WORKLOADS[name][1]
    chunks = chunking.as_pages(buffers) if size is None else chunking.split(buffers, size, pad)
    return chunking.fingerprint(chunks).drop("data")


def sweep(name: str, spark: SparkSession, sf_dir: str, over: dict[str, list]) -> DataFrame:
    """One row for each combination of n, k, f, size, method and shuffle: counts, sends, largest receive and seconds."""
    def values(key: str, default):
        return over.get(key, [default])

    rows = []
    for n in values("n", WORKLOADS[name][0]):
        for size in values("size", WORKLOADS[name][1]):
            checkpoint_dir(spark)
            own = localdedup.local_unique(fingerprints(name, spark, sf_dir, n, size)).checkpoint()  # shared by all that follows
            for k in values("k", 3):
                for f in values("f", 1 << 17):
                    for method in values("method", "collective"):
                        for shuffle in values("shuffle", True):
                            began = time.perf_counter()
                            dump = collective_dump(workload(name, spark, sf_dir, n), n, k, f, method=method, chunk_size=size, shuffle=shuffle, placement="literal", local=own)
                            sent, got = metrics.send_size(dump.load).collect()[0], metrics.receive_size(dump.windows).collect()[0]
                            unique = dump.keep.count() if method != "collective" else metrics.unique_content(dump.fingerprinted, dump.local, dump.classified, dump.view).where("method = 'collective'").collect()[0]["chunks"]
                            rows.append((name, n, size or 0, k, f, method, bool(shuffle), unique, float(sent["avg_send"]), int(sent["max_send"]), int(got["max_receive"] or 0), time.perf_counter() - began))
    return spark.createDataFrame(rows, "workload string, n int, size int, k int, f bigint, method string, shuffle boolean, unique_chunks bigint, avg_send double, max_send bigint, max_receive bigint, seconds double")


def overhead(name: str, spark: SparkSession, sf_dir: str, ns: list[int], ks: list[int], f: int = 1 << 17, arity: int = 2) -> DataFrame:
    """n, k, hash_s, tree_s, exact_s: seconds of hashing with local dedup, and of each reduction of the local sets."""
    rows = []
    checkpoint_dir(spark)
    for n in ns:
        made = localdedup.local_unique(fingerprints(name, spark, sf_dir, n))
        hashing, local = metrics.time_noop(made), made.checkpoint()
        for k in ks:
            began = time.perf_counter()
            metrics.time_noop(frequency.tree(local, n, k, f, arity))  # its levels are jobs of their own
            rows.append((n, k, hashing, time.perf_counter() - began, metrics.time_noop(frequency.exact_top(local, k, f))))
    return spark.createDataFrame(rows, "n int, k int, hash_s double, tree_s double, exact_s double")


def send_sweep(local: DataFrame, ks: range, f: int) -> DataFrame:
    """method, k, rank, send: what each rank sends in every setting, for all k in one pass over the local sets. Exact selection,
    rendezvous designation."""
    own = local.groupBy("rank").agg(F.sum("copies").alias("full"), F.count("*").alias("local"))
    plain = own.select("rank", F.explode(F.array(*(F.struct(F.lit(m).alias("method"), F.col(m).alias("n")) for m in ("full", "local")))).alias("x"), F.explode(F.array(*map(F.lit, ks))).alias("k"))
    plain = plain.select("x.method", "k", "rank", (F.col("x.n") * (F.col("k") - 1)).cast("bigint").alias("send"))
    top = frequency.counts(local).orderBy(F.desc("freq"), "fp").limit(f)
    by = Window.partitionBy("fp")
    held = local.select("rank", "fp").join(top, "fp", "left")
    held = held.withColumn("nth", F.row_number().over(by.orderBy(*designate.priority("rendezvous")))).withColumn("place", F.row_number().over(by.orderBy("rank")) - 1)
    each = held.select("rank", "freq", "nth", "place", F.explode(F.array(*map(F.lit, ks))).alias("k")).where("freq IS NULL OR nth <= k")
    missing = F.greatest(F.col("k") - F.col("freq"), F.lit(0))
    fanout = F.when(F.col("freq").isNull(), F.col("k") - 1).otherwise(F.floor(missing / F.col("freq")) + F.when(F.col("place") < missing % F.col("freq"), 1).otherwise(0))
    sent = each.groupBy("k", "rank").agg(F.sum(fanout).cast("bigint").alias("send")).select(F.lit("collective").alias("method"), "k", "rank", "send")
    every = plain.select("method", "k", "rank").where("method = 'local'").select(F.lit("collective").alias("method"), "k", "rank")
    return plain.unionByName(every.join(sent, ["method", "k", "rank"], "left").fillna(0, ["send"]))


def union_all(frames: list[DataFrame]) -> DataFrame:
    return reduce(DataFrame.unionByName, frames)
