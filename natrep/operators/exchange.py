"""Plan of the copies to send, the resulting store, and its commit to files."""

from __future__ import annotations

from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from natrep.operators import chunking
from natrep.operators.offsets import of_copies
from natrep.operators.partners import effective_k
from natrep.operators.view import BROADCAST_ENTRIES
from natrep.schemas import expect

#: Ranks up to which order and nodes are sent to every task as lists.
MAX_LISTED_RANKS = 1 << 20
#: Digits of a fingerprint that name a stretch of them.
STRETCH_DIGITS = 2


def numbered(rows: DataFrame, by: list[str]) -> DataFrame:
    """Adds index: the row's place among those of its group, in the order of fingerprints. Groups are numbered a stretch of
    fingerprints at a time, so that the largest rank's load is not one task's."""
    dealt = rows.withColumn("stretch", F.substring("fp", 1, STRETCH_DIGITS))
    before = Window.partitionBy(*by).orderBy("stretch").rowsBetween(Window.unboundedPreceding, -1)
    counts = dealt.groupBy(*by, "stretch").agg(F.count("*").alias("c"))
    starts = counts.select(*by, "stretch", F.coalesce(F.sum("c").over(before), F.lit(0)).alias("start"))
    inside = F.row_number().over(Window.partitionBy(*by, "stretch").orderBy("fp")) - 1
    return dealt.join(starts, [*by, "stretch"]).withColumn("index", (F.col("start") + inside).cast("bigint")).drop("stretch", "start")


def plan(keep: DataFrame, offsets: DataFrame) -> DataFrame:
    """src, dst, dist, fp, len, slot: every copy with its place in the receiver's window."""
    expect(keep, "rank", "fp", "fanout"), expect(offsets, "dst", "src", "dist", "off")
    copies = keep.where("fanout > 0").select(F.col("rank").alias("src"), "fp", "len", F.explode(F.sequence(F.lit(1), "fanout")).alias("dist"))
    placed = numbered(copies, ["src", "dist"]).join(offsets.select("src", "dist", "dst", "off"), ["src", "dist"])
    return placed.select("src", "dst", "dist", "fp", "len", (F.col("off") + F.col("index")).cast("bigint").alias("slot"))


def placed(copies: DataFrame, offsets: DataFrame) -> DataFrame:
    """src, dst, fp, len, slot: copies whose receivers are chosen, each with its place in the receiver's window."""
    found = numbered(copies.select("src", "dst", "fp", "len"), ["src", "dst"]).join(offsets.select("src", "dst", "off"), ["src", "dst"])
    return found.select("src", "dst", "fp", "len", (F.col("off") + F.col("index")).cast("bigint").alias("slot"))


def plan_guarded(keep: DataFrame, order: DataFrame, n: int, k: int, nodes: list[int] | None = None, local: DataFrame | None = None) -> DataFrame:
    """src, dst, fp, len, slot: the copies of guarded_copies in windows of just their size."""
    copies = guarded_copies(keep, order, n, k, nodes, local)
    return placed(copies, of_copies(copies, order, n))


def guarded_copies(keep: DataFrame, order: DataFrame, n: int, k: int, nodes: list[int] | None = None, local: DataFrame | None = None) -> DataFrame:
    """src, dst, fp, len: copies that never go to a rank that keeps the fingerprint already or was given it by another
    keeper, so every listed fingerprint gets min(K, N) distinct homes.

    Walks from the sender's place in the order, one fingerprint at a time; nodes (node by rank) avoids nodes that have a home,
    as long as others are left. local (rank, fp) lets a copy be saved where a rank outside the list holds the chunk anyway:
    that rank keeps it instead.
    """
    k = effective_k(n, k)
    rows = order.collect() if n <= MAX_LISTED_RANKS else None
    if rows is None:
        raise ValueError(f"orders of more than {MAX_LISTED_RANKS} ranks are not sent to tasks as lists")
    at = [0] * n
    for r in rows:
        at[r["pos"]] = r["rank"]
    position = [0] * n
    for p, r in enumerate(at):
        position[r] = p
    node = nodes if nodes is not None else list(range(n))

    def choose(senders: list[dict], holders: list[int]) -> list[tuple[int, int]]:
        home = {s["rank"] for s in senders}
        used, out = {node[r] for r in home}, []
        spare = [r for r in sorted(holders) if r not in home]
        for s in sorted(senders, key=lambda s: s["rank"]):
            for _ in range(s["fanout"]):
                walk = [at[(position[s["rank"]] + j) % n] for j in range(1, min(n, 3 * k + len(home)))]
                walk = [r for r in walk if r not in home] or [r for r in at if r not in home]
                fresh = [r for r in (*spare, *walk) if node[r] not in used and r not in home]
                pick = (fresh or [r for r in at if node[r] not in used and r not in home] or walk)[:1]
                if pick:
                    home.add(pick[0])
                    used.add(node[pick[0]])
                    out.append((s["rank"], pick[0]))
        return out

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            out: list[tuple] = []
            for fp, length, senders, holders in zip(*(batch.column(c).to_pylist() for c in ("fp", "len", "senders", "holders")), strict=True):
                out += [(src, dst, fp, length) for src, dst in choose(senders, holders or [])]
            columns = list(zip(*out, strict=True)) if out else [[], [], [], []]
            yield pa.RecordBatch.from_arrays([pa.array(columns[0], pa.int32()), pa.array(columns[1], pa.int32()), pa.array(columns[2], pa.string()), pa.array(columns[3], pa.int32())], names=["src", "dst", "fp", "len"])

    sending = keep.where("fanout > 0")
    listed = keep.where("verdict = 'designated'").groupBy("fp").agg(F.max("len").alias("len"), F.collect_list(F.struct("rank", "fanout")).alias("senders"))
    listed = listed.where(F.exists("senders", lambda s: s["fanout"] > 0))
    alone = sending.where("verdict = 'unlisted'").select("fp", "len", F.array(F.struct("rank", "fanout")).alias("senders"))
    both = listed.unionByName(alone).withColumn("holders", F.lit(None).cast("array<int>"))
    if local is not None:
        held = local.join(listed.select("fp"), "fp", "left_semi").groupBy("fp").agg(F.slice(F.array_sort(F.collect_set("rank")), 1, 4 * k).alias("held"))
        both = both.join(held, "fp", "left").select("fp", "len", "senders", F.col("held").alias("holders"))
    return both.mapInArrow(run, "src int, dst int, fp string, len int")


def store(keep: DataFrame, planned: DataFrame) -> DataFrame:
    """home, fp, role, src, len, slot: what every rank finally holds."""
    own = numbered(keep.select("rank", "fp", "len"), ["rank"]).select(F.col("rank").alias("home"), "fp", F.lit("kept").alias("role"), F.col("rank").alias("src"), "len", F.col("index").alias("slot"))
    return own.unionByName(planned.select(F.col("dst").alias("home"), "fp", F.lit("received").alias("role"), "src", "len", "slot"))


def with_data(stored: DataFrame, keep: DataFrame, chunks: DataFrame, algo: str = "sha1", places: int | None = None) -> DataFrame:
    """Adds data, from the first place where the source holds the chunk. The places of a chunk's copies meet first, so bytes are
    joined once, and only those of stored chunks go on to their homes. Bytes are hashed again on the way, as regions may be
    named twice. places: the number of kept chunks, if known: up to BROADCAST_ENTRIES of them go to the tasks that hold the
    bytes, so that no byte of another chunk moves."""
    targets = stored.groupBy("src", "fp").agg(F.collect_list(F.struct("home", "role", "slot")).alias("targets"))
    place = keep.select(F.col("rank").alias("src"), "fp", "len", F.col("first_region").alias("region"), F.col("first_chunk").alias("chunk_no")).join(targets, ["src", "fp"])
    if places is not None and places <= BROADCAST_ENTRIES:
        place = F.broadcast(place)
    keys = ["src", "fp", "region", "chunk_no"]
    found = chunking.fingerprint(chunks, algo).withColumnRenamed("rank", "src").select(*keys, "data").join(place, keys)
    return found.dropDuplicates(keys).select("fp", "src", "len", F.inline("targets"), "data").select("home", "fp", "role", "src", "len", "slot", "data")


def replicated(chunks: DataFrame, pmap: DataFrame) -> DataFrame:
    """home, role, src, region, chunk_no, data: every chunk at its rank and all of the rank's partners, without any look at its
    content: what the full setting moves."""
    lists = pmap.groupBy("src").agg(F.collect_list(F.struct(F.col("dst").alias("home"), F.lit("received").alias("role"))).alias("targets"))
    kept = F.array(F.struct(F.col("src").alias("home"), F.lit("kept").alias("role")))
    found = chunks.withColumnRenamed("rank", "src").join(lists, "src", "left")
    return found.select("src", "region", "chunk_no", F.inline(F.concat(kept, F.coalesce("targets", F.array().cast("array<struct<home:int,role:string>>")))), "data")


def with_payload(stored: DataFrame, fingerprinted: DataFrame) -> DataFrame:
    """Adds data by fingerprint, whichever rank holds it: for settings without first places, and for measuring what a dump
    moves. fingerprinted: fp, data."""
    one = fingerprinted.groupBy("fp").agg(F.first("data").alias("data"))
    return stored.join(one, "fp")


def commit(stored: DataFrame, path: str, partitions: int | None = None, slots: int = 1 << 20) -> str:
    """Writes the store by home, slots in order, in files of at most about this many slots; a repeated commit replaces the homes
    that it holds."""
    keys = ["home", "role", F.floor(F.col("slot") / slots)]
    dealt = stored.repartition(partitions, *keys) if partitions else stored.repartition(*keys)
    dealt.sortWithinPartitions("home", "role", "slot").write.mode("overwrite").option("partitionOverwriteMode", "dynamic").partitionBy("home").parquet(path)
    return path


def surviving(spark: SparkSession, path: str, failed: list[int]) -> DataFrame:
    """The committed store of the homes that are left; the folders of the others are not read."""
    found = spark.read.parquet(path).withColumn("home", F.col("home").cast("int"))
    return found.where(~F.col("home").isin(failed)) if failed else found
