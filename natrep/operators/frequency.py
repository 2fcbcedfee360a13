"""How many ranks hold a fingerprint, and which at most K of them are designated: exactly, or by a capped tree reduction."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from natrep.operators import designate
from natrep.schemas import expect
from natrep.session import checkpoint_dir


def counts(local: DataFrame) -> DataFrame:
    """fp, freq. A hot fingerprint leaves each task as one row."""
    return expect(local, "fp").groupBy("fp").agg(F.count("*").alias("freq"))


def exact(local: DataFrame, k: int, policy: str = "rendezvous") -> DataFrame:
    """fp, freq, ranks, d: exact frequencies; holders are cut to K before they are gathered, so no list is long."""
    expect(local, "rank", "fp")
    if policy == "priced":
        chosen = designate.priced(local, k)
    elif policy in designate.STATELESS:
        order = Window.partitionBy("fp").orderBy(*designate.priority(policy))
        chosen = local.select("rank", "fp").withColumn("rn", F.row_number().over(order)).where(F.col("rn") <= k)
    else:
        raise ValueError(f"{policy} counts loads as it goes, which the tree bounds; exact frequencies take {designate.STATELESS} or priced")
    lists = chosen.groupBy("fp").agg(F.array_sort(F.collect_list("rank")).alias("ranks"))
    return _with_d(counts(local).join(lists, "fp"))


def _with_d(entries: DataFrame) -> DataFrame:
    return entries.select("fp", "freq", "ranks", F.size("ranks").alias("d"))


def exact_top(local: DataFrame, k: int, f: int, policy: str = "rendezvous") -> DataFrame:
    """The F most frequent entries (ties: the smaller fingerprint)."""
    top = counts(local).orderBy(F.desc("freq"), "fp").limit(f)
    if policy in designate.STATELESS:
        order = Window.partitionBy("fp").orderBy(*designate.priority(policy))
        held = local.select("rank", "fp").join(top, "fp").withColumn("rn", F.row_number().over(order)).where(F.col("rn") <= k)
        return _with_d(held.groupBy("fp").agg(F.max("freq").alias("freq"), F.array_sort(F.collect_list("rank")).alias("ranks")))
    return exact(local, k, policy).join(top.select("fp"), "fp", "left_semi")


def _cut(entries: DataFrame, f: int, tie: str) -> DataFrame:
    """The F most frequent entries of each node. Ties by fingerprint make all subtrees prefer the same ones."""
    key = F.col("fp") if tie == "fp" else F.sha1(F.concat("fp", F.lit("/"), F.col("node").cast("string")))
    order = Window.partitionBy("node").orderBy(F.desc("freq"), key)
    return entries.withColumn("rn", F.row_number().over(order)).where(F.col("rn") <= f).drop("rn")


def leaves(local: DataFrame) -> DataFrame:
    return expect(local, "rank", "fp").select(F.col("rank").alias("node"), "fp", F.lit(1).cast("bigint").alias("freq"), F.array("rank").alias("ranks"))


def merge(entries: DataFrame, k: int, f: int, policy: str = "rendezvous", tie: str = "fp", buckets: int = 64) -> DataFrame:
    """One merge of all entries that share a node."""
    together = entries.groupBy("node", "fp").agg(F.sum("freq").alias("freq"), F.flatten(F.collect_list("ranks")).alias("ranks"))
    return _cut(designate.truncate(together, k, policy, buckets), f, tie)


def merge_pair(a: DataFrame, b: DataFrame, k: int, f: int, policy: str = "rendezvous") -> DataFrame:
    """The merge of two sets of entries (fp, freq, ranks)."""
    both = a.unionByName(b).withColumn("node", F.lit(0))
    return merge(both, k, f, policy).drop("node")


def depth(n: int, arity: int) -> int:
    levels, left = 0, n
    while left > 1:
        left, levels = -(-left // arity), levels + 1
    return levels


def tree(local: DataFrame, n: int, k: int, f: int, arity: int = 2, policy: str = "rendezvous", tie: str = "fp", leaf_cut: bool = False, buckets: int = 64, trace: list | None = None) -> DataFrame:
    """fp, freq, ranks, d of the root of a tree over the ranks: merges of `arity` nodes until one is left, F entries a node.

    Ranks are grouped by their numbers, never by partitions, so the result does not depend on parallelism. Each level is cut
    by checkpoint(); a level's result has at most nodes * F rows. trace, if given, gets (level, nodes, entries).
    """
    if arity < 2:
        raise ValueError("a merge takes at least two nodes")
    checkpoint_dir(local.sparkSession)
    entries = leaves(local)
    if leaf_cut:
        entries = _cut(entries, f, tie)
    for level in range(1, depth(n, arity) + 1):
        entries = merge(entries.withColumn("node", F.floor(F.col("node") / arity).cast("int")), k, f, policy, tie, buckets)
        if level < depth(n, arity) or trace is not None:
            entries = entries.checkpoint()
        if trace is not None:
            row = entries.agg(F.count_distinct("node").alias("nodes"), F.count("*").alias("entries")).collect()[0]
            trace.append((level, row["nodes"], row["entries"]))
    if depth(n, arity) == 0:
        entries = _cut(designate.truncate(entries, k, policy, buckets), f, tie)
    return _with_d(entries)


def reduction_volume(local: DataFrame, n: int, k: int, f: int, arity: int = 2) -> DataFrame:
    """level, nodes, entries, bytes: entries that the nodes of each level send upwards (20 bytes of fingerprint, 8 of count, 4
    a rank)."""
    trace: list = []
    tree(local, n, k, f, arity, trace=trace)
    rows = [(a, int(b), int(c), int(c) * (28 + 4 * k)) for a, b, c in trace]
    return local.sparkSession.createDataFrame(rows, "level int, nodes bigint, entries bigint, bytes bigint")


def sketch(local: DataFrame, eps: float = 0.001, confidence: float = 0.99, seed: int = 7) -> DataFrame:
    """One row: a count-min sketch of the frequencies, mergeable and of a size that eps and confidence fix."""
    return local.agg(F.count_min_sketch("fp", F.lit(eps), F.lit(confidence), F.lit(seed)).alias("sketch"))
