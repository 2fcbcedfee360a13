"""Which ranks are designated to keep a fingerprint: policies that cut a list of holders down to K.

`first` takes the lowest ranks (the naive rule), `rendezvous` the smallest hashes of (fingerprint, rank), `running` drops the
most loaded rank again and again while it visits the fingerprints in order, `bucketed` does that for a bucket of fingerprints
at a time, and `priced` weighs the rendezvous by the loads that earlier passes led to.
"""

from __future__ import annotations

import hashlib

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

from natrep.functions import hex_number, pair_hash
from natrep.schemas import expect

STATELESS = ("first", "rendezvous")
#: Policies that count the designations of ranks as they go.
COUNTING = ("running", "bucketed")
POLICIES = (*STATELESS, *COUNTING, "priced")


def cut_list(fp: Column, ranks: Column, k: int, policy: str) -> Column:
    """At most k ranks of a list, ascending; for the stateless policies."""
    if policy == "first":
        return F.slice(F.array_sort(ranks), 1, k)
    if policy == "rendezvous":
        keyed = F.array_sort(F.transform(ranks, lambda r: F.struct(pair_hash(fp, r).alias("h"), r.alias("r"))))
        return F.array_sort(F.transform(F.slice(keyed, 1, k), lambda x: x["r"]))
    raise ValueError(f"{policy} is not one of {STATELESS}")


def priority(policy: str) -> list[Column]:
    """Sort keys by which the holders of a fingerprint are taken."""
    if policy == "first":
        return [F.col("rank")]
    if policy == "rendezvous":
        return [pair_hash(F.col("fp"), F.col("rank")), F.col("rank")]
    raise ValueError(f"{policy} is not one of {STATELESS}")


def truncate(entries: DataFrame, k: int, policy: str, buckets: int = 64, by: str = "node") -> DataFrame:
    """entries (node, fp, freq, ranks) with at most k ranks each. running and bucketed work on one node at a time, whose
    entries are bounded by fan-in times F."""
    expect(entries, by, "fp", "freq", "ranks")
    if policy in STATELESS:
        return entries.withColumn("ranks", cut_list(F.col("fp"), F.col("ranks"), k, policy))
    schema = f"{by} {entries.schema[by].dataType.simpleString()}, fp string, freq bigint, ranks array<int>"
    cut = {"running": _running, "bucketed": _bucketed}[policy]

    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        pdf = pdf.sort_values("fp", kind="stable")
        lists = [sorted(int(r) for r in x) for x in pdf["ranks"]]
        pdf["ranks"] = cut(pdf["fp"].tolist(), lists, k, buckets)
        return pdf[[by, "fp", "freq", "ranks"]]

    return entries.select(by, "fp", "freq", "ranks").groupBy(by).applyInPandas(run, schema)


def _loads(lists: list[list[int]]) -> dict[int, int]:
    load: dict[int, int] = {}
    for ranks in lists:
        for r in ranks:
            load[r] = load.get(r, 0) + 1
    return load


def _running(fps: list[str], lists: list[list[int]], k: int, _: int) -> list[list[int]]:
    """Of equally loaded ranks the lower one is dropped first."""
    load, out = _loads(lists), []
    for ranks in lists:
        mine = list(ranks)
        while len(mine) > k:
            worst = max(mine, key=lambda r: (load[r], -r))
            mine.remove(worst)
            load[worst] -= 1
        out.append(mine)
    return out


def _bucketed(fps: list[str], lists: list[list[int]], k: int, buckets: int) -> list[list[int]]:
    """All lists of a bucket see the loads that the buckets before it left; ties by the hash of (fingerprint, rank)."""
    load, out = _loads(lists), list(lists)
    places: list[list[int]] = [[] for _ in range(buckets)]
    for i, fp in enumerate(fps):
        places[int(fp[:8], 16) % buckets].append(i)
    for place in places:
        dropped: dict[int, int] = {}
        for i in place:
            if len(lists[i]) <= k:
                continue
            order = sorted(lists[i], key=lambda r, fp=fps[i]: (load[r], hashlib.sha1(f"{fp}:{r}".encode()).hexdigest()))
            out[i] = sorted(order[:k])
            for r in order[k:]:
                dropped[r] = dropped.get(r, 0) + 1
        for r, n in dropped.items():
            load[r] -= n
    return out


def priced(local: DataFrame, k: int, passes: int = 2) -> DataFrame:
    """rank, fp: the designated holders. Each pass weighs a rank by how far the last one left it from the mean load; the
    weights are a number a rank. Smallest -ln(u) / weight wins, u being the hash of (fingerprint, rank) as a fraction."""
    expect(local, "rank", "fp")
    u = (hex_number(pair_hash(F.col("fp"), F.col("rank")), 13).cast("double") + 1) / float(1 << 52)
    pairs = local.select("rank", "fp", (-F.log(u)).alias("e"))
    weights = pairs.select("rank").distinct().withColumn("w", F.lit(1.0))
    chosen = None
    for turn in range(passes + 1):
        order = Window.partitionBy("fp").orderBy(F.col("e") / F.col("w"), "rank")
        weighed = pairs.join(weights, "rank")
        chosen = weighed.withColumn("rn", F.row_number().over(order)).where(F.col("rn") <= k).select("rank", "fp")
        if turn < passes:
            load = chosen.groupBy("rank").agg(F.count("*").alias("n"))
            mean = load.agg(F.avg("n").alias("mean"))
            rows = weights.join(load, "rank", "left").crossJoin(F.broadcast(mean)).select("rank", (F.col("w") * F.col("mean") / F.greatest(F.col("n"), F.lit(1))).alias("w")).collect()
            weights = local.sparkSession.createDataFrame([(r["rank"], float(r["w"] if r["w"] is not None else 1.0)) for r in rows], "rank int, w double")
    return chosen


@F.pandas_udf(T.ArrayType(T.IntegerType()))
def least_loaded(rank: pd.Series, load: pd.Series, k: pd.Series) -> list[int]:
    """Aggregate: the k least loaded holders of a group (ties: the lower rank)."""
    order = np.lexsort((rank.to_numpy(), load.to_numpy()))[: int(k.iloc[0])]
    return sorted(int(r) for r in rank.to_numpy()[order])
