"""Nearest neighbours by score-aware (anisotropic) quantisation with four-bit codes and exact reranking.

Smallest Euclidean distance is largest inner product after centring: -|q - x|^2 / 2 = <q, x> - |x|^2 / 2 - |q|^2 / 2. The
vector part is cut into blocks of a few components, each coded by one of sixteen centroids; the norm part is kept exactly.
Codebooks and codes minimise the score-aware loss, in which the residual parallel to the vector weighs ETA times as much as
the orthogonal one, since it is the parallel part that spoils large inner products. Two four-bit codes share a byte; a query
becomes one table of 256 sums a byte, and a scan adds table entries. The best of a scan are reranked by exact distances in
double precision, in the task that holds the vectors, so only a query's nearest few of each partition are shuffled.

The codebooks are fitted on a bounded sample (MAX_FIT vectors, by a hash of vec_id); every vector is coded and scanned.
Codes are made once and written with their vectors, in rows of up to CHUNK; queries are written by blocks of about QUERY_BLOCK.
Each block is broadcast, scanned against all codes and its nearest appended to a table, before the next one comes; so neither
the plan nor what is broadcast grows with the number of queries.

Defined results: vectors that are null, zero, or hold null or non-finite components take no part, neither do those of another
length than the commonest one (ties: the longer); equal distances go to the smaller vec_id; rows of one vec_id are never
neighbours of it; repeated query rows are one query, and an id with several vectors is one query at the distance of its nearest
vector; an empty table gives no rows.
"""

from __future__ import annotations

import uuid
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from natrep.session import checkpoint_dir

MAX_FIT = 16_384
QUERY_BLOCK = 4096
RERANK = 256
CHUNK = 8192
THRESHOLD = 0.2
CODED = "ids binary, codes binary, half binary, vectors binary"
RESULT = "query_id long, vec_id long, score double"
RANKED = "query_id long, rank int, vec_id long, score double"


def usable(df: DataFrame, key: str = "vec_id", vector: str = "embedding") -> DataFrame:
    """vec_id, v: the rows that take part."""
    v = F.col("v")
    fine = df.select(F.col(key).cast("long").alias("vec_id"), F.col(vector).cast("array<double>").alias("v")).where(
        F.col("vec_id").isNotNull() & (F.size(v) > 0) & F.forall(v, lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) < float("inf"))) & F.exists(v, lambda x: x != 0)
    )
    lengths = fine.groupBy(F.size(v).alias("d")).count().orderBy(F.desc("count"), F.desc("d")).limit(1).collect()
    return fine.where(F.size(v) == (lengths[0]["d"] if lengths else -1))


def _matrix(column: pa.Array) -> np.ndarray:
    flat = column.flatten().to_numpy(zero_copy_only=False)
    return flat.reshape(len(column), -1) if len(column) else np.zeros((0, 0))


class Codebook:
    """Sixteen centroids for each block of components, fitted to the score-aware loss."""

    def __init__(self, sample: np.ndarray, block: int = 2, rounds: int = 6):
        d = sample.shape[1]
        self.mean = sample.mean(axis=0)
        self.pad, self.block = -d % (2 * block), block
        self.blocks = (d + self.pad) // block
        self.eta = max(1.0, (d - 1) * THRESHOLD**2 / (1 - THRESHOLD**2))
        x = self.centred(sample)
        pick = np.random.default_rng(7).choice(len(x), 16, replace=len(x) < 16)
        self.centroids = x[pick].reshape(16, self.blocks, block).transpose(1, 0, 2).copy()
        for _ in range(rounds):
            self._refit(x, self.encode(x, 1))

    def centred(self, vectors: np.ndarray) -> np.ndarray:
        return np.pad(vectors - self.mean, ((0, 0), (0, self.pad)))

    def _parts(self, x: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        parts = x.reshape(len(x), self.blocks, self.block)
        norm = np.linalg.norm(x, axis=1)
        return parts, parts / np.where(norm == 0, 1, norm)[:, None, None]

    def encode(self, x: np.ndarray, sweeps: int = 2) -> np.ndarray:
        """Codes by block: the nearest centroid, then coordinate descent on the score-aware loss."""
        parts, unit = self._parts(x)
        n, rows = len(x), np.arange(len(x))
        error = np.empty((self.blocks, n, 16))
        along = np.empty((self.blocks, n, 16))
        for m in range(self.blocks):
            r = parts[:, m, None, :] - self.centroids[m][None]
            error[m] = (r * r).sum(axis=2)
            along[m] = (r * unit[:, m, None, :]).sum(axis=2)
        code = error.argmin(axis=2)
        total = np.take_along_axis(along, code[:, :, None], 2)[:, :, 0].sum(axis=0)
        for _ in range(sweeps):
            for m in range(self.blocks):
                rest = total - along[m][rows, code[m]]
                code[m] = (error[m] + (self.eta - 1) * (rest[:, None] + along[m]) ** 2).argmin(axis=1)
                total = rest + along[m][rows, code[m]]
        return code.T.astype(np.uint8)

    def _refit(self, x: np.ndarray, code: np.ndarray) -> None:
        parts, unit = self._parts(x)
        decoded = self.centroids[np.arange(self.blocks)[None], code]
        along = ((parts - decoded) * unit).sum(axis=2)
        total = along.sum(axis=1)
        for m in range(self.blocks):
            rest = total - along[:, m]
            for c in range(16):
                mine = code[:, m] == c
                if not mine.any():
                    continue
                u, p = unit[mine, m], parts[mine, m]
                pull = (self.eta - 1) * (rest[mine] + (p * u).sum(axis=1))
                left = mine.sum() * np.eye(self.block) + (self.eta - 1) * (u.T @ u)
                self.centroids[m, c] = np.linalg.solve(left, p.sum(axis=0) + (u * pull[:, None]).sum(axis=0))

    def packed(self, code: np.ndarray) -> np.ndarray:
        """Two codes a byte."""
        return code[:, 0::2] | (code[:, 1::2] << 4)

    def tables(self, query: np.ndarray) -> np.ndarray:
        """256 sums for each byte of a code."""
        q = self.centred(query[None])[0].reshape(self.blocks, self.block)
        one = (self.centroids * q[:, None, :]).sum(axis=2)
        return (one[0::2][:, None, :] + one[1::2][:, :, None]).reshape(self.blocks // 2, 256)


def search(vectors: DataFrame, queries: DataFrame, k: int = 10, rerank: int = RERANK) -> DataFrame:
    """query_id, rank, vec_id, score: the k nearest of every query. Both frames as usable() gives them."""
    spark = vectors.sparkSession
    folder = f"{checkpoint_dir(spark)}/nearest-{uuid.uuid4().hex}"
    queries = queries.select("vec_id", "v").distinct()
    n, nq = vectors.count(), queries.count()
    if not n or not nq:
        return spark.createDataFrame([], RANKED)
    share = int(1_000_000 * min(1.0, MAX_FIT / n)) or 1
    sample = vectors.where(F.pmod(F.xxhash64("vec_id"), F.lit(1_000_000)) < share)
    taken = sample.toPandas()
    if not len(taken):
        taken = vectors.limit(16).toPandas()
    taken = taken.sort_values("vec_id", kind="stable")
    book = Codebook(np.vstack(taken["v"].to_numpy()))
    coded = vectors.mapInArrow(_encode(spark.sparkContext.broadcast(book)), CODED).checkpoint()
    blocks = -(-nq // QUERY_BLOCK)
    block = F.pmod(F.xxhash64("vec_id", F.lit("block")), F.lit(blocks)).cast("int")
    queries.withColumn("block", block).repartition("block").write.partitionBy("block").parquet(f"{folder}/queries")
    for at in range(blocks):
        rows = spark.read.schema("vec_id long, v array<double>, block int").parquet(f"{folder}/queries").where(F.col("block") == at)
        rows = rows.select("vec_id", "v").toPandas().sort_values("vec_id", kind="stable")
        if not len(rows):
            continue
        shared = spark.sparkContext.broadcast((book, rows["vec_id"].to_numpy(), np.vstack(rows["v"].to_numpy())))
        found = coded.mapInArrow(_scan(shared, k, rerank), RESULT)
        ranked = found.withColumn("rank", F.row_number().over(Window.partitionBy("query_id").orderBy("score", "vec_id"))).where(F.col("rank") <= k)
        ranked.select("query_id", "rank", "vec_id", "score").write.mode("append").parquet(f"{folder}/nearest")
        shared.destroy()
    return spark.read.schema(RANKED).parquet(f"{folder}/nearest")


def _encode(shared):
    """Rows of up to CHUNK vectors in the order of their ids: ids, codes by byte, half squared norms, and the vectors, in single
    precision where that is all they have."""

    def encode(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        book = shared.value
        for batch in batches:
            table = pa.Table.from_batches([batch]).sort_by("vec_id").combine_chunks()
            for part in (b for i in range(0, table.num_rows, CHUNK) for b in table.slice(i, CHUNK).to_batches()):
                exact = _matrix(part.column("v"))
                x = book.centred(exact)
                codes = np.ascontiguousarray(book.packed(book.encode(x)).T)
                half = ((x * x).sum(axis=1) / 2).astype("<f4")
                single = exact.astype("<f4")
                kept = single if (single == exact).all() else exact.astype("<f8")
                ids = part.column("vec_id").to_numpy(zero_copy_only=False).astype("<i8")
                yield pa.RecordBatch.from_arrays([pa.array([a.tobytes()], pa.binary()) for a in (ids, codes, half, kept)], names=["ids", "codes", "half", "vectors"])

    return encode


def _scan(shared, k: int, rerank: int):
    def scan(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        book, ids, queries = shared.value
        luts = [book.tables(q).astype(np.float32) for q in queries]
        own = np.append(np.flatnonzero(np.append(True, ids[1:] != ids[:-1])), len(ids)).tolist()  # an id's vectors stand together
        for chunk in (c for batch in batches for c in zip(*(column.to_pylist() for column in batch.columns), strict=True)):
            vec_ids, half = np.frombuffer(chunk[0], "<i8"), np.frombuffer(chunk[2], "<f4")
            codes = np.frombuffer(chunk[1], np.uint8).reshape(-1, len(vec_ids))
            wide = len(chunk[3]) == 8 * len(vec_ids) * queries.shape[1]
            exact = np.frombuffer(chunk[3], "<f8" if wide else "<f4").reshape(len(vec_ids), -1).astype(np.float64)
            out = []
            for a, b in zip(own, own[1:], strict=False):
                query_id, found = int(ids[a]), []
                for lut in luts[a:b]:
                    approx = -half
                    for row, code in zip(lut, codes, strict=True):
                        approx += row[code]
                    approx[vec_ids == query_id] = -np.inf
                    take = min(rerank, len(approx))
                    edge = np.partition(approx, len(approx) - take)[len(approx) - take]
                    sure, tied = np.flatnonzero(approx > edge), np.flatnonzero(approx == edge)
                    found.append(np.concatenate([sure, tied[: take - len(sure)]]))  # among ties the smaller ids come first
                near = found[0] if len(found) == 1 else np.unique(np.concatenate(found))
                near = near[vec_ids[near] != query_id]
                distance = np.sqrt(np.min([((exact[near] - q) ** 2).sum(axis=1) for q in queries[a:b]], axis=0))
                order = np.lexsort((vec_ids[near], distance))[:k]
                out.append((np.full(len(order), query_id), vec_ids[near][order], distance[order]))
            yield pa.RecordBatch.from_arrays([pa.array(np.concatenate(c)) for c in zip(*out, strict=True)], names=["query_id", "vec_id", "score"])

    return scan
