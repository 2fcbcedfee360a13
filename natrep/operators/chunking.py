"""Buffers to fixed-size chunks, chunks to fingerprints."""

from __future__ import annotations

from collections.abc import Callable, Iterator

import pandas as pd
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from natrep.functions import BITS, HASHES
from natrep.schemas import CHUNKS, expect


def split(buffers: DataFrame, size: int, pad: bool = False, engine: str = "native") -> DataFrame:
    """Chunks of size bytes; the last of a region is shorter, or filled with zero bytes if pad. Empty regions give none.

    The native engine slices in place, so a payload is read once and never copied beside its chunks; the arrow engine is for
    regions of many megabytes, whose chunks it streams.
    """
    if size < 1:
        raise ValueError("a chunk needs at least one byte")
    buffers = expect(buffers, "rank", "region", "payload").where(F.octet_length("payload") > 0)
    if engine == "arrow":
        return buffers.select("rank", "region", "payload").mapInArrow(_slicer(size, pad), CHUNKS)
    last = F.floor((F.octet_length("payload") - 1) / size).cast("int")

    def piece(i: Column) -> Column:
        data = F.substring(F.col("payload"), i * size + 1, F.lit(size))
        if pad:
            data = F.rpad(data, F.lit(size), F.lit(b"\0"))
        return F.struct(i.alias("chunk_no"), F.octet_length(data).alias("len"), data.alias("data"))

    return buffers.select("rank", "region", F.inline(F.transform(F.sequence(F.lit(0), last), piece)))


def _slicer(size: int, pad: bool) -> Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]]:
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for rank, region, payload in zip(*(batch.column(c) for c in ("rank", "region", "payload")), strict=True):
                view = memoryview(payload.as_buffer())
                for at in range(0, len(view), size * 4096):
                    pieces = [bytes(view[i : i + size]) for i in range(at, min(len(view), at + size * 4096), size)]
                    if pad:
                        pieces = [p.ljust(size, b"\0") for p in pieces]
                    n = len(pieces)
                    yield pa.RecordBatch.from_arrays(
                        [pa.array([rank.as_py()] * n, pa.int32()), pa.array([region.as_py()] * n, pa.int64()), pa.array(range(at // size, at // size + n), pa.int32()), pa.array(map(len, pieces), pa.int32()), pa.array(pieces, pa.binary())],
                        names=["rank", "region", "chunk_no", "len", "data"],
                    )

    return run


def as_pages(buffers: DataFrame) -> DataFrame:
    """Every region is one chunk (a memory page, a record image)."""
    expect(buffers, "rank", "region", "payload")
    return buffers.where(F.octet_length("payload") > 0).select("rank", "region", F.lit(0).alias("chunk_no"), F.octet_length("payload").alias("len"), F.col("payload").alias("data"))


def fingerprint(chunks: DataFrame, algo: str | Callable[[bytes], str] = "sha1") -> DataFrame:
    """Adds fp. algo: a built-in hash by name, or a function from bytes to text, which runs as a vectorised UDF."""
    expect(chunks, "data")
    if callable(algo):
        return chunks.withColumn("fp", _user_hash(algo)("data"))
    if algo not in HASHES:
        raise ValueError(f"unknown hash {algo}: {sorted(HASHES)}")
    return chunks.withColumn("fp", HASHES[algo](F.col("data")))


def _user_hash(algo: Callable[[bytes], str]):
    @F.pandas_udf(T.StringType())
    def own(data: pd.Series) -> pd.Series:
        return data.map(algo)

    return own


def collision_risk(n: float | Column, bits: int | str) -> float | Column:
    """Expected number of pairs of different chunks with one fingerprint. n: how many chunks, a column of doubles if counted."""
    bits = BITS[bits] if isinstance(bits, str) else bits
    return n * n / 2.0 ** (bits + 1)


def verify_no_collision(fingerprinted: DataFrame) -> DataFrame:
    """fp, n_contents: fingerprints that stand for more than one content (none, if all is well)."""
    return fingerprinted.groupBy("fp").agg(F.count_distinct(F.sha2("data", 256)).alias("n_contents")).where("n_contents > 1")
