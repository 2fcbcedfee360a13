"""The stages of a dump as SQL views, and a table function that cuts payloads."""

from __future__ import annotations

from collections.abc import Iterator

from pyspark.sql import SparkSession
from pyspark.sql import functions as F

from natrep.plans.dump import DumpResult


class ChunkBytes:
    """Rows (chunk_no, data) of a payload cut to size."""

    def eval(self, payload: bytes, size: int) -> Iterator[tuple[int, bytes]]:
        for i in range(0, len(payload or b""), size):
            yield i // size, bytes(payload[i : i + size])


def register(spark: SparkSession) -> None:
    """chunk_bytes(payload, size), to be used with LATERAL."""
    spark.udtf.register("chunk_bytes", F.udtf(ChunkBytes, returnType="chunk_no int, data binary"))


def views(result: DumpResult, prefix: str = "dump_") -> list[str]:
    """Temporary views of the stages; their names."""
    names = []
    for stage in ("local", "view", "keep", "load", "order", "offsets", "windows", "plan", "store"):
        df = getattr(result, stage)
        if df is not None:
            df.createOrReplaceTempView(f"{prefix}{stage}")
            names.append(f"{prefix}{stage}")
    return names
