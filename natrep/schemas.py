"""Row layouts that the stages exchange; a stage asserts what it needs of its input."""

from __future__ import annotations

from pyspark.sql import DataFrame

BUFFERS = "rank int, region bigint, payload binary"
CHUNKS = "rank int, region bigint, chunk_no int, len int, data binary"
LOCAL = "rank int, fp string, len int, copies bigint, first_region bigint, first_chunk int"
VIEW = "fp string, freq bigint, ranks array<int>, d int"
KEEP = "rank int, fp string, verdict string, fanout int"
LOAD = "rank int, dist int, chunks bigint, bytes bigint"
ORDER = "rank int, pos int"
OFFSETS = "dst int, src int, dist int, off bigint, slots bigint"
PLAN = "src int, dst int, dist int, fp string, slot bigint"
STORE = "home int, fp string, role string, src int, slot bigint"


def expect(df: DataFrame, *columns: str) -> DataFrame:
    missing = [c for c in columns if c not in df.columns]
    if missing:
        raise ValueError(f"columns {missing} are missing; there are {df.columns}")
    return df
