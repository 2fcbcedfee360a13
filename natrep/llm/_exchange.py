"""Packed exchanges: numbers about documents travel to the part that owns a hash, and marks travel back by document.

A sender packs what it knows about some megabytes of text into one row a part: document ids, entries per document, and the
numbers of the entries as byte planes, which compress well. A receiver gets all rows of its part, whose number grows with the
data while the size of a part does not.

Beyond DIRECT parts a sender would have a row for every few entries. There it addresses ranges of parts, about as many as a
range has parts; the rows of a range meet (in several tasks, if they are many), are gathered to SPLIT_BYTES and leave again by
part. So entries cross the network twice, but rows stay of kilobytes whatever the number of parts.
"""

from __future__ import annotations

import gc
import math
import time
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from natrep.llm import _text as tx

#: Bytes of text for each part of an exchange.
PART_BYTES = 8 << 20
#: Parts that a sender addresses one by one.
DIRECT = 4096
#: Packed bytes of a range that are split together, and those for each task of a range.
SPLIT_BYTES, TASK_BYTES = 64 << 20, 256 << 20


def parts_for(docs: DataFrame, text: str = "text", part_bytes: int = PART_BYTES) -> int:
    total = docs.agg(F.sum(F.octet_length(text).cast("long"))).collect()[0][0] or 0
    return int(min(1 << 23, max(4, -(-total // part_bytes))))


def span_for(parts: int) -> int:
    """Parts of a range; ranges start at its multiples."""
    return 1 if parts <= DIRECT else math.isqrt(parts - 1) + 1


def runs_of(keys: np.ndarray) -> Iterator[tuple[int, int, int]]:
    """(key, from, to) of equal neighbours."""
    cut = np.flatnonzero(np.append(True, keys[1:] != keys[:-1])) if len(keys) else np.zeros(0, np.int64)
    yield from zip(keys[cut].tolist(), cut.tolist(), [*cut[1:].tolist(), len(keys)][: len(cut)], strict=True)


def routed(rows: DataFrame, parts: int, split: Callable[[pa.Table], pa.Table], by: str = "part") -> DataFrame:
    """Rows by part. They come by the first part of its range if there are ranges; then split() gives, of rows of one range,
    those of its parts."""
    span = span_for(parts)
    if span == 1:
        return rows
    place, tasks = F.floor(F.col(by) / span), max(1, span * PART_BYTES // TASK_BYTES)
    met = rows.repartition(place, F.pmod(F.xxhash64("ids"), F.lit(tasks))).sortWithinPartitions(place)

    @tx.tidy_map
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held, size, last = [], 0, None
        for batch in batches:
            for now, a, b in runs_of(batch.column(by).to_numpy(zero_copy_only=False) // span):
                if held and (now != last or size >= SPLIT_BYTES):
                    yield from split(pa.Table.from_batches(held)).to_batches()
                    held, size = [], 0
                held.append(batch.slice(a, b - a))
                size, last = size + held[-1].nbytes, now
        if held:
            yield from split(pa.Table.from_batches(held)).to_batches()

    return met.mapInArrow(run, rows.schema)


def planes(values: np.ndarray, width: int = 4) -> bytes:
    """Little-endian integers, all first bytes before all second bytes and so on."""
    whole = 8 if width > 4 else 4
    raw = np.ascontiguousarray(values.astype(f"<u{whole}")).view(np.uint8).reshape(len(values), whole)
    return np.ascontiguousarray(raw[:, :width].T).tobytes()


def unplanes(blob: bytes, width: int = 4) -> np.ndarray:
    raw = np.frombuffer(blob, np.uint8).reshape(width, -1)
    out = np.zeros((raw.shape[1], 8 if width > 4 else 4), np.uint8)
    out[:, :width] = raw.T
    return out.reshape(-1).view("<u8" if width > 4 else "<u4").astype(np.int64)


def pack_docs(doc_ids: np.ndarray, doc: np.ndarray) -> tuple[bytes, bytes]:
    """(ids of the documents that have entries, entries of each); doc is sorted."""
    has, count = np.unique(doc, return_counts=True)
    return planes(doc_ids[has].astype(np.int64).view(np.uint64), 8), planes(count)


def unpack_docs(ids: bytes, counts: bytes) -> np.ndarray:
    """Document id of every entry."""
    return np.repeat(unplanes(ids, 8), unplanes(counts))


BACK = "bucket int, ids binary, counts binary, marks binary"
_BACK = pa.schema([("bucket", pa.int32()), ("ids", pa.binary()), ("counts", pa.binary()), ("marks", pa.binary())])


def bucket_of(doc_ids: np.ndarray, buckets: int) -> np.ndarray:
    """The same as bucket(), for arrays."""
    return ((doc_ids % 2147483629 * 1103515245) >> 16) % buckets


def settled_at(doc_ids: np.ndarray, parts: int) -> int:
    """The part that takes what a sender has settled: any would do, so each flush has its own, by its first document."""
    return int(bucket_of(doc_ids[:1], parts)[0])


def bucket(doc_id: str, buckets: int) -> F.Column:
    """Documents of about one part's text, which are brought together with what is known about them."""
    return F.pmod(F.shiftright(F.pmod(F.col(doc_id), F.lit(2147483629)) * F.lit(1103515245), 16), F.lit(buckets)).cast("int")


def send_back(doc_ids: np.ndarray, marks: np.ndarray, buckets: int, span: int | None = None) -> pa.Table:
    """One row for each bucket (or range of buckets) that has marks: its documents, marks of each, and the marks."""
    if not len(doc_ids):
        return _BACK.empty_table()
    home = bucket_of(doc_ids, buckets)
    home -= home % (span or span_for(buckets))
    order = np.lexsort((doc_ids, home))
    home, doc_ids, marks = home[order], doc_ids[order], marks[order]
    rows: list[list] = [[], [], [], []]
    for at, a, b in runs_of(home):
        ids, counts = np.unique(doc_ids[a:b], return_counts=True)
        for column, x in zip(rows, (at, planes(ids.view(np.uint64), 8), planes(counts), marks[a:b].tobytes()), strict=True):
            column.append(x)
    return pa.table([pa.array(c, k) for c, k in zip(rows, _BACK.types, strict=True)], schema=_BACK)


def split_back(buckets: int) -> Callable[[pa.Table], pa.Table]:
    """Rows of BACK about a range of buckets, by bucket."""

    def split(table: pa.Table) -> pa.Table:
        ids = [unpack_docs(i, n) for i, n in zip(table.column("ids").to_pylist(), table.column("counts").to_pylist(), strict=True)]
        marks = b"".join(table.column("marks").to_pylist())
        ids = np.concatenate(ids)
        return send_back(ids, np.frombuffer(marks, np.dtype(f"V{len(marks) // len(ids)}")), buckets, 1)

    return split


class Marks:
    """Marks of the documents of a bucket."""

    def __init__(self, table: pa.Table, dtype):
        found = [(unpack_docs(i, n), np.frombuffer(m, dtype)) for i, n, m in zip(*(table.column(c).to_pylist() for c in ("ids", "counts", "marks")), strict=True)]
        ids, marks = (np.concatenate([f[k] for f in found]) if found else np.zeros(0, np.int64 if not k else dtype) for k in (0, 1))
        order = np.argsort(ids, kind="stable")
        self.marks = marks[order]
        self.ids, first = np.unique(ids[order], return_index=True)
        self.first = np.append(first, len(ids))

    def of(self, doc_id: int) -> np.ndarray:
        i = int(np.searchsorted(self.ids, doc_id))
        return self.marks[self.first[i] : self.first[i + 1]] if i < len(self.ids) and self.ids[i] == doc_id else self.marks[:0]

    def has(self, doc_ids: np.ndarray) -> np.ndarray:
        return np.isin(doc_ids, self.ids)


def meet(docs: DataFrame, marks: DataFrame, buckets: int, run, schema: str) -> DataFrame:
    """run(documents of a bucket, rows of BACK about it) for every bucket."""
    left = docs.withColumn("bucket", bucket("doc_id", buckets)).groupBy("bucket")
    return left.cogroup(routed(marks, buckets, split_back(buckets), "bucket").groupBy("bucket")).applyInArrow(run, schema)


def identified(docs: DataFrame) -> DataFrame:
    """doc_id and text, without rows that have no doc_id."""
    return docs.where(F.col("doc_id").isNotNull()).select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))


def release(spark: SparkSession, parts: int) -> None:
    """Lets Spark drop the files of shuffles that nothing refers to any more; otherwise they stay until the driver happens to
    collect its garbage. For jobs that write as much in a step as the cluster should hold in all; those of a few parts go on
    without waiting. Results do not depend on it."""
    if parts < 16:
        return
    for _ in range(3):  # what a plan holds is found after the plan, and dropped by a thread of its own
        gc.collect()
        spark.sparkContext._jvm.System.gc()
        time.sleep(0.4)
