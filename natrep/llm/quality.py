"""Quality classifier: logistic regression over hashed word n-grams, trained by follow-the-regularised-leader.

Tokens are runs of letters, of digits or of other signs (lower case), so that signs attached to words are words of their own;
features are single tokens and pairs, a pair of equal tokens being one shared feature. A document is the sparse vector of
log(1 + count), scaled to length one, and is scored by a sparse dot product with the weights.

The model learns from a bounded sample: at most about MAX_TRAIN labelled rows, chosen by a hash of doc_id. The sample's
vectors are made on the executors, trained in one task whose input that bound limits, and only the weights (4 * 2**BITS
bytes) reach the driver and are broadcast. Scoring is one narrow pass over all texts.

Defined results: a null or empty text has no features and gets the score of the intercept; labels that are null or name no
document are not learnt from; with no label at all every score is 0.5; repeated rows are scored each for itself; an empty
table gives no rows; other columns (lang, source, n_chars, labels) are never read by the score.
"""

from __future__ import annotations

import math
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from natrep.llm import _text as tx

BITS = 18
MAX_TRAIN = 8192
FOLDS, THRESHOLD = 5, 0.3

_CLASSES = np.full(256, 3, np.uint8)
_CLASSES[tx.WHITE] = 0
for _span in ("az", "AZ"):
    _CLASSES[ord(_span[0]) : ord(_span[1]) + 1] = 1
_CLASSES[128:] = 1
_CLASSES[ord("0") : ord("9") + 1] = 2


def features(data: np.ndarray, off: np.ndarray, bits: int = BITS) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(document, feature, value) of the sparse vectors of a slice, by document and feature."""
    w = tx.Words(data, off, lower=True, classes=_CLASSES)
    pairs = tx.gram_starts(w, 2)
    two = tx.gram_hashes(w.hash, 2, salt=77)[pairs]
    two = np.where(w.hash[pairs] == w.hash[pairs + 1], tx.U64(0x51ED270B0A1F39C1), two)
    slot = np.concatenate([w.hash, two]) >> tx.U64(64 - bits)
    doc = np.concatenate([w.doc, w.doc[pairs]])
    key, count = np.unique((doc.astype(np.int64) << bits) | slot.astype(np.int64), return_counts=True)
    doc, value = key >> bits, np.log1p(count)
    norm = np.sqrt(np.bincount(doc, weights=value * value, minlength=w.n_docs))
    return doc, key & ((1 << bits) - 1), value / norm[doc]


def ftrl(rows: list[tuple[np.ndarray, np.ndarray, float]], bits: int = BITS, epochs: int = 4, alpha: float = 1.0, beta: float = 1.0, l1: float = 0.02, l2: float = 0.05) -> np.ndarray:
    """Weights, the last one being the intercept."""
    size = (1 << bits) + 1
    z, n = np.zeros(size), np.zeros(size)

    def weights(i: np.ndarray) -> np.ndarray:
        zi = z[i]
        w = -(zi - np.sign(zi) * l1) / ((beta + np.sqrt(n[i])) / alpha + l2)
        return np.where(np.abs(zi) <= l1, 0.0, w)

    for _ in range(epochs):
        for index, value, label in rows:
            i, x = np.append(index, size - 1), np.append(value, 1.0)
            w = weights(i)
            p = 1 / (1 + math.exp(-max(-35.0, min(35.0, float(w @ x)))))
            g = (p - label) * x
            root = np.sqrt(n[i])
            z[i] += g - (np.sqrt(n[i] + g * g) - root) / alpha * w
            n[i] += g * g
    return weights(np.arange(size)).astype(np.float32)


def held_out(doc_id: str = "doc_id") -> F.Column:
    return F.coalesce(F.crc32(F.col(doc_id).cast("string")) % FOLDS == 0, F.lit(False))


def train(docs: DataFrame, labels: DataFrame, max_rows: int = MAX_TRAIN, bits: int = BITS) -> np.ndarray:
    known = labels.where(F.col("quality").isNotNull() & F.col("doc_id").isNotNull() & ~held_out()).select(F.col("doc_id").cast("long").alias("doc_id"), F.col("quality").cast("double").alias("label"))
    share = int(1_000_000 * min(1.0, max_rows / max(1, known.count())))
    chosen = known.where(F.pmod(F.xxhash64("doc_id"), F.lit(1_000_000)) < share)

    @tx.tidy_map
    def vectors(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            ids, label = batch.column("doc_id"), batch.column("label")
            for row, n, data, off in tx.slices(batch.column("text")):
                doc, index, value = features(data, off, bits)
                cut = np.searchsorted(doc, np.arange(n + 1))
                index, value = index.astype("<i4"), value.astype("<f4")
                yield pa.RecordBatch.from_arrays(
                    [ids.slice(row, n), label.slice(row, n), pa.array([index[a:b].tobytes() for a, b in zip(cut, cut[1:], strict=False)], pa.binary()), pa.array([value[a:b].tobytes() for a, b in zip(cut, cut[1:], strict=False)], pa.binary())],
                    names=["doc_id", "label", "index", "value"],
                )

    @tx.tidy_map
    def learn(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        rows = []
        for b in batches:
            for i, y, at, v in zip(b["doc_id"].to_pylist(), b["label"].to_pylist(), b["index"], b["value"], strict=True):
                rows.append((i, (np.frombuffer(at.as_buffer(), "<i4"), np.frombuffer(v.as_buffer(), "<f4"), y)))
        rows.sort(key=lambda r: ((r[0] * 0x9E3779B97F4A7C15) & 0xFFFFFFFFFFFFFFFF, r[1][2]))  # an order that is the same everywhere
        yield pa.RecordBatch.from_arrays([pa.array([ftrl([r for _, r in rows], bits).tobytes()], pa.binary())], names=["weights"])

    sample = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").join(F.broadcast(chosen), "doc_id").select("doc_id", "label", "text")
    sparse = sample.mapInArrow(vectors, "doc_id long, label double, index binary, value binary")
    found = sparse.repartition(1).mapInArrow(learn, "weights binary").collect()
    return np.frombuffer(found[0][0], np.float32) if found else np.zeros((1 << bits) + 1, np.float32)


def score(docs: DataFrame, weights: np.ndarray, bits: int = BITS, keep: tuple[str, ...] = ()) -> DataFrame:
    """doc_id, held_out, score and predicted, and the columns named by keep."""
    model = docs.sparkSession.sparkContext.broadcast(weights)
    source = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.coalesce("text", F.lit("")).alias("text"), held_out().alias("held_out"), *[F.col(c).alias(f"keep_{c}") for c in keep])
    schema = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in source.schema if f.name != "text") + ", score double"

    @tx.tidy_map
    def dot(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        w = model.value.astype(np.float64)
        for batch in batches:
            names = [c for c in batch.schema.names if c != "text"]
            for row, n, data, off in tx.slices(batch.column("text")):
                doc, index, value = features(data, off, bits)
                total = np.bincount(doc, weights=w[index] * value, minlength=n) + w[-1]
                out = 1 / (1 + np.exp(-np.clip(total, -35, 35)))
                yield pa.RecordBatch.from_arrays([*(batch.column(c).slice(row, n) for c in names), pa.array(out)], names=[*names, "score"])

    scored = source.mapInArrow(dot, schema)
    return scored.select("doc_id", "held_out", "score", (F.col("score") >= THRESHOLD).cast("int").alias("predicted"), *[F.col(f"keep_{c}").alias(c) for c in keep])


def classify(docs: DataFrame, labels: DataFrame, max_rows: int = MAX_TRAIN, bits: int = BITS, keep: tuple[str, ...] = ()) -> DataFrame:
    return score(docs, train(docs, labels, max_rows, bits), bits, keep)


def accepted(docs: DataFrame, weights: np.ndarray, bits: int = BITS, threshold: float = THRESHOLD) -> DataFrame:
    """The rows of docs, all columns, whose text scores at least the threshold. One narrow pass."""
    model = docs.sparkSession.sparkContext.broadcast(weights)

    @tx.tidy_map
    def choose(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        w = model.value.astype(np.float64)
        for batch in batches:
            for row, n, data, off in tx.slices(batch.column("text")):
                doc, index, value = features(data, off, bits)
                total = np.bincount(doc, weights=w[index] * value, minlength=n) + w[-1]
                yield batch.slice(row, n).filter(pa.array(1 / (1 + np.exp(-np.clip(total, -35, 35))) >= threshold))

    return docs.mapInArrow(choose, docs.schema)
