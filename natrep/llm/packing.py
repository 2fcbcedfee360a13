"""Packing of tokenised documents into fixed windows by best-fit decreasing.

Overlong documents are first cut into full windows, which need no placing. The remainders are placed longest first into the
tightest open window that still holds them; a segment tree over remaining capacities finds it in a logarithmic number of
steps. Placing is done per Spark partition of narrow piece rows (no token moves), so nothing is collected and the work
scales with the partitions; every partition holds many thousand pieces, for which best fit leaves almost nothing open.

Defined results: a null or empty text is one piece that holds the end id alone; repeated rows are packed each for itself, rows
without doc_id too (their pieces have none); an empty table gives no rows; further columns are ignored; equal lengths are placed by doc_id, then start.
"""

from __future__ import annotations

import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from natrep.llm import _text as tx

PIECES = "doc_id long, start long, length long, ids_crc32 long, doc_tokens long"
PACKED = f"{PIECES}, sequence_id long, offset long"
CACHE_WORDS = 1_200_000

#: White space; ASCII letters; other ASCII; bytes that may belong with either neighbour.
_CLASSES = np.full(256, 2, np.uint8)
_CLASSES[tx.WHITE] = 0
for _span in ("az", "AZ"):
    _CLASSES[ord(_span[0]) : ord(_span[1]) + 1] = 1
_CLASSES[128:] = _CLASSES[ord("'")] = _GLUE = 3

_encoders: dict[str, _WordEncoder] = {}


class _WordEncoder:
    """Ids of words, remembered by hash.

    The tokenizer drops white space, never joins across it, and always divides an ASCII letter from an ASCII sign other than
    the apostrophe, so words are cut there; it lower-cases, so letters are lowered first unless a combining sign may follow.
    Words of a slice that spells a special token are cut at white space only and taken as they are.
    """

    def __init__(self, path: str):
        from tokenizers import Tokenizer

        self.tokenizer = Tokenizer.from_file(path)
        suffix = getattr(self.tokenizer.model, "end_of_word_suffix", None) or "\0"
        vocabulary = self.tokenizer.get_vocab(with_added_tokens=True)
        self.ends_word = np.zeros(max(vocabulary.values()) + 1, bool)
        self.ends_word[[i for t, i in vocabulary.items() if t.endswith(suffix)]] = True
        self.forget()

    def forget(self) -> None:
        self.hashes, self.rows = np.zeros(0, np.uint64), np.zeros(0, np.int64)  # sorted by hash; twelve times smaller than a dict
        self.recent: dict[int, int] = {}
        self.size = 0
        self.pool, self.used = np.zeros(1 << 16, np.uint32), 0
        self.start, self.length = np.zeros(1 << 16, np.int64), np.zeros(1 << 16, np.int64)

    def _ids(self, texts: list[str]) -> tuple[np.ndarray, np.ndarray]:
        """(ids, length by text)."""
        found = [e.ids for e in self.tokenizer.encode_batch_fast(texts, add_special_tokens=False)]
        lengths = np.fromiter(map(len, found), np.int64, len(found))
        return np.fromiter((x for e in found for x in e), np.uint32, int(lengths.sum())), lengths

    def _line_ids(self, texts: list[str]) -> tuple[np.ndarray, np.ndarray]:
        """The same for words of letters alone, which make one pre-token each: many in a call, told apart by the end-of-word ids."""
        ids, _ = self._ids([" ".join(texts[i : i + 64]) for i in range(0, len(texts), 64)])
        ends = np.flatnonzero(self.ends_word[ids]) + 1
        return (ids, np.diff(ends, prepend=0)) if len(ends) == len(texts) else self._ids(texts)

    def learn(self, hashes: list[int], texts: list[str]) -> None:
        plain = [t.isalpha() and max(t) < "\u0130" for t in texts]
        for kind, find in ((True, self._line_ids), (False, self._ids)):
            mine = [i for i, x in enumerate(plain) if x is kind]
            if not mine:
                continue
            flat, lengths = find([texts[i] for i in mine])
            first = self.size
            while len(self.start) < first + len(mine):
                self.start, self.length = (np.concatenate([x, np.zeros_like(x)]) for x in (self.start, self.length))
            while len(self.pool) < self.used + len(flat):
                self.pool = np.concatenate([self.pool, np.zeros_like(self.pool)])
            self.pool[self.used : self.used + len(flat)] = flat
            self.start[first : first + len(mine)] = self.used + np.cumsum(lengths) - lengths
            self.length[first : first + len(mine)] = lengths
            self.used += len(flat)
            self.recent.update(zip((hashes[i] for i in mine), range(first, first + len(mine)), strict=True))
            self.size += len(mine)

    def merge(self) -> None:
        """Recent words join the sorted ones."""
        n = len(self.recent)
        hashes = np.concatenate([self.hashes, np.fromiter(self.recent, np.uint64, n)])
        order = np.argsort(hashes)
        self.hashes, self.rows = hashes[order], np.concatenate([self.rows, np.fromiter(self.recent.values(), np.int64, n)])[order]
        self.recent = {}

    def find(self, unique: np.ndarray) -> np.ndarray:
        """Row of each hash, -1 if it is new."""
        if len(self.hashes):
            at = np.minimum(np.searchsorted(self.hashes, unique), len(self.hashes) - 1)
            row = np.where(self.hashes[at] == unique, self.rows[at], -1)
        else:
            row = np.full(len(unique), -1)
        rest = np.flatnonzero(row < 0)
        if self.recent and len(rest):
            get = self.recent.get
            row[rest] = [get(h, -1) for h in unique[rest].tolist()]
        return row

    def encode(self, data: np.ndarray, off: np.ndarray, end_id: int) -> tuple[np.ndarray, np.ndarray]:
        """(ids, first id of each document and the end) of a slice, end id after each document."""
        if b"<|" in data.tobytes():
            w = tx.Words(data, off)
        else:
            alone = np.append(data[1:] < 128, True)
            w = tx.Words(np.where(alone, tx.LOWER[data], data), off, classes=_CLASSES, glue=_GLUE)
        unique, at, inverse = np.unique(w.hash, return_index=True, return_inverse=True)
        if self.size + len(unique) > CACHE_WORDS:
            self.forget()
        row = self.find(unique)
        new = np.flatnonzero(row < 0)
        if len(new):
            raw = w.data.tobytes()
            spans = at[new]
            texts = [raw[a:b].decode("utf-8", "replace") for a, b in zip(w.starts[spans].tolist(), w.ends[spans].tolist(), strict=True)]
            self.learn(unique[new].tolist(), texts)
            row[new] = self.find(unique[new])
            if len(self.recent) > max(20_000, len(self.hashes) // 8):
                self.merge()
        index = row[inverse]
        lengths = self.length[index]
        ids = self.pool[tx.ranges(self.start[index], lengths)]
        per_doc = np.bincount(w.doc, weights=lengths, minlength=w.n_docs).astype(np.int64) + 1
        first = np.concatenate([[0], np.cumsum(per_doc)])
        out = np.full(first[-1], end_id, np.uint32)
        out[np.arange(len(ids)) + np.repeat(w.doc, lengths)] = ids
        return out, first


def _encoder(path: str) -> _WordEncoder:
    if path not in _encoders:
        _encoders[path] = _WordEncoder(path)
    return _encoders[path]


def pieces(docs: DataFrame, tokenizer: str, window: int = 2048, end_id: int = 1) -> DataFrame:
    """One row for each full window of a document and for what remains of it."""

    @tx.tidy_map
    def cut(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        encoder = _encoder(tokenizer)
        for batch in batches:
            doc_ids = batch.column("doc_id")
            for row, n, data, off in tx.slices(batch.column("text")):
                ids, first = encoder.encode(data, off, end_id)
                total = np.diff(first)
                count = -(-total // window)
                doc = np.repeat(np.arange(n), count)
                start = tx.ranges(np.zeros(n, np.int64), count) * window
                length = np.minimum(window, total[doc] - start)
                raw, begin = memoryview(ids.astype("<u4").tobytes()), (first[doc] + start) * 4
                crc = [zlib.crc32(raw[a:b]) for a, b in zip(begin.tolist(), (begin + 4 * length).tolist(), strict=True)]
                yield pa.RecordBatch.from_arrays(
                    [doc_ids.take(pa.array(row + doc)), *(pa.array(x) for x in (start, length, np.array(crc, np.int64), total[doc]))],
                    names=["doc_id", "start", "length", "ids_crc32", "doc_tokens"],
                )

    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text")).mapInArrow(cut, PIECES)


class CapacityTree:
    """Segment tree whose leaves are remaining capacities; an inner node counts the open windows below it."""

    def __init__(self, window: int):
        self.leaves = 1 << (window + 1).bit_length()
        self.count = [0] * (2 * self.leaves)
        self.open: list[list[int]] = [[] for _ in range(window + 1)]

    def add(self, capacity: int, item: int) -> None:
        self.open[capacity].append(item)
        node = capacity + self.leaves
        while node:
            self.count[node] += 1
            node >>= 1

    def take(self, size: int) -> tuple[int, int] | None:
        """Removes the tightest window of at least this capacity: (capacity, item)."""
        count, node = self.count, size + self.leaves
        while not count[node]:
            while node & 1:
                node >>= 1
            if not node:
                return None
            node += 1
        while node < self.leaves:
            node = 2 * node if count[2 * node] else 2 * node + 1
        capacity = node - self.leaves
        item = self.open[capacity].pop()
        while node:
            count[node] -= 1
            node >>= 1
        return capacity, item


def best_fit_decreasing(lengths: list[int], window: int) -> tuple[list[int], list[int]]:
    """(window, offset) of each length; lengths come longest first."""
    tree, where, offset, opened = CapacityTree(window), [], [], 0
    for size in lengths:
        found = tree.take(size)
        capacity, item = found if found else (window, opened)
        opened += not found
        where.append(item)
        offset.append(window - capacity)
        if capacity > size:
            tree.add(capacity - size, item)
    return where, offset


def pack(parts: DataFrame, window: int = 2048) -> DataFrame:
    """Adds sequence_id and offset to pieces. Sequence ids are unique over the result."""

    @tx.tidy_map
    def place(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        table = pa.Table.from_batches(list(batches)) if (batches := [b for b in batches if b.num_rows]) else None
        if table is None:
            return
        base = TaskContext.get().partitionId() << 32
        table = table.sort_by([("length", "descending"), ("doc_id", "ascending"), ("start", "ascending")])
        where, offset = best_fit_decreasing(table.column("length").to_pylist(), window)
        table = table.append_column("sequence_id", pa.array(np.array(where, np.int64) + base)).append_column("offset", pa.array(offset, pa.int64()))
        yield from table.to_batches(max_chunksize=50_000)

    return parts.hint("rebalance", "doc_id").mapInArrow(place, PACKED)


def pack_documents(docs: DataFrame, tokenizer: str, window: int = 2048, end_id: int = 1) -> DataFrame:
    return pack(pieces(docs, tokenizer, window, end_id), window)
