"""Benchmark decontamination by edit distance: random-walk embeddings, bit-sampling buckets, exact verification.

A passage is contaminated if some run of its words is within SHARE of an item's length (in words, by edit distance over
words) of the item. Texts and items are compared as words of white-space text in lower case (A to Z).

1. Candidate windows have the item's size. A text within t edits of an item holds one of the item's t + 1 disjoint blocks
   unchanged, so a window is looked at where a block is met, at the place that the block implies; blocks are found by their
   hash in one rolling pass. A window that lacks more than t of the item's words, or of its different words, is left here.
2. Each window and its item are embedded by the same random walks: a walk copies the word it stands on and a random bit of
   (step, word) says whether it moves on, so that equal words after an insertion or deletion come into step again and edit
   distance becomes Hamming distance. Every repetition samples the same few places of both walks, drawn in proportion to the
   pair's own length, so that what else is looked at does not matter; a pair that agrees on all of them in any repetition is
   a candidate.
3. Candidates are verified by the exact edit distance of the item to the best run of words about the window, which also
   gives the run's bounds. Of overlapping runs of an item the closest stays (ties: the earlier).

The items go to the tasks in blocks of at most ITEM_BYTES of text, so the broadcast is bounded; documents are never shuffled
by content, and no pair of documents or windows is formed. A common word pair costs a look-up, not a join.

Items of fewer than MIN_WORDS words have too few places to sample: all their candidate windows are verified.

Defined results: null or empty texts and items have no words and match nothing; repeated items are reported each; repeated rows are judged each for itself; rows without
doc_id are dropped; an empty benchmark leaves every text as it is; an empty table gives no rows.
"""

from __future__ import annotations

from bisect import bisect
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from natrep.llm import _exchange as ex
from natrep.llm import _text as tx

SHARE = 0.2
MIN_WORDS = 8
REPEATS, SAMPLED = 64, 2
ITEM_BYTES = 8 << 20
#: Windows that are looked at together.
CHUNK = 4096


class Items:
    """Words, blocks and embeddings of some benchmark items."""

    def __init__(self, ids: list[int], texts: list[str], share: float = SHARE):
        raw = [t.encode() for t in texts]
        off = np.concatenate([[0], np.cumsum([len(t) for t in raw])]).astype(np.int64)
        w = tx.Words(np.frombuffer(b"".join(raw), np.uint8), off, lower=True)
        pick = [k for k in range(len(ids)) if w.per_doc[k]]
        self.ids = np.array([ids[k] for k in pick], np.int64)
        self.words = [w.hash[w.first[k] : w.first[k + 1]] for k in pick]
        self.edits = [int(share * len(x)) for x in self.words]
        blocks: dict[int, list[tuple[int, int, int]]] = {}
        for i, (x, t) in enumerate(zip(self.words, self.edits, strict=True)):
            size = len(x) // (t + 1)
            grams = tx.gram_hashes(x, size)
            for j in range(t + 1):
                blocks.setdefault(size, []).append((int(grams[j * size]), i, j * size))
        self.blocks = {}
        for size, found in blocks.items():
            found.sort()
            h, item, place = (np.array(c, d) for c, d in zip(zip(*found, strict=True), (np.uint64, np.int64, np.int64), strict=True))
            sieve = np.zeros(1 << 16, bool)
            sieve[h >> tx.U64(48)] = True
            self.blocks[size] = (h, item, place, sieve)
        pairs = np.unique(np.concatenate([self.salted(np.full(len(x), i), x) for i, x in enumerate(self.words)])) if pick else np.zeros(0, np.uint64)
        self.vocabulary = pairs
        self.different = np.array([len(np.unique(x)) for x in self.words], np.int64)

    @staticmethod
    def salted(item: np.ndarray, words: np.ndarray) -> np.ndarray:
        return tx.mix(words + tx.mix(item.astype(np.uint64) + tx.U64(99)))

    def windows(self, w: tx.Words) -> tuple[np.ndarray, np.ndarray]:
        """Windows that can be within the item's edits: rows of item, first word (it may overhang the document) and document,
        and the bounds of the words about each."""
        items, starts = [], []
        for size, (h, item, place, sieve) in self.blocks.items():
            grams = tx.gram_hashes(w.hash, size)
            at = np.flatnonzero(sieve[grams >> tx.U64(48)])
            at = at[w.doc[at] == w.doc[at + size - 1]]
            low, high = np.searchsorted(h, grams[at]), np.searchsorted(h, grams[at], "right")
            hit = tx.ranges(low, high - low)
            block = np.repeat(at, high - low)
            items.append(item[hit])
            starts.append(np.stack([block - place[hit], w.doc[block]], axis=1))
        if not items or not sum(map(len, items)):
            return np.zeros((0, 3), np.int64), np.zeros((0, 2), np.int64)
        found = np.unique(np.column_stack([np.concatenate(items), np.concatenate(starts)]), axis=0)
        item, start, doc = found.T
        length, edits = np.array([len(x) for x in self.words])[item], np.array(self.edits)[item]
        low = np.maximum(start - edits, w.first[doc])
        high = np.minimum(start + length + edits, w.first[doc + 1])
        keep = []
        for i in range(0, len(item), CHUNK):
            part = slice(i, i + CHUNK)
            span = high[part] - low[part]
            window = np.repeat(np.arange(len(span)), span)
            key = self.salted(np.repeat(item[part], span), w.hash[tx.ranges(low[part], span)])
            at = np.minimum(np.searchsorted(self.vocabulary, key), len(self.vocabulary) - 1)
            known = self.vocabulary[at] == key
            has = np.bincount(window[known], minlength=len(span))
            different = np.bincount(np.unique(window[known] * len(self.vocabulary) + at[known]) // len(self.vocabulary), minlength=len(span))
            keep.append((has >= length[part] - edits[part]) & (different >= self.different[item[part]] - edits[part]))
        keep = np.concatenate(keep)
        return found[keep], np.stack([low[keep], high[keep]], axis=1)


def walk(words: np.ndarray, lengths: np.ndarray, steps: int, seed: int) -> np.ndarray:
    """Random-walk embedding of strings (rows padded to one width): the word under each step, 0 past the end."""
    n, width = words.shape
    at, rows = np.zeros(n, np.int64), np.arange(n)
    out = np.zeros((n, steps), np.uint64)
    for step in range(steps):
        inside = at < lengths
        x = np.where(inside, words[rows, np.minimum(at, width - 1)], tx.U64(0))
        out[:, step] = x
        at += inside & ((tx.mix(x ^ tx.U64((seed << 20) + step + 1)) & tx.U64(1)) == 1)
    return out


def sampled_alike(a: np.ndarray, b: np.ndarray, repeats: int = REPEATS, sampled: int = SAMPLED) -> np.ndarray:
    """Which rows of two word matrices (one width, 0 past the end) fall in one bucket in some repetition."""
    length_a, length_b = (a != 0).sum(axis=1), (b != 0).sum(axis=1)
    reach = 2 * np.maximum(np.minimum(length_a, length_b), 1)  # a walk stands two steps on a word
    alike = np.zeros(len(a), bool)
    for r in range(repeats):
        rest = np.flatnonzero(~alike)
        if not len(rest):
            break
        places = (np.random.default_rng(r).random(sampled) * reach[rest, None]).astype(np.int64)
        last = int(places.max()) + 1
        x, y = (np.take_along_axis(walk(z[rest], n[rest], last, r), places, axis=1) for z, n in ((a, length_a), (b, length_b)))
        alike[rest] = ((x == y) & (x != 0)).all(axis=1)
    return alike


def best_run(item: np.ndarray, words: np.ndarray) -> tuple[int, int, int]:
    """(edit distance, start, end) of the run of words nearest to the item; ties: the earliest end, then the longest run."""

    def rows(x: np.ndarray, y: np.ndarray, free: bool) -> np.ndarray:
        places = np.arange(len(y) + 1)
        row = np.zeros(len(y) + 1, np.int64) if free else places.copy()
        for i, word in enumerate(x, 1):
            new = row + 1
            new[1:] = np.minimum(new[1:], row[:-1] + (y != word))
            new[0] = i
            row = np.minimum.accumulate(new - places) + places
        return row

    ends = rows(item, words, True)
    end = int(ends.argmin())
    back = rows(item[::-1], words[:end][::-1], False)
    size = len(back) - 1 - int(back[::-1].argmin())
    return int(ends[end]), end - size, end


def find_runs(items: Items, data: np.ndarray, off: np.ndarray) -> tuple[tx.Words, list[tuple[int, int, int, int, int]]]:
    """(document, item, first word, words, distance) of the contaminated runs of a slice, words counted in the document."""
    w = tx.Words(data, off, lower=True)
    found, spans = items.windows(w)
    if not len(found):
        return w, []
    width = max(len(x) for x in items.words)
    runs: dict[tuple[int, int], list[tuple[int, int, int]]] = {}
    for begin in range(0, len(found), CHUNK):
        part = found[begin : begin + CHUNK].tolist()
        a, b = np.zeros((len(part), width), np.uint64), np.zeros((len(part), width), np.uint64)
        for r, (i, start, doc) in enumerate(part):
            own = w.hash[max(start, w.first[doc]) : min(start + len(items.words[i]), w.first[doc + 1])]
            a[r, : len(own)], b[r, : len(items.words[i])] = own, items.words[i]
        short = (b != 0).sum(axis=1) < MIN_WORDS
        alike = short.copy()
        alike[~short] = sampled_alike(a[~short], b[~short])
        for r in np.flatnonzero(alike).tolist():
            i, _, doc = part[r]
            low, high = spans[begin + r].tolist()
            distance, start, end = best_run(items.words[i], w.hash[low:high])
            if distance <= items.edits[i]:
                runs.setdefault((doc, i), []).append((distance, low + start - int(w.first[doc]), end - start))
    out = []
    for (doc, i), mine in sorted(runs.items()):
        taken: list[tuple[int, int]] = []
        for distance, start, size in sorted(set(mine)):
            at = bisect(taken, (start, start + size))
            if (not at or taken[at - 1][1] <= start) and (at == len(taken) or start + size <= taken[at][0]):
                taken.insert(at, (start, start + size))
                out.append((doc, i, start, size, distance))
    return w, out


_RUN = pa.list_(pa.struct([("item_id", pa.int64()), ("first_word", pa.int64()), ("n_words", pa.int64()), ("distance", pa.int64())]))


def _mark(items: Items):
    @tx.tidy_map
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for row, n, data, off in tx.slices(batch.column("text")):
                own: list[list] = [[] for _ in range(n)]
                for doc, i, first, size, distance in find_runs(items, data, off)[1]:
                    own[doc].append({"item_id": int(items.ids[i]), "first_word": first, "n_words": size, "distance": distance})
                before = batch.column("runs").slice(row, n).to_pylist()
                yield pa.RecordBatch.from_arrays([batch.column("doc_id").slice(row, n), batch.column("text").slice(row, n), pa.array([(x or []) + y for x, y in zip(before, own, strict=True)], _RUN)], names=["doc_id", "text", "runs"])

    return run


_MARKED = "doc_id long, text string, runs array<struct<item_id:long,first_word:long,n_words:long,distance:long>>"


def _blocks(benchmark: DataFrame, share: float) -> Iterator[Items]:
    """The items, some megabytes of their texts at a time."""
    items = benchmark.where(F.col("item_id").isNotNull() & (F.octet_length("text") > 0)).select(F.col("item_id").cast("long").alias("item_id"), F.col("text").cast("string").alias("text"))
    total = items.agg(F.coalesce(F.sum(F.octet_length("text").cast("long")), F.lit(0))).collect()[0][0]
    blocks = max(1, -(-total // ITEM_BYTES))
    for at in range(blocks):
        rows = sorted(items.where(F.pmod(F.xxhash64("item_id"), F.lit(blocks)) == at).collect(), key=lambda r: (r["item_id"], r["text"]))
        found = Items([r["item_id"] for r in rows], [r["text"] for r in rows], share)
        if len(found.ids):
            yield found


def mark(docs: DataFrame, benchmark: DataFrame, share: float = SHARE) -> DataFrame:
    """doc_id, text, runs: the contaminated runs of each document."""
    out = ex.identified(docs).withColumn("runs", F.from_json(F.lit("[]"), "array<struct<item_id:long,first_word:long,n_words:long,distance:long>>"))
    for items in _blocks(benchmark, share):
        out = out.mapInArrow(_mark(items), _MARKED)
    return out


@tx.tidy_map
def _cut(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Texts without the contaminated runs; what stands before and after a run is kept as it is."""
    for batch in batches:
        runs, texts = batch.column("runs").to_pylist(), batch.column("text")
        hit = [k for k, r in enumerate(runs) if r]
        cut: dict[int, str] = {}
        for row, n, data, off in tx.slices(texts.take(pa.array(hit, pa.int64()))):
            w = tx.Words(data, off)
            raw = data.tobytes()
            for k in range(n):
                drop = np.zeros(int(w.per_doc[k]), bool)
                for r in runs[hit[row + k]]:
                    drop[r["first_word"] : r["first_word"] + r["n_words"]] = True
                edge = np.diff(np.concatenate([[0], drop, [0]]).astype(np.int8))
                at, kept = int(off[k]), []
                for a, b in zip(np.flatnonzero(edge > 0), np.flatnonzero(edge < 0), strict=True):
                    kept.append(raw[at : w.starts[w.first[k] + a]])
                    at = int(w.ends[w.first[k] + b - 1])
                cut[hit[row + k]] = b"".join([*kept, raw[at : off[k + 1]]]).decode("utf-8", "replace")
        text = pa.array([cut.get(k, x) for k, x in enumerate(texts.to_pylist())], pa.string()) if cut else texts
        yield pa.RecordBatch.from_arrays([batch.column("doc_id"), text, batch.column("runs")], names=["doc_id", "text", "runs"])


def clean(marked: DataFrame) -> DataFrame:
    """doc_id, text (without the contaminated runs), runs."""
    return marked.mapInArrow(_cut, _MARKED)


def uncontaminated(docs: DataFrame, benchmark: DataFrame, share: float = SHARE) -> DataFrame:
    """The rows of docs, all columns, that hold no benchmark item. Narrow passes, one for each block of items."""
    for items in _blocks(benchmark, share):
        docs = docs.mapInArrow(_without(items), docs.schema)
    return docs


def _without(items: Items):
    @tx.tidy_map
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for row, n, data, off in tx.slices(batch.column("text")):
                fine = np.ones(n, bool)
                fine[[r[0] for r in find_runs(items, data, off)[1]]] = False
                yield batch.slice(row, n).filter(pa.array(fine))

    return run
