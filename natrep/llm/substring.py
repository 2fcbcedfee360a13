"""Removal of repeated word windows by fixed-block anchors.

A window is WINDOW consecutive words. Every window contains a whole block of WINDOW // 2 words that starts at a multiple of
WINDOW // 2 in its own document; so of two equal windows, each one's reference block is met by a rolling probe of the other.

1. Non-overlapping reference blocks are the index and every rolling block is a probe: both go, packed, to the part that owns
   their hash. A probe that meets a block other than itself is a hit; hits return to their documents.
2. Around each hit the windows that contain it are the extension of the hit. Their 80-bit hashes go to the parts that own
   them, where every window but the earliest (by document, start) is marked; consecutive marked windows are the maximal exact
   repeats.
3. The words that marked windows cover are removed.

A sender first settles what it can: of a block or window that it holds several times it sends one, and marks its own copies
itself. So a passage that a third of all documents share costs a part one entry for each sender, not one for each document.
No pair of documents is ever formed. Texts are shuffled by doc_id only.

Defined results: a null or empty text has no words; a document shorter than a window keeps all its words; of equal windows
at the same doc_id and start (a repeated row) neither is earlier; rows without doc_id are dropped; other columns are ignored;
an empty table gives no rows.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame

from natrep.llm import _exchange as ex
from natrep.llm import _text as tx

WINDOW = 20
#: Text that a sender gathers before it sends.
FLUSH_BYTES = 6 << 20
_SENT = "part int, ids binary, counts binary, hashes binary, tails binary, places binary, flags binary"


_EMPTY = pa.schema([("part", pa.int32()), *((c, pa.binary()) for c in ("ids", "counts", "hashes", "tails", "places", "flags"))])


def _rows(rows: list[tuple]) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(zip(*rows, strict=True), _EMPTY.types, strict=True)], schema=_EMPTY)


class _Gathered:
    """Entries of several slices: hash, document row, place."""

    def __init__(self):
        self.ids: list[np.ndarray] = []
        self.hash: list[np.ndarray] = []
        self.tail: list[np.ndarray] = []
        self.doc: list[np.ndarray] = []
        self.place: list[np.ndarray] = []
        self.docs = self.bytes = 0

    def add(self, ids: np.ndarray, n_bytes: int, hashes: np.ndarray, doc: np.ndarray, place: np.ndarray, tail: np.ndarray | None = None) -> None:
        self.ids.append(ids)
        self.hash.append(hashes)
        self.doc.append((doc + self.docs).astype(np.int32))
        self.place.append(place.astype(np.int32))
        if tail is not None:
            self.tail.append(tail)
        self.docs += len(ids)
        self.bytes += n_bytes

    def arrays(self) -> tuple[np.ndarray, ...]:
        return tuple(np.concatenate(x) if x else np.zeros(0, np.uint64) for x in (self.ids, self.hash, self.doc, self.place, self.tail))


def _send(parts: int, ids: np.ndarray, hashes: np.ndarray, doc: np.ndarray, place: np.ndarray, flags: np.ndarray, tail: np.ndarray, settled: np.ndarray, own: np.ndarray) -> Iterator[pa.RecordBatch]:
    """Entries by part, and what is settled already as (document row, place) pairs in a row without hashes."""
    part = tx.part_of(hashes, parts)
    part -= part % ex.span_for(parts)
    rows = _by_part(part, ids, hashes, doc, place, flags, tail)
    if len(settled):
        rows.append((ex.settled_at(ids, parts), *ex.pack_docs(ids, settled), b"", b"", ex.planes(_deltas(settled, own)), b""))
    if rows:
        yield _rows(rows)


def _by_part(part: np.ndarray, ids: np.ndarray, hashes: np.ndarray, doc: np.ndarray, place: np.ndarray, flags: np.ndarray, tail: np.ndarray) -> list[tuple]:
    order, rows = np.argsort(part, kind="stable"), []
    for p, a, b in ex.runs_of(part[order]):
        mine = order[a:b]
        rows.append((p, *ex.pack_docs(ids, doc[mine]), tx.pack40(hashes[mine]), ex.planes(tail[mine], 5) if len(tail) else b"", ex.planes(_deltas(doc[mine], place[mine])), np.packbits(flags[mine]).tobytes()))
    return rows


def _split(parts: int, bits: int, tails: bool):
    """Rows about a range of parts, by part. bits: flags of an entry; tails: whether they are wanted after."""

    def split(table: pa.Table) -> pa.Table:
        settled = pc.equal(pc.binary_length(table.column("hashes")), 0)
        out, got = [table.filter(settled)], list(_received(table.filter(pc.invert(settled))))
        if got:
            ids, place, hashes, tail = (np.concatenate([g[i] for g in got]) for i in range(4))
            flags = np.concatenate([g[4][: bits * len(g[0])] for g in got]).reshape(-1, bits)
            unique, doc = np.unique(ids, return_inverse=True)
            order = np.lexsort((place, doc))
            tail = tail[order].astype(np.uint64)
            part = tx.part_of(hashes[order] | (tail >> tx.U64(16)) << tx.U64(40), parts)
            out.append(pa.Table.from_batches([_rows(_by_part(part, unique, hashes[order], doc[order], place[order], flags[order], tail if tails else np.zeros(0)))]))
        return pa.concat_tables(out)

    return split


def _deltas(doc: np.ndarray, place: np.ndarray) -> np.ndarray:
    out = place.astype(np.int64)
    out[1:] -= np.where(doc[1:] == doc[:-1], out[:-1], 0)
    return out


def _undeltas(counts: np.ndarray, deltas: np.ndarray) -> np.ndarray:
    total = np.cumsum(deltas)
    first = np.cumsum(counts) - counts
    return total - np.repeat(total[first] - deltas[first], counts)


def _received(table: pa.Table) -> Iterator[tuple[np.ndarray, ...]]:
    for ids, counts, hashes, tails, places, flags in zip(*(table.column(c).to_pylist() for c in ("ids", "counts", "hashes", "tails", "places", "flags")), strict=True):
        n = ex.unplanes(counts)
        place = _undeltas(n, ex.unplanes(places))
        yield np.repeat(ex.unplanes(ids, 8), n), place, tx.unpack40(hashes) if hashes else None, ex.unplanes(tails, 5) if tails else None, np.unpackbits(np.frombuffer(flags, np.uint8)) if flags else None


def _send_blocks(parts: int, block: int):
    """Packs every rolling block of documents that have a window; flags two bits: aligned, and held several times here."""

    def flush(held: _Gathered) -> Iterator[pa.RecordBatch]:
        ids, hashes, doc, place, _ = held.arrays()
        order = np.argsort(hashes, kind="stable")
        sorted_ = hashes[order]
        new = np.append(True, sorted_[1:] != sorted_[:-1]) if len(order) else np.zeros(0, bool)
        first = np.flatnonzero(new)
        size = np.diff(np.append(first, len(order)))
        aligned = np.maximum.reduceat(place[order] % block == 0, first) if len(first) else np.zeros(0, bool)
        entry = np.sort(order[first])  # one for each hash, back in text order
        many, near = np.zeros(len(order), bool), np.zeros(len(order), bool)
        many[order[first]], near[order[first]] = size > 1, aligned
        several = np.zeros(len(order), bool)
        several[order] = np.repeat(size > 1, size)
        own = np.flatnonzero(several)
        flags = np.stack([near[entry], many[entry]], axis=1)
        tail = _window_tail(hashes[entry], np.zeros(1, np.uint64)) if ex.span_for(parts) > 1 else np.zeros(0)  # names the part in a range
        yield from _send(parts, ids, hashes[entry], doc[entry], place[entry], flags, tail, doc[own], place[own])

    @tx.tidy_map
    def send(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held = _Gathered()
        for batch in batches:
            doc_ids = batch.column("doc_id").to_numpy(zero_copy_only=False)
            for row, n, data, off in tx.slices(batch.column("text")):
                w = tx.Words(data, off)
                at = tx.gram_starts(w, block)
                at = at[w.per_doc[w.doc[at]] >= 2 * block]
                held.add(doc_ids[row : row + n], len(data), tx.gram_hashes(w.hash, block)[at], w.doc[at], at - w.first[w.doc[at]])
                if held.bytes >= FLUSH_BYTES:
                    yield from flush(held)
                    held = _Gathered()
        if held.docs:
            yield from flush(held)

    return send


def _meet_blocks(parts: int):
    """Marks (places of hits) by document."""

    @tx.tidy_group
    def run(table: pa.Table) -> pa.Table:
        return _hits(table, parts)

    return run


def _hits(table: pa.Table, parts: int) -> pa.Table:
    out, got = [], []
    for ids, place, hashes, _, flags in _received(table):
        if hashes is None:
            out.append((ids, place))
        else:
            got.append((ids, place, hashes, flags[: 2 * len(place)].reshape(-1, 2)))
    if got:
        ids, place, hashes, flags = (np.concatenate([g[i] for g in got]) for i in range(4))
        order = np.argsort(hashes, kind="stable")
        sorted_ = hashes[order]
        first = np.flatnonzero(np.append(True, sorted_[1:] != sorted_[:-1]))
        size = np.diff(np.append(first, len(order)))
        total = np.add.reduceat(1 + flags[order, 1].astype(np.int64), first)
        aligned = np.maximum.reduceat(flags[order, 0], first) > 0
        hit = order[np.repeat((total > 1) & aligned, size)]
        hit = hit[flags[hit, 1] == 0]
        out.append((ids[hit], place[hit]))
    return _marks(out, parts)


def _marks(found: list[tuple[np.ndarray, np.ndarray]], parts: int) -> pa.Table:
    ids, place = (np.concatenate([f[i] for f in found]) if found else np.zeros(0, np.int64) for i in (0, 1))
    return ex.send_back(ids, place.astype("<i4"), parts)


def _send_windows(parts: int, window: int, block: int):
    """Packs the windows around hits; of equal windows held here only the earliest, marking the others."""

    @tx.tidy_pair
    def send(docs: pa.Table, back: pa.Table) -> pa.Table:
        held, hits = _Gathered(), ex.Marks(back, "<i4")
        doc_ids = docs.column("doc_id").to_numpy()
        some = np.flatnonzero(hits.has(doc_ids))
        for row, n, data, off in tx.slices(docs.column("text").take(pa.array(some))):
            w = tx.Words(data, off)
            change = np.zeros(len(w.doc) + 1, np.int64)
            for k in range(n):
                top = w.per_doc[k] - window
                if top < 0:
                    continue
                at = hits.of(doc_ids[some[row + k]]).astype(np.int64)
                low, high = np.maximum(at - block, 0), np.minimum(at, top)
                low, high = low[low <= high], high[low <= high]
                np.add.at(change, w.first[k] + low, 1)
                np.add.at(change, w.first[k] + high + 1, -1)
            at = np.flatnonzero(np.cumsum(change[:-1]) > 0)
            held.add(doc_ids[some[row : row + n]], len(data), tx.gram_hashes(w.hash, window)[at], w.doc[at], at - w.first[w.doc[at]], tx.gram_hashes(w.hash, window, salt=5)[at])
        ids, hashes, doc, place, tail = held.arrays()
        if not len(hashes):
            return _EMPTY.empty_table()
        order = np.lexsort((place, ids[doc], tail, hashes))
        first, later = _earliest(hashes[order], tail[order], ids[doc][order], place[order])
        entry, own = np.sort(order[first]), np.sort(order[later])
        return pa.Table.from_batches(_send(parts, ids, hashes[entry], doc[entry], place[entry], np.zeros(len(entry), bool), _window_tail(hashes[entry], tail[entry]), doc[own], place[own]), _EMPTY)

    return send


def _window_tail(hashes: np.ndarray, tail: np.ndarray) -> np.ndarray:
    """40 further bits: the 24 high ones of the hash, which pack40 leaves out, and 16 of the second hash."""
    return ((hashes >> tx.U64(40)) << tx.U64(16)) | (tail & tx.U64(0xFFFF))


def _earliest(h: np.ndarray, t: np.ndarray, d: np.ndarray, p: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Of entries sorted by hash, document and place: indices of each hash's first entry, and of those that start later."""
    if not len(h):
        return np.zeros(0, np.int64), np.zeros(0, np.int64)
    first = np.flatnonzero(np.append(True, (h[1:] != h[:-1]) | (t[1:] != t[:-1])))
    head = np.repeat(first, np.diff(np.append(first, len(h))))
    return first, np.flatnonzero((d != d[head]) | (p != p[head]))


def _meet_windows(parts: int):
    """Marks (starts of windows that start earlier too) by document."""

    @tx.tidy_group
    def run(table: pa.Table) -> pa.Table:
        return _later(table, parts)

    return run


def _later(table: pa.Table, parts: int) -> pa.Table:
    out, got = [], []
    for ids, place, hashes, tails, _ in _received(table):
        if hashes is None:
            out.append((ids, place))
        else:
            got.append((ids, place, hashes, tails))
    if got:
        ids, place, hashes, tails = (np.concatenate([g[i] for g in got]) for i in range(4))
        order = np.lexsort((place, ids, tails, hashes))
        _, later = _earliest(hashes[order], tails[order], ids[order], place[order])
        out.append((ids[order][later], place[order][later]))
    return _marks(out, parts)


def covered(n: int, starts: np.ndarray, window: int) -> np.ndarray:
    """Which of n places the windows cover."""
    change = np.zeros(n + 1, np.int64)
    starts = starts[(starts >= 0) & (starts + window <= n)]
    np.add.at(change, starts, 1)
    np.add.at(change, starts + window, -1)
    return np.cumsum(change[:-1]) > 0


def marked_windows(docs: DataFrame, window: int, parts: int) -> DataFrame:
    """By bucket of documents: starts of the windows to remove, as little-endian 32-bit integers."""
    if window % 2:
        raise ValueError("the window must be an even number of words, twice the block")
    block = window // 2
    blocks = ex.routed(docs.mapInArrow(_send_blocks(parts, block), _SENT), parts, _split(parts, 2, False))
    hits = blocks.groupBy("part").applyInArrow(_meet_blocks(parts), ex.BACK)
    windows = ex.routed(ex.meet(docs, hits, parts, _send_windows(parts, window, block), _SENT), parts, _split(parts, 1, True))
    return windows.groupBy("part").applyInArrow(_meet_windows(parts), ex.BACK)


def dedup_windows(docs: DataFrame, window: int = WINDOW, text: bool = False) -> DataFrame:
    """doc_id, n_words, n_removed, kept_sha256 and, if asked for, kept (the words that stay, joined by blanks)."""
    docs = ex.identified(docs)
    parts = ex.parts_for(docs)
    schema = "doc_id long, n_words long, n_removed long, kept_sha256 string" + ", kept string" * text
    kinds = [pa.int64(), pa.int64(), pa.int64(), pa.string(), pa.string()][: 4 + text]
    names = ["doc_id", "n_words", "n_removed", "kept_sha256", "kept"][: 4 + text]

    @tx.tidy_pair
    def apply(docs: pa.Table, back: pa.Table) -> pa.Table:
        starts, doc_ids = ex.Marks(back, "<i4"), docs.column("doc_id").to_numpy()
        marked, out = starts.has(doc_ids), [pa.table([pa.array([], k) for k in kinds], names=names)]
        for row, n, data, off in tx.slices(docs.column("text")):
            w = tx.Words(data, off)
            drop = np.zeros(len(w.doc), bool)
            for k in np.flatnonzero(marked[row : row + n]):
                drop[w.first[k] : w.first[k + 1]] = covered(w.per_doc[k], starts.of(doc_ids[row + k]).astype(np.int64), window)
            keep = np.flatnonzero(~drop)
            start, length = w.starts[keep], w.ends[keep] - w.starts[keep] + 1
            flat = tx.ranges(start, length)
            blank = np.cumsum(length) - 1
            flat[blank] = 0
            kept = w.data[flat] if len(flat) else np.zeros(0, np.uint8)
            kept[blank] = 0x20
            size = np.bincount(w.doc[keep], weights=length, minlength=n).astype(np.int64)
            end = np.cumsum(size)
            raw = kept.tobytes()
            texts = [raw[a : max(a, b - 1)] for a, b in zip((end - size).tolist(), end.tolist(), strict=True)]
            columns = [doc_ids[row : row + n], w.per_doc, np.bincount(w.doc[drop], minlength=n), [hashlib.sha256(x).hexdigest() for x in texts], [x.decode("utf-8", "replace") for x in texts] if text else None]
            out.append(pa.table([pa.array(c, k) for c, k in zip(columns, kinds, strict=False)], names=names))
        return pa.concat_tables(out)

    return ex.meet(docs, marked_windows(docs, window, parts), parts, apply, schema)
