"""Suffix arrays by induced sorting, and removal of repeated byte strings with them.

`suffix_order` sorts the suffixes of a byte string: they are classified (smaller or larger than the next suffix), the
leftmost smaller ones are found, the strings between those are sorted and named, the string of names is ordered in turn, and
the whole order is induced from it in two linear passes. Each pass works on a bucket at a time with array operations: what a
bucket induces is known once the bucket is complete, and only runs of one byte need a step for each of their bytes. Names
make an alphabet too large for buckets, so the string of names is ordered by doubling its ranks.

`dedup_bytes` removes every byte covered by a string of LENGTH bytes that also starts anywhere else.

1. Every start of a LENGTH-byte window belongs to the window's minimiser, the smallest hash of its GRAM-byte strings. Equal
   windows have equal minimisers, so runs of starts with one minimiser go, packed, to the part that owns it, and only runs
   whose minimiser occurs again return.
2. The bytes of those runs go to the shard of their minimiser; equal runs travel once, with a weight. Each shard's bytes
   get a suffix array and its permuted common prefixes; neighbours that share LENGTH bytes are classes of equal windows, and
   a class of weight two or more marks its starts.
3. Marked starts return to their documents as byte ranges, which are cut out.

A second, shorter length can be judged by the same suffix arrays, for reporting passages too short to be cut: windows are then
those of the shorter length, and their runs carry the bytes that the longer strings need.

A sender settles equal runs that it holds several times itself, so a text that a third of all documents share costs a shard
one entry for each sender. No pair of documents is formed; a shard's bytes are sorted in pieces of about CHUNK_BYTES, no
minimiser being divided.

Defined results: a null or empty text has no bytes and is kept empty; a document shorter than LENGTH loses nothing; repeated
rows are copies of each other; rows of one doc_id with different texts share their ranges; rows without doc_id are dropped;
other columns are ignored; an empty table gives no rows.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from natrep.llm import _exchange as ex
from natrep.llm import _text as tx

LENGTH, GRAM = 400, 64
CHUNK_BYTES = 1 << 20
FLUSH_BYTES = 6 << 20
_HIGH = np.uint64(0xFFFFFFFFFFFFFFFF)


# --- suffix arrays ---------------------------------------------------------------------------------------------------


def _smaller(s: np.ndarray) -> np.ndarray:
    """Which suffixes are smaller than the next one; the last symbol is the unique smallest."""
    step = np.sign(np.diff(s.astype(np.int32)))
    at = np.where(step != 0, np.arange(len(step)), len(step))
    nearest = np.minimum.accumulate(at[::-1])[::-1]
    return np.append(step[nearest] > 0 if len(step) else np.zeros(0, bool), True)


def _dealt(s: np.ndarray, suffixes: np.ndarray, pending: list[list[np.ndarray]]) -> None:
    """Appends the suffixes to the buckets of their first symbols, in order."""
    if not len(suffixes):
        return
    symbol = s[suffixes]
    order = np.argsort(symbol, kind="stable")
    symbol, suffixes = symbol[order], suffixes[order]
    cut = np.flatnonzero(np.append(True, symbol[1:] != symbol[:-1]))
    for a, b, c in zip(cut, np.append(cut[1:], len(symbol)), symbol[cut], strict=True):
        pending[c].append(suffixes[a:b])


def _run(s: np.ndarray, front: np.ndarray, c: int) -> np.ndarray:
    """The suffixes, then those one symbol longer that start with c as well, and so on."""
    found = [front]
    while len(front):
        front = front[front > 0] - 1
        front = front[s[front] == c]
        found.append(front)
    return np.concatenate(found)


def _induced(s: np.ndarray, symbols: int, leftmost: np.ndarray) -> np.ndarray:
    """Order of all suffixes, given that of the leftmost smaller ones (or, of these, any order within a bucket)."""
    seeds: list[list[np.ndarray]] = [[] for _ in range(symbols)]
    _dealt(s, leftmost, seeds)
    none = np.zeros(0, leftmost.dtype)
    coming: list[list[np.ndarray]] = [[] for _ in range(symbols)]
    larger = []
    for c in range(symbols):
        mine = _run(s, np.concatenate(coming[c]), c) if coming[c] else none
        larger.append(mine)
        both = np.concatenate([mine, *seeds[c]])
        before = both[both > 0] - 1
        _dealt(s, before[s[before] > c], coming)
        coming[c] = []
    coming = [[] for _ in range(symbols)]
    coming[0] = [leftmost.dtype.type(len(s) - 1) + none[:0]]
    out = []
    for c in range(symbols - 1, -1, -1):
        mine = _run(s, np.concatenate(coming[c]), c) if coming[c] else none
        both = np.concatenate([mine, larger[c][::-1]])
        before = both[both > 0] - 1
        _dealt(s, before[s[before] < c], coming)
        coming[c] = []
        out.append(both)
    order = np.concatenate(out)[::-1]
    return np.concatenate([np.array([len(s) - 1], leftmost.dtype), order[order != len(s) - 1]])


def _doubled(names: np.ndarray) -> np.ndarray:
    """Order of the suffixes of a string of names, by ranks of twice the length in each round."""
    n = len(names)
    order = np.argsort(names)
    new = np.append(True, names[order][1:] != names[order][:-1])
    start = np.maximum.accumulate(np.where(new, np.arange(n), 0))
    rank = np.empty(n, np.int64)
    rank[order] = start
    open_ = np.flatnonzero(~(new & np.append(new[1:], True)))
    k = 1
    while len(open_):
        mine = order[open_]
        after = mine + k
        second = np.where(after < n, rank[np.minimum(after, n - 1)] + 1, 0)
        key = (rank[mine] << 32) | second
        by = np.argsort(key)
        mine, key = mine[by], key[by]
        order[open_] = mine
        new = np.append(True, key[1:] != key[:-1])
        rank[mine] = open_[np.maximum.accumulate(np.where(new, np.arange(len(open_)), 0))]
        open_ = open_[~(new & np.append(new[1:], True))]
        k *= 2
    return order


def suffix_order(text: np.ndarray) -> np.ndarray:
    """Start positions of the suffixes of a byte string (below 2 GB) in ascending order."""
    n = len(text)
    if not n:
        return np.zeros(0, np.int32)
    s = np.zeros(n + 1, np.uint16)
    s[:n] = text
    s[:n] += 1
    smaller = _smaller(s)
    is_left = np.append(False, smaller[1:] & ~smaller[:-1])
    left = np.flatnonzero(is_left).astype(np.int32)
    rough = _induced(s, 257, left)
    sorted_left = rough[is_left[rough]]
    # The strings from one leftmost smaller suffix to the next, both ends included, are sorted now; equal ones share a name.
    ends = np.empty(n + 1, np.int32)
    ends[left] = np.append(left[1:], n)
    last = np.minimum(ends[sorted_left] + 1, n)
    hashes = tx.byte_run_hashes(text, sorted_left, last) + (ends[sorted_left] == n)
    size = ends[sorted_left] - sorted_left
    new = np.append(True, (hashes[1:] != hashes[:-1]) | (size[1:] != size[:-1]))
    if new.all():
        return _induced(s, 257, sorted_left)[1:]
    name = np.empty(n + 1, np.int32)
    name[sorted_left] = np.cumsum(new) - 1
    return _induced(s, 257, left[_doubled(name[left])])[1:]


def permuted_common_prefixes(text: np.ndarray, order: np.ndarray, cap: int, stride: int = 32) -> np.ndarray:
    """By start position, the bytes (at most cap) that a suffix shares with the one before it in the order, which may be one of
    some suffixes only; others have none.

    A position's value is at least its left neighbour's less one, if the place after the neighbour's predecessor is listed. So
    every stride-th of neighbours is compared in full (up to cap plus stride) and the others only where that bound does not
    settle them.
    """
    n = len(text)
    out = np.zeros(n, np.int64)
    if not len(order):
        return out.astype(np.int32)
    before = np.full(n, -1, np.int64)
    before[order[1:]] = order[:-1]
    listed = np.zeros(n + 1, bool)
    listed[order] = True
    mine = np.flatnonzero(listed[:n])
    follows = np.append(False, (mine[1:] == mine[:-1] + 1) & listed[before[mine[:-1]] + 1] & (before[mine[:-1]] >= 0))
    padded = np.concatenate([text, np.zeros(8, np.uint8)]).astype(np.uint64)
    words = np.zeros(n + 1, np.uint64)
    for j in range(8):
        words |= padded[j : j + n + 1] << tx.U64(8 * j)

    def shared(at: np.ndarray, known: np.ndarray, most: int) -> np.ndarray:
        length, live = known.astype(np.int64), np.flatnonzero(before[at] >= 0)
        while len(live):
            a, b = at[live] + length[live], before[at[live]] + length[live]
            room = np.minimum(n - np.maximum(a, b), most - length[live])
            differ = words[np.minimum(a, n)] ^ words[np.minimum(b, n)]
            low = differ & (~differ + tx.U64(1))
            same = np.where(differ == 0, 8, np.log2(np.maximum(low, tx.U64(1)).astype(np.float64)).astype(np.int64) // 8)
            length[live] += np.minimum(same, np.maximum(room, 0))
            live = live[(differ == 0) & (room > 8)]
        return length

    place = np.arange(len(mine))
    inside = (place - np.maximum.accumulate(np.where(follows, 0, place))) % stride
    sample = mine[inside == 0]
    out[sample] = shared(sample, np.zeros(len(sample), np.int64), cap + stride)
    bound = np.maximum(out[mine[place - inside]] - inside, 0)
    out[mine] = np.minimum(bound, cap)
    rest = np.flatnonzero((bound < cap) & (inside > 0))
    out[mine[rest]] = shared(mine[rest], bound[rest], cap)
    return np.minimum(out, cap).astype(np.int32)


# --- repeated strings ------------------------------------------------------------------------------------------------


def repeated_starts(text: np.ndarray, region: np.ndarray, valid: list[np.ndarray], weight: np.ndarray, lengths: list[int]) -> list[np.ndarray]:
    """For each length, which starts have an equal string of this length elsewhere.

    region: of each byte; valid: for each length, starts whose string ends inside their region; weight: of each region, how
    often it occurs.
    """
    order = suffix_order(text)
    order = order[np.logical_or.reduce(valid)[order]]
    shared = permuted_common_prefixes(text, order, max(lengths))[order]
    found = []
    for length, fine in zip(lengths, valid, strict=True):
        group = np.cumsum(shared < length)
        total = np.bincount(group, weights=np.where(fine[order], weight[region[order]], 0))
        out = np.zeros(len(text), bool)
        out[order] = total[group] > 1
        found.append(out & fine)
    return found


def _sliding_min(h: np.ndarray, w: int) -> np.ndarray:
    """Smallest of each w consecutive values."""
    m = len(h) - w + 1
    if m <= 0:
        return np.zeros(0, h.dtype)
    blocks = np.concatenate([h, np.full(-len(h) % w, _HIGH)]).reshape(-1, w)
    ahead = np.minimum.accumulate(blocks, axis=1).reshape(-1)
    back = np.minimum.accumulate(blocks[:, ::-1], axis=1)[:, ::-1].reshape(-1)
    return np.minimum(back[:m], ahead[w - 1 : w - 1 + m])


def runs(data: np.ndarray, off: np.ndarray, length: int = LENGTH, gram: int = GRAM) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """(minimiser, document, first start, starts) of the runs of a slice, and the frequent small gram hashes with repeats."""
    w = length - gram + 1
    h = tx.byte_gram_hashes(data, gram)
    least = _sliding_min(h, w)
    ok = np.zeros(len(least), np.int8)
    size = np.maximum(np.diff(off) - length + 1, 0)
    at = tx.ranges(off[:-1], size)
    doc = np.repeat(np.arange(len(size)), size)
    del ok
    f = least[at]
    first = np.flatnonzero(np.append(True, (f[1:] != f[:-1]) | (doc[1:] != doc[:-1]))) if len(f) else np.zeros(0, np.int64)
    count = np.diff(np.append(first, len(f)))
    small = h[h < _ceiling(w)]
    return f[first], doc[first], at[first] - off[doc[first]], count, small


def _ceiling(w: int) -> np.uint64:
    """A minimum of w hashes lies below this but for one in ten million."""
    return np.uint64(min(1.0, 16 / w) * 0xFFFFFFFFFFFFF000)


_SENT = "part int, ids binary, counts binary, hashes binary, firsts binary, sizes binary"
_RUN = np.dtype([("f", "<u8"), ("first", "<i4"), ("count", "<i4")])


def shard_of(f: np.ndarray, parts: int) -> np.ndarray:
    """Minimisers are small numbers, so they are hashed again."""
    return tx.part_of(tx.mix(f ^ tx.U64(0xA5A5A5A55A5A5A5A)), parts)


_NAMES = ["part", "ids", "counts", "hashes", "firsts", "sizes"]


def _rows(rows: list[tuple]) -> pa.RecordBatch:
    kinds = [pa.int32(), *[pa.binary()] * 5]
    return pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(zip(*rows, strict=True), kinds, strict=True)], names=_NAMES)


def _by_part(part: np.ndarray, ids: np.ndarray, doc: np.ndarray, f: np.ndarray, first: np.ndarray, count: np.ndarray) -> list[tuple]:
    order, rows = np.argsort(part, kind="stable"), []
    for p, a, b in ex.runs_of(part[order]):
        mine = order[a:b]
        rows.append((p, *ex.pack_docs(ids, doc[mine]), ex.planes(f[mine], 8), ex.planes(first[mine]), ex.planes(count[mine])))
    return rows


def _runs_of_row(ids: bytes, counts: bytes, hashes: bytes, firsts: bytes, sizes: bytes) -> tuple[np.ndarray, np.ndarray, bool]:
    """Document and entry of the runs of a row, and whether they are settled."""
    size = ex.unplanes(sizes).astype(np.int32)
    entry = np.zeros(len(size), _RUN)
    entry["first"], entry["count"] = ex.unplanes(firsts), np.abs(size)
    settled = bool(len(size) and size[0] < 0)
    entry["f"] = np.frombuffer(hashes, "<u8") if settled else ex.unplanes(hashes, 8).view(np.uint64)
    return ex.unpack_docs(ids, counts), entry, settled


def _split_runs(parts: int):
    """Rows about a range of parts, by part."""

    def split(table: pa.Table) -> pa.Table:
        found = [_runs_of_row(*row) for row in zip(*(table.column(c).to_pylist() for c in _NAMES[1:]), strict=True)]
        settled = np.array([f[2] for f in found], bool)
        out, got = [table.filter(pa.array(settled))], [f for f in found if not f[2]]
        if got:
            ids, entry = (np.concatenate([g[i] for g in got]) for i in (0, 1))
            unique, doc = np.unique(ids, return_inverse=True)
            order = np.argsort(doc, kind="stable")
            f, first, count = (np.ascontiguousarray(entry[c][order]) for c in ("f", "first", "count"))
            out.append(pa.Table.from_batches([_rows(_by_part(shard_of(f, parts), unique, doc[order], f, first, count))]))
        return pa.concat_tables(out)

    return split


def _send_runs(parts: int, length: int, gram: int):
    """Packs runs by the part of their minimiser; those known to be met again here are settled (a row of full hashes)."""

    def flush(held: list[tuple]) -> Iterator[pa.RecordBatch]:
        ids = np.concatenate([x[0] for x in held])
        shift = np.cumsum([0, *(len(x[0]) for x in held)])[:-1]
        f, first, count, small = (np.concatenate([x[i] for x in held]) for i in (1, 3, 4, 5))
        doc = np.concatenate([x[2] + s for x, s in zip(held, shift, strict=True)])
        small = np.sort(small)
        twice = np.unique(small[1:][small[1:] == small[:-1]])
        known = np.isin(f, twice) | (f >= _ceiling(length - gram + 1))
        sent = np.sort(np.unique(f, return_index=True)[1])
        part = shard_of(f[sent], parts)
        part -= part % ex.span_for(parts)
        rows = _by_part(part, ids, doc[sent], f[sent], first[sent], np.where(known[sent], 0, count[sent]))
        if len(own := np.flatnonzero(known)):
            rows.append((ex.settled_at(ids, parts), *ex.pack_docs(ids, doc[own]), f[own].astype("<u8").tobytes(), ex.planes(first[own]), ex.planes(-count[own].astype(np.int64) & 0xFFFFFFFF)))
        if rows:
            yield _rows(rows)

    @tx.tidy_map
    def send(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held, size = [], 0
        for batch in batches:
            doc_ids = batch.column("doc_id").to_numpy(zero_copy_only=False)
            for row, n, data, off in tx.slices(batch.column("text")):
                held.append((doc_ids[row : row + n], *runs(data, off, length, gram)))
                size += len(data)
                if size >= FLUSH_BYTES:
                    yield from flush(held)
                    held, size = [], 0
        if held:
            yield from flush(held)

    return send


def _meet_runs(parts: int):
    """The runs whose minimiser occurs again, by document."""

    @tx.tidy_group
    def run(table: pa.Table) -> pa.Table:
        return _again(table, parts)

    return run


def _again(table: pa.Table, parts: int) -> pa.Table:
    got, out = [], []
    for row in zip(*(table.column(c).to_pylist() for c in _NAMES[1:]), strict=True):
        ids, entry, settled = _runs_of_row(*row)
        (out if settled else got).append((ids, entry))
    if got:
        ids, entry = (np.concatenate([g[i] for g in got]) for i in (0, 1))
        order = np.argsort(entry["f"], kind="stable")
        f, known = entry["f"][order], entry["count"][order] == 0
        first = np.flatnonzero(np.append(True, f[1:] != f[:-1]))
        size = np.diff(np.append(first, len(f)))
        again = order[np.repeat(np.add.reduceat(1 + known, first) > 1, size)]
        again = again[entry["count"][again] > 0]
        out.append((ids[again], entry[again]))
    ids, runs_ = (np.concatenate([x[i] for x in out]) if out else np.zeros(0, np.int64 if not i else _RUN) for i in (0, 1))
    return ex.send_back(ids, runs_, parts)


_REGIONS = "part int, f long, doc_id long, first int, starts int, weight int, body binary"
_REGION = pa.schema([("part", pa.int32()), ("f", pa.int64()), ("doc_id", pa.int64()), ("first", pa.int32()), ("starts", pa.int32()), ("weight", pa.int32()), ("body", pa.binary())])
#: A range of a passage that is reported only; one of the longer length has -1 - low for low.
_RANGE = np.dtype([("low", "<i4"), ("high", "<i4")])


def _send_regions(parts: int, length: int, passage: int):
    """Rows of region bytes by shard; a region held several times goes once, its places being settled (a null body, and the
    region's size in place of f)."""

    @tx.tidy_pair
    def send(docs: pa.Table, back: pa.Table) -> pa.Table:
        held, runs_ = {}, ex.Marks(back, _RUN)
        doc_ids, texts = docs.column("doc_id").to_numpy(), docs.column("text")
        for k in np.flatnonzero(runs_.has(doc_ids)).tolist():
            body = (texts[k].as_py() or "").encode()
            for f, first, count in np.sort(runs_.of(doc_ids[k]), order="first").tolist():
                piece = body[first : first + count + length - 1]
                if len(piece) >= count + passage - 1:
                    held.setdefault((f, piece), []).append((int(doc_ids[k]), first, count))
        turn, rows = int(ex.bucket_of(doc_ids[:1], parts)[0]) if len(doc_ids) else 0, []
        shards = shard_of(np.array([f for f, _ in held], np.uint64), parts).tolist()
        for ((f, body), places), part in zip(held.items(), shards, strict=True):
            signed = f - (1 << 64) if f >> 63 else f
            several = len(places) > 1
            rows.append((part, signed, *places[0], 1 + several, body))
            if several:
                rows.extend((turn, len(body), d, a, m, 0, None) for d, a, m in places)
        columns = zip(*rows, strict=True) if rows else [[]] * 7
        return pa.table([pa.array(c, k) for c, k in zip(columns, _REGION.types, strict=True)], schema=_REGION)

    return send


def _sort_shard(parts: int, length: int, passage: int, chunk: int = CHUNK_BYTES):
    """Byte ranges of the repeated strings of a shard, by document."""
    lengths = sorted({length, passage})

    @tx.tidy_group
    def sort(table: pa.Table) -> pa.Table:
        ids, low, high = [], [], []

        def found(n: int, doc_id: np.ndarray, a: np.ndarray, b: np.ndarray) -> None:
            ids.append(doc_id), low.append(a if n < length else -1 - a), high.append(b)

        weights = table.column("weight").to_numpy()
        settled = table.filter(pa.array(weights == 0))
        size, doc_id, first, starts = (settled.column(c).to_numpy().astype(np.int64) for c in ("f", "doc_id", "first", "starts"))
        for n in lengths:
            inside = np.minimum(starts, size - n + 1)
            some = inside > 0
            found(n, doc_id[some], first[some], (first + inside - 1 + n)[some])
        table = table.filter(pa.array(weights > 0)).select(["f", "doc_id", "first", "starts", "weight", "body"]).sort_by("f").combine_chunks()
        f = table.column("f").to_numpy()
        size = np.fromiter((len(x.as_buffer()) if x.is_valid else 0 for x in table.column("body")), np.int64, table.num_rows)
        edges = np.append(np.flatnonzero(np.append(True, f[1:] != f[:-1])), len(f)) if len(f) else np.zeros(1, np.int64)
        total, begin = np.append(0, np.cumsum(size)), 0
        while begin < len(edges) - 1:
            end = int(np.searchsorted(total[edges], total[edges[begin]] + chunk, "right")) - 1
            end = max(end, begin + 1)
            part = table.slice(edges[begin], edges[end] - edges[begin])
            _chunk(part, lengths, found)
            begin = end
        marks = np.zeros(sum(map(len, ids)), _RANGE)
        marks["low"], marks["high"] = np.concatenate(low), np.concatenate(high)
        return ex.send_back(np.concatenate(ids), marks, parts)

    return sort


def _chunk(part: pa.Table, lengths: list[int], found) -> None:
    column = lambda c: part.column(c).to_numpy().astype(np.int64)
    distinct: dict[tuple[int, bytes], int] = {}
    f, bodies = column("f").tolist(), part.column("body").to_pylist()
    which = np.array([distinct.setdefault((a, b), len(distinct)) for a, b in zip(f, bodies, strict=True)], np.int64)
    weight = np.bincount(which, weights=column("weight")).astype(np.int64)
    starts = np.zeros(len(distinct), np.int64)
    starts[which] = column("starts")
    size = np.array([len(b) for _, b in distinct], np.int64)
    text = np.frombuffer(b"".join(b for _, b in distinct), np.uint8)
    region = np.repeat(np.arange(len(size)), size)
    offset = np.cumsum(size) - size
    inside = np.arange(len(text)) - offset[region]
    valid = [inside < np.minimum(starts, size - n + 1)[region] for n in lengths]
    members = np.argsort(which, kind="stable")
    low = np.searchsorted(which[members], np.arange(len(size)))
    count = np.bincount(which, minlength=len(size))
    for n, marked in zip(lengths, repeated_starts(text, region, valid, weight, lengths), strict=True):
        edge = np.diff(np.concatenate([[0], marked, [0]]).astype(np.int8))
        a, b = np.flatnonzero(edge > 0), np.flatnonzero(edge < 0)  # runs of marked starts, which never leave a region: its end is not valid
        owner = region[a]
        rows = members[tx.ranges(low[owner], count[owner])]
        rep = np.repeat(np.arange(len(a)), count[owner])
        doc_id, first, single = column("doc_id")[rows], column("first")[rows], column("weight")[rows] == 1
        begin = first + (a - offset[owner])[rep]
        end = first + (b - offset[owner])[rep] - 1 + n
        found(n, doc_id[single], begin[single], end[single])


def repeated_ranges(docs: DataFrame, length: int, gram: int, parts: int, passage: int | None = None) -> DataFrame:
    """By bucket of documents: byte ranges (they may overlap) covered by strings that also start elsewhere."""
    short = passage or length
    sent = ex.routed(docs.mapInArrow(_send_runs(parts, short, gram), _SENT), parts, _split_runs(parts))
    kept = sent.groupBy("part").applyInArrow(_meet_runs(parts), ex.BACK)
    regions = ex.meet(docs, kept, parts, _send_regions(parts, length, short), _REGIONS)
    return regions.groupBy("part").applyInArrow(_sort_shard(parts, length, short), ex.BACK)


def dedup_bytes(docs: DataFrame, length: int = LENGTH, gram: int = GRAM, text: bool = False, passage: int | None = None) -> DataFrame:
    """doc_id, n_bytes, n_removed, n_spans, kept_sha256 (of the remaining bytes) and, if asked for, kept (what
    remains as a text, without characters that were cut in two). passage: a shorter length, for n_passage, the bytes that
    strings of that length cover which also start elsewhere; they are only counted."""
    if passage is not None and not gram <= passage < length:
        raise ValueError(f"a passage is shorter than {length} bytes, and not than {gram}")
    docs = ex.identified(docs)
    parts = ex.parts_for(docs)
    fields = [("doc_id", pa.int64()), ("n_bytes", pa.int64()), ("n_removed", pa.int64()), ("n_spans", pa.int64()), ("kept_sha256", pa.string()), *[("n_passage", pa.int64())] * (passage is not None), *[("kept", pa.string())] * text]
    schema = ", ".join(f"{name} {'string' if kind == pa.string() else 'long'}" for name, kind in fields)

    @tx.tidy_pair
    def apply(docs: pa.Table, back: pa.Table) -> pa.Table:
        cuts, doc_ids = ex.Marks(back, _RANGE), docs.column("doc_id").to_numpy()
        marked, out = cuts.has(doc_ids), [[] for _ in fields]
        for k, value in enumerate(docs.column("text")):
            body = (value.as_py() or "").encode()
            low, high = (cuts.of(doc_ids[k])[c].astype(np.int64) for c in ("low", "high")) if marked[k] else (np.zeros(0, np.int64),) * 2
            long = low < 0
            spans = _union(-1 - low[long], high[long], len(body))
            kept, at, removed = [], 0, 0
            for a, b in spans:
                kept.append(body[at:a])
                at, removed = b, removed + b - a
            rest = b"".join([*kept, body[at:]]) if spans else body
            row = [int(doc_ids[k]), len(body), removed, len(spans), hashlib.sha256(rest).hexdigest()]
            if passage is not None:
                row.append(sum(b - a for a, b in _union(low[~long], high[~long], len(body))))
            if text:
                row.append(rest.decode("utf-8", "ignore"))
            for column, x in zip(out, row, strict=True):
                column.append(x)
        return pa.table([pa.array(c, kind) for c, (_, kind) in zip(out, fields, strict=True)], names=[name for name, _ in fields])

    return ex.meet(docs, repeated_ranges(docs, length, gram, parts, passage), parts, apply, schema)


def _union(low: np.ndarray, high: np.ndarray, n: int) -> list[tuple[int, int]]:
    if not len(low):
        return []
    low, high = np.minimum(low, n), np.minimum(high, n)
    order = np.argsort(low, kind="stable")
    low, high = low[order], np.maximum.accumulate(high[order])
    new = np.append(True, low[1:] > high[:-1])
    ends = np.append(np.flatnonzero(new)[1:] - 1, len(low) - 1)
    return [(a, b) for a, b in zip(low[new].tolist(), high[ends].tolist(), strict=True) if a < b]
