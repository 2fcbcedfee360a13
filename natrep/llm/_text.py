"""Vectorised text primitives shared by the training-data operators.

Everything works on Arrow batches cut into slices of a few megabytes, so the memory of a Python worker does not depend on
how many rows Spark puts in a batch. Hashes are polynomials over 64-bit integers with a finaliser; they name words, word
runs and byte runs, and equal content always has equal hashes whatever the batch, partition or machine.
"""

from __future__ import annotations

import ctypes
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc

SLICE_BYTES = 1 << 20
U64 = np.uint64
_BASE = 0x9E3779B97F4A7C15 | 1
_WORD_BASE = 0xC2B2AE3D27D4EB4F | 1
_MASK = (1 << 64) - 1

_rng = np.random.default_rng(20240229)
BYTE_CODE = _rng.integers(1, 1 << 63, 256, dtype=np.uint64) | U64(1)
WHITE = np.zeros(256, bool)
WHITE[[0x20, 0x09, 0x0A, 0x0B, 0x0C, 0x0D]] = True
LOWER = np.arange(256, dtype=np.uint8)
LOWER[ord("A") : ord("Z") + 1] += 32
_LOWER, _SOLID = LOWER.tobytes(), (~WHITE).astype(np.uint8).tobytes()


class _Powers:
    """Powers of an odd base and of its inverse modulo 2**64, grown on demand."""

    def __init__(self, base: int):
        self.base, self.inverse = base, pow(base, -1, 1 << 64)
        self.up = self.down = np.ones(1, np.uint64)

    def get(self, n: int) -> tuple[np.ndarray, np.ndarray]:
        if len(self.up) < n:
            size = -(-n // 65_536) * 65_536
            for name, base in (("up", self.base), ("down", self.inverse)):
                x = np.full(size, base & _MASK, np.uint64)
                x[0] = 1
                setattr(self, name, np.cumprod(x, dtype=np.uint64))
        return self.up[:n], self.down[:n]


_byte_powers, _word_powers = _Powers(_BASE), _Powers(_WORD_BASE)


def mix(h: np.ndarray) -> np.ndarray:
    """Finaliser: every input bit reaches every output bit."""
    h = h ^ (h >> U64(32))
    h = h * U64(0xD6E8FEB86659FD93)
    h = h ^ (h >> U64(29))
    h = h * U64(0xBF58476D1CE4E5B9)
    return h ^ (h >> U64(32))


def slices(column: pa.Array, limit: int = SLICE_BYTES) -> Iterator[tuple[int, int, np.ndarray, np.ndarray]]:
    """(first row, rows, bytes, offsets) of pieces of a string or binary column; a null counts as empty."""
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    if column.null_count:
        column = pc.fill_null(column, b"" if pa.types.is_binary(column.type) or pa.types.is_large_binary(column.type) else "")
    n = len(column)
    if not n:
        return
    large = pa.types.is_large_string(column.type) or pa.types.is_large_binary(column.type)
    _, offsets, data = column.buffers()
    off = np.frombuffer(offsets, np.int64 if large else np.int32)[column.offset : column.offset + n + 1].astype(np.int64)
    raw = np.frombuffer(data, np.uint8) if data is not None and data.size else np.zeros(0, np.uint8)
    first = 0
    while first < n:
        last = int(np.searchsorted(off, off[first] + limit, "right")) - 1
        last = min(max(last, first + 1), n)
        yield first, last - first, raw[off[first] : off[last]], off[first : last + 1] - off[first]
        first = last


class Words:
    """Words of a slice: byte positions, document index and 64-bit hash."""

    __slots__ = ("data", "doc", "ends", "first", "hash", "n_docs", "per_doc", "starts")

    def __init__(self, data: np.ndarray, off: np.ndarray, lower: bool = False, classes: np.ndarray | None = None, glue: int | None = None):
        """classes: by byte, 0 for white space; a word also ends where the class changes, but not next to class glue."""
        self.data = data = np.frombuffer(data.tobytes().translate(_LOWER), np.uint8) if lower else data
        self.n_docs = len(off) - 1
        n = len(data)
        inner = off[1:-1]
        inner = inner[(inner > 0) & (inner < n)]
        if classes is None:
            solid = np.frombuffer(b"\0" + data.tobytes().translate(_SOLID) + b"\0", np.int8)
            edges = np.flatnonzero(solid[1:] != solid[:-1])  # starts and ends by turns
            if len(split := inner[(solid[inner] & solid[inner + 1]) > 0]):
                split = np.repeat(np.unique(split), 2)
                edges = np.insert(edges, np.searchsorted(edges, split), split)
            self.starts, self.ends = edges[0::2], edges[1::2]
        else:
            kind = classes[data]
            solid = kind != 0
            begin, end = solid.copy(), solid.copy()
            change = kind[1:] != kind[:-1]
            if glue is not None:
                white = (kind[1:] == 0) | (kind[:-1] == 0)
                change &= white | ((kind[1:] != glue) & (kind[:-1] != glue))
            begin[1:] &= change
            end[:-1] &= change
            begin[inner] = solid[inner]
            end[inner - 1] = solid[inner - 1]
            self.starts, self.ends = np.flatnonzero(begin), np.flatnonzero(end) + 1
        self.doc = np.searchsorted(off, self.starts, "right") - 1
        self.per_doc = np.bincount(self.doc, minlength=self.n_docs)
        self.first = np.concatenate([[0], np.cumsum(self.per_doc)])
        self.hash = byte_run_hashes(data, self.starts, self.ends)


def byte_prefix(data: np.ndarray, block: int = 1 << 14) -> np.ndarray:
    """Sums of the codes of all bytes before; a block at a time, which fits a cache."""
    n = len(data)
    up, _ = _byte_powers.get(n + 1)
    out = np.zeros(n + 1, np.uint64)
    codes = np.empty(min(block, n), np.uint64)
    for i in range(0, n, block):
        j = min(i + block, n)
        part, sums = codes[: j - i], out[i + 1 : j + 1]
        np.take(BYTE_CODE, data[i:j], out=part, mode="clip")
        part *= up[i:j]
        np.cumsum(part, out=sums)
        sums += out[i]
    return out


def byte_run_hashes(data: np.ndarray, starts: np.ndarray, ends: np.ndarray) -> np.ndarray:
    prefix = byte_prefix(data)
    _, down = _byte_powers.get(len(data) + 1)
    return mix((prefix[ends] - prefix[starts]) * down[starts] + (ends - starts).astype(np.uint64))


def byte_gram_hashes(data: np.ndarray, k: int) -> np.ndarray:
    """Hash of data[i:i+k] for every i; fewer than k bytes give none."""
    if len(data) < k:
        return np.zeros(0, np.uint64)
    prefix = byte_prefix(data)
    _, down = _byte_powers.get(len(data) + 1)
    m = len(data) - k + 1
    return mix((prefix[k:] - prefix[:m]) * down[:m])


def gram_hashes(h: np.ndarray, k: int, salt: int = 0) -> np.ndarray:
    """Hash of k consecutive word hashes from every position; positions too near the end are absent."""
    if len(h) < k:
        return np.zeros(0, np.uint64)
    up, down = _word_powers.get(len(h) + 1)
    prefix = np.zeros(len(h) + 1, np.uint64)
    np.cumsum((mix(h + U64(salt)) if salt else h) * up[: len(h)], out=prefix[1:])
    m = len(h) - k + 1
    return mix((prefix[k:] - prefix[:m]) * down[:m])


def gram_starts(words: Words, k: int) -> np.ndarray:
    """Positions at which k words of one document start."""
    m = len(words.doc) - k + 1
    return np.flatnonzero(words.doc[k - 1 :] == words.doc[:m]) if m > 0 else np.zeros(0, np.int64)


def ranges(starts: np.ndarray, lengths: np.ndarray) -> np.ndarray:
    """Concatenated aranges."""
    total = int(lengths.sum())
    if not total:
        return np.zeros(0, np.int64)
    shift = np.repeat(starts - np.concatenate([[0], np.cumsum(lengths)[:-1]]), lengths)
    return shift + np.arange(total)


def pack40(h: np.ndarray) -> bytes:
    """Five low bytes of each value."""
    return np.ascontiguousarray(h.astype("<u8").view(np.uint8).reshape(-1, 8)[:, :5]).tobytes()


def unpack40(blob: bytes) -> np.ndarray:
    raw = np.frombuffer(blob, np.uint8).reshape(-1, 5)
    out = np.zeros((len(raw), 8), np.uint8)
    out[:, :5] = raw
    return out.reshape(-1).view("<u8")


def part_of(h: np.ndarray, parts: int) -> np.ndarray:
    """Part by the high 24 bits, which pack40 drops."""
    return ((h >> U64(40)) * U64(parts) >> U64(24)).astype(np.int64)


def release() -> None:
    """Gives freed memory back, so that an idle Python worker keeps little of what its last task used."""
    pa.default_memory_pool().release_unused()
    if _trim is not None:
        _trim(0)


try:
    _trim = ctypes.CDLL(None).malloc_trim
except (AttributeError, OSError):  # another C library
    _trim = None


def tidy_map(run: Callable) -> Callable:
    """A mapInArrow function that releases memory when its partition is done."""

    def tidy(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        yield from run(batches)
        release()

    return tidy


def tidy_group(run: Callable) -> Callable:
    """The same for a function of one group."""

    def tidy(table: pa.Table) -> pa.Table:
        out = run(table)
        release()
        return out

    return tidy


def tidy_pair(run: Callable) -> Callable:
    """The same for a function of two groups."""

    def tidy(left: pa.Table, right: pa.Table) -> pa.Table:
        out = run(left, right)
        release()
        return out

    return tidy
