"""Hierarchical Pitman-Yor language model: restaurants over preceding words, over a word restaurant, over letter contexts.

The restaurant of the two preceding words shares the parent of the nearer one with all pairs that end alike; its parent is
the word restaurant, whose base is the probability of the word's spelling. That is given by restaurants of letter contexts:
the restaurant of a context of three symbols shares the parent of two symbols with all that end alike, and so on to the
empty context, whose base is uniform. A customer at a new table sends a customer to the parent restaurant, at every level:
the letters learn from the tables of the word restaurant, not from tokens. A document begins after two end tokens.

Seating is sampled by Gibbs sweeps. In a sweep all customers of a dish leave and come again, a tenth of those seated at a
time, given the tables of the other dishes and the parent's predictive probabilities. Probabilities are averaged over the
sweeps after the first BURN: those of words and spellings first, then those of runs given them.

Scale: runs of three words travel packed to the part that owns the middle word's hash, where both restaurants of its context
are. They grow with the corpus, and stay there in all sweeps; parts are gathered, and scored, in TURNS. In a sweep, a part
sends its tables to the parts that own the words and gets the words' probabilities, one number a distinct word each way, of
words in pairs that occur more than once: other pairs have one customer at one table, whatever the seating. A part has at
least all runs over one word, so the commonest middle word bounds the size of a part from below. Letters are at most 62 byte
values, an escape and the word end, so the letter model has at most 64**4 counts whatever the corpus; one task samples them,
and the tables are broadcast. Only totals (tokens, distinct words, customers, tables) reach the driver.

Defined results: a null or empty text is the end token alone; repeated rows are scored each for itself; rows without doc_id
are dropped; with no training text at all the word restaurant is empty and spellings are uniform; other columns are ignored;
an empty table gives no rows.
"""

from __future__ import annotations

import ast
from collections.abc import Iterator
from functools import reduce

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from natrep.llm import _exchange as ex
from natrep.llm import _text as tx
from natrep.session import checkpoint_dir

FOLDS, TEST_FOLD = 7, 2
SYMBOLS = 64
BURN, SAMPLES = 2, 4
#: Discounts and strengths of the letter contexts of 0 to 3 symbols, and of the word restaurant.
LETTER_D, LETTER_A = (0.3, 0.4, 0.5, 0.6), (4.0, 2.0, 1.0, 1.0)
WORD_D, WORD_A = 0.6, 10.0
#: Discounts and strengths of the restaurants of the preceding word and of the two preceding words.
PAIR_D, PAIR_A, RUN_D, RUN_A = 0.75, 2.0, 0.85, 1.0
PART_BYTES, FLUSH_BYTES = 8 << 20, 12 << 20
#: Parts are gathered, and scored, in as many turns, so that what travels at a time is less than what is kept.
TURNS = 2
#: Middle words of more tokens than this, or than this share of all, have their contexts split.
HOT_TOKENS, HOT_WORDS = 1 << 20, 1 << 16
END = tx.U64(0x0BADC0DE5EED1E55)
#: No word has as many classes of contexts.
FAR = 1 << 32


def test_fold(doc_id: str = "doc_id") -> F.Column:
    return F.crc32(F.col(doc_id).cast("string")) % FOLDS == TEST_FOLD


# --- letters ---------------------------------------------------------------------------------------------------------


def symbols(w: tx.Words, which: np.ndarray, table: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(context and symbol as one number below 64**4, word) of the spelling of some words, the word end included."""
    length = w.ends[which] - w.starts[which] + 1
    flat = tx.ranges(w.starts[which], length)
    last = np.cumsum(length) - 1
    flat[last] = 0
    s = table.astype(np.int32)[w.data[flat]] if len(w.data) else np.zeros(len(flat), np.int32)
    s[last] = 0
    cell, before = s.copy(), s
    for k in (1, 2, 3):
        before = np.append(np.zeros(1, np.int32), before[:-1])[: len(s)]
        before[last + 1 - length] = 0  # at the start of a word
        cell += before << (6 * k)
    return cell, np.repeat(np.arange(len(which), dtype=np.int32), length)


def letter_table(histogram: np.ndarray) -> np.ndarray:
    """Symbol of each byte: 2 and more for the commonest, 1 (escape) for the others; 0 is the word end."""
    order = np.lexsort((np.arange(256), -histogram))[: SYMBOLS - 2]
    table = np.ones(256, np.uint8)
    table[order] = np.arange(2, 2 + len(order))
    return table


def _seat(c: np.ndarray, mass: np.ndarray | float, before: np.ndarray | float, parent: np.ndarray, d: float, rng: np.random.Generator) -> np.ndarray:
    """Tables of each dish after its c customers have left and come again; mass: strength + discount * tables of the restaurant,
    before: the dish's own tables among them, parent: the dish's probability there. A tenth of those seated come at a time."""
    t = (c > 0).astype(np.float64)
    at, live = 1.0, np.flatnonzero(c > 1)
    rest = np.broadcast_to(mass - d * np.asarray(before), c.shape)
    while len(live):
        step = max(1.0, np.floor(at / 10))
        n = np.minimum(step, c[live] - at)
        opening = (rest[live] + d * t[live]) * parent[live]
        chance = opening / (opening + np.maximum(at + n / 2 - 0.5 - d * t[live], 1e-9))
        t[live] += rng.binomial(n.astype(np.int64), np.clip(chance, 0, 1))
        at += step
        live = live[c[live] > at]
    return np.minimum(t, c)


class LetterModel:
    """Predictive probabilities of a symbol after up to three symbols, averaged over sweeps."""

    def __init__(self, cells: np.ndarray, counts: np.ndarray, seed: int = 11):
        rng = np.random.default_rng(seed)
        keys, customers = [None] * 4, [None] * 4
        keys[3] = np.sort(cells)
        customers[3] = counts[np.argsort(cells)].astype(np.float64)
        up: list[np.ndarray | None] = [None] * 4
        for k in (3, 2, 1):  # dropping the farthest symbol of a context
            keys[k - 1], up[k] = np.unique(keys[k] % SYMBOLS**k, return_inverse=True)
        tables = [None] * 4
        for k in (3, 2, 1):
            tables[k] = np.minimum(customers[k], 1.0)
            customers[k - 1] = np.bincount(up[k], weights=tables[k], minlength=len(keys[k - 1]))
        tables[0] = np.minimum(customers[0], 1.0)
        contexts = [np.unique(k // SYMBOLS, return_inverse=True) for k in keys]
        self.contexts = contexts[3][0].astype(np.int32)
        self.deep = np.zeros((len(self.contexts), SYMBOLS))
        self.shallow = np.zeros(SYMBOLS**3)
        for sweep in range(BURN + SAMPLES):
            dense = self._dense(keys, contexts, customers, tables)
            if sweep >= BURN:
                self.deep += dense[3] / SAMPLES
                self.shallow += dense[2] / SAMPLES
            for k in (3, 2, 1, 0):
                parent = dense[k - 1][keys[k] % SYMBOLS**k] if k else np.full(len(keys[0]), 1 / SYMBOLS)
                total = np.bincount(contexts[k][1], weights=tables[k])[contexts[k][1]] if len(keys[k]) else np.zeros(0)
                tables[k] = _seat(customers[k], LETTER_A[k] + LETTER_D[k] * total, tables[k], parent, LETTER_D[k], rng)
                if k:
                    customers[k - 1] = np.bincount(up[k], weights=tables[k], minlength=len(keys[k - 1]))

    @staticmethod
    def _dense(keys: list, contexts: list, customers: list, tables: list) -> list[np.ndarray]:
        """Predictive probabilities by context and symbol: all contexts of up to two symbols, and the seen ones of three."""
        parent, out = np.full(SYMBOLS, 1 / SYMBOLS), []
        for k in range(4):
            seen, row = contexts[k]
            c, t = (np.bincount(row, weights=x, minlength=len(seen)) for x in (customers[k], tables[k]))
            share = (LETTER_A[k] + LETTER_D[k] * t) / (LETTER_A[k] + c)
            below = parent if not k else parent.reshape(-1, SYMBOLS)[seen % SYMBOLS ** (k - 1)]
            block = share[:, None] * below
            block[row, keys[k] % SYMBOLS] += np.maximum(customers[k] - LETTER_D[k] * tables[k], 0) / (LETTER_A[k] + c)[row]
            if k == 3:
                out.append(block)
                break
            dense = np.tile(parent if not k else parent.reshape(-1, SYMBOLS), (SYMBOLS**k // max(1, SYMBOLS ** (k - 1)), 1)).reshape(-1, SYMBOLS)[: SYMBOLS**k]
            dense = dense.copy()
            dense[seen] = block
            parent = dense.reshape(-1)
            out.append(parent)
        return out

    def parts(self) -> tuple[bytes, bytes, bytes]:
        return self.contexts.tobytes(), np.log10(self.deep).astype("<f4").tobytes(), np.log10(self.shallow).astype("<f4").tobytes()


class Speller:
    """log10 of the probabilities of symbols in their contexts."""

    def __init__(self, contexts: bytes, deep: bytes, shallow: bytes):
        self.contexts = np.frombuffer(contexts, "<i4")
        self.deep, self.shallow = np.frombuffer(deep, "<f4").reshape(-1, SYMBOLS), np.frombuffer(shallow, "<f4").reshape(-1, SYMBOLS)

    def of(self, cells: np.ndarray) -> np.ndarray:
        """By number of context and symbol. The escape stands for any of the bytes without a symbol."""
        context, symbol = cells // SYMBOLS, cells % SYMBOLS
        out = self.shallow[context % SYMBOLS**2, symbol].astype(np.float64)
        if len(self.contexts):
            at = np.minimum(np.searchsorted(self.contexts, context), len(self.contexts) - 1)
            out = np.where(self.contexts[at] == context, self.deep[at, symbol], out)
        return out - np.where(symbol == 1, np.log10(256 - (SYMBOLS - 2)), 0)


class Spellings:
    """Words as numbers in a list of their different cells. The end token is spelt as an empty word."""

    def __init__(self, length: np.ndarray, cells: np.ndarray, at: np.ndarray):
        self.length, self.cells, self.at = length, cells, at
        self.start = np.cumsum(length) - length

    @staticmethod
    def made(w: tx.Words, which: np.ndarray, table: np.ndarray) -> Spellings:
        cell, _ = symbols(w, which, table)
        cells, at = np.unique(cell, return_inverse=True)
        return Spellings(w.ends[which] - w.starts[which] + 1, cells, at)

    def log(self, speller: Speller) -> np.ndarray:
        """log10 of the probability of each word's spelling."""
        return np.add.reduceat(speller.of(self.cells)[self.at], self.start) if len(self.start) else np.zeros(0)

    def counts(self, times: np.ndarray) -> np.ndarray:
        """How often each cell occurs if each word is written so many times."""
        return np.bincount(self.at, weights=np.repeat(times, self.length), minlength=len(self.cells)).astype(np.int64)


@tx.tidy_map
def _learn_letters(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    found = [(b.column("cell").to_numpy(), b.column("n").to_numpy()) for b in batches]
    model = LetterModel(*(np.concatenate([f[i] for f in found]) if found else np.zeros(0, np.int64) for i in (0, 1)))
    yield pa.RecordBatch.from_arrays([pa.array([x], pa.binary()) for x in model.parts()], names=["contexts", "deep", "shallow"])


def learn_letters(cells: DataFrame) -> Speller:
    """cells: cell, n; they may repeat."""
    found = cells.groupBy("cell").agg(F.sum("n").alias("n")).repartition(1).mapInArrow(_learn_letters, "contexts binary, deep binary, shallow binary").collect()
    return Speller(*(found[0] if found else LetterModel(np.zeros(0, np.int64), np.zeros(0, np.int64)).parts()))


# --- words in context ------------------------------------------------------------------------------------------------

_ROWS = pa.schema([("kind", pa.int32()), ("part", pa.int32()), ("asker", pa.int32()), ("sweep", pa.int32()), ("flush", pa.int64()), ("n", pa.int64()), ("v", pa.int64()), ("known", pa.float64()), ("data", pa.binary())])
_ROW = "kind int, part int, asker int, sweep int, flush long, n long, v long, known double, data binary"
#: Kinds of rows: what senders know of words, of documents and of the runs about a middle word; words of a part, all and those
#: that occur more than once; bytes of words; a part's restaurants, all and what of them can change; its tokens; the words
#: whose probabilities it asks for; seatings; spellings; what is answered; sums of documents.
WORDS, DOCS, RUNS, HOME, REPEATED, BYTES, SHAPE, CORE, ENTRIES, ASK, STATE, CELLS, ANSWER, SUMS = range(14)
_LOW = tx.U64((1 << 48) - 1)
_CODEC = pa.Codec("zstd", compression_level=1)


def _pack(*arrays: np.ndarray) -> bytes:
    """Arrays as byte planes, whole numbers (none below zero) in as few as the largest needs."""
    head, planes = [], []
    for a in arrays:
        kind, size = (a.dtype.str, a.dtype.itemsize) if a.dtype.kind == "f" else ("<u8", (int(a.max()).bit_length() + 7) // 8 if len(a) else 0)
        head.append((kind, len(a), size))
        a = np.ascontiguousarray(a if a.dtype.kind == "f" else a.astype("<u8"))
        raw = a.view(np.uint8).reshape(len(a), a.dtype.itemsize)
        planes.append(np.ascontiguousarray(raw[:, :size].T).tobytes())
    text = repr(head).encode()
    raw = b"".join([len(text).to_bytes(4, "little"), text, *planes])
    return len(raw).to_bytes(8, "little") + _CODEC.compress(raw, asbytes=True)


def _unpack(blob: bytes) -> list[np.ndarray]:
    """The arrays; whole numbers as signed 64-bit ones."""
    raw = _CODEC.decompress(blob[8:], int.from_bytes(blob[:8], "little"), asbytes=True)
    at, out = 4 + int.from_bytes(raw[:4], "little"), []
    for kind, n, size in ast.literal_eval(raw[4:at].decode()):
        whole = np.zeros((n, np.dtype(kind).itemsize), np.uint8)
        whole[:, :size] = np.frombuffer(raw, np.uint8, n * size, at).reshape(size, n).T
        values = whole.reshape(-1).view(kind)
        out.append(values if kind != "<u8" else values.view(np.int64))
        at += n * size
    return out


def _rows(found: list[dict]) -> pa.Table:
    return pa.Table.from_pylist([{"part": 0, "asker": 0, "sweep": 0, "flush": 0, "n": 0, "v": 0, "known": 0.0, **r} for r in found], schema=_ROWS)


def _part48(h: np.ndarray, parts: int) -> np.ndarray:
    """Part by the high half of a hash's low 48 bits: hashes in order have their parts in order."""
    return ((h.astype(np.uint64) >> tx.U64(24)) * tx.U64(parts) >> tx.U64(24)).astype(np.int64)


def _steps(x: np.ndarray) -> np.ndarray:
    """Differences of numbers in ascending order."""
    return np.diff(x, prepend=0)


def _changes(*columns: np.ndarray) -> np.ndarray:
    """Where sorted rows differ from the row before; the first one does."""
    out = np.zeros(len(columns[0]), bool)
    out[:1] = True
    for c in columns:
        out[1:] |= c[1:] != c[:-1]
    return out


def _restarted(x: np.ndarray, new: np.ndarray) -> np.ndarray:
    """Differences that start anew, with the number itself, where new is set."""
    return np.where(new, x, x - np.append(0, x[:-1]))


def _summed(x: np.ndarray, new: np.ndarray) -> np.ndarray:
    """The numbers of _restarted."""
    total, first = np.cumsum(x), np.flatnonzero(new)
    return total - np.repeat(total[first] - x[first], np.diff(np.append(first, len(x))))


def _run_keys(v: np.ndarray, u: np.ndarray, w: np.ndarray, n: int) -> np.ndarray:
    """One number for each run of numbers below n, in the order of (v, u, w)."""
    if n >= 1 << 21:  # the product of three would not fit
        return np.unique(v * n + u, return_inverse=True)[1] * n + w
    return (v * n + u) * n + w


def _distinct(x: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Different values in order, where each stands, and the place of each row's value among them."""
    order = np.argsort(x)
    new = _changes(x[order])
    inverse = np.empty(len(x), np.int32)
    inverse[order] = np.cumsum(new, dtype=np.int32) - 1
    return x[order[new]], order[new], inverse


def _listed(x: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Different values in order, and the place of each row's value among them; for values that repeat much."""
    found = pc.dictionary_encode(pa.array(x))
    values = found.dictionary.to_numpy()
    order = np.argsort(values)
    place = np.empty(len(order), np.int32)
    place[order] = np.arange(len(order), dtype=np.int32)
    return values[order], place[found.indices.to_numpy()]


def _ranked(n: int, *columns: np.ndarray) -> tuple[np.ndarray, ...]:
    """The numbers below n that the columns hold, and the columns as places among them."""
    seen = np.zeros(n, bool)
    for c in columns:
        seen[c] = True
    place = np.cumsum(seen) - 1
    return np.flatnonzero(seen), *(place[c] for c in columns)


class Hot:
    """Middle words that occur so often that their contexts are split into classes by the word before."""

    def __init__(self, hashes: np.ndarray, classes: np.ndarray):
        order = np.argsort(hashes)
        self.hashes, self.classes = hashes[order], classes[order]

    def of(self, vocabulary: np.ndarray) -> np.ndarray:
        """Classes of each word."""
        if not len(self.hashes):
            return np.ones(len(vocabulary), np.int64)
        at = np.minimum(np.searchsorted(self.hashes, vocabulary), len(self.hashes) - 1)
        return np.where(self.hashes[at] == vocabulary, self.classes[at], 1)


def _held_words(batches: Iterator[pa.RecordBatch], flush) -> Iterator[pa.RecordBatch]:
    """flush(held) for some megabytes of text at a time. held: doc_ids, rows, which are learnt from, and by token: document, hash,
    length and place of the word in the bytes that come last."""
    held, size = [], 0
    for batch in batches:
        ids, rows, test = (batch.column(c).to_numpy(zero_copy_only=False) for c in ("doc_id", "row", "held_out"))
        for row, n, data, off in tx.slices(batch.column("text")):
            w = tx.Words(data, off, lower=True)
            at = np.arange(len(w.hash)) + w.doc  # each document's words, then its end
            ends = w.first[1:] + np.arange(n)
            total = len(w.hash) + n
            word, length, start = np.full(total, END), np.zeros(total, np.int32), np.zeros(total, np.int64)
            word[at], length[at], start[at] = w.hash, w.ends - w.starts, w.starts
            doc = np.empty(total, np.int32)
            doc[at], doc[ends] = w.doc, np.arange(n)
            held.append((ids[row : row + n], rows[row : row + n], ~test[row : row + n].astype(bool), doc, word & _LOW, length, start, w.data))
            size += len(data)
            if size >= FLUSH_BYTES:
                yield from flush(held)
                held, size = [], 0
    if held:
        yield from flush(held)


def _tokens(held: list[tuple]) -> tuple[np.ndarray, ...]:
    """Per document: id, row, whether it is learnt from; per token: document, hash."""
    ids, rows, train, word = (np.concatenate([x[i] for x in held]) for i in (0, 1, 2, 4))
    shift = np.cumsum([0, *(len(x[0]) for x in held)])[:-1]
    return ids, rows, train, np.concatenate([x[3] + s for x, s in zip(held, shift, strict=True)]), word


def _send_words(parts: int):
    """By part: the words that it owns, their spellings, and how often they occur, in texts to learn from and in others."""

    def flush(held: list[tuple]) -> Iterator[pa.RecordBatch]:
        ids, rows, train, doc, word = _tokens(held)
        out = [{"kind": DOCS, "part": int(rows[0] % parts), "flush": int(rows[0]), "data": ids.astype("<i8").tobytes()}]
        vocabulary, own = _listed(word)
        at = np.empty(len(vocabulary), np.int64)
        at[own] = np.arange(len(own))
        size, data = np.concatenate([x[5] for x in held])[at], np.concatenate([x[7] for x in held])
        start = np.concatenate([x[6] + s for x, s in zip(held, np.cumsum([0, *(len(x[7]) for x in held)]), strict=False)])[at]
        every = np.bincount(own, minlength=len(vocabulary))
        trained = np.bincount(own, weights=train[doc], minlength=len(vocabulary)).astype(np.int64)
        edges = np.searchsorted(_part48(vocabulary, parts), np.arange(parts + 1))
        vocabulary = vocabulary.astype(np.int64)
        for p in np.flatnonzero(np.diff(edges)).tolist():
            mine = slice(edges[p], edges[p + 1])
            out.append({"kind": WORDS, "part": p, "data": _pack(_steps(vocabulary[mine]), size[mine], data[tx.ranges(start[mine], size[mine])], trained[mine], (every - trained)[mine])})
        yield from _rows(out).to_batches()

    @tx.tidy_map
    def send(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        yield from _held_words(batches, flush)

    return send


@tx.tidy_group
def _gather_words(table: pa.Table) -> pa.Table:
    """The words of a part; n and v: tokens and distinct words of the texts to learn from, known: tokens of all texts; and how
    often each byte occurs."""
    kind, part = table.column("kind")[0].as_py(), table.column("part")[0].as_py()
    if kind == DOCS:
        return table
    found = [_unpack(b) for b in table.column("data").to_pylist()]
    h, size, data, trained, other = (np.concatenate([np.cumsum(f[0]) if not i else f[i] for f in found]) for i in range(5))
    start = np.cumsum(size) - size
    unique, own = _listed(h)
    at = np.empty(len(unique), np.int64)
    at[own] = np.arange(len(own))
    raw, other, size = np.bincount(own, weights=trained).astype(np.int64), np.bincount(own, weights=other).astype(np.int64), size[at]
    data = data[tx.ranges(start[at], size)].astype(np.uint8)
    often = np.bincount(data, weights=np.repeat(raw, size), minlength=256).astype(np.int64)
    home = {"kind": HOME, "part": part, "n": int(raw.sum()), "v": int((raw > 0).sum()), "known": float(raw.sum() + other.sum()), "data": _pack(_steps(unique), size, data, raw, other)}
    return _rows([home, {"kind": BYTES, "part": part, "data": often.astype("<i8").tobytes()}])


def _often(limit: float):
    @tx.tidy_map
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for blob in batch.column("data").to_pylist():
                h, _, _, raw, other = _unpack(blob)
                some = np.flatnonzero(raw + other > limit)
                yield pa.RecordBatch.from_arrays([pa.array(np.cumsum(h)[some]), pa.array((raw + other)[some])], names=["h", "n"])

    return run


def _byte_counts(rows: DataFrame) -> np.ndarray:
    @tx.tidy_map
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total = sum((np.frombuffer(blob, "<i8") for b in batches for blob in b.column("data").to_pylist()), np.zeros(256, np.int64))
        yield pa.RecordBatch.from_arrays([pa.array(np.arange(256), pa.int32()), pa.array(total)], names=["byte", "n"])

    out = np.zeros(256, np.int64)
    for r in rows.mapInArrow(run, "byte int, n long").groupBy("byte").agg(F.sum("n").alias("n")).collect():
        out[r["byte"]] = r["n"]
    return out


def hot_words(home: DataFrame, tokens: int) -> Hot:
    """Words with more than HOT_TOKENS tokens, or a HOT_WORDS-th of all: no more than HOT_WORDS."""
    limit = max(HOT_TOKENS, tokens / HOT_WORDS)
    found = home.mapInArrow(_often(limit), "h long, n long").collect()
    return Hot(*(np.array(x, np.int64) for x in ([r["h"] for r in found], [-int(-r["n"] // limit) for r in found])))


def _send_runs(parts: int, turn: int, hot: Hot):
    """By part of this turn: the runs of three words whose middle word (or class of its contexts) the part owns, with the
    documents they stand in. The words of a row are numbers in lists of the row's own."""

    def flush(held: list[tuple]) -> Iterator[pa.RecordBatch]:
        ids, rows, train, doc, word = _tokens(held)
        vocabulary, w = _listed(word)
        w = w.astype(np.int64)
        n, end = len(vocabulary), int(np.searchsorted(vocabulary, END & _LOW))
        before = []
        for k in (1, 2):
            last = np.full(len(w), end)
            last[k:] = np.where(doc[k:] == doc[:-k], w[:-k], end)
            before.append(last)
        v, u = before
        vocabulary = vocabulary.astype(np.int64)
        # Middles: the words, and after them the further classes of contexts of hot ones.
        classes = hot.of(vocabulary)
        split = np.flatnonzero(classes[v] > 1)
        kind = (tx.mix(vocabulary[u[split]].astype(np.uint64)) >> tx.U64(8)).astype(np.int64) % classes[v[split]]
        split, kind = split[kind > 0], kind[kind > 0]
        middles = vocabulary
        if len(split):
            more, at = np.unique(v[split] * FAR + kind, return_inverse=True)
            further = tx.mix(vocabulary[more // FAR].astype(np.uint64) + tx.mix(more.astype(np.uint64) % tx.U64(FAR))) & _LOW
            v[split] = n + at
            middles, _, place = _distinct(np.concatenate([vocabulary, further.astype(np.int64)]))
            v = place[v].astype(np.int64)
        home = _part48(middles, parts)
        tokens = np.flatnonzero((home % TURNS == turn)[v])
        v, u, w, doc = v[tokens], u[tokens], w[tokens], doc[tokens]
        order = np.argsort(_run_keys(v, u, w, n))  # parts are in order too
        v, u, w, doc = v[order], u[order], w[order], doc[order]
        first = np.flatnonzero(_changes(v, u, w))
        count = np.diff(np.append(first, len(w)))
        v, u, w = v[first], u[first], w[first]
        flags = np.packbits(train)
        edges = np.searchsorted(home[v], np.arange(parts + 1))
        ends = np.append(first, len(doc))[edges]
        out = []
        for p in np.flatnonzero(np.diff(edges)).tolist():
            a, b = edges[p], edges[p + 1]
            new = _changes(v[a:b])
            listed, ui, wi = _ranked(n, u[a:b], w[a:b])
            blob = _pack(_steps(vocabulary[listed]), _steps(middles[v[a:b][new]]), new, _restarted(ui, new), wi, count[a:b], doc[ends[p] : ends[p + 1]], flags)
            out.append({"kind": RUNS, "part": p, "flush": int(rows[0]), "n": len(ids), "data": blob})
        yield from _rows(out).to_batches()

    @tx.tidy_map
    def send(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        yield from _held_words(batches, flush)

    return send


def _gather_runs(parts: int):
    """The restaurants of a part, its tokens by sender, and the words it asks for."""

    @tx.tidy_group
    def run(table: pa.Table) -> pa.Table:
        part, flushes, docs = table.column("part")[0].as_py(), table.column("flush").to_pylist(), table.column("n").to_pylist()
        found = [_unpack(b) for b in table.column("data").to_pylist()]
        del table
        hashes, _, place = _distinct(np.concatenate([np.cumsum(f[0]) for f in found]))
        _, _, middle = _distinct(np.concatenate([np.cumsum(f[1]) for f in found]))
        n, at, to, columns, trained, entries = len(hashes), 0, 0, [], [], []
        for i, (listed, mine, new, ui, wi, count, doc, flags) in enumerate(found):
            columns.append((middle[to + np.cumsum(new) - 1], place[at + _summed(ui, new > 0)], place[at + wi]))
            at, to = at + len(listed), to + len(mine)
            train = np.unpackbits(flags.astype(np.uint8))[doc].astype(np.int32)
            trained.append(np.add.reduceat(train, np.cumsum(count) - count))
            entries.append((count.astype(np.int32), doc.astype(np.int32)))
            found[i] = None
        v, u, w = (np.concatenate([c[i] for c in columns]).astype(np.int64) for i in range(3))
        del columns, place, middle
        _, at, run = _distinct(_run_keys(v, u, w, n))
        c = np.bincount(run, weights=np.concatenate(trained)).astype(np.int64)
        del trained
        v, u, w = v[at], u[at], w[at]
        pairs, _, pair = _distinct(v * n + w)
        listed, word = _ranked(n, pairs % n)
        new_v, new_pair, new_context = _changes(v), _changes(pairs // n), _changes(v, u)
        inside = pair - np.flatnonzero(new_pair)[np.cumsum(new_v) - 1]
        out = [{"kind": SHAPE, "part": part, "data": _pack(new_context, new_v, inside, c, new_pair, _restarted(word, new_pair))}]
        out.append({"kind": CORE, "part": part, "data": Core.blob(np.cumsum(new_context) - 1, pair, c, np.cumsum(new_pair) - 1, word)})
        tokens = np.bincount(pair, weights=c)
        fixed, moving = (np.bincount(word[x], minlength=len(listed)) for x in (tokens == 1, tokens > 1))
        edges = np.searchsorted(_part48(hashes[listed], parts), np.arange(parts + 1))
        for p in np.flatnonzero(np.diff(edges)).tolist():
            mine = slice(edges[p], edges[p + 1])
            out.append({"kind": ASK, "part": p, "asker": part, "data": _pack(_steps(hashes[listed[mine]]), fixed[mine], moving[mine])})
        cut = np.cumsum([0, *(len(e[0]) for e in entries)])
        out += [{"kind": ENTRIES, "part": part, "flush": f, "n": d, "data": _pack(_steps(run[a:b].astype(np.int64)), *e)} for f, d, a, b, e in zip(flushes, docs, cut, cut[1:], entries, strict=False)]
        return _rows(out)

    return run


def _meet_askers(table: np.ndarray):
    """The words of a part with, for each asker, the places of its words; and of those that occur more than once, the customers of
    the first seating: those of pairs that occur once, which never change, and the others. Words that occur once have a
    customer and a table, so their spellings are customers of the letters for good."""

    @tx.tidy_pair
    def run(home: pa.Table, asks: pa.Table) -> pa.Table:
        part = home.column("part")[0].as_py()
        h, size, data, raw, _ = _unpack(home.column("data")[0].as_py())
        h, data, fixed, first = np.cumsum(h), data.astype(np.uint8), np.zeros(len(h), np.int64), np.zeros(len(h), np.int64)
        askers, sizes, places, moving = [], [], [], []
        several = np.flatnonzero(raw > 1)
        rank = np.cumsum(raw > 1) - 1
        for r in sorted(asks.to_pylist(), key=lambda r: r["asker"]):
            asked, once, more = _unpack(r["data"])
            at = np.searchsorted(h, np.cumsum(asked))
            fixed[at] += once
            first[at] += more
            askers.append(r["asker"]), sizes.append(len(at)), places.append(_steps(at)), moving.append(rank[at[more > 0]])
        whole = lambda x: np.concatenate([np.zeros(0, np.int64), *x])
        askers = np.array(askers, np.int64)
        w = _words(size, data)
        often, once = (Spellings.made(w, np.flatnonzero(x), table) for x in (raw > 1, raw == 1))
        return _rows([
            {"kind": HOME, "part": part, "data": _pack(size, data, raw, askers, np.array(sizes, np.int64), whole(places))},
            {"kind": REPEATED, "part": part, "data": _pack(often.length, often.cells, often.at, fixed[several], first[several], askers, np.array([len(x) for x in moving], np.int64), whole(map(_steps, moving)))},
            {"kind": CELLS, "part": part, "n": len(once.length), "v": len(once.length), "data": _pack(once.cells, once.counts(np.ones(len(once.length))))},
        ])

    return run


def _words(size: np.ndarray, data: np.ndarray) -> tx.Words:
    w = tx.Words(np.zeros(0, np.uint8), np.zeros(2, np.int64))
    w.data, w.ends = data, np.cumsum(size)
    w.starts = w.ends - size
    return w


def _split(sizes: np.ndarray, steps: np.ndarray) -> list[np.ndarray]:
    cut = np.cumsum([0, *sizes.tolist()])
    return [np.cumsum(steps[a:b]) for a, b in zip(cut, cut[1:], strict=False)]


def _shares(c: np.ndarray, t: np.ndarray, tables: float, customers: float, spelt: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """The share of each word's own customers, and log10 of its share of what goes to the spellings."""
    return np.maximum(c - WORD_D * t, 0) / (WORD_A + customers), np.log10((WORD_A + WORD_D * tables) / (WORD_A + customers)) + spelt


class Repeated:
    """The words of a part that occur more than once, and for each asker the places of those whose customers change."""

    def __init__(self, table: pa.Table):
        self.part = table.column("part")[0].as_py()
        length, cells, at, self.fixed, self.first, self.askers, sizes, places = _unpack(table.column("data")[0].as_py())
        self.spellings, self.moving = Spellings(length, cells, at), _split(sizes, places)


def _seat_words(tables: float | None, sweep: int, speller):
    """Tables of words given their customers (one each in the first sweep), and their spellings as customers of the letter
    restaurants, one for each table."""

    @tx.tidy_pair
    def run(home: pa.Table, sent: pa.Table) -> pa.Table:
        own = Repeated(home)
        c = (own.fixed + (0 if sweep else own.first)).astype(np.float64)
        moving = dict(zip(own.askers.tolist(), own.moving, strict=True))
        for r in sent.to_pylist():
            c[moving[r["asker"]]] += _unpack(r["data"])[0]
        if tables is None:
            t = np.minimum(c, 1.0)
        else:
            t = _seat(c, WORD_A + WORD_D * tables, 0.0, 10.0 ** own.spellings.log(speller.value), WORD_D, np.random.default_rng((own.part, sweep, 1)))
        n = own.spellings.counts(t)
        state = {"kind": STATE, "part": own.part, "sweep": sweep, "n": int(c.sum()), "v": int(t.sum()), "data": _pack(c.astype(np.int64), t.astype(np.int64))}
        return _rows([state, {"kind": CELLS, "part": own.part, "sweep": sweep, "data": _pack(own.spellings.cells[n > 0], n[n > 0])}])

    return run


@tx.tidy_map
def _cells(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        for blob in batch.column("data").to_pylist():
            yield pa.RecordBatch.from_arrays([pa.array(x, pa.int64()) for x in _unpack(blob)], names=["cell", "n"])


def _answer(tables: float, customers: float, speller):
    """Probabilities of the words whose customers change, to the parts that ask for them."""

    @tx.tidy_pair
    def run(home: pa.Table, state: pa.Table) -> pa.Table:
        own = Repeated(home)
        c, t = _unpack(state.column("data")[0].as_py())
        share, log = _shares(c, t, tables, customers, own.spellings.log(speller.value))
        p = np.maximum(share + 10.0**log, 1e-37).astype("<f4")
        return _rows([{"kind": ANSWER, "part": int(g), "asker": own.part, "data": _pack(p[at])} for g, at in zip(own.askers, own.moving, strict=True)])

    return run


def _answer_all(table: np.ndarray, totals: list[tuple[float, float]], spellers: list):
    """log10 of the probabilities of all words, averaged over the seatings given, and their training tokens, to the parts that
    ask; known: the part's sum over the words of the training texts."""

    @tx.tidy_pair
    def run(home: pa.Table, states: pa.Table) -> pa.Table:
        part = home.column("part")[0].as_py()
        size, data, raw, askers, sizes, places = _unpack(home.column("data")[0].as_py())
        spellings = Spellings.made(_words(size, data.astype(np.uint8)), np.arange(len(size)), table)
        top, p, several = np.zeros(len(raw)), np.zeros(len(raw)), raw > 1
        c, t = (np.minimum(raw, 1) for _ in range(2))
        for turn, (blob, (tables, customers), speller) in enumerate(zip((r["data"] for r in sorted(states.to_pylist(), key=lambda r: r["sweep"])), totals, spellers, strict=True)):
            c[several], t[several] = _unpack(blob)
            share, log = _shares(c, t, tables, customers, spellings.log(speller.value))
            top = np.where(raw > 0, 0.0, log) if not turn else top  # spellings of long words are too small for numbers
            p += (share + 10.0 ** (log - top)) / len(totals)
        log = np.log10(p) + top
        rows = [{"kind": ANSWER, "part": int(g), "asker": part, "data": _pack(log[at].astype("<f4"), raw[at])} for g, at in zip(askers, _split(sizes, places), strict=True)]
        return _rows([*rows, {"kind": STATE, "part": part, "known": float((10.0 ** log[raw > 0]).sum())}])

    return run


class Core:
    """What of a part's restaurants can change: the tables of runs that occur more than once, and of the pairs they belong to.
    The others have a customer and a table at most, whatever the seating, and are counted."""

    @staticmethod
    def blob(context: np.ndarray, pair: np.ndarray, c: np.ndarray, v: np.ndarray, word: np.ndarray) -> bytes:
        """context, pair, c by run; v, word by pair."""
        several, tokens = np.flatnonzero(c > 1), np.bincount(pair, weights=c)
        open_ = np.flatnonzero(tokens > 1)
        contexts, in_context = np.unique(context[several], return_inverse=True)
        middles, in_middle = np.unique(v[open_], return_inverse=True)
        _, asked = np.unique(word[open_], return_inverse=True)
        rank = np.zeros(len(tokens), np.int64)
        rank[open_] = np.arange(len(open_))
        single = c == 1
        return _pack(
            c[several], rank[pair[several]], _steps(in_context), np.bincount(context[single], minlength=int(context.max(initial=0)) + 1)[contexts],
            np.bincount(pair[single], minlength=len(tokens))[open_], _steps(in_middle), np.bincount(v[tokens == 1], minlength=int(v.max(initial=0)) + 1)[middles], asked,
        )

    def __init__(self, blob: bytes):
        self.c, self.pair, context, self.context_fixed, self.pair_fixed, v, self.v_fixed, self.word = _unpack(blob)
        self.context, self.v = np.cumsum(context), np.cumsum(v)

    def first(self) -> tuple[np.ndarray, np.ndarray]:
        return np.ones(len(self.c)), np.ones(len(self.word))

    def sweep(self, t: np.ndarray, tp: np.ndarray, p0: np.ndarray, rng: np.random.Generator) -> tuple[np.ndarray, np.ndarray]:
        """t, tp: tables of runs and of pairs; p0: of the words asked for."""
        tables = self.context_fixed + np.bincount(self.context, weights=t, minlength=len(self.context_fixed))
        customers = self.pair_fixed + np.bincount(self.pair, weights=t, minlength=len(self.word))
        v_customers, v_tables = ((self.v_fixed + np.bincount(self.v, weights=x, minlength=len(self.v_fixed)))[self.v] for x in (customers, tp))
        p0 = p0[self.word]
        p1 = (np.maximum(customers - PAIR_D * tp, 0) + (PAIR_A + PAIR_D * v_tables) * p0) / (PAIR_A + v_customers)
        t = _seat(self.c.astype(np.float64), RUN_A + RUN_D * tables[self.context], t, p1[self.pair], RUN_D, rng)
        customers = self.pair_fixed + np.bincount(self.pair, weights=t, minlength=len(self.word))
        return t, _seat(customers, PAIR_A + PAIR_D * v_tables, tp, p0, PAIR_D, rng)


class Restaurants:
    """The restaurants of one part: runs of three words over pairs of words, which share the middle word."""

    def __init__(self, blob: bytes):
        new_context, new_v, inside, self.c, new_pair, word = _unpack(blob)
        self.context = np.cumsum(new_context) - 1
        self.v, self.word = np.cumsum(new_pair) - 1, _summed(word, new_pair > 0)
        self.pair = inside + np.flatnonzero(new_pair)[np.cumsum(new_v) - 1]
        self.several, self.open = np.flatnonzero(self.c > 1), np.flatnonzero(np.bincount(self.pair, weights=self.c) > 1)
        self.total = np.bincount(self.context, weights=self.c)

    def load(self, several: np.ndarray, open_: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Tables of all runs and pairs, given those that Core seats."""
        t = np.minimum(self.c, 1).astype(np.float64)
        tp = np.minimum(np.bincount(self.pair, weights=t), 1.0)
        t[self.several], tp[self.open] = several, open_
        return t, tp

    def after_middle(self, customers: np.ndarray, tp: np.ndarray, p0: np.ndarray) -> np.ndarray:
        """By pair: probability of the word after the middle word."""
        total, tables = np.bincount(self.v, weights=customers), np.bincount(self.v, weights=tp)
        return (np.maximum(customers - PAIR_D * tp, 0) + (PAIR_A + PAIR_D * tables)[self.v] * p0[self.word]) / (PAIR_A + total)[self.v]

    def after_both(self, t: np.ndarray, p1: np.ndarray) -> np.ndarray:
        """By run: probability of the word after both words, given that after the middle word."""
        tables = np.bincount(self.context, weights=t)
        return (np.maximum(self.c - RUN_D * t, 0) + (RUN_A + RUN_D * tables)[self.context] * p1[self.pair]) / (RUN_A + self.total)[self.context]

    def probability(self, t: np.ndarray, tp: np.ndarray, p0: np.ndarray) -> np.ndarray:
        return self.after_both(t, self.after_middle(np.bincount(self.pair, weights=t), tp, p0))

    def averaged(self, states: list[tuple[np.ndarray, np.ndarray]], p0: np.ndarray) -> np.ndarray:
        """By run: the probability, averaged over seatings by level: that after the middle word first, then, given it, that after
        both words, which tables enter linearly."""
        t = np.minimum(self.c, 1).astype(np.float64)
        single, pair, p1, mean = np.bincount(self.pair, weights=t), self.pair[self.several], 0.0, 0.0
        tp = np.minimum(single, 1.0)
        for several, open_ in states:
            tp[self.open] = open_
            p1 = p1 + self.after_middle(single + np.bincount(pair, weights=several - 1, minlength=len(single)), tp, p0) / len(states)
            mean = mean + several / len(states)
        t[self.several] = mean
        return self.after_both(t, p1)


def _answers(rows: list[dict]) -> list[tuple]:
    """(part, what it answers) in the order of the words."""
    return [(r["asker"], *_unpack(r["data"])) for r in sorted((r for r in rows if r["kind"] == ANSWER), key=lambda r: r["asker"])]


def _seat_runs(sweep: int):
    @tx.tidy_pair
    def run(core: pa.Table, sent: pa.Table) -> pa.Table:
        part, own = core.column("part")[0].as_py(), Core(core.column("data")[0].as_py())
        rows = sent.to_pylist()
        before = [r["data"] for r in rows if r["kind"] == SHAPE]
        found = _answers(rows)
        p0 = np.concatenate([np.zeros(0), *(f[1] for f in found)])
        t, tp = own.sweep(*(_unpack(before[0]) if before else own.first()), p0, np.random.default_rng((part, sweep)))
        customers = np.bincount(own.word, weights=tp, minlength=len(p0)).astype(np.int64)
        out = [{"kind": SHAPE, "part": part, "sweep": sweep, "data": _pack(t.astype(np.int64), tp.astype(np.int64))}]
        for (p, x), end in zip(found, np.cumsum([len(f[1]) for f in found]), strict=True):
            out.append({"kind": STATE, "part": p, "asker": part, "sweep": sweep, "data": _pack(customers[end - len(x) : end])})
        return _rows(out)

    return run


#: Sums travel as whole numbers of these shares of one.
_FINE, _COARSE = float(1 << 36), float(1 << 22)


def _score_runs(unknown: float):
    """Sums by document, of probabilities averaged over the seatings. unknown: the probability of all unknown words."""

    @tx.tidy_pair
    def run(shape: pa.Table, rows: pa.Table) -> pa.Table:
        rest = Restaurants(shape.column("data")[0].as_py())
        kinds = rows.column("kind")
        found = _answers(rows.filter(pc.equal(kinds, ANSWER)).to_pylist())
        log, raw = (np.concatenate([np.zeros(0), *(f[i] for f in found)]).astype(np.float64) for i in (1, 2))
        new = raw == 0
        states = [tuple(_unpack(x)) for x in rows.filter(pc.equal(kinds, SHAPE)).column("data").to_pylist()]
        score = np.log10(rest.averaged(states, np.where(new, 1.0, 10.0**log)))
        word = rest.word[rest.pair]
        new, log, base = new[word], log[word], np.log10(raw + 1)[word]
        score += np.where(new, log, 0)
        part, out = shape.column("part")[0].as_py(), []
        for r in rows.filter(pc.equal(kinds, ENTRIES)).to_pylist():
            steps, count, doc = _unpack(r["data"])
            at = np.repeat(np.cumsum(steps), count)
            unknown_at = np.flatnonzero(new[at])
            total = lambda x, share, doc=doc, n=r["n"]: np.rint(np.bincount(doc, weights=x, minlength=n) * share).astype(np.int64)
            sums = (np.bincount(doc, minlength=r["n"]), np.bincount(doc[unknown_at], minlength=r["n"]), total(base[at], _FINE), total(-score[at], _COARSE), total(np.log10(unknown) - log[at[unknown_at]] + 40, _COARSE, doc[unknown_at]))
            out.append({"kind": SUMS, "part": part, "flush": r["flush"], "data": _pack(*(np.maximum(x, 0) for x in sums))})
        return _rows(out)

    return run


@tx.tidy_pair
def _total(docs: pa.Table, sums: pa.Table) -> pa.Table:
    """One row for each document of a flush."""
    ids = np.frombuffer(docs.column("data")[0].as_py(), "<i8")
    total = [np.zeros(len(ids), np.int64) for _ in range(5)]
    for blob in sums.column("data").to_pylist():
        for x, more in zip(total, _unpack(blob), strict=True):
            x += more
    tokens, new, base, score, more = total
    columns = (ids, tokens, tokens - new, base / _FINE, -score / _COARSE, (more - score) / _COARSE - 40 * new)
    return pa.table([pa.array(x) for x in columns], names=["doc_id", "n_tokens", "n_known", "base", "score", "pooled"])


def score_documents(docs: DataFrame, held_out: F.Column | None = None) -> DataFrame:
    """doc_id, held_out, n_tokens, n_known, train_tokens, base_score, score, pooled_score, perplexity (by token).

    score is the model's log10 probability of the text, and the perplexity follows from it: a word that was never seen has the
    probability of its own spelling, at the rate at which the word restaurant opens tables. pooled_score takes all unknown
    words for one outcome, as the base does.
    """
    spark = docs.sparkSession
    checkpoint_dir(spark)
    test = held_out if held_out is not None else test_fold()
    docs = ex.identified(docs).withColumn("held_out", test)
    parts = ex.parts_for(docs, part_bytes=PART_BYTES)
    docs = docs.withColumn("row", F.monotonically_increasing_id())
    of = lambda df, kind: df.where(F.col("kind") == kind)
    meet = lambda x, y, run, by="part", schema=_ROW: x.groupBy(by).cogroup(y.groupBy(by)).applyInArrow(run, schema)
    words = docs.mapInArrow(_send_words(parts), _ROW).groupBy("kind", "part").applyInArrow(_gather_words, _ROW).checkpoint()
    ex.release(spark, parts)
    n, v, tokens = (x or 0 for x in of(words, HOME).agg(F.sum("n"), F.sum("v"), F.sum("known")).collect()[0])
    hot = hot_words(of(words, HOME), tokens)
    table = letter_table(_byte_counts(of(words, BYTES)))
    known = None
    for turn in range(TURNS):
        some = docs.mapInArrow(_send_runs(parts, turn, hot), _ROW).groupBy("part").applyInArrow(_gather_runs(parts), _ROW).checkpoint()
        known = some if known is None else known.unionByName(some)
        ex.release(spark, parts)
    home = meet(of(words, HOME), of(known, ASK), _meet_askers(table)).checkpoint()
    once = of(home, CELLS)
    settled_cells = once.mapInArrow(_cells, "cell long, n long").groupBy("cell").agg(F.sum("n").alias("n")).checkpoint()
    settled = [float(x or 0) for x in once.agg(F.sum("n"), F.sum("v")).collect()[0]]
    customers, tables, speller = of(home, STATE), None, None
    seatings, states, totals, spellers = [], [], [], []
    for sweep in range(BURN + SAMPLES):
        seated = meet(of(home, REPEATED), customers, _seat_words(tables, sweep, speller)).checkpoint()
        total, tables = (float(x or 0) + y for x, y in zip(of(seated, STATE).agg(F.sum("n"), F.sum("v")).collect()[0], settled, strict=True))
        speller = spark.sparkContext.broadcast(learn_letters(of(seated, CELLS).mapInArrow(_cells, "cell long, n long").unionByName(settled_cells)))
        answers = meet(of(home, REPEATED), of(seated, STATE), _answer(tables, total, speller))
        seats = meet(of(known, CORE), answers.unionByName(seatings[-1]) if seatings else answers, _seat_runs(sweep)).checkpoint()
        seatings.append(of(seats, SHAPE))
        customers = of(seats, STATE)
        if sweep >= BURN:
            states.append(of(seated, STATE)), totals.append((tables, total)), spellers.append(speller)
        ex.release(spark, parts)
    answers = meet(of(home, HOME), reduce(DataFrame.unionByName, states), _answer_all(table, totals, spellers)).checkpoint()
    unknown = max(1 - (of(answers, STATE).agg(F.sum("known")).collect()[0][0] or 0.0), 1e-12)
    scored = None
    for turn in range(TURNS):
        mine = lambda df: df.where(F.col("part") % TURNS == turn)  # noqa: B023, E731
        rows = reduce(DataFrame.unionByName, (mine(x) for x in (of(known, ENTRIES), of(answers, ANSWER), *seatings[BURN:])))
        sums = meet(mine(of(known, SHAPE)), rows.select(*(F.col(c).alias(c) for c in _ROWS.names)), _score_runs(unknown)).checkpoint()
        scored = sums if scored is None else scored.unionByName(sums)
        ex.release(spark, parts)
    total = meet(of(words, DOCS), scored, _total, "flush", "doc_id long, n_tokens long, n_known long, base double, score double, pooled double")
    smooth = float(np.log10(n + v + 1))
    return total.select(
        "doc_id", test.alias("held_out"), "n_tokens", "n_known", F.lit(int(n)).cast("long").alias("train_tokens"),
        (F.col("base") - F.col("n_tokens") * smooth).alias("base_score"), "score", F.col("pooled").alias("pooled_score"), F.pow(F.lit(10.0), -F.col("score") / F.col("n_tokens")).alias("perplexity"),
    )
