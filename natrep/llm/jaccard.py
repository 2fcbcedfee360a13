"""Exact n-gram Jaccard join with signature trees.

1. Sets: the distinct hashed shingles (SHINGLE words) of a document.
2. Sieve: every token goes, packed, to the part that owns it; those in two or more sets return to their documents with a
   level (how frequent). A document that is linked has at least the threshold's share of such tokens, so most documents
   leave here, and tokens of one set alone matter to nothing but a set's size.
3. Equal sets are collapsed to their smallest document.
4. Blocks: linked sets share a token among the first size - needed + 1 of each in one order of all tokens (those of one set
   alone, then by level and hash). Components under such sharing hold all links inside.
5. In a block a signature tree is built over the sets: nodes hold the OR of their sets' token bitmaps, the range of set
   sizes and the largest number of tokens that a bitmap can hide. Two nodes are compared only if their sizes can fit and the
   bits they have in common allow the overlap that the smallest sizes need. Pairs of sets that remain are verified exactly,
   unless they are connected already.
6. Blocks above BLOCK sets are dealt to pieces: each piece is joined with itself, then with the next one, and after each round
   whatever is connected is never compared again. So a large group of near copies, being one component after two rounds,
   needs no further comparison. Of any other block each piece is joined with every other if there are no more than PIECES of
   them; beyond, the sets of each prefix token that occurs in different components are joined (in pieces, too, if they are
   many). So a set goes to at most PIECES places or one for each of its prefix tokens, however large the block.

Tokens in HEAVY or more sets of a sender's text have the highest level everywhere and do not travel one by one.

Defined results: a null or empty text, or one without words, has an empty set and is linked with nothing; fewer words than a
shingle make one token of the whole; repeated rows of a doc_id are one document; rows without doc_id are dropped; other
columns are ignored; an empty table gives no rows.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from natrep.llm import _exchange as ex
from natrep.llm import _text as tx
from natrep.llm.components import connected, forest
from natrep.session import checkpoint_dir

SHINGLE, PERCENT = 5, 75
HEAVY = 8
BLOCK = 2000
#: Pieces of a block that are all joined with each other.
PIECES = 64
FLUSH_BYTES = 6 << 20
BITS, FAN = 4096, 8


def needed(n: np.ndarray, percent: int = PERCENT) -> np.ndarray:
    """Least overlap of a set of n tokens with any set that it is linked with."""
    return -(-n * percent // 100)


def shingle_sets(data: np.ndarray, off: np.ndarray, k: int = SHINGLE) -> tuple[np.ndarray, np.ndarray]:
    """(document, token) of the distinct tokens of a slice."""
    w = tx.Words(data, off, lower=True)
    at = tx.gram_starts(w, k)
    token, doc = [tx.gram_hashes(w.hash, k)[at]], [w.doc[at]]
    for n in range(1, k):
        few = np.flatnonzero(w.per_doc == n)
        if len(few):
            token.append(tx.gram_hashes(w.hash, n, salt=n)[w.first[few]])
            doc.append(few)
    token, doc = np.concatenate(token), np.concatenate(doc)
    order = np.lexsort((token, doc))
    token, doc = token[order], doc[order]
    new = np.append(True, (token[1:] != token[:-1]) | (doc[1:] != doc[:-1])) if len(token) else np.zeros(0, bool)
    return doc[new], token[new]


_SENT = "part int, ids binary, counts binary, hashes binary, high binary, flags binary"
_SHARED = f"{ex.BACK}, sizes binary"
_SETS = pa.schema([("doc_id", pa.int64()), ("n", pa.int64()), ("tokens", pa.binary()), ("prefix", pa.list_(pa.int64()))])
_NAMES = ["part", "ids", "counts", "hashes", "high", "flags"]
_LEVEL = tx.U64(56)


def _rows(rows: list[tuple]) -> pa.RecordBatch:
    kinds = [pa.int32(), *[pa.binary()] * 5]
    return pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(zip(*rows, strict=True), kinds, strict=True)], names=_NAMES)


def _by_part(part: np.ndarray, ids: np.ndarray, doc: np.ndarray, token: np.ndarray, heavy: np.ndarray) -> list[tuple]:
    order, rows = np.argsort(part, kind="stable"), []
    for p, a, b in ex.runs_of(part[order]):
        mine = order[a:b]
        rows.append((p, *ex.pack_docs(ids, doc[mine]), tx.pack40(token[mine]), ex.planes(token[mine] >> tx.U64(40), 3), np.packbits(heavy[mine]).tobytes()))
    return rows


def _tokens(ids: bytes, counts: bytes, hashes: bytes, high: bytes, flags: bytes) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Document, token and flag of the entries of a row."""
    token = tx.unpack40(hashes) | (ex.unplanes(high, 3).astype(np.uint64) << tx.U64(40))
    return ex.unpack_docs(ids, counts), token, np.unpackbits(np.frombuffer(flags, np.uint8))[: len(token)].astype(bool)


def _split_tokens(parts: int):
    """Rows about a range of parts, by part."""

    def split(table: pa.Table) -> pa.Table:
        mine = table.filter(table.column("high").is_valid())
        out, got = [table.filter(table.column("high").is_null())], [_tokens(*row) for row in zip(*(mine.column(c).to_pylist() for c in _NAMES[1:]), strict=True)]
        if got:
            ids, token, heavy = (np.concatenate([g[i] for g in got]) for i in range(3))
            unique, doc = np.unique(ids, return_inverse=True)
            order = np.argsort(doc, kind="stable")
            out.append(pa.Table.from_batches([_rows(_by_part(tx.part_of(token[order], parts), unique, doc[order], token[order], heavy[order]))]))
        return pa.concat_tables(out)

    return split


def _split_shared(parts: int):
    """Rows of _SHARED about a range of buckets, by bucket."""

    def split(table: pa.Table) -> pa.Table:
        out = []
        for kind, other in (("marks", "sizes"), ("sizes", "marks")):
            mine = table.filter(table.column(kind).is_valid())
            if mine.num_rows:
                found = ex.split_back(parts)(mine.select(["bucket", "ids", "counts", kind]).rename_columns(["bucket", "ids", "counts", "marks"]))
                found = found.rename_columns(["bucket", "ids", "counts", kind]).append_column(other, pa.nulls(found.num_rows, pa.binary()))
                out.append(found.select(table.column_names))
        return pa.concat_tables(out)

    return split


def _send_tokens(parts: int, shingle: int):
    """Tokens by part. flags: 1 stands for HEAVY or more sets, which are settled here. Rows of part -1 - p carry sizes (no
    hashes) or settled tokens (eight bytes each)."""

    def flush(held: list[tuple]) -> Iterator[pa.RecordBatch]:
        ids = np.concatenate([x[0] for x in held])
        shift = np.cumsum([0, *(len(x[0]) for x in held)])[:-1]
        doc = np.concatenate([x[1] + s for x, s in zip(held, shift, strict=True)])
        token = np.concatenate([x[2] for x in held])
        order = np.argsort(token, kind="stable")
        t = token[order]
        first = np.flatnonzero(np.append(True, t[1:] != t[:-1])) if len(t) else np.zeros(0, np.int64)
        size = np.diff(np.append(first, len(t)))
        heavy = np.zeros(len(t), bool)
        heavy[order] = np.repeat(size >= HEAVY, size)
        keep = ~heavy
        keep[order[first]] = True
        entry = np.flatnonzero(keep)
        part = tx.part_of(token[entry], parts)
        part -= part % ex.span_for(parts)
        rows = _by_part(part, ids, doc[entry], token[entry], heavy[entry])
        rows.append((ex.settled_at(ids, parts), ex.planes(ids.astype(np.int64).view(np.uint64), 8), ex.planes(np.bincount(doc, minlength=len(ids))), None, None, None))
        if len(own := np.flatnonzero(heavy)):
            rows.append((ex.settled_at(ids, parts), *ex.pack_docs(ids, doc[own]), token[own].astype("<u8").tobytes(), None, None))
        yield _rows(rows)

    @tx.tidy_map
    def send(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held, size = [], 0
        for batch in batches:
            doc_ids = batch.column("doc_id").to_numpy(zero_copy_only=False)
            for row, n, data, off in tx.slices(batch.column("text")):
                held.append((doc_ids[row : row + n], *shingle_sets(data, off, shingle)))
                size += len(data)
                if size >= FLUSH_BYTES:
                    yield from flush(held)
                    held, size = [], 0
        if held:
            yield from flush(held)

    return send


def _meet_tokens(parts: int):
    """By document: its size, or level (one byte) and 56 bits of each token that is in several sets."""

    @tx.tidy_group
    def run(table: pa.Table) -> pa.Table:
        return _shared_tokens(table, parts)

    return run


def _shared_tokens(table: pa.Table, parts: int) -> pa.Table:
    got, out = [], []
    sizes = [np.zeros(0, np.int64)], [np.zeros(0, np.int64)]
    for ids, counts, hashes, high, flags in zip(*(table.column(c).to_pylist() for c in _NAMES[1:]), strict=True):
        if hashes is None:
            sizes[0].append(ex.unplanes(ids, 8)), sizes[1].append(ex.unplanes(counts))
        elif high is None:
            out.append((ex.unpack_docs(ids, counts), (tx.U64(255) << _LEVEL) | (np.frombuffer(hashes, "<u8") >> tx.U64(8))))
        else:
            got.append(_tokens(ids, counts, hashes, high, flags))
    if got:
        ids, token, heavy = (np.concatenate([g[i] for g in got]) for i in range(3))
        order = np.argsort(token, kind="stable")
        t = token[order]
        first = np.flatnonzero(np.append(True, t[1:] != t[:-1]))
        size = np.diff(np.append(first, len(t)))
        level = np.minimum(np.log2(size).astype(np.int64), 200)
        level[np.maximum.reduceat(heavy[order], first)] = 255
        level, shared = np.repeat(level, size), np.repeat((size > 1) | (level == 255), size)
        mine = shared & ~heavy[order]
        out.append((ids[order][mine], (level[mine].astype(np.uint64) << _LEVEL) | (t[mine] >> tx.U64(8))))
    ids, marks = (np.concatenate([x[i] for x in out]) if out else np.zeros(0, np.uint64 if i else np.int64) for i in (0, 1))
    doc, n = (np.concatenate(x) for x in sizes)
    shared, own = ex.send_back(ids, marks, parts), ex.send_back(doc, n, parts)
    shared = shared.append_column("sizes", pa.nulls(shared.num_rows, pa.binary()))
    own = own.append_column("sizes", own.column("marks")).set_column(3, "marks", pa.nulls(own.num_rows, pa.binary()))
    return pa.concat_tables([shared, own])


def _survivors(percent: int):
    """Size of each set of a bucket; and of those that can be linked the shared tokens in order, and the prefix in which a
    linked set shares one."""

    @tx.tidy_group
    def choose(back: pa.Table) -> pa.Table:
        own = back.column("sizes").is_valid()
        sizes = back.filter(own)
        size = ex.Marks(sizes.set_column(3, "marks", sizes.column("sizes")), "<i8")
        shared = ex.Marks(back.filter(back.column("sizes").is_null()), "<u8")
        out: list[list] = [[], [], [], []]
        for doc_id in size.ids.tolist():
            n = int(size.of(doc_id).max())
            mine = np.unique(shared.of(doc_id))
            need = int(needed(np.int64(n), percent))
            fine = n > 0 and len(mine) >= need
            prefix = mine[: n - need + 1 - (n - len(mine))].view(np.int64) if fine else None
            for column, x in zip(out, (doc_id, n, mine.tobytes() if fine else None, prefix), strict=True):
                column.append(x)
        return pa.table([pa.array(c, k) for c, k in zip(out, _SETS.types, strict=True)], schema=_SETS)

    return choose


@tx.tidy_map
def _star_edges(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Edges that connect the documents of each token of a partition."""
    batches = [b for b in batches if b.num_rows]
    if not batches:
        return
    token, doc = (np.concatenate([b.column(c).to_numpy(zero_copy_only=False) for b in batches]) for c in ("token", "doc_id"))
    order = np.lexsort((doc, token))
    token, doc = token[order], doc[order]
    first = np.maximum.accumulate(np.where(np.append(True, token[1:] != token[:-1]), np.arange(len(token)), 0))
    a, b = forest(doc[first], doc)
    yield pa.RecordBatch.from_arrays([pa.array(a, pa.int64()), pa.array(b, pa.int64())], names=["a", "b"])


class SignatureTree:
    """Sets in the order given, FAN to a node. levels[0] are the sets themselves."""

    def __init__(self, tokens: list[np.ndarray], sizes: np.ndarray):
        m = len(tokens)
        bitmap = np.zeros((m, BITS // 64), np.uint64)
        hidden = np.zeros(m, np.int64)
        for i, t in enumerate(tokens):
            bit = (tx.mix(t & tx.U64((1 << 56) - 1)) >> tx.U64(52)).astype(np.int64)
            np.bitwise_or.at(bitmap[i], bit >> 6, tx.U64(1) << (bit & 63).astype(np.uint64))
            hidden[i] = len(t) - int(np.bitwise_count(bitmap[i]).sum())
        self.levels = [(bitmap, sizes, sizes, hidden)]
        while len(self.levels[-1][0]) > FAN:
            bitmap, low, high, hidden = self.levels[-1]
            at = np.arange(0, len(low), FAN)
            self.levels.append((np.bitwise_or.reduceat(bitmap, at), np.minimum.reduceat(low, at), np.maximum.reduceat(high, at), np.maximum.reduceat(hidden, at)))

    def fits(self, level: int, a: np.ndarray, b: np.ndarray, percent: int, other: SignatureTree | None = None) -> np.ndarray:
        """Which node pairs can hold linked sets: sizes in range, and enough bits in common."""
        bits, low, high, hidden = self.levels[level]
        bits2, low2, high2, hidden2 = (other or self).levels[level]
        ok = (low[a] * percent <= high2[b] * 100) & (low2[b] * percent <= high[a] * 100)
        at = np.flatnonzero(ok)
        least = -(-(low[a[at]] + low2[b[at]]) * percent // (100 + percent))
        for i in range(0, len(at), 4096):
            j = at[i : i + 4096]
            common = np.bitwise_count(bits[a[j]] & bits2[b[j]]).sum(axis=1, dtype=np.int64) + np.minimum(hidden[a[j]], hidden2[b[j]])
            ok[j] = common >= least[i : i + 4096]
        return ok


def _linked(x: np.ndarray, y: np.ndarray, nx: int, ny: int, percent: int) -> bool:
    at = np.searchsorted(x, y)
    common = int((x[np.minimum(at, len(x) - 1)] == y).sum()) if len(x) else 0
    return common * 100 >= percent * (nx + ny - common)


def tree_join(tokens: list[np.ndarray], sizes: np.ndarray, group: np.ndarray, percent: int = PERCENT, side: np.ndarray | None = None) -> list[tuple[int, int]]:
    """Links (indices) that connect whatever is linked, given what is connected already (equal group numbers).

    side: if given, only pairs of different sides are compared.
    """
    m = len(tokens)
    order = sorted(range(m), key=lambda i: (int(tokens[i][0]) if len(tokens[i]) else 0, int(sizes[i])))
    parent = list(range(m))
    first: dict[int, int] = {}

    def find(i: int) -> int:
        while parent[i] != i:
            parent[i] = parent[parent[i]]
            i = parent[i]
        return i

    for i, g in enumerate(group.tolist()):
        parent[i] = find(first.setdefault(g, i))
    links = []

    def test(i: int, j: int) -> None:
        a, b = find(i), find(j)
        if a != b and (side is None or side[i] != side[j]) and _linked(tokens[i], tokens[j], int(sizes[i]), int(sizes[j]), percent):
            parent[a] = b
            links.append((i, j))

    for i, j in zip(order, order[1:], strict=False):  # neighbours first: much is connected by them
        test(i, j)
    if m <= 2:
        return links
    tree = SignatureTree([tokens[i] for i in order], sizes[order])
    tops = len(tree.levels[-1][0])
    a, b = np.triu_indices(tops)
    for level in range(len(tree.levels) - 1, -1, -1):
        roots = np.array([find(i) for i in order])
        if level:
            at = np.arange(0, m, FAN**level)
            low, high = np.minimum.reduceat(roots, at), np.maximum.reduceat(roots, at)
        else:
            low = high = roots
        apart = ~((low[a] == high[a]) & (low[b] == high[b]) & (low[a] == low[b]))
        a, b = a[apart], b[apart]
        ok = tree.fits(level, a, b, percent)
        a, b = a[ok], b[ok]
        if level:
            below = len(tree.levels[level - 1][0])
            child = np.arange(FAN)
            pair_a = (a[:, None, None] * FAN + child[None, :, None] + np.zeros((1, 1, FAN), np.int64)).reshape(-1)
            pair_b = (b[:, None, None] * FAN + child[None, None, :] + np.zeros((1, FAN, 1), np.int64)).reshape(-1)
            fine = (pair_a <= pair_b) & (pair_b < below)
            a, b = pair_a[fine], pair_b[fine]
    for i, j in zip(a.tolist(), b.tolist(), strict=True):
        if i != j:
            test(order[i], order[j])
    return links


_BLOCK = "block long, piece int, other int, doc_id long, n long, tokens binary, label long"


def _join_blocks(percent: int):
    """Links of blocks; a partition comes sorted by block, piece and other, and holds one block at a time."""

    def done(rows: list[pa.RecordBatch]) -> tuple[list[int], list[int]]:
        table = pa.Table.from_batches(rows).combine_chunks()
        ids = table.column("doc_id").to_numpy()
        if len(ids) < 2:
            return [], []
        tokens = [np.frombuffer(t, "<u8") for t in table.column("tokens").to_pylist()]
        found = tree_join(tokens, table.column("n").to_numpy(), table.column("label").to_numpy(), percent)
        return [int(ids[i]) for i, _ in found], [int(ids[j]) for _, j in found]

    @tx.tidy_map
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[pa.RecordBatch] = []
        last, a, b = None, [], []
        for batch in batches:
            if not batch.num_rows:
                continue
            key = np.stack([batch.column(c).to_numpy(zero_copy_only=False).astype(np.int64) for c in ("block", "piece", "other")], axis=1)
            cut = np.append(0, np.flatnonzero((key[1:] != key[:-1]).any(axis=1)) + 1)
            for i, j in zip(cut, np.append(cut[1:], len(key)), strict=True):
                now = tuple(key[i])
                if held and now != last:
                    x, y = done(held)
                    a += x
                    b += y
                    held = []
                held.append(batch.slice(i, j - i))
                last = now
            if len(a) > 50_000:
                yield pa.RecordBatch.from_arrays([pa.array(a, pa.int64()), pa.array(b, pa.int64())], names=["a", "b"])
                a, b = [], []
        if held:
            x, y = done(held)
            a += x
            b += y
        yield pa.RecordBatch.from_arrays([pa.array(a, pa.int64()), pa.array(b, pa.int64())], names=["a", "b"])

    return run


def _joined_blocks(rows: DataFrame, percent: int) -> DataFrame:
    dealt = rows.repartition("block", "piece", "other").sortWithinPartitions("block", "piece", "other")
    return dealt.mapInArrow(_join_blocks(percent), "a long, b long")


_SET = ["doc_id", "n", "tokens", "label"]


def _by_pieces(open_: DataFrame, others: F.Column) -> DataFrame:
    """Rows of _BLOCK: sets (block, piece) for the join with each of other pieces."""
    dealt = open_.withColumn("with", F.explode(F.array_distinct(others)))
    return dealt.select("block", F.least("piece", "with").alias("piece"), F.greatest("piece", "with").alias("other"), *_SET)


def _by_tokens(open_: DataFrame, block: int) -> DataFrame:
    """Rows of _BLOCK: the sets of each prefix token that is met in several components; its pieces are joined with all."""
    held = open_.select(F.explode("prefix").alias("block"), "doc_id", "label")
    tokens = held.groupBy("block").agg(F.min("label").alias("low"), F.max("label").alias("high"), F.count("*").alias("n_sets")).where("low < high")
    tokens = tokens.select("block", F.ceil(F.col("n_sets") / block).cast("int").alias("pieces"))
    met = held.select("block", "doc_id").join(tokens, "block").join(open_.select(*_SET), "doc_id")
    met = met.withColumn("piece", F.pmod(F.xxhash64("doc_id"), F.col("pieces")).cast("int"))
    return _by_pieces(met, F.sequence(F.lit(0), F.col("pieces") - 1))


def links(sets: DataFrame, percent: int = PERCENT, block: int = BLOCK, pieces: int = PIECES) -> DataFrame:
    """a, b: links that connect whatever is linked. sets: distinct ones, doc_id, n, tokens, prefix."""
    checkpoint_dir(sets.sparkSession)
    stars = sets.select(F.explode("prefix").alias("token"), "doc_id").repartition("token").mapInArrow(_star_edges, "a long, b long")
    near = connected(stars)
    members = sets.select("doc_id", "n", "tokens").join(near.select(F.col("node").alias("doc_id"), F.col("label").alias("block")), "doc_id")
    sizes = near.groupBy("label").agg(F.count("*").alias("n_sets")).select(F.col("label").alias("block"), F.ceil(F.col("n_sets") / block).cast("int").alias("pieces"))
    dealt = members.join(sizes, "block").withColumn("piece", F.pmod(F.xxhash64("doc_id"), F.col("pieces")).cast("int"))
    dealt = dealt.checkpoint()
    alone = dealt.select("block", "piece", F.col("piece").alias("other"), "doc_id", "n", "tokens", F.col("doc_id").alias("label"))
    found = _joined_blocks(alone, percent).checkpoint()
    large = dealt.where("pieces > 1")
    if large.isEmpty():
        return found
    after, before = (F.pmod(F.col("piece") + step, F.col("pieces")) for step in (1, -1))
    for step in ("next", "rest"):
        labels = connected(found).select(F.col("node").alias("doc_id"), "label")
        tagged = large.join(labels, "doc_id", "left").withColumn("label", F.coalesce("label", "doc_id"))
        open_ = tagged.groupBy("block").agg(F.min("label").alias("low"), F.max("label").alias("high")).where("low < high").select("block")
        tagged = tagged.join(open_, "block", "left_semi")
        if step == "next":
            rounds = [_by_pieces(tagged, F.filter(F.array(after, before), lambda x: x != F.col("piece")))]
        else:
            rest = F.filter(F.sequence(F.lit(0), F.col("pieces") - 1), lambda x: (x != F.col("piece")) & (x != after) & (x != before))
            rounds = [_by_pieces(tagged.where(F.col("pieces") <= pieces), rest)]
            if not large.where(F.col("pieces") > pieces).isEmpty():
                vast = tagged.where(F.col("pieces") > pieces).drop("block", "piece", "pieces")
                rounds.append(_by_tokens(vast.join(sets.select("doc_id", "prefix"), "doc_id"), block))
        for rows in rounds:
            found = found.union(_joined_blocks(rows, percent))
        found = found.checkpoint()
    return found


def _with_label(keyed: DataFrame, classes: DataFrame, large: int = 256, salts: int = 64) -> DataFrame:
    """doc_id, label of its class (key, n, label). Members of large classes meet the label at one of several places."""
    spread = classes.where(F.col("n") >= large).select("key", F.col("label").alias("far"), F.explode(F.sequence(F.lit(0), F.lit(salts - 1))).alias("salt"))
    first = keyed.withColumn("salt", F.pmod("doc_id", F.lit(salts)).cast("int")).join(spread, ["key", "salt"], "left")
    alone = F.concat(F.lit("doc "), F.col("doc_id").cast("string"))
    rest = first.select("doc_id", "far", F.when(F.col("far").isNull(), F.col("key")).otherwise(alone).alias("key"))
    near = classes.where(F.col("n") < large).select("key", F.col("label").alias("near"))
    return rest.join(near, "key", "left").select("doc_id", F.coalesce("far", "near").alias("label"))


def similar(docs: DataFrame, shingle: int = SHINGLE, percent: int = PERCENT, block: int = BLOCK, pieces: int = PIECES) -> DataFrame:
    """doc_id, n_shingles, component_id: the smallest doc_id that links reach, the document itself included."""
    docs = ex.identified(docs)
    checkpoint_dir(docs.sparkSession)
    parts = ex.parts_for(docs)
    sent = ex.routed(docs.mapInArrow(_send_tokens(parts, shingle), _SENT), parts, _split_tokens(parts))
    shared = sent.groupBy("part").applyInArrow(_meet_tokens(parts), _SHARED)
    sets = ex.routed(shared, parts, _split_shared(parts), "bucket").groupBy("bucket").applyInArrow(_survivors(percent), "doc_id long, n long, tokens binary, prefix array<long>").checkpoint()
    candidates = sets.where("tokens IS NOT NULL")
    whole = F.octet_length("tokens") == 8 * F.col("n")  # a set with tokens of its own equals no other
    keyed = candidates.select("doc_id", F.when(whole, F.sha2("tokens", 256)).otherwise(F.concat(F.lit("doc "), F.col("doc_id").cast("string"))).alias("key"))
    classes = keyed.groupBy("key").agg(F.min("doc_id").alias("rep"), F.count("*").alias("n"))
    distinct = candidates.join(classes.select(F.col("rep").alias("doc_id")), "doc_id", "left_semi")
    labels = connected(links(distinct, percent, block, pieces)).select(F.col("node").alias("rep"), "label")
    labelled = classes.join(labels, "rep", "left").select("key", "n", F.coalesce("label", "rep").alias("label"))
    placed = _with_label(keyed, labelled).withColumnRenamed("label", "component_id")
    return sets.select("doc_id", F.col("n").alias("n_shingles")).join(placed, "doc_id", "left").select("doc_id", "n_shingles", F.coalesce("component_id", "doc_id").alias("component_id"))
