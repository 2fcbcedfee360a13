"""Removal of repeated strings and windows, and the similarity join, against brute force."""

import hashlib
import random
import re
from collections import Counter

import numpy as np
import pyarrow as pa
import pytest
from pyspark.sql import functions as F

from natrep.llm import _exchange, jaccard, substring, suffix
from natrep.llm import _text as tx
from natrep.llm.components import connected, forest

WORD = re.compile(r"[^\x20\x09-\x0D]+")


def corpus(seed: int, n: int, words: int) -> list[tuple]:
    """Documents with shared passages, copies, near copies, repeats inside, empty and null texts."""
    rng = random.Random(seed)
    bag = ["".join(rng.choice("abcdé") for _ in range(rng.randint(1, 6))) for _ in range(400)]
    passages = [[rng.choice(bag) for _ in range(rng.randint(15, 60))] for _ in range(5)]
    texts = []
    for _ in range(n):
        own = [rng.choice(bag) for _ in range(rng.randint(0, words))]
        kind = rng.random()
        if kind < 0.4:
            at = rng.randint(0, len(own))
            own[at:at] = rng.choice(passages)
        elif kind < 0.5 and texts:
            own = WORD.findall(rng.choice(texts) or "")
            for _ in range(rng.randint(0, 2)):
                if own:
                    own[rng.randrange(len(own))] = rng.choice(bag)
        elif kind < 0.55:
            own = own[:5] * 12
        texts.append(rng.choice([" ", "\n", "  "]).join(own))
    texts += ["", None, "=" * 900, "ab" * 500]
    return [(i * 3 - 5, t) for i, t in enumerate(texts)]


@pytest.fixture(scope="module")
def docs(spark):
    rows = corpus(3, 120, 90)
    return rows, spark.createDataFrame(rows, "doc_id bigint, text string").repartition(5)


def test_suffix_order_and_common_prefixes():
    rng = random.Random(5)
    for _ in range(300):
        n, letters = rng.randint(0, 50), rng.choice([1, 2, 4, 256])
        t = bytes(rng.randrange(letters) for _ in range(n))
        x = np.frombuffer(t, np.uint8)
        order = suffix.suffix_order(x)
        assert order.tolist() == sorted(range(n), key=lambda i: t[i:])
        got = suffix.permuted_common_prefixes(x, order, 12, rng.choice([1, 5, 32]))
        for a, b in zip(order, order[1:], strict=False):
            k = 0
            while k < 12 and b + k < n and a + k < n and t[a + k] == t[b + k]:
                k += 1
            assert got[b] == k
        some = [i for i in order if rng.random() < 0.6]
        got = suffix.permuted_common_prefixes(x, np.array(some, np.int64), 12, rng.choice([1, 5, 32]))
        alike = lambda a, b: next((k for k in range(12) if max(a, b) + k >= n or t[a + k] != t[b + k]), 12)  # noqa: B023, E731
        assert got.tolist() == [alike(some[some.index(i) - 1], i) if i in some[1:] else 0 for i in range(n)]


@pytest.mark.parametrize("length", [40, 100])
def test_repeated_bytes(docs, length):
    rows, df = docs
    count = Counter((t or "").encode()[i : i + length] for _, t in rows for i in range(len((t or "").encode()) - length + 1))
    got = {r["doc_id"]: r for r in suffix.dedup_bytes(df, length, 16, text=True).collect()}
    assert len(got) == len(rows)
    for doc_id, t in rows:
        body = (t or "").encode()
        drop = bytearray(len(body))
        for i in range(len(body) - length + 1):
            if count[body[i : i + length]] > 1:
                drop[i : i + length] = b"\1" * length
        rest = bytes(b for b, d in zip(body, drop, strict=True) if not d)
        r = got[doc_id]
        spans = len(re.findall(b"\1+", bytes(drop)))
        assert (r["n_bytes"], r["n_removed"], r["n_spans"], r["kept_sha256"]) == (len(body), sum(drop), spans, hashlib.sha256(rest).hexdigest())
        assert r["kept"] == rest.decode("utf-8", "ignore")


def test_passages_beside_repeated_bytes(docs):
    rows, df = docs
    bodies = {d: (t or "").encode() for d, t in rows}
    plain = {r["doc_id"]: r for r in suffix.dedup_bytes(df, 100, 16).collect()}
    got = {r["doc_id"]: r for r in suffix.dedup_bytes(df, 100, 16, passage=40).collect()}
    count = Counter(b[i : i + 40] for b in bodies.values() for i in range(len(b) - 39))
    more = 0
    for doc_id, b in bodies.items():
        places = {j for i in range(len(b) - 39) if count[b[i : i + 40]] > 1 for j in range(i, i + 40)}
        r = got[doc_id]
        assert tuple(plain[doc_id]) == (r["doc_id"], r["n_bytes"], r["n_removed"], r["n_spans"], r["kept_sha256"])
        assert r["n_passage"] == len(places) >= r["n_removed"]
        more += r["n_passage"] > r["n_removed"]
    assert more
    with pytest.raises(ValueError):
        suffix.dedup_bytes(df, 100, 16, passage=100)


@pytest.mark.parametrize("window", [4, 20])
def test_repeated_windows(docs, window):
    rows, df = docs
    seen, expected = set(), {}
    for doc_id, t in sorted(rows):
        w = WORD.findall(t or "")
        drop = [False] * len(w)
        for i in range(len(w) - window + 1):
            gram = tuple(w[i : i + window])
            if gram in seen:
                drop[i : i + window] = [True] * window
            seen.add(gram)
        kept = [a for a, b in zip(w, drop, strict=True) if not b]
        expected[doc_id] = (len(w), sum(drop), hashlib.sha256(" ".join(kept).encode()).hexdigest())
    got = {r["doc_id"]: (r["n_words"], r["n_removed"], r["kept_sha256"]) for r in substring.dedup_windows(df, window).collect()}
    assert got == expected


def test_small_slices_and_flushes_give_the_same(docs, monkeypatch):
    """What a sender settles itself does not change the result."""
    rows, df = docs
    whole = sorted(tuple(r) for r in substring.dedup_windows(df.coalesce(1), 20).collect())
    assert sorted(tuple(r) for r in substring.dedup_windows(df.repartition(40), 20).collect()) == whole
    whole = sorted(tuple(r) for r in suffix.dedup_bytes(df.coalesce(1), 100, 16).collect())
    assert sorted(tuple(r) for r in suffix.dedup_bytes(df.repartition(40), 100, 16).collect()) == whole


@pytest.mark.parametrize("parts", [5000, 400_000])
def test_ranges_of_parts_give_the_same(spark, docs, monkeypatch, parts):
    """So many parts that senders address ranges of them, which are split in a second step."""
    rows, df = docs
    run = {
        "windows": lambda: substring.dedup_windows(df, 20),
        "bytes": lambda: suffix.dedup_bytes(df, 100, 16, passage=40),
        "sets": lambda: jaccard.similar(df),
    }
    whole = {name: sorted(map(tuple, f().collect())) for name, f in run.items()}
    monkeypatch.setattr(_exchange, "parts_for", lambda *_, **__: parts)
    for name, f in run.items():
        assert sorted(map(tuple, f().collect())) == whole[name], name


def test_rows_keep_their_size_whatever_the_parts(spark):
    """Rows and bytes that senders write at 4000 and 400,000 parts, and that splitting the entries of one range makes of them."""
    texts = spark.read.parquet("/root/testdata/sf0.01/documents.parquet").select("doc_id", "text").coalesce(1)
    steps = {
        "blocks": lambda p: texts.mapInArrow(substring._send_blocks(p, 10), substring._SENT),
        "tokens": lambda p: texts.mapInArrow(jaccard._send_tokens(p, 5), jaccard._SENT),
        "runs": lambda p: texts.mapInArrow(suffix._send_runs(p, 200, 32), suffix._SENT),
    }
    for name, step in steps.items():
        few, many = step(4000).toArrow(), step(400_000).toArrow()
        assert many.num_rows <= few.num_rows and many.nbytes <= 1.3 * few.nbytes, (name, few.nbytes, many.nbytes)

    parts, n, rng = 400_000, 300_000, np.random.default_rng(6)
    span = _exchange.span_for(parts)
    low, high = ((7 * span << 24) // parts + 1, (8 * span << 24) // parts - 1)  # high bits of the hashes of range 7
    token = (rng.integers(low, high, n).astype(np.uint64) << tx.U64(40)) | rng.integers(0, 1 << 40, n).astype(np.uint64)
    ids, doc = np.arange(1000), np.sort(rng.integers(0, 1000, n))
    part = tx.part_of(token, parts)
    assert (part // span == 7).all()
    sent = pa.Table.from_batches([jaccard._rows(jaccard._by_part(part - part % span, ids, doc, token, np.zeros(n, bool)))])
    split = jaccard._split_tokens(parts)(sent)
    assert split.num_rows <= span and split.nbytes <= 3 * sent.nbytes and set(split.column("part").to_pylist()) == set(part.tolist())


def brute_components(rows, percent):
    lower = str.maketrans("ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")
    sets = {}
    for doc_id, t in rows:
        w = WORD.findall((t or "").translate(lower))
        sets[doc_id] = {tuple(w[i : i + 5]) for i in range(len(w) - 4)} if len(w) >= 5 else ({tuple(w)} if w else set())
    parent = {k: k for k in sets}

    def find(k):
        while parent[k] != k:
            k = parent[k]
        return k

    keys = sorted(sets)
    for i, a in enumerate(keys):
        for b in keys[i + 1 :]:
            both = len(sets[a] & sets[b])
            if both and 100 * both >= percent * len(sets[a] | sets[b]):
                x, y = find(a), find(b)
                parent[max(x, y)] = min(x, y)
    return {k: (len(sets[k]), find(k)) for k in sets}


@pytest.mark.parametrize(("block", "pieces"), [(2000, 64), (7, 64), (4, 1)])
def test_similar_documents(spark, block, pieces):
    """Also with blocks so small that they are dealt to pieces, and with so many pieces that they are joined by tokens."""
    rng = random.Random(8)
    rows = corpus(11, 60, 60)
    base = [f"w{i}" for i in range(80)]
    for i in range(40):  # a large group of near copies
        own = list(base)
        own[rng.randrange(80)] = f"x{i}"
        rows.append((1000 + i, " ".join(own)))
    rows += [(5000, "A b"), (5001, "a  B"), (5002, "a b c"), (5003, None), (5004, " \n")]
    df = spark.createDataFrame(rows, "doc_id bigint, text string").repartition(4)
    got = {r["doc_id"]: (r["n_shingles"], r["component_id"]) for r in jaccard.similar(df, block=block, pieces=pieces).collect()}
    assert got == brute_components(rows, 75)


def test_members_of_large_classes_find_their_label(spark):
    rows = [(i, "hot") for i in range(10, 50)] + [(i, "few") for i in (7, 3)] + [(1, "one")]
    keyed = spark.createDataFrame(rows, "doc_id bigint, key string")
    classes = keyed.groupBy("key").agg(F.min("doc_id").alias("label"), F.count("*").alias("n"))
    got = {r["doc_id"]: r["label"] for r in jaccard._with_label(keyed, classes, large=5, salts=4).collect()}
    assert got == {i: 10 for i in range(10, 50)} | {7: 3, 3: 3, 1: 1}


def test_tree_join_by_brute_force():
    rng = random.Random(4)
    for _ in range(30):
        sets = []
        for _ in range(rng.randint(1, 40)):
            sets.append(set(rng.sample(range(60), rng.randint(1, 30))) if not sets or rng.random() < 0.5 else set(list(rng.choice(sets))[1:]) | {rng.randrange(60)})
        tokens = [np.array(sorted(s), np.uint64) * np.uint64(2654435761) for s in sets]
        tokens = [np.sort(t) for t in tokens]
        n = len(sets)
        links = jaccard.tree_join(tokens, np.array([len(s) for s in sets]), np.arange(n))
        want = [(i, j) for i in range(n) for j in range(i) if 100 * len(sets[i] & sets[j]) >= 75 * len(sets[i] | sets[j])]
        assert all(100 * len(sets[i] & sets[j]) >= 75 * len(sets[i] | sets[j]) for i, j in links)

        def label(edges, n=n):
            out = list(range(n))
            for _ in range(n):
                for i, j in edges:
                    out[i] = out[j] = min(out[i], out[j])
            return out

        assert label(links) == label(want)


def test_components(spark):
    rng = random.Random(6)
    edges = [(rng.randrange(60), rng.randrange(60)) for _ in range(40)] + [(i, i + 1) for i in range(100, 130)]
    out = {a: a for e in edges for a in e}
    for _ in range(60):
        for a, b in edges:
            out[a] = out[b] = min(out[a], out[b])
    expected = {a: out[a] for x, y in edges if x != y for a in (x, y)}
    df = spark.createDataFrame(edges, "a bigint, b bigint")
    for task_edges in (10**6, 9):
        assert {r["node"]: r["label"] for r in connected(df, task_edges=task_edges).collect()} == expected
    nodes, labels = forest(np.array([3, 5]), np.array([2, 3]))
    assert (nodes.tolist(), labels.tolist()) == ([3, 5], [2, 2])
