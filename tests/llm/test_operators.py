"""Quotes, packing, quality, decontamination, sharding, language model, nearest neighbours."""

import math
import random
import re
import time
import zlib
from collections import Counter

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
import pytest
from pyspark.sql import functions as F

from natrep.llm import _text as tx
from natrep.llm import ann, decontaminate, language_model, packing, quality, queries, quotes, sharding
from tests.conftest import SMALL, TINY

WORD = re.compile(r"[^\x20\x09-\x0D]+")


# --- quotes ----------------------------------------------------------------------------------------------------------


def test_parse_nested_quotes():
    body, passages = quotes.parse("Hello\n\nOn Monday Ann wrote:\n> second line\n> goes on\n>> first  Line\n\nBye")
    assert body == "Hello\n\nBye"
    assert passages == [(0, "Hello"), (1, "second line\ngoes on"), (2, "first  Line"), (0, "Bye")]
    assert quotes.parse(None) == ("", []) and quotes.normalise("A  b\nC") == "a b c"


def test_links_and_threads(spark):
    rows = [
        (1, 0, "user", "How do I sort\na list?"), (1, 1, "bot", "> How do I sort a list?\nUse sorted."), (1, 2, "user", "Another question"),
        (1, 3, "bot", "> Use sorted.\n>> how do i sort\n>> a list?\nOr list.sort."), (1, 4, "user", "> nobody said this\nHm."),
        (2, 0, "user", "> Use sorted.\nI read that."), (3, 0, "user", ""), (3, 1, "user", None), (None, 1, "user", "x"),
    ]
    df = spark.createDataFrame(rows, "conv_id bigint, turn bigint, role string, text string")
    got = {(r["conv_id"], r["turn"]): r for r in quotes.link_quotes(df).collect()}
    assert len(got) == 8
    assert got[1, 1]["reply_to"] == 0 and got[1, 1]["body"] == "Use sorted." and got[1, 1]["depth"] == 1
    assert got[1, 3]["reply_to"] == 1 and got[1, 3]["thread"] == 0 and got[1, 3]["depth"] == 2 and got[1, 3]["n_linked"] == 2
    assert got[1, 2]["reply_to"] is None and got[1, 2]["thread"] == 2
    assert got[1, 4]["n_quotes"] == 1 and got[1, 4]["n_linked"] == 0
    assert (got[2, 0]["cross_conv"], got[2, 0]["cross_turn"], got[2, 0]["reply_to"]) == (1, 1, None)
    assert got[3, 1]["body"] == ""


def test_originals_of_later_names_and_parts_of_passages(spark):
    rows = [
        (1, 0, "u", "> said only elsewhere\nI read that."), (7, 0, "u", "said only elsewhere"), (8, 0, "u", "> said only elsewhere\nsaid only elsewhere"),
        (2, 0, "u", "line one\nline two\nline three"), (2, 1, "u", "no\nline two"), (2, 2, "b", "> line one\n> line two\nRight."), (2, 3, "b", "> line three\n> and words of nobody\n"),
        (2, 4, "b", "> not this\n> nor this\nHm."), (9, 0, "u", "> line two\n> line three\nFrom there."), (10, 0, "u", "> later\nx"), (10, 1, "u", "later"),
    ]
    df = spark.createDataFrame(rows, "conv_id bigint, turn bigint, role string, text string")
    got = {(r["conv_id"], r["turn"]): r for r in quotes.link_quotes(df).collect()}
    cross = {k: (r["n_quotes"], r["n_linked"], r["cross_conv"], r["cross_turn"]) for k, r in got.items()}
    assert cross[1, 0] == cross[8, 0] == (1, 1, 7, 0)
    assert (got[2, 2]["reply_to"], got[2, 2]["thread"], got[2, 2]["n_quotes"], got[2, 2]["n_linked"]) == (0, 0, 1, 1)
    assert got[2, 3]["reply_to"] == 0 and cross[2, 4] == (1, 0, None, None)
    assert cross[9, 0] == (1, 1, 2, 0) and cross[10, 0] == (1, 0, None, None)


def test_long_texts_are_parsed_in_one_pass():
    began = time.perf_counter()
    body, passages = quotes.parse("On Monday Ann wrote:\n" * 100_000 + "> quoted\n" * 100_000 + "own\n" * 100_000)
    assert time.perf_counter() - began < 5
    assert [level for level, _ in passages] == [0, 1, 0] and body.count("Monday") == 99_999 and passages[1][1].count("quoted") == 100_000


def test_odd_messages(spark):
    kind = "conv_id bigint, turn bigint, role string, text string, units string, hash string, level int"
    assert quotes.link_quotes(spark.createDataFrame([], kind)).count() == 0
    rows = [(1, 0, "u", "said once", "x", "y", 1), (1, 0, "u", "said once", "x", "y", 1), (1, 1, "b", "> said once\nyes", None, None, None), (1, 1, "b", "> said once\nno", None, None, None), (2, 0, None, None, None, None, None), (None, 0, "u", "> said once", None, None, 3)]
    got = sorted((r["conv_id"], r["turn"], r["n_linked"], r["reply_to"], r["body"]) for r in quotes.link_quotes(spark.createDataFrame(rows, kind)).collect())
    assert got == [(1, 0, 0, None, "said once"), (1, 0, 0, None, "said once"), (1, 1, 1, 0, "no"), (1, 1, 1, 0, "yes"), (2, 0, 0, None, "")]


def plain_links(rows):
    """Where quoted passages come from, with dictionaries. rows: conv_id, turn, text."""
    units, own = {}, {}
    for c, t, text in rows:
        for level, p in quotes.parse(text)[1]:
            if not level:
                for u in quotes._units(p):
                    own.setdefault(u, set()).add((c, t))
            else:
                units.setdefault((c, t, level, quotes.normalise(p)), set()).update(quotes._units(p))
    out = {}
    for (c, t, level, whole), forms in units.items():
        votes = Counter()
        exact = set()
        for u in forms:
            here = [x for x in own.get(u, ()) if x[0] == c and x[1] < t]
            far = [x for x in own.get(u, ()) if x[0] != c]
            to = max(here) if here else min(far) if far else None
            if to:
                votes[to] += 1
                if u == whole:
                    exact.add(to)
        if votes:
            out[c, t, level, whole] = max(votes, key=lambda x: (x in exact, votes[x], x[0] == c, x[1] if x[0] == c else ~x[0], x))
    return out


def test_links_against_brute_force(spark):
    rng = random.Random(12)
    lines = [f"line {i} says {i * i}" for i in range(12)]
    rows = []
    for c in range(12):
        for t in range(8):
            parts = []
            for _ in range(rng.randint(1, 3)):
                mark = "> " * rng.choice([0, 0, 1, 1, 2])
                parts.append("\n".join(mark + x for x in rng.sample(lines, rng.randint(1, 3))))
            rows.append((c, t, "\n\n".join(parts)))
    df = spark.createDataFrame([(c, t, "u", x) for c, t, x in rows], "conv_id bigint, turn bigint, role string, text string").repartition(5)
    got = {(r["conv_id"], r["turn"], r["level"], r["passage"]): (r["to_conv"], r["to_turn"]) for r in quotes.links(quotes.parsed(df)).collect()}
    assert got == {(c, t, level, quotes._hash(p)): to for (c, t, level, p), to in plain_links(rows).items()} and got


def test_long_threads(spark):
    rows = [(1, i, "u", f"> message {i - 1}\nmessage {i}" if i else "message 0") for i in range(40)]
    df = spark.createDataFrame(rows, "conv_id bigint, turn bigint, role string, text string")
    assert {r["turn"]: (r["thread"], r["depth"]) for r in quotes.link_quotes(df).collect()} == {i: (0, i) for i in range(40)}


# --- packing ---------------------------------------------------------------------------------------------------------


def test_best_fit_takes_the_tightest_window():
    rng = random.Random(2)
    for _ in range(200):
        window = rng.choice([5, 16, 37, 64])
        sizes = sorted((rng.randint(1, window) for _ in range(rng.randint(0, 60))), reverse=True)
        rest: list[int] = []
        for size, at, offset in zip(sizes, *packing.best_fit_decreasing(sizes, window), strict=True):
            fits = [r for r in rest if r >= size]
            if fits:
                assert rest[at] == min(fits)
            else:
                assert at == len(rest)
                rest.append(window)
            assert offset == window - rest[at]
            rest[at] -= size


def test_encoder_equals_the_tokenizer():
    from tokenizers import Tokenizer

    path, rng = queries.word_tokenizer(), random.Random(3)
    plain, encoder = Tokenizer.from_file(path), packing._encoder(path)
    letters = [*"aAbTHz019.,'!?<>|$-_ \t\n\r\x0b\x1c", "́", "̈", "̸", "é", "ß", "Σ", "İ", "—", "　", " ", "中", "😀", "'s", "the", "<|endoftext|>", "½", "ǰ"]
    for turn in range(60):
        texts = ["".join(rng.choice(letters) for _ in range(rng.randint(0, 40))) for _ in range(20)]
        if turn % 2:
            texts = [t.replace("<|", "<") for t in texts]
        raw = [t.encode() for t in texts]
        ids, first = encoder.encode(np.frombuffer(b"".join(raw), np.uint8), np.cumsum([0, *map(len, raw)]), 1)
        for i, t in enumerate(texts):
            assert ids[first[i] : first[i + 1]].tolist() == [*plain.encode(t, add_special_tokens=False).ids, 1]


def test_packing_round_trip(spark):
    from tokenizers import Tokenizer

    plain = Tokenizer.from_file(queries.word_tokenizer())
    texts = {r["doc_id"]: r["text"] for r in spark.read.parquet(f"{TINY}/documents.parquet").collect()}
    rows = queries.op2_packing(spark, TINY).collect()
    by_doc, by_sequence = {}, {}
    for r in rows:
        by_doc.setdefault(r["doc_id"], []).append(r)
        by_sequence.setdefault(r["sequence_id"], []).append(r)
    assert set(by_doc) == set(texts)
    for doc_id, pieces in by_doc.items():
        ids = np.array([*plain.encode(texts[doc_id] or "", add_special_tokens=False).ids, 1], "<u4")
        at = 0
        for p in sorted(pieces, key=lambda p: p["start"]):
            assert p["start"] == at and p["doc_tokens"] == len(ids)
            assert p["ids_crc32"] == zlib.crc32(ids[at : at + p["length"]].tobytes())
            at += p["length"]
        assert at == len(ids)
    for pieces in by_sequence.values():
        at = 0
        for p in sorted(pieces, key=lambda p: p["offset"]):
            assert p["offset"] == at
            at += p["length"]
        assert at <= 2048
    assert sum(r["length"] for r in rows) > 0.97 * 2048 * len(by_sequence)


# --- quality ---------------------------------------------------------------------------------------------------------


def test_classifier_on_held_out_rows(spark):
    rows = queries.op3_quality(spark, SMALL).collect()
    label = {r["doc_id"]: r["quality"] for r in spark.read.parquet(f"{SMALL}/labels.parquet").collect()}
    assert len(rows) == spark.read.parquet(f"{SMALL}/documents.parquet").count()
    assert all(r["held_out"] == (zlib.crc32(str(r["doc_id"]).encode()) % 5 == 0) and 0 <= r["score"] <= 1 and r["predicted"] == int(r["score"] >= 0.3) for r in rows)
    good = [r["score"] for r in rows if r["held_out"] and label.get(r["doc_id"]) == 1]
    bad = [r["score"] for r in rows if r["held_out"] and label.get(r["doc_id"]) == 0]
    auc = np.mean([(g > b) + 0.5 * (g == b) for g in good for b in bad])
    assert auc > 0.97 and np.mean(np.array(good) >= 0.3) > 0.97


def test_ftrl_against_a_plain_loop():
    rng = random.Random(3)
    rows = [(np.array(sorted(rng.sample(range(64), 6))), np.array([rng.random() for _ in range(6)]), float(rng.random() < 0.5)) for _ in range(40)]
    z, n = [0.0] * 65, [0.0] * 65
    weight = lambda i: 0.0 if abs(z[i]) <= 0.02 else -(z[i] - math.copysign(0.02, z[i])) / (1.0 + math.sqrt(n[i]) + 0.05)
    for _ in range(4):
        for index, value, label in rows:
            x = [*zip(index.tolist(), value.tolist(), strict=True), (64, 1.0)]
            w = {i: weight(i) for i, _ in x}
            p = 1 / (1 + math.exp(-sum(w[i] * v for i, v in x)))
            for i, v in x:
                g = (p - label) * v
                z[i] += g - (math.sqrt(n[i] + g * g) - math.sqrt(n[i])) * w[i]
                n[i] += g * g
    assert np.allclose(quality.ftrl(rows, bits=6), [weight(i) for i in range(65)], atol=1e-6)


def test_ftrl_separates():
    rng = np.random.default_rng(0)
    rows = [(np.array([0 if y else 1, 2 + int(rng.integers(0, 50))]), np.array([0.7, 0.7]), float(y)) for y in rng.integers(0, 2, 400)]
    w = quality.ftrl(rows, bits=8)
    assert w[0] > 1 and w[1] < -1 and abs(w[200]) == 0


def test_no_labels(spark):
    docs = spark.createDataFrame([(1, "a b"), (2, None)], "doc_id bigint, text string")
    none = spark.createDataFrame([], "doc_id bigint, quality int")
    assert {r["score"] for r in quality.classify(docs, none).collect()} == {0.5}


# --- decontamination -------------------------------------------------------------------------------------------------


def edits(x: list, y: list) -> int:
    row = list(range(len(y) + 1))
    for i, a in enumerate(x, 1):
        new = [i]
        for j, b in enumerate(y, 1):
            new.append(min(row[j] + 1, new[-1] + 1, row[j - 1] + (a != b)))
        row = new
    return row[-1]


def test_best_run_by_brute_force():
    rng = random.Random(9)
    for _ in range(100):
        item, text = ([rng.randrange(4) for _ in range(rng.randint(1, n))] for n in (6, 12))
        distance, a, b = decontaminate.best_run(np.array(item), np.array(text))
        assert distance == min(edits(item, text[i:j]) for i in range(len(text) + 1) for j in range(i, len(text) + 1)) == edits(item, text[a:b])


def test_planted_items_are_found(spark):
    rng = random.Random(10)
    bag = ["".join(rng.choice("abcdefgh") for _ in range(rng.randint(2, 6))) for _ in range(3000)]
    items = [[rng.choice(bag) for _ in range(rng.randint(8, 40))] for _ in range(20)]
    docs, want = [], {}
    for i in range(300):
        own = [rng.choice(bag) for _ in range(rng.randint(0, 60))]
        if i % 2:
            k = rng.randrange(20)
            near = list(items[k])
            for _ in range(rng.randint(0, int(0.2 * len(near)))):
                at = rng.randrange(len(near))
                change = rng.random()
                if change < 0.4:
                    near[at] = rng.choice(bag)
                elif change < 0.7:
                    del near[at]
                else:
                    near.insert(at, rng.choice(bag))
            at = rng.randint(0, len(own))
            own[at:at] = near
        docs.append((i, " ".join(own).upper() if i % 3 == 0 else "\n".join(own)))
        words = " ".join(own).split()
        want[i] = {k for k, item in enumerate(items) if decontaminate.best_run(np.array(item), np.array(words) if words else np.array([], "<U1"))[0] <= int(0.2 * len(item))}
    benchmark = spark.createDataFrame([(k, " ".join(x)) for k, x in enumerate(items)] + [(98, ""), (99, None), (97, "too short")], "item_id bigint, text string")
    df = spark.createDataFrame(docs, "doc_id bigint, text string")
    marked = decontaminate.mark(df, benchmark)
    got = {r["doc_id"]: {x["item_id"] for x in r["runs"]} for r in marked.collect()}
    assert sum(map(len, want.values())) >= 140
    assert all(got[i] <= want[i] for i in want)
    assert sum(len(got[i]) for i in want) >= 0.99 * sum(len(w) for w in want.values())
    left = decontaminate.uncontaminated(df, benchmark)
    assert {r["doc_id"] for r in left.collect()} == {i for i in got if not got[i]}
    again = decontaminate.mark(decontaminate.clean(marked).select("doc_id", "text"), benchmark)
    assert again.where("size(runs) > 0").count() == 0


def test_walks_of_equal_strings_agree():
    a = np.array([[1, 2, 3, 0], [5, 6, 7, 8]], np.uint64)
    assert decontaminate.sampled_alike(a, a).all()
    assert not decontaminate.sampled_alike(a[:1], np.array([[9, 10, 11, 12]], np.uint64)).any()


def test_short_copies_beside_a_long_scrambled_item():
    rng = random.Random(12)
    bag = ["".join(rng.choice("abcdefgh") for _ in range(7)) for _ in range(3000)]
    items = [[rng.choice(bag) for _ in range(15)] for _ in range(60)]
    long = rng.sample(bag, 300)
    near = [list(x) for x in items]
    for x in near[::2]:
        for at in rng.sample(range(15), rng.randint(1, 3)):
            x[at] = rng.choice(bag)
    parts = [long[i : i + 5] for i in range(0, 300, 5)]
    rng.shuffle(parts)
    texts = [" ".join(x).encode() for x in [*near, sum(parts, [])]]
    found = decontaminate.Items(list(range(61)), [" ".join(x) for x in [*items, long]])
    _, runs = decontaminate.find_runs(found, np.frombuffer(b"".join(texts), np.uint8), np.cumsum([0, *map(len, texts)]))
    assert {(doc, item) for doc, item, *_ in runs} == {(i, i) for i in range(60)}


def test_short_items_are_searched(spark):
    items = [(1, "what is the capital of peru"), (2, "name four seas"), (3, "why"), (4, " "), (5, "who wrote the odyssey now")]
    docs = [
        (1, "Quiz: What is the\ncapital of Peru ? Lima"), (2, "what is the capital city of peru"), (3, "what was the capital of chile"), (4, "name four seas"),
        (5, "name all four seas"), (6, "but WHY so and why not"), (7, "whyever"), (8, "who wrote odyssey now"), (9, None),
    ]
    benchmark, df = spark.createDataFrame(items, "item_id bigint, text string"), spark.createDataFrame(docs, "doc_id bigint, text string")
    got = {r["doc_id"]: [(x["item_id"], x["first_word"], x["n_words"], x["distance"]) for x in r["runs"]] for r in decontaminate.mark(df, benchmark).collect()}
    assert got == {1: [(1, 1, 6, 0)], 2: [(1, 0, 7, 1)], 3: [], 4: [(2, 0, 3, 0)], 5: [], 6: [(3, 1, 1, 0), (3, 4, 1, 0)], 7: [], 8: [(5, 0, 4, 1)], 9: []}
    assert {r["doc_id"] for r in decontaminate.uncontaminated(df, benchmark).collect()} == {3, 5, 7, 9}


# --- sharding --------------------------------------------------------------------------------------------------------


def test_shards_take_turns():
    table = sharding.lookup_table(["a", "b", "c"], 101)
    assert set(table) == {0, 1, 2} and max(Counter(table).values()) - min(Counter(table).values()) <= 1
    names = [f"s{i}" for i in range(20)]
    assert sharding.moved(names, [n for n in names if n != "s7"], 2003) < 0.2
    for bad in (([], 7), (["a", "a"], 7), (["a"], 8)):
        with pytest.raises(ValueError):
            sharding.lookup_table(*bad)


def test_placing(spark):
    df = spark.createDataFrame([(1, "x"), (1, "y"), (None, "z")], "doc_id bigint, slot string")
    got = sharding.place(df, "doc_id", ["a", "b"], 11).collect()
    assert len(got) == 3 and {r["slot"] is None for r in got if r["doc_id"] is None} == {True}
    assert len({r["shard"] for r in got if r["doc_id"] == 1}) == 1


# --- language model --------------------------------------------------------------------------------------------------


def test_base_score_and_held_out_gain(spark):
    lower = str.maketrans("ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")
    texts = {r["doc_id"]: [*WORD.findall((r["text"] or "").translate(lower)), 0] for r in spark.read.parquet(f"{TINY}/documents.parquet").collect()}
    count = Counter(w for k, t in texts.items() if zlib.crc32(str(k).encode()) % 7 != 2 for w in t)
    n, v = sum(count.values()), len(count)
    rows = queries.op8_language_model(spark, TINY).collect()
    assert len(rows) == len(texts)
    for r in rows:
        t = texts[r["doc_id"]]
        assert (r["held_out"], r["n_tokens"], r["n_known"], r["train_tokens"]) == (zlib.crc32(str(r["doc_id"]).encode()) % 7 == 2, len(t), sum(count[w] > 0 for w in t), n)
        assert r["base_score"] == pytest.approx(sum(math.log10((count[w] + 1) / (n + v + 1)) for w in t), rel=1e-9)
        assert r["score"] < 0
    test = [r for r in rows if r["held_out"]]
    assert sum(r["pooled_score"] for r in test) > sum(r["base_score"] for r in test)
    plain = [r for r in test if r["n_known"] == r["n_tokens"]]
    assert plain and all(r["score"] == pytest.approx(r["pooled_score"], abs=1e-3) for r in plain)
    assert sum(r["score"] for r in plain) > sum(r["base_score"] for r in plain)


def test_letter_model_is_a_distribution():
    rng = np.random.default_rng(1)
    cells = np.unique(rng.integers(0, 64**4, 500))
    model = language_model.LetterModel(cells, rng.integers(1, 50, len(cells)))
    assert np.allclose(model.deep.sum(axis=1), 1) and np.allclose(model.shallow.reshape(-1, 64).sum(axis=1), 1)


def test_nothing_to_learn_from(spark):
    df = spark.createDataFrame([(3, "a b"), (4, None)], "doc_id bigint, text string")
    rows = language_model.score_documents(df, F.lit(True)).collect()
    assert {(r["doc_id"], r["n_tokens"], r["n_known"], r["train_tokens"]) for r in rows} == {(3, 3, 0, 0), (4, 1, 0, 0)}
    assert all(math.isfinite(r["score"]) for r in rows)


def test_unknown_words_are_told_apart_by_spelling(spark):
    rows = [(1, "the cat sat on the mat"), (2, "the rat sat"), (3, "the tat"), (4, "the zqxjkvwzqxjkv")]
    df = spark.createDataFrame(rows, "doc_id bigint, text string")
    got = {r["doc_id"]: r for r in language_model.score_documents(df, F.col("doc_id") > 2).collect()}
    assert got[3]["score"] > got[4]["score"] + 3 and got[3]["perplexity"] < got[4]["perplexity"]
    assert got[3]["score"] < got[3]["pooled_score"] and got[1]["score"] == pytest.approx(got[1]["pooled_score"], abs=1e-4)
    assert got[3]["perplexity"] == pytest.approx(10 ** (-got[3]["score"] / got[3]["n_tokens"]))


def test_words_are_scored_in_their_context(spark):
    train = [(i, "we drink green tea and they read old books") for i in range(30)]
    test = [(100, "we drink green tea"), (101, "tea green drink we"), (102, "they read old books"), (103, "they read green books")]
    df = spark.createDataFrame(train + test, "doc_id bigint, text string")
    got = {r["doc_id"]: r for r in language_model.score_documents(df, F.col("doc_id") >= 100).collect()}
    assert got[100]["base_score"] == pytest.approx(got[101]["base_score"])
    assert got[100]["score"] > got[101]["score"] + 2 and got[102]["score"] > got[103]["score"] + 1


def local_rows(texts, held_out, parts, hot=()):
    """Rows of the gathered model, made without Spark, by kind. hot: (word, classes)."""
    n = len(texts)
    batch = pa.RecordBatch.from_arrays([pa.array(range(n), pa.int64()), pa.array(range(n), pa.int64()), pa.array(held_out), pa.array(texts)], names=["doc_id", "row", "held_out", "text"])
    split = language_model.Hot(np.array([hash48(w) for w, _ in hot], np.int64), np.array([c for _, c in hot], np.int64))
    out = {}
    for send, gather in ((language_model._send_words(parts), language_model._gather_words), *((language_model._send_runs(parts, turn, split), language_model._gather_runs(parts)) for turn in range(language_model.TURNS))):
        sent = pa.Table.from_batches(send([batch]), language_model._ROWS)
        for kind, part in {(r["kind"], r["part"]) for r in sent.to_pylist()}:
            mine = sent.filter(pc.and_(pc.equal(sent["kind"], kind), pc.equal(sent["part"], part)))
            for r in gather(mine).to_pylist():
                out.setdefault(r["kind"], []).append(r)
    return out


def hash48(word):
    return int(tx.Words(np.frombuffer(word.encode(), np.uint8), np.array([0, len(word)])).hash[0] & language_model._LOW)


@pytest.mark.parametrize(("parts", "hot"), [(1, ()), (3, ()), (3, (("a", 2), ("b", 3)))])
def test_context_restaurants_against_brute_force(parts, hot):
    rng = random.Random(4)
    texts = [" ".join(rng.choices("abcdefgh", [8, 7, 6, 5, 4, 3, 2, 1], k=rng.randrange(0, 30))) for _ in range(30)]
    held_out = [i % 7 == 2 for i in range(30)]
    rows = local_rows(texts, held_out, parts, hot)
    names = {hash48(w): w for w in "abcdefgh"} | {int(language_model.END & language_model._LOW): "</s>"}
    kind = lambda u, v: int(tx.mix(np.uint64([next(h for h, w in names.items() if w == u)]))[0] >> np.uint64(8)) % dict(hot).get(v, 1)
    count, seen = Counter(), set()
    for text, test in zip(texts, held_out, strict=True):
        words = ["</s>", "</s>", *text.split(), "</s>"]
        for run in zip(words, words[1:], words[2:], strict=False):
            seen.add(run)
            count[run] += not test
    p0 = {w: (i + 1) / 45 for i, w in enumerate(sorted(names.values()))}
    asks = {}
    for r in rows[language_model.ASK]:
        h, fixed, moving = language_model._unpack(r["data"])
        asks.setdefault(r["asker"], []).append((r["part"], [names[int(x)] for x in np.cumsum(h)], fixed, moving))
    draws = np.random.default_rng(1)
    checked, customers_of_words = 0, Counter()
    for r in rows[language_model.SHAPE]:
        rest = language_model.Restaurants(r["data"])
        core = language_model.Core(next(x["data"] for x in rows[language_model.CORE] if x["part"] == r["part"]))
        listed = sorted(asks[r["part"]], key=lambda x: x[0])
        own = [w for _, ws, _, _ in listed for w in ws]
        p, asked = (np.array([p0[w] for w in x]) for x in (own, [w for _, ws, _, moving in listed for w, m in zip(ws, moving, strict=True) if m]))
        for _, ws, fixed, moving in listed:
            for w, a, b in zip(ws, fixed.tolist(), moving.tolist(), strict=True):
                customers_of_words[w] += a + b
        state = core.first()
        for _ in range(3):
            state = core.sweep(*state, asked, draws)
        t, tp = rest.load(*state)
        assert (t <= rest.c).all() and ((t > 0) == (rest.c > 0)).all() and (tp <= np.bincount(rest.pair, weights=t)).all()
        got = rest.averaged([state, state], p)
        assert np.allclose(got, rest.probability(t, tp, p))
        # The same by plain sums over the runs, restaurant by restaurant.
        for i in range(len(rest.c)):
            mine = [j for j in range(len(rest.c)) if rest.context[j] == rest.context[i]]
            middle = [q for q in range(len(tp)) if rest.v[q] == rest.v[rest.pair[i]]]
            customers = {q: sum(t[j] for j in range(len(rest.c)) if rest.pair[j] == q) for q in middle}
            q = rest.pair[i]
            parent = (max(customers[q] - 0.75 * tp[q], 0) + (2 + 0.75 * sum(tp[x] for x in middle)) * p[rest.word[q]]) / (2 + sum(customers.values()))
            want = (max(rest.c[i] - 0.85 * t[i], 0) + (1 + 0.85 * sum(t[j] for j in mine)) * parent) / (1 + sum(rest.c[j] for j in mine))
            assert got[i] == pytest.approx(want)
            checked += 1
    assert checked == len(seen) and sum(r["n"] for r in rows[language_model.HOME]) == sum(count.values())
    assert customers_of_words == Counter(w for _, _, w in {(v, kind(u, v), w) for (u, v, w), n in count.items() if n})


def test_tables_that_can_change_are_seated_as_all_would_be():
    """The sums that Core keeps for the rest are those of all restaurants."""
    rng = random.Random(9)
    texts = [" ".join(rng.choices("abcdefgh", k=25)) for _ in range(20)]
    rows = local_rows(texts, [False] * 20, 1)
    rest, core = language_model.Restaurants(rows[language_model.SHAPE][0]["data"]), language_model.Core(rows[language_model.CORE][0]["data"])
    state = core.first()
    for _ in range(2):
        state = core.sweep(*state, np.full(int(core.word.max()) + 1, 0.1), np.random.default_rng(5))
    t, tp = rest.load(*state)
    tables = np.bincount(rest.context, weights=t)
    customers = np.bincount(rest.pair, weights=t)
    assert (core.context_fixed + np.bincount(core.context, weights=state[0]) == tables[np.unique(rest.context[rest.several])]).all()
    assert (core.pair_fixed + np.bincount(core.pair, weights=state[0], minlength=len(core.word)) == customers[rest.open]).all()
    middles = np.unique(rest.v[rest.open])
    assert (core.v_fixed + np.bincount(core.v, weights=state[1]) == np.bincount(rest.v, weights=tp)[middles]).all()


def test_a_context_is_a_distribution():
    """Probabilities of all words after a context, seen there or not, sum to one."""
    words = [f"w{i}" for i in range(5)]
    texts = [f"{a} {b} {c}" for a in words for b in words for c in words] * 2
    rows = local_rows(texts, [False] * len(texts), 1)
    rest, core = language_model.Restaurants(rows[language_model.SHAPE][0]["data"]), language_model.Core(rows[language_model.CORE][0]["data"])
    p0 = np.full(6, 1 / 6)  # five words and the end
    state = core.sweep(*core.first(), p0, np.random.default_rng(3))
    t, tp = rest.load(*state)
    tables, p1 = np.bincount(rest.context, weights=t), rest.after_middle(np.bincount(rest.pair, weights=t), tp, p0)
    after = np.bincount(rest.v, weights=p1)
    whole = np.bincount(rest.v, minlength=len(after)) == 6  # all words are listed after these
    assert whole.any() and np.allclose(after[whole], 1)
    middle = np.zeros(len(tables), np.int64)
    middle[rest.context] = rest.v[rest.pair]
    spare = (language_model.RUN_A + language_model.RUN_D * tables) / (language_model.RUN_A + rest.total)
    total = np.bincount(rest.context, weights=rest.probability(t, tp, p0)) + spare * (1 - np.bincount(rest.context, weights=p1[rest.pair]))
    assert np.allclose(total[whole[middle]], 1)


def test_seating():
    rng = np.random.default_rng(2)
    c = np.array([0, 1, 5, 1000, 10**7])
    t = language_model._seat(c.astype(float), 0.5, 0.0, np.full(5, 1.0), 0.5, rng)
    assert t[0] == 0 and t[1] == 1 and (t <= c).all() and (t[2:] >= 1).all()

    def one_by_one(n, mass, d):
        t = 1
        for at in range(1, n):
            opening = mass + d * t
            t += rng.random() < opening / (opening + at - d * t)
        return t

    blocks = language_model._seat(np.full(400, 300.0), 2.0, 0.0, np.full(400, 1.0), 0.5, rng)
    plain = np.array([one_by_one(300, 2.0, 0.5) for _ in range(400)])
    assert abs(blocks.mean() - plain.mean()) < 4 * np.hypot(blocks.std(), plain.std()) / 20 and 0.7 < blocks.std() / plain.std() < 1.4


# --- nearest neighbours ----------------------------------------------------------------------------------------------


def test_nearest_neighbours(spark):
    rows = queries.op9_nearest(spark, SMALL).collect()
    table = spark.read.parquet(f"{SMALL}/embeddings.parquet").toPandas()
    x, ids = np.vstack(table["embedding"]).astype(float), table["vec_id"].to_numpy()
    got = {}
    for r in rows:
        got.setdefault(r["query_id"], []).append((r["rank"], r["score"], r["vec_id"]))
    hit = 0
    for q in ids[ids % 100 == 0]:
        d = np.sqrt(((x - x[ids == q]) ** 2).sum(axis=1))
        d[ids == q] = np.inf
        best = np.lexsort((ids, d))[:10]
        mine = sorted(got[q])
        assert [m[0] for m in mine] == list(range(1, 11)) and [m[1:] for m in mine] == sorted(m[1:] for m in mine)
        assert all(abs(m[1] - d[ids == m[2]][0]) < 1e-12 for m in mine)
        hit += len({m[2] for m in mine} & set(ids[best]))
    assert hit >= 0.9 * 10 * len(got)


def test_odd_vectors_take_no_part(spark):
    nan, inf = float("nan"), float("inf")
    rows = [(100, [1.0, 0.0]), (1, [1.0, 0.1]), (2, [1.0, 0.1]), (3, None), (4, [0.0, 0.0]), (5, [nan, 1.0]), (6, [inf, 1.0]), (7, [1.0, None]), (8, [1.0, 2.0, 3.0]), (None, [1.0, 1.0]), (9, [])]
    df = spark.createDataFrame(rows, "vec_id bigint, embedding array<float>")
    vectors = ann.usable(df)
    got = ann.search(vectors, vectors.where("vec_id % 100 = 0")).collect()
    assert [(r["query_id"], r["rank"], r["vec_id"]) for r in sorted(got, key=lambda r: r["rank"])] == [(100, 1, 1), (100, 2, 2)]
    assert ann.search(ann.usable(df.where("vec_id < 0")), vectors).count() == 0


def test_repeated_query_rows_are_one_query(spark):
    rows = [(i, [float(i), 1.0]) for i in range(1, 21)] + [(100, [0.0, 1.0])] * 3 + [(200, [0.5, 1.0]), (200, [20.2, 1.0])]
    vectors = ann.usable(spark.createDataFrame(rows, "vec_id bigint, embedding array<float>"))
    got = {}
    for r in sorted(ann.search(vectors, vectors.where("vec_id >= 100")).collect(), key=lambda r: r["rank"]):
        got.setdefault(r["query_id"], []).append((r["rank"], r["vec_id"]))
    assert got[100] == list(enumerate([200, *range(1, 10)], 1))
    # Nearest to either vector: 20 at 0.2, 1 and 100 (three rows) at 0.5, 19 at 1.2, 2 at 1.5, 18 at 2.2, 3 at 2.5, 17 at 3.2.
    assert got[200] == list(enumerate([20, 1, 100, 100, 100, 19, 2, 18, 3, 17], 1))


def test_blocks_of_queries_give_the_same(spark, monkeypatch):
    """Vectors of double precision, chunks smaller than a batch, and queries in many blocks."""
    x = np.random.default_rng(4).normal(size=(600, 6))
    df = spark.createDataFrame([(i, row.tolist()) for i, row in enumerate(x)], "vec_id bigint, embedding array<double>").repartition(3)
    vectors = ann.usable(df)
    asked = vectors.where("vec_id % 10 = 0")
    whole = sorted(tuple(r) for r in ann.search(vectors, asked, rerank=600).collect())
    monkeypatch.setattr(ann, "QUERY_BLOCK", 7)
    assert sorted(tuple(r) for r in ann.search(vectors, asked, rerank=600).collect()) == whole
    d = np.sqrt(((x[:, None] - x[None, ::10]) ** 2).sum(axis=2))
    for j in range(60):
        d[10 * j, j] = np.inf
        best = np.lexsort((np.arange(600), d[:, j]))[:10]
        assert [r[2] for r in whole if r[0] == 10 * j] == best.tolist()
        assert np.allclose([r[3] for r in whole if r[0] == 10 * j], d[best, j], rtol=0, atol=1e-12)


def test_anisotropic_codes_lower_the_parallel_error():
    x = np.random.default_rng(3).normal(size=(1000, 64))
    book = ann.Codebook(x)
    c = book.centred(x)
    plain = book.encode(c, 0)
    aware = book.encode(c, 2)

    def loss(code):
        r = c - book.centroids[np.arange(book.blocks)[None], code].reshape(len(c), -1)
        along = (r * c).sum(axis=1) / np.linalg.norm(c, axis=1)
        return ((r * r).sum(axis=1) + (book.eta - 1) * along**2).mean()

    assert book.eta > 1 and loss(aware) < loss(plain)
