"""The pipeline by stages, odd inputs to every operator, and the registered queries."""

import re

import numpy as np
import pytest
from pyspark.sql import functions as F

import corpus_pipeline
from natrep.llm import decontaminate, jaccard, language_model, packing, quality, queries, sharding, substring, suffix
from tests.conftest import TINY
from tests.llm.test_dedup import WORD, brute_components

SCHEMA = "doc_id bigint, text string, lang string, source string, n_chars bigint"


@pytest.fixture(scope="module")
def stages(spark):
    docs, out = spark.read.parquet(f"{TINY}/documents.parquet"), []
    for name, stage in corpus_pipeline.STAGES:
        before, docs = docs, stage(spark, docs, TINY).cache()
        out.append((name, before, docs))
    return {name: (a, b) for name, a, b in out}


def test_stages_keep_the_columns(stages):
    for name, (before, after) in list(stages.items())[:-1]:
        assert after.columns == before.columns and after.schema["n_chars"].dataType == before.schema["n_chars"].dataType, name


def test_quality_keeps_what_scores_well(spark, stages):
    before, after = stages["quality_classifier"]
    labels = spark.read.parquet(f"{TINY}/labels.parquet")
    fine = {r["doc_id"] for r in quality.classify(before, labels).where("predicted = 1").collect()}
    assert {r["doc_id"] for r in after.collect()} == fine
    good = {r["doc_id"] for r in labels.where("quality = 1").collect()}
    assert len(good & fine) >= 0.95 * len(good & {r["doc_id"] for r in before.collect()})


def test_one_of_each_group_stays(stages):
    before, after = stages["near_duplicates"]
    groups = brute_components([(r["doc_id"], r["text"]) for r in before.collect()], 75)
    assert {r["doc_id"] for r in after.collect()} == {k for k, (_, c) in groups.items() if k == c}


def test_repeats_are_cut(stages):
    before, after = stages["repeated_strings"]
    text = {r["doc_id"]: r["text"] or "" for r in before.collect()}
    count = {}
    for t in text.values():
        b = t.encode()
        for i in range(len(b) - corpus_pipeline.REPEATED_BYTES + 1):
            key = b[i : i + corpus_pipeline.REPEATED_BYTES]
            count[key] = count.get(key, 0) + 1
    got = {r["doc_id"]: r for r in after.collect()}
    for doc_id, t in text.items():
        b = t.encode()
        drop = bytearray(len(b))
        for i in range(len(b) - corpus_pipeline.REPEATED_BYTES + 1):
            if count[b[i : i + corpus_pipeline.REPEATED_BYTES]] > 1:
                drop[i : i + corpus_pipeline.REPEATED_BYTES] = b"\1" * corpus_pipeline.REPEATED_BYTES
        left = bytes(x for x, d in zip(b, drop, strict=True) if not d).decode("utf-8", "ignore")
        assert (doc_id not in got) if b and not left else (got[doc_id]["text"] or "") == left
        if doc_id in got and any(drop):
            assert got[doc_id]["n_chars"] == len(left)


def test_no_benchmark_item_stays(spark, stages):
    before, after = stages["benchmark_decontamination"]
    items = [" ".join(WORD.findall(r["text"].lower())) for r in spark.read.parquet(f"{TINY}/benchmark.parquet").collect()]
    kept = {r["doc_id"]: " ".join(WORD.findall((r["text"] or "").lower())) for r in after.collect()}
    assert not any(item in text for text in kept.values() for item in items if len(item.split()) >= decontaminate.MIN_WORDS)
    gone = before.count() - after.count()
    assert 0 < gone < 0.2 * before.count()


def test_what_holds_an_item_goes_as_by_brute_force(spark, stages):
    """The edit distance of every item to the best run of words of every document."""
    before, after = stages["benchmark_decontamination"]
    number = {}
    as_numbers = lambda text: np.array([number.setdefault(w, len(number) + 1) for w in WORD.findall((text or "").lower())], np.int64)
    items = [x for r in spark.read.parquet(f"{TINY}/benchmark.parquet").collect() if len(x := as_numbers(r["text"]))]
    kept = set()
    for r in before.collect():
        words = as_numbers(r["text"])
        here = set(words.tolist())
        near = (x for x in items if sum(w in here for w in x.tolist()) >= len(x) - int(decontaminate.SHARE * len(x)))
        if not any(decontaminate.best_run(x, words)[0] <= int(decontaminate.SHARE * len(x)) for x in near):
            kept.add(r["doc_id"])
    assert {r["doc_id"] for r in after.collect()} == kept


def test_rows_of_one_doc_id_leave_a_defined_one(spark):
    rows = [(7, "b b b", "en", "s", 5), (7, "a a a", "fr", "t", 5), (8, None, "en", "s", 0), (8, "x", "en", "s", 1)]
    docs = spark.createDataFrame(rows, SCHEMA).repartition(3)
    got = {r["doc_id"]: tuple(r) for r in corpus_pipeline.near_duplicates(spark, docs, TINY).collect()}
    assert got == {7: (7, "a a a", "fr", "t", 5), 8: (8, None, "en", "s", 0)}


def test_all_that_is_left_is_packed(stages):
    before, after = stages["packing"]
    assert {r["doc_id"] for r in after.select("doc_id").distinct().collect()} == {r["doc_id"] for r in before.collect()}
    pieces, places = {}, {}
    for r in after.collect():
        pieces.setdefault(r["doc_id"], []).append((r["start"], r["length"], r["doc_tokens"]))
        places.setdefault(r["sequence_id"], []).append((r["offset"], r["length"]))
    for of, whole in ((pieces, None), (places, 2048)):
        for parts in of.values():
            at = 0
            for p in sorted(parts):
                assert p[0] == at
                at += p[1]
            assert at <= whole if whole else at == parts[0][2]


def test_run_equals_the_stages(spark, stages):
    got = corpus_pipeline.run(spark, TINY).select("doc_id", "start", "length", "ids_crc32").collect()
    want = stages["packing"][1].select("doc_id", "start", "length", "ids_crc32").collect()
    assert sorted(map(tuple, got)) == sorted(map(tuple, want))


def odd(spark):
    """Nulls in every column, empty and long texts, repeated rows, and columns named like those the operators use."""
    long = " ".join(f"word{i % 977}x{i}" for i in range(60_000))
    rows = [(1, "a b c", "en", "s", 5), (1, "a b c", "en", "s", 5), (2, None, None, None, None), (3, "", "de", "s", 0), (None, "no identity here", "en", "s", 4), (4, long, "en", "s", len(long)), (5, long, "en", "s", len(long)), (-6, "퟿ \u0000 tab\there", "xx", "", 9)]
    df = spark.createDataFrame(rows, SCHEMA)
    for c in ("score", "part", "bucket", "marks", "row", "held_out", "kept", "n_removed", "component_id", "slot", "runs", "label"):
        df = df.withColumn(c, F.lit(7))
    return df


@pytest.mark.parametrize("empty", [False, True])
def test_odd_inputs(spark, empty):
    df = odd(spark)
    df = df.where("false") if empty else df
    n, ids = (0, 0) if empty else (8, 7)
    benchmark = spark.createDataFrame([(1, None), (2, ""), (None, "x y"), (3, "w " * 12)], "item_id bigint, text string")
    labels = spark.createDataFrame([(1, 1), (2, None), (None, 0), (77, 1)], "doc_id bigint, quality int")
    assert quality.classify(df, labels).count() == n
    assert suffix.dedup_bytes(df).count() == ids and substring.dedup_windows(df).count() == ids
    assert jaccard.similar(df).count() == (0 if empty else 6)
    assert decontaminate.mark(df, benchmark).count() == ids
    assert decontaminate.mark(df, benchmark.where("false")).count() == ids
    assert language_model.score_documents(df).count() == ids
    assert sharding.place(df, "doc_id", ["a", "b"], 101).count() == n
    packed = packing.pack_documents(df, queries.word_tokenizer())
    assert packed.select("doc_id").distinct().count() == (0 if empty else 7)
    assert packed.where("doc_id IS NULL").count() == (0 if empty else 1)
    if not empty:
        got = {r["doc_id"]: r for r in suffix.dedup_bytes(df).collect()}
        assert got[4]["n_removed"] == got[4]["n_bytes"] and got[2]["n_bytes"] == 0 and got[-6]["n_removed"] == 0
        same = {r["doc_id"]: r["component_id"] for r in jaccard.similar(df).collect()}
        assert same[5] == same[4] == 4 and same[2] == 2 and same[3] == 3


@pytest.mark.parametrize("empty", [False, True])
def test_odd_inputs_to_the_stages(spark, empty):
    docs = odd(spark)
    docs = docs.where("false") if empty else docs
    for name, stage in corpus_pipeline.STAGES[:-1]:
        out = stage(spark, docs, TINY)
        assert out.columns == docs.columns, name
        docs = out
    assert (docs.count() == 0) == empty


def test_every_operator_is_registered():
    names = set(queries.queries())
    assert {int(re.match(r"op(\d+)_", n)[1]) for n in names} == set(range(1, 11))
