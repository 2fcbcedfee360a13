"""Queries of the training-data operators: thin wrappers with production parameters."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def _table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def word_tokenizer() -> str:
    from natrep import _tokenizer_assets

    return _tokenizer_assets.path("word_bpe_49k.json")


def op1_quotation_linking(spark: SparkSession, sf_dir: str) -> DataFrame:
    from natrep.llm.quotes import link_quotes

    return link_quotes(_table(spark, sf_dir, "conversations"))


def op2_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    from natrep.llm.packing import pack_documents

    return pack_documents(_table(spark, sf_dir, "documents"), word_tokenizer())


def op3_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    from natrep.llm.quality import classify

    return classify(_table(spark, sf_dir, "documents"), _table(spark, sf_dir, "labels"))


def op4_decontamination(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Every document: whether it holds a benchmark item, which ones, and its text without them."""
    from natrep.llm.decontaminate import clean, mark

    marked = mark(_table(spark, sf_dir, "documents"), _table(spark, sf_dir, "benchmark"))
    items = F.array_sort(F.array_distinct(F.transform("runs", lambda r: r["item_id"])))
    return clean(marked).select("doc_id", (F.size("runs") > 0).alias("contaminated"), F.size("runs").alias("n_runs"), items.alias("item_ids"), F.aggregate("runs", F.lit(0).cast("long"), lambda a, r: a + r["n_words"]).alias("n_words_cut"), "text")


def op5_suffix_array(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Strings of 400 bytes are cut; n_passage counts the bytes in repeated ones of 200, some thirty words and more."""
    from natrep.llm.suffix import dedup_bytes

    return dedup_bytes(_table(spark, sf_dir, "documents"), passage=200)


def op6_substring(spark: SparkSession, sf_dir: str) -> DataFrame:
    from natrep.llm.substring import dedup_windows

    return dedup_windows(_table(spark, sf_dir, "documents"))


SHARDS = [f"shard-{i:03d}" for i in range(64)]


def op7_sharding(spark: SparkSession, sf_dir: str) -> DataFrame:
    from natrep.llm.sharding import place

    docs = _table(spark, sf_dir, "documents")
    sized = docs.select("doc_id", F.coalesce(F.octet_length("text"), F.lit(0)).cast("long").alias("n_bytes"))
    return place(sized, "doc_id", SHARDS)


def _op7_sql() -> str:
    from natrep.llm.sharding import SLOTS, lookup_table

    owners = "".join(f"{x:02x}" for x in lookup_table(SHARDS))
    return f"""
        WITH slots AS (SELECT doc_id, CAST(coalesce(octet_length(encode(text)), 0) AS BIGINT) AS n_bytes,
                              CAST(CAST('0x' || substr(md5(CAST(doc_id AS VARCHAR)), 1, 15) AS BIGINT) % {SLOTS} AS INTEGER) AS slot
                       FROM documents),
             owners AS (SELECT '{owners}' AS hex)
        SELECT doc_id, n_bytes, slot, CAST('0x' || substr(hex, 2 * slot + 1, 2) AS INTEGER) AS shard FROM slots, owners"""


def op8_language_model(spark: SparkSession, sf_dir: str) -> DataFrame:
    from natrep.llm.language_model import score_documents

    return score_documents(_table(spark, sf_dir, "documents"))


def op9_nearest(spark: SparkSession, sf_dir: str) -> DataFrame:
    from natrep.llm.ann import search, usable

    vectors = usable(_table(spark, sf_dir, "embeddings"))
    return search(vectors, vectors.where(F.col("vec_id") % 100 == 0))


def op10_jaccard(spark: SparkSession, sf_dir: str) -> DataFrame:
    from natrep.llm.jaccard import similar

    return similar(_table(spark, sf_dir, "documents"))


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return {
        "op1_quotation_linking": op1_quotation_linking,
        "op2_packing": op2_packing,
        "op3_quality": op3_quality,
        "op4_decontamination": op4_decontamination,
        "op5_suffix_array": op5_suffix_array,
        "op6_substring": op6_substring,
        "op7_sharding": op7_sharding,
        "op8_language_model": op8_language_model,
        "op9_nearest": op9_nearest,
        "op10_jaccard": op10_jaccard,
    }


def oracle_sql() -> dict[str, str]:
    return {"op7_sharding": _op7_sql()}
