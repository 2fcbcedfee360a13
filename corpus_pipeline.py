"""Pipeline over `documents`: quality, near duplicates, repeated strings, benchmark passages, packing.

Every stage takes (spark, docs, sf_dir) and works on all rows that the one before it kept; all but the last return the
columns of docs. Rows without doc_id pass the first stage only, having no identity that the others could keep.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from natrep.llm import decontaminate, jaccard, packing, quality, suffix
from natrep.llm.queries import word_tokenizer
from natrep.session import checkpoint_dir

#: A repeated passage of some fifty words has at least as many bytes as this.
REPEATED_BYTES = 200


def quality_classifier(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the classifier rejects go."""
    weights = quality.train(docs, spark.read.parquet(f"{sf_dir}/labels.parquet"))
    return quality.accepted(docs, weights)


def near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of documents that links connect the one with the smallest doc_id stays; of rows of one doc_id the smallest, by text (null
    first), then by the other columns."""
    first = jaccard.similar(docs).where("doc_id = component_id").select("doc_id")
    rest = [F.col(c) for c in docs.columns if c not in ("doc_id", "text")]
    one = F.row_number().over(Window.partitionBy("doc_id").orderBy(F.col("text").asc_nulls_first(), *rest))
    return docs.join(first, "doc_id", "left_semi").withColumn("__nth", one).where("__nth = 1").select(*docs.columns)


def repeated_strings(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Strings that also start elsewhere are cut out; a document of which nothing is left goes, one without text stays."""
    cut = suffix.dedup_bytes(docs, length=REPEATED_BYTES, gram=48, text=True).where("n_removed = 0 OR n_removed < n_bytes")
    cut = cut.select("doc_id", F.when(F.col("n_removed") > 0, F.col("kept")).alias("__kept")).dropDuplicates(["doc_id"])
    joined = docs.join(cut, "doc_id")
    changed = F.col("__kept").isNotNull()
    columns = []
    for c in docs.columns:
        if c == "text":
            columns.append(F.when(changed, F.col("__kept")).otherwise(F.col("text")).alias("text"))
        elif c == "n_chars":
            columns.append(F.when(changed, F.char_length("__kept")).otherwise(F.col("n_chars")).cast(docs.schema[c].dataType).alias(c))
        else:
            columns.append(F.col(c))
    return joined.select(*columns)


def benchmark_decontamination(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that hold a benchmark item, or a text within the edit share of one, go."""
    return decontaminate.uncontaminated(docs, spark.read.parquet(f"{sf_dir}/benchmark.parquet"))


def packed(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pieces of the remaining documents, placed in windows of 2048 tokens."""
    return packing.pack_documents(docs, word_tokenizer())


STAGES = [
    ("quality_classifier", quality_classifier),
    ("near_duplicates", near_duplicates),
    ("repeated_strings", repeated_strings),
    ("benchmark_decontamination", benchmark_decontamination),
    ("packing", packed),
]
#: Training, edit verification and tokenising have no SQL form; tests compare the stages with brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The last stage's rows. What a stage returns is written to the shared checkpoint folder and read by the next."""
    checkpoint_dir(spark)
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for _, stage in STAGES[:-1]:
        docs = stage(spark, docs, sf_dir).checkpoint()
    return STAGES[-1][1](spark, docs, sf_dir)
