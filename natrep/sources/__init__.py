"""Table scans, format round trips and builders of rank buffers."""

from __future__ import annotations

from collections.abc import Iterable

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

FORMATS = ("parquet", "orc", "json", "csv", "text")


def table(spark: SparkSession, sf_dir: str, name: str, *columns: str) -> DataFrame:
    """Parquet scan; the columns asked for are all that is read."""
    df = spark.read.parquet(f"{sf_dir}/{name}.parquet")
    return df.select(*columns) if columns else df


def read(spark: SparkSession, fmt: str, path: str, schema: str | None = None) -> DataFrame:
    if fmt not in FORMATS:
        raise ValueError(f"unknown format {fmt}: {FORMATS}")
    reader = spark.read.format(fmt)
    if fmt == "csv":
        reader = reader.option("header", True)
    return (reader.schema(schema) if schema else reader).load(path)


def write(df: DataFrame, fmt: str, path: str, partition_by: Iterable[str] = ()) -> str:
    if fmt not in FORMATS:
        raise ValueError(f"unknown format {fmt}: {FORMATS}")
    writer = df.write.format(fmt).mode("overwrite")
    if fmt == "csv":
        writer = writer.option("header", True)
    writer.partitionBy(*partition_by).save(path)
    return path


def page_files(spark: SparkSession, path: str, ranks: int) -> DataFrame:
    """Buffers from files of page dumps: one region a file, in order of path."""
    files = spark.read.format("binaryFile").load(path)
    key = F.conv(F.substring(F.sha1(F.encode("path", "utf-8")), 1, 14), 16, 10).cast("bigint")
    return files.select(F.pmod(key, F.lit(ranks)).cast("int").alias("rank"), key.alias("region"), F.col("content").alias("payload"))


def inline(spark: SparkSession, rows: list[tuple], schema: str) -> DataFrame:
    return spark.createDataFrame(rows, schema)


def text_buffers(df: DataFrame, key: str, text: str, rank: Column) -> DataFrame:
    """One region for each row of text; rows without text have none."""
    payload = F.encode(F.col(text), "utf-8")
    return df.where(F.octet_length(text) > 0).select(rank.cast("int").alias("rank"), F.col(key).cast("bigint").alias("region"), payload.alias("payload"))


def record_images(df: DataFrame, image: Column, rank: Column, region: Column) -> DataFrame:
    """One region for each row: a fixed-width image of it."""
    return df.select(rank.cast("int").alias("rank"), region.cast("bigint").alias("region"), F.encode(image, "utf-8").alias("payload"))


def vector_pages(df: DataFrame, key: str, vector: str, width: int, rank: Column) -> DataFrame:
    """One region a vector and page of this many components, written as text."""
    pages = F.sequence(F.lit(0), F.floor((F.size(vector) - 1) / width).cast("int"))
    exploded = df.where(F.size(vector) > 0).select(rank.cast("int").alias("rank"), F.col(key).cast("bigint").alias("key"), F.col(vector).alias("v"), F.explode(pages).alias("page"))
    image = F.array_join(F.transform(F.slice("v", F.col("page") * width + 1, width), lambda x: F.round(x.cast("double") * 1_000_000).cast("bigint").cast("string")), ",")
    return exploded.select("rank", (F.col("key") * 1000 + F.col("page")).alias("region"), F.encode(image, "utf-8").alias("payload"))


def rank_concat(buffers: DataFrame) -> DataFrame:
    """One contiguous region a rank, its regions in order. For ranks whose whole buffer fits a row."""
    parts = F.sort_array(F.collect_list(F.struct("region", F.hex("payload").alias("hex"))))
    return buffers.groupBy("rank").agg(parts.alias("parts")).select("rank", F.lit(0).cast("bigint").alias("region"), F.unhex(F.array_join(F.transform("parts", lambda p: p["hex"]), "")).alias("payload"))
