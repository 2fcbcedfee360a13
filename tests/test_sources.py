from natrep import sources


def test_binary_files_become_regions(spark, tmp_path):
    for i in range(3):
        (tmp_path / f"page{i}.bin").write_bytes(bytes([i]) * (10 + i))
    df = sources.page_files(spark, str(tmp_path), 4)
    assert sorted(len(r["payload"]) for r in df.collect()) == [10, 11, 12]
    assert all(0 <= r["rank"] < 4 for r in df.collect())


def test_empty_texts_have_no_region(spark):
    df = spark.createDataFrame([(1, None), (2, ""), (3, "x")], "id bigint, t string")
    from pyspark.sql import functions as F

    assert [r["region"] for r in sources.text_buffers(df, "id", "t", F.lit(0)).collect()] == [3]


def test_formats_round_trip(spark, tmp_path):
    df = spark.createDataFrame([(1, "a"), (2, None)], "id bigint, t string")
    for fmt in ("parquet", "orc", "json", "csv"):
        back = sources.read(spark, fmt, sources.write(df, fmt, str(tmp_path / fmt)), "id bigint, t string")
        assert sorted((r["id"], r["t"]) for r in back.collect()) == [(1, "a"), (2, None)]
