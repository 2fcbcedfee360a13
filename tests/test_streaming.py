from datetime import datetime, timedelta

from pyspark.sql import functions as F

from natrep import streaming


def feed(spark, path, files):
    schema = "rank int, fp string, ts timestamp"
    for i, rows in enumerate(files):
        spark.createDataFrame(rows, schema).coalesce(1).write.parquet(f"{path}/f{i}")
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", 1).option("recursiveFileLookup", True).parquet(str(path))


def at(hour):
    return datetime(2024, 1, 1) + timedelta(hours=hour)


def test_index_counts_ranks_once(spark, tmp_path):
    stream = feed(spark, tmp_path / "in", [[(0, "a", at(0)), (0, "a", at(1)), (1, "a", at(1))], [(1, "a", at(2)), (2, "a", at(2)), (9, "b", at(2))]])
    seen = []
    query = streaming.index(stream, 10, 2).writeStream.foreachBatch(lambda df, i: seen.extend(df.collect())).option("checkpointLocation", str(tmp_path / "c")).outputMode("update").trigger(availableNow=True).start()
    query.awaitTermination()
    last = {}
    for r in seen:
        last[r["fp"]] = max(last.get(r["fp"], (0, [])), (r["freq"], r["ranks"]))
    assert last == {"a": (3, [0, 1]), "b": (1, [9])}


def test_interval_join_of_two_streams(spark, tmp_path):
    a = feed(spark, tmp_path / "a", [[(0, "x", at(0)), (1, "y", at(0))]])
    b = feed(spark, tmp_path / "b", [[(2, "x", at(5)), (3, "x", at(40)), (4, "z", at(1))]])
    streaming.start(streaming.shared_chunks(a, b), str(tmp_path / "out"), str(tmp_path / "c")).awaitTermination()
    assert [(r["fp"], r["rank_a"], r["rank_b"]) for r in spark.read.parquet(str(tmp_path / "out")).collect()] == [("x", 0, 2)]


def test_memory_sink_and_dedup(spark, tmp_path):
    stream = feed(spark, tmp_path / "in", [[(0, "a", at(0)), (0, "a", at(0)), (1, "a", at(1))], [(0, "a", at(1))]])
    streaming.start_memory(streaming.dedup(stream, "10 hours"), "natrep_dedup", str(tmp_path / "c")).awaitTermination()
    assert sorted((r["rank"], r["fp"]) for r in spark.sql("SELECT rank, fp FROM natrep_dedup").collect()) == [(0, "a"), (1, "a")]


def test_late_rows_are_routed(spark):
    events = spark.createDataFrame([(1, at(1)), (2, at(30))], "id int, ts timestamp")
    closed = spark.createDataFrame([(at(0),)], "epoch timestamp").withColumn("epoch", F.window("epoch", "1 day")["start"])
    assert [r["id"] for r in streaming.late_rows(events, closed).collect()] == [1]
