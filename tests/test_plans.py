"""What the physical plans must look like at scale."""

from natrep import registry
from natrep.plans.dump import explain
from tests.conftest import TINY


def test_scans_read_only_what_is_needed(spark):
    d = registry.dump("w1", spark, TINY, keep_stages=False)
    text = explain(d)["local"]
    schema = next(line for line in text.splitlines() if "ReadSchema" in line)
    assert "l_extendedprice" not in schema and "l_quantity" in schema


def test_view_is_broadcast_and_holders_are_limited_before_they_meet(spark):
    plans = explain(registry.dump("w1", spark, TINY, keep_stages=False))
    assert "BroadcastHashJoin" in plans["keep"] and "WindowGroupLimit" in plans["view"] and "TakeOrderedAndProject" in plans["view"]
    assert "CartesianProduct" not in "".join(plans.values())


def test_data_is_not_read_before_the_exchange(spark):
    plans = explain(registry.dump("w3", spark, TINY, keep_stages=False))
    assert all("data#" not in line for name in ("view", "load", "order") for line in plans[name].splitlines() if "Exchange" in line and "hashpartitioning" in line)


def test_filters_reach_the_scan(spark):
    from natrep import sources

    text = sources.table(spark, TINY, "events", "event_id", "user_id").where("user_id = 3")._jdf.queryExecution().toString()
    assert "PushedFilters: [IsNotNull(user_id), EqualTo(user_id,3)]" in text


def test_binary_minimum_takes_the_sort_path_and_gives_the_same(spark):
    """Aggregates over byte strings cannot be hashed in place; both paths agree."""
    from pyspark.sql import functions as F

    df = spark.createDataFrame([(1, b"b"), (1, b"a"), (2, b"c")], "rank int, data binary")
    by_bytes = df.groupBy("rank").agg(F.min("data").alias("low"))
    assert "SortAggregate" in by_bytes._jdf.queryExecution().toString()
    assert {r["rank"]: bytes(r["low"]) for r in by_bytes.collect()} == {1: b"a", 2: b"c"}
