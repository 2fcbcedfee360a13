"""Every query that has an oracle, against DuckDB on the smallest tables."""

import duckdb
import numpy as np
import pandas as pd
import pytest

from natrep import registry
from tests.conftest import TINY

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()
#: Sweeps over many settings, which the driver runs; their parts are tested by the other queries.
LONG = {"shuffle_gain_k_sweep", "receive_by_setting", "view_exact_f_sweep", "weak_scaling", "strong_scaling", "dedup_ratio_by_chunk_size"}


def plain(df: pd.DataFrame) -> list[tuple]:
    def value(v):
        if v is None or v is pd.NaT or v is pd.NA or (isinstance(v, float) and np.isnan(v)):
            return "null"
        if isinstance(v, (bool, np.bool_)):
            return str(bool(v))
        if isinstance(v, (int, float, np.number)):
            return f"{float(v):.5f}"
        return str(v)

    return sorted(tuple(value(v) for v in row) for row in df[sorted(df.columns)].itertuples(index=False))


@pytest.fixture(scope="module")
def duck():
    con = duckdb.connect()
    con.execute("SET timezone = 'UTC'")
    for t in TABLES:
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{TINY}/{t}.parquet'")
    return con


@pytest.mark.parametrize("name", sorted(set(registry.oracle_sql()) - LONG))
def test_query_equals_sql(spark, duck, name):
    got = registry.queries()[name](spark, TINY).toPandas()
    want = duck.execute(registry.oracle_sql()[name]).df()
    assert sorted(got.columns) == sorted(want.columns)
    assert plain(got) == plain(want)


@pytest.mark.parametrize("name", sorted(set(registry.queries()) - set(registry.oracle_sql()) - {"overhead_timings"}))
def test_other_queries_run(spark, name):
    assert registry.queries()[name](spark, TINY).count() > 0


def test_flagship(spark):
    rows = {r["method"]: r for r in registry.flagship(spark, TINY).collect()}
    assert rows["collective"]["traffic"] < rows["local"]["traffic"] < rows["full"]["traffic"]
