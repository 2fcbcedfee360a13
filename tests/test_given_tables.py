"""Queries of the worked examples on tables made for the test, against loops: their results come from the rows of the table."""

from itertools import permutations
from math import log10

import pytest

from natrep import registry


def orders(spark, path, keys) -> str:
    spark.createDataFrame([(k,) for k in keys], "o_orderkey bigint").write.parquet(f"{path}/orders.parquet")
    return str(path)


#: Uneven shares, repeated keys and a row without one.
KEYS = [*range(40), *range(24, 34), 1000, 1001, 1001, 48 * 7 + 20, 24 * 9 + 23, None]


def held(keys) -> list[int]:
    """Different orders of each rank: ten of 24 on ranks 0 and 1, one on each of ranks 2 to 5."""
    ranks = [0] * 10 + [1] * 10 + [2, 3, 4, 5]
    return [sum(ranks[k % 24] == r for k in set(keys) - {None}) for r in range(6)]


def largest(order, c) -> int:
    """Every rank sends all it holds to the next two in the order."""
    return max(c[order[i - 1]] + c[order[i - 2]] for i in range(6))


def test_best_order_of_the_orders(spark, tmp_path):
    c = held(KEYS)
    assert c == [20, 18, 2, 1, 1, 2]
    rows = registry.best_order_figure(spark, orders(spark, tmp_path, KEYS)).collect()
    assert [r["max_receive"] for r in rows] == [min(largest(o, c) for o in permutations(range(6)))]


def shuffled(c) -> list[int]:
    """The two heaviest in front of two of the lightest each."""
    heavy = sorted(range(6), key=lambda r: (-c[r], r))
    return [heavy[0], heavy[5], heavy[4], heavy[1], heavy[3], heavy[2]]


def test_receives_of_the_orders(spark, tmp_path):
    c = held(KEYS)
    rows = registry.figure_receives(spark, orders(spark, tmp_path, KEYS)).collect()
    assert {r["setting"]: r["max_receive"] for r in rows} == {"plain": largest(range(6), c), "shuffled": largest(shuffled(c), c)}


def test_order_of_the_orders(spark, tmp_path):
    """The first two change places, since rank 1 holds more."""
    keys = [*range(9), *range(10, 20), *range(34, 44), 20, 21, 45, 22, 23]
    order = {r["pos"]: r["rank"] for r in registry.shuffle_order_figure(spark, orders(spark, tmp_path, keys)).collect()}
    assert [order[p] for p in range(6)] == shuffled(held(keys)) == [1, 5, 4, 0, 2, 3]


def test_naive_partners_of_the_documents(spark, tmp_path):
    """All chunks of a rank, repeated ones too, go to each of the next three."""
    texts = {0: ["a" * 64, "a" * 65], 5: ["b", "b", "ä" * 40], 18: ["a" * 64], 19: ["", None, "c" * 200], 38: ["d"]}
    rows = [(text, f"src{rank}") for rank, many in texts.items() for text in many]
    spark.createDataFrame([(i, *row) for i, row in enumerate(rows)], "doc_id bigint, text string, source string").write.parquet(f"{tmp_path}/documents.parquet")
    own = {r: [len((t or "").encode()) for x, many in texts.items() if x % 20 == r for t in many] for r in range(20)}
    want = {(r, d): ((r + d) % 20, sum(-(-n // 64) for n in own[r]), sum(own[r])) for r in range(20) for d in (1, 2, 3)}
    assert want[0, 1] == (1, 3, 129) and want[18, 3] == (1, 2, 65)
    assert {(r["src"], r["dist"]): (r["dst"], r["chunks"], r["bytes"]) for r in registry.partners_naive(spark, str(tmp_path)).collect()} == want


def test_collision_risk_of_the_documents(spark, tmp_path):
    texts = ["a" * 64 + "b" * 64, "b" * 64 + "a" * 63, "a" * 128, "äö" * 40, "", None, "c"]
    spark.createDataFrame([(i, t, f"src{i % 3}") for i, t in enumerate(texts)], "doc_id bigint, text string, source string").write.parquet(f"{tmp_path}/documents.parquet")
    n = len({b[i : i + 64] for t in texts if t for b in [t.encode()] for i in range(0, len(b), 64)})
    rows = registry.collision_risk(spark, str(tmp_path)).collect()
    assert {r["bits"]: r["log10_pairs"] for r in rows} == {b: pytest.approx(log10(n * n / 2 ** (b + 1)), abs=1e-6) for b in (32, 64, 128, 160)}


def test_no_chunks_have_no_collision_risk(spark, tmp_path):
    spark.createDataFrame([(1, "", "src1")], "doc_id bigint, text string, source string").write.parquet(f"{tmp_path}/documents.parquet")
    assert [(r["bits"], r["log10_pairs"]) for r in registry.collision_risk(spark, str(tmp_path)).collect()] == [(b, None) for b in (32, 64, 128, 160)]
