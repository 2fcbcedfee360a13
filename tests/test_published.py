"""The published examples and the shapes of the reported results, on the given tables."""

import pytest

from natrep import registry
from natrep.operators import chunking, frequency, localdedup, metrics, offsets, partners
from natrep.plans import experiments as ex
from tests.conftest import SMALL, TINY


@pytest.mark.parametrize(("workload", "counts"), [("w1", (60000, 19859, 2700)), ("w2", (10000, 3654, 500)), ("w3", (39127, 38506, 35745)), ("w14_pages", (25926, 25137, 24222)), ("w14_conversations", (9275, 9268, 9243))])
def test_redundancy_of_the_workloads(spark, workload, counts):
    row = registry._counts(spark, SMALL, workload).collect()[0]
    assert (row["total"], row["n_local"], row["n_global"]) == counts


def test_figure_receives(spark):
    assert {r["setting"]: r["max_receive"] for r in registry.figure_receives(spark, SMALL).collect()} == {"plain": 15000 * 200 / 240, "shuffled": 15000 * 110 / 240}


@pytest.mark.parametrize(("shuffle", "most"), [(False, 200), (True, 110)])
def test_figure_receives_by_the_published_loads(spark, shuffle, most):
    cells = ex.figure_load(spark)
    order = partners.shuffled(cells, 6, 3) if shuffle else partners.identity(spark, 6)
    windows = offsets.windows(offsets.compute(cells, partners.mapped(order, 6, 3)))
    assert max(r["window_slots"] for r in windows.collect()) == most


def test_figure_order(spark):
    order = {r["pos"]: r["rank"] for r in partners.shuffled(ex.figure_load(spark), 6, 3).collect()}
    assert [order[p] for p in range(6)] == [0, 5, 4, 1, 3, 2]


def test_shared_and_private_rows(spark):
    row = registry._gains(spark, SMALL, "w5", (3,)).collect()[0]
    assert (row["max_plain"], row["max_shuffled"], row["gain"]) == (180, 90, 50.0)


def test_identical_datasets(spark):
    rows = {r["policy"]: r for r in registry.identical_datasets(spark, SMALL).collect()}
    assert rows["first"]["kept"] == rows["rendezvous"]["kept"] == 75
    assert rows["first"]["most"] == 25 and 9 < rows["rendezvous"]["most"] < 16
    running = registry.identical_datasets_running(spark, SMALL).collect()[0]
    assert (running["most"], running["fewest"]) == (10, 9)


def test_running_designation_is_even(spark):
    own = localdedup.local_unique(ex.fingerprints("w1", spark, SMALL))
    running = metrics.designation_balance(frequency.tree(own, 8, 3, 1 << 17, policy="running"), 8).collect()[0]
    assert (running["most"], running["fewest"]) == (1013, 1012)
    first = metrics.designation_balance(frequency.exact(own, 3, "first"), 8).collect()[0]
    assert (first["most"], first["fewest"]) == (2490, 5)
    priced = metrics.designation_balance(frequency.exact(own, 3, "priced"), 8).collect()[0]
    assert priced["most"] - priced["fewest"] < 40


def test_selection_quality_of_the_capped_tree(spark):
    row = registry.selection_quality(spark, SMALL).collect()[0]
    assert 0.6 < row["recall"] < 0.75 and row["n_listed"] == 256


def test_unique_content_falls_with_f(spark):
    got = {r["f"]: r["chunks"] for r in registry.view_exact_f_sweep(spark, SMALL).collect()}
    values = [got[f] for f in sorted(got)]
    assert values == sorted(values, reverse=True) and got[4096] == 2700


def test_shuffling_helps_beyond_two_homes(spark):
    rows = {r["k"]: r for r in registry._gains(spark, SMALL, "w3", (2, 3)).collect()}
    assert (rows[2]["max_plain"], rows[2]["gain"]) == (2095, 0.0)
    assert (rows[3]["max_plain"], rows[3]["max_shuffled"]) == (4238, 4027)


def test_collective_sends_least_and_grows_slowest(spark):
    sends = {}
    for method in ("full", "local", "collective"):
        for k in (1, 3, 6):
            sends[method, k] = metrics.send_size(registry.dump("w1", spark, SMALL, k=k, f=1 << 17, method=method).load).collect()[0]["avg_send"]
    assert all(sends[m, 1] == 0 for m in ("full", "local", "collective"))
    assert (sends["full", 3], sends["local", 3], sends["collective", 3]) == (15000, 4964.75, 0)
    assert (sends["full", 6], sends["local", 6]) == (37500, 12411.875) and sends["collective", 6] < 100


def test_collision_risk():
    assert chunking.collision_risk(2.7e10, 64) == pytest.approx(20, rel=0.05)
    assert chunking.collision_risk(2.7e10, "sha1") < 1e-27
