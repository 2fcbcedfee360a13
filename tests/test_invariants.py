"""Properties that hold for any number of ranks and copies, on random fixtures."""

import hashlib
import random

import pytest
from pyspark.sql import functions as F

from natrep.operators import chunking, designate, exchange, frequency, load, localdedup, offsets, partners, restore, view
from natrep.plans.dump import choose, collective_dump


def buffers(spark, n, seed, regions=3, common=6):
    rng = random.Random(seed)
    shared = [bytes([65 + i]) * 8 for i in range(common)]
    rows = []
    for rank in range(n):
        for region in range(regions):
            payload = b"".join(rng.choice(shared) if rng.random() < 0.6 else rng.randbytes(8) for _ in range(rng.randint(0, 6)))
            rows.append((rank, region, payload + rng.randbytes(rng.randint(0, 5))))
    return rows, spark.createDataFrame(rows, "rank int, region bigint, payload binary")


@pytest.mark.parametrize("engine", ["native", "arrow"])
@pytest.mark.parametrize("size", [1, 7, 8, 64])
def test_chunks_make_the_buffer_again(spark, engine, size):
    rows, df = buffers(spark, 4, size)
    pieces = {}
    for r in chunking.split(df, size, engine=engine).orderBy("rank", "region", "chunk_no").collect():
        assert r["len"] == len(r["data"]) <= size
        pieces.setdefault((r["rank"], r["region"]), []).append(bytes(r["data"]))
    assert {k: b"".join(v) for k, v in pieces.items()} == {(a, b): p for a, b, p in rows if p}


def test_padding_fills_the_last_chunk(spark):
    df = spark.createDataFrame([(0, 0, b"abcde"), (0, 1, b"abcd"), (0, 2, b"")], "rank int, region bigint, payload binary")
    for engine in ("native", "arrow"):
        got = sorted((r["region"], r["chunk_no"], bytes(r["data"])) for r in chunking.split(df, 4, pad=True, engine=engine).collect())
        assert got == [(0, 0, b"abcd"), (0, 1, b"e\0\0\0"), (1, 0, b"abcd")]


@pytest.mark.parametrize(("n", "k"), [(1, 3), (2, 2), (5, 3), (7, 4), (6, 6), (4, 9)])
def test_dump(spark, n, k):
    rows, df = buffers(spark, n, 10 * n + k)
    d = collective_dump(df, n, k, 1000, chunk_size=8, keep_stages=True)
    k_eff = min(n, k)
    local = {(r["rank"], r["fp"]) for r in d.local.collect()}
    assert d.fingerprinted.count() == d.local.agg(F.sum("copies")).collect()[0][0]
    holders = {}
    for rank, fp in local:
        holders.setdefault(fp, set()).add(rank)
    seen = {r["fp"]: r for r in d.view.collect()}
    assert set(seen) == set(holders)
    for fp, r in seen.items():
        assert r["freq"] == len(holders[fp]) and 1 <= r["d"] <= k_eff and set(r["ranks"]) <= holders[fp]
    fan = {}
    for r in d.keep.collect():
        fan[r["fp"]] = fan.get(r["fp"], 0) + r["fanout"]
    assert all(fan[fp] == max(k_eff - r["d"], 0) for fp, r in seen.items())
    cells = {(r["rank"], r["dist"]): r["chunks"] for r in d.load.collect()}
    assert len(cells) == n * k_eff and all(cells[r, j] >= cells[r, j + 1] for r in range(n) for j in range(1, k_eff - 1))
    assert sorted(r["pos"] for r in d.order.collect()) == list(range(n))
    homes = {r["fp"]: r["n_homes"] for r in restore.homes(d.store).collect()}
    assert all(homes[fp] >= min(k, n) for fp in holders)


@pytest.mark.parametrize(("n", "k"), [(5, 3), (6, 4)])
def test_any_failures_below_k_lose_nothing(spark, n, k):
    rows, df = buffers(spark, n, 77)
    d = collective_dump(df, n, k, 1000, chunk_size=8, keep_stages=True)
    assert restore.lost_by_failures(d.store, n, k - 1).agg(F.max("n_lost")).collect()[0][0] == 0
    stored = exchange.with_data(d.store, d.keep, chunking.split(df, 8))
    got = {(r["rank"], r["region"]): bytes(r["payload"]) for r in restore.rebuild(d.recipe(), stored, list(range(k - 1))).collect()}
    assert got == {(a, b): p for a, b, p in rows if p}


@pytest.mark.parametrize(("n", "k", "more"), [(4, 2, {"placement": "literal"}), (7, 3, {"placement": "literal"}), (9, 4, {"placement": "literal"}), (5, 3, {}), (9, 4, {}), (8, 3, {"nodes": [0, 0, 1, 1, 2, 2, 3, 3]}), (7, 4, {"reuse_local": True}), (8, 3, {"selection": "tree", "policy": "running"})])
def test_slots_tile_every_window(spark, n, k, more):
    _, df = buffers(spark, n, n)
    d = collective_dump(df, n, k, 3, chunk_size=8, keep_stages=True, **more)
    slots, size = {}, {}
    for r in d.plan.collect():
        slots.setdefault(r["dst"], []).append(r["slot"])
        size[r["dst"]] = size.get(r["dst"], 0) + r["len"]
    sizes = {r["dst"]: (r["window_slots"], r["window_bytes"]) for r in d.windows.collect()}
    assert sorted(sizes) == list(range(n)) and set(slots) <= set(sizes)
    assert all(sorted(slots.get(dst, [])) == list(range(c)) and size.get(dst, 0) == b for dst, (c, b) in sizes.items())
    if more.get("placement") == "literal":
        assert sum(c for c, _ in sizes.values()) == load.send(d.load).agg(F.sum("send")).collect()[0][0]
    found = offsets.locate(d.offsets, d.plan.select("dst", "slot"))
    assert {(r["dst"], r["slot"], r["src"]) for r in found.collect()} == {(r["dst"], r["slot"], r["src"]) for r in d.plan.collect()}


def test_regions_named_twice_give_their_own_bytes(spark):
    rows = [(0, 1, b"aaaaaaaa"), (0, 1, b"bbbbbbbb"), (1, 1, b"bbbbbbbb"), (1, 2, b"cccccccc")]
    df = spark.createDataFrame(rows, "rank int, region bigint, payload binary")
    d = collective_dump(df, 2, 2, 100, keep_stages=True)
    got = exchange.with_data(d.store, d.keep, chunking.as_pages(df)).collect()
    assert len(got) == 6 and all(hashlib.sha1(r["data"]).hexdigest() == r["fp"] for r in got)


def test_two_homes_are_indifferent_to_the_order(spark):
    _, df = buffers(spark, 6, 3)
    a, b = (collective_dump(df, 6, 2, 2, chunk_size=8, placement="literal", shuffle=x) for x in (True, False))
    assert sorted(r["window_slots"] for r in a.windows.collect()) == sorted(r["window_slots"] for r in b.windows.collect())


def closed_form(loads, k):
    n = len(loads)
    order = sorted(range(n), key=lambda r: (-loads[r], r))
    heads, tail, out, head = -(-n // k), n - 1, [], 0
    while len(out) < n:
        out.append(order[head])
        head += 1
        for _ in range(k - 1):
            if tail >= heads and len(out) < n:
                out.append(order[tail])
                tail -= 1
    return out


@pytest.mark.parametrize(("n", "k"), [(1, 2), (5, 2), (8, 3), (13, 4), (20, 3)])
def test_order_interleaves_heavy_and_light(spark, n, k):
    rng = random.Random(n * k)
    loads = [rng.randint(0, 9) for _ in range(n)]
    k_eff = min(n, k)
    df = spark.createDataFrame([(r, d, c, c) for r, c in enumerate(loads) for d in range(max(2, k_eff))], "rank int, dist int, chunks bigint, bytes bigint")
    got = {r["pos"]: r["rank"] for r in partners.shuffled(df, n, k).collect()}
    expected = closed_form([c * (max(2, k_eff) - 1) for c in loads], k_eff) if k_eff > 1 else sorted(range(n), key=lambda r: (-loads[r], r))
    assert [got[p] for p in range(n)] == expected


@pytest.mark.parametrize("policy", ["first", "rendezvous", "running", "bucketed"])
@pytest.mark.parametrize(("n", "arity"), [(5, 2), (9, 3), (8, 8)])
def test_uncapped_tree_is_exact(spark, policy, n, arity):
    _, df = buffers(spark, n, 5)
    own = localdedup.local_unique(chunking.fingerprint(chunking.split(df, 8)))
    exact = {r["fp"]: r["freq"] for r in frequency.counts(own).collect()}
    root = frequency.tree(own, n, 3, 10_000, arity=arity, policy=policy).collect()
    assert {r["fp"]: r["freq"] for r in root} == exact
    assert all(r["d"] == min(3, r["freq"]) for r in root)
    if policy in designate.STATELESS:
        lists = {r["fp"]: r["ranks"] for r in frequency.exact(own, 3, policy).collect()}
        assert {r["fp"]: r["ranks"] for r in root} == lists


def test_capped_tree_never_overcounts(spark):
    _, df = buffers(spark, 8, 6)
    own = localdedup.local_unique(chunking.fingerprint(chunking.split(df, 8)))
    exact = {r["fp"]: r["freq"] for r in frequency.counts(own).collect()}
    for leaf_cut in (False, True):
        root = frequency.tree(own, 8, 3, 4, leaf_cut=leaf_cut).collect()
        assert len(root) <= 4 and all(r["freq"] <= exact[r["fp"]] for r in root)


def plain_tree(held, n, k, f, arity=2, policy="running", leaf_cut=False):
    """The capped reduction with loops and dictionaries. held: fingerprints of each rank."""

    def cut(entries):
        top = sorted(entries, key=lambda fp: (-entries[fp][0], fp))[:f]
        return {fp: entries[fp] for fp in top}

    def fewer(entries):
        load = {}
        for _, ranks in entries.values():
            for r in ranks:
                load[r] = load.get(r, 0) + 1
        out = {}
        for fp in sorted(entries):
            freq, ranks = entries[fp]
            ranks = sorted(ranks)
            if policy == "rendezvous":
                ranks = sorted(sorted(ranks, key=lambda r, fp=fp: hashlib.sha1(f"{fp}:{r}".encode()).hexdigest())[:k])
            while len(ranks) > k:
                worst = max(ranks, key=lambda r: (load[r], -r))
                ranks.remove(worst)
                load[worst] -= 1
            out[fp] = (freq, ranks)
        return out

    nodes = [{fp: (1, [r]) for fp in held[r]} for r in range(n)]
    if leaf_cut:
        nodes = [cut(x) for x in nodes]
    while len(nodes) > 1:
        above = []
        for i in range(0, len(nodes), arity):
            both = {}
            for x in nodes[i : i + arity]:
                for fp, (freq, ranks) in x.items():
                    before = both.get(fp, (0, []))
                    both[fp] = (before[0] + freq, before[1] + ranks)
            above.append(cut(fewer(both)))
        nodes = above
    return nodes[0]


def held_by(own, n):
    held = [set() for _ in range(n)]
    for r in own.select("rank", "fp").collect():
        held[r["rank"]].add(r["fp"])
    return held


@pytest.mark.parametrize(("n", "arity", "f", "policy", "leaf_cut"), [(8, 2, 6, "running", False), (7, 2, 8, "running", True), (9, 3, 5, "running", False), (8, 2, 5, "rendezvous", True)])
def test_capped_tree_by_brute_force(spark, n, arity, f, policy, leaf_cut):
    _, df = buffers(spark, n, 50 + n, regions=4, common=12)
    own = localdedup.local_unique(chunking.fingerprint(chunking.split(df, 8)))
    root = frequency.tree(own, n, 3, f, arity=arity, policy=policy, leaf_cut=leaf_cut).collect()
    assert {r["fp"]: (r["freq"], r["ranks"]) for r in root} == plain_tree(held_by(own, n), n, 3, f, arity, policy, leaf_cut)


def test_registered_trees_by_brute_force(spark):
    from natrep import registry
    from tests.conftest import TINY

    own = registry.local_sets("w2", spark, TINY)
    as_list = lambda rows: {r["fp"]: (r["freq"], [int(x) for x in r["ranks"].split(",")]) for r in rows}
    held = held_by(own, 8)
    assert as_list(registry.queries()["view_tree_running"](spark, TINY).collect()) == plain_tree(held, 8, 3, 256)
    assert as_list(registry.queries()["designate_running"](spark, TINY).collect()) == plain_tree(held, 8, 3, 1 << 17)
    seven = held_by(registry.local_sets("w7", spark, TINY), 8)
    count = [sum(r in ranks for _, ranks in plain_tree(seven, 8, 3, 1024).values()) for r in range(8)]
    row = registry.queries()["identical_datasets_running"](spark, TINY).collect()[0]
    assert (row["most"], row["fewest"]) == (max(count), min(count))


def test_dump_by_the_tree_by_brute_force(spark):
    """Reduction, designation, fan-outs, rank order and guarded windows with loops."""
    from natrep import registry
    from tests.conftest import TINY

    n, k, f = 8, 3, 256
    held = held_by(registry.local_sets("w2", spark, TINY), n)
    listed = plain_tree(held, n, k, f)
    kept = [[(fp, None) for fp in sorted(held[r]) if fp not in listed or r in listed[fp][1]] for r in range(n)]
    fan = {}
    for r in range(n):
        for fp, _ in kept[r]:
            if fp in listed:
                ranks = listed[fp][1]
                missing = max(k - len(ranks), 0)
                fan[r, fp] = missing // len(ranks) + (ranks.index(r) < missing % len(ranks))
            else:
                fan[r, fp] = k - 1
    send = [sum(fan[r, fp] for fp, _ in kept[r]) for r in range(n)]
    heavy = sorted(range(n), key=lambda r: (-send[r], r))
    order, light = [], n - 1
    for head in heavy[: -(-n // k)]:
        order.append(head)
        for _ in range(k - 1):
            if light >= -(-n // k) and len(order) < n:
                order.append(heavy[light])
                light -= 1
    got = [0] * n
    units = {}
    for (r, fp), c in sorted(fan.items()):
        units.setdefault(fp if fp in listed else (r, fp), []).append((r, c))
    for senders in units.values():
        home = {r for r, _ in senders}
        for r, c in senders:
            for _ in range(c):
                to = next((x for j in range(1, n) if (x := order[(order.index(r) + j) % n]) not in home), None)
                if to is not None:
                    home.add(to)
                    got[to] += 1
    rows = {r["rank"]: (r["kept"], r["send"], r["receive"]) for r in registry.queries()["dump_tree_running"](spark, TINY).collect()}
    assert rows == {r: (len(kept[r]), send[r], got[r]) for r in range(n)}


def test_policies_on_one_merge():
    fps, lists = ["a", "b", "c"], [[0, 1, 2], [0, 1, 2], [0, 1, 2]]
    assert designate._running(fps, lists, 1, 0) == [[2], [1], [0]]
    assert designate._bucketed(["00000000", "00000001"], [[0, 1], [0, 1]], 2, 4) == [[0, 1], [0, 1]]


def test_exact_frequencies_take_no_policy_that_counts(spark):
    _, df = buffers(spark, 3, 1)
    own = localdedup.local_unique(chunking.fingerprint(chunking.split(df, 8)))
    with pytest.raises(ValueError):
        frequency.exact(own, 2, "running")


def test_fanout_round_robin(spark):
    df = spark.createDataFrame([(r, "f", 8, [1, 4], 2, "designated") for r in (1, 4)], "rank int, fp string, len int, ranks array<int>, d int, verdict string")
    assert {r["rank"]: r["fanout"] for r in view.fanout(df, 5).collect()} == {1: 2, 4: 1}
    assert sorted(r["fanout"] for r in view.fanout(df, 5, "hash").collect()) == [1, 2]


def test_node_aware_copies(spark):
    _, df = buffers(spark, 8, 9)
    nodes = [r % 4 for r in range(8)]
    d = collective_dump(df, 8, 3, 0, chunk_size=8, nodes=nodes, keep_stages=True)
    homes = {}
    for r in d.store.collect():
        homes.setdefault((r["fp"], r["src"]), set()).add(r["home"])
    assert all(len({nodes[h] for h in hs}) >= 3 for hs in homes.values())


def test_commit_replaces_only_its_homes(spark, tmp_path):
    _, df = buffers(spark, 4, 4)
    d = collective_dump(df, 4, 2, 100, chunk_size=8, keep_stages=True)
    path = exchange.commit(d.store, str(tmp_path / "store"))
    n = spark.read.parquet(path).count()
    exchange.commit(d.store.where("home = 1"), path)
    assert spark.read.parquet(path).count() == n == d.store.count()


def test_choice_of_selection(spark):
    _, df = buffers(spark, 4, 4)
    own = localdedup.local_unique(chunking.fingerprint(chunking.split(df, 8)))
    assert choose(own, 1 << 17)["selection"] == "exact" and choose(own, 1 << 24)["strategy"] == "shuffle_hash"
    assert choose(own, 10, budget=10)["selection"] == "tree"
