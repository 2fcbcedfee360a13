"""The collective dump as one call."""

from __future__ import annotations

from contextlib import redirect_stdout
from dataclasses import dataclass, field
from io import StringIO

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from natrep.operators import baselines, chunking, designate, exchange, frequency, load, localdedup, offsets, partners, view
from natrep.session import checkpoint_dir, settled

METHODS = ("full", "local", "collective", "two_phase")


@dataclass
class DumpResult:
    """The stages of a dump, each a DataFrame."""

    n: int
    k: int
    method: str
    fingerprinted: DataFrame
    local: DataFrame
    keep: DataFrame
    load: DataFrame
    order: DataFrame
    pmap: DataFrame
    offsets: DataFrame
    windows: DataFrame
    plan: DataFrame
    store: DataFrame
    view: DataFrame | None = None
    classified: DataFrame | None = None
    notes: dict = field(default_factory=dict)

    def recipe(self) -> DataFrame:
        return localdedup.recipe(self.fingerprinted)


def choose(local: DataFrame, f: int, list_bytes: int = 40, budget: int = 8 << 30) -> dict:
    """Exact frequencies or the tree, and how to join the view: by counts of the local sets.

    The exact way shuffles every local fingerprint once and is the default; the tree bounds what a merge holds and is for
    when the distinct fingerprints would exceed the budget of the shuffle.
    """
    rows = local.count()
    return {"selection": "exact" if rows * list_bytes <= budget else "tree", "strategy": "broadcast" if f <= view.BROADCAST_ENTRIES else "shuffle_hash", "local_rows": rows}


def collective_dump(
    buffers: DataFrame, n: int, k: int, f: int = 1 << 17, *, method: str = "collective", chunk_size: int | None = None, selection: str = "exact", policy: str = "rendezvous", shuffle: bool = True,
    placement: str = "guarded", start: str = "zero", arity: int = 2, algo: str = "sha1", shuffle_key: str = "send", strategy: str | None = None, keep_stages: bool = True, nodes: list[int] | None = None, reuse_local: bool = False, local: DataFrame | None = None,
) -> DumpResult:
    """Plans a dump of the buffers of n ranks with k homes for every chunk.

    chunk_size None takes every region as one chunk. selection: exact, tree (which policies that count loads need), or auto,
    which counts the local sets first. placement: guarded, or literal (the published
    rule, which can give a chunk fewer distinct homes). strategy None broadcasts a view whose cap F bounds it and joins a
    larger one by hash. keep_stages writes local sets, view and loads to the checkpoint folder, so that buffers are hashed
    once however many stages read them; without it everything is one lazy plan. nodes: the node of each rank, so that copies
    go to nodes without one. reuse_local lets holders outside a list keep a chunk in place of a copy that would be sent.
    local: the local sets, if they are at hand (sweeps over k, f and method share them).
    """
    if method not in METHODS:
        raise ValueError(f"method is one of {METHODS}, not {method}")
    k_eff = partners.effective_k(n, k)
    strategy = strategy or ("broadcast" if f <= view.BROADCAST_ENTRIES else "shuffle_hash")
    chunks = chunking.as_pages(buffers) if chunk_size is None else chunking.split(buffers, chunk_size)
    prints = chunking.fingerprint(chunks, algo).drop("data")
    if keep_stages:
        checkpoint_dir(buffers.sparkSession)
    if method == "full" and keep_stages:
        prints = prints.checkpoint()
    if local is None:
        local = localdedup.local_unique(prints)
        local = local.checkpoint() if keep_stages and method != "full" else local
    listed = classified = None
    if method == "full":
        keep = baselines.full(prints, k_eff)
    elif method == "local":
        keep = baselines.local(local, k_eff)
    elif method == "two_phase":
        keep = baselines.two_phase(local, k_eff)
    else:
        if selection == "auto":
            selection = "tree" if policy in designate.COUNTING else choose(local, f)["selection"]
        listed = frequency.exact_top(local, k_eff, f, policy) if selection == "exact" else frequency.tree(local, n, k_eff, f, arity, policy)
        if keep_stages:
            listed = listed.checkpoint()
        classified = view.classify(local, listed, strategy)
        keep = view.fanout(classified, k_eff, start)
    cells = load.matrix(keep, n, k_eff)
    small = (lambda df: settled(df, n * k_eff)) if keep_stages else (lambda df: df)
    cells = small(cells)
    order = partners.shuffled(cells, n, k_eff, shuffle_key) if shuffle and method == "collective" else partners.identity(buffers.sparkSession, n)
    order = small(order)
    kept = cells.where("dist = 0").agg(F.sum("chunks")).collect()[0][0] if keep_stages else None
    pmap = partners.mapped(order, n, k_eff)
    if placement == "guarded" and method == "collective":
        copies = exchange.guarded_copies(keep, order, n, k_eff, nodes, local if reuse_local else None)
        copies = copies.checkpoint() if keep_stages else copies
        off = settled(offsets.of_copies(copies, order, n), n * n) if keep_stages else offsets.of_copies(copies, order, n)
        planned, windows = exchange.placed(copies, off), offsets.windows(off, order)
    else:
        off = small(offsets.compute(cells, pmap))
        planned, windows = exchange.plan(keep, off), offsets.windows(off)
    return DumpResult(n, k_eff, method, prints, local, keep, cells, order, pmap, off, windows, planned, exchange.store(keep, planned), listed, classified, {"k": k, "k_eff": k_eff, "selection": selection, "kept": kept})


def explain(result: DumpResult) -> dict[str, str]:
    """Formatted physical plan by stage."""
    out = {}
    for name in ("local", "view", "keep", "load", "order", "offsets", "plan", "store"):
        df = getattr(result, name)
        if df is not None:
            text = StringIO()
            with redirect_stdout(text):
                df.explain("formatted")
            out[name] = text.getvalue()
    return out
