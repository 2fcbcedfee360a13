"""DuckDB SQL of the dump's stages, written independently of the DataFrame code: one chain of common tables for a setting."""

from __future__ import annotations


def buffers(w: str, n: int) -> str:
    digits = lambda e: f"lpad(CAST(CAST(round({e}) AS BIGINT) AS VARCHAR), 4, '0')"
    if w in ("w1", "w4", "w8"):
        m, keep = (64, f" WHERE l_orderkey % 64 < {n}") if w == "w8" else (n, "")
        return f"SELECT CAST(l_orderkey % {m} AS INTEGER) AS rank, CAST(l_orderkey * 8 + l_linenumber AS BIGINT) AS region, encode(l_returnflag || l_linestatus || {digits('l_quantity')} || {digits('l_tax * 100')}) AS payload FROM lineitem{keep}"
    if w == "w2":
        return f"SELECT CAST(user_id % {n} AS INTEGER) AS rank, CAST(event_id AS BIGINT) AS region, encode(rpad(event_type || props, 24, ' ')) AS payload FROM events"
    if w == "w3":
        return f"SELECT CAST(CAST(regexp_extract(source, '([0-9]+)', 1) AS INTEGER) % {n} AS INTEGER) AS rank, CAST(doc_id AS BIGINT) AS region, encode(text) AS payload FROM documents"
    if w in ("w13", "w16"):
        return f"SELECT CAST(doc_id % {n} AS INTEGER) AS rank, CAST(doc_id AS BIGINT) AS region, encode(text) AS payload FROM documents"
    if w == "w14_pages":
        return f"SELECT CAST(page_id % {n} AS INTEGER) AS rank, CAST(page_id AS BIGINT) AS region, encode(html) AS payload FROM pages"
    if w == "w14_conversations":
        return f"SELECT CAST(conv_id % {n} AS INTEGER) AS rank, CAST(conv_id * 10000 + turn AS BIGINT) AS region, encode(text) AS payload FROM conversations"
    if w == "w15":
        return f"""SELECT CAST(vec_id % {n} AS INTEGER) AS rank, CAST(vec_id * 1000 + p AS BIGINT) AS region,
            encode(array_to_string(list_transform(embedding[p * 16 + 1 : p * 16 + 16], lambda x: CAST(CAST(round(CAST(x AS DOUBLE) * 1000000) AS BIGINT) AS VARCHAR)), ',')) AS payload
            FROM (SELECT vec_id, embedding, unnest(generate_series(0, (len(embedding) - 1) // 16)) AS p FROM embeddings)"""
    if w == "w18":
        return f"SELECT CAST(o_orderkey % {n} AS INTEGER) AS rank, CAST(o_orderkey AS BIGINT) AS region, encode(o_orderstatus || rpad(o_orderpriority, 16, ' ') || strftime(o_orderdate, '%Y-%m')) AS payload FROM orders"
    nation = "SELECT CAST(r AS INTEGER) AS rank, CAST(n_nationkey AS BIGINT) AS region, encode('nation ' || lpad(CAST(n_nationkey AS VARCHAR), 2, '0') || ' ' || n_name) AS payload FROM nation, range({n}) t(r) WHERE n_nationkey < {rows}"
    if w == "w7":
        return nation.format(n=n, rows=25)
    if w == "w6":
        return "SELECT CAST(CASE WHEN turn < 20 THEN turn // 10 ELSE turn - 18 END AS INTEGER) AS rank, CAST(o_orderkey AS BIGINT) AS region, encode('order ' || CAST(o_orderkey AS VARCHAR)) AS payload FROM (SELECT o_orderkey, (o_orderkey % 24 + 24) % 24 AS turn FROM orders)"
    if w == "w5":
        own = "SELECT CAST((row_number() OVER (ORDER BY o_orderkey) - 1) // 90 AS INTEGER) AS rank, CAST(o_orderkey + 1000 AS BIGINT) AS region, encode('order ' || CAST(o_orderkey AS VARCHAR)) AS payload FROM (SELECT DISTINCT o_orderkey FROM orders ORDER BY o_orderkey LIMIT 180)"
        return f"{nation.format(n=n, rows=20)} UNION ALL {own}"
    raise ValueError(w)


def chain(w: str = "w1", n: int = 8, size: int | None = None, k: int = 3, f: int = 1024, policy: str = "rendezvous", method: str = "collective", shuffle: bool = True, pad: bool = False, start: str = "zero", cells: str | None = None, view: str | None = None, first: dict[str, str] | None = None) -> str:
    """WITH buffers, chunks, prints, local, freq, view, classified, keep, cells, ranked, pmap, offsets, windows, plan, store."""
    if size:
        data = f"payload[1 + {size} * i : {size} * (i + 1)]"
        if pad:
            data = f"CAST(unhex(rpad(hex({data}), {2 * size}, '0')) AS BLOB)"
        chunks = f"SELECT rank, region, CAST(i AS INTEGER) AS chunk_no, {data} AS data FROM (SELECT *, unnest(generate_series(0, (octet_length(payload) - 1) // {size})) AS i FROM buffers WHERE octet_length(payload) > 0)"
    else:
        chunks = "SELECT rank, region, 0 AS chunk_no, payload AS data FROM buffers WHERE octet_length(payload) > 0"
    key = {"rendezvous": "sha1(fp || ':' || CAST(rank AS VARCHAR)), rank", "first": "rank"}[policy]
    index = "list_position(ranks, rank) - 1"
    if start == "hash":
        index = f"({index} + CAST('0x' || substr(fp, 1, 7) AS BIGINT) % d) % d"
    keep = {
        "collective": f"SELECT rank, fp, len, verdict, CAST(CASE WHEN verdict = 'unlisted' THEN {k - 1} ELSE greatest({k} - d, 0) // d + CASE WHEN {index} < greatest({k} - d, 0) % d THEN 1 ELSE 0 END END AS INTEGER) AS fanout FROM classified WHERE verdict <> 'discard'",
        "local": f"SELECT rank, fp, len, 'unlisted' AS verdict, {k - 1} AS fanout FROM local",
        "full": f"SELECT rank, fp, len, 'unlisted' AS verdict, {k - 1} AS fanout FROM prints",
        "two_phase": f"SELECT min(rank) AS rank, fp, max(len) AS len, 'designated' AS verdict, {k - 1} AS fanout FROM local GROUP BY fp",
    }[method]
    s = "CAST(row_number() OVER (ORDER BY sum(CASE WHEN dist >= 1 THEN chunks ELSE 0 END) DESC, rank) - 1 AS INTEGER)"
    heads = -(-n // k)
    pos = f"CASE WHEN s < {heads} THEN s * {k} ELSE (({n - 1} - s) // {max(1, k - 1)}) * {k} + 1 + ({n - 1} - s) % {max(1, k - 1)} END" if k > 1 else "s"
    order = f"SELECT rank, CAST({pos} AS INTEGER) AS pos FROM (SELECT rank, {s} AS s FROM cells GROUP BY rank)" if shuffle and method == "collective" else f"SELECT CAST(r AS INTEGER) AS rank, CAST(r AS INTEGER) AS pos FROM range({n}) t(r)"
    tables = {
        "buffers": buffers(w, n), "chunks": chunks,
        "prints": "SELECT rank, region, chunk_no, CAST(octet_length(data) AS INTEGER) AS len, sha1(data) AS fp FROM chunks",
        "local": "SELECT rank, fp, max(len) AS len, count(*) AS copies, CAST(min(region * 1000000 + chunk_no) // 1000000 AS BIGINT) AS first_region, CAST(min(region * 1000000 + chunk_no) % 1000000 AS INTEGER) AS first_chunk FROM prints GROUP BY rank, fp",
        "freq": "SELECT fp, count(*) AS freq FROM local GROUP BY fp",
        "top": f"SELECT fp, freq FROM freq ORDER BY freq DESC, fp LIMIT {f}",
        "held": f"SELECT fp, rank, freq FROM local JOIN top USING (fp) QUALIFY row_number() OVER (PARTITION BY fp ORDER BY {key}) <= {k}",
        "view": view or "SELECT fp, max(freq) AS freq, list(rank ORDER BY rank) AS ranks, CAST(count(*) AS INTEGER) AS d FROM held GROUP BY fp",
        "classified": "SELECT l.*, ranks, d, CASE WHEN d IS NULL THEN 'unlisted' WHEN list_contains(ranks, rank) THEN 'designated' ELSE 'discard' END AS verdict FROM local l LEFT JOIN view USING (fp)",
        "keep": keep,
        "grid": f"SELECT CAST(r AS INTEGER) AS rank, CAST(j AS INTEGER) AS dist FROM range({n}) a(r), range({k}) b(j)",
        "cells": cells or "SELECT g.rank, g.dist, CAST(count(keep.fp) AS BIGINT) AS chunks, CAST(coalesce(sum(keep.len), 0) AS BIGINT) AS bytes FROM grid g LEFT JOIN keep ON keep.rank = g.rank AND keep.fanout >= g.dist GROUP BY g.rank, g.dist",
        "ranked": order,
        "pmap": f"SELECT a.rank AS src, CAST(j AS INTEGER) AS dist, b.rank AS dst FROM ranked a, range(1, {k}) t(j), ranked b WHERE b.pos = (a.pos + j) % {n}",
        "offsets": "SELECT dst, src, p.dist, CAST(coalesce(sum(chunks) OVER (PARTITION BY dst ORDER BY p.dist ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS BIGINT) AS off, chunks AS slots, bytes FROM pmap p JOIN cells c ON c.rank = p.src AND c.dist = p.dist",
        "windows": "SELECT dst, CAST(sum(slots) AS BIGINT) AS window_slots, CAST(sum(bytes) AS BIGINT) AS window_bytes FROM offsets GROUP BY dst",
        "plan": "SELECT k.src, o.dst, k.dist, k.fp, k.len, CAST(o.off + row_number() OVER (PARTITION BY k.src, k.dist ORDER BY k.fp) - 1 AS BIGINT) AS slot FROM (SELECT rank AS src, fp, len, CAST(unnest(generate_series(1, fanout)) AS INTEGER) AS dist FROM keep WHERE fanout > 0) k JOIN offsets o ON o.src = k.src AND o.dist = k.dist",
        "store": "SELECT rank AS home, fp, 'kept' AS role, rank AS src, len, CAST(row_number() OVER (PARTITION BY rank ORDER BY fp) - 1 AS BIGINT) AS slot FROM keep UNION ALL SELECT dst, fp, 'received', src, len, slot FROM plan",
    }
    if first:  # tables that the view is made of
        tables = {a: b for name, sql in tables.items() for a, b in ([*first.items()] if name == "view" else []) + [(name, sql)]}
    return "WITH " + ",\n".join(f"{name} AS ({sql})" for name, sql in tables.items()) + "\n"


def levels(n: int, arity: int) -> int:
    out, left = 0, n
    while left > 1:
        left, out = -(-left // arity), out + 1
    return out


def tree_tables(n: int, k: int, f: int, arity: int = 2, leaf_cut: bool = False, tie: str = "fp") -> dict[str, str]:
    """The levels of the tree reduction written out, entries (e) and holders (r) in tables of their own, and its root."""
    key = lambda node: "fp" if tie == "fp" else f"sha1(fp || '/' || CAST({node} AS VARCHAR))"
    out = {"e0": "SELECT rank AS node, fp, CAST(1 AS BIGINT) AS freq FROM local"}
    if leaf_cut:
        out["e0"] += f" QUALIFY row_number() OVER (PARTITION BY rank ORDER BY {key('rank')}) <= {f}"
    out["r0"] = "SELECT node, fp, node AS rank FROM e0"
    for level in range(1, levels(n, arity) + 1):
        up = f"node // {arity}"
        out[f"e{level}"] = f"SELECT {up} AS node, fp, CAST(sum(freq) AS BIGINT) AS freq FROM e{level - 1} GROUP BY {up}, fp QUALIFY row_number() OVER (PARTITION BY {up} ORDER BY sum(freq) DESC, {key(f'({up})')}) <= {f}"
        out[f"r{level}"] = f"SELECT r.node // {arity} AS node, r.fp, rank FROM r{level - 1} r JOIN e{level} e ON e.node = r.node // {arity} AND e.fp = r.fp QUALIFY row_number() OVER (PARTITION BY r.node // {arity}, r.fp ORDER BY sha1(r.fp || ':' || CAST(rank AS VARCHAR)), rank) <= {k}"
    last = levels(n, arity)
    out["root"] = f"SELECT e.fp, e.freq, list(rank ORDER BY rank) AS ranks, CAST(count(*) AS INTEGER) AS d FROM e{last} e JOIN r{last} r ON r.fp = e.fp GROUP BY e.fp, e.freq"
    return out


def tree(n: int, k: int, f: int, arity: int = 2, w: str = "w1", leaf_cut: bool = False, tie: str = "fp", **more) -> str:
    """The chain of a dump whose view is the root of the tree."""
    return chain(w, n, k=k, f=f, view="SELECT fp, freq, ranks, d FROM root", first=tree_tables(n, k, f, arity, leaf_cut, tie), **more)


def guarded(n: int, nodes: str = "{}", spare: int = 0, keep: str = "keep") -> str:
    """filled (fp, len, held, homes, senders) and received (fp, len, src, dst): placement that avoids homes, one copy after the
    other. nodes: the node of a rank, as an expression; spare: holders that may take a copy before others are asked."""
    node = nodes.format
    walk = f"list_transform(range(1, {n}), lambda j: seat[(spot[s[1] + 1] + j) % {n} + 1])"
    if spare:
        walk = f"list_concat(spare, {walk})"
    fresh = f"list_filter({walk}, lambda r: NOT list_contains(acc, r) AND NOT list_contains(list_transform(acc, lambda h: {node('h')}), {node('r')}))"
    sends = "list_transform(range(fanout), lambda x: [rank])"
    held = f"SELECT fp, list_slice(list(rank ORDER BY rank), 1, {spare}) AS spare FROM local GROUP BY fp" if spare else "SELECT NULL AS fp, NULL AS spare WHERE false"
    return f""", seats AS (SELECT list(rank ORDER BY pos) AS seat, list(pos ORDER BY rank) AS spot FROM ranked), spares AS ({held}),
        asked AS (SELECT fp, max(len) AS len, list(rank ORDER BY rank) AS first, flatten(list({sends} ORDER BY rank)) AS senders FROM {keep} WHERE verdict = 'designated' GROUP BY fp HAVING sum(fanout) > 0
                  UNION ALL SELECT fp, len, [rank], {sends} FROM {keep} WHERE verdict = 'unlisted' AND fanout > 0),
        filled AS (SELECT fp, len, len(first) AS held, senders, list_reduce(list_prepend(first, senders), lambda acc, s: list_append(acc, {fresh}[1])) AS homes FROM asked LEFT JOIN spares USING (fp), seats),
        received AS (SELECT fp, len, unnest(senders)[1] AS src, unnest(homes[held + 1:]) AS dst FROM filled)
        """


def chosen(prefix: str, ranks: str = "ranks") -> str:
    return prefix + f"SELECT fp, freq, array_to_string(list_transform({ranks}, lambda x: CAST(x AS VARCHAR)), ',') AS ranks, d FROM "
