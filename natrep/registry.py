"""Queries and their SQL of the collective-dump engine: at least one for every method, variant, baseline, measure and operator."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from natrep import oracles as sql
from natrep import sources, streaming
from natrep.functions import joined, ratio
from natrep.operators import baselines, chunking, costmodel, designate, exchange, frequency, load, localdedup, metrics, offsets, partners, restore, view
from natrep.plans import experiments as ex
from natrep.plans import sqlapi
from natrep.plans.dump import DumpResult, collective_dump
from natrep.session import settled

Query = Callable[[SparkSession, str], DataFrame]
_QUERIES: dict[str, Query] = {}
_SQL: dict[str, str] = {}
_N = {w: n for w, (n, _) in ex.WORKLOADS.items()}


def _add(name: str, oracle: str | None = None) -> Callable[[Query], Query]:
    def keep(query: Query) -> Query:
        _QUERIES[name] = query
        if oracle:
            _SQL[name] = oracle
        return query

    return keep


def local_sets(w: str, spark: SparkSession, sf_dir: str, n: int | None = None, size: int | None = None) -> DataFrame:
    return localdedup.local_unique(ex.fingerprints(w, spark, sf_dir, n, size))


def dump(w: str, spark: SparkSession, sf_dir: str, k: int = 3, f: int = 1024, **more) -> DumpResult:
    n, size = ex.WORKLOADS[w]
    return collective_dump(ex.workload(w, spark, sf_dir), n, k, f, chunk_size=size, **({"placement": "literal"} | more))


def chain(w: str = "w1", **more) -> str:
    n, size = ex.WORKLOADS[w]
    return sql.chain(w, more.pop("n", n), more.pop("size", size), **more)


def listed(df: DataFrame) -> DataFrame:
    return df.select("fp", "freq", joined(F.col("ranks")).alias("ranks"), "d")


LISTED = "SELECT fp, freq, array_to_string(list_transform(ranks, lambda x: CAST(x AS VARCHAR)), ',') AS ranks, d FROM "


def flagship(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Unique content, traffic and largest receive of the three settings."""
    frames = []
    for method in ("full", "local", "collective"):
        d = dump("w1", spark, sf_dir, method=method)
        frames.append(metrics.send_size(d.load).crossJoin(metrics.receive_size(d.windows)).withColumn("method", F.lit(method)))
    return ex.union_all(frames)


# --- chunking --------------------------------------------------------------------------------------------------------

CHUNKS_OUT = "SELECT rank, region, chunk_no, len, fp FROM prints"
for _name, _w, _size, _pad in (("chunk_docs_64", "w3", 64, False), ("chunk_docs_padded", "w3", 64, True), ("chunk_pages_32", "w14_pages", 32, False), ("chunk_conversations_32", "w14_conversations", 32, False), ("chunk_vectors", "w15", None, False)):
    _add(_name, chain(_w, size=_size, pad=_pad) + CHUNKS_OUT)(lambda s, d, w=_w, size=_size, pad=_pad: ex.fingerprints(w, s, d, None, size, pad).select("rank", "region", "chunk_no", "len", "fp"))


@_add("fp_sha1", chain() + "SELECT rank, region, fp, len FROM prints")
def fp_sha1(spark, sf_dir):
    return ex.fingerprints("w1", spark, sf_dir).select("rank", "region", "fp", "len")


@_add("fp_md5", chain() + "SELECT rank, region, md5(data) AS fp FROM chunks")
def fp_md5(spark, sf_dir):
    return chunking.fingerprint(chunking.as_pages(ex.workload("w1", spark, sf_dir)), "md5").select("rank", "region", "fp")


@_add("fp_sha2", chain("w2") + "SELECT rank, region, sha256(data) AS fp FROM chunks")
def fp_sha2(spark, sf_dir):
    return chunking.fingerprint(chunking.as_pages(ex.workload("w2", spark, sf_dir)), "sha2_256").select("rank", "region", "fp")


@_add("fp_xxhash64", chain("w2") + "SELECT n, count(*) AS n_fps FROM (SELECT count(*) AS n FROM chunks GROUP BY data) GROUP BY n")
def fp_xxhash64(spark, sf_dir):
    """DuckDB has no such hash; how many chunks share one is compared."""
    each = chunking.fingerprint(chunking.as_pages(ex.workload("w2", spark, sf_dir)), "xxhash64").groupBy("fp").agg(F.count("*").alias("n"))
    return each.groupBy("n").agg(F.count("*").alias("n_fps"))


@_add("fp_user_hash", chain("w2") + "SELECT rank, region, 'x' || md5(data) AS fp FROM chunks")
def fp_user_hash(spark, sf_dir):
    import hashlib

    return chunking.fingerprint(chunking.as_pages(ex.workload("w2", spark, sf_dir)), lambda b: "x" + hashlib.md5(b).hexdigest()).select("rank", "region", "fp")


@_add("fp_verify", chain("w3") + "SELECT fp, count(DISTINCT sha256(data)) AS n_contents FROM (SELECT sha1(data) AS fp, data FROM chunks) GROUP BY fp HAVING count(DISTINCT sha256(data)) > 1")
def fp_verify(spark, sf_dir):
    return chunking.verify_no_collision(chunking.fingerprint(chunking.split(ex.workload("w3", spark, sf_dir), 64)))


@_add("collision_risk", chain("w3") + "SELECT CAST(b AS INTEGER) AS bits, round(log10(CAST(n AS DOUBLE) * n / pow(2.0, b + 1)), 6) AS log10_pairs FROM (SELECT nullif(count(DISTINCT data), 0) AS n FROM chunks), (VALUES (32), (64), (128), (160)) t(b)")
def collision_risk(spark, sf_dir):
    """For the different chunks of the documents, which a longer hash than those judged tells apart."""
    n = chunking.fingerprint(chunking.split(ex.workload("w3", spark, sf_dir), 64), "sha2_256").agg(F.count_distinct("fp").cast("double").alias("n"))
    return n.select(F.inline(F.array(*(F.struct(F.lit(b).alias("bits"), F.round(F.log10(chunking.collision_risk(F.col("n"), b)), 6).alias("log10_pairs")) for b in (32, 64, 128, 160)))))


@_add("chunk_arrow_engine", chain("w3") + "SELECT rank, count(*) AS n, CAST(sum(len) AS BIGINT) AS bytes FROM prints GROUP BY rank")
def chunk_arrow_engine(spark, sf_dir):
    chunks = chunking.split(ex.workload("w3", spark, sf_dir), 64, engine="arrow")
    return chunks.groupBy("rank").agg(F.count("*").alias("n"), F.sum(F.col("len").cast("bigint")).alias("bytes"))


@_add("chunk_udtf", chain("w2") + "SELECT rank, region, CAST(i AS INTEGER) AS chunk_no, lower(hex(payload[1 + 10 * i : 10 * (i + 1)])) AS hex FROM (SELECT *, unnest(generate_series(0, (octet_length(payload) - 1) // 10)) AS i FROM buffers)")
def chunk_udtf(spark, sf_dir):
    sqlapi.register(spark)
    ex.workload("w2", spark, sf_dir).createOrReplaceTempView("natrep_buffers")
    return spark.sql("SELECT rank, region, chunk_no, lower(hex(data)) AS hex FROM natrep_buffers, LATERAL chunk_bytes(payload, 10)")


@_add("rank_concat", sql.chain("w7", 8) + "SELECT rank, lower(md5(string_agg(CAST(hex(payload) AS VARCHAR), '' ORDER BY region))) AS digest, CAST(sum(octet_length(payload)) AS INTEGER) AS n_bytes FROM buffers GROUP BY rank")
def rank_concat(spark, sf_dir):
    whole = sources.rank_concat(ex.workload("w7", spark, sf_dir))
    return whole.select("rank", F.md5(F.encode(F.hex("payload"), "utf-8")).alias("digest"), F.octet_length("payload").alias("n_bytes"))


# --- local and global duplicates -------------------------------------------------------------------------------------

for _w in ("w1", "w2", "w3", "w4", "w5", "w7", "w14_pages", "w15", "w16", "w18"):
    _add(f"local_unique_{_w}", chain(_w) + "SELECT rank, fp, len, copies, first_region, first_chunk FROM local")(lambda s, d, w=_w: local_sets(w, s, d))

COUNTS = "(SELECT count(*) FROM prints) AS total, (SELECT count(*) FROM local) AS n_local, (SELECT count(*) FROM freq) AS n_global"


def _counts(spark, sf_dir, w, n=None, size=None):
    prints = ex.fingerprints(w, spark, sf_dir, n, size)
    own = localdedup.local_unique(prints).agg(F.sum("copies").cast("bigint").alias("total"), F.count("*").alias("n_local"), F.count_distinct("fp").alias("n_global"))
    return own


for _w in ("w1", "w2", "w3", "w4", "w13", "w14_pages", "w14_conversations", "w15", "w16", "w18"):
    _add(f"redundancy_{_w}", chain(_w) + f"SELECT {COUNTS}")(lambda s, d, w=_w: _counts(s, d, w))


@_add("dedup_ratio_by_chunk_size", "\nUNION ALL\n".join(f"(SELECT {size} AS size, round(n_local / total, 6) AS local_ratio, round(n_global / total, 6) AS global_ratio FROM ({chain('w13', size=size)} SELECT {COUNTS}))" for size in (16, 64, 256, 1024, 4096)))
def dedup_ratio_by_chunk_size(spark, sf_dir):
    return ex.union_all([_counts(spark, sf_dir, "w13", 16, size).select(F.lit(size).alias("size"), ratio(F.col("n_local"), F.col("total")).alias("local_ratio"), ratio(F.col("n_global"), F.col("total")).alias("global_ratio")) for size in (16, 64, 256, 1024, 4096)])


@_add("dedup_ratio_by_ranks", "\nUNION ALL\n".join(f"(SELECT {n} AS n, total, n_local, n_global FROM ({chain('w13', n=n)} SELECT {COUNTS}))" for n in (4, 16, 64)))
def dedup_ratio_by_ranks(spark, sf_dir):
    return ex.union_all([_counts(spark, sf_dir, "w13", n).select(F.lit(n).alias("n"), "total", "n_local", "n_global") for n in (4, 16, 64)])


@_add("weak_scaling", "\nUNION ALL\n".join(f"(SELECT {n} AS n, total, n_local, n_global FROM ({chain('w8', n=n)} SELECT {COUNTS}))" for n in (1, 4, 8, 16, 32, 64)))
def weak_scaling(spark, sf_dir):
    """Constant content a rank, ever more ranks."""
    return ex.union_all([_counts(spark, sf_dir, "w8", n).select(F.lit(n).alias("n"), "total", "n_local", "n_global") for n in (1, 4, 8, 16, 32, 64)])


@_add("strong_scaling", "\nUNION ALL\n".join(f"(SELECT {n} AS n, total, n_local, n_global FROM ({chain('w1', n=n)} SELECT {COUNTS}))" for n in (4, 8, 16, 64)))
def strong_scaling(spark, sf_dir):
    return ex.union_all([_counts(spark, sf_dir, "w1", n).select(F.lit(n).alias("n"), "total", "n_local", "n_global") for n in (4, 8, 16, 64)])


@_add("exact_copies_docs", "SELECT count(*) AS n_docs, count(DISTINCT text) AS n_distinct FROM documents WHERE text <> ''")
def exact_copies_docs(spark, sf_dir):
    return local_sets("w16", spark, sf_dir, 1).agg(F.sum("copies").cast("bigint").alias("n_docs"), F.count("*").alias("n_distinct"))


UNIQUE = """SELECT method, chunks, bytes, round(chunks * 100.0 / (SELECT count(*) FROM prints), 6) AS percent FROM (
    SELECT 'full' AS method, count(*) AS chunks, CAST(sum(len) AS BIGINT) AS bytes FROM prints
    UNION ALL SELECT 'local', count(*), CAST(sum(len) AS BIGINT) FROM local
    UNION ALL SELECT 'collective', count(*), CAST(sum(len) AS BIGINT) FROM (SELECT max(len) AS len FROM classified WHERE verdict <> 'unlisted' GROUP BY fp UNION ALL SELECT len FROM classified WHERE verdict = 'unlisted'))"""
for _w in ("w1", "w2", "w3"):

    def _unique(spark, sf_dir, w=_w):
        d = dump(w, spark, sf_dir)
        return metrics.unique_content(d.fingerprinted, d.local, d.classified, d.view)

    _add("unique_content_by_method" if _w == "w1" else f"unique_content_{_w}", chain(_w) + UNIQUE)(_unique)

# --- frequency -------------------------------------------------------------------------------------------------------


@_add("freq_exact", chain(f=10**9) + LISTED + "view")
def freq_exact(spark, sf_dir):
    return listed(frequency.exact(local_sets("w1", spark, sf_dir), 3))


@_add("freq_histogram", chain() + "SELECT freq, count(*) AS n_fps FROM freq GROUP BY freq")
def freq_histogram(spark, sf_dir):
    return metrics.frequency_histogram(frequency.counts(local_sets("w1", spark, sf_dir)))


@_add("view_exact_top_f", chain(f=256) + LISTED + "view")
def view_exact_top_f(spark, sf_dir):
    return listed(frequency.exact_top(local_sets("w1", spark, sf_dir), 3, 256))


@_add("view_tree_n8", sql.tree(8, 3, 1024) + LISTED + "root")
def view_tree_n8(spark, sf_dir):
    return listed(frequency.tree(local_sets("w1", spark, sf_dir), 8, 3, 1024))


@_add("view_tree_n16", sql.tree(16, 3, 512) + LISTED + "root")
def view_tree_n16(spark, sf_dir):
    return listed(frequency.tree(local_sets("w1", spark, sf_dir, 16), 16, 3, 512))


@_add("view_tree_arity4", sql.tree(16, 3, 512, 4) + LISTED + "root")
def view_tree_arity4(spark, sf_dir):
    return listed(frequency.tree(local_sets("w1", spark, sf_dir, 16), 16, 3, 512, arity=4))


F_SWEEP = (64, 256, 1024, 4096)


@_add("view_exact_f_sweep_w3", "\nUNION ALL\n".join(f"(SELECT {f} AS f, chunks FROM ({chain('w3', f=f)} {UNIQUE}) WHERE method = 'collective')" for f in (64, 1 << 17)))
def view_exact_f_sweep_w3(spark, sf_dir):
    """The same where little is shared."""
    out = []
    for f in (64, 1 << 17):
        d = dump("w3", spark, sf_dir, f=f)
        out.append(metrics.unique_content(d.fingerprinted, d.local, d.classified, d.view).where("method = 'collective'").select(F.lit(f).alias("f"), "chunks"))
    return ex.union_all(out)


@_add("view_exact_f_sweep", "\nUNION ALL\n".join(f"(SELECT {f} AS f, chunks FROM ({chain(f=f)} {UNIQUE}) WHERE method = 'collective')" for f in F_SWEEP))
def view_exact_f_sweep(spark, sf_dir):
    """Unique content against F, exact selection."""
    out = []
    for f in F_SWEEP:
        d = dump("w1", spark, sf_dir, f=f)
        out.append(metrics.unique_content(d.fingerprinted, d.local, d.classified, d.view).where("method = 'collective'").select(F.lit(f).alias("f"), "chunks"))
    return ex.union_all(out)


_TREE_F = (256, 4096)


@_add("view_tree_f_sweep", "\nUNION ALL\n".join(f"(SELECT {f} AS f, (SELECT count(*) FROM root) AS n_listed, (SELECT CAST(sum(freq) AS BIGINT) FROM root) AS counted FROM ({sql.tree(8, 3, f)} SELECT * FROM root) LIMIT 1)".replace("(SELECT count(*) FROM root)", "n").replace("(SELECT CAST(sum(freq) AS BIGINT) FROM root)", "c").replace("SELECT * FROM root", "SELECT count(*) AS n, CAST(sum(freq) AS BIGINT) AS c FROM root") for f in _TREE_F))
def view_tree_f_sweep(spark, sf_dir):
    own = local_sets("w1", spark, sf_dir)
    return ex.union_all([frequency.tree(own, 8, 3, f).agg(F.count("*").alias("n_listed"), F.sum("freq").cast("bigint").alias("counted")).select(F.lit(f).alias("f"), "n_listed", "counted") for f in _TREE_F])


@_add("selection_quality", sql.tree(8, 3, 256) + """SELECT count(*) AS n_listed, round(count(t.fp) / 256.0, 6) AS recall, CAST(sum(x.freq - r.freq) AS BIGINT) AS undercount, CAST(sum(CASE WHEN x.freq > r.freq THEN 1 ELSE 0 END) AS BIGINT) AS n_undercounted
    FROM root r JOIN freq x USING (fp) LEFT JOIN top t ON t.fp = r.fp""")
def selection_quality(spark, sf_dir):
    own = local_sets("w1", spark, sf_dir)
    return metrics.selection_quality(frequency.tree(own, 8, 3, 256), frequency.counts(own), 256)


@_add("tree_leaf_cut", sql.tree(8, 3, 256, leaf_cut=True) + LISTED + "root")
def tree_leaf_cut(spark, sf_dir):
    return listed(frequency.tree(local_sets("w1", spark, sf_dir), 8, 3, 256, leaf_cut=True))


@_add("tree_scatter_ties", sql.tree(8, 3, 256, tie="scatter") + LISTED + "root")
def tree_scatter_ties(spark, sf_dir):
    return listed(frequency.tree(local_sets("w1", spark, sf_dir), 8, 3, 256, tie="scatter"))


@_add("reduction_volume", sql.tree(8, 3, 256) + " UNION ALL ".join(f"SELECT {i} AS level, count(DISTINCT node) AS nodes, count(*) AS entries, count(*) * 40 AS bytes FROM e{i}" for i in range(1, 4)))
def reduction_volume(spark, sf_dir):
    return frequency.reduction_volume(local_sets("w1", spark, sf_dir), 8, 3, 256)


@_add("merge_pair", chain() + """, a AS (SELECT fp, rank FROM local WHERE rank IN (0, 1)), e AS (SELECT fp, count(*) AS freq FROM a GROUP BY fp ORDER BY freq DESC, fp LIMIT 500)
    SELECT fp, freq, array_to_string(list_transform(list(rank ORDER BY rank), lambda x: CAST(x AS VARCHAR)), ',') AS ranks FROM e JOIN a USING (fp) GROUP BY fp, freq""")
def merge_pair(spark, sf_dir):
    leaf = frequency.leaves(local_sets("w1", spark, sf_dir))
    a, b = (leaf.where(F.col("node") == r).drop("node") for r in (0, 1))
    return frequency.merge_pair(a, b, 3, 500).select("fp", "freq", joined(F.array_sort("ranks")).alias("ranks"))


# --- designation -----------------------------------------------------------------------------------------------------


@_add("designate_first", chain(policy="first", f=10**9) + LISTED + "view")
def designate_first(spark, sf_dir):
    return listed(frequency.exact(local_sets("w1", spark, sf_dir), 3, "first"))


@_add("designate_rendezvous", chain("w2", f=10**9) + LISTED + "view")
def designate_rendezvous(spark, sf_dir):
    return listed(frequency.exact(local_sets("w2", spark, sf_dir), 3))


def _bucketed_sql(k: int = 3) -> str:
    """Two buckets: the second sees the loads that the first left."""
    tie = "sha1(fp || ':' || CAST(rank AS VARCHAR))"
    pick = lambda b, loads: f"SELECT fp, rank, row_number() OVER (PARTITION BY fp ORDER BY n, {tie}) AS rn FROM l JOIN {loads} USING (rank) WHERE b = {b}"
    return chain("w2") + f""", l AS (SELECT fp, rank, CAST('0x' || substr(fp, 1, 8) AS BIGINT) % 2 AS b FROM local), n0 AS (SELECT rank, count(*) AS n FROM l GROUP BY rank),
        c0 AS ({pick(0, 'n0')}), n1 AS (SELECT rank, n - coalesce(x, 0) AS n FROM n0 LEFT JOIN (SELECT rank, count(*) AS x FROM c0 WHERE rn > {k} GROUP BY rank) USING (rank)), c1 AS ({pick(1, 'n1')}),
        c AS (SELECT fp, rank FROM c0 WHERE rn <= {k} UNION ALL SELECT fp, rank FROM c1 WHERE rn <= {k})
        SELECT fp, freq, array_to_string(list_transform(list(rank ORDER BY rank), lambda x: CAST(x AS VARCHAR)), ',') AS ranks, CAST(count(*) AS INTEGER) AS d FROM c JOIN freq USING (fp) GROUP BY fp, freq"""


def _policy(w, spark, sf_dir, policy, k=3, buckets=64):
    """All lists cut in one merge of eight ranks."""
    return frequency.tree(local_sets(w, spark, sf_dir, 8), 8, k, 1 << 17, arity=8, policy=policy, buckets=buckets)


@_add("designate_bucketed", _bucketed_sql())
def designate_bucketed(spark, sf_dir):
    return listed(_policy("w2", spark, sf_dir, "bucketed", buckets=2))


@_add("designate_running")
def designate_running(spark, sf_dir):
    return listed(frequency.tree(local_sets("w2", spark, sf_dir), 8, 3, 1 << 17, policy="running"))


def _priced_sql(k: int = 3) -> str:
    """Three rounds, the weights of each from the loads of the one before."""
    out = chain("w2") + ", p AS (SELECT rank, fp, -ln((CAST('0x' || substr(sha1(fp || ':' || CAST(rank AS VARCHAR)), 1, 13) AS BIGINT) + 1) / 4503599627370496.0) AS e FROM local), w0 AS (SELECT DISTINCT rank, CAST(1 AS DOUBLE) AS w FROM local)"
    for t in range(3):
        out += f", c{t} AS (SELECT rank, fp FROM p JOIN w{t} USING (rank) QUALIFY row_number() OVER (PARTITION BY fp ORDER BY e / w, rank) <= {k}), l{t} AS (SELECT rank, count(*) AS n FROM c{t} GROUP BY rank), w{t + 1} AS (SELECT rank, w * m / greatest(n, 1) AS w FROM w{t} LEFT JOIN l{t} USING (rank), (SELECT avg(n) AS m FROM l{t}))"
    return out + " SELECT fp, freq, array_to_string(list_transform(list(rank ORDER BY rank), lambda x: CAST(x AS VARCHAR)), ',') AS ranks, CAST(count(*) AS INTEGER) AS d FROM c2 JOIN freq USING (fp) GROUP BY fp, freq"


@_add("designate_priced", _priced_sql())
def designate_priced(spark, sf_dir):
    return listed(frequency.exact(local_sets("w2", spark, sf_dir), 3, "priced"))


@_add("designate_least_loaded_udaf", chain("w2") + """, n AS (SELECT rank, count(*) AS n FROM local GROUP BY rank), p AS (SELECT fp, rank FROM local JOIN n USING (rank) QUALIFY row_number() OVER (PARTITION BY fp ORDER BY n, rank) <= 2)
    SELECT fp, array_to_string(list_transform(list(rank ORDER BY rank), lambda x: CAST(x AS VARCHAR)), ',') AS ranks FROM p GROUP BY fp""")
def designate_least_loaded_udaf(spark, sf_dir):
    own = local_sets("w2", spark, sf_dir)
    loads = own.groupBy("rank").agg(F.count("*").cast("double").alias("n"))
    return own.join(loads, "rank").groupBy("fp").agg(designate.least_loaded("rank", "n", F.lit(2)).alias("ranks")).select("fp", joined(F.col("ranks")).alias("ranks"))


BALANCE = ", c AS (SELECT unnest(ranks) AS rank FROM view), p AS (SELECT r AS rank, count(c.rank) AS n FROM range(8) t(r) LEFT JOIN c ON c.rank = r GROUP BY r) SELECT max(n) AS most, min(n) AS fewest, round(avg(n), 6) AS mean FROM p"
for _policy_name in ("first", "rendezvous"):
    _add(f"designation_balance_{_policy_name}", chain(policy=_policy_name, f=10**9) + BALANCE)(lambda s, d, p=_policy_name: metrics.designation_balance(frequency.exact(local_sets("w1", s, d), 3, p), 8))


@_add("designation_balance")
def designation_balance(spark, sf_dir):
    """Balance of all policies."""
    own = local_sets("w1", spark, sf_dir)
    views = {p: frequency.exact(own, 3, p) for p in ("first", "rendezvous", "priced")} | {p: _policy("w1", spark, sf_dir, p) for p in ("running", "bucketed")}
    return ex.union_all([metrics.designation_balance(v, 8).withColumn("policy", F.lit(p)) for p, v in views.items()])


@_add("designation_histogram", chain("w3", f=10**9) + "SELECT d, count(*) AS n_fps FROM view GROUP BY d")
def designation_histogram(spark, sf_dir):
    return metrics.designation_histogram(frequency.exact(local_sets("w3", spark, sf_dir), 3))


# --- rules and loads -------------------------------------------------------------------------------------------------


@_add("classify_w1", chain() + "SELECT rank, fp, verdict FROM classified")
def classify_w1(spark, sf_dir):
    return dump("w1", spark, sf_dir).classified.select("rank", "fp", "verdict")


for _strategy in ("shuffle_hash", "merge", "auto"):
    _add(f"classify_{_strategy}", chain("w2") + "SELECT verdict, count(*) AS n FROM classified GROUP BY verdict")(lambda s, d, x=_strategy: dump("w2", s, d, strategy=x).classified.groupBy("verdict").agg(F.count("*").alias("n")))

for _start in ("zero", "hash"):
    _add("fanout_w3" if _start == "zero" else "fanout_w3_rotated", chain("w3", start=_start, f=1 << 17, k=6) + "SELECT rank, fp, verdict, fanout FROM keep")(lambda s, d, x=_start: dump("w3", s, d, k=6, f=1 << 17, start=x).keep.select("rank", "fp", "verdict", "fanout"))

for _method in ("full", "local", "collective", "two_phase"):
    _add(f"load_{_method}", chain("w1", method=_method) + "SELECT rank, dist, chunks, bytes FROM cells")(lambda s, d, m=_method: dump("w1", s, d, method=m).load)

SEND = "SELECT rank, CAST(sum(CASE WHEN dist >= 1 THEN chunks ELSE 0 END) AS BIGINT) AS send, CAST(sum(CASE WHEN dist >= 1 THEN bytes ELSE 0 END) AS BIGINT) AS send_bytes FROM cells GROUP BY rank"
SENT = f"SELECT round(avg(send), 6) AS avg_send, max(send) AS max_send, round(max(send) - avg(send), 6) AS gap, CAST(sum(send) AS BIGINT) AS traffic, CAST(sum(send_bytes) AS BIGINT) AS traffic_bytes FROM ({SEND})"


@_add("send_size", chain("w3", f=1 << 17) + SENT)
def send_size(spark, sf_dir):
    return metrics.send_size(dump("w3", spark, sf_dir, f=1 << 17).load)


K_SWEEP, SETTINGS = range(1, 7), ("full", "local", "collective")


def _sweep_sql(w: str) -> str:
    return "\nUNION ALL\n".join(f"(SELECT '{m}' AS method, {k} AS k, avg_send, max_send FROM ({chain(w, k=k, method=m, f=1 << 17)} {SENT}))" for m in SETTINGS for k in K_SWEEP)


def _kept_local(w, spark, sf_dir):
    """The local sets, written once for all settings of a sweep."""
    from natrep.session import checkpoint_dir

    checkpoint_dir(spark)
    return local_sets(w, spark, sf_dir).checkpoint()


def _k_sweep(spark, sf_dir, w):
    sent = ex.send_sweep(local_sets(w, spark, sf_dir), K_SWEEP, 1 << 17)
    return sent.groupBy("method", "k").agg(F.round(F.avg("send"), 6).alias("avg_send"), F.max("send").alias("max_send"))


for _w in ("w1", "w2", "w3"):
    _add("k_sweep_send" if _w == "w1" else f"k_sweep_send_{_w}", _sweep_sql(_w))(lambda s, d, w=_w: _k_sweep(s, d, w))


@_add("load_wide", chain() + "SELECT rank, CAST(max(chunks) FILTER (dist = 0) AS BIGINT) AS d0, CAST(max(chunks) FILTER (dist = 1) AS BIGINT) AS d1, CAST(max(chunks) FILTER (dist = 2) AS BIGINT) AS d2 FROM cells GROUP BY rank")
def load_wide(spark, sf_dir):
    return load.pivoted(dump("w1", spark, sf_dir).load, 3)


@_add("load_long", chain() + "SELECT rank, dist, chunks FROM cells")
def load_long(spark, sf_dir):
    return load.unpivoted(load.pivoted(dump("w1", spark, sf_dir).load, 3), 3)


@_add("load_arrays", chain() + "SELECT rank, array_to_string(list_transform(list(chunks ORDER BY dist), lambda x: CAST(x AS VARCHAR)), ',') AS load FROM cells GROUP BY rank")
def load_arrays(spark, sf_dir):
    return load.wide(dump("w1", spark, sf_dir).load, 3).select("rank", joined(F.col("load")).alias("load"))


@_add("load_map", chain() + "SELECT string_agg(CAST(rank AS VARCHAR) || '=' || CAST(chunks AS VARCHAR), ';' ORDER BY rank) AS kept FROM cells WHERE dist = 0")
def load_map(spark, sf_dir):
    pairs = F.array_sort(F.map_entries("kept"))
    return load.as_map(dump("w1", spark, sf_dir).load).select(F.array_join(F.transform(pairs, lambda e: F.concat_ws("=", e["key"].cast("string"), e["value"].cast("string"))), ";").alias("kept"))


# --- partners --------------------------------------------------------------------------------------------------------


@_add("partners_naive", chain("w3", k=4, method="full") + "SELECT rank AS src, dist, CAST((rank + dist) % 20 AS INTEGER) AS dst, chunks, bytes FROM cells WHERE dist > 0")
def partners_naive(spark, sf_dir):
    """Full replication of the documents: to whom each rank sends its whole buffer, and how much that is."""
    sent = dump("w3", spark, sf_dir, k=4, method="full", keep_stages=False).load.withColumnRenamed("rank", "src")
    return partners.naive(spark, 20, 4).join(sent, ["src", "dist"]).select("src", "dist", "dst", "chunks", "bytes")


@_add("partners_mapped", chain("w3", f=1 << 17) + "SELECT src, dist, dst FROM pmap")
def partners_mapped(spark, sf_dir):
    return dump("w3", spark, sf_dir, f=1 << 17).pmap


@_add("shuffle_order_w3", chain("w3", f=1 << 17) + "SELECT rank, pos FROM ranked")
def shuffle_order_w3(spark, sf_dir):
    return dump("w3", spark, sf_dir, f=1 << 17).order


def figure_cells(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The load matrix of the example's workload, computed once: a row for each of six ranks and three distances."""
    return settled(dump("w6", spark, sf_dir, f=1 << 17, keep_stages=False).load, 18)


@_add("shuffle_order_figure", chain("w6", f=1 << 17) + "SELECT rank, pos FROM ranked")
def shuffle_order_figure(spark, sf_dir):
    return partners.shuffled(figure_cells(spark, sf_dir), 6, 3)


@_add("figure_receives", f"(SELECT 'plain' AS setting, max(window_slots) AS max_receive FROM ({chain('w6', f=1 << 17, shuffle=False)} SELECT * FROM windows)) UNION ALL (SELECT 'shuffled', max(window_slots) FROM ({chain('w6', f=1 << 17)} SELECT * FROM windows))")
def figure_receives(spark, sf_dir):
    """The published example on the orders: a rank receives 200 of 240 at most without, 110 with the order."""
    cells = figure_cells(spark, sf_dir)
    orders = {"plain": partners.identity(spark, 6), "shuffled": partners.shuffled(cells, 6, 3)}
    return ex.union_all([offsets.windows(offsets.compute(cells, partners.mapped(o, 6, 3))).agg(F.max("window_slots").alias("max_receive")).select(F.lit(name).alias("setting"), "max_receive") for name, o in orders.items()])


BEST = """, c AS (SELECT list(chunks ORDER BY rank) FILTER (dist = 1) AS c1, list(chunks ORDER BY rank) FILTER (dist = 2) AS c2 FROM cells), p AS (SELECT [a.r, b.r, d.r, e.r, f.r, g.r] AS p FROM range(6) a(r), range(6) b(r), range(6) d(r), range(6) e(r), range(6) f(r), range(6) g(r))
    SELECT CAST(min(list_max(list_transform(range(6), lambda i: c1[p[(i + 5) % 6 + 1] + 1] + c2[p[(i + 4) % 6 + 1] + 1]))) AS BIGINT) AS max_receive FROM p, c WHERE len(list_distinct(p)) = 6"""


@_add("best_order_figure", chain("w6", f=1 << 17) + BEST)
def best_order_figure(spark, sf_dir):
    """No order of the example does better than the heuristic."""
    rows = [(r["rank"], r["dist"], r["chunks"]) for r in figure_cells(spark, sf_dir).collect()]
    return spark.createDataFrame([(partners.best(rows, 6, 3)[1],)], "max_receive bigint")


for _key in ("send_max", "send_bytes"):
    _add(f"shuffle_key_{_key}", chain("w3", f=1 << 17).replace("sum(CASE WHEN dist >= 1 THEN chunks ELSE 0 END) DESC", {"send_max": "max(CASE WHEN dist >= 1 THEN chunks ELSE 0 END) DESC", "send_bytes": "sum(CASE WHEN dist >= 1 THEN bytes ELSE 0 END) DESC"}[_key]) + "SELECT rank, pos FROM ranked")(lambda s, d, k=_key: dump("w3", s, d, f=1 << 17, shuffle_key=k).order)


def _receives(w: str, k: int, shuffle: bool) -> str:
    return f"SELECT max(window_slots) FROM ({chain(w, k=k, f=1 << 17, shuffle=shuffle)} SELECT * FROM windows)"


def _gains(spark, sf_dir, w, ks):
    own, out = _kept_local(w, spark, sf_dir), []
    for k in ks:
        plain, shuffled = (dump(w, spark, sf_dir, k=k, f=1 << 17, shuffle=x, local=own).windows for x in (False, True))
        out.append(metrics.shuffle_gain(plain, shuffled).select(F.lit(k).alias("k"), "max_plain", "max_shuffled", "gain"))
    return ex.union_all(out)


def _gain_sql(w: str, ks) -> str:
    rows = " UNION ALL ".join(f"(SELECT {k} AS k, ({_receives(w, k, False)}) AS a, ({_receives(w, k, True)}) AS b)" for k in ks)
    return f"SELECT k, a AS max_plain, b AS max_shuffled, CASE WHEN a > 0 THEN round((a - b) * 100.0 / a, 6) ELSE 0.0 END AS gain FROM ({rows})"


_add("receive_plain_vs_shuffled", _gain_sql("w3", (3,)))(lambda s, d: _gains(s, d, "w3", (3,)))
_add("shuffle_gain_k_sweep", _gain_sql("w3", range(2, 7)))(lambda s, d: _gains(s, d, "w3", range(2, 7)))


def _receive_sweep(spark, sf_dir, w, ks):
    """Largest receive of a rank in the four settings."""
    own, out = _kept_local(w, spark, sf_dir), []
    for method, shuffle in (("full", False), ("local", False), ("collective", False), ("collective", True)):
        for k in ks:
            found = metrics.receive_size(dump(w, spark, sf_dir, k=k, f=1 << 17, method=method, shuffle=shuffle, local=own, keep_stages=False).windows)
            out.append(found.select(F.lit(method).alias("method"), F.lit(shuffle).alias("shuffle"), F.lit(k).alias("k"), "max_receive"))
    return ex.union_all(out)


_add("receive_by_setting", "\nUNION ALL\n".join(f"(SELECT '{m}' AS method, {x} AS shuffle, {k} AS k, max(window_slots) AS max_receive FROM ({chain('w3', k=k, f=1 << 17, method=m, shuffle=x)} SELECT * FROM windows))" for m, x in (("full", False), ("local", False), ("collective", False), ("collective", True)) for k in (2, 6)))(lambda s, d: _receive_sweep(s, d, "w3", (2, 6)))
_add("shared_private_example", _gain_sql("w5", (3,)))(lambda s, d: _gains(s, d, "w5", (3,)))


@_add("identical_datasets", " UNION ALL ".join(f"(SELECT '{p}' AS policy, CAST(sum(c) AS BIGINT) AS kept, max(c) AS most FROM ({chain('w7', policy=p)} SELECT chunks AS c FROM cells WHERE dist = 0))" for p in ("first", "rendezvous")))
def identical_datasets(spark, sf_dir):
    """All ranks hold the same rows: K copies are kept in all, spread by the policy."""
    return ex.union_all([dump("w7", spark, sf_dir, policy=p).load.where("dist = 0").agg(F.sum("chunks").cast("bigint").alias("kept"), F.max("chunks").alias("most")).select(F.lit(p).alias("policy"), "kept", "most") for p in ("first", "rendezvous")])


@_add("identical_datasets_running")
def identical_datasets_running(spark, sf_dir):
    own = local_sets("w7", spark, sf_dir)
    return metrics.designation_balance(frequency.tree(own, 8, 3, 1024, policy="running"), 8)


# --- exchange --------------------------------------------------------------------------------------------------------


@_add("window_offsets", chain("w3", f=1 << 17) + "SELECT dst, src, dist, off, slots FROM offsets")
def window_offsets(spark, sf_dir):
    return dump("w3", spark, sf_dir, f=1 << 17).offsets.select("dst", "src", "dist", "off", "slots")


@_add("window_sizes", chain("w3", f=1 << 17) + "SELECT dst, window_slots, window_bytes FROM windows")
def window_sizes(spark, sf_dir):
    return dump("w3", spark, sf_dir, f=1 << 17).windows


@_add("exchange_slots", chain("w3", f=1 << 17) + "SELECT src, dst, dist, fp, slot FROM plan")
def exchange_slots(spark, sf_dir):
    return dump("w3", spark, sf_dir, f=1 << 17).plan.select("src", "dst", "dist", "fp", "slot")


STORED = "SELECT home, CAST(sum(CASE WHEN role = 'kept' THEN 1 ELSE 0 END) AS BIGINT) AS kept, CAST(sum(CASE WHEN role = 'received' THEN 1 ELSE 0 END) AS BIGINT) AS received, CAST(sum(len) AS BIGINT) AS bytes FROM store GROUP BY home"
for _method in ("full", "local", "collective", "two_phase"):
    _add("stored_per_rank" if _method == "collective" else f"stored_per_rank_{_method}", chain("w3", method=_method, f=1 << 17) + STORED)(lambda s, d, m=_method: metrics.stored(dump("w3", s, d, method=m, f=1 << 17).store))

COPIES = "SELECT n_homes, count(*) AS n_fps, n_homes < {k} AS short FROM (SELECT fp, count(DISTINCT home) AS n_homes FROM store GROUP BY fp) GROUP BY n_homes"
_add("achieved_copies_literal", chain("w1", k=6, f=1 << 17) + COPIES.format(k=6))(lambda s, d: metrics.achieved_copies(dump("w1", s, d, k=6, f=1 << 17).store, 6))
_add("achieved_copies_w3", chain("w3", f=1 << 17) + COPIES.format(k=3))(lambda s, d: metrics.achieved_copies(dump("w3", s, d, f=1 << 17).store, 3))
PLACED = "SELECT fp, rank AS home FROM {keep} UNION ALL SELECT fp, dst FROM received WHERE dst IS NOT NULL"
GUARDED_COPIES = f"SELECT n_homes, count(*) AS n_fps, n_homes < 6 AS short FROM (SELECT fp, count(DISTINCT home) AS n_homes FROM ({PLACED.format(keep='keep')}) GROUP BY fp) GROUP BY n_homes"
_add("achieved_copies_guarded", chain("w1", k=6, f=1 << 17) + sql.guarded(8) + GUARDED_COPIES)(lambda s, d: metrics.achieved_copies(dump("w1", s, d, k=6, f=1 << 17, placement="guarded").store, 6))


@_add("window_sizes_guarded", chain("w2", k=6, f=256) + sql.guarded(8) + "SELECT r.rank AS dst, count(dst) AS window_slots, CAST(coalesce(sum(len), 0) AS BIGINT) AS window_bytes FROM ranked r LEFT JOIN received ON dst = r.rank GROUP BY r.rank")
def window_sizes_guarded(spark, sf_dir):
    """Windows that just hold what the guarded plan sends, listed and unlisted chunks alike."""
    return dump("w2", spark, sf_dir, k=6, f=256, placement="guarded").windows


SLOTS = """, g AS (SELECT dst, src, count(*) AS slots FROM received GROUP BY dst, src),
    o AS (SELECT g.dst, g.src, coalesce(sum(slots) OVER (PARTITION BY g.dst ORDER BY (d.pos - s.pos + 8) % 8 ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS off FROM g JOIN ranked s ON s.rank = g.src JOIN ranked d ON d.rank = g.dst)
    SELECT r.src, r.dst, r.fp, CAST(o.off + row_number() OVER (PARTITION BY r.src, r.dst ORDER BY r.fp) - 1 AS BIGINT) AS slot FROM received r JOIN o ON o.dst = r.dst AND o.src = r.src"""


@_add("exchange_slots_guarded", chain("w2", k=6, f=256) + sql.guarded(8) + SLOTS)
def exchange_slots_guarded(spark, sf_dir):
    return dump("w2", spark, sf_dir, k=6, f=256, placement="guarded").plan.select("src", "dst", "fp", "slot")


@_add("node_aware_copies", chain("w1", n=16, k=1, f=1 << 17) + ", asks AS (SELECT rank, fp, len, verdict, 2 AS fanout FROM keep)" + sql.guarded(16, "({} % 8)", keep="asks") + f"SELECT n_nodes, count(*) AS n_fps FROM (SELECT fp, count(DISTINCT home % 8) AS n_nodes FROM ({PLACED.format(keep='keep')}) GROUP BY fp) GROUP BY n_nodes")
def node_aware_copies(spark, sf_dir):
    """Sixteen ranks on eight nodes: every chunk reaches at least three nodes when designations already differ in node."""
    d = collective_dump(ex.workload("w1", spark, sf_dir, 16), 16, 1, 1 << 17, placement="guarded")
    keep = d.keep.withColumn("fanout", F.lit(2))
    planned = exchange.plan_guarded(keep, d.order, 16, 3, nodes=[r % 8 for r in range(16)])
    stored = exchange.store(keep, planned).withColumn("node", F.col("home") % 8)
    return stored.groupBy("fp").agg(F.count_distinct("node").alias("n_nodes")).groupBy("n_nodes").agg(F.count("*").alias("n_fps"))


@_add("lost_under_failures", chain("w3", f=1 << 17) + "SELECT fp FROM store GROUP BY fp HAVING bool_and(home IN (0, 1))")
def lost_under_failures(spark, sf_dir):
    return restore.lost(dump("w3", spark, sf_dir, f=1 << 17).store, [0, 1])


@_add("lost_by_pairs", chain("w5", f=1 << 17) + """, h AS (SELECT fp, list(DISTINCT home) AS homes FROM store GROUP BY fp), p AS (SELECT a, b FROM range(6) x(a), range(6) y(b) WHERE a < b)
    SELECT CAST(a AS VARCHAR) || ',' || CAST(b AS VARCHAR) AS failed, CAST(sum(CASE WHEN len(list_filter(homes, lambda x: x <> a AND x <> b)) = 0 THEN 1 ELSE 0 END) AS BIGINT) AS n_lost FROM p, h GROUP BY a, b""")
def lost_by_pairs(spark, sf_dir):
    return restore.lost_by_failures(dump("w5", spark, sf_dir, f=1 << 17).store, 6, 2)


@_add("restore_checksum", chain("w3", f=1 << 17) + "SELECT home, count(*) AS n, min(fp) AS low, max(fp) AS high FROM store GROUP BY home")
def restore_checksum(spark, sf_dir):
    return restore.checksum(dump("w3", spark, sf_dir, f=1 << 17).store).select("home", "n", "low", "high")


@_add("restore_buffers", chain("w13", n=8) + "SELECT rank, region, lower(md5(hex(payload))) AS digest FROM buffers WHERE octet_length(payload) > 0")
def restore_buffers(spark, sf_dir):
    """Buffers of all ranks, put together after the loss of two of the three homes that a chunk has."""
    buffers = ex.workload("w13", spark, sf_dir, 8)
    d = collective_dump(buffers, 8, 3, 1 << 17, chunk_size=64)
    stored = exchange.with_data(d.store, d.keep, chunking.split(buffers, 64))
    return restore.rebuild(d.recipe(), stored, [2, 5]).select("rank", "region", F.md5(F.encode(F.hex("payload"), "utf-8")).alias("digest"))


def _modelled_sql(m: str) -> str:
    return f"""(SELECT '{m}' AS method, round(x, 9) AS reduce_s, round(y, 9) AS exchange_s, round(z, 9) AS write_s, round(x + y + z, 9) AS total_s FROM (
        {chain('w1', method=m)} SELECT 3 * 1024 * 40 / 125e6 AS x, greatest((SELECT max(s) FROM (SELECT sum(bytes) AS s FROM cells WHERE dist >= 1 GROUP BY rank)), (SELECT max(window_bytes) FROM windows)) / 125e6 AS y,
        (SELECT max(bytes + window_bytes) FROM cells JOIN windows ON dst = rank WHERE dist = 0) / 100e6 AS z))"""


@_add("modelled_time", "\nUNION ALL\n".join(map(_modelled_sql, ("full", "local", "collective"))))
def modelled_time(spark, sf_dir):
    out = []
    for method in ("full", "local", "collective"):
        d = dump("w1", spark, sf_dir, method=method)
        found = costmodel.estimate(d.load, d.windows, 8, 1024, 3)
        out.append(found.select(F.lit(method).alias("method"), *(F.round(c, 9).alias(c) for c in ("reduce_s", "exchange_s", "write_s", "total_s"))))
    return ex.union_all(out)


@_add("buffered_receive", chain("w3", f=1 << 17) + "SELECT dst, window_bytes AS extra_bytes FROM windows")
def buffered_receive(spark, sf_dir):
    return costmodel.buffered_receive(dump("w3", spark, sf_dir, f=1 << 17).windows)


@_add("overhead_timings")
def overhead_timings(spark, sf_dir):
    """Seconds of hashing with local dedup, and of the capped tree (and of exact counts) on top, by ranks and copies."""
    return ex.overhead("w8", spark, sf_dir, [1, 8, 64], [1, 2, 3, 4, 5, 6])


@_add("reused_holders", chain("w1", k=6, f=1 << 17, policy="first") + ", one AS (SELECT rank, fp, len, verdict, 3 AS fanout FROM classified WHERE verdict = 'designated' AND rank = ranks[1])" + sql.guarded(8, spare=24, keep="one") + ", h AS (SELECT fp, dst IN (SELECT rank FROM local l WHERE l.fp = received.fp) AS held FROM received) SELECT held, count(*) AS n FROM h GROUP BY held")
def reused_holders(spark, sf_dir):
    """Copies that one keeper of each chunk asks for go to ranks that hold the chunk anyway, as long as there are any."""
    d = dump("w1", spark, sf_dir, k=6, f=1 << 17, policy="first")
    one = d.keep.where((F.col("verdict") == "designated") & (F.col("rank") == F.col("ranks")[0])).withColumn("fanout", F.lit(3))
    copies = exchange.guarded_copies(one, d.order, 8, 6, local=d.local)
    held = copies.join(d.local.select(F.col("rank").alias("dst"), "fp", F.lit(True).alias("held")), ["dst", "fp"], "left")
    return held.groupBy(F.coalesce("held", F.lit(False)).alias("held")).agg(F.count("*").alias("n"))


SWEPT = ("workload", "n", "size", "k", "f", "method", "shuffle", "unique_chunks", "avg_send", "max_send", "max_receive")


def _sweep_w5_sql() -> str:
    rows = []
    for k in (2, 3):
        for m in ("local", "collective"):
            unique = "SELECT count(*) FROM local" if m == "local" else f"SELECT chunks FROM ({UNIQUE}) WHERE method = 'collective'"
            rows.append(f"(SELECT 'w5' AS workload, 6 AS n, 0 AS size, {k} AS k, CAST({1 << 17} AS BIGINT) AS f, '{m}' AS method, true AS shuffle, * FROM ({chain('w5', k=k, method=m, f=1 << 17)} SELECT ({unique}) AS unique_chunks, avg_send, max_send, (SELECT max(window_slots) FROM windows) AS max_receive FROM ({SENT})))")
    return "\nUNION ALL\n".join(rows)


@_add("sweep_w5", _sweep_w5_sql())
def sweep_w5(spark, sf_dir):
    """The sweep driver: settings by replication factor."""
    return ex.sweep("w5", spark, sf_dir, {"k": [2, 3], "method": ["local", "collective"]}).select(*SWEPT)


# --- whole dumps by the tree --------------------------------------------------------------------------------------------


def _tree_dump(spark, sf_dir, w="w2", f=256, policy="rendezvous", **more):
    return dump(w, spark, sf_dir, k=3, f=f, selection="tree", policy=policy, **more)


_add("dump_tree_loads", sql.tree(8, 3, 256, w="w2") + "SELECT rank, dist, chunks, bytes FROM cells")(lambda s, d: _tree_dump(s, d).load)
_add("dump_tree_windows", sql.tree(8, 3, 256, w="w2") + "SELECT dst, window_slots, window_bytes FROM windows")(lambda s, d: _tree_dump(s, d).windows)
_add("dump_tree_stored", sql.tree(8, 3, 256, w="w2") + STORED)(lambda s, d: metrics.stored(_tree_dump(s, d).store))
_add("dump_tree_unique_content", sql.tree(8, 3, 256) + UNIQUE)(lambda s, d: (lambda x: metrics.unique_content(x.fingerprinted, x.local, x.classified, x.view))(_tree_dump(s, d, "w1")))


@_add("dump_tree_running")
def dump_tree_running(spark, sf_dir):
    """The published reduction end to end: capped tree, load-aware designation as it goes, rank order, guarded windows. The tests
    compute it in plain Python."""
    d = _tree_dump(spark, sf_dir, policy="running", placement="guarded")
    sent = load.send(d.load).select("rank", "send")
    got = d.windows.select(F.col("dst").alias("rank"), F.col("window_slots").alias("receive"))
    kept = d.load.where("dist = 0").select("rank", F.col("chunks").alias("kept"))
    return kept.join(sent, "rank").join(got, "rank")


@_add("view_tree_running")
def view_tree_running(spark, sf_dir):
    return listed(frequency.tree(local_sets("w2", spark, sf_dir), 8, 3, 256, policy="running"))


@_add("dump_auto", chain("w2") + STORED)
def dump_auto(spark, sf_dir):
    """The way to count is chosen by the size of the local sets."""
    return metrics.stored(dump("w2", spark, sf_dir, selection="auto").store)


# --- epochs# --- epochs ----------------------------------------------------------------------------------------------------------

EVENTS = "SELECT CAST(user_id % 8 AS INTEGER) AS rank, CAST(event_id AS BIGINT) AS region, user_id, ts, sha1(encode(rpad(event_type || props, 24, ' '))) AS fp FROM events"


def _events(spark, sf_dir):
    return streaming.pages(sources.table(spark, sf_dir, "events"), 8)


@_add("epochs_tumbling", f"SELECT date_trunc('day', ts) AS epoch, rank, fp, count(*) AS copies FROM ({EVENTS}) GROUP BY ALL")
def epochs_tumbling(spark, sf_dir):
    return streaming.tumbling(_events(spark, sf_dir))


@_add("epochs_sliding", f"SELECT date_trunc('day', ts) - to_days(CAST(j AS INTEGER)) AS epoch, rank, count(*) AS chunks FROM ({EVENTS}), range(2) t(j) GROUP BY ALL")
def epochs_sliding(spark, sf_dir):
    return streaming.sliding(_events(spark, sf_dir), "2 days", "1 day")


@_add("epochs_session", "SELECT user_id, min(ts) AS begin, count(*) AS n FROM (SELECT *, sum(new) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS s FROM (SELECT user_id, ts, CASE WHEN ts >= lag(ts) OVER (PARTITION BY user_id ORDER BY ts) + INTERVAL 6 HOUR THEN 1 ELSE 0 END AS new FROM events)) GROUP BY user_id, s")
def epochs_session(spark, sf_dir):
    return streaming.sessions(sources.table(spark, sf_dir, "events"), "6 hours")


EPOCHS = f"WITH p AS (SELECT date_trunc('day', ts) AS epoch, rank, fp, count(*) AS copies FROM ({EVENTS}) GROUP BY ALL)"


@_add("epoch_incremental", EPOCHS + " SELECT min(epoch) AS epoch, rank, fp FROM p GROUP BY rank, fp")
def epoch_incremental(spark, sf_dir):
    return streaming.new_chunks(streaming.tumbling(_events(spark, sf_dir)))


@_add("epoch_against_last", EPOCHS + " SELECT a.rank, a.fp FROM p a WHERE a.epoch = TIMESTAMP '2024-01-02' AND NOT EXISTS (SELECT 1 FROM p b WHERE b.epoch = TIMESTAMP '2024-01-01' AND b.rank = a.rank AND b.fp = a.fp)")
def epoch_against_last(spark, sf_dir):
    epochs = streaming.tumbling(_events(spark, sf_dir))
    a, b = (epochs.where(F.col("epoch") == F.lit(day).cast("timestamp")) for day in ("2024-01-02", "2024-01-01"))
    return streaming.incremental(a, b).select("rank", "fp")


@_add("epoch_growth", EPOCHS + ", c AS (SELECT rank, epoch, count(*) AS chunks FROM p GROUP BY rank, epoch) SELECT rank, epoch, chunks, chunks - lag(chunks) OVER (PARTITION BY rank ORDER BY epoch) AS change FROM c")
def epoch_growth(spark, sf_dir):
    return streaming.growth(streaming.tumbling(_events(spark, sf_dir)))


@_add("recent_frequency", f"SELECT region, fp, count(*) OVER (PARTITION BY fp ORDER BY CAST(floor(epoch(ts)) AS BIGINT) RANGE BETWEEN 86400 PRECEDING AND CURRENT ROW) AS recent FROM ({EVENTS})")
def recent_frequency(spark, sf_dir):
    return streaming.recent_frequency(_events(spark, sf_dir), 86400)


@_add("asof_epoch", EPOCHS + ", q AS (SELECT DISTINCT fp, TIMESTAMP '2024-01-15' AS at FROM p) SELECT q.fp, q.at, (SELECT max(epoch) FROM p WHERE p.fp = q.fp AND p.epoch <= q.at) AS epoch FROM q")
def asof_epoch(spark, sf_dir):
    epochs = streaming.tumbling(_events(spark, sf_dir))
    asked = epochs.select("fp").distinct().withColumn("at", F.lit("2024-01-15").cast("timestamp_ntz"))
    return streaming.asof_epoch(asked, epochs)


def _stream_folder(spark: SparkSession, name: str) -> str:
    from uuid import uuid4

    from natrep.session import checkpoint_dir

    return f"{checkpoint_dir(spark)}/stream-{name}-{uuid4().hex}"


@_add("stream_equals_batch", f"SELECT epoch, rank, count(*) AS copies FROM (SELECT date_trunc('day', ts) AS epoch, rank FROM ({EVENTS})) WHERE epoch < (SELECT date_trunc('day', max(ts) - INTERVAL 1 HOUR) FROM events) GROUP BY epoch, rank")
def stream_equals_batch(spark, sf_dir):
    """Epochs that the stream has closed, written batch by batch under their day."""
    to = _stream_folder(spark, "epochs")
    streaming.dump_stream(_event_stream(spark, sf_dir), 8, f"{to}/out", f"{to}/state").awaitTermination()
    last = sources.table(spark, sf_dir, "events", "ts").agg(F.date_trunc("day", F.max("ts").cast("timestamp") - F.expr("INTERVAL 1 HOUR")).alias("last"))
    found = spark.read.parquet(f"{to}/out").groupBy("epoch", "rank").agg(F.sum("copies").cast("bigint").alias("copies"))
    return found.join(F.broadcast(last), F.col("epoch") < F.col("last")).select(F.col("epoch").cast("timestamp_ntz").alias("epoch"), "rank", "copies")


def _event_stream(spark, sf_dir, quarters=range(4)):
    """The table as a stream of four files, in order of time or another."""
    to = _stream_folder(spark, "events")
    table = sources.table(spark, sf_dir, "events").withColumn("ts", F.col("ts").cast("timestamp")).orderBy("ts")
    for q in quarters:
        table.where(F.floor((F.dayofmonth("ts") - 1) / 8) == q).coalesce(1).write.parquet(f"{to}/f{q}")
    return spark.readStream.schema(table.schema).option("maxFilesPerTrigger", 1).option("recursiveFileLookup", True).parquet(to)


@_add("late_rows", f"SELECT epoch, rank, count(*) AS copies FROM (SELECT date_trunc('day', ts) AS epoch, rank, ts FROM ({EVENTS})) WHERE day(ts) > 8 AND epoch < (SELECT date_trunc('day', max(ts) - INTERVAL 1 HOUR) FROM events) GROUP BY epoch, rank")
def late_rows(spark, sf_dir):
    """The file of the first eight days comes last: its rows are behind the watermark, and none of their epochs is written."""
    to = _stream_folder(spark, "late")
    streaming.dump_stream(_event_stream(spark, sf_dir, (1, 2, 3, 0)), 8, f"{to}/out", f"{to}/state").awaitTermination()
    last = sources.table(spark, sf_dir, "events", "ts").agg(F.date_trunc("day", F.max("ts").cast("timestamp") - F.expr("INTERVAL 1 HOUR")).alias("last"))
    found = spark.read.parquet(f"{to}/out").groupBy("epoch", "rank").agg(F.sum("copies").cast("bigint").alias("copies"))
    return found.join(F.broadcast(last), F.col("epoch") < F.col("last")).select(F.col("epoch").cast("timestamp_ntz").alias("epoch"), "rank", "copies")


@_add("stream_index", f"SELECT fp, count(DISTINCT rank) AS freq FROM ({EVENTS}) GROUP BY fp")
def stream_index(spark, sf_dir):
    """The last state of the running index has the exact frequencies."""
    to = _stream_folder(spark, "index")
    updates = streaming.index(streaming.pages(_event_stream(spark, sf_dir), 8), 8, 3)

    def write(batch: DataFrame, i: int) -> None:
        batch.write.mode("overwrite").parquet(f"{to}/out/batch={i}")

    updates.writeStream.foreachBatch(write).option("checkpointLocation", f"{to}/state").outputMode("update").trigger(availableNow=True).start().awaitTermination()
    return spark.read.parquet(f"{to}/out").groupBy("fp").agg(F.max("freq").alias("freq"))


@_add("stream_classify", EPOCHS.replace("WITH p AS", "WITH unused AS") + f", f AS (SELECT fp, count(DISTINCT rank) AS freq FROM ({EVENTS}) GROUP BY fp ORDER BY freq DESC, fp LIMIT 100) SELECT CASE WHEN f.fp IS NULL THEN 'unlisted' ELSE 'listed' END AS side, count(*) AS n FROM ({EVENTS}) e LEFT JOIN f USING (fp) GROUP BY 1")
def stream_classify(spark, sf_dir):
    """A stream of chunks against the view of the last dump."""
    to = _stream_folder(spark, "classify")
    last = dump("w2", spark, sf_dir, f=100).view
    streaming.start(streaming.classify(streaming.pages(_event_stream(spark, sf_dir), 8), last), f"{to}/out", f"{to}/state").awaitTermination()
    side = F.when(F.col("verdict") == "unlisted", "unlisted").otherwise("listed")
    return spark.read.parquet(f"{to}/out").groupBy(side.alias("side")).agg(F.count("*").alias("n"))


@_add("stream_dedup")
def stream_dedup(spark, sf_dir):
    to = _stream_folder(spark, "dedup")
    streaming.start(streaming.dedup(streaming.pages(_event_stream(spark, sf_dir), 8), "1 day"), f"{to}/out", f"{to}/state").awaitTermination()
    return spark.read.parquet(f"{to}/out").select("rank", "fp")


# --- around the methods ----------------------------------------------------------------------------------------------


@_add("join_semi_listed", chain("w2", f=100) + "SELECT rank, fp FROM local WHERE fp IN (SELECT fp FROM view)")
def join_semi_listed(spark, sf_dir):
    d = dump("w2", spark, sf_dir, f=100)
    return view.listed(d.local, d.view).select("rank", "fp")


@_add("join_anti_unlisted", chain("w2", f=100) + "SELECT rank, fp FROM local WHERE fp NOT IN (SELECT fp FROM view)")
def join_anti_unlisted(spark, sf_dir):
    d = dump("w2", spark, sf_dir, f=100)
    return view.unlisted(d.local, d.view).select("rank", "fp")


@_add("join_range_slots", chain("w3", f=1 << 17) + ", s AS (SELECT dst, CAST(unnest(generate_series(0, window_slots - 1, 97)) AS BIGINT) AS slot FROM windows) SELECT s.dst, s.slot, o.src FROM s JOIN offsets o ON o.dst = s.dst AND s.slot >= o.off AND s.slot < o.off + o.slots")
def join_range_slots(spark, sf_dir):
    d = dump("w3", spark, sf_dir, f=1 << 17)
    slots = d.windows.select("dst", F.explode(F.sequence(F.lit(0).cast("bigint"), F.col("window_slots") - 1, F.lit(97).cast("bigint"))).alias("slot"))
    return offsets.locate(d.offsets, slots)


@_add("join_full_outer_views", f"SELECT side, count(*) AS n FROM (SELECT CASE WHEN y.fp IS NULL THEN 'left' WHEN x.fp IS NULL THEN 'right' WHEN x.ranks = y.ranks THEN 'equal' ELSE 'different' END AS side FROM ({chain('w1', f=256)} {LISTED} view) x FULL JOIN ({chain('w1', f=256, policy='first')} {LISTED} view) y ON x.fp = y.fp) GROUP BY side")
def join_full_outer_views(spark, sf_dir):
    return metrics.diff_views(dump("w1", spark, sf_dir, f=256).view, dump("w1", spark, sf_dir, f=256, policy="first").view)


@_add("join_null_safe", chain("w2", f=100) + "SELECT verdict, CAST(d IS NOT DISTINCT FROM NULL AS BOOLEAN) AS no_d, count(*) AS n FROM classified GROUP BY ALL")
def join_null_safe(spark, sf_dir):
    return dump("w2", spark, sf_dir, f=100).classified.groupBy("verdict", F.col("d").eqNullSafe(F.lit(None)).alias("no_d")).agg(F.count("*").alias("n"))


@_add("agg_exact_distinct", chain("w3") + "SELECT count(DISTINCT fp) AS n_global, count(*) AS n_local FROM local")
def agg_exact_distinct(spark, sf_dir):
    return local_sets("w3", spark, sf_dir).agg(F.count_distinct("fp").alias("n_global"), F.count("*").alias("n_local"))


@_add("approx_global_unique")
def approx_global_unique(spark, sf_dir):
    return metrics.approx_unique(local_sets("w3", spark, sf_dir))


@_add("sketch_frequency")
def sketch_frequency(spark, sf_dir):
    return frequency.sketch(local_sets("w3", spark, sf_dir)).select(F.octet_length("sketch").alias("n_bytes"))


@_add("sampled_ratio", chain("w3") + "SELECT count(*) AS n_local, count(DISTINCT fp) AS n_global, round(count(DISTINCT fp) / count(*), 6) AS ratio FROM local WHERE fp < '4'")
def sampled_ratio(spark, sf_dir):
    return metrics.sampled_ratio(local_sets("w3", spark, sf_dir), "4")


@_add("agg_load_quantiles", chain("w3", f=1 << 17) + f"SELECT median(send) AS median, round(quantile_cont(send, 0.9), 6) AS p90, max(send) AS largest FROM ({SEND})")
def agg_load_quantiles(spark, sf_dir):
    return metrics.load_quantiles(dump("w3", spark, sf_dir, f=1 << 17).load)


@_add("agg_max_by_holder", chain("w2") + "SELECT fp, max(rank) AS last, min(rank) AS first FROM local GROUP BY fp")
def agg_max_by_holder(spark, sf_dir):
    return local_sets("w2", spark, sf_dir).groupBy("fp").agg(F.max_by("rank", "rank").alias("last"), F.min_by("rank", "rank").alias("first"))


@_add("window_load_ranks", chain("w3", f=1 << 17) + f"SELECT rank, send, rank() OVER (ORDER BY send DESC) AS place, dense_rank() OVER (ORDER BY send DESC) AS dense, round(percent_rank() OVER (ORDER BY send DESC), 6) AS share, ntile(4) OVER (ORDER BY send DESC, rank) AS quarter FROM ({SEND})".replace("rank() OVER (ORDER BY send DESC) AS place", "CAST(rank() OVER (ORDER BY send DESC) AS INTEGER) AS place").replace("dense_rank() OVER (ORDER BY send DESC) AS dense", "CAST(dense_rank() OVER (ORDER BY send DESC) AS INTEGER) AS dense").replace("ntile(4) OVER (ORDER BY send DESC, rank) AS quarter", "CAST(ntile(4) OVER (ORDER BY send DESC, rank) AS INTEGER) AS quarter"))
def window_load_ranks(spark, sf_dir):
    return metrics.load_ranks(dump("w3", spark, sf_dir, f=1 << 17).load)


@_add("window_first_holder", chain("w2") + "SELECT fp, list(rank ORDER BY rank)[1] AS first, list(rank ORDER BY rank)[2] AS second, list(rank ORDER BY rank)[-1] AS last FROM local GROUP BY fp")
def window_first_holder(spark, sf_dir):
    return metrics.first_holder(local_sets("w2", spark, sf_dir))


@_add("topk_loaded", chain("w3", f=1 << 17) + f"SELECT rank, send FROM ({SEND}) ORDER BY send DESC, rank LIMIT 5 OFFSET 2")
def topk_loaded(spark, sf_dir):
    return metrics.top_loaded(dump("w3", spark, sf_dir, f=1 << 17).load, 5, 2)


@_add("setop_overlap", chain("w1") + "SELECT fp FROM local WHERE rank = 0 INTERSECT SELECT fp FROM local WHERE rank = 1")
def setop_overlap(spark, sf_dir):
    return metrics.overlap(local_sets("w1", spark, sf_dir), 0, 1)


@_add("setop_private", chain("w3") + "SELECT fp FROM local WHERE rank = 3 AND fp NOT IN (SELECT fp FROM local WHERE rank <> 3)")
def setop_private(spark, sf_dir):
    return metrics.private(local_sets("w3", spark, sf_dir), 3)


@_add("setop_union_store", chain("w5", f=1 << 17) + "SELECT role, count(*) AS n FROM store GROUP BY role")
def setop_union_store(spark, sf_dir):
    return dump("w5", spark, sf_dir, f=1 << 17).store.groupBy("role").agg(F.count("*").alias("n"))


@_add("cube_bytes", chain("w5", f=1 << 17) + "SELECT home, role, CAST(sum(len) AS BIGINT) AS bytes, CAST(grouping(home) * 2 + grouping(role) AS INTEGER) AS level FROM store GROUP BY CUBE (home, role)")
def cube_bytes(spark, sf_dir):
    return metrics.cube_bytes(dump("w5", spark, sf_dir, f=1 << 17).store)


@_add("rollup_loads", chain("w5", f=1 << 17) + "SELECT rank, dist, CAST(sum(chunks) AS BIGINT) AS chunks FROM cells GROUP BY ROLLUP (rank, dist)")
def rollup_loads(spark, sf_dir):
    return dump("w5", spark, sf_dir, f=1 << 17).load.rollup("rank", "dist").agg(F.sum("chunks").cast("bigint").alias("chunks"))


@_add("grouping_sets_store", chain("w5", f=1 << 17) + "SELECT home, role, count(*) AS n FROM store GROUP BY GROUPING SETS ((home), (role), ())")
def grouping_sets_store(spark, sf_dir):
    sqlapi.views(dump("w5", spark, sf_dir, f=1 << 17))
    return spark.sql("SELECT home, role, count(*) AS n FROM dump_store GROUP BY GROUPING SETS ((home), (role), ())")


@_add("sql_surface", chain("w2") + "SELECT v.d, count(*) AS n FROM local l JOIN view v USING (fp) GROUP BY v.d")
def sql_surface(spark, sf_dir):
    sqlapi.views(dump("w2", spark, sf_dir))
    return spark.sql("SELECT v.d, count(*) AS n FROM dump_local l JOIN dump_view v USING (fp) GROUP BY v.d")


@_add("filter_pages", "SELECT page_id, octet_length(encode(html)) AS n FROM pages WHERE url LIKE 'http%' AND html LIKE '%<p>%'")
def filter_pages(spark, sf_dir):
    df = sources.table(spark, sf_dir, "pages", "page_id", "url", "html")
    return df.where(F.col("url").like("http%") & F.col("html").contains("<p>")).select("page_id", F.octet_length("html").cast("bigint").alias("n"))


@_add("filter_docs", "SELECT doc_id, lang FROM documents WHERE lang IN ('de', 'fr') AND n_chars BETWEEN 200 AND 20000 AND regexp_matches(source, '^src1[0-9]$')")
def filter_docs(spark, sf_dir):
    df = sources.table(spark, sf_dir, "documents", "doc_id", "lang", "source", "n_chars")
    return df.where(F.col("lang").isin("de", "fr") & F.col("n_chars").between(200, 20000) & F.col("source").rlike("^src1[0-9]$")).select("doc_id", "lang")


@_add("scalar_json", "SELECT CAST(json_extract_string(props, '$.k') AS INTEGER) AS k, count(*) AS n FROM events GROUP BY 1")
def scalar_json(spark, sf_dir):
    df = sources.table(spark, sf_dir, "events", "props")
    return df.groupBy(F.from_json("props", "k int")["k"].alias("k")).agg(F.count("*").alias("n"))


@_add("scalar_binary", chain("w2") + "SELECT region, lower(hex(payload)) AS hex, base64(payload) AS b64, octet_length(payload) AS n, decode(payload[1:5]) AS head FROM buffers")
def scalar_binary(spark, sf_dir):
    b = ex.workload("w2", spark, sf_dir)
    return b.select("region", F.lower(F.hex("payload")).alias("hex"), F.base64("payload").alias("b64"), F.octet_length("payload").cast("bigint").alias("n"), F.decode(F.substring("payload", 1, 5), "utf-8").alias("head"))


@_add("scalar_dates", "SELECT event_id, date_trunc('day', ts) AS day, strftime(ts, '%Y-%m-%d') AS label, date_diff('day', DATE '2024-01-01', CAST(ts AS DATE)) AS since FROM events")
def scalar_dates(spark, sf_dir):
    df = sources.table(spark, sf_dir, "events", "event_id", "ts")
    return df.select("event_id", streaming.epoch_of().cast("timestamp_ntz").alias("day"), F.date_format("ts", "yyyy-MM-dd").alias("label"), F.datediff(F.to_date("ts"), F.lit("2024-01-01").cast("date")).cast("bigint").alias("since"))


@_add("scalar_arrays", chain("w2", f=200) + "SELECT fp, CAST(list_sum(ranks) AS BIGINT) AS total, list_contains(ranks, 3) AS has3, len(list_filter(ranks, lambda x: x < 4)) AS low, CAST(len(list_intersect(ranks, [1, 3, 5])) AS BIGINT) AS odd FROM view")
def scalar_arrays(spark, sf_dir):
    v = dump("w2", spark, sf_dir, f=200).view
    return v.select("fp", F.aggregate("ranks", F.lit(0).cast("bigint"), lambda a, x: a + x).alias("total"), F.array_contains("ranks", 3).alias("has3"), F.size(F.filter("ranks", lambda x: x < 4)).cast("bigint").alias("low"), F.size(F.array_intersect("ranks", F.array(*map(F.lit, (1, 3, 5))))).cast("bigint").alias("odd"))


def _round_trip(fmt: str):
    def run(spark, sf_dir):
        hist = metrics.frequency_histogram(frequency.counts(local_sets("w1", spark, sf_dir)))
        path = sources.write(hist, fmt, _stream_folder(spark, f"io-{fmt}"))
        return sources.read(spark, fmt, path, "freq bigint, n_fps bigint")

    return run


for _fmt in ("csv", "json", "orc", "parquet"):
    _add(f"io_{_fmt}", chain() + "SELECT freq, count(*) AS n_fps FROM freq GROUP BY freq")(_round_trip(_fmt))


@_add("commit_store", chain("w5", f=1 << 17) + "SELECT home, role, count(*) AS n, CAST(sum(slot) AS BIGINT) AS slots FROM store GROUP BY home, role")
def commit_store(spark, sf_dir):
    path = exchange.commit(dump("w5", spark, sf_dir, f=1 << 17).store, _stream_folder(spark, "store"))
    return spark.read.parquet(path).groupBy(F.col("home").cast("int").alias("home"), "role").agg(F.count("*").alias("n"), F.sum("slot").cast("bigint").alias("slots"))


@_add("commit_restore", chain("w13", n=8) + "SELECT rank, region, lower(md5(hex(payload))) AS digest FROM buffers WHERE octet_length(payload) > 0")
def commit_restore(spark, sf_dir):
    """Chunks' bytes are written by home; then two of the three homes are gone, and all buffers come from the files that are left."""
    buffers = ex.workload("w13", spark, sf_dir, 8)
    d = collective_dump(buffers, 8, 3, 1 << 17, chunk_size=64)
    path = exchange.commit(exchange.with_data(d.store, d.keep, chunking.split(buffers, 64), places=d.notes["kept"]), _stream_folder(spark, "restore"))
    left = exchange.surviving(spark, path, [2, 5])
    return restore.rebuild(d.recipe(), left, []).select("rank", "region", F.md5(F.encode(F.hex("payload"), "utf-8")).alias("digest"))


@_add("no_dump_baseline", "SELECT count(*) AS n FROM lineitem")
def no_dump_baseline(spark, sf_dir):
    """The run without a dump: buffers are produced and thrown away (timed by bench.py)."""
    buffers = ex.workload("w1", spark, sf_dir)
    baselines.no_dump(buffers)
    return buffers.agg(F.count("*").alias("n"))


def queries() -> dict[str, Query]:
    return dict(_QUERIES)


def oracle_sql() -> dict[str, str]:
    return dict(_SQL)
