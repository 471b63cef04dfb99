"""All queries by name, each with the DuckDB SQL that gives its rows, where SQL can."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from grovewalk.functions import cost, scalars
from grovewalk.functions.draws import draw_sql
from grovewalk.operators import baselines, callbacks, measures, ring, rounds, runs, split, stats, topology
from grovewalk.operators.walk import cut, preorder_rank, walk, walk_doubling, walk_sql, with_links
from grovewalk.plans import workloads
from grovewalk.plans.tree_sql import CODE, HARD_LINKS, TREE_SQL, nodes as nodes_sql, walked
from grovewalk.plans.workload_sql import EMPTY, LISTING, ONCE, ORPHANS, WORKLOAD_SQL
from grovewalk.protocol.sim import DEFAULTS
from grovewalk.sources.trees import hard_links, load, page_links, star, tree, url_steps
from grovewalk.streaming import streams

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
SQL: dict[str, str] = {}
P = 20
#: Seconds since 1970 of the events' wall-clock times, whatever the session's time zone.
SECONDS = "timestampdiff(SECOND, TIMESTAMP_NTZ '1970-01-01 00:00:00', cast(ts AS TIMESTAMP_NTZ))"


def query(name: str, sql: str | None = None):
    """Register a query, and its SQL if there is one."""

    def put(f):
        QUERIES[name] = f
        if sql:
            SQL[name] = sql
        return f

    return put


# -- walks -----------------------------------------------------------------------

for _t in ("star", "shelf", "web", "threads", "calendar", "catalogue", "lines"):
    query("walk_threads_deep" if _t == "threads" else f"walk_{_t}", walked(_t) + "SELECT node_id, depth, kind, size FROM w")(lambda s, d, t=_t: walk(tree(s, d, t)))

query("walk_star_sql", walked("star") + "SELECT node_id, depth FROM w")(lambda s, d: walk_sql(tree(s, d, "star")))
query("walk_threads_doubling", walked("threads") + "SELECT node_id, depth FROM w")(lambda s, d: walk_doubling(tree(s, d, "threads")))
query("walk_pruned", walked("star", "a.depth >= 4 OR (a.depth = 2 AND a.node_id % 2 = 1)") + "SELECT node_id, depth, kind, size FROM w")(
    lambda s, d: walk(tree(s, d, "star"), max_depth=4, prune=(F.col("node_id").between(2 * CODE, 3 * CODE - 1)) & (F.col("node_id") % 2 == 1))
)
query("walk_from_roots", walked("star", first=f"node_id BETWEEN {2 * CODE} AND {2 * CODE + 4}") + "SELECT node_id, depth, kind, size FROM w")(
    lambda s, d: walk(tree(s, d, "star"), roots=s.range(5).select((F.col("id") + 2 * CODE).alias("node_id")))
)
query("walk_preorder_rank", walked("star") + "SELECT node_id, row_number() OVER (ORDER BY path) - 1 AS visit_no FROM w")(lambda s, d: preorder_rank(tree(s, d, "star")))
query("walk_follow_hard_links", walked("shelf") + "SELECT node_id, depth, CASE WHEN node_id IN (SELECT src_id FROM (" + HARD_LINKS + ")) THEN 'link' ELSE kind END AS kind, size FROM w")(
    lambda s, d: walk(with_links(tree(s, d, "shelf"), hard_links(s, d)), links="follow_hard")
)
query("walk_ignore_links", walked("shelf") + "SELECT node_id, depth, kind, size FROM w WHERE node_id NOT IN (SELECT src_id FROM (" + HARD_LINKS + "))")(
    lambda s, d: walk(with_links(tree(s, d, "shelf"), hard_links(s, d)))
)
query("empty_directories", EMPTY)(lambda s, d: stats.empty_directories(tree(s, d, "star")))
query("orphans", ORPHANS)(
    lambda s, d: stats.orphans(tree(s, d, "star").where(~F.col("node_id").between(3 * CODE, 3 * CODE + 20)))
)
query("grandparents", f"WITH {nodes_sql('star')} SELECT a.node_id, b.parent_id AS ancestor FROM nodes a JOIN nodes b ON a.parent_id = b.node_id WHERE b.parent_id IS NOT NULL")(lambda s, d: stats.grandparents(tree(s, d, "star")))
query("exactly_once", ONCE)(lambda s, d: callbacks.exactly_once(walk(tree(s, d, "web")), tree(s, d, "web")))

# -- statistics of trees ------------------------------------------------------------

query("tree_star_counts", f"WITH {nodes_sql('star')} SELECT kind, count(*) AS n, CAST(sum(size) AS BIGINT) AS bytes FROM nodes GROUP BY kind")(lambda s, d: tree(s, d, "star").groupBy("kind").agg(F.count(F.lit(1)).alias("n"), F.sum("size").alias("bytes")))
query("subtree_totals", walked("calendar") + """, x AS (SELECT unnest(path) AS a, kind, size, mtime FROM w) SELECT a AS node_id, count(*) AS n_nodes, count(*) FILTER (kind = 'file') AS n_files, CAST(sum(size) AS BIGINT) AS bytes, max(mtime) AS latest
    FROM x GROUP BY a""")(
    lambda s, d: stats.subtree_totals(stats.id_paths(tree(s, d, "calendar")))
)
query("du_rollup", """SELECT r_name, n_name, count(*) AS files, CAST(sum(CAST(round(l_extendedprice * 100) AS BIGINT)) AS BIGINT) AS bytes
    FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey
    JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey
    GROUP BY ROLLUP (r_name, n_name)""")(
    lambda s, d: load(s, d, "lineitem", "l_orderkey", "l_extendedprice")
    .join(load(s, d, "orders", "o_orderkey", "o_custkey"), F.col("l_orderkey") == F.col("o_orderkey"))
    .join(load(s, d, "customer", "c_custkey", "c_nationkey"), F.col("o_custkey") == F.col("c_custkey"))
    .join(load(s, d, "nation"), F.col("c_nationkey") == F.col("n_nationkey"))
    .join(load(s, d, "region"), F.col("n_regionkey") == F.col("r_regionkey"))
    .rollup("r_name", "n_name")
    .agg(F.count(F.lit(1)).alias("files"), F.sum(F.round(F.col("l_extendedprice") * 100).cast("long")).alias("bytes"))
)
query("depth_profile", walked("star") + "SELECT depth, kind, count(*) AS n, CAST(sum(size) AS BIGINT) AS bytes FROM w GROUP BY depth, kind")(lambda s, d: stats.depth_profile(walk(tree(s, d, "star"))))
query("fanout_stats", walked("web") + """SELECT f.*, max(depth) AS height, min(depth) FILTER (kind = 'file') AS min_file_depth, max(depth) FILTER (kind = 'file') AS max_file_depth
    FROM w, (SELECT count(*) AS dirs, round(avg(k), 6) AS mean_fanout, max(k) AS max_fanout, round(stddev_pop(k), 6) AS sd_fanout
      FROM (SELECT count(*) AS k FROM nodes WHERE parent_id IS NOT NULL GROUP BY parent_id)) f
    GROUP BY ALL""")(
    lambda s, d: stats.fanout_stats(tree(s, d, "web"), walk(tree(s, d, "web")))
)
query("size_histogram_pow2", f"""WITH {nodes_sql('shelf')} SELECT CAST(CASE WHEN size > 0 THEN floor(log2(size) + 1e-9) ELSE -1 END AS BIGINT) AS bucket, count(*) AS n, CAST(sum(size) AS BIGINT) AS bytes
    FROM nodes WHERE kind = 'file' GROUP BY 1""")(lambda s, d: stats.size_histogram_pow2(tree(s, d, "shelf")))
query("largest_per_directory", f"""WITH {nodes_sql('star')}, r AS (SELECT *, row_number() OVER (PARTITION BY parent_id ORDER BY size DESC, node_id) AS a, row_number() OVER (PARTITION BY parent_id ORDER BY size, node_id) AS b
      FROM nodes WHERE kind = 'file') SELECT parent_id, max(node_id) FILTER (a = 1) AS largest, max(size) FILTER (a = 1) AS largest_size, max(node_id) FILTER (b = 1) AS smallest, max(size) FILTER (b = 1) AS smallest_size
    FROM r GROUP BY parent_id""")(
    lambda s, d: stats.extreme_files(tree(s, d, "star"))
)
query("top_files", f"WITH {nodes_sql('star')} SELECT node_id, name, size FROM nodes WHERE kind = 'file' ORDER BY size DESC, node_id LIMIT 20")(lambda s, d: stats.top_files(tree(s, d, "star")))
query("top_per_directory", f"""WITH {nodes_sql('star')} SELECT parent_id, CAST(row_number() OVER (PARTITION BY parent_id ORDER BY size DESC, node_id) AS INTEGER) AS place, node_id, size
    FROM nodes WHERE kind = 'file' QUALIFY place <= 3""")(lambda s, d: stats.top_per_directory(tree(s, d, "star")))
query("kind_depth_cube", walked("shelf") + "SELECT kind, depth, count(*) AS n, CAST(sum(size) AS BIGINT) AS bytes, CAST(grouping(kind, depth) AS INTEGER) AS gid FROM w GROUP BY CUBE (kind, depth)")(lambda s, d: stats.kind_depth_cube(walk(tree(s, d, "shelf"))))


@query("grouping_sets_dirs", "SELECT source, lang, count(*) AS n, CAST(sum(n_chars) AS BIGINT) AS bytes FROM documents GROUP BY GROUPING SETS ((source), (lang), ())")
def grouping_sets_dirs(s, d):
    load(s, d, "documents", "source", "lang", "n_chars").createOrReplaceTempView("grouping_documents")
    return s.sql("SELECT source, lang, count(*) AS n, sum(n_chars) AS bytes FROM grouping_documents GROUP BY GROUPING SETS ((source), (lang), ())")


query("size_percentiles", f"""WITH {nodes_sql('shelf')} SELECT round(quantile_cont(size, 0.1), 6) AS p10, round(quantile_cont(size, 0.5), 6) AS p50, round(quantile_cont(size, 0.9), 6) AS p90, round(quantile_cont(size, 0.99), 6) AS p99
    FROM nodes WHERE kind = 'file'""")(lambda s, d: stats.size_percentiles(tree(s, d, "shelf")))
query("scan_lineitem", "SELECT l_returnflag, count(*) AS n, CAST(sum(CAST(round(l_extendedprice * 100) AS BIGINT)) AS BIGINT) AS bytes FROM lineitem GROUP BY 1")(lambda s, d: load(s, d, "lineitem", "l_returnflag", "l_extendedprice").groupBy("l_returnflag").agg(F.count(F.lit(1)).alias("n"), F.sum(F.round(F.col("l_extendedprice") * 100).cast("long")).alias("bytes")))
query("find_large_old", f"WITH {nodes_sql('star')} SELECT node_id, name, size FROM nodes WHERE kind = 'file' AND size >= 5000000 AND mtime < TIMESTAMP '1996-01-01'")(lambda s, d: stats.find(tree(s, d, "star"), min_size=5_000_000, older_than="1996-01-01", kind="file").select("node_id", "name", "size"))
query("find_by_name", f"WITH {nodes_sql('star')} SELECT node_id, name FROM nodes WHERE name LIKE 'o1%' AND regexp_matches(name, '^o[0-9]*7$')")(lambda s, d: stats.find(tree(s, d, "star"), name_like="o1%", name_rlike="^o[0-9]*7$").select("node_id", "name"))
query("subtree_of", walked("star") + "SELECT node_id, depth FROM w WHERE names[1:2] = ['star', 'ASIA']")(lambda s, d: stats.under(walk(tree(s, d, "star"), paths=True), "star", "ASIA").select("node_id", "depth"))
query("digest_tree", walked("star") + f"SELECT count(*) AS n, CAST(sum({draw_sql(chr(39) + 'visit' + chr(39), 'node_id', 'depth')}) AS BIGINT) AS digest FROM w")(lambda s, d: stats.digest_tree(walk(tree(s, d, "star"))))
query("preorder_page", walked("catalogue") + "SELECT node_id, list_aggregate(names, 'string_agg', '/') AS path FROM w ORDER BY path LIMIT 50 OFFSET 100")(
    lambda s, d: walk(tree(s, d, "catalogue"), paths=True).select("node_id", F.array_join("path", "/").alias("path")).orderBy("path").offset(100).limit(50)
)
query("size_ranks", f"""WITH {nodes_sql('flat')} SELECT node_id, CAST(rank() OVER w AS INTEGER) AS rank, CAST(dense_rank() OVER w AS INTEGER) AS dense, round(percent_rank() OVER w, 6) AS pr, round(cume_dist() OVER w, 6) AS cd
    FROM nodes WHERE kind = 'file' WINDOW w AS (PARTITION BY node_id % 16
      ORDER BY size)""")(
    lambda s, d: tree(s, d, "flat").where("kind = 'file'").select("node_id", *[x.over(Window.partitionBy(F.col("node_id") % 16).orderBy("size")).alias(n) for x, n in ((F.rank(), "rank"), (F.dense_rank(), "dense"))], *[F.round(x.over(Window.partitionBy(F.col("node_id") % 16).orderBy("size")), 6).alias(n) for x, n in ((F.percent_rank(), "pr"), (F.cume_dist(), "cd"))])
)
query("ntile_cut_points", f"""WITH {nodes_sql('catalogue')}, t AS (SELECT parent_id, size, ntile(4) OVER (PARTITION BY parent_id ORDER BY size, node_id) AS q
      FROM nodes WHERE kind = 'file') SELECT parent_id, CAST(q AS INTEGER) AS q, max(size) AS cut
    FROM t GROUP BY 1, 2""")(
    lambda s, d: tree(s, d, "catalogue").where("kind = 'file'").withColumn("q", F.ntile(4).over(Window.partitionBy("parent_id").orderBy("size", "node_id"))).groupBy("parent_id", "q").agg(F.max("size").alias("cut"))
)


@query("byte_chunks", f"""WITH {nodes_sql('star')}, t AS (SELECT parent_id, node_id, size, sum(size) OVER (PARTITION BY parent_id ORDER BY node_id) AS run, sum(size) OVER (PARTITION BY parent_id) AS total
      FROM nodes WHERE kind = 'file') SELECT node_id, CAST(CASE WHEN total = 0 THEN 0 ELSE least(3, (run - size) * 4 // total) END AS BIGINT) AS chunk
    FROM t""")
def byte_chunks(s, d):
    """Files of each directory in four runs of about equal bytes."""
    w = Window.partitionBy("parent_id")
    run, total = F.sum("size").over(w.orderBy("node_id")), F.sum("size").over(w)
    t = tree(s, d, "star").where("kind = 'file'").withColumns({"run": run, "total": total})
    return t.select("node_id", F.when(F.col("total") == 0, 0).otherwise(F.least(F.lit(3), F.floor((F.col("run") - F.col("size")) * 4 / F.col("total")))).cast("long").alias("chunk"))


# -- proximity ------------------------------------------------------------------------

_WORKERS = """workers AS (SELECT CAST(i AS INTEGER) AS rank, CAST(167772160 + (i // 2) * 7 % 1009 AS BIGINT) AS net_no, i // 2 % 4 AS x, i // 2 // 4 % 4 AS y, i // 2 // 16 % 4 AS z
      FROM (SELECT DISTINCT l_orderkey % 40 AS i FROM lineitem) t), groups AS (SELECT *, CAST(dense_rank() OVER (ORDER BY net_no) - 1 AS INTEGER) AS group_no, CAST(row_number() OVER (PARTITION BY net_no ORDER BY rank) - 1 AS INTEGER) AS local_rank
      FROM workers)"""
_HOPS = "CAST(" + " + ".join(f"least(abs(a.{c} - b.{c}), 4 - abs(a.{c} - b.{c}))" for c in "xyz") + " AS INTEGER)"


def _dealt(s, d, p):
    """The workers that hold lines when orders are dealt by their keys."""
    return topology.workers_of(load(s, d, "lineitem", "l_orderkey"), "l_orderkey", p)


def _groups(s, d):
    return topology.proximity_groups(_dealt(s, d, 40))


def _lists_sql(order: str, keep: str = "true") -> str:
    return f"WITH {_WORKERS} SELECT a.rank, string_agg(CAST(b.rank AS VARCHAR), ',' ORDER BY {order}, b.rank) AS peers FROM groups a JOIN groups b ON a.rank <> b.rank WHERE {keep} GROUP BY a.rank"


_NEAR = "CASE WHEN a.group_no = b.group_no THEN 0 ELSE 1 END"
_TURNED = f"CASE WHEN a.local_rank = 0 THEN 1 - {_NEAR} ELSE {_NEAR} END"
query("proximity_groups", f"WITH {_WORKERS} SELECT rank, net_no, group_no, local_rank, local_rank = 0 AS is_leader FROM groups")(lambda s, d: _groups(s, d).select("rank", "net_no", "group_no", "local_rank", "is_leader"))
for _n, _p, _o, _k in (("plain", "local_first", _NEAR, "true"), ("leader_remote", "remote_first", _TURNED, "true"), ("gateway", "gateway", _TURNED, "a.local_rank = 0 OR a.group_no = b.group_no")):
    query(f"request_lists_{_n}", _lists_sql(_o, _k))(lambda s, d, p=_p: topology.request_lists(_groups(s, d), p).select("rank", F.array_join("peers", ",").alias("peers")))
query("ring_order", _lists_sql(f"{_HOPS}, CASE WHEN a.group_no = b.group_no THEN 0 ELSE 1 END"))(lambda s, d: topology.request_lists(_groups(s, d), "ring").select("rank", F.array_join("peers", ",").alias("peers")))
query("hop_pairs", f"WITH {_WORKERS} SELECT a.rank AS src, b.rank AS dst, {_HOPS} AS hops FROM groups a JOIN groups b ON a.rank <> b.rank")(lambda s, d: topology.pairs(_groups(s, d)).select(F.col("rank").alias("src"), F.col("rank_b").alias("dst"), topology.hops().alias("hops")))
query("link_cost", f"""WITH {_WORKERS} SELECT a.rank AS src, b.rank AS dst, round(CAST(CASE WHEN a.group_no = b.group_no THEN 0.05 ELSE 0.5 + 0.05 * {_HOPS} END + 0.001 AS DOUBLE), 6) AS price
    FROM groups a JOIN groups b ON a.rank <> b.rank""")(
    lambda s, d: topology.pairs(_groups(s, d)).select(F.col("rank").alias("src"), F.col("rank_b").alias("dst"), F.round(topology.link_cost(), 6).alias("price"))
)

# -- cuts -----------------------------------------------------------------------------

_QUEUE = f"""queue AS (SELECT CAST(o_custkey % {P} AS INTEGER) AS worker, o_orderkey AS qpos, {4 * CODE} + o_orderkey AS node_id
      FROM orders), pos AS (SELECT *, row_number() OVER (PARTITION BY worker ORDER BY qpos, node_id) AS pos, count(*) OVER (PARTITION BY worker) AS len
      FROM queue)"""
_RND = draw_sql("'1'", "worker", "'cut'")


def _queue(s, d):
    return load(s, d, "orders", "o_orderkey", "o_custkey").select((F.col("o_custkey") % P).cast("int").alias("worker"), F.col("o_orderkey").alias("qpos"), (F.lit(4 * CODE) + F.col("o_orderkey")).alias("node_id"))


for _n, _k in (("half", "len // 2"), ("all_but_one", "len - 1"), ("one", "1"), ("random", f"1 + {_RND} % greatest(len - 1, 1)")):
    query(f"split_{_n}_once", f"WITH {_QUEUE} SELECT worker, node_id, pos > len - (CASE WHEN len < 2 THEN 0 ELSE {_k} END) AS given FROM pos")(lambda s, d, n=_n: split.split_once(_queue(s, d), n))
query("split_members_once", f"""WITH {_QUEUE}, c AS (SELECT *, CAST({draw_sql(chr(39) + '1' + chr(39), chr(39) + 'member' + chr(39), 'node_id')} % 2 AS INTEGER) AS coin
      FROM pos), h AS (SELECT *, sum(coin) OVER (PARTITION BY worker) AS heads
      FROM c) SELECT worker, node_id, len > 1 AND (CASE WHEN heads = 0 THEN pos = len WHEN heads = len THEN pos > 1 ELSE coin = 1 END) AS given
    FROM h""")(
    lambda s, d: split.split_once(_queue(s, d), "random_members")
)


def _uneven(s, d):
    """Only some workers have a queue, some of a single item."""
    return _queue(s, d).where((F.col("worker") % 3 == 0) | ((F.col("worker") % 3 == 1) & (F.col("qpos") <= 2)))


_UNEVEN = _QUEUE + ", uneven AS (SELECT * FROM queue WHERE worker % 3 = 0 OR (worker % 3 = 1 AND qpos <= 2)), ranks AS (SELECT CAST(i AS INTEGER) AS rank FROM range(20) t(i))"
query("idle_workers", f"WITH {_UNEVEN} SELECT rank FROM ranks WHERE rank NOT IN (SELECT worker FROM uneven)")(lambda s, d: split.idle(topology.workers(s, P), _uneven(s, d)))
query("busy_victims", f"WITH {_UNEVEN} SELECT rank FROM ranks WHERE rank IN (SELECT worker FROM uneven GROUP BY worker HAVING count(*) >= 2)")(lambda s, d: split.busy(topology.workers(s, P), _uneven(s, d)))
_PEER = f"CAST({draw_sql(chr(39) + '1' + chr(39), chr(39) + '0' + chr(39), 'rank', chr(39) + 'peer' + chr(39))} % 19 AS INTEGER)"
query("request_draws_random", f"WITH d AS (SELECT CAST(i AS INTEGER) AS rank FROM (SELECT DISTINCT l_orderkey % 20 AS i FROM lineitem) t), e AS (SELECT rank, {_PEER} AS v FROM d) SELECT rank, v + CASE WHEN v >= rank THEN 1 ELSE 0 END AS victim FROM e")(lambda s, d: split.random_targets(_dealt(s, d, P), P))

# -- stealing in rounds -----------------------------------------------------------------

_STAR_ONCE = walked("star") + "SELECT node_id, CAST(1 AS BIGINT) AS times FROM w"


def _times(r: rounds.Rounds) -> DataFrame:
    return r.visits.groupBy("node_id").agg(F.count(F.lit(1)).alias("times"))


for _n, _o in (("random", {}), ("half", {"split": "half"}), ("near_first", {"peer": "near_first"}), ("gateway", {"peer": "gateway"}), ("pooled", {"peer": "pooled", "p": 5, "per_node": 1})):
    query(f"steal_rounds_{_n}", _STAR_ONCE)(lambda s, d, o=_o: _times(rounds.steal_rounds(tree(s, d, "star"), **({"p": P} | o))))


@query("steal_rounds_shares")
def steal_rounds_shares(s, d):
    return measures.work_share(rounds.steal_rounds(tree(s, d, "catalogue"), p=8).visits)


@query("steal_rounds_matrix")
def steal_rounds_matrix(s, d):
    return rounds.steal_rounds(tree(s, d, "catalogue"), p=8).moves.groupBy("src", "dst").agg(F.sum("items").alias("items"), F.sum("bytes").alias("bytes"))


# -- stealing by messages -----------------------------------------------------------------

PROTOCOLS = {
    "rps": {"algorithm": "rps"},
    "rps_members": {"algorithm": "rps", "split": "random_members"},
    "rps_half": {"algorithm": "rps", "split": "half"},
    "rps_ring_search": {"algorithm": "rps", "peer": "ring"},
    "rps_most_loaded": {"algorithm": "rps", "peer": "most_loaded"},
    "rps_blocking": {"algorithm": "rps", "comm": "blocking"},
    "rps_counting_ring": {"algorithm": "rps", "termination": "ring_counting"},
    "rps_lifo": {"algorithm": "rps", "discipline": "lifo"},
    "nfs_plain": {"algorithm": "nfs", "leader": "local_first"},
    "nfs_leader_remote": {"algorithm": "nfs", "leader": "remote_first"},
    "nfs_gateway": {"algorithm": "nfs", "leader": "gateway"},
    "nfs_resume": {"algorithm": "nfs", "leader": "gateway", "restart": False},
    "nfs_half": {"algorithm": "nfs", "split": "half"},
    "nps": {"algorithm": "nps", "threads": 4},
    "nps_half": {"algorithm": "nps", "threads": 4, "split": "half"},
    "cdp": {"algorithm": "cdp"},
    "cdk": {"algorithm": "cdk"},
    "serial": {"algorithm": "ser"},
}


def _protocol(s, d, options, what="summary", name="star", p=(4, 16), seeds=(1, 2)):
    p = [1] if options["algorithm"] == "ser" else list(p)
    return runs.simulate_grid(s, runs.pack_tree(tree(s, d, name)), runs.grid(p=p, seed=list(seeds), per_node=4, **{k: v for k, v in options.items()}), what)


for _n, _o in PROTOCOLS.items():
    _ps = "1" if _o["algorithm"] == "ser" else "4), (16"
    query(f"protocol_{_n}", f"""WITH {nodes_sql('star')}, t AS (SELECT count(*) AS nodes_visited, CAST(sum(size) AS BIGINT) AS bytes_visited
      FROM nodes) SELECT '{_o['algorithm']}' AS algorithm, CAST(p AS INTEGER) AS p, CAST(seed AS INTEGER) AS seed, nodes_visited, bytes_visited, true AS stopped
    FROM t, (VALUES ({_ps})) ps(p), (VALUES (1), (2)) seeds(seed)""")(
        lambda s, d, o=_o: _protocol(s, d, o).select("algorithm", "p", "seed", "nodes_visited", "bytes_visited", "stopped")
    )
for _n in ("rps", "nfs_gateway", "nps", "cdp"):
    query(f"protocol_{_n}_messages")(lambda s, d, o=PROTOCOLS[_n]: _protocol(s, d, o).select("p", "seed", "messages", "message_bytes", "local_messages", "remote_messages", "requests", "denials", "work_messages", "token_messages", "run_time", "share_span"))
query("protocol_byte_matrix")(lambda s, d: _protocol(s, d, PROTOCOLS["nps"], "matrix", "catalogue"))
query("protocol_shares")(lambda s, d: _protocol(s, d, PROTOCOLS["rps"], "shares", "catalogue"))

query(
    "central_messages_by_p",
    f"""
    WITH {nodes_sql("star")},
    f AS (SELECT n.node_id, count(c.node_id) AS k FROM nodes n LEFT JOIN nodes c ON c.parent_id = n.node_id GROUP BY 1),
    t AS (SELECT count(*) AS n, count(*) FILTER (k = 0) AS leaves, count(*) FILTER (k >= 2) AS wide FROM f)
    SELECT a AS algorithm, CAST(p AS INTEGER) AS p, CASE WHEN a = 'cdp' THEN n ELSE leaves END AS dispatches,
           CASE WHEN a = 'cdp' THEN 2 * n ELSE 2 * leaves + wide END AS messages
    FROM t, (VALUES ('cdp'), ('cdk')) v(a), (VALUES (4), (16)) ps(p)
    """,
)(lambda s, d: _protocol(s, d, {"algorithm": ["cdp", "cdk"]}, seeds=(1,)).select("algorithm", "p", "dispatches", "messages"))
query(
    "matrix_totals",
    f"""
    WITH {nodes_sql("catalogue")}
    SELECT 'cdp' AS algorithm, CAST(p AS INTEGER) AS p, 2 * count(*) AS messages, true AS agree FROM nodes, (VALUES (4), (16)) ps(p) GROUP BY p
    """,
)(lambda s, d: _matrix_totals(s, d))
query(
    "split_conservation",
    f"""
    WITH {nodes_sql("catalogue")} SELECT CAST(r AS INTEGER) AS run_id, true AS kept_and_given_are_all, true AS one_stays, count(*) AS visits FROM nodes, range(4) t(r) GROUP BY r
    """,
)(lambda s, d: _split_conservation(s, d))


def _matrix_totals(s, d):
    """The matrix of a run sums up to its messages and bytes; those of the dispatcher are known."""
    options = {"algorithm": "cdp"}
    m = _protocol(s, d, options, "matrix", "catalogue", seeds=(1,)).groupBy("run_id").agg(F.sum("messages").alias("m"), F.sum("bytes").alias("b"))
    r = _protocol(s, d, options, "summary", "catalogue", seeds=(1,)).withColumnRenamed("run_id", "r")
    return m.join(r, F.col("run_id") == F.col("r")).select("algorithm", "p", F.col("m").alias("messages"), ((F.col("m") == F.col("messages")) & (F.col("b") == F.col("message_bytes"))).alias("agree"))


def _split_conservation(s, d):
    """Every cut leaves an item, and what is kept and given is what was there; every node is visited once."""
    cuts = _protocol(s, d, PROTOCOLS["rps"], "splits", "catalogue").groupBy("run_id").agg(F.every(F.col("kept") + F.col("given") == F.col("len_before")).alias("kept_and_given_are_all"), F.every(F.col("kept") >= 1).alias("one_stays"))
    seen = _protocol(s, d, PROTOCOLS["rps"], "visits", "catalogue").groupBy(F.col("run_id").alias("r")).agg(F.count_distinct("node_id").alias("visits"))
    return cuts.join(seen, F.col("run_id") == F.col("r")).drop("r")


# the dispatcher's messages in the model are those of its closed form
query("central_model_messages", f"""WITH {nodes_sql('catalogue')}, f AS (SELECT n.node_id, count(c.node_id) AS k
      FROM nodes n LEFT JOIN nodes c ON c.parent_id = n.node_id GROUP BY 1)
    SELECT a AS algorithm, CASE WHEN a = 'cdp' THEN 2 * count(*) ELSE 2 * count(*) FILTER (k = 0) + count(*) FILTER (k >= 2) END AS messages
    FROM f, (VALUES ('cdp'), ('cdk')) v(a) GROUP BY a""")(
    lambda s, d: runs.simulate_grid(s, runs.pack_tree(tree(s, d, "catalogue")), runs.grid(algorithm=["cdp", "cdk"], p=8)).select("algorithm", "messages")
)

# -- baselines ----------------------------------------------------------------------------

_FAN = f"WITH {nodes_sql('star')}, f AS (SELECT n.node_id, count(c.node_id) AS k FROM nodes n LEFT JOIN nodes c ON c.parent_id = n.node_id GROUP BY 1) "
query("central_messages", _FAN + """SELECT count(*) AS n, count(*) AS dispatches, count(*) AS results, 2 * count(*) AS messages, CAST(count(*) + sum(greatest(k, 1)) AS BIGINT) AS units, count(*) FILTER (k = 0) AS keep_dispatches, 2 * count(*) FILTER (k = 0) + count(*) FILTER (k >= 2) AS keep_messages
    FROM f""")(lambda s, d: baselines.central_messages(tree(s, d, "star")))
query("central_keep_one", _FAN + "SELECT count(*) FILTER (k = 0) AS keep_dispatches, 2 * count(*) FILTER (k = 0) + count(*) FILTER (k >= 2) AS keep_messages FROM f")(lambda s, d: baselines.central_messages(tree(s, d, "star")).select("keep_dispatches", "keep_messages"))
query("central_peak_list", walked("star") + """, f AS (SELECT w.node_id, w.depth, (SELECT count(*) FROM nodes c WHERE c.parent_id = w.node_id) AS k
      FROM w), r AS (SELECT 1 + sum(k - 1) OVER (ORDER BY depth, node_id) AS len
      FROM f) SELECT CAST(max(len) AS BIGINT) AS peak FROM r""")(lambda s, d: baselines.central_peak_list(tree(s, d, "star"), walk(tree(s, d, "star"))))
_TOP = draw_sql("'static'", "CASE WHEN len(path) > 2 THEN path[3] ELSE path[1] END")
query("static_partition_share", walked("star") + f", d AS (SELECT CAST({_TOP} % 20 AS INTEGER) AS worker FROM w) SELECT worker, count(*) AS n, round(100 * count(*) / sum(count(*)) OVER (), 6) AS share FROM d GROUP BY worker")(lambda s, d: baselines.static_partition(stats.id_paths(tree(s, d, "star")), P, level=2))
query("copy_serial", f"WITH {nodes_sql('shelf')} SELECT count(*) AS files, CAST(sum(size) AS BIGINT) AS bytes, round(count(*) * 0.001 + sum(size) / 1e6, 6) AS seconds FROM nodes WHERE kind = 'file'")(lambda s, d: baselines.copy_serial(tree(s, d, "shelf")))
query("copy_segments", f"WITH {nodes_sql('shelf')}, g AS (SELECT node_id, size, unnest(range(0, greatest(1, CAST(ceil(size / 4096) AS BIGINT)))) AS seg FROM nodes WHERE kind = 'file') SELECT node_id, CAST(seg AS INTEGER) AS seg, seg * 4096 AS \"offset\", least(4096, size - seg * 4096) AS bytes FROM g")(lambda s, d: baselines.segments(tree(s, d, "shelf")))
_POOL = """SELECT count(*) AS tasks, 2 * count(*) AS messages, round(greatest(max(c), sum(c) / 16), 6) AS least_seconds, round(sum(c) / 16 + max(c), 6) AS most_seconds
    FROM (SELECT 0.001 + b / 1e6 AS c FROM {}) x"""
query("copy_pool_messages", f"WITH {nodes_sql('shelf')} " + _POOL.format("(SELECT size AS b FROM nodes WHERE kind = 'file') y"))(lambda s, d: baselines.copy_pool(tree(s, d, "shelf")))
query("copy_pool_segments", f"WITH {nodes_sql('shelf')}, g AS (SELECT size, unnest(range(0, greatest(1, CAST(ceil(size / 4096) AS BIGINT)))) AS seg FROM nodes WHERE kind = 'file') " + _POOL.format("(SELECT least(4096, size - seg * 4096) AS b FROM g) y"))(lambda s, d: baselines.copy_pool(tree(s, d, "shelf"), seg_bytes=4096))

# -- cost ------------------------------------------------------------------------------

_GRID = "g AS (SELECT (a.i + 1) * 100 AS n, CAST(pow(2, b.i + 1) AS BIGINT) AS p FROM range(50) a(i), range(6) b(i))"


def _grid(s):
    return s.range(50).select(((F.col("id") + 1) * 100).alias("n")).withColumn("p", F.explode(F.array(*[F.lit(1 << k).cast("long") for k in range(1, 7)])))


_SIZES = "g AS (SELECT o_orderkey, CAST(round(o_totalprice * 100) AS BIGINT) AS n FROM orders)"


def _sizes(s, d):
    """A message an order, of as many units as its price has cents."""
    return load(s, d, "orders", "o_orderkey", "o_totalprice").select("o_orderkey", F.round(F.col("o_totalprice") * 100).cast("long").alias("n"))


query("msg_cost", f"WITH {_SIZES} SELECT o_orderkey, n, round(CAST(0.5 + n * 0.001 AS DOUBLE), 6) AS c FROM g")(lambda s, d: _sizes(s, d).select("o_orderkey", "n", F.round(cost.msg_cost("n", 0.5, 0.001), 6).alias("c")))
query("worst_transfer", f"WITH {_GRID} SELECT n, p, (SELECT CAST(sum((1 + 1) + (1 + k)) AS DOUBLE) FROM range(1, n) r(k)) AS by_sum, CAST(n * 2 + n + (n - 1) * (n - 2) / 2 AS DOUBLE) AS as_printed FROM g")(lambda s, d: _grid(s).select("n", "p", cost.worst_transfer("n", 1, 1).cast("double").alias("by_sum"), cost.worst_transfer("n", 1, 1, "printed").cast("double").alias("as_printed")))
query("worst_fruitless", f"WITH {_GRID} SELECT n, p, CAST(2 * (n - 1) * p * (p - 2) * 2 AS DOUBLE) AS c FROM g")(lambda s, d: _grid(s).select("n", "p", cost.worst_fruitless("n", "p", 1, 1).cast("double").alias("c")))
query("worst_total", f"""WITH {_GRID}, t AS (SELECT n, p, CAST((n - 1) * 3 + n * (n - 1) / 2 AS DOUBLE) AS a, CAST(2 * (n - 1) * p * (p - 2) * 2 AS DOUBLE) AS b
      FROM g) SELECT n, p, a + b AS c, CASE WHEN a >= b THEN 'transfer' ELSE 'fruitless' END AS term
    FROM t""")(lambda s, d: _grid(s).select("n", "p", cost.worst_total("n", "p", 1, 1).cast("double").alias("c"), cost.dominant_term("n", "p", 1, 1).alias("term")))
query("time_bounds", f"WITH {_GRID} SELECT n, p, round(n / p, 6) AS depth, CAST(p AS DOUBLE) AS parallelism, round(n / p, 6) AS least, round(2 * (n / p), 6) AS most FROM g")(
    lambda s, d: _grid(s).select("n", "p", F.round(cost.depth("n", "p"), 6).alias("depth"), F.round(cost.parallelism("n", cost.depth("n", "p")), 9).alias("parallelism"), F.round(cost.time_bounds("n", cost.depth("n", "p"), "p")[0], 6).alias("least"), F.round(cost.time_bounds("n", cost.depth("n", "p"), "p")[1], 6).alias("most"))
)
query("packets", f"WITH {_SIZES} SELECT o_orderkey, n, CAST(greatest(ceil(n / 1500), 1) AS BIGINT) AS packets, round(greatest(ceil(n / 1500), 1) * 0.5 + n * 0.001, 6) AS c FROM g")(lambda s, d: _sizes(s, d).select("o_orderkey", "n", cost.packets("n", 1500).cast("long").alias("packets"), F.round(cost.packets("n", 1500) * 0.5 + F.col("n") * 0.001, 6).alias("c")))
query("step_floor", walked("star") + ", t AS (SELECT count(*) AS n, max(depth) AS h FROM w) SELECT CAST(p AS INTEGER) AS p, CAST(greatest(ceil(n / p), h + 1) AS BIGINT) AS steps FROM t, (VALUES (1), (20), (100000)) v(p)")(
    lambda s, d: walk(tree(s, d, "star")).agg(F.count(F.lit(1)).alias("n"), F.max("depth").alias("h")).withColumn("p", F.explode(F.array(F.lit(1), F.lit(20), F.lit(100_000)))).select("p", cost.step_floor("n", "p", "h").cast("long").alias("steps"))
)
query("split_bound", f"WITH {_GRID} SELECT n, p, n - 1 AS splits FROM g")(lambda s, d: _grid(s).select("n", "p", cost.split_bound("n").alias("splits")))
query("work_total", walked("star") + "SELECT count(*) AS work FROM w")(lambda s, d: walk(tree(s, d, "star")).agg(F.count(F.lit(1)).alias("work")))

# -- measures over an assignment that SQL can follow: node id modulo p -----------------------

_VISITS = f"""{nodes_sql('star')}, visits AS (SELECT node_id, CAST(node_id % {P} AS INTEGER) AS worker, parent_id
      FROM nodes), shares AS (SELECT worker, count(*) AS n, round(100 * count(*) / sum(count(*)) OVER (), 6) AS share
      FROM visits GROUP BY worker)"""
_MESSAGES = f"""messages AS (SELECT CAST(parent_id % {P} AS INTEGER) AS src, CAST(node_id % {P} AS INTEGER) AS dst, CAST(16 + length(name) AS BIGINT) AS bytes
      FROM nodes WHERE parent_id IS NOT NULL AND parent_id % {P} <> node_id % {P})"""


def _visits(s, d):
    return tree(s, d, "star").select("node_id", (F.col("node_id") % P).cast("int").alias("worker"))


def _messages(s, d):
    n = tree(s, d, "star").where("parent_id is not null")
    return n.select((F.col("parent_id") % P).cast("int").alias("src"), (F.col("node_id") % P).cast("int").alias("dst"), (F.lit(16) + F.length("name")).cast("long").alias("bytes")).where("src <> dst")


query("work_share", f"WITH {_VISITS} SELECT worker, n, share FROM shares")(lambda s, d: measures.work_share(_visits(s, d)))
query("share_histogram", f"WITH {_VISITS} SELECT CAST(floor(share / 0.5) AS BIGINT) AS bucket, count(*) AS workers FROM shares GROUP BY 1")(lambda s, d: measures.share_histogram(measures.work_share(_visits(s, d))))
query("share_span", f"WITH {_VISITS} SELECT round(max(share) - min(share), 6) AS span, round(quantile_cont(share, 0.75) - quantile_cont(share, 0.25), 6) AS iqr FROM shares")(lambda s, d: measures.share_span(measures.work_share(_visits(s, d))))
query("imbalance", f"""WITH {_VISITS}, r AS (SELECT *, row_number() OVER (ORDER BY n, worker) AS i
      FROM shares) SELECT round(max(n) / avg(n), 6) AS factor, round(2 * sum(i * n) / (count(*) * sum(n)) - (count(*) + 1) / count(*), 6) AS gini
    FROM r""")(lambda s, d: measures.imbalance(measures.work_share(_visits(s, d))))
query("gini_udaf", f"WITH {_VISITS}, r AS (SELECT *, row_number() OVER (ORDER BY n, worker) AS i FROM shares) SELECT round(2 * sum(i * n) / (count(*) * sum(n)) - (count(*) + 1) / count(*), 6) AS gini FROM r")(lambda s, d: measures.work_share(_visits(s, d)).agg(F.round(scalars.gini(F.col("n")), 6).alias("gini")))
query("byte_matrix_dense", f"""WITH {nodes_sql('star')}, {_MESSAGES} SELECT CAST(a.i AS INTEGER) AS src, CAST(b.i AS INTEGER) AS dst, count(m.bytes) AS messages, CAST(coalesce(sum(m.bytes), 0) AS BIGINT) AS bytes
    FROM range({P}) a(i) CROSS JOIN range({P}) b(i) LEFT JOIN messages m ON m.src = a.i AND m.dst = b.i
    GROUP BY 1, 2""")(lambda s, d: measures.byte_matrix(_messages(s, d), P))
query("comm_balance", f"""WITH {nodes_sql('star')}, {_MESSAGES}, g AS (SELECT a.i AS src, b.i AS dst, coalesce(sum(m.bytes), 0) AS bytes
      FROM range({P}) a(i) CROSS JOIN range({P}) b(i) LEFT JOIN messages m ON m.src = a.i AND m.dst = b.i
      GROUP BY 1, 2) SELECT 'sent' AS side, round(max(b) / avg(b), 6) AS factor, round(stddev_pop(b) / avg(b), 6) AS cv
    FROM (SELECT sum(bytes) AS b FROM g GROUP BY src) x UNION ALL
    SELECT 'received', round(max(b) / avg(b), 6), round(stddev_pop(b) / avg(b), 6)
    FROM (SELECT sum(bytes) AS b FROM g GROUP BY dst) x""")(
    lambda s, d: measures.comm_balance(measures.byte_matrix(_messages(s, d), P))
)
query("message_locality", f"""WITH {nodes_sql('star')}, m AS (SELECT parent_id % {P} // 2 = node_id % {P} // 2 AS local, CASE WHEN kind = 'dir' THEN 'work' ELSE 'deny' END AS msg_kind, CAST(16 + length(name) AS BIGINT) AS bytes
      FROM nodes WHERE parent_id IS NOT NULL AND parent_id % {P} <> node_id % {P})
    SELECT local, msg_kind, count(*) AS messages, CAST(sum(bytes) AS BIGINT) AS bytes, CAST(grouping(local, msg_kind) AS INTEGER) AS gid
    FROM m GROUP BY CUBE (local, msg_kind)""")(
    lambda s, d: measures.message_totals(tree(s, d, "star").where(f"parent_id is not null and parent_id % {P} <> node_id % {P}").select(F.expr(f"parent_id % {P} div 2 = node_id % {P} div 2").alias("local"), F.when(F.col("kind") == "dir", "work").otherwise("deny").alias("msg_kind"), (F.lit(16) + F.length("name")).cast("long").alias("bytes")))
)
query("message_total", f"WITH {nodes_sql('star')}, {_MESSAGES} SELECT count(*) AS messages, CAST(sum(bytes) AS BIGINT) AS bytes, round(log10(count(*)), 6) AS log_messages FROM messages")(lambda s, d: measures.byte_total(_messages(s, d)))
query("fruitless_streaks", """WITH r AS (SELECT user_id % 20 AS src, event_id AS seq, event_type = 'purchase' AS fruitful
      FROM events), k AS (SELECT *, sum(CAST(fruitful AS INTEGER)) OVER (PARTITION BY src ORDER BY seq) AS k
      FROM r), t AS (SELECT src, k, count(*) AS n FROM k WHERE NOT fruitful
      GROUP BY 1, 2) SELECT src, count(*) AS streaks, max(n) AS longest
    FROM t GROUP BY src""")(
    lambda s, d: measures.fruitless_streaks(load(s, d, "events", "user_id", "event_id", "event_type").select((F.col("user_id") % 20).alias("src"), F.col("event_id").alias("seq"), (F.col("event_type") == "purchase").alias("fruitful")))
)
_BUSY = "v AS (SELECT CAST(user_id % 20 AS INTEGER) AS worker, CAST(epoch(ts) AS BIGINT) AS began, CAST(epoch(ts) AS BIGINT) + 60 + event_id % 600 AS ended FROM events)"


def _busy(s, d):
    t = F.expr(SECONDS)
    return load(s, d, "events", "event_id", "ts", "user_id").select((F.col("user_id") % 20).cast("int").alias("worker"), t.alias("began"), (t + 60 + F.col("event_id") % 600).alias("ended"))


query("idle_gaps", f"""WITH {_BUSY.replace('CAST(epoch(ts) AS BIGINT)', 'CAST(floor(epoch(ts)) AS BIGINT)')}, g AS (SELECT worker, greatest(began - lag(ended) OVER (PARTITION BY worker ORDER BY began, ended), 0) AS gap
      FROM v) SELECT worker, count(*) FILTER (gap > 0) AS gaps, CAST(coalesce(sum(gap), 0) AS BIGINT) AS idle
    FROM g GROUP BY worker""")(lambda s, d: measures.idle_gaps(_busy(s, d)))
query("busy_concurrency", f"WITH {_BUSY.replace('CAST(epoch(ts) AS BIGINT)', 'CAST(floor(epoch(ts)) AS BIGINT)')}, e AS (SELECT began AS at_time, 1 AS d FROM v UNION ALL SELECT ended, -1 FROM v), a AS (SELECT at_time, sum(d) AS d FROM e GROUP BY 1) SELECT at_time AS \"at\", CAST(sum(d) OVER (ORDER BY at_time) AS BIGINT) AS busy FROM a")(lambda s, d: measures.busy_concurrency(_busy(s, d)))
query("time_profile", f"""WITH {nodes_sql('catalogue')}, f AS (SELECT count(*) AS n, count(*) FILTER (kind = 'dir') AS dirs
      FROM nodes) SELECT 'ser' AS algorithm, CAST(1 AS INTEGER) AS p, c AS component, round(CAST(CASE c WHEN 'callback' THEN 0.1 * n WHEN 'stat' THEN 1.0 * n WHEN 'list' THEN 1.0 * dirs + 0.01 * (n - 1) ELSE 0.0 END AS DOUBLE), 4) AS seconds
    FROM f, (VALUES ('callback'), ('stat'), ('list'), ('communication')) v(c)""")(
    lambda s, d: measures.time_profile(runs.simulate_grid(s, runs.pack_tree(tree(s, d, "catalogue")), runs.grid(algorithm="ser", p=1))).withColumn("seconds", F.round("seconds", 4))
)

# -- termination ---------------------------------------------------------------------------

query("ring_replay", """WITH RECURSIVE e AS (SELECT user_id, event_id, CASE WHEN event_type = 'purchase' THEN 'work' ELSE 'token' END AS what, row_number() OVER w AS seq, count(*) FILTER (event_type <> 'purchase') OVER w AS k
      FROM events WINDOW w AS (PARTITION BY user_id ORDER BY event_id ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW)),
    log AS (SELECT user_id AS run_id, CAST(seq AS INTEGER) AS seq, what, CASE WHEN what = 'work' THEN event_id % 4 ELSE (k - 1) % 4 END AS src, CASE WHEN what = 'work' THEN event_id // 4 % 4 ELSE k % 4 END AS dst FROM e),
    f(run_id, seq, black, token, laps, black_laps, stop_seq) AS (SELECT DISTINCT run_id, 0, [false, false, false, false], false, 0, 0, CAST(NULL AS INTEGER) FROM log
      UNION ALL SELECT l.run_id, l.seq, CASE WHEN what = 'work' AND dst < src THEN list_transform([0, 1, 2, 3], lambda i: i = src OR black[i + 1]) WHEN what = 'work' THEN black ELSE list_transform([0, 1, 2, 3], lambda i: i <> src AND black[i + 1]) END, CASE WHEN what = 'work' THEN token WHEN src = 0 THEN false ELSE token OR black[src + 1] END, laps + CAST(what = 'token' AND dst = 0 AS INTEGER), black_laps + CAST(what = 'token' AND dst = 0 AND (token OR black[src + 1]) AS INTEGER), coalesce(stop_seq, CASE WHEN what = 'token' AND dst = 0 AND NOT (token OR black[src + 1]) AND NOT black[1] THEN l.seq END)
      FROM f JOIN log l ON l.run_id = f.run_id AND l.seq = f.seq + 1) SELECT run_id, laps, black_laps, stop_seq
    FROM f QUALIFY seq = max(seq) OVER (PARTITION BY run_id)""")(
    lambda s, d: ring.ring_replay(ring.event_log(load(s, d, "events", "event_id", "user_id", "event_type"), 4), 4)
)
query("ring_stop_after_last_visit")(lambda s, d: _protocol(s, d, PROTOCOLS["rps"], name="catalogue").select("p", "seed", "laps", "stop_delay", "token_messages", "stopped"))

# -- operations on nodes ----------------------------------------------------------------------

query("search_passages", "SELECT DISTINCT d.doc_id, b.item_id FROM documents d JOIN benchmark b ON b.text <> '' AND contains(d.text, b.text)")(lambda s, d: callbacks.search_passages(load(s, d, "documents", "doc_id", "text"), load(s, d, "benchmark")))
query("duplicate_content", "SELECT md5(text) AS md5, count(*) AS copies, min(doc_id) AS first FROM documents GROUP BY 1 HAVING count(*) > 1")(lambda s, d: callbacks.duplicate_content(load(s, d, "documents", "doc_id", "text")))
query("index_tokens", """WITH t AS (SELECT doc_id, unnest(string_split_regex(lower(text), '[^a-z]+')) AS token
      FROM documents) SELECT token, count(DISTINCT doc_id) AS documents, count(*) AS occurrences, min(doc_id) AS first_doc
    FROM t WHERE token <> '' GROUP BY token HAVING count(DISTINCT doc_id) >= 2""")(lambda s, d: callbacks.index_tokens(load(s, d, "documents", "doc_id", "text")))
query("labels_by_directory", """SELECT source, count(*) AS documents, count(l.doc_id) AS labelled, CAST(coalesce(sum(toxic), 0) AS BIGINT) AS toxic, round(avg(quality), 6) AS quality
    FROM documents d LEFT JOIN labels l USING (doc_id) GROUP BY source""")(
    lambda s, d: callbacks.attach(load(s, d, "documents", "doc_id", "source"), load(s, d, "labels").withColumn("known", F.lit(1)), "doc_id", "doc_id").groupBy("source").agg(F.count(F.lit(1)).alias("documents"), F.count("known").alias("labelled"), F.coalesce(F.sum("toxic"), F.lit(0)).alias("toxic"), F.round(F.avg("quality"), 6).alias("quality"))
)
query("attach_labels", "SELECT d.doc_id, quality, toxic FROM documents d LEFT JOIN labels l USING (doc_id)")(lambda s, d: callbacks.attach(load(s, d, "documents", "doc_id"), load(s, d, "labels"), "doc_id", "doc_id"))
query("page_links", r"""WITH p AS (SELECT page_id, html, regexp_replace(regexp_replace(url, '^[a-z]+://', ''), '[?#].*$', '') AS bare FROM pages),
r AS (SELECT page_id, list_aggregate(list_reverse(string_split(split_part(bare, '/', 1), '.')), 'string_agg', '/') AS host, unnest(regexp_extract_all(html, 'href="([^"]*)"', 1)) AS ref FROM p),
k AS (SELECT DISTINCT list_aggregate(list_concat(list_reverse(string_split(split_part(bare, '/', 1), '.')), list_filter(string_split(regexp_replace(bare, '^[^/]*', ''), '/'), lambda s: s <> '')), 'string_agg', '/') AS known FROM p),
t AS (SELECT page_id, CASE WHEN starts_with(ref, '/') THEN host || regexp_replace(ref, '[?#].*$|/$', '', 'g') ELSE '?' || ref END AS target FROM r)
SELECT page_id, count(*) AS refs, count(*) FILTER (known IS NULL) AS dangling FROM t LEFT JOIN k ON target = known WHERE target NOT LIKE '?%' GROUP BY page_id""")(
    lambda s, d: page_links(s, d).where(~F.col("target").startswith("?")).groupBy("page_id").agg(F.count(F.lit(1)).alias("refs"), F.count_if("dangling").alias("dangling"))
)


@query("snapshot_added", "SELECT o_orderkey, o_orderstatus FROM orders WHERE o_orderkey % 10 = 3")
def snapshot_added(s, d):
    o = load(s, d, "orders", "o_orderkey", "o_orderstatus")
    return callbacks.snapshot_diff(o.where("o_orderkey % 10 <> 3"), o.where("o_orderkey % 10 <> 7"))["added"]


@query("snapshot_removed", "SELECT o_orderkey, o_orderstatus FROM orders WHERE o_orderkey % 10 = 7")
def snapshot_removed(s, d):
    o = load(s, d, "orders", "o_orderkey", "o_orderstatus")
    return callbacks.snapshot_diff(o.where("o_orderkey % 10 <> 3"), o.where("o_orderkey % 10 <> 7"))["removed"]


@query("snapshot_kept", "SELECT o_orderkey, o_orderstatus FROM orders WHERE o_orderkey % 10 NOT IN (3, 7)")
def snapshot_kept(s, d):
    o = load(s, d, "orders", "o_orderkey", "o_orderstatus")
    return callbacks.snapshot_diff(o.where("o_orderkey % 10 <> 3"), o.where("o_orderkey % 10 <> 7"))["kept"]


query("kept_paths", """SELECT p_brand, p_type, least(a, b) AS copies FROM (SELECT p_brand, p_type, count(*) FILTER (p_partkey % 2 = 0) AS a, count(*) FILTER (p_partkey % 3 = 0) AS b
      FROM part GROUP BY 1, 2) t WHERE least(a, b) > 0""")(
    lambda s, d: load(s, d, "part", "p_partkey", "p_brand", "p_type").where("p_partkey % 2 = 0").select("p_brand", "p_type").intersectAll(load(s, d, "part", "p_partkey", "p_brand", "p_type").where("p_partkey % 3 = 0").select("p_brand", "p_type")).groupBy("p_brand", "p_type").agg(F.count(F.lit(1)).alias("copies"))
)
query("last_event_asof", """SELECT o.o_orderkey, e.event_id FROM (SELECT o_orderkey, o_custkey % 50 AS user_id, TIMESTAMP '2024-01-01' + to_minutes(CAST(o_orderkey * 7 % 43200 AS INTEGER)) AS at_time
      FROM orders) o ASOF LEFT JOIN events e ON o.user_id = e.user_id AND o.at_time >= e.ts""")(
    lambda s, d: callbacks.as_of(load(s, d, "orders", "o_orderkey", "o_custkey").select("o_orderkey", (F.col("o_custkey") % 50).alias("user_id"), F.expr("timestampadd(MINUTE, cast(o_orderkey * 7 % 43200 AS INT), TIMESTAMP_NTZ '2024-01-01 00:00:00')").alias("at")), load(s, d, "events", "user_id", "ts", "event_id"), "user_id", "at", "ts").select("o_orderkey", "event_id")
)
query("json_props", "SELECT event_type, CAST(CAST(props->>'$.k' AS INTEGER) // 10 AS BIGINT) AS k10, count(*) AS n FROM events GROUP BY 1, 2")(lambda s, d: load(s, d, "events", "event_type", "props").select("event_type", F.floor(F.from_json("props", "k int")["k"] / 10).alias("k10")).groupBy("event_type", "k10").agg(F.count(F.lit(1)).alias("n")))
query("events_last_hour", "SELECT event_id, count(*) OVER (PARTITION BY event_type ORDER BY CAST(floor(epoch(ts)) AS BIGINT) RANGE BETWEEN 3600 PRECEDING AND CURRENT ROW) AS n FROM events")(
    lambda s, d: callbacks.recent_activity(load(s, d, "events", "event_id", "event_type", "ts"), "event_type", F.expr(SECONDS)).select("event_id", "n")
)
query("first_last_event", "SELECT user_id, arg_min(event_id, ts) AS first, arg_max(event_id, ts) AS last FROM events GROUP BY user_id")(
    lambda s, d: load(s, d, "events", "user_id", "event_id", "ts").select("user_id", F.first_value("event_id").over(Window.partitionBy("user_id").orderBy("ts")).alias("first"), F.last_value("event_id").over(Window.partitionBy("user_id").orderBy("ts").rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)).alias("last")).distinct()
)
query("approx_owners")(lambda s, d: stats.owners(load(s, d, "lineitem", "l_partkey"), "l_partkey"))
query("path_parts", r"SELECT page_id, regexp_replace(u, '/?[^/]*$', '') AS dir, split_part(u, '/', -1) AS base, lower(regexp_extract(split_part(u, '/', -1), '\.([^.]+)$', 1)) AS ext FROM (SELECT page_id, regexp_replace(regexp_replace(regexp_replace(url, '^[a-z]+://[^/?#]*', ''), '[?#].*$', ''), '/$', '') AS u FROM pages)")(
    lambda s, d: load(s, d, "pages", "page_id", "url").withColumn("u", scalars.url_path(F.col("url"))).select("page_id", scalars.dirname(F.col("u")).alias("dir"), scalars.basename(F.col("u")).alias("base"), scalars.extension(F.col("u")).alias("ext"))
)
query("age_buckets", """SELECT CASE WHEN a <= 7 THEN 'week' WHEN a <= 31 THEN 'month' WHEN a <= 366 THEN 'year' ELSE 'older' END AS age, count(*) AS n
    FROM (SELECT date_diff('day', CAST(l_shipdate AS DATE), DATE '1998-12-01') AS a
      FROM lineitem) GROUP BY 1""")(lambda s, d: load(s, d, "lineitem", "l_shipdate").groupBy(scalars.age_bucket(F.col("l_shipdate"), F.lit("1998-12-01").cast("date")).alias("age")).agg(F.count(F.lit(1)).alias("n")))
query("array_path_ops", r"""WITH p AS (SELECT page_id, list_concat(list_reverse(string_split(split_part(bare, '/', 1), '.')), list_filter(string_split(regexp_replace(bare, '^[^/]*', ''), '/'), lambda s: s <> '')) AS steps FROM (SELECT page_id, regexp_replace(regexp_replace(url, '^[a-z]+://', ''), '[?#].*$', '') AS bare FROM pages)) SELECT page_id, CAST(len(steps) AS INTEGER) AS depth, steps[1] AS top, array_to_string(steps[1:2], '/') AS two, CAST(list_sum(list_transform(steps, lambda x: length(x))) AS INTEGER) AS chars, list_contains(steps, 'en') AS has_en FROM p""")(
    lambda s, d: load(s, d, "pages", "page_id", "url").withColumn("steps", url_steps(F.col("url"))).select("page_id", F.size("steps").alias("depth"), F.element_at("steps", 1).alias("top"), F.array_join(F.slice("steps", 1, 2), "/").alias("two"), F.aggregate("steps", F.lit(0), lambda a, x: a + F.length(x)).alias("chars"), F.array_contains("steps", "en").alias("has_en"))
)
query("map_meta_ops", "SELECT source, string_agg(lang || '=' || n, ',' ORDER BY lang) AS langs, CAST(max(n) AS BIGINT) AS most FROM (SELECT source, lang, count(*) AS n FROM documents GROUP BY 1, 2) t GROUP BY source")(
    lambda s, d: load(s, d, "documents", "source", "lang").groupBy("source", "lang").agg(F.count(F.lit(1)).alias("n")).groupBy("source").agg(F.map_from_entries(F.array_sort(F.collect_list(F.struct("lang", "n")))).alias("m")).select("source", F.array_join(F.transform(F.map_entries("m"), lambda e: F.concat(e["key"], F.lit("="), e["value"].cast("string"))), ",").alias("langs"), F.array_max(F.map_values("m")).alias("most"))
)
query("sample_subtrees", walked("star") + f"SELECT node_id, depth FROM w WHERE len(path) > 3 AND {draw_sql(chr(39) + 'sample' + chr(39), 'path[4]')} % 10 = 0")(lambda s, d: stats.sample_subtrees(stats.id_paths(tree(s, d, "star")), 3, 10).select("node_id", "depth"))

query("tree_star_suppliers", f"""SELECT count(*) AS n, CAST(sum(size) AS BIGINT) AS bytes FROM ({TREE_SQL['star']}
      UNION ALL SELECT {6 * CODE} + s_suppkey, {2 * CODE} + s_nationkey, s_name, 'file', CAST(round(s_acctbal * 100) AS BIGINT), CAST(NULL AS TIMESTAMP)
      FROM supplier) t""")(
    lambda s, d: star(s, d, suppliers=True).agg(F.count(F.lit(1)).alias("n"), F.sum("size").alias("bytes"))
)
query("audit", f"""WITH {nodes_sql('star')}, c AS (SELECT * FROM nodes WHERE node_id NOT BETWEEN {3 * CODE} AND {3 * CODE + 20}
      UNION ALL SELECT * FROM nodes WHERE node_id BETWEEN {2 * CODE} AND {2 * CODE + 3})
    SELECT 'orphan' AS problem, node_id FROM c WHERE parent_id IS NOT NULL AND parent_id NOT IN (SELECT node_id
      FROM c) UNION ALL SELECT 'duplicate id', node_id FROM c GROUP BY node_id
    HAVING count(*) > 1""")(
    lambda s, d: stats.audit(tree(s, d, "star").where(~F.col("node_id").between(3 * CODE, 3 * CODE + 20)).unionByName(tree(s, d, "star").where(F.col("node_id").between(2 * CODE, 2 * CODE + 3))))
)
query("children_arrays", f"WITH {nodes_sql('catalogue')} SELECT parent_id, string_agg(CAST(node_id AS VARCHAR), ',' ORDER BY node_id) AS children FROM nodes WHERE parent_id IS NOT NULL GROUP BY parent_id")(lambda s, d: stats.children_arrays(tree(s, d, "catalogue")).select("parent_id", F.array_join(F.transform("children", lambda x: x.cast("string")), ",").alias("children")))
query("leaf_blocks", f"WITH {nodes_sql('flat')} SELECT parent_id, count(*) AS files, CAST(sum(size) AS BIGINT) AS bytes FROM nodes WHERE kind = 'file' GROUP BY parent_id")(lambda s, d: stats.leaf_blocks(tree(s, d, "flat"), 50).groupBy("parent_id").agg(F.sum("files").alias("files"), F.sum("bytes").alias("bytes")))
query("copy_plan", walked("shelf") + ", g AS (SELECT list_aggregate(names, 'string_agg', '/') AS source, size, unnest(range(0, greatest(1, CAST(ceil(size / 4096) AS BIGINT)))) AS seg FROM w WHERE kind = 'file') SELECT source, 'archive/' || source AS destination, seg * 4096 AS \"offset\", least(4096, size - seg * 4096) AS bytes FROM g")(lambda s, d: callbacks.copy_plan(walk(tree(s, d, "shelf"), paths=True), "archive", 4096))
query("tree_stats", walked("web") + "SELECT count(*) AS nodes, count(*) FILTER (kind = 'file') AS files, CAST(sum(size) AS BIGINT) AS bytes, max(depth) AS height FROM w")(lambda s, d: callbacks.tree_stats(walk(tree(s, d, "web"))))
query(
    "classified_nodes",
    f"""
    WITH {nodes_sql("shelf")},
    c AS (SELECT CASE WHEN kind = 'dir' THEN 'directory' WHEN size = 0 THEN 'empty file' WHEN size < 1000 THEN 'small file' WHEN size < 100000 THEN 'file' ELSE 'large file' END AS class, size FROM nodes)
    SELECT class, count(*) AS n, CAST(sum(size) AS BIGINT) AS bytes FROM c GROUP BY class
    """,
)(lambda s, d: stats.classify(tree(s, d, "shelf")).groupBy("class").agg(F.count(F.lit(1)).alias("n"), F.sum("size").alias("bytes")))
query(
    "similar_names",
    """
    SELECT a.n_name AS name, b.n_name AS other, CAST(levenshtein(a.n_name, b.n_name) AS INTEGER) AS edits
    FROM nation a JOIN nation b ON a.n_nationkey < b.n_nationkey AND levenshtein(a.n_name, b.n_name) <= 5
    """,
)(lambda s, d: stats.similar_names(load(s, d, "nation", "n_nationkey", "n_name"), "n_nationkey", "n_name", 5))
query(
    "months_of_age",
    """
    SELECT o_orderkey, CAST(date_diff('month', date_trunc('month', o_orderdate), TIMESTAMP '1999-01-01') AS INTEGER) AS months, o_orderdate + INTERVAL 45 DAY AS due FROM orders
    """,
)(lambda s, d: load(s, d, "orders", "o_orderkey", "o_orderdate").select("o_orderkey", scalars.months_of_age(F.col("o_orderdate"), F.lit("1999-01-01").cast("timestamp")).alias("months"), scalars.due(F.col("o_orderdate"), 45).alias("due")))
query("approx_percentiles")(lambda s, d: stats.approx_percentiles(tree(s, d, "shelf")))
query("share_width_histogram", f"""WITH {_VISITS}, b AS (SELECT CAST(CASE WHEN share < 4.0 THEN 0 WHEN share >= 6.0 THEN 11 ELSE floor((share - 4.0) / 0.2) + 1 END AS INTEGER) AS bucket
      FROM shares) SELECT bucket, count(*) AS workers FROM b GROUP BY bucket""")(lambda s, d: measures.width_histogram(measures.work_share(_visits(s, d)), 4.0, 6.0, 10))
query("report_pivot")(lambda s, d: measures.report_pivot(runs.simulate_grid(s, runs.pack_tree(tree(s, d, "catalogue")), workloads.configs([8, 16], [1]))))
query("split_stats")(lambda s, d: measures.split_stats(_protocol(s, d, PROTOCOLS["rps"], "splits", "catalogue")))
query("termination_stats")(lambda s, d: measures.termination_stats(_protocol(s, d, PROTOCOLS["rps"], "messages", "catalogue"), _protocol(s, d, PROTOCOLS["rps"], "visits", "catalogue")))
query("speedup")(lambda s, d: measures.speedup(runs.simulate_grid(s, runs.pack_tree(tree(s, d, "catalogue")), workloads.configs([8, 40], [1]))))
query("stability")(lambda s, d: measures.stability(runs.simulate_grid(s, runs.pack_tree(tree(s, d, "catalogue")), workloads.configs([16]))))
query("fewest_workers")(lambda s, d: measures.fewest_workers(runs.simulate_grid(s, runs.pack_tree(tree(s, d, "catalogue")), workloads.configs([4, 8, 16, 32], [1]))))
query("fs_listing", LISTING)(workloads.real_listing)

# -- streams ---------------------------------------------------------------------------------

query("stream_tumbling", "SELECT time_bucket(INTERVAL 1 hour, ts) AS start, event_type, count(*) AS n, round(sum(value), 4) AS total FROM events GROUP BY 1, 2")(lambda s, d: streams.run_stream(streams.stream_tumbling(streams.file_events(s, d)), "complete"))
query("stream_sliding", """WITH w AS (SELECT unnest([time_bucket(INTERVAL 3 hour, ts), time_bucket(INTERVAL 3 hour, ts) - INTERVAL 3 hour]) AS start, event_type
      FROM events) SELECT start, event_type, count(*) AS n FROM w GROUP BY 1, 2""")(lambda s, d: streams.run_stream(streams.stream_sliding(streams.file_events(s, d)), "complete"))
query("stream_session", """WITH g AS (SELECT *, CASE WHEN ts - lag(ts) OVER w > INTERVAL 6 hour OR lag(ts) OVER w IS NULL THEN 1 ELSE 0 END AS b
      FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts)), k AS (SELECT *, sum(b) OVER (PARTITION BY user_id ORDER BY ts) AS k
      FROM g) SELECT user_id, min(ts) AS start, max(ts) AS last_ts, count(*) AS n
    FROM k GROUP BY user_id, k""")(lambda s, d: streams.run_stream(streams.stream_session(streams.file_events(s, d)), "complete"))
query("stream_dedup", "SELECT event_id, user_id FROM events")(lambda s, d: streams.run_stream(streams.stream_dedup(streams.file_events(s, d).unionByName(streams.file_events(s, d))).select("event_id", "user_id")))
query("stream_running_totals", "SELECT user_id, count(*) AS events, CAST(sum(CAST(round(value * 100) AS BIGINT)) AS BIGINT) AS hundredths FROM events GROUP BY user_id")(lambda s, d: streams.run_stream(streams.running_totals(streams.file_events(s, d)), "update", ["user_id"]))
query("stream_enrich", "SELECT event_id, user_id, c_name, c_mktsegment FROM events LEFT JOIN customer ON user_id = c_custkey")(lambda s, d: streams.run_stream(streams.enrich(streams.file_events(s, d), load(s, d, "customer"))))
query("stream_follow_up", """SELECT a.user_id, a.event_id AS first_id, b.event_id AS then_id
    FROM events a JOIN events b ON a.user_id = b.user_id AND a.event_type = 'click' AND b.event_type = 'purchase' AND b.ts > a.ts AND b.ts <= a.ts + INTERVAL 1 hour""")(lambda s, d: streams.run_stream(streams.follow_up(streams.file_events(s, d), streams.file_events(s, d))))

# -- experiments --------------------------------------------------------------------------------

for _n, _f in workloads.WORKLOADS.items():
    query(f"experiment_{_n}", WORKLOAD_SQL.get(_n))(_f)

__all__ = ["QUERIES", "SQL", "DEFAULTS", "cut", "TREE_SQL"]
