"""The experiments, each a table: run time, components, traffic, balance, cuts, refinements, links, copies.

Trees of the tables stand in for file systems; every grid runs with several seeds.
"""

from __future__ import annotations

import os
import tempfile

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from grovewalk.functions import cost
from grovewalk.operators import baselines, callbacks, measures, rounds, runs, stats
from grovewalk.operators.children import Folder
from grovewalk.operators.walk import cut, walk, walk_doubling, with_links
from grovewalk.sources.trees import hard_links, load, tree

SEEDS = [1, 2, 3]
#: The schedulers side by side: the dispatcher and its variant, then the stealers with both cuts.
CONTENDERS = [
    {"algorithm": "cdp"}, {"algorithm": "cdk"},
    {"algorithm": "rps"}, {"algorithm": "rps", "split": "half"},
    {"algorithm": "nfs"}, {"algorithm": "nfs", "split": "half"},
    {"algorithm": "nps", "threads": 2}, {"algorithm": "nps", "threads": 2, "split": "half"},
]


def configs(p: list[int], seeds: list[int] = SEEDS, per_node: int = 2, contenders: list[dict] | None = None) -> list[dict]:
    """Pooled runs have p / threads communicating processes, so that all use p threads."""
    out = []
    for c in contenders or CONTENDERS:
        for k in p:
            for s in seeds:
                mine = c | {"p": k, "seed": s, "per_node": per_node}
                if c["algorithm"] == "nps":
                    mine |= {"p": max(1, k // c["threads"])}
                out.append(mine)
    return out


def run(spark: SparkSession, sf_dir: str, name: str, grid: list[dict], what: str = "summary", part: int | None = None) -> DataFrame:
    """A grid over one of the trees; part: over the nodes that lie below one of so many top directories."""
    nodes = tree(spark, sf_dir, name)
    if part:
        nodes = top_part(nodes, part)
    return runs.simulate_grid(spark, runs.pack_tree(nodes), grid, what).withColumn("tree", F.lit(name))


def top_part(nodes: DataFrame, of: int) -> DataFrame:
    """The tree with a share of its top directories only, those with the smallest hashes (one at least)."""
    top = nodes.where("parent_id = 0").select(F.col("node_id").alias("t"), F.xxhash64("node_id").alias("h"))
    n = top.count()
    keep = [r["t"] for r in top.orderBy("h").limit(max(1, n // of)).collect()]
    below = walk(nodes, roots=nodes.sparkSession.createDataFrame([(t,) for t in keep], "node_id long"), carry=()).select(F.col("node_id").alias("w"))
    return nodes.join(below.unionByName(nodes.sparkSession.createDataFrame([(0,)], "w long")), F.col("node_id") == F.col("w"), "left_semi")


def _threads(df: DataFrame) -> DataFrame:
    """p as the number of threads that explore or dispatch."""
    return df.withColumn("p", F.when(F.col("algorithm") == "nps", F.col("p") * F.col("threads")).otherwise(F.col("p")))


def time_against_processes(spark: SparkSession, sf_dir: str, name: str = "star", p: tuple[int, ...] = (2, 4, 8, 14, 16, 20, 40, 64), seeds: tuple[int, ...] = (1,)) -> DataFrame:
    """algorithm, split, discipline, p, mean time, speed-up over the dispatcher. 15 threads, which two a process do not make, are in few_processes."""
    picks = [*CONTENDERS, *(c | {"discipline": "lifo"} for c in CONTENDERS[2::2])]
    r = cut(_threads(run(spark, sf_dir, name, configs(list(p), list(seeds), contenders=picks))))  # read twice below, not run twice
    t = r.groupBy("algorithm", "split", "discipline", "p").agg(F.round(F.avg("run_time"), 3).alias("run_time"))
    base = t.where("algorithm = 'cdp'").select(F.col("p").alias("bp"), F.col("run_time").alias("base"))
    return t.join(base, F.col("p") == F.col("bp")).select("algorithm", "split", "discipline", "p", "run_time", F.round(F.col("base") / F.col("run_time"), 3).alias("speedup"))


def few_processes(spark: SparkSession, sf_dir: str, name: str = "star") -> DataFrame:
    """algorithm, p, mean time; pooled runs of 15 threads are five processes of three."""
    three = [{"algorithm": "nps", "threads": 3}]
    grid = configs([2, 4, 8], [1]) + configs([15], [1], contenders=CONTENDERS[:6]) + configs([15], [1], contenders=three)
    return _threads(run(spark, sf_dir, name, grid)).groupBy("algorithm", "p").agg(F.round(F.avg("run_time"), 3).alias("run_time"))


def keep_one(spark: SparkSession, sf_dir: str, name: str = "star") -> DataFrame:
    r = run(spark, sf_dir, name, configs([8, 20, 40], [1], contenders=CONTENDERS[:2]))
    return r.groupBy("algorithm", "p").agg(F.round(F.avg("run_time"), 3).alias("run_time"), F.max("messages").alias("messages"))


def component_profile(spark: SparkSession, sf_dir: str, name: str = "star") -> DataFrame:
    return measures.time_profile(_threads(run(spark, sf_dir, name, configs([4, 8, 16, 32], [1], contenders=[{"algorithm": "nps", "threads": 2}]))))


def cost_sensitivity(spark: SparkSession, sf_dir: str, name: str = "catalogue") -> DataFrame:
    """handling (share of a stat), p, algorithm, speed-up over the dispatcher: where the dispatcher saturates, and from where on stealing is four times as fast."""
    grid = [c | {"handling": h} for c in configs([8, 16, 20, 40, 64], [1], contenders=[CONTENDERS[k] for k in (0, 2, 4, 6)]) for h in (0.01, 0.02, 0.05, 0.1, 0.2, 0.5)]
    with_cost = F.element_at(F.array(*[F.lit(float(c["handling"])) for c in grid]), F.col("run_id") + 1)
    r = _threads(run(spark, sf_dir, name, grid).withColumn("handling", with_cost))
    base = r.where("algorithm = 'cdp'").select(F.col("p").alias("bp"), F.col("handling").alias("bh"), F.col("run_time").alias("base"))
    both = r.where("algorithm <> 'cdp'").join(base, (F.col("p") == F.col("bp")) & (F.col("handling") == F.col("bh")))
    return both.select("handling", "p", "algorithm", F.round(F.col("base") / F.col("run_time"), 3).alias("speedup"), (F.col("base") / F.col("run_time") >= 4).alias("fourfold"))


def traffic(spark: SparkSession, sf_dir: str, name: str = "star") -> DataFrame:
    """nodes, algorithm, discipline, messages, bytes, and the dispatcher's over them, for one tree at three sizes: all, a half and a fifth of its top directories.

    Workers that take the newest item keep short queues and give away the oldest,
    large subtrees: that is where the bytes are saved.
    """
    picks = [CONTENDERS[0], *({"algorithm": a, "discipline": d} | ({"threads": 2} if a == "nps" else {}) for a in ("rps", "nfs", "nps") for d in ("fifo", "lifo"))]
    out = None
    for part in (5, 2, 1):
        r = run(spark, sf_dir, name, configs([20], [1], contenders=picks), part=part if part > 1 else None)
        t = r.groupBy(F.lit(part).alias("part"), "algorithm", "discipline").agg(F.max("nodes_visited").alias("nodes"), F.round(F.avg("messages"), 1).alias("messages"), F.round(F.avg("message_bytes"), 1).alias("bytes"))
        out = t if out is None else out.unionByName(t)
    base = out.where("algorithm = 'cdp'").select(F.col("part").alias("bt"), F.col("messages").alias("bm"), F.col("bytes").alias("bb"))
    return out.join(base, F.col("part") == F.col("bt")).select("nodes", "algorithm", "discipline", "messages", "bytes", F.round(F.col("bm") / F.col("messages"), 3).alias("fewer_messages"), F.round(F.col("bb") / F.col("bytes"), 3).alias("fewer_bytes"))


def byte_matrices(spark: SparkSession, sf_dir: str, name: str = "star", p: tuple[int, ...] = (20, 40)) -> DataFrame:
    """algorithm, threads, src, dst, messages, bytes; workers take their newest item."""
    grid = [c | {"discipline": "lifo"} for c in configs(list(p), [1], contenders=[CONTENDERS[0], CONTENDERS[2], CONTENDERS[4], CONTENDERS[6]])]
    names, threads = (F.array(*[F.lit(x) for x in xs]) for xs in ([c["algorithm"] for c in grid], [c["p"] * c.get("threads", 1) for c in grid]))
    m = run(spark, sf_dir, name, grid, "matrix")
    return m.select(F.element_at(names, F.col("run_id") + 1).alias("algorithm"), F.element_at(threads, F.col("run_id") + 1).alias("threads"), "src", "dst", "messages", "bytes")


def work_distribution(spark: SparkSession, sf_dir: str, name: str = "star") -> DataFrame:
    """algorithm, split, discipline, span and extremes of the shares of 20 threads; threads of a pool share its work evenly."""
    grid = [c | {"discipline": d} for c in configs([20], [1, 2], contenders=CONTENDERS[2:]) for d in ("fifo", "lifo")]
    r = run(spark, sf_dir, name, grid)
    each = F.when(F.col("algorithm") == "nps", F.col("threads")).otherwise(1)
    return r.groupBy("algorithm", "split", "discipline").agg(F.round(F.avg(F.col("share_span") / each), 4).alias("span"), F.round(F.max(F.col("share_max") / each), 4).alias("most"), F.round(F.min(F.col("share_min") / each), 4).alias("least"))


def share_histograms(spark: SparkSession, sf_dir: str, name: str = "star", width: float = 0.1) -> DataFrame:
    """algorithm, split, discipline, bucket (of shares in percent), threads: how the work of 20 threads is spread, by scheduler."""
    grid = [c | {"discipline": d} for c in configs([20], [1], contenders=[CONTENDERS[k] for k in (2, 3, 4, 6)]) for d in ("fifo", "lifo")]
    pick = lambda k: F.element_at(F.array(*[F.lit(c.get(k, "random")) for c in grid]), F.col("run_id") + 1).alias(k)
    each = F.element_at(F.array(*[F.lit(c.get("threads", 1)) for c in grid]), F.col("run_id") + 1)
    shares = run(spark, sf_dir, name, grid, "shares").select(pick("algorithm"), pick("split"), pick("discipline"), each.alias("each"), (F.col("share") / each).alias("share"))
    bucket = F.floor(F.col("share") / F.lit(width)).cast("long")
    return shares.groupBy("algorithm", "split", "discipline", bucket.alias("bucket")).agg(F.sum("each").cast("long").alias("threads"))


def cuts(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = None
    for name in ("star", "web", "flat"):
        r = run(spark, sf_dir, name, configs([16], [1, 2], contenders=[{"algorithm": "rps", "split": s} for s in ("random", "random_members", "half")]))
        t = r.groupBy("tree", "split").agg(*[F.round(F.avg(c), 3).alias(c) for c in ("run_time", "messages", "message_bytes", "share_span", "splits")])
        out = t if out is None else out.unionByName(t)
    return out


def worst_case(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Measured costs of cuts that give all but one, in a directory of files only, beside the bounds."""
    r = run(spark, sf_dir, "flat", [{"algorithm": "rps", "split": "all_but_one", "p": p, "seed": s, "per_node": 1, "alpha_hop": 0.0} for p in (4, 8) for s in (1, 2)])
    a, b = F.lit(0.5), F.lit(0.001)
    return r.select("p", "seed", "splits", "transfer_cost", "fruitless_cost", F.round(cost.worst_transfer(F.col("nodes_visited"), a, b), 3).alias("transfer_bound"), F.round(cost.worst_fruitless(F.col("nodes_visited"), F.col("p"), a, b), 3).alias("fruitless_bound"))


def proximity_refinements(spark: SparkSession, sf_dir: str, name: str = "star") -> DataFrame:
    """per_node, refinement: remote and local requests, fruitless ones, load reports, time.

    The leaders' policies; lists that are resumed where they were left; peers
    ranked by their reported load.
    """
    refined = {x: {"leader": x} for x in ("local_first", "remote_first", "gateway")} | {"gateway_resumed": {"leader": "gateway", "restart": False}, "most_loaded": {"leader": "local_first", "peer": "most_loaded"}}
    keys = [(m, what) for what in refined for m in (1, 2, 4, 16)]
    grid = [{"algorithm": "nfs", "p": 16, "per_node": m, "seed": 1} | refined[what] for m, what in keys]
    pick = F.element_at(F.array(*[F.lit(what) for _, what in keys]), F.col("run_id") + 1)
    r = run(spark, sf_dir, name, grid).withColumns({"remote_requests": F.col("requests") - F.col("local_requests"), "refinement": pick})
    return r.groupBy("per_node", "refinement").agg(*[F.round(F.avg(c), 2).alias(c) for c in ("remote_requests", "local_requests", "fruitless", "avoidable_remote", "load_messages", "run_time")])


def processes_or_threads(spark: SparkSession, sf_dir: str, name: str = "star") -> DataFrame:
    grid = [{"algorithm": "nfs", "p": 64, "per_node": 16, "seed": 1}, {"algorithm": "nps", "p": 4, "threads": 16, "seed": 1}]
    r = run(spark, sf_dir, name, grid)
    return r.groupBy("algorithm").agg(*[F.round(F.avg(c), 2).alias(c) for c in ("messages", "message_bytes", "remote_messages", "avoidable_remote", "run_time")])


def links_followed(spark: SparkSession, sf_dir: str) -> DataFrame:
    nodes = with_links(tree(spark, sf_dir, "shelf"), hard_links(spark, sf_dir))
    a = walk(nodes).agg(F.count(F.lit(1)).alias("ignored"))
    b = walk(nodes, links="follow_hard").agg(F.count(F.lit(1)).alias("followed"))
    c = hard_links(spark, sf_dir).agg(F.count(F.lit(1)).alias("links"))
    return a.crossJoin(b).crossJoin(c)


def archive_copy(spark: SparkSession, sf_dir: str) -> DataFrame:
    """tree, how, tasks, messages, and seconds of copying serially, file by file in a pool, and in segments: bounds of any greedy order, and its schedule in order of size."""
    out = None
    for name in ("shelf", "lines"):
        n = tree(spark, sf_dir, name)
        one = baselines.copy_serial(n).select(F.lit("serial").alias("how"), F.col("files").alias("tasks"), F.lit(0).cast("long").alias("messages"), F.col("seconds").alias("least_seconds"), F.col("seconds").alias("most_seconds"), F.col("seconds").alias("scheduled"))
        for how, size in (("files", None), ("segments", 4096)):
            mine = baselines.copy_pool(n, seg_bytes=size).withColumn("how", F.lit(how)).crossJoin(baselines.copy_schedule(n, seg_bytes=size).agg(F.max("seconds").alias("scheduled")))
            one = one.unionByName(mine)
        one = one.select(F.lit(name).alias("tree"), "how", "tasks", "messages", *[F.round(c, 3).alias(c) for c in ("least_seconds", "most_seconds", "scheduled")])
        out = one if out is None else out.unionByName(one)
    return out


def content_search(spark: SparkSession, sf_dir: str) -> DataFrame:
    """item_id, documents and pages that hold the passage."""
    items = load(spark, sf_dir, "benchmark")
    found = callbacks.search_passages(load(spark, sf_dir, "documents", "doc_id", "text"), items).select("item_id", F.lit(1).alias("d"), F.lit(0).alias("p"))
    pages = load(spark, sf_dir, "pages").select(F.col("page_id").alias("doc_id"), F.regexp_replace("html", "<[^>]*>", "").alias("text"))
    found = found.unionByName(callbacks.search_passages(pages, items).select("item_id", F.lit(0).alias("d"), F.lit(1).alias("p")))
    return found.groupBy("item_id").agg(F.sum("d").cast("long").alias("documents"), F.sum("p").cast("long").alias("pages"))


def content_index(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Tokens of at least two documents with how many have them, and how often."""
    return callbacks.index_tokens(load(spark, sf_dir, "documents", "doc_id", "text"))


def deep_chains(spark: SparkSession, sf_dir: str) -> DataFrame:
    n = tree(spark, sf_dir, "threads")
    return stats.depth_profile(walk(n)).groupBy("depth").agg(F.sum("n").alias("n")).join(walk_doubling(n).groupBy(F.col("depth").alias("d")).agg(F.count(F.lit(1)).alias("by_doubling")), F.col("depth") == F.col("d")).select("depth", "n", "by_doubling")


def changing_tree(spark: SparkSession, sf_dir: str) -> DataFrame:
    from grovewalk.streaming import streams

    return streams.run_stream(streams.running_totals(streams.file_events(spark, sf_dir)), "update", ["user_id"])


def _partitioned_orders(spark: SparkSession, sf_dir: str) -> str:
    """Orders written as hive partitions into the shared folder; the folder's path."""
    from grovewalk.operators.scratch import checkpoint_dir

    local = checkpoint_dir(spark).removeprefix("file:")
    if not os.path.isdir(local):
        raise ValueError("directories are listed where executors can open them: set spark.checkpoint.dir to a mounted folder")
    at = f"{tempfile.mkdtemp(prefix='listing-', dir=local)}/t"
    load(spark, sf_dir, "orders", "o_orderkey", "o_orderstatus", "o_orderpriority").repartition("o_orderpriority").write.partitionBy("o_orderstatus", "o_orderpriority").parquet(f"file://{at}")
    return at


def real_listing(spark: SparkSession, sf_dir: str) -> DataFrame:
    """status, priority, files, orders: the partitions as a walk of the real directories finds them, one row a directory, with the rows of their files.

    The walk lists directories where it visits them; the file reader's count of the
    same files must agree, or nothing is returned.
    """
    from grovewalk.sources.filetree import file_stat

    at = _partitioned_orders(spark, sf_dir)
    found = walk(Folder(spark, at), carry=("folder", "kind")).where("kind = 'file' and folder like '%.parquet' and folder not like '%/.%'")
    part = lambda k: F.url_decode(F.regexp_extract("folder", f"{k}=([^/]*)", 1))
    files = found.select(part("o_orderstatus").alias("status"), part("o_orderpriority").alias("priority")).groupBy("status", "priority").agg(F.count(F.lit(1)).alias("files"))
    seen = file_stat(spark, f"file://{at}").where("path like '%.parquet'").agg(F.count(F.lit(1)).alias("n"))
    rows = spark.read.parquet(f"file://{at}").groupBy(F.col("o_orderstatus").alias("s"), F.col("o_orderpriority").alias("p")).agg(F.count(F.lit(1)).alias("orders"))
    agree = files.agg(F.sum("files").alias("walked")).join(seen, F.col("walked") == F.col("n")).select("walked")
    return files.join(rows, (F.col("status") == F.col("s")) & (F.col("priority") == F.col("p"))).join(agree, how="cross").select("status", "priority", (F.col("files") >= 1).alias("has_files"), "orders")


def stolen_listing(spark: SparkSession, sf_dir: str) -> DataFrame:
    """kind, level, n: the same directories explored by steal rounds of 8 workers, each listing what it holds; kind is that of the entry."""
    at = _partitioned_orders(spark, sf_dir)
    keep = lambda rows: rows.select("node_id", "worker", "round", "kind", "folder")
    seen = rounds.steal_rounds(Folder(spark, at), p=8, quantum=4, visitor=keep).visits
    level = F.size(F.split(F.substring(F.col("folder"), len(at) + 1, 10**6), "/")) - 1
    return seen.where("kind = 'dir'").groupBy("kind", level.cast("long").alias("level")).agg(F.count_distinct("node_id").alias("n"))


def cost_curves(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Costs and bounds of directories that hold the orders of a day, each for a day, by the number of workers."""
    days = load(spark, sf_dir, "orders", "o_orderdate").groupBy(F.col("o_orderdate").alias("day")).agg((F.lit(1) + F.count(F.lit(1))).alias("n"))
    g = days.withColumn("p", F.explode(F.array(*[F.lit(1 << k).cast("long") for k in range(1, 11)])))
    return g.select("day", "n", "p", cost.depth("n", "p").alias("depth"), cost.worst_transfer("n", 0.5, 0.001).alias("transfer"), cost.worst_fruitless("n", "p", 0.5, 0.001).alias("fruitless"), cost.dominant_term("n", "p", 0.5, 0.001).alias("term"))


def rounds_against_static(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Largest share over the mean by rounds of stealing and by dealing whole subtrees."""
    n = tree(spark, sf_dir, "catalogue")
    a = measures.work_share(rounds.steal_rounds(n, p=16, quantum=100).visits).select(F.lit("rounds").alias("how"), "n")
    b = baselines.static_partition(stats.id_paths(n), 16).select(F.lit("static").alias("how"), "n")
    return a.unionByName(b).groupBy("how").agg(F.round(F.max("n") * 16 / F.sum("n"), 4).alias("imbalance"))


WORKLOADS = {
    f.__name__: f
    for f in (
        time_against_processes, few_processes, keep_one, component_profile, cost_sensitivity, traffic, byte_matrices, work_distribution, share_histograms, cuts, worst_case, proximity_refinements,
        processes_or_threads, links_followed, archive_copy, content_search, content_index, deep_chains, changing_tree, real_listing, stolen_listing, cost_curves, rounds_against_static,
    )
}
