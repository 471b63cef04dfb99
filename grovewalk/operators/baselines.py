"""What the stealing schedulers are compared with, in closed form where one exists."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from grovewalk.functions.draws import draw


def fan_outs(nodes: DataFrame) -> DataFrame:
    """node_id, parent_id, children of every node."""
    k = nodes.where("parent_id is not null").groupBy(F.col("parent_id").alias("p")).agg(F.count(F.lit(1)).alias("k"))
    return nodes.join(k, F.col("node_id") == F.col("p"), "left").select("node_id", "parent_id", F.coalesce("k", F.lit(0)).alias("children"))


def central_messages(nodes: DataFrame) -> DataFrame:
    """One row: messages and units of the dispatcher, and of its variant whose workers keep one child."""
    f = fan_outs(nodes)
    n, d1, d2 = F.count(F.lit(1)), F.count_if(F.col("children") >= 1), F.count_if(F.col("children") >= 2)
    t = f.agg(n.alias("n"), d1.alias("d1"), d2.alias("d2"), F.sum(F.greatest(F.col("children"), F.lit(1))).alias("result_units"))
    return t.select("n", F.col("n").alias("dispatches"), F.col("n").alias("results"), (2 * F.col("n")).alias("messages"), (F.col("n") + F.col("result_units")).alias("units"), (F.col("n") - F.col("d1")).alias("keep_dispatches"), (2 * (F.col("n") - F.col("d1")) + F.col("d2")).alias("keep_messages"))


def central_peak_list(nodes: DataFrame, walked: DataFrame) -> DataFrame:
    """One row: the longest list of the dispatcher when tasks are taken level by level, by id.

    The running sum is taken in two steps: within chunks of the order, then over
    the chunks' totals, so that no task sorts all nodes.
    """
    f = fan_outs(nodes).select("node_id", "children").join(walked.select(F.col("node_id").alias("w"), "depth"), F.col("node_id") == F.col("w"))
    f = f.select("depth", "node_id", (F.col("children") - 1).cast("long").alias("change"))
    chunk = F.floor(F.col("node_id") / 50_000).cast("long")
    f = f.withColumn("chunk", chunk)
    order = Window.orderBy("depth", "chunk").rowsBetween(Window.unboundedPreceding, -1)
    sums = f.groupBy("depth", "chunk").agg(F.sum("change").alias("z")).withColumn("before", F.coalesce(F.sum("z").over(order), F.lit(0)))
    inside = Window.partitionBy("depth", "chunk").orderBy("node_id").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    run = f.join(sums.select("depth", "chunk", "before"), ["depth", "chunk"]).select((F.lit(1) + F.col("before") + F.sum("change").over(inside)).alias("len"))
    return run.agg(F.max("len").alias("peak"))


def static_partition(walked_ids: DataFrame, p: int = 20, level: int = 1) -> DataFrame:
    """worker, n, share: whole subtrees below the root, dealt by a hash of their id. A control: no balancing."""
    top = F.when(F.size("id_path") > level, F.element_at("id_path", level + 1)).otherwise(F.element_at("id_path", 1))
    dealt = walked_ids.select((draw("static", top) % p).cast("int").alias("worker"))
    total = Window.partitionBy()
    return dealt.groupBy("worker").agg(F.count(F.lit(1)).alias("n")).select("worker", "n", F.round(100 * F.col("n") / F.sum("n").over(total), 6).alias("share"))


def segments(nodes: DataFrame, seg_bytes: int = 4096) -> DataFrame:
    """node_id, seg, offset, bytes: files in pieces of seg_bytes at most; an empty file is one piece."""
    files = nodes.where("kind = 'file'")
    n = F.greatest(F.ceil(F.col("size") / seg_bytes), F.lit(1)).cast("int")
    s = files.select("node_id", "size", F.explode(F.sequence(F.lit(0), n - 1)).alias("seg"))
    return s.select("node_id", "seg", (F.col("seg").cast("long") * seg_bytes).alias("offset"), F.least(F.lit(seg_bytes).cast("long"), F.col("size") - F.col("seg").cast("long") * seg_bytes).alias("bytes"))


def copy_serial(nodes: DataFrame, bandwidth: float = 1e6, latency: float = 1e-3) -> DataFrame:
    """One row: files, bytes and seconds of copying one after the other."""
    return nodes.where("kind = 'file'").agg(F.count(F.lit(1)).alias("files"), F.sum("size").alias("bytes"), F.round(F.count(F.lit(1)) * F.lit(latency) + F.sum("size") / F.lit(bandwidth), 6).alias("seconds"))


def copy_pool(nodes: DataFrame, p: int = 16, seg_bytes: int | None = None, bandwidth: float = 1e6, latency: float = 1e-3) -> DataFrame:
    """One row: tasks, messages (two a task) and bounds of the makespan of a greedy pool of p workers.

    Any greedy order ends between max(longest, total / p) and total / p + longest.
    """
    tasks = segments(nodes, seg_bytes).select("bytes") if seg_bytes else nodes.where("kind = 'file'").select(F.col("size").alias("bytes"))
    cost = F.lit(latency) + F.col("bytes") / F.lit(bandwidth)
    t = tasks.agg(F.count(F.lit(1)).alias("tasks"), F.sum(cost).alias("total"), F.max(cost).alias("longest"))
    return t.select("tasks", (2 * F.col("tasks")).alias("messages"), F.round(F.greatest(F.col("longest"), F.col("total") / p), 6).alias("least_seconds"), F.round(F.col("total") / p + F.col("longest"), 6).alias("most_seconds"))


def copy_schedule(nodes: DataFrame, p: int = 16, seg_bytes: int | None = None, bandwidth: float = 1e6, latency: float = 1e-3) -> DataFrame:
    """worker, tasks, seconds: tasks in order of size, largest first, dealt to the workers to and fro.

    In turns of 2p tasks every worker gets one of each half, so that loads differ
    by a task at most. Places are prefix sums over powers of two of the size, so
    that no task sorts all.
    """
    tasks = segments(nodes, seg_bytes).select("node_id", "seg", "bytes") if seg_bytes else nodes.where("kind = 'file'").select("node_id", F.lit(0).alias("seg"), F.col("size").alias("bytes"))
    tasks = tasks.withColumns({"class": F.length(F.bin("bytes")), "part": (draw("copy", F.col("node_id"), F.col("seg")) % 64).cast("int")})
    sums = tasks.groupBy("class", "part").agg(F.count(F.lit(1)).alias("n"))
    sums = sums.withColumn("before", F.coalesce(F.sum("n").over(Window.orderBy(F.desc("class"), "part").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)))
    inside = F.row_number().over(Window.partitionBy("class", "part").orderBy(F.desc("bytes"), "node_id", "seg")) - 1
    placed = tasks.withColumn("inside", inside).join(F.broadcast(sums.drop("n")), ["class", "part"])
    turn = (F.col("before") + F.col("inside")) % (2 * p)
    cost = F.lit(latency) + F.col("bytes") / F.lit(bandwidth)
    return placed.groupBy(F.when(turn < p, turn).otherwise(2 * p - 1 - turn).cast("int").alias("worker")).agg(F.count(F.lit(1)).alias("tasks"), F.round(F.sum(cost), 6).alias("seconds"))
