"""Queue cuts: what a victim gives to a thief, as expressions over queue rows.

A queue is a table worker, qpos, node_id. A cut keeps the head and gives the tail,
at least one item on either side; a queue of one is not cut.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from grovewalk.functions.draws import draw

POLICIES = ("random", "half", "all_but_one", "one", "random_members")


def sizes(queue: DataFrame) -> DataFrame:
    return queue.groupBy("worker").agg(F.count(F.lit(1)).alias("len"))


def position(queue: DataFrame) -> DataFrame:
    """queue with pos (1 is the head) and len."""
    w = Window.partitionBy("worker")
    return queue.withColumn("pos", F.row_number().over(w.orderBy("qpos", "node_id"))).withColumn("len", F.count(F.lit(1)).over(w))


def given_size(policy: str, length: Column, seed: Column | int, victim: Column) -> Column:
    """How many of `length` items are given."""
    if policy == "half":
        k = F.floor(length / 2)
    elif policy == "all_but_one":
        k = length - 1
    elif policy == "one":
        k = F.lit(1)
    elif policy == "random":
        k = F.lit(1) + draw(seed, victim, "cut") % F.greatest(length - 1, F.lit(1))
    else:
        raise ValueError(f"no size policy {policy!r}")
    return F.when(length < 2, 0).otherwise(k).cast("long")


def split_once(queue: DataFrame, policy: str, seed: int = 1) -> DataFrame:
    """worker, node_id, given (boolean) for one request to each worker."""
    at = position(queue)
    if policy != "random_members":
        k = given_size(policy, F.col("len"), seed, F.col("worker"))
        return at.select("worker", "node_id", (F.col("pos") > F.col("len") - k).alias("given"))
    coin = draw(seed, "member", F.col("node_id")) % 2 == 1
    w = Window.partitionBy("worker")
    at = at.withColumn("coin", coin.cast("int")).withColumn("heads", F.sum(coin.cast("int")).over(w))
    forced = F.when(F.col("heads") == 0, (F.col("pos") == F.col("len")).cast("int")).when(F.col("heads") == F.col("len"), (F.col("pos") > 1).cast("int")).otherwise(F.col("coin"))
    return at.select("worker", "node_id", ((F.col("len") > 1) & (forced == 1)).alias("given"))


def idle(ranks: DataFrame, queue: DataFrame) -> DataFrame:
    return ranks.select("rank").join(queue.select("worker"), F.col("rank") == F.col("worker"), "left_anti")


def busy(ranks: DataFrame, queue: DataFrame) -> DataFrame:
    """Workers that can be asked with success: two items or more."""
    return ranks.select("rank").join(sizes(queue).where("len >= 2"), F.col("rank") == F.col("worker"), "left_semi")


def random_targets(thieves: DataFrame, p: int, seed: Column | int = 1, rnd: Column | int = 0) -> DataFrame:
    """rank, victim: a peer other than itself for each rank."""
    d = (draw(seed, rnd, F.col("rank"), "peer") % (p - 1)).cast("int")
    return thieves.select("rank", (d + F.when(d >= F.col("rank"), 1).otherwise(0)).alias("victim"))
