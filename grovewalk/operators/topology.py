"""Workers, machines and the order in which peers are asked."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from grovewalk.protocol.sim import TORUS


def workers(spark: SparkSession, p: int = 40, per_node: int = 2) -> DataFrame:
    """rank, machine, net_no (equal on a machine), x, y, z (place of the machine in the torus)."""
    return _placed(spark.range(p), per_node)


def workers_of(work: DataFrame, key: str, p: int = 40, per_node: int = 2) -> DataFrame:
    """The workers, of p, that hold anything of a table whose rows are dealt by a key; columns of workers()."""
    return _placed(work.select(F.pmod(F.col(key), F.lit(p)).alias("id")).distinct(), per_node)


def _placed(ids: DataFrame, per_node: int) -> DataFrame:
    m = F.floor(F.col("id") / per_node).cast("int")
    return ids.select(F.col("id").cast("int").alias("rank"), F.concat(F.lit("m"), m).alias("machine"), (F.lit(167772160) + m * 7 % 1009).cast("long").alias("net_no"), (m % TORUS[0]).alias("x"), (F.floor(m / TORUS[0]) % TORUS[1]).cast("int").alias("y"), (F.floor(m / (TORUS[0] * TORUS[1])) % TORUS[2]).cast("int").alias("z"))


def proximity_groups(ranks: DataFrame) -> DataFrame:
    """Equal network numbers form a group, numbered in their order; local ranks follow the ranks. Windows over p rows."""
    return ranks.withColumn("group_no", F.dense_rank().over(Window.orderBy("net_no")) - 1).withColumn("local_rank", F.row_number().over(Window.partitionBy("net_no").orderBy("rank")) - 1).withColumn("is_leader", F.col("local_rank") == 0)


def hops(suffix_a: str = "", suffix_b: str = "_b") -> Column:
    """Hops between two places of the torus."""
    out = F.lit(0)
    for axis, d in zip("xyz", TORUS):
        gap = F.abs(F.col(axis + suffix_a) - F.col(axis + suffix_b))
        out = out + F.least(gap, F.lit(d) - gap)
    return out.cast("int")


def pairs(groups: DataFrame) -> DataFrame:
    """Every ordered pair of different ranks: p * p rows by design, p being the number of workers."""
    b = groups.select([F.col(c).alias(f"{c}_b") for c in groups.columns])
    return groups.crossJoin(F.broadcast(b)).where(F.col("rank") != F.col("rank_b"))


def request_lists(groups: DataFrame, policy: str = "local_first") -> DataFrame:
    """rank, peers: whom a rank asks, in order. policy: local_first, remote_first (leaders), gateway (others local only), ring (by hops)."""
    same, leads = F.col("group_no") == F.col("group_no_b"), F.col("is_leader")
    p = pairs(groups)
    if policy == "ring":
        order = F.struct(hops().alias("a"), (~same).alias("b"), F.col("rank_b").alias("peer"))
    else:
        near = F.when(same, 0).otherwise(1)
        turned = F.when(leads, 1 - near).otherwise(near) if policy in ("remote_first", "gateway") else near
        order = F.struct(turned.alias("a"), F.lit(0).alias("b"), F.col("rank_b").alias("peer"))
        if policy == "gateway":
            p = p.where(leads | same)
    return p.groupBy("rank").agg(F.transform(F.array_sort(F.collect_list(order)), lambda s: s["peer"]).alias("peers"))


def link_cost(alpha_local: float = 0.05, alpha_remote: float = 0.5, alpha_hop: float = 0.05, beta: float = 0.001, units: int = 1) -> Column:
    """Price of a message between the two ranks of a pair."""
    same = F.col("group_no") == F.col("group_no_b")
    return F.when(same, F.lit(alpha_local)).otherwise(F.lit(alpha_remote) + F.lit(alpha_hop) * hops()) + F.lit(units * beta)
