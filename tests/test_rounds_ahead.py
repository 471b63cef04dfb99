"""Rounds of items without children are planned together; the results are those of single rounds."""

import pytest
from pyspark.sql import functions as F

from grovewalk.operators import rounds


def leaves(spark, n: int):
    """A root with two directories that hold all files."""
    parent = F.when(F.col("id") == 0, None).when(F.col("id") < 3, 0).otherwise(1 + F.col("id") % 2)
    return spark.range(n).select(F.col("id").alias("node_id"), parent.cast("long").alias("parent_id"), F.lit("f").alias("name"), F.when(F.col("id") < 3, "dir").otherwise("file").alias("kind"), (F.col("id") % 7).alias("size"))


def test_rounds_of_leaves_take_few_jobs(spark):
    r = rounds.steal_rounds(leaves(spark, 3000), p=3, quantum=5)
    assert r.rounds >= 3000 / 15
    assert r.visits._jdf.queryExecution().logical().toString().count("Relation") <= 12
    assert r.visits.count() == r.visits.select("node_id").distinct().count() == 3000
    most = r.visits.groupBy("worker", "round").count().agg(F.max("count").alias("m"), F.max("worker").alias("w")).first()
    assert most["m"] == 5 and most["w"] == 2


@pytest.mark.parametrize("split, peer", [("random", "random"), ("half", "gateway")])
def test_rounds_together_are_single_rounds(spark, monkeypatch, split, peer):
    both = []
    for many in (rounds.AHEAD, 1):
        monkeypatch.setattr(rounds, "AHEAD", many)
        r = rounds.steal_rounds(leaves(spark, 120), p=4, quantum=5, split=split, peer=peer)
        both.append((r.rounds, sorted(map(tuple, r.visits.collect())), sorted(map(tuple, r.moves.collect()))))
    assert both[0] == both[1] and both[0][2]
