"""Sources, sinks, plans, functions and streams."""

import datetime as dt
import os

import pandas as pd
import pytest
from pyspark.sql import functions as F

from grovewalk import schema
from grovewalk.functions import scalars
from grovewalk.operators import callbacks, runs, stats
from grovewalk.operators.walk import walk
from grovewalk.sources import filetree
from grovewalk.sources.trees import TREES, load, tree
from grovewalk.streaming import streams

COUNTS = {"star": 7681, "shelf": 282, "web": 202, "threads": 108, "calendar": 2205, "flat": 201, "catalogue": 332, "vectors": 511, "lines": 2030}


@pytest.mark.parametrize("name", list(TREES))
def test_every_tree_is_one_tree(spark, small, name):
    n = tree(spark, small, name)
    assert n.count() == COUNTS[name] == n.select("node_id").distinct().count()
    assert stats.audit(n).count() == 0 and n.where("parent_id is null").count() == 1
    assert walk(n).count() == COUNTS[name]


def plan(df) -> str:
    return df._jdf.queryExecution().toString()


def test_scans_read_what_is_needed(spark, small):
    p = plan(load(spark, small, "orders", "o_orderkey", "o_custkey").where("o_custkey = 5"))
    assert "ReadSchema: struct<o_orderkey:bigint,o_custkey:bigint>" in p and "EqualTo(o_custkey,5)" in p
    p = plan(stats.find(tree(spark, small, "flat"), name_like="part1%", kind="file").select("node_id"))
    assert "p_brand" not in p.split("Physical Plan")[-1]
    p = plan(load(spark, small, "orders", "o_orderkey", "o_custkey").join(load(spark, small, "customer", "c_custkey").hint("merge"), F.col("o_custkey") == F.col("c_custkey")))
    assert "SortMergeJoin" in p
    p = plan(load(spark, small, "orders", "o_orderkey", "o_custkey").join(load(spark, small, "customer", "c_custkey").hint("shuffle_hash"), F.col("o_custkey") == F.col("c_custkey")))
    assert "ShuffledHashJoin" in p
    assert "TakeOrderedAndProject" in plan(stats.top_files(tree(spark, small, "flat")))


def test_real_directories(spark, tmp_path):
    (tmp_path / "a" / "deep" / "er").mkdir(parents=True)
    (tmp_path / "b").mkdir()
    (tmp_path / "a" / "deep" / "er" / "ü.txt").write_text("12345")
    (tmp_path / "top.txt").write_text("1")
    os.symlink(tmp_path, tmp_path / "b" / "loop")
    n = filetree.disk(spark, str(tmp_path))
    got = {r["name"]: (r["kind"], r["size"]) for r in n.collect()}
    assert got["ü.txt"] == ("file", 5) and got["loop"][0] == "link" and got["er"] == ("dir", 0) and len(got) == 8
    assert walk(n).count() == 7 and walk(n, links="follow_hard").count() == 8
    spark.dataSource.register(filetree.FileTree)
    only = spark.read.format("filetree").option("root", str(tmp_path)).option("kinds", "file").load()
    assert {r["name"] for r in only.collect()} == {"ü.txt", "top.txt"}
    assert filetree.file_stat(spark, str(tmp_path / "a")).count() == 1


@pytest.mark.parametrize("fmt", ["parquet", "csv", "json", "orc", "text"])
def test_exports_come_back(spark, small, tmp_path, fmt):
    n = tree(spark, small, "catalogue").select("node_id", "parent_id", "name", "kind", "size")
    filetree.export(n, str(tmp_path / "x"), fmt)
    back = filetree.read_back(spark, str(tmp_path / "x"), fmt, "node_id long, parent_id long, name string, kind string, size long")
    assert n.exceptAll(back).count() == back.exceptAll(n).count() == 0


def test_sinks(spark, small, tmp_path):
    w = walk(tree(spark, small, "catalogue"))
    filetree.save_visits(w, str(tmp_path / "v"))
    back = spark.read.parquet(str(tmp_path / "v"))
    assert back.count() == w.count() and "PartitionFilters: [isnotnull(depth" in plan(back.where("depth = 2")).replace("\n", "")
    filetree.save_bucketed(tree(spark, small, "catalogue").drop("mtime"), "bucketed_nodes")
    j = spark.table("bucketed_nodes").hint("merge").join(spark.table("bucketed_nodes").select(F.col("parent_id").alias("p")).hint("merge"), F.col("parent_id") == F.col("p"))
    assert "Exchange" not in plan(j).split("Physical Plan")[-1]
    spark.sql("DROP TABLE bucketed_nodes")


def test_functions(spark, tmp_path):
    scalars.register(spark)
    (tmp_path / "d").mkdir()
    (tmp_path / "f").write_text("123")
    assert [tuple(r) for r in spark.sql(f"SELECT * FROM list_children('{tmp_path}')").collect()] == [("d", "dir", 0), ("f", "file", 3)]
    assert spark.sql("SELECT msg_cost(3, 0.5, 0.1)").first()[0] == pytest.approx(0.8)
    assert spark.sql("SELECT hop_distance(0, 5)").first()[0] == 2
    assert spark.sql("SELECT draw('a/b') < 4294967296").first()[0]
    assert [tuple(r) for r in spark.sql("SELECT * FROM segments(10, 4)").collect()] == [(0, 4), (1, 4), (2, 2)]
    p = spark.createDataFrame([("/a/b/c.TXT",), ("x",), (None,)], "p string")
    assert [tuple(r) for r in p.select(scalars.dirname(F.col("p")), scalars.basename(F.col("p")), scalars.extension(F.col("p"))).collect()] == [("/a/b", "c.TXT", "txt"), ("", "x", ""), (None, None, None)]


def test_recommended_schedulers():
    assert runs.recommend(16, 100, 9) == "nps" and runs.recommend(1, 100, 9) == "nfs" and runs.recommend(1, 3, 1) == "rps"


def test_run_logs_append(spark, small, tmp_path):
    r = runs.simulate_grid(spark, runs.pack_tree(tree(spark, small, "flat")), runs.grid(algorithm=["rps", "cdp"], p=3))
    filetree.save_run(r, str(tmp_path / "runs"))
    filetree.save_run(r, str(tmp_path / "runs"))
    assert spark.read.parquet(str(tmp_path / "runs")).count() == 4


def test_visitors(spark, small):
    w = walk(tree(spark, small, "flat"))

    def double(batches):
        for b in batches:
            yield pd.DataFrame({"node_id": b["node_id"], "twice": b["size"] * 2})

    a = callbacks.visit_partitions(w, double, "node_id long, twice long").agg(F.sum("twice")).first()[0]
    assert a == callbacks.visit_with(w, "twice", F.col("size") * 2).agg(F.sum("twice")).first()[0]


def events(folder, name, rows):
    t = pd.DataFrame(rows, columns=["event_id", "ts", "user_id", "event_type", "value", "props"]).astype({"ts": "datetime64[us]"})
    t.to_parquet(f"{folder}/{name}")


def at(hour, minute=0):
    return dt.datetime(2024, 1, 1 + hour // 24, hour % 24, minute)


def test_late_rows_are_dropped_and_restarts_repeat_nothing(spark, tmp_path):
    src, out, state = tmp_path / "in", tmp_path / "out", tmp_path / "state"
    src.mkdir()

    def go():
        df = streams.stream_tumbling(spark.readStream.schema(schema.EVENT).parquet(str(src)), "1 hour", "1 hour")
        df.writeStream.outputMode("append").format("parquet").option("checkpointLocation", str(state)).option("path", str(out)).trigger(availableNow=True).start().awaitTermination()

    events(src, "1.parquet", [(1, at(0), 1, "view", 1.0, ""), (2, at(0, 5), 1, "view", 1.0, ""), (3, at(9), 1, "view", 1.0, "")])
    go()
    events(src, "2.parquet", [(4, at(0, 7), 1, "view", 1.0, ""), (5, at(20), 1, "view", 1.0, "")])  # the first is late
    go()
    go()
    got = sorted((r["start"].hour, r["n"]) for r in spark.read.parquet(str(out)).collect())
    assert got == [(0, 2), (9, 1)]


def test_running_totals_over_batches(spark, tmp_path):
    events(tmp_path, "a.parquet", [(1, at(0), 1, "view", 1.5, ""), (2, at(1), 2, "view", 2.0, "")])
    events(tmp_path, "b.parquet", [(3, at(2), 1, "view", 0.25, "")])
    df = streams.file_events(spark, str(tmp_path), "*.parquet", per_batch=1)
    got = {r["user_id"]: (r["events"], r["hundredths"]) for r in streams.run_stream(streams.running_totals(df), "update", ["user_id"]).collect()}
    assert got == {1: (2, 175), 2: (1, 200)}


def test_snapshots(spark, tmp_path):
    save = streams.snapshot_upsert(str(tmp_path), ["k"])
    save(spark.createDataFrame([(1, "a"), (2, "b")], "k int, v string"), 0)
    second = spark.createDataFrame([(2, "c"), (3, "d")], "k int, v string")
    save(second, 1)
    save(second, 1)  # done again after a failure
    assert sorted(map(tuple, spark.read.parquet(str(tmp_path / "s00000001")).collect())) == [(1, "a"), (2, "c"), (3, "d")]
