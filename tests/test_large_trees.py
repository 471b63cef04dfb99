"""Trees of any size in the message model: packing by tasks, and stretches instead of single items."""

import numpy as np
import pytest
from pyspark.sql import functions as F

from grovewalk.operators import runs
from grovewalk.protocol.sim import ARRAYS, RunQueue, simulate
from grovewalk.sources.trees import tree
from tests.test_protocol import OPTIONS, flat_tree, random_tree


def test_a_tree_above_the_former_limit_is_replayed(spark):
    n = 2_000_001
    nodes = spark.range(n).select(F.col("id").alias("node_id"), F.when(F.col("id") > 0, F.lit(0).cast("long")).alias("parent_id"), F.lit("f").alias("name"), F.when(F.col("id") == 0, "dir").otherwise("file").alias("kind"), F.lit(3).cast("long").alias("size"))
    packed = runs.pack_tree(nodes)
    assert packed.folder and len(packed) == n and packed.path_sums[-1] == 2 + 4 * (n - 1)
    r = runs.simulate_grid(spark, packed, runs.grid(algorithm=["rps", "nps"], p=4, threads=2)).collect()
    assert all(x["nodes_visited"] == n and x["bytes_visited"] == 3 * n and x["stopped"] for x in r)


@pytest.mark.parametrize("name", ["star", "web", "threads"])
def test_tasks_pack_as_the_driver_does(spark, small, monkeypatch, name):
    nodes = tree(spark, small, name)
    here = runs.pack_tree(nodes)
    monkeypatch.setattr(runs, "PACKED_HERE", 0)
    files = runs.pack_tree(nodes)
    assert not here.folder and files.folder
    assert all((getattr(here, c) == getattr(files, c)).all() for c in ARRAYS)


def test_the_driver_packs_missing_sizes_as_tasks_do(spark):
    nodes = spark.createDataFrame([(0, None, "dir", None, None), (5, 0, "file", "n", 3)], "node_id long, parent_id long, kind string, name string, size long")
    packed = runs.pack_tree(nodes)
    assert not packed.folder and packed.size.tolist() == [0, 3] and packed.path_sums.tolist() == [0, 1, 4]


def test_tasks_leave_out_what_the_root_does_not_reach(spark, monkeypatch):
    rows = [(0, None, "dir"), (5, 0, "dir"), (3, 5, "file"), (9, 7, "file"), (10, 11, "dir"), (11, 10, "dir")]
    nodes = spark.createDataFrame([(*r, "n", 1) for r in rows], "node_id long, parent_id long, kind string, name string, size long")
    monkeypatch.setattr(runs, "PACKED_HERE", 0)
    assert runs.pack_tree(nodes).node_id.tolist() == [0, 5, 3]
    with pytest.raises(ValueError, match="one root"):
        runs.pack_tree(nodes.where("node_id > 0"))


def same(a: dict, b: dict) -> None:
    """Sums in another order may differ in the last places, nothing else."""
    for k, x in a.items():
        assert b[k] == (pytest.approx(x, rel=1e-9, abs=1e-5) if isinstance(x, float) else x), k


@pytest.mark.parametrize("options", [*OPTIONS, {"algorithm": "nfs", "discipline": "lifo"}, {"algorithm": "rps", "discipline": "lifo", "split": "half"}], ids=lambda o: "-".join(map(str, o.values())))
def test_stretches_are_what_single_items_are(options):
    for t in (random_tree(2500, 3), flat_tree(700)):
        for p in (2, 5):
            o = options | {"p": p, "per_node": 3, "seed": 7}
            one, all_at_once = simulate(t, o, trace=True), simulate(t, o)
            same(one.result(), all_at_once.result())
            assert (one.matrix == all_at_once.matrix).all() and np.allclose(one.shares(), all_at_once.shares())


def test_stretches_take_few_events():
    assert simulate(flat_tree(100_000), {"algorithm": "rps", "p": 4, "seed": 1}).sequence < 20_000


@pytest.mark.parametrize("options", [{"algorithm": "nfs", "leader": "local_first", "per_node": 4}, {"algorithm": "nfs", "discipline": "lifo", "per_node": 2}, {"algorithm": "nps", "threads": 2}], ids=str)
def test_reports_of_loads_take_few_events(options):
    """What peers are told of a queue within a stretch is what they are told item by item, when they ask."""
    o = options | {"peer": "most_loaded", "p": 6, "seed": 3}
    for t in (random_tree(4000, 5), flat_tree(30_000)):
        one, all_at_once = simulate(t, o, trace=True), simulate(t, o)
        same(one.result(), all_at_once.result())
        assert (one.matrix == all_at_once.matrix).all() and one.loads == all_at_once.loads and one.kinds == all_at_once.kinds
    assert all_at_once.kinds["load"][0] and all_at_once.sequence < one.sequence / 5


@pytest.mark.parametrize("options", [{"threads": 2}, {"threads": 3, "split": "half"}, {"threads": 4, "leader_works": False}, {"threads": 2, "split": "random_members", "peer": "most_loaded"}], ids=str)
def test_pools_that_take_newest_items_take_few_events(options):
    """Sweeps over a pool's newest items are planned together, and cut where a message comes."""
    o = options | {"algorithm": "nps", "discipline": "lifo", "seed": 5}
    for t in (random_tree(3000, 6), random_tree(300, 7), flat_tree(40_000)):
        for p in (1, 4):
            one, all_at_once = simulate(t, o | {"p": p}, trace=True), simulate(t, o | {"p": p})
            same(one.result(), all_at_once.result())
            assert (one.matrix == all_at_once.matrix).all() and np.allclose(one.shares(), all_at_once.shares()) and one.kinds == all_at_once.kinds
    assert all_at_once.sequence < one.sequence / 5


@pytest.mark.parametrize("algorithm", ["cdp", "cdk"])
@pytest.mark.parametrize("p", [2, 7, 40])
def test_the_dispatcher_deals_files_in_bulk(monkeypatch, algorithm, p):
    """Once only files are left, they are taken from the queue together; whoever reports gets the next one, as before."""
    taken, popleft = [0], RunQueue.popleft
    monkeypatch.setattr(RunQueue, "popleft", lambda self: (taken.__setitem__(0, taken[0] + 1), popleft(self))[1])
    for t in (random_tree(3000, p), flat_tree(6000)):
        one = simulate(t, {"algorithm": algorithm, "p": p, "per_node": 3, "seed": 2}, trace=True)
        taken[0] = 0
        bulk = simulate(t, {"algorithm": algorithm, "p": p, "per_node": 3, "seed": 2})
        same(one.result(), bulk.result())
        assert (one.matrix == bulk.matrix).all() and one.kinds == bulk.kinds
        assert [(w.visits, w.bytes) for w in one.workers] == [(w.visits, w.bytes) for w in bulk.workers]
        assert np.allclose([w.idle for w in one.workers], [w.idle for w in bulk.workers])
    assert taken[0] < 100


def test_time_against_processes_makes_each_run_once(spark, small):
    from grovewalk.plans import workloads

    r = workloads.time_against_processes(spark, small, p=(2, 4))
    assert "FlatMapGroupsInPandas" not in r._jdf.queryExecution().toString() and r.count() == 22
