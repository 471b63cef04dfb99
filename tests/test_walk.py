"""Walks, cuts and rounds against brute force on small trees with odd rows."""

import hashlib
import random

import pytest
from pyspark.sql import functions as F

from grovewalk.operators import baselines, callbacks, measures, ring, rounds, runs, split, stats, topology
from grovewalk.operators.children import Folder
from grovewalk.operators.walk import preorder_rank, walk, walk_doubling, walk_sql
from grovewalk.protocol.sim import simulate

HAND = [(0, None, "root", "dir", 0), (1, 0, "a", "dir", 0), (2, 0, "b", "dir", 0), (3, 0, "ç", "dir", 0), (11, 1, "1", "file", 5), (12, 1, None, "file", 6), (21, 2, "3", "file", 7)]
ODD = [*HAND, (90, 77, "orphan", "file", 1), (91, 92, "loop", "dir", 0), (92, 91, "loop", "dir", 0), (31, 3, "to b", "link", 0), (32, 31, "below a link", "file", 1)]


def nodes(spark, rows):
    return spark.createDataFrame([("t", *r, None) for r in rows], "tree string, node_id long, parent_id long, name string, kind string, size long, mtime timestamp")


def ids(df):
    return sorted((r["node_id"], r["depth"]) for r in df.collect())


WANT = [(0, 0), (1, 1), (2, 1), (3, 1), (11, 2), (12, 2), (21, 2)]


def test_walks_agree(spark):
    n = nodes(spark, ODD)
    assert ids(walk(n)) == ids(walk_sql(n)) == WANT
    assert ids(walk_doubling(nodes(spark, HAND))) == WANT
    assert ids(walk(n, links="follow_hard")) == sorted([*WANT, (31, 2), (32, 3)])


def test_walk_limits_roots_and_empty_tables(spark):
    n = nodes(spark, HAND)
    assert ids(walk(n, max_depth=1)) == WANT[:4]
    assert ids(walk(n, prune=F.col("node_id") == 1)) == [x for x in WANT if x[0] not in (11, 12)]
    assert ids(walk(n, roots=spark.createDataFrame([(1,), (2,)], "node_id long"))) == [(1, 0), (2, 0), (11, 1), (12, 1), (21, 1)]
    assert ids(walk(nodes(spark, []))) == [] and preorder_rank(nodes(spark, [])).count() == 0
    assert [r["path"] for r in walk(n, paths=True).where("node_id = 21").collect()] == [["root", "b", "3"]]


def test_preorder(spark):
    order = [r["node_id"] for r in preorder_rank(nodes(spark, HAND)).orderBy("visit_no").collect()]
    assert order == [0, 1, 11, 12, 2, 21, 3]


@pytest.mark.parametrize("options", [{}, {"split": "half"}, {"split": "all_but_one"}, {"peer": "near_first"}, {"peer": "gateway"}, {"peer": "pooled", "per_node": 1}, {"quantum": 1}])
def test_rounds_visit_once(spark, options):
    up = [None, 0, 0, 0, 1, 1, 1, 2, 2, 3, 4, 4, 5, 6, 7, 7, 7, 9, 9, 10]
    n = nodes(spark, [(i, u, str(i), "dir", i) for i, u in enumerate(up)])
    r = rounds.steal_rounds(n, p=3, **options)
    assert sorted(x["node_id"] for x in r.visits.collect()) == list(range(20))
    for x in r.moves.collect():
        assert x["src"] != x["dst"] and x["items"] >= 1


def test_rounds_do_not_depend_on_partitions(spark):
    n = nodes(spark, [(i, None if i == 0 else (i - 1) // 3, str(i), "dir", 1) for i in range(60)])
    a, b = (sorted(map(tuple, rounds.steal_rounds(n.repartition(k), p=4, quantum=3).visits.collect())) for k in (1, 5))
    assert a == b


def test_plan_moves_serves_thieves_in_order_and_keeps_one():
    sizes = {0: 10}
    moves = rounds.plan_moves(sizes, 4, "half", "near_first", 1, 1, {}, per_node=4)
    assert moves == [(0, 6, 10, 1), (0, 4, 5, 2), (0, 3, 3, 3)]
    assert rounds.plan_moves({0: 1}, 3, "random", "random", 1, 1, {}) == []


def test_splits(spark):
    q = spark.createDataFrame([(w, i, 100 * w + i) for w, n in ((0, 1), (1, 2), (2, 9)) for i in range(n)], "worker int, qpos long, node_id long")
    for policy in split.POLICIES:
        got = {r["worker"]: (r["k"], r["n"]) for r in split.split_once(q, policy).groupBy("worker").agg(F.count_if("given").alias("k"), F.count(F.lit(1)).alias("n")).collect()}
        assert got[0] == (0, 1) and got[1] == (1, 2) and 1 <= got[2][0] <= 8
    assert {r["worker"]: r["k"] for r in split.split_once(q, "half").groupBy("worker").agg(F.count_if("given").alias("k")).collect()}[2] == 4


def test_groups_and_lists(spark):
    g = topology.proximity_groups(topology.workers(spark, 12, 4))
    assert sorted({r["group_no"] for r in g.collect()}) == [0, 1, 2]
    for policy in ("local_first", "remote_first", "ring"):
        for r in topology.request_lists(g, policy).collect():
            assert sorted([*r["peers"], r["rank"]]) == list(range(12))
            assert policy == "ring" or r["peers"] == runs.request_list(r["rank"], 12, 4, policy)


def test_ring_log(spark):
    assert tuple(ring.ring_replay(ring.log(spark), 4).first()) == (2, 1, 9)


def test_model_matches_the_walk_and_the_closed_form(spark):
    n = nodes(spark, ODD)
    t = runs.pack_tree(n)
    rows = runs.simulate_grid(spark, t, runs.grid(algorithm=["rps", "nfs", "nps", "cdp", "cdk"], p=3, threads=2)).collect()
    assert {r["nodes_visited"] for r in rows} == {7}
    got = {r["algorithm"]: r["messages"] for r in rows}
    want = baselines.central_messages(nodes(spark, HAND)).first()
    assert got["cdp"] == want["messages"] == 14 and got["cdk"] == want["keep_messages"]
    with pytest.raises(ValueError):
        runs.pack_tree(n, limit=3)
    assert runs.simulate_grid(spark, t, runs.grid(algorithm="rps", p=2), "messages").count() > 0
    assert runs.simulate_grid(spark, t, runs.grid(algorithm="rps", p=2), "visits").count() == 7


def test_peak_list_against_a_queue(spark):
    n = nodes(spark, HAND)
    length, peak, queue = 1, 1, [0]
    while queue:
        x = queue.pop(0)
        queue += sorted(r[0] for r in HAND if r[1] == x)
        peak = max(peak, len(queue))
    assert baselines.central_peak_list(n, walk(n)).first()["peak"] == peak and length == 1


def test_as_of_takes_the_last_event_at_or_before(spark):
    left = spark.createDataFrame([(1, 5), (1, 1), (2, 9)], "k int, at int")
    events = spark.createDataFrame([(1, 2, "a"), (1, 5, "b"), (2, 10, "c")], "k int, ts int, v string")
    assert sorted(map(tuple, callbacks.as_of(left, events, "k", "at", "ts").select("k", "at", "v").collect())) == [(1, 1, None), (1, 5, "b"), (2, 9, None)]


def test_search_passages_in_blocks(spark):
    d = spark.createDataFrame([(1, "one two three"), (2, None), (3, ""), (4, "two one two")], "doc_id long, text string")
    p = spark.createDataFrame([(7, "one two"), (8, ""), (9, None), (10, "two")], "item_id long, text string")
    want = [(1, 7), (1, 10), (4, 7), (4, 10)]
    assert sorted(map(tuple, callbacks.search_passages(d, p).collect())) == want
    assert sorted(map(tuple, callbacks.search_passages(d, p, block_bytes=1).collect())) == want


def test_measures(spark):
    v = spark.createDataFrame([(i, i % 3 if i < 9 else 0) for i in range(12)], "node_id long, worker int")
    s = measures.work_share(v)
    assert {r["worker"]: r["share"] for r in s.collect()} == {0: 50.0, 1: 25.0, 2: 25.0}
    assert measures.share_span(s).first()["span"] == 25.0
    m = spark.createDataFrame([(0, 1, 5), (0, 1, 7), (2, 0, 1)], "src int, dst int, bytes long")
    dense = measures.byte_matrix(m, 3)
    assert dense.count() == 9 and dense.agg(F.sum("bytes")).first()[0] == 13


def test_subtree_totals(spark):
    t = {r["node_id"]: (r["n_nodes"], r["bytes"]) for r in stats.subtree_totals(stats.id_paths(nodes(spark, HAND))).collect()}
    assert t[0] == (7, 18) and t[1] == (3, 11) and t[3] == (1, 0)


def folders(at, deep=0):
    """One top directory that holds everything: 40 directories of a few files, one empty, a chain, a link."""
    top = at / "top"
    want = {str(at): "dir", str(top): "dir"}
    for k in range(40):
        d = top / f"d{k}"
        d.mkdir(parents=True)
        want[str(d)] = "dir"
        for j in range(k % 7):
            (d / f"f{j} ü").write_text("x" * (k + j))
            want[str(d / f"f{j} ü")] = "file"
    chain = top
    for k in range(deep):
        chain = chain / f"c{k}"
        chain.mkdir()
        want[str(chain)] = "dir"
    (top / "to_d3").symlink_to(top / "d3")
    return want


def test_a_folder_is_walked_where_it_is_visited(spark, tmp_path):
    want = folders(tmp_path, deep=6)
    rows = walk(Folder(spark, str(tmp_path)), carry=("folder", "kind", "size"), paths=True).collect()
    assert {r["folder"]: r["kind"] for r in rows} == want and len(rows) == len(want)
    assert all(r["depth"] == len(r["path"]) - 1 and r["path"][1:] == r["folder"].removeprefix(str(tmp_path)).split("/")[1:] for r in rows)
    linked = walk(Folder(spark, str(tmp_path)), carry=("kind",), links="follow_hard")
    assert linked.where("kind = 'link'").count() == 1 and linked.count() == len(want) + 1  # an entry, not followed
    few = walk(Folder(spark, str(tmp_path)), prune=F.col("name") == "top", carry=("name",))
    assert sorted(r["name"] for r in few.collect()) == sorted([tmp_path.name, "top"])
    two = walk(Folder(spark, str(tmp_path)), roots=spark.createDataFrame([(str(tmp_path / "top" / k),) for k in ("d5", "d6")], "folder string"))
    assert two.count() == 2 + 5 + 6
    assert walk(Folder(spark, str(tmp_path / "nothing"))).count() == 0


def test_a_single_top_directory_is_shared_by_all_workers(spark, tmp_path):
    want = folders(tmp_path, deep=4)

    def visit(rows):
        import hashlib

        def read(batches):
            import pyarrow as pa

            for b in batches:
                paths, kinds = b.column("folder").to_pylist(), b.column("kind").to_pylist()
                yield pa.RecordBatch.from_arrays([*(b.column(c) for c in ("node_id", "worker", "round", "folder")), pa.array([hashlib.md5(open(p, "rb").read()).hexdigest() if k == "file" else None for p, k in zip(paths, kinds)], pa.string())], names=["node_id", "worker", "round", "folder", "md5"])

        return rows.mapInArrow(read, "node_id long, worker int, round int, folder string, md5 string")

    r = rounds.steal_rounds(Folder(spark, str(tmp_path)), p=4, quantum=8, visitor=visit)
    got = r.visits.collect()
    assert sorted(x["folder"] for x in got) == sorted(want)
    assert {x["folder"]: x["md5"] for x in got if x["md5"]} == {p: hashlib.md5(open(p, "rb").read()).hexdigest() for p, k in want.items() if k == "file"}
    shares = [sum(x["worker"] == w for x in got) for w in range(4)]
    assert min(shares) > len(want) / 10, shares


def test_visitors_see_every_node_once(spark):
    n = nodes(spark, HAND)
    seen = walk(n, visitor=lambda rows: rows.withColumn("twice", F.col("node_id") * 2))
    assert sorted((r["node_id"], r["twice"]) for r in seen.collect()) == sorted((r[0], 2 * r[0]) for r in HAND)
    calls = []
    simulate(runs.pack_tree(n), {"algorithm": "rps", "p": 3}, visitor=lambda node, worker: calls.append(node))
    assert sorted(calls) == sorted(r[0] for r in HAND)


@pytest.mark.parametrize("split", ["random", "half", "all_but_one", "one", "random_members"])
@pytest.mark.parametrize("bucket", [1, 5, 32_768])
def test_cuts_by_sums_are_cuts_of_queues(monkeypatch, split, bucket):
    """pieces() against queues of single items, for any size of bucket."""
    rng = random.Random(bucket)
    for trial in range(40):
        p, many = rng.randrange(2, 7), rng.randrange(1, 9)
        queues = {w: [(q, b, i) for i, (q, b) in enumerate(sorted((rng.randrange(3), rng.randrange(4)) for _ in range(rng.choice([0, 1, 2, 9, 30]))))] for w in range(p)}
        sizes = {w: len(q) for w, q in queues.items() if q}
        moves = rounds.plan_moves(sizes, p, split, "random", trial, 1, {})
        new = {w: list(q) for w, q in queues.items()}
        for victim, a, b, thief in moves:
            new[thief] = queues[victim][a - 1 : b]
            new[victim] = new[victim][: a - 1]
        want = {(w, x): (owner, k < many) for owner, q in new.items() for k, x in enumerate(q) for w in [next(m[0] for m in moves if m[3] == owner) if any(m[3] == owner for m in moves) else owner]}
        counted = {w: [(*k, sum(x[:2] == k for x in q)) for k in sorted({x[:2] for x in q})] for w, q in queues.items() if q}
        got = {}
        for w, qpos, b, lo, hi, owner, explored, parted in rounds.pieces(counted, moves, many):
            mine = [x for x in queues[w] if x[:2] == (qpos, b)]
            assert parted == ((lo, hi) != (1, len(mine)))
            got |= {(w, x): (owner, explored) for x in mine[lo - 1 : hi]}
        assert got == want


@pytest.mark.parametrize("options", [{"split": "random_members"}, {"split": "random_members", "quantum": 2}, {"bucket": 2, "quantum": 3}, {"bucket": 2, "split": "half", "peer": "ring"}])
def test_rounds_with_coins_and_small_buckets(spark, monkeypatch, options):
    options = dict(options)
    monkeypatch.setattr(rounds, "BUCKET", options.pop("bucket", 32_768))
    n = nodes(spark, [(i, None if i == 0 else (i - 1) // 6, str(i), "dir", i) for i in range(200)])
    r = rounds.steal_rounds(n, p=3, **options)
    got = r.visits.collect()
    assert sorted(x["node_id"] for x in got) == list(range(200)) and len({x["worker"] for x in got}) == 3
    assert sum(x["items"] for x in r.moves.collect()) >= 1


def test_unknown_options_are_errors(spark):
    n = nodes(spark, HAND)
    for bad in ({"split": "no_such"}, {"peer": "no_such"}):
        with pytest.raises(ValueError):
            rounds.steal_rounds(n, p=2, **bad)
        with pytest.raises(ValueError):
            rounds.plan_moves({0: 5}, 2, bad.get("split", "half"), bad.get("peer", "random"), 1, 1, {})
    t = runs.pack_tree(n)
    for bad in ({"split": "x"}, {"peer": "x"}, {"leader": "x"}, {"termination": "x"}, {"comm": "x"}, {"discipline": "x"}, {"algorithm": "x"}, {"sped": 1}):
        with pytest.raises(ValueError):
            simulate(t, {"p": 2} | bad)
    with pytest.raises(ValueError):
        runs.request_list(0, 4, 2, "x")


def test_doubling_ends_at_loops(spark):
    n = nodes(spark, [*HAND, (50, 51, "x", "dir", 0), (51, 50, "y", "dir", 0), (52, 51, "z", "dir", 0)])
    assert sorted(map(tuple, walk_doubling(n).collect())) == WANT


def test_the_ring_is_replayed_run_by_run(spark):
    """Logs of many runs at once; the model's own logs end where the model stops."""
    one = ring.log(spark)
    two = one.select(F.lit(1).alias("run_id"), "*").unionByName(one.where("what = 'token'").select(F.lit(2).alias("run_id"), "*"))
    assert sorted(map(tuple, ring.ring_replay(two.repartition(3), 4).collect())) == [(1, 2, 1, 9), (2, 2, 0, 5)]
    assert ring.ring_replay(one.where("false"), 4).count() == 0


def test_copies_are_scheduled_within_their_bounds(spark):
    rng = random.Random(4)
    n = nodes(spark, [(0, None, "r", "dir", 0), *((k, 0, str(k), "file", rng.randrange(20_000)) for k in range(1, 400))])
    for size in (None, 4096):
        bounds, loads = baselines.copy_pool(n, 16, size).first(), baselines.copy_schedule(n, 16, size).collect()
        assert sum(r["tasks"] for r in loads) == bounds["tasks"] and len(loads) == 16
        assert bounds["least_seconds"] - 1e-5 <= max(r["seconds"] for r in loads) <= bounds["most_seconds"] + 1e-5


def test_joins_take_the_strategy_they_are_given(spark):
    a, b = spark.range(100).withColumnRenamed("id", "a"), spark.range(50).withColumnRenamed("id", "b")
    for strategy, name in (("broadcast", "BroadcastHashJoin"), ("merge", "SortMergeJoin"), ("shuffle_hash", "ShuffledHashJoin"), ("shuffle_replicate_nl", "CartesianProduct")):
        joined = stats.with_strategy(a, b, F.col("a") == F.col("b"), strategy)
        assert name in joined._jdf.queryExecution().executedPlan().toString() and joined.count() == 50
    with pytest.raises(ValueError):
        stats.with_strategy(a, b, F.col("a") == F.col("b"), "fast")


def test_the_longest_chain_and_collectives_are_counted(spark):
    t = runs.pack_tree(nodes(spark, HAND))
    assert simulate(t, {"algorithm": "ser"}).result()["longest_chain"] == 7
    r = simulate(t, {"algorithm": "nfs", "p": 3, "per_node": 1})
    assert r.result()["collectives"] == 1 and r.result()["longest_chain"] <= 7
    assert simulate(t, {"algorithm": "rps", "p": 3}).result()["collectives"] == 0
    c = simulate(t, {"algorithm": "cdp", "p": 3})
    assert len(c.shares()) == 2 and sum(c.shares()) == pytest.approx(100)


def test_as_of_and_activity_over_many_spans(spark):
    rng = random.Random(6)
    left = [(rng.choice([1, 2, None]), rng.randrange(4000), i) for i in range(120)]
    events = [(rng.choice([1, 2]), t, f"e{t}") for t in rng.sample(range(4000), 60)]
    a, b = spark.createDataFrame(left, "k int, at int, i int"), spark.createDataFrame(events, "k int, ts int, v string")
    want = sorted((i, max(((t, v) for k2, t, v in events if k2 == k and t <= at), default=(None, None))[1] or "") for k, at, i in left)
    for width in (7, 500, 10**6):
        assert sorted((r["i"], r["v"] or "") for r in callbacks.as_of(a, b, "k", "at", "ts", width).collect()) == want
    for span in (1, 50, 5000):
        got = callbacks.recent_activity(b, "k", F.col("ts"), span).collect()
        assert sorted((r["ts"], r["n"]) for r in got) == sorted((t, sum(k2 == k and t - span <= t2 <= t for k2, t2, _ in events)) for k, t, _ in events)
