"""Work stealing in bulk-synchronous rounds over queue tables.

A round: count the queues by worker, age and hash bucket (these counts go to the
driver), decide who asks whom and where queues are cut, give every bucket its new
worker, explore the head of every queue, append what was found. A queue is in order
of age, then of the hash bucket of its items, then of their ids; cuts are prefix sums
over the buckets, and only a bucket in which a cut lies is sorted, so that no task
ever sorts a queue. Only pending rows move; their number, not the tree's, sets a
round's cost. All draws are pure functions of seed, round and rank.
"""

from __future__ import annotations

import hashlib
from collections import deque
from collections.abc import Callable
from dataclasses import dataclass

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from grovewalk.functions.draws import draw
from grovewalk.operators.children import Folder, children_of
from grovewalk.operators.scratch import Scratch
from grovewalk.protocol.sim import request_list

SPLITS = ("random", "random_members", "half", "all_but_one", "one")
PEERS = ("random", "pooled", "near_first", "gateway", "remote_first", "local_first", "ring")
#: Items of a hash bucket, about; so many are sorted where a cut lies in one.
BUCKET = 32_768
#: Of items without children, rounds are planned ahead until so many pieces are explored; so many places of a bucket look their piece up together.
AHEAD, CHUNK = 100_000, 1024


def _draw(*parts) -> int:
    return int(hashlib.md5("/".join(map(str, parts)).encode()).hexdigest()[:8], 16)


@dataclass
class Rounds:
    """visits: node_id, worker, round (and what a visitor adds); moves: round, src, dst, items, bytes; rounds: their number."""

    visits: DataFrame
    moves: DataFrame
    rounds: int


def choose_victims(sizes: dict[int, int], p: int, peer: str, rnd: int, seed: int, refusals: dict[int, int], per_node: int = 2) -> list[tuple[int, int]]:
    """(thief, victim) of the idle workers, in rank order; a thief whose victim has nothing to give is refused.

    refusals counts each thief's unanswered requests in a row, which turns its
    list of peers.
    """
    out = []
    for thief in range(p):
        if sizes.get(thief, 0) or p < 2:
            continue
        if peer in ("random", "pooled"):
            victim = _draw(seed, rnd, thief, "peer") % (p - 1)
            victim += victim >= thief
        else:
            mine = request_list(thief, p, per_node, "local_first" if peer in ("near_first", "ring") else peer, "ring" if peer == "ring" else "ordered")
            victim = mine[refusals.get(thief, 0) % len(mine)]
        out.append((thief, victim))
    return out


def plan_moves(sizes: dict[int, int], p: int, split: str, peer: str, rnd: int, seed: int, refusals: dict[int, int], per_node: int = 2) -> list[tuple[int, int, int, int]]:
    """(victim, first position, last position, thief) from the queue sizes at the start of a round.

    Several thieves of a victim are served in rank order, each from what remains.
    With random_members the positions say nothing: every item is given by a coin.
    """
    if split not in SPLITS or peer not in PEERS:
        raise ValueError(f"split {split!r} of {SPLITS}, peer {peer!r} of {PEERS}")
    left, moves = dict(sizes), []
    for thief, victim in choose_victims(sizes, p, peer, rnd, seed, refusals, per_node):
        have = left.get(victim, 0)
        if have < 2:
            refusals[thief] = refusals.get(thief, 0) + 1
            continue
        refusals[thief] = 0
        if split in ("half", "random_members"):
            give = have // 2
        else:
            give = {"all_but_one": have - 1, "one": 1}.get(split) or 1 + _draw(seed, rnd, victim, thief, "cut") % (have - 1)
        moves.append((victim, have - give + 1, have, thief))
        left[victim] = have - give
    return moves


def pieces(buckets: dict[int, list[tuple[int, int, int]]], moves: list[tuple[int, int, int, int]], many: int) -> list[tuple]:
    """(worker, qpos, bucket, first place in the bucket, last place, new worker, whether it is explored, whether the bucket has several pieces).

    buckets: per worker, (qpos, bucket, items) in order. The first `many` items of
    every new queue are explored.
    """
    out = []
    for worker, mine in buckets.items():
        total = sum(n for *_, n in mine)
        given = sorted((a, b, thief) for victim, a, b, thief in moves if victim == worker)
        stays = given[0][0] - 1 if given else total
        ends = []  # (last position, new worker, explored)
        for a, b, owner in [(1, stays, worker), *given]:
            head = min(b, a + many - 1)
            ends += [(head, owner, True)] if head >= a else []
            ends += [(b, owner, False)] if b > head else []
        at, k = 0, 0
        for qpos, bucket, n in mine:
            first, parts = 1, []
            while first <= n:
                while ends[k][0] < at + first:
                    k += 1
                last = min(n, ends[k][0] - at)
                parts.append((worker, qpos, bucket, first, last, ends[k][1], ends[k][2]))
                first = last + 1
            out += [(*x, len(parts) > 1) for x in parts]
            at += n
    return out


def plan_ahead(buckets: dict[int, list[tuple[int, int, int]]], p: int, split: str, peer: str, rnd: int, seed: int, refusals: dict[int, int], per_node: int, many: int) -> tuple[list[tuple], list[tuple], int]:
    """The rounds after rnd of items that have no children, so that nothing but sizes decides: (pieces, moves, the last round).

    A piece is (worker, qpos, bucket, first place in the bucket, last place, new
    worker, round or 0 if it is left pending, its moves); moves are (round, src, dst,
    items), those of a piece a chain (number, chain before) or None.
    """
    queues = {w: deque(((w, q, b), 1, n, None) for q, b, n in mine) for w, mine in buckets.items()}
    sizes = {w: sum(n for *_, n in mine) for w, mine in buckets.items()}
    out, moves = [], []
    while sizes and len(out) < AHEAD:
        rnd += 1
        for victim, a, b, thief in plan_moves(sizes, p, split, peer, rnd, seed, refusals, per_node):
            give, queue, got = b - a + 1, queues[victim], deque()
            moves.append((rnd, victim, thief, give))
            sizes[victim], sizes[thief] = sizes[victim] - give, give
            while give:
                key, first, last, before = queue.pop()
                low = max(first, last - give + 1)
                if low > first:
                    queue.append((key, first, low - 1, before))
                got.appendleft((key, low, last, (len(moves) - 1, before)))
                give -= last - low + 1
            queues[thief] = got
        for w in list(sizes):
            queue, left = queues[w], min(many, sizes[w])
            sizes[w] -= left
            while left:
                key, first, last, before = queue.popleft()
                high = min(last, first + left - 1)
                if high < last:
                    queue.appendleft((key, high + 1, last, before))
                out.append((*key, first, high, w, rnd, before))
                left -= high - first + 1
            if not sizes[w]:
                del sizes[w], queues[w]
    out += [(*key, first, last, w, 0, before) for w, queue in queues.items() for key, first, last, before in queue]
    return out, moves, rnd


def _dealt_ahead(queue: DataFrame, plan: list[tuple], columns: list[str]) -> DataFrame:
    """src, worker, qpos, columns, now, explored, piece: every pending row with the piece in which it lies."""
    ends: dict[tuple, list[tuple]] = {}
    for k, (w, q, b, first, last, owner, now, _) in enumerate(plan):
        for c in range((first - 1) // CHUNK, (last - 1) // CHUNK + 1):
            ends.setdefault((w, q, b, c), []).append((last, owner, now, k))
    table = queue.sparkSession.createDataFrame([(*k, sorted(v)) for k, v in ends.items()], "w int, q int, b int, c long, ends array<struct<last:long,owner:int,now:int,piece:int>>")
    placed = queue.withColumn("place", F.row_number().over(Window.partitionBy("worker", "qpos", "bucket").orderBy("id")))
    chunk = F.floor((F.col("place") - 1) / CHUNK)
    placed = placed.join(F.broadcast(table), (F.col("worker") == F.col("w")) & (F.col("qpos") == F.col("q")) & (F.col("bucket") == F.col("b")) & (chunk == F.col("c")))
    placed = placed.withColumn("end", F.filter("ends", lambda x: x["last"] >= F.col("place"))[0])
    return placed.select("src", F.col("end.owner").alias("worker"), "qpos", *columns, F.col("end.now").alias("now"), (F.col("end.now") > 0).alias("explored"), F.col("end.piece").alias("piece"))


def steal_rounds(nodes: DataFrame | Folder, p: int = 20, split: str = "random", peer: str = "random", quantum: int | None = None, seed: int = 1, per_node: int = 2, visitor: Callable[[DataFrame], DataFrame] | None = None) -> Rounds:
    """Visit every node that the root reaches exactly once, by p workers that start with the root at worker 0.

    nodes: a table, or a Folder, whose directories are listed by the worker that
    visits them. quantum: items that a worker explores in a round; by default what
    each would have if all pending items were dealt evenly, 256 at least; for
    pooled workers of T threads, a multiple of T is T items a thread's sweep. peer
    and split: one of PEERS and SPLITS. Every round explores an item at least, so
    the rounds end. With a quantum, rounds in which no pending item has children
    are planned together and run in one job.

    visitor takes the rows visited in a round, or in several that run together (node_id, size, worker, round, and of
    a Folder name, kind, mtime and folder), dealt by worker, and returns them with
    columns of its own; it is run once for every node.
    """
    if split not in SPLITS or peer not in PEERS:
        raise ValueError(f"split {split!r} of {SPLITS}, peer {peer!r} of {PEERS}")
    spark, real = nodes.sparkSession, isinstance(nodes, Folder)
    scratch = Scratch(spark)
    ahead = quantum is not None and split != "random_members"
    nodes = nodes if real else nodes.where("kind <> 'link'")
    if ahead and not real:
        above = nodes.select(F.col("parent_id").alias("above")).where("above is not null").distinct()
        nodes = nodes.join(above, F.col("node_id") == F.col("above"), "left").withColumn("open", F.col("above").isNotNull())
    below = children_of(nodes, scratch, ["size", "open"] if ahead and not real else ["size"])
    columns, names = ["id", *below.names], [c for c in below.names if c != "open"]
    opened = F.count_if((F.col("kind") == "dir") if real else F.col("open")) if ahead else F.lit(1).cast("long")
    tables = written = [scratch.keep(below.first(None).select(F.lit(0).alias("worker"), F.lit(0).alias("qpos"), *columns))]
    visits, moved, refusals, rnd, held, at = [], [], {}, 0, 0, None
    while True:
        queue = tables[0]
        for t in tables[1:]:
            queue = queue.unionByName(t)
        spread = 1 << max(0, -(-held // (p * BUCKET)) - 1).bit_length()
        queue = queue.withColumn("bucket", F.pmod(F.xxhash64("id"), F.lit(spread)).cast("int"))
        counted = queue.groupBy("worker", "qpos", "bucket").agg(F.count(F.lit(1)).alias("n"), opened.alias("bytes"))
        if at is not None:  # what moved in the round before, in the same job
            counted = counted.unionByName(at.where("src <> worker").groupBy("src", "worker").agg(F.count(F.lit(1)).alias("n"), F.sum("size").alias("bytes")).select("worker", (-1 - F.col("src")).alias("qpos"), F.lit(-1).alias("bucket"), "n", "bytes"))
        buckets: dict[int, list[tuple[int, int, int]]] = {}
        still = 0  # pending items that may have children
        for r in sorted(counted.collect(), key=lambda r: r[:3]):
            if r["bucket"] < 0:
                moved.append((-1 - r["qpos"], r["worker"], r["n"], r["bytes"], rnd))
            else:
                buckets.setdefault(r["worker"], []).append((r["qpos"], r["bucket"], r["n"]))
                still += r["bytes"]
        if not buckets:
            break
        if ahead and not still:
            plan, moves, rnd = plan_ahead(buckets, p, split, peer, rnd, seed, refusals, per_node, quantum)
            held = sum(n for b in buckets.values() for *_, n in b)
            done, rest = scratch.keep_parts(_dealt_ahead(queue.withColumn("src", F.col("worker")), plan, columns), "explored", held)
            if moves:  # bounded: a row a piece that moved
                sums = {r["piece"]: r["z"] for t in (done, rest) for r in t.groupBy("piece").agg(F.sum("size").alias("z")).collect()}
                sent = [0] * len(moves)
                for k, (*_, chain) in enumerate(plan):
                    while chain:
                        sent[chain[0]] += sums[k] or 0
                        chain = chain[1]
                moved += [(src, dst, n, z, r) for (r, src, dst, n), z in zip(moves, sent)]
            now = done.select(F.col("id").alias("node_id"), *names, "worker", F.col("now").alias("round"))
            visits.append(scratch.keep(visitor(now.repartition(p, "worker"))) if visitor else now.select("node_id", "worker", "round"))
            scratch.drop(*written)
            written, tables, at = [rest], [rest.drop("src", "now", "piece")], None
            held = sum(x[4] - x[3] + 1 for x in plan if not x[6])
            continue
        rnd += 1
        sizes = {w: sum(n for *_, n in b) for w, b in buckets.items()}
        held = sum(sizes.values())
        plan = plan_moves(sizes, p, split, peer, rnd, seed, refusals, per_node)
        many = quantum or max(256, -(-held // p))
        queue = queue.withColumn("src", F.col("worker"))
        if split == "random_members" and plan:
            queue, buckets = _by_coins(queue, plan, seed, rnd), {}
            for r in sorted(queue.groupBy("worker", "qpos", "bucket").count().collect()):
                buckets.setdefault(r["worker"], []).append((r["qpos"], r["bucket"], r["count"]))
            plan = []
        ends: dict[tuple, list[tuple]] = {}
        for w, q, b, _, last, owner, explored, _ in pieces(buckets, plan, many):
            ends.setdefault((w, q, b), []).append((last, owner, explored))
        # bounded: a row a bucket of about BUCKET items, and a piece a cut; the round is data, so that no code is compiled anew
        table = spark.createDataFrame([(*k, rnd, v) for k, v in ends.items()], "w int, q int, b int, now int, ends array<struct<last:long,owner:int,explored:boolean>>")
        placed = queue.join(F.broadcast(table), (F.col("worker") == F.col("w")) & (F.col("qpos") == F.col("q")) & (F.col("bucket") == F.col("b")))
        dealt = placed.where(F.size("ends") == 1).withColumn("end", F.col("ends")[0])
        if any(len(v) > 1 for v in ends.values()):
            place = F.row_number().over(Window.partitionBy("w", "q", "b").orderBy("id"))
            parted = placed.where(F.size("ends") > 1).withColumn("place", place)
            dealt = dealt.unionByName(parted.withColumn("end", F.filter("ends", lambda x: x["last"] >= F.col("place"))[0]).drop("place"))
        dealt = dealt.select("src", F.col("end.owner").alias("worker"), "qpos", *columns, "now", F.col("end.explored").alias("explored"))
        done, rest = scratch.keep_parts(dealt, "explored", held)
        at = done.select("src", "worker", "size").unionByName(rest.select("src", "worker", "size"))
        now = done.select(F.col("id").alias("node_id"), *names, "worker", F.col("now").alias("round"))
        visits.append(scratch.keep(visitor(now.repartition(p, "worker"))) if visitor else now.select("node_id", "worker", "round"))
        found = below.below(done, ["worker", "now"])
        found = found.where("kind <> 'link'") if real else found
        found = scratch.keep(found.select("worker", F.col("now").alias("qpos"), *columns))
        scratch.drop(*written)
        written, tables = [rest, found], [rest.drop("src", "now"), found]
    scratch.drop(*written)
    below.close()
    out = visits[0] if visits else spark.createDataFrame([], "node_id long, worker int, round int")
    for v in visits[1:]:
        out = out.unionByName(v)
    return Rounds(out, spark.createDataFrame(moved, "src int, dst int, items long, bytes long, round int"), rnd)


def _by_coins(queue: DataFrame, plan: list[tuple[int, int, int, int]], seed: int, rnd: int) -> DataFrame:
    """Every item of a victim tosses a coin for each of its thieves in turn, and goes to the first that wins."""
    thieves: dict[int, list[int]] = {}
    for victim, _, _, thief in plan:
        thieves.setdefault(victim, []).append(thief)
    table = queue.sparkSession.createDataFrame(list(thieves.items()), "victim int, thieves array<int>")
    lost = F.lit(32) - F.length(F.bin(draw(str(seed), str(rnd), "member", F.col("id"))))  # leading zeros of 32 bits: coins lost in a row
    mine = F.try_element_at("thieves", lost + 1)
    given = queue.join(F.broadcast(table), F.col("worker") == F.col("victim"), "left")
    return given.withColumn("worker", F.coalesce(mine, F.col("worker"))).drop("victim", "thieves")
