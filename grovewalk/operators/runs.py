"""Grids of protocol runs: one run a group, all with the same tree."""

from __future__ import annotations

import itertools
import os
import tempfile
import uuid

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from grovewalk import schema
from grovewalk.operators.scratch import checkpoint_dir, cut
from grovewalk.protocol.sim import ARRAYS, DEFAULTS, Tree, request_list, simulate

#: A tree of more nodes is numbered by tasks and lies in files of the shared folder; the driver packs smaller ones.
PACKED_HERE = 2_000_000
WHAT = {"summary": schema.RUN, "matrix": schema.MATRIX, "shares": schema.SHARE, "visits": schema.VISIT, "messages": schema.MESSAGE, "splits": schema.SPLIT}


def pack_tree(nodes: DataFrame, limit: int | None = None) -> Tree:
    """The tree as arrays, of any size; a limit, if given, is a bound on the nodes."""
    narrow = cut(nodes.where("kind <> 'link'").select("node_id", F.coalesce("parent_id", F.lit(-1)).alias("parent_id"), (F.col("kind") == "dir").alias("is_dir"), "size", F.octet_length("name").alias("name_bytes")))
    n = narrow.count()
    if limit is not None and n > limit:
        raise ValueError(f"{n} nodes; the limit is {limit}")
    shared = checkpoint_dir(nodes.sparkSession).removeprefix("file:")
    if n > PACKED_HERE and os.path.isdir(shared):
        return pack_files(narrow, tempfile.mkdtemp(prefix="tree-", dir=shared))
    table = narrow.withColumns({c: F.coalesce(c, F.lit(0)) for c in ("size", "name_bytes")}).toArrow()  # no object for each row
    return Tree.pack(*(table.column(c).to_numpy() for c in ("node_id", "parent_id", "is_dir", "size", "name_bytes")))


#: What a task writes of each node of a level, in order: its parent's number and the bytes of its path beside it.
PARTS = {"node_id": np.int64, "is_dir": np.bool_, "size": np.int64, "path": np.int64, "up": np.int64}


def pack_files(narrow: DataFrame, folder: str) -> Tree:
    """Tree.pack by tasks: each level is sorted by parent and id, its parts are written in order, and the driver strings them together.

    No process holds the tree: tasks see their part of a level, the driver a part
    at a time, and what it opens are files.
    """
    spark, first = narrow.sparkSession, narrow.where("parent_id = -1").limit(2).collect()
    if len(first) != 1:
        raise ValueError(f"a tree has one root, not {narrow.where('parent_id = -1').count()}")
    narrow = narrow.withColumns({"size": F.coalesce("size", F.lit(0)), "name_bytes": F.coalesce("name_bytes", F.lit(0)).cast("long")})
    level, base, depth, files = narrow.where("parent_id = -1").select("node_id", "is_dir", "size", (F.col("name_bytes") + 1).alias("path"), F.lit(-1).cast("long").alias("up")), 0, 0, []
    while True:
        at = f"{folder}/level-{depth}"

        def write(batches, at=at):
            from pyspark import TaskContext

            part, table = TaskContext.get().partitionId(), pa.Table.from_batches(batches) if batches else None
            n = table.num_rows if table else 0
            for name, kind in PARTS.items() if n else ():
                np.save(tmp := f"{at}-{name}-{part}-{uuid.uuid4().hex}.npy", table.column(name).to_numpy().astype(kind))
                os.replace(tmp, f"{at}-{name}-{part}.npy")
            if n:
                yield pa.RecordBatch.from_arrays([pa.array(np.full(n, part, np.int32)), pa.array(np.arange(n)), *(pa.array(table.column(c).to_numpy()) for c in ("node_id", "path"))], names=["part", "place", "id", "above"])

        dealt = level if depth == 0 else level.repartitionByRange("up", "node_id")
        found = cut((dealt.coalesce(1) if depth == 0 else dealt).sortWithinPartitions("up", "node_id").mapInArrow(_filled(write), "part int, place long, id long, above long"))
        many = {r["part"]: r["n"] for r in found.groupBy("part").agg(F.count(F.lit(1)).alias("n")).collect()}
        if not many:
            break
        starts, total = {}, base
        for part in sorted(many):
            starts[part], total = total, total + many[part]
            files.append((depth, part))
        offsets = spark.createDataFrame([(k, v) for k, v in starts.items()], "p int, start long")
        numbered = found.join(F.broadcast(offsets), F.col("part") == F.col("p")).select("id", (F.col("start") + F.col("place")).alias("up"), "above")
        level = narrow.join(numbered, F.col("parent_id") == F.col("id")).select("node_id", "is_dir", "size", (F.col("name_bytes") + 1 + F.col("above")).alias("path"), "up")
        base, depth = total, depth + 1
    return _strung(folder, files, base)


def _filled(write):
    """Rows of a part are held to be written in order; a part without any writes nothing."""
    return lambda batches: write([b for b in batches if b.num_rows])


def _strung(folder: str, files: list[tuple[int, int]], n: int) -> Tree:
    """The arrays of a tree from the parts of its levels."""
    new = lambda name, kind, m: np.lib.format.open_memmap(f"{folder}/{name}.npy", "w+", kind, (m,))
    ids, dirs, size = (new(c, PARTS[c], n) for c in ("node_id", "is_dir", "size"))
    sums, first = new("path_sums", np.int64, n + 1), new("first", np.int64, n + 1)
    fan, at = first[1:], 0
    for depth, part in files:
        mine = {c: np.load(f"{folder}/level-{depth}-{c}-{part}.npy") for c in PARTS}
        end = at + len(mine["up"])
        ids[at:end], dirs[at:end], size[at:end] = mine["node_id"], mine["is_dir"], mine["size"]
        sums[at + 1 : end + 1] = sums[at] + np.cumsum(mine["path"])
        up, k = np.unique(mine["up"], return_counts=True)
        if depth:
            fan[up] += k  # the children of a node may lie in two parts
        at = end
        for c in PARTS:
            os.remove(f"{folder}/level-{depth}-{c}-{part}.npy")
    first[0], step = 1, 1 << 20
    for k in range(0, n, step):
        fan[k : k + step] = first[k] + np.cumsum(fan[k : k + step])
    for a in (ids, dirs, size, sums, first):
        a.flush()
    return Tree.open(folder)


def grid(**options) -> list[dict]:
    """All combinations of options; a list is a choice, anything else a constant."""
    names = list(options)
    choices = [v if isinstance(v, list) else [v] for v in options.values()]
    return [dict(zip(names, c)) for c in itertools.product(*choices)]


def simulate_grid(spark, tree: Tree, configs: list[dict], what: str = "summary") -> DataFrame:
    """run_id and the columns of `what`: summary, matrix, shares, visits, messages or splits, of each run.

    Summaries, matrices and shares are made inside the group: p * p cells a run at
    most leave Python. A small tree is broadcast, a large one lies in files that all
    processes of a machine share.
    """
    # plain arrays: workers need not be able to import this package
    held = spark.sparkContext.broadcast(tree.folder or tuple(getattr(tree, name) for name in ARRAYS))
    trace = what in ("visits", "messages", "splits")
    names = schema_names = [c.strip().split(" ")[0] for c in WHAT[what].split(",")]

    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        k = int(pdf.run_id.iloc[0])
        r = simulate(Tree.open(held.value) if isinstance(held.value, str) else Tree(*held.value), configs[k], trace)
        if what == "summary":
            rows = [r.result()]
        elif what == "matrix":
            rows = [{"src": i, "dst": j, "messages": int(r.matrix[i, j, 0]), "bytes": int(r.matrix[i, j, 1])} for i in range(r.p) for j in range(r.p)]
        elif what == "shares":
            rows = [{"worker": w.rank, "visits": w.visits, "bytes": w.bytes, "share": share} for w, share in zip(r.explorers(), r.shares())]
        else:
            rows = [dict(zip(names, x)) for x in getattr(r, what)]
        out = pd.DataFrame(rows, columns=names)
        out.insert(0, "run_id", k)
        return out

    ids = spark.range(len(configs)).select(F.col("id").cast("int").alias("run_id")).repartition(max(1, len(configs)), "run_id")
    out = ids.groupBy("run_id").applyInPandas(run, f"run_id int, {WHAT[what]}")
    return out if what == "summary" else out.select("run_id", *schema_names)


def recommend(threads: int, machines: int, diameter: int) -> str:
    """Which scheduler suits a cluster: pooled where there are threads, near-first without, random-peer where proximity hardly matters."""
    if threads > 1:
        return "nps"
    return "rps" if machines <= 4 or diameter <= 1 else "nfs"


__all__ = ["DEFAULTS", "PACKED_HERE", "grid", "pack_tree", "recommend", "request_list", "simulate_grid"]
