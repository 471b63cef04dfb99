"""What lies below a node: rows of a table, or the entries of a real directory, listed by the task that visits it.

Both give rows (id, the columns of names, stop) for the start of a walk and for the
children of visited rows, so that walks and steal rounds take either.
"""

from __future__ import annotations

import os

import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from grovewalk.operators.scratch import Scratch


class TableChildren:
    """Children by a join on the parent with a narrow copy of the table, laid out by parent once: levels and rounds move only what is visited.

    Orphans and loops need no care: a row is only reached through its parent.
    """

    def __init__(self, scratch: Scratch, nodes: DataFrame, names: list[str], stop: Column):
        self.scratch, self.names = scratch, names
        self.edges = scratch.keep_buckets(nodes.select(F.col("parent_id").alias("up"), F.col("node_id").alias("id"), *names, stop.alias("stop")), "up")

    def first(self, roots: DataFrame | None) -> DataFrame:
        e = self.edges
        e = e.where(F.col("up").isNull()) if roots is None else e.join(roots.select(F.col("node_id").alias("r")).distinct(), F.col("id") == F.col("r"), "left_semi")
        return e.select("id", *self.names, "stop")

    def below(self, visited: DataFrame, keep: list[str]) -> DataFrame:
        """The children of visited rows, each with some columns of its parent."""
        above = visited.select(F.col("id").alias("f_id"), *[F.col(c).alias(f"f_{c}") for c in keep])
        rows = self.edges.where(F.col("up").isNotNull()).join(above, F.col("up") == F.col("f_id"))
        return rows.select("id", *self.names, "stop", *[F.col(f"f_{c}").alias(c) for c in keep])

    def close(self) -> None:
        self.scratch.drop(self.edges)


class Folder:
    """A real directory as the root of a walk: folders that driver and executors can open by the same path.

    Only visited directories are listed, each by the task that visits it; links are
    entries that are not followed. A directory that has gone, or that may not be
    read, has no entries.
    """

    def __init__(self, spark: SparkSession, root: str):
        self.sparkSession, self.root = spark, os.path.abspath(root)


def entry(path: str, parent: str | None) -> tuple | None:
    """parent, path, name, kind, size, modification time in microseconds; None if it has gone."""
    try:
        s = os.lstat(path)
    except OSError:
        return None
    kind = "link" if os.path.islink(path) else "dir" if os.path.isdir(path) else "file"
    return parent, path, os.path.basename(path), kind, 0 if kind == "dir" else s.st_size, int(s.st_mtime * 1_000_000)


def entries(path: str):
    try:
        with os.scandir(path) as found:
            yield from (e for e in (entry(x.path, path) for x in found) if e)
    except OSError:
        return


class FolderChildren:
    """Children by listing: each task lists the directories among the rows that it holds, and streams their entries."""

    NAMES = ["parent_id", "name", "kind", "size", "mtime", "folder"]
    FIELDS = "parent string, folder string, name string, kind string, size long, mtime long"
    KINDS = [pa.string(), pa.string(), pa.string(), pa.string(), pa.int64(), pa.int64()]
    ROWS = 4096

    def __init__(self, root: Folder, stop: Column):
        self.root, self.stop, self.names = root, stop, self.NAMES

    def _rows(self, listed: DataFrame, keep: list[str]) -> DataFrame:
        rows = listed.select(F.xxhash64("folder").alias("id"), F.when(F.col("parent").isNotNull(), F.xxhash64("parent")).alias("parent_id"), "name", "kind", "size", F.timestamp_micros("mtime").alias("mtime"), "folder", *keep)
        return rows.withColumn("node_id", F.col("id")).withColumn("stop", self.stop).select("id", *self.NAMES, "stop", *keep)

    def first(self, roots: DataFrame | None) -> DataFrame:
        """The folder itself, or the folders named by the column folder of roots."""
        spark, kinds = self.root.sparkSession, self.KINDS
        at = spark.createDataFrame([(self.root.root,)], "folder string") if roots is None else roots.select("folder").distinct()

        def look(batches):
            for batch in batches:
                found = [e for e in (entry(p, None) for p in batch.column(0).to_pylist()) if e]
                yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(zip(*found) if found else [()] * 6, kinds)], names=["parent", "folder", "name", "kind", "size", "mtime"])

        return self._rows(at.mapInArrow(look, self.FIELDS), [])

    def below(self, visited: DataFrame, keep: list[str]) -> DataFrame:
        """The entries of the directories among visited rows. Rows are dealt by worker if they have one, else evenly."""
        dirs = visited.where("kind = 'dir'").select("folder", *keep)
        many = int(self.root.sparkSession.conf.get("spark.sql.shuffle.partitions"))
        dirs = dirs.repartition(many, *([F.col("worker")] if "worker" in keep else [F.xxhash64("folder")]))
        kinds, most = self.KINDS, self.ROWS

        def look(batches):
            for batch in batches:
                kept = [batch.column(i + 1) for i in range(len(keep))]

                def table(found: list[tuple], at: list[int]) -> pa.RecordBatch:
                    cols = [pa.array(c, k) for c, k in zip(zip(*found), kinds)]
                    return pa.RecordBatch.from_arrays([*cols, *(c.take(pa.array(at)) for c in kept)], names=["parent", "folder", "name", "kind", "size", "mtime", *keep])

                found, at = [], []
                for i, folder in enumerate(batch.column(0).to_pylist()):
                    for e in entries(folder):
                        found.append(e)
                        at.append(i)
                        if len(found) == most:
                            yield table(found, at)
                            found, at = [], []
                if found:
                    yield table(found, at)

        own = [T.StructField(n, T.LongType() if n in ("size", "mtime") else T.StringType()) for n in ("parent", "folder", "name", "kind", "size", "mtime")]
        schema = T.StructType([*own, *(visited.schema[c] for c in keep)])
        return self._rows(dirs.mapInArrow(look, schema), keep)

    def close(self) -> None:
        """Nothing is held."""


def children_of(nodes: DataFrame | Folder, scratch: Scratch, names: list[str], stop: Column | None = None) -> TableChildren | FolderChildren:
    stop = F.coalesce(stop, F.lit(False)) if stop is not None else F.lit(False)
    return FolderChildren(nodes, stop) if isinstance(nodes, Folder) else TableChildren(scratch, nodes, names, stop)
