"""Real directories as nodes, metadata of files without their contents, and sinks for nodes and visits."""

from __future__ import annotations

import os

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

from grovewalk.operators.children import Folder, entries, entry
from grovewalk.operators.walk import walk

SCHEMA = "path string, parent string, name string, kind string, size bigint, mtime double"


#: Directories are opened on the driver, level by level, until there are so many to deal to tasks.
LEAST_PARTS = 64


class _Part(InputPartition):
    """Rows found while dealing, or a directory to list whole."""

    def __init__(self, rows: list[tuple], top: str | None):
        super().__init__(top)
        self.rows, self.top = rows, top


class _Reader(DataSourceReader):
    def __init__(self, root: str, kinds: set[str]):
        self.root, self.kinds = os.path.abspath(root), kinds

    def partitions(self) -> list[InputPartition]:
        """Whole subtrees, as many as LEAST_PARTS if the tree has them near its root; for large trees walk a Folder instead."""
        rows = [e for e in [entry(self.root, None)] if e]
        tops = [r[1] for r in rows if r[3] == "dir"]
        while tops and len(tops) < LEAST_PARTS:
            level = [e for t in tops for e in entries(t)]
            rows += level
            tops = [e[1] for e in level if e[3] == "dir"]
        return [_Part(rows, None), *(_Part([], t) for t in tops)]

    def read(self, partition: _Part):
        stack = [partition.top] if partition.top else []
        found = iter(partition.rows)
        while True:
            for parent, path, name, kind, size, mtime in found:
                if kind == "dir" and partition.top:
                    stack.append(path)  # links are listed, not followed
                if kind in self.kinds:
                    yield path, parent, name, kind, size, mtime / 1_000_000
            if not stack:
                return
            found = entries(stack.pop())


class FileTree(DataSource):
    """spark.read.format("filetree").option("root", ...): a folder that driver and executors share. Option kinds: a list of dir, file, link."""

    @classmethod
    def name(cls) -> str:
        return "filetree"

    def schema(self) -> str:
        return SCHEMA

    def reader(self, schema) -> DataSourceReader:
        return _Reader(self.options["root"], set(self.options.get("kinds", "dir,file,link").split(",")))


def disk(spark: SparkSession, root: str) -> DataFrame:
    """The directory tree below root as nodes (ids by a hash of the path), listed level by level: no task is bound to a top directory."""
    found = walk(Folder(spark, root), links="follow_hard", carry=("parent_id", "name", "kind", "size", "mtime"))
    return found.select(F.lit("disk").alias("tree"), "node_id", "parent_id", "name", "kind", "size", "mtime")


def file_stat(spark: SparkSession, path: str) -> DataFrame:
    """path, length, modified of all files below a path that Spark can read, without their contents."""
    return spark.read.format("binaryFile").option("recursiveFileLookup", "true").load(path).select("path", "length", F.col("modificationTime").alias("modified"))


def export(nodes: DataFrame, path: str, fmt: str = "parquet", header: bool = True) -> None:
    """Write a node list as parquet, csv, json, orc, or text (one JSON object a line)."""
    if fmt == "text":
        nodes.select(F.to_json(F.struct(*nodes.columns)).alias("value")).write.text(path)
    elif fmt == "csv":
        nodes.write.option("header", header).csv(path)
    else:
        nodes.write.format(fmt).save(path)


def read_back(spark: SparkSession, path: str, fmt: str, schema: str) -> DataFrame:
    if fmt == "text":
        return spark.read.text(path).select(F.from_json("value", schema).alias("x")).select("x.*")
    reader = spark.read.schema(schema).format(fmt)
    return (reader.option("header", True) if fmt == "csv" else reader).load(path)


def save_visits(visits: DataFrame, path: str) -> None:
    """By depth, sorted within files, so that later scans prune by depth and by node."""
    visits.repartition("depth").sortWithinPartitions("depth", "node_id").write.partitionBy("depth").parquet(path)


def save_bucketed(nodes: DataFrame, table: str, buckets: int = 8) -> None:
    """A table whose joins on parent_id need no shuffle of it."""
    nodes.write.bucketBy(buckets, "parent_id").sortBy("parent_id").saveAsTable(table)


def save_run(runs: DataFrame, path: str) -> None:
    runs.write.mode("append").partitionBy("algorithm").parquet(path)
