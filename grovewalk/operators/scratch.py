"""Where intermediate results live: the checkpoint folder that driver and executors share."""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession

#: Rows of a file at least.
FILE_ROWS = 50_000


def checkpoint_dir(spark: SparkSession) -> str:
    """The session's checkpoint folder; where none is set, spark.checkpoint.dir, and a temporary one only in one process."""
    sc = spark.sparkContext
    if not sc.getCheckpointDir():
        shared = spark.conf.get("spark.checkpoint.dir", None)
        if not shared and sc.master != "local" and not sc.master.startswith("local["):
            raise ValueError("set spark.checkpoint.dir to a folder that the driver and all executors share")
        sc.setCheckpointDir(shared or tempfile.mkdtemp(prefix="grovewalk-checkpoint-"))
    return sc.getCheckpointDir()


def cut(df: DataFrame) -> DataFrame:
    """Write df into the checkpoint folder, which executors share, and read on from there."""
    checkpoint_dir(df.sparkSession)
    return df.checkpoint(eager=True)


class Scratch:
    """Tables in the shared folder: written once, read on from there, and dropped once they are superseded."""

    def __init__(self, spark: SparkSession):
        self.spark, self.folder = spark, f"{checkpoint_dir(spark)}/tables-{uuid.uuid4().hex}"
        self.held: dict[int, tuple] = {}  # by the DataFrame: itself, its path, its name in the catalogue

    def _path(self) -> str:
        return f"{self.folder}/{uuid.uuid4().hex[:12]}"

    def _file(self, path: str):
        at = self.spark._jvm.org.apache.hadoop.fs.Path(path)
        return at, at.getFileSystem(self.spark._jsc.hadoopConfiguration())

    def _read(self, path: str, like: DataFrame) -> DataFrame:
        at, system = self._file(path)
        df = self.spark.read.schema(like.schema).parquet(path) if system.exists(at) else self.spark.createDataFrame([], like.schema)
        self.held[id(df)] = (df, path, None)
        return df

    def keep(self, df: DataFrame) -> DataFrame:
        df.write.parquet(path := self._path())
        return self._read(path, df)

    def keep_parts(self, df: DataFrame, flag: str, rows: int) -> tuple[DataFrame, DataFrame]:
        """The rows for which the flag holds, and the others, written in one job as two tables: few files where the rows are few."""
        files = -(-rows // FILE_ROWS)
        df = df.coalesce(files) if files < int(self.spark.conf.get("spark.sql.shuffle.partitions")) else df
        df.write.partitionBy(flag).parquet(path := self._path())
        return self._read(f"{path}/{flag}=true", df.drop(flag)), self._read(f"{path}/{flag}=false", df.drop(flag))

    def keep_buckets(self, df: DataFrame, by: str) -> DataFrame:
        """A table whose joins on a column move the other side only."""
        n, name, path = int(self.spark.conf.get("spark.sql.shuffle.partitions")), f"scratch_{uuid.uuid4().hex}", self._path()
        df.repartition(n, by).write.format("parquet").option("path", path).bucketBy(n, by).sortBy(by).saveAsTable(name)
        table = self.spark.table(name)
        self.held[id(table)] = (table, path, name)
        return table

    def drop(self, *tables: DataFrame) -> None:
        for df in tables:
            _, path, name = self.held.pop(id(df), (None, None, None))
            if name:
                self.spark.sql(f"DROP TABLE IF EXISTS {name}")
            if path:
                at, system = self._file(path)
                system.delete(at, True)
