"""Trees that change while they are looked at: node events as streams."""

from __future__ import annotations

import uuid
from collections.abc import Callable, Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from grovewalk.operators.walk import checkpoint_dir
from grovewalk.schema import EVENT


def file_events(spark: SparkSession, folder: str, name: str = "events.parquet", per_batch: int | None = None) -> DataFrame:
    """Events that arrive as files of a folder."""
    r = spark.readStream.schema(EVENT).option("pathGlobFilter", name)
    r = r.option("maxFilesPerTrigger", per_batch) if per_batch else r
    return r.parquet(folder)


def stream_tumbling(df: DataFrame, width: str = "1 hour", delay: str = "1 hour") -> DataFrame:
    w = df.withWatermark("ts", delay).groupBy(F.window("ts", width), "event_type").agg(F.count(F.lit(1)).alias("n"), F.round(F.sum("value"), 4).alias("total"))
    return w.select(F.col("window.start").alias("start"), "event_type", "n", "total")


def stream_sliding(df: DataFrame, width: str = "6 hours", slide: str = "3 hours", delay: str = "1 hour") -> DataFrame:
    w = df.withWatermark("ts", delay).groupBy(F.window("ts", width, slide), "event_type").agg(F.count(F.lit(1)).alias("n"))
    return w.select(F.col("window.start").alias("start"), "event_type", "n")


def stream_session(df: DataFrame, gap: str = "6 hours", delay: str = "1 hour") -> DataFrame:
    s = df.withWatermark("ts", delay).groupBy(F.session_window("ts", gap).alias("s"), "user_id").agg(F.count(F.lit(1)).alias("n"), F.max("ts").alias("last_ts"))
    return s.select("user_id", F.col("s.start").alias("start"), "last_ts", "n")


def stream_dedup(df: DataFrame, delay: str = "1 hour") -> DataFrame:
    return df.withWatermark("ts", delay).dropDuplicatesWithinWatermark(["event_id"])


def enrich(df: DataFrame, nodes: DataFrame) -> DataFrame:
    """Events with the name and segment of their user."""
    known = nodes.select(F.col("c_custkey").alias("k"), "c_name", "c_mktsegment")
    return df.join(known, F.col("user_id") == F.col("k"), "left").select("event_id", "user_id", "c_name", "c_mktsegment")


def follow_up(df: DataFrame, again: DataFrame, first: str = "click", then: str = "purchase", within: str = "1 hour") -> DataFrame:
    """Pairs of a first event and a later one of the same user within an interval; df and again are two reads of the stream."""
    a = df.where(F.col("event_type") == first).select(F.col("user_id"), F.col("event_id").alias("first_id"), F.col("ts").alias("t1")).withWatermark("t1", "2 hours")
    b = again.where(F.col("event_type") == then).select(F.col("user_id").alias("u"), F.col("event_id").alias("then_id"), F.col("ts").alias("t2")).withWatermark("t2", "2 hours")
    return a.join(b, F.expr(f"user_id = u AND t2 > t1 AND t2 <= t1 + interval {within}")).select("user_id", "first_id", "then_id")


def running_totals(df: DataFrame) -> DataFrame:
    """user_id, events, total after each batch, from a state of a row a user."""

    def step(key: tuple, batches: Iterator[pd.DataFrame], state) -> Iterator[pd.DataFrame]:
        n, total = state.get if state.exists else (0, 0)
        for b in batches:
            n += len(b)
            total += int((b["value"] * 100).round().astype("int64").sum())  # whole hundredths: their sum has no order
        state.update((n, total))
        yield pd.DataFrame({"user_id": [key[0]], "events": [n], "hundredths": [total]})

    return df.select("user_id", "value").groupBy("user_id").applyInPandasWithState(step, "user_id long, events long, hundredths long", "n long, total long", "update", "NoTimeout")


def run_stream(df: DataFrame, mode: str = "append", keys: list[str] | None = None) -> DataFrame:
    """Run a stream over what is there, and return its result.

    append: all rows; complete: the last table; update: the last row of each key.
    Batches go to Parquet in the shared checkpoint folder under their number, so a
    batch that is done again after a failure overwrites itself.
    """
    spark = df.sparkSession
    at = f"{checkpoint_dir(spark)}/stream-{uuid.uuid4().hex}"

    def save(batch: DataFrame, k: int) -> None:
        batch.withColumn("batch", F.lit(k)).write.mode("overwrite").parquet(f"{at}/out/{'last' if mode == 'complete' else f'b{k:08d}'}")

    q = df.writeStream.outputMode(mode).foreachBatch(save).option("checkpointLocation", f"{at}/state").trigger(availableNow=True).start()
    q.awaitTermination()
    schema = spark.createDataFrame([], df.schema).withColumn("batch", F.lit(0)).schema
    out = spark.read.option("recursiveFileLookup", "true").schema(schema).parquet(f"{at}/out")
    if mode == "update":
        rest = [c for c in df.columns if c not in keys]
        return out.groupBy(*keys).agg(F.max_by(F.struct(*rest), "batch").alias("x")).select(*keys, "x.*").select(*df.columns)
    return out.select(*df.columns)


def snapshot_upsert(table: str, keys: list[str]) -> Callable[[DataFrame, int], None]:
    """For foreachBatch: a Parquet folder of snapshots, each the last one with a batch's rows put over it."""

    def save(batch: DataFrame, k: int) -> None:
        spark = batch.sparkSession
        try:
            old = spark.read.parquet(f"{table}/s{k - 1:08d}") if k else None
        except Exception as e:
            raise RuntimeError(f"snapshot {k - 1} is missing") from e
        new = batch if old is None else old.join(batch.select(*keys).distinct(), keys, "left_anti").unionByName(batch)
        new.write.mode("overwrite").parquet(f"{table}/s{k:08d}")

    return save
