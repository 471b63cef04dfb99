"""The token ring that ends a run, replayed over a log of events."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

#: A log of four ranks: in the first lap rank 3 feeds rank 1 before it has the token, so the token returns black; the second returns white.
LOG = [(1, "token", 0, 1), (2, "token", 1, 2), (3, "work", 3, 1), (4, "token", 2, 3), (5, "token", 3, 0), (6, "token", 0, 1), (7, "token", 1, 2), (8, "token", 2, 3), (9, "token", 3, 0)]


def log(spark: SparkSession) -> DataFrame:
    return spark.createDataFrame(LOG, "seq int, what string, src int, dst int")


def event_log(events: DataFrame, p: int) -> DataFrame:
    """A log a user, run_id: purchases are handed over work, between ranks that follow from their ids; every other event passes the token on."""
    before = Window.partitionBy("user_id").orderBy("event_id").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    work = F.col("event_type") == "purchase"
    e = events.select(F.col("user_id").alias("run_id"), "event_id", work.alias("work"), F.row_number().over(before).alias("seq"), F.count_if(~work).over(before).alias("k"))
    src, dst = F.when(F.col("work"), F.col("event_id")).otherwise(F.col("k") - 1), F.when(F.col("work"), F.floor(F.col("event_id") / p)).otherwise(F.col("k"))
    return e.select("run_id", "seq", F.when(F.col("work"), "work").otherwise("token").alias("what"), (src % p).cast("int").alias("src"), (dst % p).cast("int").alias("dst"))


STATE = "laps int, black_laps int, stop_seq int"


def ring_replay(events: DataFrame, p: int) -> DataFrame:
    """laps, black_laps, stop_seq from a log (seq, what, src, dst): one row, or one a run where the log has run_id.

    A sender of work to a lower rank turns black; a black holder blackens the
    token and turns white; a white token back at a white rank 0 ends the run. A
    run is folded by the task that has it, message by message in order: what is
    held is a colour a rank.
    """
    many = "run_id" in events.columns
    log = events.select(*(["run_id"] if many else [F.lit(0).alias("run_id")]), "seq", "what", "src", "dst")
    dealt = log.repartition("run_id").sortWithinPartitions("run_id", "seq")

    def fold(batches):
        run, state = None, None

        def row() -> pd.DataFrame:
            return pd.DataFrame([(run, state["laps"], state["black_laps"], state["stop"])], columns=["run_id", "laps", "black_laps", "stop_seq"]).astype({"stop_seq": "Int32"})

        for pdf in batches:
            for k, seq, what, src, dst in pdf[["run_id", "seq", "what", "src", "dst"]].itertuples(index=False):
                if k != run:
                    if state:
                        yield row()
                    run, state = k, {"black": [False] * p, "token": False, "laps": 0, "black_laps": 0, "stop": None}
                if what == "work":
                    state["black"][src] |= dst < src
                    continue
                state["token"] = src != 0 and (state["token"] or state["black"][src])
                state["black"][src] = False
                if dst == 0:
                    state["laps"] += 1
                    state["black_laps"] += state["token"]
                    if state["stop"] is None and not state["token"] and not state["black"][0]:
                        state["stop"] = seq
        if state:
            yield row()

    out = dealt.mapInPandas(fold, f"run_id {log.schema['run_id'].dataType.simpleString()}, {STATE}")
    return out if many else out.drop("run_id")


def model_log(messages: DataFrame) -> DataFrame:
    """The tokens and the handed over work in the log of model runs, in the order in which they were sent."""
    return messages.where("msg_kind in ('token', 'work')").select("run_id", F.col("seq").cast("int").alias("seq"), F.col("msg_kind").alias("what"), "src", "dst")
