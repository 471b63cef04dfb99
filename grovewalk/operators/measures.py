"""Measures over visits, messages and run summaries: one aggregation and at most one window over p or p * p rows."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def work_share(visits: DataFrame) -> DataFrame:
    """worker, n, share in percent."""
    return visits.groupBy("worker").agg(F.count(F.lit(1)).alias("n")).select("worker", "n", F.round(100 * F.col("n") / F.sum("n").over(Window.partitionBy()), 6).alias("share"))


def share_histogram(shares: DataFrame, width: float = 0.5) -> DataFrame:
    return shares.groupBy(F.floor(F.col("share") / F.lit(width)).cast("long").alias("bucket")).agg(F.count(F.lit(1)).alias("workers"))


def share_span(shares: DataFrame) -> DataFrame:
    q = lambda p: F.percentile("share", F.lit(p))
    return shares.agg(F.round(F.max("share") - F.min("share"), 6).alias("span"), F.round(q(0.75) - q(0.25), 6).alias("iqr"))


def imbalance(shares: DataFrame) -> DataFrame:
    """Largest over mean, and the Gini coefficient, by ranks."""
    r = shares.withColumn("i", F.row_number().over(Window.orderBy("n", "worker")))
    return r.agg(F.round(F.max("n") / F.avg("n"), 6).alias("factor"), F.round(2 * F.sum(F.col("i") * F.col("n")) / (F.count(F.lit(1)) * F.sum("n")) - (F.count(F.lit(1)) + 1) / F.count(F.lit(1)), 6).alias("gini"))


def byte_matrix(messages: DataFrame, p: int, dense: bool = True) -> DataFrame:
    """src, dst, messages, bytes; dense: with the cells in which nothing was sent."""
    m = messages.groupBy("src", "dst").agg(F.count(F.lit(1)).alias("messages"), F.sum("bytes").cast("long").alias("bytes"))
    if not dense:
        return m
    grid = messages.sparkSession.range(p * p).select((F.floor(F.col("id") / p)).cast("int").alias("s"), (F.col("id") % p).cast("int").alias("d"))
    return grid.join(m, (F.col("s") == F.col("src")) & (F.col("d") == F.col("dst")), "left").select(F.col("s").alias("src"), F.col("d").alias("dst"), F.coalesce("messages", F.lit(0)).alias("messages"), F.coalesce("bytes", F.lit(0)).alias("bytes"))


def comm_balance(matrix: DataFrame) -> DataFrame:
    """side (sent, received), factor (largest over mean) and cv (deviation over mean) of the bytes of the workers."""
    out = None
    for side, by in (("sent", "src"), ("received", "dst")):
        t = matrix.groupBy(by).agg(F.sum("bytes").alias("b")).agg(F.round(F.max("b") / F.avg("b"), 6).alias("factor"), F.round(F.stddev_pop("b") / F.avg("b"), 6).alias("cv")).select(F.lit(side).alias("side"), "factor", "cv")
        out = t if out is None else out.unionByName(t)
    return out


def message_totals(messages: DataFrame) -> DataFrame:
    """local, msg_kind with all totals over either: messages, bytes."""
    return messages.cube("local", "msg_kind").agg(F.count(F.lit(1)).alias("messages"), F.sum("bytes").alias("bytes"), F.grouping_id().cast("int").alias("gid"))


def fruitless_streaks(requests: DataFrame) -> DataFrame:
    """src, streaks, longest over requests src, seq, fruitful: runs without a success, by gaps between successes."""
    w = Window.partitionBy("src").orderBy("seq")
    island = requests.withColumn("k", F.sum(F.col("fruitful").cast("int")).over(w.rowsBetween(Window.unboundedPreceding, Window.currentRow)))
    runs = island.where(~F.col("fruitful")).groupBy("src", "k").agg(F.count(F.lit(1)).alias("n"))
    return runs.groupBy("src").agg(F.count(F.lit(1)).alias("streaks"), F.max("n").alias("longest"))


def idle_gaps(visits: DataFrame) -> DataFrame:
    """worker, gaps, idle over visits worker, began, ended (numbers)."""
    w = Window.partitionBy("worker").orderBy("began", "ended")
    gap = F.greatest(F.col("began") - F.lag("ended").over(w), F.lit(0))
    return visits.withColumn("gap", gap).groupBy("worker").agg(F.count_if(F.col("gap") > 0).alias("gaps"), F.coalesce(F.sum("gap"), F.lit(0)).alias("idle"))


def busy_concurrency(visits: DataFrame) -> DataFrame:
    """at, busy: how many workers are busy from each time on. Starts and ends are swept in order; sums of hours run ahead of the hours' own."""
    ends = visits.select(F.explode(F.array(F.struct(F.col("began").alias("at"), F.lit(1).alias("d")), F.struct(F.col("ended").alias("at"), F.lit(-1).alias("d")))).alias("x")).select("x.*")
    at = ends.groupBy("at").agg(F.sum("d").alias("d")).withColumn("hour", F.floor(F.col("at") / 3600))
    hours = at.groupBy("hour").agg(F.sum("d").alias("z")).withColumn("before", F.coalesce(F.sum("z").over(Window.orderBy("hour").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))).select("hour", "before")
    run = F.sum("d").over(Window.partitionBy("hour").orderBy("at").rowsBetween(Window.unboundedPreceding, Window.currentRow))
    return at.join(hours, "hour").select("at", (F.col("before") + run).alias("busy"))


def time_profile(runs: DataFrame) -> DataFrame:
    """p, component, seconds from run summaries."""
    parts = ["callback", "stat", "list", "communication"]
    return runs.select("algorithm", "p", "seed", F.explode(F.array(*[F.struct(F.lit(x).alias("component"), F.col(f"t_{x}").alias("seconds")) for x in parts])).alias("x")).groupBy("algorithm", "p", "x.component").agg(F.round(F.avg("x.seconds"), 6).alias("seconds"))


def speedup(runs: DataFrame, base: str = "cdp") -> DataFrame:
    """algorithm, split, p, speedup over the base at the same p, and whether it is fourfold."""
    mean = runs.groupBy("algorithm", "split", "p").agg(F.avg("run_time").alias("t"))
    b = mean.where(F.col("algorithm") == base).groupBy(F.col("p").alias("bp")).agg(F.avg("t").alias("bt"))
    return mean.where(F.col("algorithm") != base).join(b, F.col("p") == F.col("bp")).select("algorithm", "split", "p", F.round(F.col("bt") / F.col("t"), 6).alias("speedup"), (F.col("bt") / F.col("t") >= 4).alias("fourfold"))


def stability(runs: DataFrame) -> DataFrame:
    """Deviation over mean of run time and bytes over the seeds."""
    cv = lambda c: F.round(F.stddev_pop(c) / F.avg(c), 6)
    return runs.groupBy("algorithm", "split", "p").agg(F.count(F.lit(1)).alias("runs"), cv("run_time").alias("cv_time"), cv("message_bytes").alias("cv_bytes"))


def fewest_workers(runs: DataFrame, tolerance: float = 0.1) -> DataFrame:
    """algorithm, p, run_time, efficiency: the fewest workers within the tolerance of the best time."""
    mean = runs.groupBy("algorithm", "p").agg(F.avg("run_time").alias("t"))
    best = mean.withColumn("best", F.min("t").over(Window.partitionBy("algorithm"))).where(F.col("t") <= F.col("best") * (1 + tolerance))
    one = mean.withColumn("w", F.col("t") * F.col("p")).groupBy("algorithm").agg(F.min("w").alias("w"))
    few = best.groupBy("algorithm").agg(F.min("p").alias("p"), F.min_by("t", "p").alias("t"))
    return few.join(one, "algorithm").select("algorithm", "p", F.round("t", 6).alias("run_time"), F.round(F.col("w") / (F.col("t") * F.col("p")), 6).alias("efficiency"))


def split_stats(splits: DataFrame) -> DataFrame:
    """run_id, splits, mean and median sizes before, kept and given."""
    mean = lambda c: F.round(F.avg(c), 4).alias(c)
    return splits.groupBy("run_id").agg(F.count(F.lit(1)).alias("splits"), mean("len_before"), mean("kept"), mean("given"), F.percentile_approx("given", 0.5).alias("median_given"))


def termination_stats(messages: DataFrame, visits: DataFrame) -> DataFrame:
    """run_id, tokens, black_tokens, last_visit, stopped_at, delay from the logs of runs."""
    m = messages.groupBy("run_id").agg(F.count_if(F.col("msg_kind") == "token").alias("tokens"), F.count_if(F.col("token_colour") == "black").alias("black_tokens"), F.min(F.when(F.col("msg_kind") == "stop", F.col("vtime"))).alias("stopped_at"))
    v = visits.groupBy(F.col("run_id").alias("r")).agg(F.max("vtime").alias("last_visit"))
    return m.join(v, F.col("run_id") == F.col("r")).select("run_id", "tokens", "black_tokens", F.round("last_visit", 6).alias("last_visit"), F.round("stopped_at", 6).alias("stopped_at"), F.round(F.col("stopped_at") - F.col("last_visit"), 6).alias("delay"))


def report_pivot(runs: DataFrame, value: str = "run_time") -> DataFrame:
    """A row for each number of processes, a column for each scheduler and cut: the mean of a measure."""
    names = [f"{a}_{s}" for a in ("cdp", "cdk", "rps", "nfs", "nps") for s in ("random", "half") if not (a in ("cdp", "cdk") and s == "half")]
    r = runs.withColumn("scheduler", F.concat_ws("_", "algorithm", "split"))
    return r.groupBy("p").pivot("scheduler", names).agg(F.round(F.avg(value), 3))


def byte_total(messages: DataFrame) -> DataFrame:
    return messages.agg(F.count(F.lit(1)).alias("messages"), F.sum("bytes").alias("bytes"), F.round(F.log10(F.count(F.lit(1))), 6).alias("log_messages"))


def width_histogram(shares: DataFrame, low: float, high: float, buckets: int) -> DataFrame:
    """Workers in equal buckets between two shares; 0 and buckets + 1 hold what lies outside."""
    return shares.groupBy(F.width_bucket("share", F.lit(low), F.lit(high), F.lit(buckets)).cast("int").alias("bucket")).agg(F.count(F.lit(1)).alias("workers"))
