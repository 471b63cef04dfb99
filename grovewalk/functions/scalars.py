"""Scalar functions on paths, names and times, and their SQL names."""

from __future__ import annotations

from pyspark.sql import Column, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.functions import pandas_udf


def dirname(p: Column) -> Column:
    return F.regexp_replace(p, "/?[^/]*$", "")


def basename(p: Column) -> Column:
    return F.substring_index(p, "/", -1)


def extension(p: Column) -> Column:
    return F.lower(F.regexp_extract(basename(p), r"\.([^.]+)$", 1))


def url_path(u: Column) -> Column:
    return F.regexp_replace(F.regexp_replace(F.regexp_replace(u, "^[a-z]+://[^/?#]*", ""), "[?#].*$", ""), "/$", "")


def age_bucket(mtime: Column, now: Column) -> Column:
    days = F.datediff(now, mtime)
    return F.when(days <= 7, "week").when(days <= 31, "month").when(days <= 366, "year").otherwise("older")


def months_of_age(t: Column, now: Column) -> Column:
    """Whole months from the month of a time to a time."""
    return F.floor(F.months_between(now, F.date_trunc("month", t))).cast("int")


def due(t: Column, days: int) -> Column:
    """The time so many days later."""
    return t + F.make_dt_interval(F.lit(days))


def gini(x: Column) -> Column:
    """The Gini coefficient of a group's values, as a grouped pandas UDF."""
    import numpy as np
    import pandas as pd

    def of(v: pd.Series) -> float:
        v = np.sort(v.dropna().to_numpy(float))
        n = len(v)
        return float(2 * (np.arange(1, n + 1) * v).sum() / (n * v.sum()) - (n + 1) / n) if n and v.sum() else 0.0

    of.__annotations__ = {"v": pd.Series, "return": float}
    return pandas_udf(of, "double")(x)


def register(spark: SparkSession) -> None:
    """SQL names: msg_cost(units, alpha, beta), hop_distance(machine, machine), draw(text), and the table functions segments(size, piece) and list_children(path), the latter of folders that all executors can open."""
    from pyspark.sql.functions import udtf

    from grovewalk.protocol.sim import hop_distance

    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION msg_cost(units DOUBLE, alpha DOUBLE, beta DOUBLE) RETURNS DOUBLE RETURN alpha + units * beta")
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION draw(parts STRING) RETURNS BIGINT RETURN cast(conv(substring(md5(parts), 1, 8), 16, 10) as bigint)")
    spark.udf.register("hop_distance", lambda a, b: hop_distance(a, b), "int")

    @udtf(returnType="seg int, bytes bigint")
    class Segments:
        def eval(self, size: int, piece: int):
            for i in range(max(1, -(-size // piece))):
                yield i, min(piece, size - i * piece)

    spark.udtf.register("segments", Segments)

    @udtf(returnType="name string, kind string, size bigint")
    class ListChildren:
        def eval(self, path: str):
            import os

            with os.scandir(path) as found:
                for e in sorted(found, key=lambda e: e.name):
                    kind = "link" if e.is_symlink() else "dir" if e.is_dir() else "file"
                    yield e.name, kind, e.stat(follow_symlinks=False).st_size if kind == "file" else 0

    spark.udtf.register("list_children", ListChildren)
