"""Draws that are pure functions of their arguments, the same in Spark and in SQL engines with md5."""

from pyspark.sql import Column
from pyspark.sql import functions as F


def hex_prefix(x: Column, digits: int) -> Column:
    return F.conv(F.substring(F.md5(x), 1, digits), 16, 10).cast("long")


def draw(*parts) -> Column:
    """A whole number below 2**32 from the parts, joined by `/`; numbers and strings are literals."""
    columns = [p if isinstance(p, Column) else F.lit(str(p)) for p in parts]
    return hex_prefix(F.concat_ws("/", *[c.cast("string") for c in columns]), 8)


def key48(x: Column) -> Column:
    """A 48-bit key of a string."""
    return hex_prefix(x, 12)


def draw_sql(*parts: str) -> str:
    """The same draw in DuckDB's SQL; the parts are SQL expressions."""
    return f"CAST('0x' || substr(md5(concat_ws('/', {', '.join(parts)})), 1, 8) AS BIGINT)"


def key48_sql(x: str) -> str:
    return f"CAST('0x' || substr(md5({x}), 1, 12) AS BIGINT)"
