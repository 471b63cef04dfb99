"""Helpers shared by the training-data operators."""

from __future__ import annotations

from collections.abc import Callable, Iterator

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from grovewalk.operators.walk import checkpoint_dir as ensure_checkpoint_dir
from grovewalk.operators.walk import cut

__all__ = ["cut", "ensure_checkpoint_dir", "load", "named_rows", "row_key", "rows_of"]


def row_key(doc_id: str = "doc_id", text: str = "text", source: str | None = None) -> Column:
    """A never-null key of a document row, 16 bytes; rows equal in id and text (and source) share it, others do not (128 bits of MD5)."""
    columns = [c for c in (doc_id, source, text) if c]
    none = [F.when(F.col(c).isNull(), "0").otherwise("1") for c in columns]
    held = [x for c in columns for x in (F.lit(":"), F.coalesce(F.col(c).cast("string"), F.lit("")))]
    digest = F.unhex(F.md5(F.concat(*none, *held).cast("binary")))
    return F.coalesce(digest, F.lit(b""))  # as Spark need not test it for null, shuffles by it are alike and shared


def named_rows(docs: DataFrame, source: bool = False) -> tuple[DataFrame, Callable[[DataFrame], DataFrame]]:
    """docs with columns c0, c1 ... that clash with no name, and key; and what selects the columns of docs again."""
    at = [f"c{i}" for i in range(len(docs.columns))]
    rows = docs.toDF(*at)
    key = row_key(*[at[docs.columns.index(c)] for c in ("doc_id", "text", "source")[: 2 + source]])
    return rows.withColumn("key", key), lambda df: df.select([F.col(a).alias(c) for a, c in zip(at, docs.columns)])


def rows_of(batches, names: tuple[str, ...], step: int = 256) -> Iterator[tuple]:
    """(slice, column lists) of Arrow batches, a few rows at a time, so that long texts are not all copied at once."""
    for batch in batches:
        for start in range(0, batch.num_rows, step):
            part = batch.slice(start, step)
            yield part, [part.column(part.schema.get_field_index(n)).to_pylist() for n in names]


def load(spark: SparkSession, sf_dir: str, table: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{table}.parquet")
