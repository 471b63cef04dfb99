"""Mixing sources to target weights: DataFrame operations only.

Every document gets a hash-random key. Keys are cut into equal ranges, as many as
the largest source needs; sums of the ranges are added up in a tree of at most
256 children a node, and a window inside each range finishes the prefix sums, so
that no task ever holds more than a range or a node. A source's budget is then a
number of whole passes over it and an exact cut in the last pass.
"""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from grovewalk.llm.common import cut, named_rows, row_key

#: The words of a text.
WORD = r"[^\x20\x09-\x0D]+"
#: Weights of the sources in code point order, repeating.
WEIGHTS = (1, 2, 3)
#: A source gives at most so many times its size.
MOST_PASSES = 3
KEY_BITS = 60
NODE_BITS = 8
#: Up to so many sources their plan is broadcast; beyond, it is joined by a shuffle.
BROADCAST_SOURCES = 10_000
#: Equal rows are told apart again in blocks of so many.
COPIES = 10_000


def word_count(text: Column) -> Column:
    return F.regexp_count(F.coalesce(text, F.lit("")), F.lit(WORD)).cast("long")


def random_key(doc_id: Column, text: Column, seed: int) -> Column:
    """A 60-bit number from the document's id and text, so that ids that are null or repeat are dealt evenly; null counts as empty."""
    whole = F.concat(F.lit(f"{seed}:"), F.coalesce(doc_id.cast("string"), F.lit("")), F.lit(":"), F.md5(F.coalesce(text, F.lit("")).cast("binary")))
    return F.conv(F.substring(F.md5(whole), 1, 15), 16, 10).cast("long")


def source_targets(totals: DataFrame, share: float = 1.0) -> DataFrame:
    """source, sid, weight, source_size, target from source, source_size.

    Targets are min(3 sizes, weight x level), where the level makes them share
    all sizes: what capped sources cannot give goes to the others by weight. The
    windows run over one row a source.
    """
    by_name, by_need = Window.orderBy(F.col("source").asc_nulls_last()), Window.orderBy("full_at", "sid")
    t = totals.withColumn("sid", F.row_number().over(by_name))
    t = t.withColumn("weight", F.element_at(F.array(*map(F.lit, WEIGHTS)), (F.col("sid") - 1) % len(WEIGHTS) + 1).cast("double"))
    t = t.withColumn("most", (MOST_PASSES * F.col("source_size")).cast("double")).withColumn("full_at", F.col("most") / F.col("weight"))
    everything = Window.partitionBy()
    before = by_need.rowsBetween(Window.unboundedPreceding, -1)
    t = t.withColumn("total", share * F.sum("source_size").over(everything))
    t = t.withColumn("level", (F.col("total") - F.coalesce(F.sum("most").over(before), F.lit(0.0))) / (F.sum("weight").over(everything) - F.coalesce(F.sum("weight").over(before), F.lit(0.0))))
    t = t.withColumn("level", F.min(F.when(F.col("level") <= F.col("full_at"), F.struct("full_at", "sid", "level"))).over(everything)["level"])
    return t.select("source", "sid", "weight", "source_size", F.least("most", F.coalesce(F.col("weight") * F.col("level"), F.col("most"))).alias("target"))


def _before(sums: DataFrame, bits: int) -> DataFrame:
    """sid, bucket, z with the sum of z over the smaller buckets of the sid, as before."""
    if bits <= NODE_BITS:
        w = Window.partitionBy("sid").orderBy("bucket").rowsBetween(Window.unboundedPreceding, -1)
        return sums.withColumn("before", F.coalesce(F.sum("z").over(w), F.lit(0)))
    up = sums.withColumn("up", F.shiftright("bucket", NODE_BITS))
    nodes = _before(up.groupBy("sid", F.col("up").alias("bucket")).agg(F.sum("z").alias("z")), bits - NODE_BITS)
    w = Window.partitionBy("sid", "up").orderBy("bucket").rowsBetween(Window.unboundedPreceding, -1)
    nodes = nodes.select("sid", F.col("bucket").alias("up"), F.col("before").alias("above"))
    return up.join(nodes, ["sid", "up"]).select("sid", "bucket", "z", (F.col("above") + F.coalesce(F.sum("z").over(w), F.lit(0))).alias("before"))


def mix(docs: DataFrame, seed: int = 11, rows_per_range: int | None = None) -> DataFrame:
    """One row a document: doc_id, row_key, size, source_size, target, taken (words, repeats counted).

    Null texts have size 0; a null source is a source of its own, last in order.
    Rows equal in id, text and source are documents of their own, one after the other in
    the order of a source; they are counted before anything else and told apart
    at the end. An empty table gives an empty result; where no document has a word
    all targets are 0. Other columns are ignored.
    """
    placed = _placed(docs, seed, rows_per_range)
    # equal rows again: blocks of them first, so that no row makes more than a block
    blocks = placed.withColumn("block", F.explode(F.sequence(F.lit(0).cast("long"), F.floor((F.col("copies") - 1) / COPIES))))
    nth = F.col("block") * COPIES + F.col("nth")
    ends = F.least(F.col("copies"), (F.col("block") + 1) * COPIES) - F.col("block") * COPIES - 1
    each = blocks.withColumn("nth", F.explode(F.sequence(F.lit(0).cast("long"), ends)))
    return each.select("doc_id", "row_key", "size", "source_size", "target", _taken(F.col("before") + nth * F.col("size")).alias("taken"))


def _taken(at: Column) -> Column:
    """Words taken of a document that has so many words before it."""
    return (F.col("passes") * F.col("size") + F.greatest(F.lit(0), F.least(F.col("size"), F.col("rest") - at))).cast("long")


def _placed(docs: DataFrame, seed: int, rows_per_range: int | None) -> DataFrame:
    """One row for all equal rows: copies, before (words of its source before the first of them), and the plan of its source."""
    spark = docs.sparkSession
    base = docs.select("doc_id", "source", word_count(F.col("text")).alias("size"), random_key(F.col("doc_id"), F.col("text"), seed).alias("key"), row_key(source="source").alias("row_key"))
    base = cut(base.groupBy("row_key").agg(*[F.first(c).alias(c) for c in ("doc_id", "source", "size", "key")], F.count(F.lit(1)).alias("copies")))
    totals = base.groupBy("source").agg(F.sum(F.col("size") * F.col("copies")).alias("source_size"), F.count(F.lit(1)).alias("n"))
    plan = cut(source_targets(totals.select("source", "source_size", "n")))
    seen = totals.agg(F.max("n").alias("most"), F.count(F.lit(1)).alias("sources"), F.sum("n").alias("n")).first()
    most, sources = seen["most"] or 0, seen["sources"]
    # ranges of a few dozen rows on small inputs, up to 50,000 on large ones: several for each task
    rows_per_range = rows_per_range or min(50_000, max(32, (seen["n"] or 0) // (8 * int(spark.conf.get("spark.sql.shuffle.partitions")))))
    bits = min(KEY_BITS, max(0, math.ceil(math.log2(max(1, most / rows_per_range)))))

    budget = F.round("target").cast("long")
    plan = plan.withColumn("passes", F.when(F.col("source_size") > 0, F.floor(budget / F.col("source_size"))).otherwise(0).cast("long"))
    plan = plan.withColumn("rest", budget - F.col("passes") * F.col("source_size")).withColumnRenamed("source", "its_source")
    plan = F.broadcast(plan) if sources <= BROADCAST_SOURCES else plan
    rows = base.join(plan, F.col("source").eqNullSafe(F.col("its_source"))).withColumn("bucket", F.shiftright("key", KEY_BITS - bits) if bits else F.lit(0).cast("long"))
    words = F.col("size") * F.col("copies")
    starts = _before(rows.groupBy("sid", "bucket").agg(F.sum(words).alias("z")), bits).select("sid", "bucket", F.col("before").alias("start"))
    inside = Window.partitionBy("sid", "bucket").orderBy("key", "size", "row_key").rowsBetween(Window.unboundedPreceding, -1)
    return rows.withColumn("inside", F.coalesce(F.sum(words).over(inside), F.lit(0))).join(starts, ["sid", "bucket"]).withColumn("before", F.col("start") + F.col("inside"))


def mixed_documents(docs: DataFrame, seed: int = 11) -> DataFrame:
    """The mix itself, with the columns of docs: each document as often as it is taken, the last time perhaps its first words only.

    Rows of which nothing is taken are left out, those without a word among them.
    Which of several equal rows is cut is not fixed.
    """
    plan = _placed(docs, seed, None).where("size > 0").select(F.col("row_key").alias("rk"), "size", "before", "copies", "passes", "rest")
    rows, back = named_rows(docs, source=True)
    at = f"c{docs.columns.index('text')}"
    rows = rows.join(plan, F.col("key") == F.col("rk"))
    # equal rows are numbered inside their key, by which the join has sorted them
    nth = F.count(F.lit(1)).over(Window.partitionBy("key").rowsBetween(Window.unboundedPreceding, Window.currentRow)) - 1
    rows = rows.withColumn("nth", nth).withColumn("each", _taken(F.col("before") + F.col("nth") * F.col("size"))).where("each > 0")
    rows = rows.withColumn("pass", F.explode(F.sequence(F.lit(1), F.ceil(F.col("each") / F.col("size")).cast("int"))))
    words = F.least(F.col("size"), F.col("each") - (F.col("pass") - 1) * F.col("size")).cast("int")
    pieces = F.regexp_extract_all(F.col(at), F.lit(r"[\x20\x09-\x0D]*" + WORD), F.lit(0))
    text = F.when(words >= F.col("size"), F.col(at)).otherwise(F.array_join(F.slice(pieces, 1, words), ""))
    return back(rows.withColumn(at, text))
