"""Built-in operations on visited nodes: search, index, duplicates, copy plans; and the surfaces for a user's own."""

from __future__ import annotations

from collections.abc import Callable, Iterator

import pandas as pd
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F


def visit_with(walked: DataFrame, name: str, visitor: Column) -> DataFrame:
    """The visitor as a column expression or pandas UDF over the node's columns, evaluated in the scan of the walk's result."""
    return walked.withColumn(name, visitor)


def visit_partitions(walked: DataFrame, fn: Callable[[Iterator[pd.DataFrame]], Iterator[pd.DataFrame]], schema: str) -> DataFrame:
    """The visitor as a function over batches, for work on contents."""
    return walked.mapInPandas(fn, schema)


def search_passages(docs: DataFrame, passages: DataFrame, block_bytes: int = 32_000_000) -> DataFrame:
    """doc_id, item_id where a document contains a passage whole.

    All passages of a block are sought in one pass over a text, by an automaton.
    Passages are shipped in blocks of bounded size, each a pass over the documents;
    empty and null ones are found nowhere.
    """
    import pyarrow as pa

    some = passages.where("text is not null and text <> ''").select("item_id", "text")
    total = some.agg(F.sum(F.octet_length("text"))).first()[0] or 0
    blocks = -(-total // block_bytes) or 1
    out = None
    for k in range(blocks):
        items: dict[str, list[int]] = {}
        for r in some.where(F.pmod(F.xxhash64("item_id"), F.lit(blocks)) == k).collect():
            items.setdefault(r["text"], []).append(r["item_id"])

        def seek(batches, items=items):
            import ahocorasick

            automaton = ahocorasick.Automaton()
            for text, ids in items.items():
                automaton.add_word(text, ids)
            automaton.make_automaton()
            for batch in batches:
                found = []
                for i, t in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist()):
                    if t and items:
                        found += {(i, x) for _, ids in automaton.iter(t) for x in ids}
                yield pa.RecordBatch.from_arrays([pa.array([a for a, _ in found], pa.int64()), pa.array([b for _, b in found], pa.int64())], names=["doc_id", "item_id"])

        hits = docs.select("doc_id", "text").mapInArrow(seek, "doc_id long, item_id long")
        out = hits if out is None else out.unionByName(hits)
    return out


def duplicate_content(docs: DataFrame) -> DataFrame:
    """md5, copies, first for texts that occur more than once."""
    return docs.groupBy(F.md5("text").alias("md5")).agg(F.count(F.lit(1)).alias("copies"), F.min("doc_id").alias("first")).where("copies > 1")


def index_tokens(docs: DataFrame, least: int = 2) -> DataFrame:
    """token, documents, occurrences, first_doc: postings in brief, tokens in at least so many documents."""
    words = docs.select("doc_id", F.explode(F.split(F.lower("text"), "[^a-z]+")).alias("token")).where("token <> ''")
    per = words.groupBy("token", "doc_id").agg(F.count(F.lit(1)).alias("n"))
    return per.groupBy("token").agg(F.count(F.lit(1)).alias("documents"), F.sum("n").alias("occurrences"), F.min("doc_id").alias("first_doc")).where(F.col("documents") >= least)


def attach(nodes: DataFrame, meta: DataFrame, node_key: str, meta_key: str, how: str = "left") -> DataFrame:
    """Nodes with the columns of a metadata table."""
    return nodes.join(meta.withColumnRenamed(meta_key, "meta_key"), F.col(node_key) == F.col("meta_key"), how).drop("meta_key")


def _slot(t: Column, kind, width: int) -> Column:
    """The span of time, or of numbers, in which a value lies; null stays null."""
    return F.floor((F.unix_seconds(t.cast("timestamp")) if kind in ("timestamp", "timestamp_ntz", "date") else t.cast("double")) / width).cast("long")


def as_of(left: DataFrame, events: DataFrame, key: str, at: str, ts: str, width: int = 86_400) -> DataFrame:
    """Each row of left with the last event of its key at or before its time.

    Both are cut into spans of time; one pass over a key's span, sorted, finds the
    event inside it, and the last events of the spans before are carried on over a
    row a span, so that a hot key is as many tasks as it has spans.
    """
    payload = [c for c in events.columns if c != key]
    event = events.select(F.struct(*payload).alias("x")).schema["x"].dataType
    rows = left.select(F.col(key), F.col(at).alias("_t"), F.lit(1).alias("_side"), F.struct(*left.columns).alias("_row"), F.lit(None).cast(event).alias("_event"))
    seen = events.select(F.col(key), F.col(ts).alias("_t"), F.lit(0).alias("_side"), F.lit(None).cast(rows.schema["_row"].dataType).alias("_row"), F.struct(*payload).alias("_event"))
    kind = left.schema[at].dataType.typeName()
    both = rows.unionByName(seen).withColumn("_slot", _slot(F.col("_t"), kind, width))
    inside = Window.partitionBy(key, "_slot").orderBy("_t", "_side").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    spans = both.groupBy(F.col(key).alias("_key"), F.col("_slot").alias("_at")).agg(F.max_by("_event", F.when(F.col("_side") == 0, F.col("_t"))).alias("_own"))
    earlier = Window.partitionBy("_key").orderBy("_at").rowsBetween(Window.unboundedPreceding, -1)
    spans = spans.select("_key", "_at", F.last("_own", ignorenulls=True).over(earlier).alias("_before"))
    out = both.withColumn("_last", F.last("_event", ignorenulls=True).over(inside)).where("_side = 1")
    out = out.join(spans, F.col(key).eqNullSafe(F.col("_key")) & F.col("_slot").eqNullSafe(F.col("_at")), "left").withColumn("_last", F.coalesce("_last", "_before"))
    return out.select("_row.*", *[F.col(f"_last.{c}").alias(f"event_{c}" if c in left.columns else c) for c in payload])


def snapshot_diff(a: DataFrame, b: DataFrame) -> dict[str, DataFrame]:
    """Rows that came, went and stayed between two snapshots."""
    return {"added": b.exceptAll(a), "removed": a.exceptAll(b), "kept": a.intersect(b)}


def exactly_once(visits: DataFrame, nodes: DataFrame) -> DataFrame:
    """One row: missing and extra visits; both are 0 if every node was visited once."""
    v, n = visits.select("node_id"), nodes.select("node_id")
    return n.exceptAll(v).agg(F.count(F.lit(1)).alias("missing")).crossJoin(v.exceptAll(n).agg(F.count(F.lit(1)).alias("extra")))


def copy_plan(walked_paths: DataFrame, target: str, seg_bytes: int = 1 << 20) -> DataFrame:
    """source, destination, offset, bytes: what a copy of all files has to do, large files in segments."""
    files = walked_paths.where("kind = 'file'").withColumn("source", F.array_join("path", "/"))
    n = F.greatest(F.ceil(F.col("size") / seg_bytes), F.lit(1)).cast("int")
    s = files.select("source", "size", F.explode(F.sequence(F.lit(0), n - 1)).alias("seg"))
    at = F.col("seg").cast("long") * seg_bytes
    return s.select("source", F.concat(F.lit(target + "/"), "source").alias("destination"), at.alias("offset"), F.least(F.lit(seg_bytes).cast("long"), F.col("size") - at).alias("bytes"))


def tree_stats(walked: DataFrame) -> DataFrame:
    """One row: nodes, files, bytes, height."""
    return walked.agg(F.count(F.lit(1)).alias("nodes"), F.count_if(F.col("kind") == "file").alias("files"), F.sum("size").alias("bytes"), F.max("depth").alias("height"))


def recent_activity(events: DataFrame, key: str, seconds_of: Column, span: int = 3600) -> DataFrame:
    """Events with n: how many of the same key lie within the span before, themselves included.

    Every event is seen in its own span of time and in the next one, which needs
    it to count back: two rows an event, and a task a key and span.
    """
    own = F.floor(seconds_of / span).cast("long")
    twice = events.withColumns({"_s": seconds_of, "_own": own}).withColumn("_slot", F.explode(F.array(F.col("_own"), F.col("_own") + 1)))
    back = Window.partitionBy(key, "_slot").orderBy("_s").rangeBetween(-span, 0)
    return twice.withColumn("n", F.count(F.lit(1)).over(back)).where("_slot = _own").drop("_s", "_own", "_slot")
