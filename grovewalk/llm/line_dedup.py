"""Dedup of multi-line chunks whose boundaries follow the content.

A rolling hash over the hashes of a few neighbouring lines chooses where a chunk
ends, so that an insertion shifts no boundary but those beside it. Chunks that
occur more than once anywhere, byte for byte, stay where they come first and go
elsewhere. Repeated passages that lie across chunk boundaries are found by windows
of lines that just exceed PASSAGE_WORDS.
"""

from __future__ import annotations

import hashlib

import pyarrow as pa
import xxhash
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from grovewalk.llm.common import cut, named_rows, row_key, rows_of

#: Lines of the rolling hash.
ROLL = 3
#: A boundary follows a line with one chance in so many.
SPACING = 3
#: A chunk has so many lines at least, unless a text ends.
LEAST_LINES = 2
#: A run of lines of more words is a passage.
PASSAGE_WORDS = 50
_MASK = (1 << 64) - 1


def _turn(h: int, by: int) -> int:
    return (h << by | h >> 64 - by) & _MASK if by else h


def chunk_bounds(lines: list[bytes]) -> list[tuple[int, int, bool]]:
    """(first line, line after the last, whether it may be removed) of each chunk: if it has two lines that are not blank.

    Nothing but the content ends a chunk: lines that give no boundary, as equal
    ones may, are one chunk however many they are.
    """
    out, start, rolled = [], 0, 0
    hashes = list(map(xxhash.xxh3_64_intdigest, lines))
    for i, h in enumerate(hashes):
        rolled = _turn(rolled, 1) ^ h
        if i >= ROLL:
            rolled ^= _turn(hashes[i - ROLL], ROLL)
        if i == len(lines) - 1 or i + 1 - start >= LEAST_LINES and ((rolled * 0x9E3779B97F4A7C15 & _MASK) >> 40) % SPACING == 0:
            out.append((start, i + 1, sum(1 for x in lines[start : i + 1] if x.strip()) >= 2))
            start = i + 1
    return out


def passage_bounds(lines: list[bytes]) -> list[tuple[int, int]]:
    """(first line, line after the last) of the shortest runs of over PASSAGE_WORDS words from each line on, and up to each line.

    Any run of lines with so many words is made up of those inside it, which only
    depend on its own lines.
    """
    n, out = [len(x.split()) for x in lines], set()
    stop = words = 0
    for i in range(len(lines)):
        while stop < len(lines) and words <= PASSAGE_WORDS:
            words += n[stop]
            stop += 1
        if words <= PASSAGE_WORDS:
            break
        if n[i]:
            out.add((i, stop))
        words -= n[i]
    start = words = 0
    for j in range(len(lines)):
        words += n[j]
        while words - n[start] > PASSAGE_WORDS:
            words -= n[start]
            start += 1
        if words > PASSAGE_WORDS and n[j]:
            while not n[start]:
                start += 1
            out.add((start, j + 1))
    return sorted(out)


def _marks(passages: bool):
    """The removable chunks of texts, and with passages the windows of lines: place, lines, kind and 128 bits of hash."""
    names = ["doc_id", "rk", "start", "stop", "passage", "h1", "h2"]
    kinds = [pa.int64(), pa.binary(), pa.int32(), pa.int32(), pa.bool_(), pa.int64(), pa.int64()]

    def run(batches):
        for _, (ids, keys, texts) in rows_of(batches, ("doc_id", "rk", "text")):
            rows = []
            for i, k, t in zip(ids, keys, texts):
                if not t or "\n" not in t and len(t) <= 2 * PASSAGE_WORDS:
                    continue  # a line of its own, too short for a passage
                lines = t.encode().split(b"\n")
                for a, b, whole in chunk_bounds(lines):
                    if whole:
                        rows.append((i, k, a, b, False, hashlib.blake2b(b"\n".join(lines[a:b]), digest_size=16).digest()))
                if passages and len(t) > 2 * PASSAGE_WORDS:
                    rows += [(i, k, a, b, True, hashlib.blake2b(b"\n".join(lines[a:b]), digest_size=16).digest()) for a, b in passage_bounds(lines)]
            *cols, h = zip(*rows) if rows else [()] * 6
            cols += [[int.from_bytes(x[:8], "big", signed=True) for x in h], [int.from_bytes(x[8:], "big", signed=True) for x in h]]
            yield pa.RecordBatch.from_arrays([pa.array(c, kind) for c, kind in zip(cols, kinds)], names=names)

    return run


def marks(docs: DataFrame, passages: bool = False) -> DataFrame:
    """doc_id, rk (the row's key), start, stop (lines), passage (or chunk), h1, h2 of what may be removed."""
    keyed = docs.select("doc_id", row_key().alias("rk"), "text")
    return keyed.mapInArrow(_marks(passages), "doc_id long, rk binary, start int, stop int, passage boolean, h1 long, h2 long")


def repeated(at: DataFrame) -> DataFrame:
    """rk, start, stop, passage, h1, h2 of the marks whose hash occurs more than once, and gone: whether another place keeps it.

    That place has the smallest doc_id (null last); a passage does not repeat itself by overlapping.
    """
    place = F.struct(F.col("doc_id").isNull().alias("none"), "doc_id", "rk", "start")
    rep = at.groupBy("h1", "h2", "passage").agg(F.count(F.lit(1)).alias("n"), F.min(place).alias("first")).where("n > 1")
    rep = rep.select(F.col("h1").alias("g1"), F.col("h2").alias("g2"), F.col("passage").alias("g3"), "first")
    again = at.join(rep, (F.col("h1") == F.col("g1")) & (F.col("h2") == F.col("g2")) & (F.col("passage") == F.col("g3")))
    home = F.col("first.rk").eqNullSafe(F.col("rk")) & F.col("first.doc_id").eqNullSafe(F.col("doc_id"))
    ends = F.col("first.start") + F.when(F.col("passage"), F.col("stop") - F.col("start")).otherwise(1)
    return again.select("rk", "start", "stop", "passage", "h1", "h2", (~(home & (F.col("start") < ends))).alias("gone"))


def unlike(rows: DataFrame, text: str, again: DataFrame) -> DataFrame:
    """g1, g2: hashes that chunks with different bytes share. Only repeated chunks are fetched; all copies of one are compared.

    rows: documents with key and a text column; again: places rk, start, stop, passage, h1, h2.
    """
    wanted = again.where("not passage").groupBy("rk").agg(F.collect_set(F.struct("start", "stop", "h1", "h2")).alias("spans"))
    held = rows.join(wanted, F.col("key") == F.col("rk"))  # the same shuffle of rows as that of the removal

    def run(batches):
        for _, (texts, spans) in rows_of(batches, (text, "spans")):
            found = [(s["h1"], s["h2"], b"\n".join(lines[s["start"] : s["stop"]])) for t, many in zip(texts, spans) for lines in [t.encode().split(b"\n")] for s in many]
            yield pa.RecordBatch.from_arrays([pa.array([f[i] for f in found], kind) for i, kind in enumerate((pa.int64(), pa.int64(), pa.binary()))], names=["g1", "g2", "chunk"])

    same = held.mapInArrow(run, "g1 long, g2 long, chunk binary").groupBy("g1", "g2").agg(F.min("chunk").alias("a"), F.max("chunk").alias("b"))
    return same.where("a <> b").select("g1", "g2")


def beside(chunks: list[tuple[int, int]], passages: list[tuple[int, int]]) -> list[tuple[int, int]]:
    """The chunks, and the lines of the passages outside them as runs, in order. Chunks do not overlap."""
    out, k, done = sorted(chunks), 0, 0
    cuts = list(out)
    for a, b in sorted(passages):
        a = max(a, done)
        while a < b:
            while k < len(cuts) and cuts[k][1] <= a:
                k += 1
            end = min(b, cuts[k][0]) if k < len(cuts) else b
            if a < end:
                if out and len(out) > len(cuts) and out[-1][1] == a:
                    out[-1] = (out[-1][0], end)
                else:
                    out.append((a, end))
            a = max(end, cuts[k][1]) if k < len(cuts) and end == cuts[k][0] else end
        done = max(done, b)
    return sorted(out)


def _joined(batches):
    kind = pa.list_(pa.struct([("start", pa.int32()), ("stop", pa.int32())]))
    for part, (spans,) in rows_of(batches, ("spans",)):
        rows = [beside([(x["start"], x["stop"]) for x in s if not x["passage"]], [(x["start"], x["stop"]) for x in s if x["passage"]]) for s in spans]
        yield pa.RecordBatch.from_arrays([part.column(0), pa.array([[{"start": a, "stop": b} for a, b in r] for r in rows], kind)], names=["rk", "spans"])


def removals(docs: DataFrame, rows: DataFrame, text: str, passages: bool = False) -> DataFrame:
    """rk, spans: the lines [start, stop) that each document loses, in order. Equal rows have one entry."""
    again = cut(repeated(marks(docs, passages)))  # small beside the texts; what follows uses it twice
    bad = unlike(rows, text, again)
    # no two texts with one cryptographic hash of 128 bits are known: next to nothing to broadcast, and copies of a hot chunk stay where they are
    again = again.join(F.broadcast(bad), ~F.col("passage") & (F.col("h1") == F.col("g1")) & (F.col("h2") == F.col("g2")), "left_anti")
    found = again.where("gone").groupBy("rk").agg(F.collect_set(F.struct("start", "stop", "passage")).alias("spans"))
    return found.mapInArrow(_joined, "rk binary, spans array<struct<start:int,stop:int>>")


def _kept_lines(text: Column) -> Column:
    """The text without its spans."""
    lines = F.split(text, "\n", -1)
    earlier = F.concat(F.array(F.struct(F.lit(0).alias("start"), F.lit(0).alias("stop"))), F.col("spans"))
    # for each span: the lines kept before it, then its own; what lies behind the last is kept
    keep = F.flatten(F.zip_with(F.col("spans"), F.slice(earlier, 1, F.size("spans")), lambda s, e: F.concat(F.array_repeat(F.lit(True), s["start"] - e["stop"]), F.array_repeat(F.lit(False), s["stop"] - s["start"]))))
    return F.array_join(F.filter(F.zip_with(lines, keep, lambda x, k: F.when(F.coalesce(k, F.lit(True)), x)), lambda x: x.isNotNull()), "\n")


def without_repeats(docs: DataFrame, passages: bool = False, counts: bool = True) -> DataFrame:
    """docs, all columns and rows, with repeated chunks removed from text, and with counts n_lines, n_removed_lines, n_removed_chunks.

    With passages, so do all lines of a run of over PASSAGE_WORDS words that lies
    elsewhere before, whatever the chunks; each run of such lines outside removed
    chunks counts as one chunk. Passages are told apart by 128 bits of a
    cryptographic hash, chunks by their bytes.

    The first place of a chunk is that with the smallest doc_id (null last), then
    the first in the text. What is left of a text are its other lines, as they
    were; a text of which all goes is empty. Null texts stay null with 0 lines, and
    empty ones are one line. Rows equal in doc_id and text are one document and
    stay alike. With counts, the three names replace columns of docs that have
    them; without, all columns stay.
    """
    extra = ["n_lines", "n_removed_lines", "n_removed_chunks"]
    docs = docs.select([F.col(f"`{c}`") for c in docs.columns if not counts or c not in extra])
    rows, _ = named_rows(docs)
    at = f"c{docs.columns.index('text')}"
    gone = removals(docs.select("doc_id", "text"), rows, at, passages)
    done = rows.join(gone, F.col("key") == F.col("rk"), "left")
    text = F.when(F.col("spans").isNull(), F.col(at)).otherwise(_kept_lines(F.col(at)))
    n = F.coalesce(F.length(at) - F.length(F.translate(F.col(at), "\n", "")) + 1, F.lit(0))
    removed = F.coalesce(F.aggregate("spans", F.lit(0), lambda a, s: a + s["stop"] - s["start"]), F.lit(0))
    many = [n.cast("long"), removed.cast("long"), F.coalesce(F.size("spans"), F.lit(0)).cast("long")]
    return done.select(*[(text if f"c{i}" == at else F.col(f"c{i}")).alias(c) for i, c in enumerate(docs.columns)], *[c.alias(x) for c, x in zip(many, extra) if counts])
