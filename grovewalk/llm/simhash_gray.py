"""SimHash near-dedup by a hierarchical index in Gray order.

Distinct fingerprints are sorted by Gray rank, in two orders: as they are, and with
their halves exchanged. Runs of neighbours are blocks, runs of blocks nodes, up to
one root an order; each node has the bits that all below it share. The index is
joined with itself from the roots down: two nodes whose shared bits differ too much
are left with all below them. What differs in at most 3 bits differs in at most one
bit of one of its halves, so in the order that begins with that half a descent may
spend one difference on the leading half and three in all: of 2^k blocks about k + 1
are left to compare with a block, and that by a tree of the same kind inside it.
"""

from __future__ import annotations

import itertools

import numpy as np
import pyarrow as pa
import xxhash
from pyspark import TaskContext
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from grovewalk.llm.common import cut, named_rows, row_key, rows_of
from grovewalk.llm.components import components, local_labels

SHINGLE = 3
SEED = 42
DISTANCE = 3
#: Fingerprints a block, and blocks a range of the sort.
BLOCK, RANGE = 8192, 16
#: Neighbours that make a node: inside a block, and above blocks (a power of two).
FAN_OUT, NODE_BITS = 8, 3
#: Fingerprints that search a block's tree together.
TOGETHER = 512
_LOWER = bytes.maketrans(b"ABCDEFGHIJKLMNOPQRSTUVWXYZ", b"abcdefghijklmnopqrstuvwxyz")
_LEADING = 0xFFFFFFFF00000000


def fingerprint(text: str | None) -> int:
    """64 bits, each set where over half of the shingles' hashes have it; 0 without words."""
    words = (text or "").encode().translate(_LOWER).split()
    if not words:
        return 0
    shingles = map(b" ".join, zip(*(words[i:] for i in range(SHINGLE)))) if len(words) >= SHINGLE else iter([b" ".join(words)])
    digest, total, n = xxhash.xxh64_digest, np.zeros(64, np.int64), 0
    while part := b"".join([digest(s, SEED) for s in itertools.islice(shingles, 1 << 16)]):
        bits = np.unpackbits(np.frombuffer(part, np.uint8).reshape(-1, 8), axis=1)
        total += bits.sum(axis=0, dtype=np.uint32)
        n += len(bits)
    return int.from_bytes(np.packbits(2 * total > n).tobytes(), "big")


def _fingerprints(batches):
    for part, (texts,) in rows_of(batches, ("text",)):
        fps = np.array([fingerprint(t) for t in texts], np.uint64).view(np.int64)
        yield pa.RecordBatch.from_arrays([part.column(0), part.column(2), pa.array(fps)], names=["doc_id", "row_key", "fp"])


def fingerprints(docs: DataFrame) -> DataFrame:
    """doc_id, row_key, fp (the 64 bits as a signed long) of every row."""
    return docs.select("doc_id", "text", row_key().alias("row_key")).mapInArrow(_fingerprints, "doc_id long, row_key binary, fp long")


def gray_rank(fp: np.ndarray) -> np.ndarray:
    """Positions in the Gray code, neighbours of which differ in one bit."""
    rank = fp.copy()
    for s in (1, 2, 4, 8, 16, 32):
        rank ^= rank >> np.uint64(s)
    return rank


class GrayTree:
    """The index over one block: fingerprints in Gray order, nodes over runs of FAN_OUT, one root.

    levels[0] holds the fingerprints, levels[-1] the root. A node's mask has the bits
    on which everything below agrees, its pattern their values.
    """

    def __init__(self, fp: np.ndarray):
        self.order = np.argsort(gray_rank(fp), kind="stable")
        fp = fp[self.order]
        self.levels = [(fp, np.full(len(fp), ~np.uint64(0)))]
        while len(self.levels[-1][0]) > 1:
            pattern, mask = self.levels[-1]
            start = np.arange(0, len(pattern), FAN_OUT)
            same = ~(np.bitwise_or.reduceat(pattern, start) ^ np.bitwise_and.reduceat(pattern, start)) & np.bitwise_and.reduceat(mask, start)
            self.levels.append((pattern[start] & same, same))
        #: Nodes met and nodes left with all below them, by level, over all searches.
        self.met, self.left = np.zeros(len(self.levels), np.int64), np.zeros(len(self.levels), np.int64)

    def search(self, fp: np.ndarray, distance: int, leading: int = 64) -> tuple[np.ndarray, np.ndarray]:
        """Pairs (query, row) that differ in at most `distance` bits, at most `leading` of them in the leading half."""
        q, node = np.arange(len(fp)), np.zeros(len(fp), np.int64)
        for k in range(len(self.levels) - 1, -1, -1):
            pattern, mask = self.levels[k]
            if k < len(self.levels) - 1:
                child = (node[:, None] * FAN_OUT + np.arange(FAN_OUT)).ravel()
                q = np.repeat(q, FAN_OUT)
                inside = child < len(pattern)
                q, node = q[inside], child[inside]
            apart = (fp[q] ^ pattern[node]) & mask[node]
            keep = np.bitwise_count(apart) <= distance
            if leading < distance:
                keep &= np.bitwise_count(apart & np.uint64(_LEADING)) <= leading
            self.met[k] += len(q)
            self.left[k] += len(q) - keep.sum()
            q, node = q[keep], node[keep]
        return q, self.order[node]


def linked(a: np.ndarray, b: np.ndarray, distance: int, leading: int = 64) -> tuple[np.ndarray, np.ndarray]:
    """Edges between fingerprints of two blocks (or of one, given twice) that join what is linked: each with the first of its component."""
    own = a is b
    tree, fp = GrayTree(b), a if own else np.concatenate([a, b])
    label, base = np.arange(len(fp)), 0 if own else len(a)
    for at in range(0, len(a), TOGETHER):
        q, row = tree.search(a[at : at + TOGETHER], distance, leading)
        q, row = q + at, row + base
        new = label[q] != label[row]
        if new.any():
            label = local_labels(len(fp), label, q[new], row[new])
    moved = np.flatnonzero(label != np.arange(len(fp)))
    return fp[moved], fp[label[moved]]


def _turned(fp: Column, order: Column) -> Column:
    """The fingerprint, or in order 1 with its halves exchanged."""
    return F.when(order == 0, fp).otherwise(F.shiftleft(fp, 32).bitwiseOR(F.shiftrightunsigned(fp, 32)))


def _rank(fp: Column) -> Column:
    """Place in the Gray code, as a signed number that sorts like it."""
    for s in (1, 2, 4, 8, 16, 32):
        fp = fp.bitwiseXOR(F.shiftrightunsigned(fp, s))
    return fp.bitwiseXOR(F.lit(-(1 << 63)))


def _block(order: int, place: int, fp: np.ndarray) -> tuple:
    same = ~(np.bitwise_or.reduce(fp) ^ np.bitwise_and.reduce(fp))
    signed = np.array([same, fp[0] & same], np.uint64).view(np.int64)
    return order, place, int(signed[0]), int(signed[1]), fp.tobytes()


def _blocks(size: int):
    kinds = [pa.int32(), pa.int64(), pa.int64(), pa.int64(), pa.binary()]

    def run(batches):
        """Cuts a sorted range into blocks of one order each; place: blocks in Gray order, ranges apart."""
        place, held = TaskContext.get().partitionId() << 32, np.zeros((0, 2), np.int64)

        def cut_off(rows: np.ndarray, last: bool) -> tuple[list[tuple], np.ndarray]:
            nonlocal place
            out = []
            while len(rows):
                n = int(min(size, np.searchsorted(rows[:, 0], rows[0, 0], "right")))
                if n < size and n == len(rows) and not last:
                    break
                out.append(_block(int(rows[0, 0]), place, np.ascontiguousarray(rows[:n, 1]).view(np.uint64)))
                place, rows = place + 1, rows[n:]
            return out, rows

        def table(rows: list[tuple]) -> pa.RecordBatch:
            return pa.RecordBatch.from_arrays([pa.array([r[i] for r in rows], kind) for i, kind in enumerate(kinds)], names=["o", "place", "same", "pattern", "held"])

        for batch in batches:
            held = np.concatenate([held, np.stack([batch.column(i).to_numpy(zero_copy_only=False).astype(np.int64) for i in range(2)], axis=1)])
            out, held = cut_off(held, False)
            if out:
                yield table(out)
        out, _ = cut_off(held, True)
        if out:
            yield table(out)

    return run


def _apart(suffix: str = "o_") -> Column:
    """The shared bits in which two nodes differ."""
    return F.col("pattern").bitwiseXOR(F.col(f"{suffix}pattern")).bitwiseAND(F.col("same")).bitwiseAND(F.col(f"{suffix}same"))


def near_blocks(heads: DataFrame, distance: int = DISTANCE) -> DataFrame:
    """o, a, b: the pairs of blocks (places, a <= b) that may hold what is linked, by descent from the roots of both orders.

    heads: o, place, same, pattern of the blocks. A level's nodes are joined by
    their parents; what the shared bits rule out goes no further.
    """
    ranges = heads.agg(F.max(F.shiftright("place", 32)).alias("r"), F.max(F.col("place").bitwiseAND(0xFFFFFFFF)).alias("s")).first()
    if ranges["r"] is None:
        return heads.select("o", F.col("place").alias("a"), F.col("place").alias("b"))
    inside = int(ranges["s"]).bit_length()
    levels = [heads.withColumn("node", F.shiftleft(F.shiftright("place", 32), inside).bitwiseOR(F.col("place").bitwiseAND(0xFFFFFFFF)))]
    for _ in range(-(-(inside + int(ranges["r"]).bit_length()) // NODE_BITS)):
        below = levels[-1].groupBy("o", F.shiftright("node", NODE_BITS).alias("node"))
        level = below.agg(F.bit_or("pattern").alias("any"), F.bit_and("pattern").alias("all"), F.bit_and("same").alias("same"))
        same = F.bitwise_not(F.col("any").bitwiseXOR(F.col("all"))).bitwiseAND(F.col("same"))
        levels.append(cut(level.select("o", "node", same.alias("same"), F.col("all").bitwiseAND(same).alias("pattern"))))
    lead = F.lit(_LEADING - (1 << 64))
    may = (F.bit_count(_apart()) <= distance) & (F.bit_count(_apart().bitwiseAND(lead)) <= distance // 2)
    pairs = levels[-1].select("o", F.col("node").alias("a"), F.col("node").alias("b"))
    for level in reversed(levels[:-1]):
        up = F.shiftright("node", NODE_BITS)
        mine = level.select(F.col("o").alias("mo"), "node", "same", "pattern", up.alias("up"))
        theirs = level.select(F.col("o").alias("o_o"), F.col("node").alias("o_node"), F.col("same").alias("o_same"), F.col("pattern").alias("o_pattern"), up.alias("o_up"))
        both = pairs.join(mine, (F.col("o") == F.col("mo")) & (F.col("a") == F.col("up"))).join(theirs, (F.col("o") == F.col("o_o")) & (F.col("b") == F.col("o_up")))
        pairs = cut(both.where((F.col("node") <= F.col("o_node")) & may).select("o", F.col("node").alias("a"), F.col("o_node").alias("b")))
    back = lambda c: F.shiftleft(F.shiftright(c, inside), 32).bitwiseOR(F.col(c).bitwiseAND((1 << inside) - 1)).alias(c)
    return pairs.select("o", back("a"), back("b"))


def fingerprint_links(fps: DataFrame, distance: int = DISTANCE, block: int | None = None) -> DataFrame:
    """Edges (a, b) over distinct fingerprints (column fp) whose components are those of all links."""
    block = block or BLOCK
    turned = fps.select(F.explode(F.array(F.lit(0), F.lit(1))).alias("o"), "fp").select("o", _turned(F.col("fp"), F.col("o")).alias("fp"))
    ranges = max(1, -(-2 * fps.count() // (block * RANGE)))
    in_order = turned.withColumn("rank", _rank(F.col("fp"))).repartitionByRange(ranges, "o", "rank").sortWithinPartitions("o", "rank").select("o", "fp")
    blocks = cut(in_order.mapInArrow(_blocks(block), "o int, place long, same long, pattern long, held binary"))
    pairs = near_blocks(cut(blocks.select("o", "place", "same", "pattern")), distance)
    held = lambda c, n: blocks.select(F.col("o").alias(f"{n}_o"), F.col("place").alias(f"{n}_place"), F.col("held").alias(n))
    both = pairs.join(held("a", "mine"), (F.col("o") == F.col("mine_o")) & (F.col("a") == F.col("mine_place")))
    # a block is paired with itself without a second copy of it
    both = both.join(held("b", "theirs"), (F.col("a") != F.col("b")) & (F.col("o") == F.col("theirs_o")) & (F.col("b") == F.col("theirs_place")), "left")

    def run(batches):
        for _, rows in rows_of(batches, ("o", "mine", "theirs"), 1):
            for o, mine, theirs in zip(*rows):
                a = np.frombuffer(mine, np.uint64)
                x, y = linked(a, a if theirs is None else np.frombuffer(theirs, np.uint64), distance, distance // 2)
                if o:
                    x, y = ((v << np.uint64(32)) | (v >> np.uint64(32)) for v in (x, y))
                yield pa.RecordBatch.from_arrays([pa.array(x.view(np.int64)), pa.array(y.view(np.int64))], names=["a", "b"])

    return both.select("o", "mine", "theirs").mapInArrow(run, "a long, b long")


def simhash_groups(docs: DataFrame, distance: int = DISTANCE) -> DataFrame:
    """One row a document: doc_id, row_key, fp, group (a fingerprint that stands for the group), component_id.

    component_id is the smallest doc_id of the group; null ids only count where a
    group has no other. Null and empty texts have fingerprint 0, linked like any
    other. Equal rows share a fingerprint and thus a group. An empty table gives
    an empty result. Other columns are ignored.
    """
    printed = cut(fingerprints(docs))
    fps = cut(printed.groupBy("fp").agg(F.min("doc_id").alias("low")))
    found = components(fingerprint_links(fps.select("fp"), distance))
    fps = fps.join(found, F.col("fp") == F.col("node"), "left").select("fp", "low", F.coalesce("component", "fp").alias("group"))
    named = fps.groupBy("group").agg(F.min("low").alias("component_id")).withColumnRenamed("group", "g")
    of = fps.join(named, F.col("group") == F.col("g")).select(F.col("fp").alias("f"), "group", "component_id")
    return printed.join(of, F.col("fp") == F.col("f")).select("doc_id", "row_key", "fp", "group", "component_id")


def hex_fingerprint(fp) -> F.Column:
    return F.lpad(F.lower(F.hex(fp)), 16, "0")


def one_of_each(docs: DataFrame, distance: int = DISTANCE) -> DataFrame:
    """docs with one row of each group: its smallest doc_id, of several rows with that id the one with the least key."""
    first = simhash_groups(docs, distance).groupBy("group").agg(F.min(F.struct(F.col("doc_id").isNull().alias("none"), "doc_id", "row_key")).alias("x"))
    first = first.select(F.col("x.row_key").alias("rk")).distinct()
    rows, back = named_rows(docs)
    return back(rows.join(first, F.col("key") == F.col("rk"), "left_semi").dropDuplicates(["key"]))
