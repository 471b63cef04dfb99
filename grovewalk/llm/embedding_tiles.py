"""Embedding near-dedup by tiles of vectors in PCA order.

Vectors of one label are dealt into cells by their leading principal components and
sorted by cell and first component; runs of neighbours are tiles, each one block of
bytes, as many as the table needs. Tiles whose boxes lie too far apart are not
compared; the others are, tile by tile. Products of the leading components are added
up first; with the norms of what is left they bound the cosine, and pairs that
cannot reach the threshold are left.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from grovewalk.llm.common import cut, rows_of
from grovewalk.llm.components import components
from grovewalk.llm.simhash_gray import local_labels

COSINE = 0.93
#: The rotation and the cells are fitted on at most so many vectors, those with the smallest hash.
SAMPLE = 4096
#: Vectors of a tile, and tiles of a range of the sort.
TILE, RANGE = 8192, 4
#: Components that are summed before the bound is tried, in turn.
STEPS = (8, 24)
#: Products held at once.
BLOCK = 1_000_000
BOX = 6
_SLACK = 1e-9


def _prepare(kind: np.dtype):
    """Vectors as bytes of their own kind of number; None where they link with nothing."""

    def run(batches):
        for batch in batches:
            raw = []
            for v in batch.column(2).to_pylist():
                ok = v is not None and len(v) > 0 and None not in v
                a = np.array(v, kind) if ok else None
                raw.append(a.tobytes() if ok and np.isfinite(a).all() and a.any() else None)
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(raw, pa.binary())], names=["vec_id", "label", "raw"])

    return run


def _unit(raw: bytes, dim: int, kind: np.dtype) -> np.ndarray:
    x = np.frombuffer(raw, kind).reshape(-1, dim).astype(np.float64)
    x = x / np.abs(x).max(axis=1, keepdims=True)  # no overflow in the squares
    return x / np.sqrt((x * x).sum(axis=1, keepdims=True))


class Rotation:
    """For each length of vectors: the principal axes of a sample, and a tree of median cuts along the first ones."""

    def __init__(self, sample: list[bytes], kind: np.dtype = np.dtype(np.float64)):
        by_dim: dict[int, list[bytes]] = {}
        for r in sample:
            by_dim.setdefault(len(r) // kind.itemsize, []).append(r)
        self.axes, self.cuts = {}, {}
        for dim, raw in by_dim.items():
            x = _unit(b"".join(raw), dim, kind)
            _, v = np.linalg.eigh(x.T @ x)
            self.axes[dim] = v[:, ::-1]
            z, cell, cuts = x @ self.axes[dim], np.zeros(len(x), np.int64), []
            for d in range(min(BOX, dim)):
                at = np.array([np.median(z[cell == c, d]) if (cell == c).any() else 0.0 for c in range(1 << d)])
                cuts.append(at)
                cell = 2 * cell + (z[:, d] > at[cell])
            self.cuts[dim] = cuts

    def turn(self, x: np.ndarray) -> np.ndarray:
        return x @ self.axes[x.shape[1]] if x.shape[1] in self.axes else x

    def cells(self, z: np.ndarray) -> np.ndarray:
        cell = np.zeros(len(z), np.int64)
        for d, at in enumerate(self.cuts.get(z.shape[1], [])):
            cell = 2 * cell + (z[:, d] > at[cell])
        return cell


def linked_pairs(a: np.ndarray, b: np.ndarray, za: np.ndarray, zb: np.ndarray, least: float) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """Index pairs of unit vectors a, b (rotated: za, zb) with cosine at least `least`, leading components first, some rows at a time."""
    d = a.shape[1]
    ends = [*(s for s in STEPS if s < d), d]
    block = max(1, BLOCK // max(1, len(b)))
    left_a = [np.sqrt((za[:, s:] ** 2).sum(axis=1)) for s in ends]
    left_b = [np.sqrt((zb[:, s:] ** 2).sum(axis=1)) for s in ends]
    for at in range(0, len(a), block):
        rows = slice(at, at + block)
        first = ends[0]
        part = za[rows, :first] @ zb[:, :first].T
        i, j = np.nonzero(part + left_a[0][rows, None] * left_b[0][None, :] >= least - _SLACK)
        s = part[i, j]
        i = i + at
        for k in range(1, len(ends)):
            if len(i) > 0.2 * part.size:  # most are left: one product of matrices costs less
                more = za[rows, ends[k - 1] : ends[k]] @ zb[:, ends[k - 1] : ends[k]].T
                s = s + more[i - at, j]
            else:
                s = s + np.concatenate([np.zeros(0), *(np.einsum("ij,ij->i", za[i[p : p + 100_000], ends[k - 1] : ends[k]], zb[j[p : p + 100_000], ends[k - 1] : ends[k]]) for p in range(0, len(i), 100_000))])
            keep = s + left_a[k][i] * left_b[k][j] >= least - _SLACK
            i, j, s = i[keep], j[keep], s[keep]
        near = np.abs(s - least) <= 10 * _SLACK  # decided by the vectors as they came
        if near.any():
            s[near] = np.einsum("ij,ij->i", a[i[near]], b[j[near]])
        keep = s >= least
        yield i[keep], j[keep]


def _tile(label, dim: int, place: int, node: np.ndarray, many: np.ndarray, raw: bytes, z: np.ndarray) -> tuple:
    low, high = np.zeros(BOX), np.zeros(BOX)
    low[: z.shape[1]], high[: z.shape[1]] = z.min(axis=0)[:BOX], z.max(axis=0)[:BOX]
    return label, dim, place, node.tobytes(), many.tobytes(), raw, low.tolist(), high.tolist()


def _tiles(size: int, rotation: Rotation, kind: np.dtype, label_kind: pa.DataType):
    kinds = [label_kind, pa.int32(), pa.int64(), pa.binary(), pa.binary(), pa.binary(), pa.list_(pa.float64()), pa.list_(pa.float64())]
    names = ["label", "dim", "place", "nodes", "many", "raws", "low", "high"]

    def run(batches):
        """Cuts a sorted range into tiles of one label and length each."""
        place, held = TaskContext.get().partitionId() << 32, []

        def tile() -> pa.RecordBatch:
            nonlocal place, held
            label, dim = held[0][:2]
            raw = b"".join(h[4] for h in held)
            z = rotation.turn(_unit(raw, dim, kind))[:, :BOX]
            row = _tile(label, dim, place, np.array([h[2] for h in held], np.int64), np.array([h[3] for h in held], np.int64), raw, z)
            place, held = place + 1, []
            return pa.RecordBatch.from_arrays([pa.array([x], k) for x, k in zip(row, kinds)], names=names)

        for _, columns in rows_of(batches, ("label", "dim", "node", "n", "raw"), 1024):
            for row in zip(*columns):
                if held and (len(held) == size or row[:2] != held[0][:2]):
                    yield tile()
                held.append(row)
        if held:
            yield tile()

    return run


def _compare(rotation: Rotation, kind: np.dtype, least: float):
    def read(dim, nodes, many, raws):
        x = _unit(raws, dim, kind)
        return np.frombuffer(nodes, np.int64), np.frombuffer(many, np.int64), x, rotation.turn(x)

    def run(batches):
        """a, n: links of a vector; a, b: edges that join what is linked. A tile without a partner is compared with itself."""
        for _, columns in rows_of(batches, ("dim", "nodes", "many", "raws", "o_nodes", "o_many", "o_raws"), 1):
            for dim, nodes, many, raws, *other in zip(*columns):
                node, n, x, z = read(dim, nodes, many, raws)
                own = other[0] is None
                o_node, o_n, o_x, o_z = (node, n, x, z) if own else read(dim, *other)
                links, o_links = np.zeros(len(node), np.int64), np.zeros(len(o_node), np.int64)
                base = 0 if own else len(node)
                every = node if own else np.concatenate([node, o_node])
                label = np.arange(len(every))
                for i, j in linked_pairs(x, o_x, z, o_z, least):
                    if own:
                        i, j = i[i != j], j[i != j]
                    links += np.bincount(i, o_n[j], len(node)).astype(np.int64)
                    o_links += np.bincount(j, n[i], len(o_node)).astype(np.int64)
                    new = label[i] != label[j + base]
                    if new.any():
                        label = local_labels(len(every), label, i[new], j[new] + base)
                links = links if own else np.concatenate([links, o_links])
                seen, moved = np.flatnonzero(links), np.flatnonzero(label != np.arange(len(every)))
                a, b = np.r_[every[seen], every[moved]], np.r_[np.zeros(len(seen), np.int64), every[label[moved]]]
                yield pa.RecordBatch.from_arrays([pa.array(a), pa.array(b, mask=np.r_[np.ones(len(seen), bool), np.zeros(len(moved), bool)]), pa.array(np.r_[links[seen], np.zeros(len(moved), np.int64)])], names=["a", "b", "n"])

    return run


def near_tiles(heads: DataFrame, least: float) -> DataFrame:
    """label, dim, a, b: places (a <= b) of the tiles whose boxes are near enough to hold a link."""
    mine = heads.select("label", "dim", F.col("place").alias("a"), "low", "high")
    other = heads.select(F.col("label").alias("o_label"), F.col("dim").alias("o_dim"), F.col("place").alias("b"), F.col("low").alias("o_low"), F.col("high").alias("o_high"))
    gap = lambda lo, hi: F.aggregate(F.zip_with(lo, hi, lambda x, y: F.greatest(F.lit(0.0), x - y)), F.lit(0.0), lambda t, g: t + g * g)
    near = gap("low", "o_high") + gap("o_low", "high") <= 2 - 2 * least + 1e-6  # of two gaps one is 0
    return mine.join(other, (F.col("label") == F.col("o_label")) & (F.col("dim") == F.col("o_dim")) & (F.col("a") <= F.col("b"))).where(near).select("label", "dim", "a", "b")


def embedding_groups(vectors: DataFrame, least: float = COSINE, tile: int = TILE) -> DataFrame:
    """One row a vector: vec_id, n_links, component_id, kept, over links of equal labels and lengths with cosine >= least.

    Vectors that are null or empty, are zero, or hold a null or non-finite component, and
    those without a label, link with nothing. Equal vectors of a label are
    compared once and link with each other. Null ids only name a component that
    has no other. An empty table gives an empty result; other columns are ignored.
    """
    label_type = vectors.schema["label"].dataType
    of = label_type.simpleString()
    kind = np.dtype(np.float32 if vectors.schema["embedding"].dataType.elementType == T.FloatType() else np.float64)
    ready = cut(vectors.select("vec_id", "label", "embedding").mapInArrow(_prepare(kind), f"vec_id long, label {of}, raw binary"))
    reps = ready.where("label is not null and raw is not null").groupBy("label", "raw").agg(F.count(F.lit(1)).alias("n"), F.min("vec_id").alias("low"))
    reps = cut(reps.withColumn("node", F.monotonically_increasing_id()))
    rotation = Rotation([r["raw"] for r in reps.select("raw").orderBy(F.xxhash64("raw")).limit(SAMPLE).collect()], kind)

    def lay(batches):
        for batch in batches:
            raw = batch.column(batch.schema.get_field_index("raw")).to_pylist()
            dims = np.array([len(r) // kind.itemsize for r in raw])
            cell, lead = np.zeros(len(raw), np.int64), np.zeros(len(raw))
            for d in np.unique(dims):
                at = np.flatnonzero(dims == d)
                z = rotation.turn(_unit(b"".join(raw[k] for k in at), d, kind))
                cell[at], lead[at] = rotation.cells(z), z[:, 0]
            yield pa.RecordBatch.from_arrays([*batch.columns, pa.array(dims.astype(np.int32)), pa.array(cell), pa.array(lead)], names=[*batch.schema.names, "dim", "cell", "lead"])

    laid = reps.select("label", "node", "n", "raw").mapInArrow(lay, f"label {of}, node long, n long, raw binary, dim int, cell long, lead double")
    ranges = max(1, -(-reps.count() // (tile * RANGE)))
    in_order = laid.repartitionByRange(ranges, "label", "dim", "cell", "lead", "node").sortWithinPartitions("label", "dim", "cell", "lead", "node")
    from pyspark.sql.pandas.types import to_arrow_type

    tiles = in_order.select("label", "dim", "node", "n", "raw").mapInArrow(_tiles(tile, rotation, kind, to_arrow_type(label_type)), f"label {of}, dim int, place long, nodes binary, many binary, raws binary, low array<double>, high array<double>")
    tiles = cut(tiles)
    near = near_tiles(cut(tiles.select("label", "dim", "place", "low", "high")), least).select("a", "b")
    both = near.join(tiles.select("place", "dim", "nodes", "many", "raws"), F.col("a") == F.col("place"))
    other = tiles.select(F.col("place").alias("o_place"), *[F.col(c).alias(f"o_{c}") for c in ("nodes", "many", "raws")])
    both = both.join(other, (F.col("a") != F.col("b")) & (F.col("b") == F.col("o_place")), "left")
    found = cut(both.select("dim", "nodes", "many", "raws", "o_nodes", "o_many", "o_raws").mapInArrow(_compare(rotation, kind, least), "a long, b long, n long"))
    links = found.where("b is null").groupBy("a").agg(F.sum("n").alias("links"))
    linked = components(found.where("b is not null").select("a", "b"))
    reps = reps.join(links, F.col("node") == F.col("a"), "left").drop("a").join(linked.withColumnRenamed("node", "m"), F.col("node") == F.col("m"), "left")
    reps = reps.select("label", "raw", "low", (F.coalesce("links", F.lit(0)) + F.col("n") - 1).alias("n_links"), F.coalesce("component", "node").alias("group"))
    named = reps.groupBy("group").agg(F.min("low").alias("component_id")).withColumnRenamed("group", "g")
    of = reps.join(named, F.col("group") == F.col("g")).select(F.col("label").alias("l"), F.col("raw").alias("r"), "n_links", "component_id")
    out = ready.join(of, (F.col("label") == F.col("l")) & (F.col("raw") == F.col("r")), "left")
    component = F.when(F.col("n_links").isNull(), F.col("vec_id")).otherwise(F.col("component_id"))
    return out.select("vec_id", F.coalesce("n_links", F.lit(0)).cast("long").alias("n_links"), component.alias("component_id"), component.eqNullSafe(F.col("vec_id")).alias("kept"))
