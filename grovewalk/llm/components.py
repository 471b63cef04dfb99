"""Connected components of an edge table by alternating star contractions.

Each round rewires every node to the smallest node that it knows of, first from
the larger neighbours' side, then from the smaller ones'; a few rounds leave
stars whose centres are the components' smallest nodes. A hot centre costs one
partial aggregate and a join whose skewed partitions Spark can split; nothing is
gathered on the driver but two numbers a round, and tables of up to AT_ONCE edges,
for which rounds of a dozen shuffles each would cost more than all their rows.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from grovewalk.llm.common import cut

#: Edges of a table that the driver contracts itself: 16 bytes each.
AT_ONCE = 100_000


def _mark(edges: DataFrame) -> tuple:
    r = edges.agg(F.count(F.lit(1)).alias("n"), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)")).alias("h")).first()
    return r["n"], r["h"]


def _from_above(edges: DataFrame) -> DataFrame:
    """Every larger neighbour of a node is linked to the smallest of the node and its neighbours."""
    both = edges.unionByName(edges.select(F.col("v").alias("u"), F.col("u").alias("v")))
    least = both.groupBy("u").agg(F.min("v").alias("m")).select(F.col("u").alias("k"), F.least("u", "m").alias("m"))
    return both.join(least, F.col("u") == F.col("k")).where("v > u").select(F.col("v").alias("u"), F.col("m").alias("v")).distinct()


def _from_below(edges: DataFrame) -> DataFrame:
    """A node and its smaller neighbours are linked to the smallest of them."""
    least = edges.groupBy("u").agg(F.min("v").alias("m")).withColumnRenamed("u", "k")
    moved = edges.join(least, F.col("u") == F.col("k")).where("v <> m").select(F.col("v").alias("u"), F.col("m").alias("v"))
    return moved.unionByName(least.select(F.col("k").alias("u"), F.col("m").alias("v"))).distinct()


def local_labels(n: int, label: np.ndarray, a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """The smallest index of each index's component, from labels so far and further pairs."""
    while True:
        was = label.copy()
        low = np.minimum(label[a], label[b])
        np.minimum.at(label, label[a], low)
        np.minimum.at(label, label[b], low)
        while (label[label] != label).any():
            label = label[label]
        if (label == was).all():
            return label


def _at_once(edges: DataFrame) -> DataFrame:
    """(node, component) of a small table of edges."""
    table = edges.toArrow()
    n = table.num_rows
    nodes, at = np.unique(np.concatenate([table.column(c).to_numpy() for c in ("u", "v")]), return_inverse=True)
    least = nodes[local_labels(len(nodes), np.arange(len(nodes)), at[:n], at[n:])]
    moved = nodes != least
    found = pa.table({"node": pa.array(nodes[moved], pa.int64()), "component": pa.array(least[moved], pa.int64())})
    return edges.sparkSession.createDataFrame(found, "node long, component long")


def components(edges: DataFrame, max_rounds: int = 60) -> DataFrame:
    """(node, component): the smallest node reachable, for each node of an edge table of two long columns.

    Loops and rows with a null are ignored. A node that is the smallest of its
    component, or that has no edge, has no row.
    """
    a, b = edges.columns[:2]
    edges = edges.where(F.col(a).isNotNull() & F.col(b).isNotNull() & (F.col(a) != F.col(b)))
    now = cut(edges.select(F.greatest(a, b).alias("u"), F.least(a, b).alias("v")).distinct())
    was = _mark(now)
    if 0 < was[0] <= AT_ONCE:
        return _at_once(now)
    for _ in range(max_rounds):
        if not was[0]:
            break
        now = cut(_from_below(_from_above(now)))
        if (mark := _mark(now)) == was:
            break
        was = mark
    else:
        raise RuntimeError(f"components did not settle in {max_rounds} rounds")
    return now.select(F.col("u").alias("node"), F.col("v").alias("component"))
