"""Exact walks: every node that the roots reach, once, with its depth and path."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from grovewalk.operators.children import Folder, children_of
from grovewalk.operators.scratch import Scratch, checkpoint_dir, cut

__all__ = ["checkpoint_dir", "cut", "preorder_rank", "walk", "walk_doubling", "walk_sql", "with_links"]


def walk(nodes: DataFrame | Folder, roots: DataFrame | None = None, prune: Column | None = None, max_depth: int | None = None, links: str = "ignore", carry: tuple[str, ...] = ("kind", "size"), paths: bool = False, visitor: Callable[[DataFrame], DataFrame] | None = None) -> DataFrame:
    """node_id, depth, the columns of carry, and path (names from the root) if asked for, of each node reached.

    Level by level: the frontier joins the nodes on their parent, or, of a Folder,
    its directories are listed. prune is a condition on a node; where it holds the
    node is visited but not descended from, and the test runs before the join.
    Rows of kind `link` are ignored, or, with links `follow_hard`, visited like
    files. roots (node_id; of a Folder: folder) start several walks at once;
    default: the nodes without a parent. Cycles cannot be entered: they have no
    root, and links are no edges.

    visitor takes the rows of a level as they are visited, with these columns, and
    returns them with columns of its own; it is run once for every node.
    """
    if links not in ("ignore", "follow_hard"):
        raise ValueError(f"links: {links!r}")
    real, spark = isinstance(nodes, Folder), nodes.sparkSession
    names = list(dict.fromkeys([*carry, "name"] if paths else carry))
    scratch = Scratch(spark)
    wanted = F.col("kind") != "link" if links == "ignore" else F.lit(True)
    below = children_of(nodes if real else nodes.where(wanted), scratch, names, prune)
    kept = ["depth", *(["path"] if paths else [])]
    columns = ["id", *below.names, "stop", "depth", *(["path"] if paths else [])]

    def level(rows: DataFrame, depth: int) -> DataFrame:
        rows = rows.where(wanted) if real else rows
        rows = rows.withColumn("depth", F.lit(depth))
        if paths:
            rows = rows.withColumn("path", F.concat("path", F.array("name")) if depth else F.array("name"))
        return scratch.keep(rows.select(columns))

    def visited(rows: DataFrame) -> DataFrame:
        rows = rows.select(F.col("id").alias("node_id"), "depth", *carry, *(["path"] if paths else []))
        return scratch.keep(visitor(rows)) if visitor else rows

    frontier, levels, depth = level(below.first(roots), 0), [], 0
    while depth == 0 or not frontier.isEmpty():
        levels.append(visited(frontier))
        depth += 1
        if max_depth is not None and depth > max_depth:
            break
        frontier = level(below.below(frontier.where(~F.col("stop")), kept[1:]), depth)
    below.close()
    out = levels[0]
    for rows in levels[1:]:
        out = out.unionByName(rows)
    return out


def walk_sql(nodes: DataFrame, max_level: int = 100) -> DataFrame:
    """The walk as one recursive SQL statement: node_id, depth. For small trees of known depth; beyond max_level, and Spark's limit of rows, it fails: use walk."""
    spark = nodes.sparkSession
    view = f"walk_nodes_{id(nodes)}"
    nodes.where("kind <> 'link'").select("node_id", "parent_id").createOrReplaceTempView(view)
    return spark.sql(f"""
        WITH RECURSIVE w(node_id, depth) MAX RECURSION LEVEL {max_level} AS (
          SELECT node_id, 0 FROM {view} WHERE parent_id IS NULL
          UNION ALL
          SELECT n.node_id, w.depth + 1 FROM w JOIN {view} n ON n.parent_id = w.node_id)
        SELECT node_id, depth FROM w""")


def walk_doubling(nodes: DataFrame) -> DataFrame:
    """node_id, depth by doubling pointers: a join for each power of two below the height, whatever the depth of chains.

    All rows move in each round, so the level-wise walk is cheaper for shallow
    trees. Nodes whose chain of parents does not end at a root have no row.
    """
    now = cut(nodes.where("kind <> 'link'").select("node_id", F.col("parent_id").alias("above"), F.when(F.col("parent_id").isNull(), 0).otherwise(1).alias("depth")))
    before = None
    while True:
        waiting = now.where("above is not null").count()
        if not waiting or waiting == before:  # every round ends some chain; what is left are loops and what hangs on them
            return now.where("above is null").select("node_id", "depth")
        before = waiting
        hop = now.select(F.col("node_id").alias("k"), F.col("above").alias("next"), F.col("depth").alias("more"))
        pending = now.where("above is not null")
        moved = pending.join(hop, F.col("above") == F.col("k")).select("node_id", F.col("next").alias("above"), (F.col("depth") + F.col("more")).alias("depth"))
        now = cut(now.where("above is null").unionByName(moved))


def preorder_rank(nodes: DataFrame) -> DataFrame:
    """node_id, visit_no (0 is the root): a node before its children, children by id.

    Sizes of subtrees are summed up from the deepest level, prefix sums over
    siblings then give each child its place; no path is built or sorted.
    """
    walked = cut(walk(nodes, carry=("parent_id",)))
    height = walked.agg(F.max("depth")).first()[0]
    if height is None:
        return walked.select("node_id", F.col("depth").cast("long").alias("visit_no"))
    sums: dict[int, DataFrame] = {height: walked.where(F.col("depth") == height).select("node_id", "parent_id", F.lit(1).cast("long").alias("n"))}
    for d in range(height - 1, -1, -1):
        below = sums[d + 1].groupBy(F.col("parent_id").alias("p")).agg(F.sum("n").alias("m"))
        level = walked.where(F.col("depth") == d).join(below, F.col("node_id") == F.col("p"), "left")
        sums[d] = cut(level.select("node_id", "parent_id", (F.lit(1) + F.coalesce("m", F.lit(0))).alias("n")))
    at = sums[0].select("node_id", F.lit(0).cast("long").alias("visit_no"))
    out = at
    siblings = Window.partitionBy("parent_id").orderBy("node_id").rowsBetween(Window.unboundedPreceding, -1)
    for d in range(1, height + 1):
        placed = sums[d].withColumn("before", F.coalesce(F.sum("n").over(siblings), F.lit(0)))
        up = at.select(F.col("node_id").alias("u"), F.col("visit_no").alias("v"))
        at = cut(placed.join(up, F.col("parent_id") == F.col("u")).select("node_id", (F.col("v") + 1 + F.col("before")).alias("visit_no")))
        out = out.unionByName(at)
    return out


def with_links(nodes: DataFrame, links: DataFrame) -> DataFrame:
    """Rows that are named as the source of a link become of kind `link`."""
    src = links.select(F.col("src_id").alias("s")).distinct()
    return nodes.join(src, F.col("node_id") == F.col("s"), "left").withColumn("kind", F.when(F.col("s").isNotNull(), "link").otherwise(F.col("kind"))).drop("s")
