"""Statistics of walked trees. Input `walked`: node_id, depth, and what each function names."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def ancestors(walked: DataFrame, ids: str = "id_path") -> DataFrame:
    """One row for each node and ancestor (itself included): height rows a node at most."""
    return walked.withColumn("ancestor", F.explode(ids))


def id_paths(nodes: DataFrame) -> DataFrame:
    """Walk that carries the ids from the root: node_id, depth, kind, size, mtime, name, id_path."""
    from grovewalk.operators.walk import walk

    as_names = nodes.withColumn("label", F.col("name")).withColumn("name", F.col("node_id"))
    return walk(as_names, carry=("kind", "size", "mtime", "label"), paths=True).withColumnsRenamed({"path": "id_path", "label": "name"})


def subtree_totals(walked_ids: DataFrame) -> DataFrame:
    """node_id, n_nodes, n_files, bytes, latest of the subtree of each directory and file; partial sums shrink the rows before the shuffle."""
    return ancestors(walked_ids).groupBy(F.col("ancestor").alias("node_id")).agg(F.count(F.lit(1)).alias("n_nodes"), F.count_if(F.col("kind") == "file").alias("n_files"), F.sum("size").alias("bytes"), F.max("mtime").alias("latest"))


def depth_profile(walked: DataFrame) -> DataFrame:
    return walked.groupBy("depth", "kind").agg(F.count(F.lit(1)).alias("n"), F.sum("size").alias("bytes"))


def fanout_stats(nodes: DataFrame, walked: DataFrame) -> DataFrame:
    """One row: directories with children, mean, largest and deviation of their fan-out, height, shallowest and deepest file."""
    fan = nodes.where("parent_id is not null").groupBy("parent_id").agg(F.count(F.lit(1)).alias("k"))
    fan = fan.agg(F.count(F.lit(1)).alias("dirs"), F.round(F.avg("k"), 6).alias("mean_fanout"), F.max("k").alias("max_fanout"), F.round(F.stddev_pop("k"), 6).alias("sd_fanout"))
    deep = walked.agg(F.max("depth").alias("height"), F.min(F.when(F.col("kind") == "file", F.col("depth"))).alias("min_file_depth"), F.max(F.when(F.col("kind") == "file", F.col("depth"))).alias("max_file_depth"))
    return fan.crossJoin(F.broadcast(deep))  # two tables of one row


def size_histogram_pow2(nodes: DataFrame) -> DataFrame:
    bucket = F.when(F.col("size") > 0, F.floor(F.log2(F.col("size")) + F.lit(1e-9))).otherwise(-1)
    return nodes.where("kind = 'file'").groupBy(bucket.cast("long").alias("bucket")).agg(F.count(F.lit(1)).alias("n"), F.sum("size").alias("bytes"))


def extreme_files(nodes: DataFrame) -> DataFrame:
    """parent_id with the ids and sizes of its largest and smallest file, ties by id."""
    files = nodes.where("kind = 'file'")
    most, least = F.max(F.struct("size", (-F.col("node_id")).alias("i"))), F.min(F.struct("size", F.col("node_id").alias("i")))
    g = files.groupBy("parent_id").agg(most.alias("a"), least.alias("b"))
    return g.select("parent_id", (-F.col("a.i")).alias("largest"), F.col("a.size").alias("largest_size"), F.col("b.i").alias("smallest"), F.col("b.size").alias("smallest_size"))


def top_files(nodes: DataFrame, k: int = 20) -> DataFrame:
    return nodes.where("kind = 'file'").select("node_id", "name", "size").orderBy(F.desc("size"), "node_id").limit(k)


def top_per_directory(nodes: DataFrame, k: int = 3) -> DataFrame:
    from pyspark.sql import Window

    w = Window.partitionBy("parent_id").orderBy(F.desc("size"), "node_id")
    return nodes.where("kind = 'file'").withColumn("place", F.row_number().over(w)).where(F.col("place") <= k).select("parent_id", "place", "node_id", "size")


def kind_depth_cube(walked: DataFrame) -> DataFrame:
    return walked.cube("kind", "depth").agg(F.count(F.lit(1)).alias("n"), F.sum("size").alias("bytes"), F.grouping_id().cast("int").alias("gid"))


def size_percentiles(nodes: DataFrame, shares: tuple[float, ...] = (0.1, 0.5, 0.9, 0.99)) -> DataFrame:
    """Exact percentiles of file sizes by kind of parent-free aggregation; percentile() sorts counts of distinct values, not rows."""
    return nodes.where("kind = 'file'").agg(*[F.round(F.percentile("size", F.lit(q)), 6).alias(f"p{round(q * 100)}") for q in shares])


def empty_directories(nodes: DataFrame) -> DataFrame:
    parents = nodes.where("parent_id is not null").select(F.col("parent_id").alias("p")).distinct()
    return nodes.where("kind = 'dir'").join(parents, F.col("node_id") == F.col("p"), "left_anti").select("node_id", "name")


def orphans(nodes: DataFrame) -> DataFrame:
    """Nodes whose parent is no node."""
    known = nodes.select(F.col("node_id").alias("k"))
    return nodes.where("parent_id is not null").join(known, F.col("parent_id") == F.col("k"), "left_anti").select("node_id", "parent_id")


def duplicate_ids(nodes: DataFrame) -> DataFrame:
    return nodes.groupBy("node_id").count().where("count > 1")


def grandparents(nodes: DataFrame, k: int = 2) -> DataFrame:
    """node_id, ancestor: the k-th ancestor, by k joins."""
    up = nodes.select(F.col("node_id").alias("n"), F.col("parent_id").alias("up"))
    out = nodes.select("node_id", F.col("parent_id").alias("ancestor")).where("ancestor is not null")
    for _ in range(k - 1):
        out = out.join(up, F.col("ancestor") == F.col("n")).where("up is not null").select("node_id", F.col("up").alias("ancestor"))
    return out


def find(nodes: DataFrame, min_size: int | None = None, older_than: str | None = None, name_like: str | None = None, name_rlike: str | None = None, kind: str | None = None, depth: tuple[int, int] | None = None) -> DataFrame:
    """Nodes by size, age (mtime before a time), name, kind and depth; conditions reach the scan where the source allows."""
    tests: list[Column] = []
    if kind:
        tests.append(F.col("kind") == kind)
    if min_size is not None:
        tests.append(F.col("size") >= min_size)
    if older_than:
        tests.append(F.col("mtime") < F.lit(older_than).cast("timestamp"))
    if name_like:
        tests.append(F.col("name").like(name_like))
    if name_rlike:
        tests.append(F.col("name").rlike(name_rlike))
    if depth:
        tests.append(F.col("depth").between(*depth))
    for t in tests:
        nodes = nodes.where(t)
    return nodes


def under(walked_paths: DataFrame, *prefix: str) -> DataFrame:
    """What lies at or below a path of names."""
    return walked_paths.where(F.slice("path", 1, len(prefix)) == F.array(*map(F.lit, prefix)))


def digest_tree(walked: DataFrame) -> DataFrame:
    """Order-free proof that the same nodes were visited: count and sum of hash prefixes."""
    from grovewalk.functions.draws import draw

    return walked.agg(F.count(F.lit(1)).alias("n"), F.sum(draw("visit", F.col("node_id"), F.col("depth"))).cast("long").alias("digest"))


def audit(nodes: DataFrame) -> DataFrame:
    """problem, node_id: nodes whose parent is no node, and ids that occur twice."""
    return orphans(nodes).select(F.lit("orphan").alias("problem"), "node_id").unionByName(duplicate_ids(nodes).select(F.lit("duplicate id").alias("problem"), "node_id"))


def children_arrays(nodes: DataFrame) -> DataFrame:
    """parent_id, children: their ids in order. A directory's array is bounded by its fan-out; cut huge ones with leaf_blocks first."""
    return nodes.where("parent_id is not null").groupBy("parent_id").agg(F.array_sort(F.collect_list("node_id")).alias("children"))


def leaf_blocks(nodes: DataFrame, most: int = 100_000) -> DataFrame:
    """parent_id, block, files, bytes: the files of each directory in blocks of about `most`, dealt by a hash of the id, so that no row grows with a directory."""
    files = nodes.where("kind = 'file'")
    k = files.groupBy(F.col("parent_id").alias("p")).agg(F.ceil(F.count(F.lit(1)) / most).cast("int").alias("k"))
    dealt = files.join(k, F.col("parent_id") == F.col("p")).select("parent_id", F.pmod(F.xxhash64("node_id"), F.col("k")).cast("int").alias("block"), "size")
    return dealt.groupBy("parent_id", "block").agg(F.count(F.lit(1)).alias("files"), F.sum("size").alias("bytes"))


def approx_percentiles(nodes: DataFrame, shares: tuple[float, ...] = (0.5, 0.9), accuracy: int = 10_000) -> DataFrame:
    return nodes.where("kind = 'file'").agg(*[F.percentile_approx("size", q, accuracy).alias(f"p{round(q * 100)}") for q in shares])


def owners(df: DataFrame, column: str, rsd: float = 0.02) -> DataFrame:
    """Distinct values, by sketch and exactly."""
    return df.agg(F.approx_count_distinct(column, rsd).alias("approx"), F.count_distinct(column).alias("exact"))


def sample_subtrees(walked_ids: DataFrame, level: int, one_in: int, seed: str = "sample") -> DataFrame:
    """Whole subtrees below a level, one in so many by a draw on their top."""
    from grovewalk.functions.draws import draw

    return walked_ids.where((F.size("id_path") > level) & (draw(seed, F.try_element_at("id_path", F.lit(level + 1))) % one_in == 0))


def classify(nodes: DataFrame) -> DataFrame:
    """Nodes with class: directory, link, or a file by its size."""
    size = F.col("size")
    of_file = F.when(size == 0, "empty file").when(size < 1000, "small file").when(size < 100_000, "file").otherwise("large file")
    return nodes.withColumn("class", F.when(F.col("kind") == "dir", "directory").when(F.col("kind") == "link", "link").otherwise(of_file))


def similar_names(df: DataFrame, key: str, name: str, most: int) -> DataFrame:
    """name, other, edits: pairs of names few edits apart, of a table of few names: lengths that differ by more are left before they are compared."""
    a = df.select(F.col(key).alias("k"), F.col(name).alias("name"), F.explode(F.sequence(F.length(name) - most, F.length(name) + most)).alias("length"))
    b = df.select(F.col(key).alias("l"), F.col(name).alias("other"), F.length(name).alias("long"))
    near = a.join(b, (F.col("length") == F.col("long")) & (F.col("k") < F.col("l")))
    return near.withColumn("edits", F.levenshtein("name", "other")).where(F.col("edits") <= most).select("name", "other", "edits")


def with_strategy(left: DataFrame, right: DataFrame, on: Column, strategy: str, how: str = "inner") -> DataFrame:
    """A join by a given strategy: broadcast, merge, shuffle_hash or shuffle_replicate_nl."""
    if strategy not in ("broadcast", "merge", "shuffle_hash", "shuffle_replicate_nl"):
        raise ValueError(f"strategy {strategy!r}")
    return left.join(right.hint(strategy), on, how)
