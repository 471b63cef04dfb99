"""Trees over the given tables, as tables of nodes with parent pointers.

Each adapter is one union of projections; node ids are a code for the kind of node
times 10**15 plus a key, so that no adapter needs a shuffle for its ids, except
where the rows of a parent have no key of their own.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from grovewalk.functions.draws import key48

CODE = 10**15
NODE_COLUMNS = ["tree", "node_id", "parent_id", "name", "kind", "size", "mtime"]


def load(spark: SparkSession, sf_dir: str, table: str, *columns: str) -> DataFrame:
    """A table, only the columns asked for."""
    df = spark.read.parquet(f"{sf_dir}/{table}.parquet")
    return df.select(*columns) if columns else df


def _id(code: int, key: Column) -> Column:
    return F.lit(code * CODE).cast("long") + key.cast("long")


def _nodes(df: DataFrame, tree: str, node: Column, parent: Column, name: Column, kind: str, size: Column | int = 0, mtime: Column | None = None) -> DataFrame:
    size = F.lit(size) if isinstance(size, int) else size
    mtime = F.lit(None) if mtime is None else mtime
    return df.select(F.lit(tree).alias("tree"), node.cast("long").alias("node_id"), parent.cast("long").alias("parent_id"), name.cast("string").alias("name"), F.lit(kind).alias("kind"), size.cast("long").alias("size"), mtime.cast("timestamp").alias("mtime"))


def _root(spark: SparkSession, tree: str) -> DataFrame:
    return _nodes(spark.range(1), tree, F.lit(0), F.lit(None), F.lit(tree), "dir")


def _union(*parts: DataFrame) -> DataFrame:
    out = parts[0]
    for p in parts[1:]:
        out = out.unionByName(p)
    return out


def cents(c: str) -> Column:
    return F.round(F.col(c) * 100)


def star(spark: SparkSession, sf_dir: str, suppliers: bool = False) -> DataFrame:
    """Regions, nations, customers, orders, order lines. Lines have no key: they are numbered within their order by all columns."""
    c, at = F.col, lambda t, *cs: load(spark, sf_dir, t, *cs)
    lines = at("lineitem")
    numbered = lines.withColumn("rn", F.row_number().over(Window.partitionBy("l_orderkey").orderBy(*[c for c in lines.columns if c != "l_orderkey"])))
    parts = [
        _root(spark, "star"),
        _nodes(at("region", "r_regionkey", "r_name"), "star", _id(1, c("r_regionkey")), F.lit(0), c("r_name"), "dir"),
        _nodes(at("nation"), "star", _id(2, c("n_nationkey")), _id(1, c("n_regionkey")), c("n_name"), "dir"),
        _nodes(at("customer", "c_custkey", "c_nationkey", "c_name"), "star", _id(3, c("c_custkey")), _id(2, c("c_nationkey")), c("c_name"), "dir"),
        _nodes(at("orders", "o_orderkey", "o_custkey", "o_orderdate"), "star", _id(4, c("o_orderkey")), _id(3, c("o_custkey")), F.concat(F.lit("o"), c("o_orderkey")), "dir", 0, c("o_orderdate")),
        _nodes(numbered, "star", _id(5, c("l_orderkey") * 1000 + c("rn")), _id(4, c("l_orderkey")), F.concat(F.lit("l"), c("l_orderkey"), F.lit("-"), c("rn")), "file", cents("l_extendedprice"), c("l_shipdate")),
    ]
    if suppliers:
        parts.append(_nodes(at("supplier"), "star", _id(6, c("s_suppkey")), _id(2, c("s_nationkey")), c("s_name"), "file", cents("s_acctbal")))
    return _union(*parts)


def shelf(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Sources, languages, documents."""
    d = load(spark, sf_dir, "documents", "doc_id", "source", "lang", "n_chars").withColumn("place", F.concat_ws("/", "source", "lang"))
    sources, places = d.select("source").distinct(), d.select("source", "lang", "place").distinct()
    return _union(
        _root(spark, "shelf"),
        _nodes(sources, "shelf", _id(1, key48(F.col("source"))), F.lit(0), F.col("source"), "dir"),
        _nodes(places, "shelf", _id(2, key48(F.col("place"))), _id(1, key48(F.col("source"))), F.col("lang"), "dir"),
        _nodes(d, "shelf", _id(3, F.col("doc_id")), _id(2, key48(F.col("place"))), F.concat(F.lit("d"), "doc_id"), "file", F.col("n_chars")),
    )


def url_steps(url: Column) -> Column:
    """Host labels from the top level down, then the segments of the path; no query, fragment or trailing slash."""
    bare = F.regexp_replace(F.regexp_replace(url, "^[a-z]+://", ""), "[?#].*$", "")
    host, path = F.split_part(bare, F.lit("/"), F.lit(1)), F.regexp_replace(bare, "^[^/]*", "")
    return F.concat(F.reverse(F.split(host, r"\.")), F.filter(F.split(path, "/"), lambda s: s != ""))


def web(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Hosts by label from the top level down, path segments, pages."""
    pages = load(spark, sf_dir, "pages").select("page_id", F.length("html").alias("size"), url_steps(F.col("url")).alias("steps"))
    steps = pages.select("steps", F.explode(F.sequence(F.lit(1), F.size("steps"))).alias("k"))
    steps = steps.select(F.array_join(F.slice("steps", 1, F.col("k")), "/").alias("at"), F.array_join(F.slice("steps", 1, F.col("k") - 1), "/").alias("up"), F.element_at("steps", F.col("k")).alias("name"), "k").distinct()
    parent = F.when(F.col("k") == 1, F.lit(0)).otherwise(_id(1, key48(F.col("up"))))
    return _union(
        _root(spark, "web"),
        _nodes(steps, "web", _id(1, key48(F.col("at"))), parent, F.col("name"), "dir"),
        _nodes(pages, "web", _id(2, F.col("page_id")), _id(1, key48(F.array_join("steps", "/"))), F.concat(F.lit("p"), "page_id"), "file", F.col("size")),
    )


def threads(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Conversations; each turn lies in the turn before it."""
    t = load(spark, sf_dir, "conversations", "conv_id", "turn", "text")
    last = t.withColumn("last", F.max("turn").over(Window.partitionBy("conv_id")))
    parent = F.when(F.col("turn") == 0, _id(1, F.col("conv_id"))).otherwise(_id(2, F.col("conv_id") * 1000 + F.col("turn") - 1))
    turns = _nodes(last.withColumn("leaf", F.col("turn") == F.col("last")), "threads", _id(2, F.col("conv_id") * 1000 + F.col("turn")), parent, F.concat(F.lit("turn"), "turn"), "file", F.length("text"))
    inner = last.where("turn < last").select(_id(2, F.col("conv_id") * 1000 + F.col("turn")).alias("i"))
    turns = turns.join(inner, turns.node_id == inner.i, "left").withColumn("kind", F.when(F.col("i").isNotNull(), "dir").otherwise("file")).drop("i")
    return _union(_root(spark, "threads"), _nodes(t.select("conv_id").distinct(), "threads", _id(1, F.col("conv_id")), F.lit(0), F.concat(F.lit("conv"), "conv_id"), "dir"), turns)


def calendar(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Users, days, event types, events."""
    e = load(spark, sf_dir, "events", "event_id", "ts", "user_id", "event_type", "value").withColumn("day", F.date_format("ts", "yyyy-MM-dd"))
    e = e.withColumn("at_day", F.concat_ws("/", "user_id", "day")).withColumn("at_type", F.concat_ws("/", "at_day", "event_type"))
    return _union(
        _root(spark, "calendar"),
        _nodes(e.select("user_id").distinct(), "calendar", _id(1, F.col("user_id")), F.lit(0), F.concat(F.lit("u"), "user_id"), "dir"),
        _nodes(e.select("user_id", "day", "at_day").distinct(), "calendar", _id(2, key48(F.col("at_day"))), _id(1, F.col("user_id")), F.col("day"), "dir"),
        _nodes(e.select("event_type", "at_day", "at_type").distinct(), "calendar", _id(3, key48(F.col("at_type"))), _id(2, key48(F.col("at_day"))), F.col("event_type"), "dir"),
        _nodes(e, "calendar", _id(4, F.col("event_id")), _id(3, key48(F.col("at_type"))), F.concat(F.lit("e"), "event_id"), "file", cents("value"), F.col("ts")),
    )


def flat(spark: SparkSession, sf_dir: str) -> DataFrame:
    """One directory of files only."""
    p = load(spark, sf_dir, "part", "p_partkey", "p_retailprice")
    return _union(_root(spark, "flat"), _nodes(p, "flat", _id(1, F.col("p_partkey")), F.lit(0), F.concat(F.lit("part"), "p_partkey"), "file", cents("p_retailprice")))


def catalogue(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Brands, types, parts."""
    p = load(spark, sf_dir, "part", "p_partkey", "p_brand", "p_type", "p_retailprice").withColumn("at", F.concat_ws("/", "p_brand", "p_type"))
    return _union(
        _root(spark, "catalogue"),
        _nodes(p.select("p_brand").distinct(), "catalogue", _id(1, key48(F.col("p_brand"))), F.lit(0), F.col("p_brand"), "dir"),
        _nodes(p.select("p_brand", "p_type", "at").distinct(), "catalogue", _id(2, key48(F.col("at"))), _id(1, key48(F.col("p_brand"))), F.col("p_type"), "dir"),
        _nodes(p, "catalogue", _id(3, F.col("p_partkey")), _id(2, key48(F.col("at"))), F.concat(F.lit("part"), "p_partkey"), "file", cents("p_retailprice")),
    )


def vectors(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Labels, vectors."""
    v = load(spark, sf_dir, "embeddings")
    return _union(
        _root(spark, "vectors"),
        _nodes(v.select("label").distinct(), "vectors", _id(1, F.col("label")), F.lit(0), F.col("label"), "dir"),
        _nodes(v, "vectors", _id(2, F.col("vec_id")), _id(1, F.col("label")), F.concat(F.lit("v"), "vec_id"), "file", F.size("embedding") * 4),
    )


def lines(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Documents, their lines."""
    d = load(spark, sf_dir, "documents", "doc_id", "text")
    each = d.select("doc_id", F.posexplode(F.split("text", "\n", -1)).alias("k", "line"))
    return _union(
        _root(spark, "lines"),
        _nodes(d, "lines", _id(1, F.col("doc_id")), F.lit(0), F.concat(F.lit("d"), "doc_id"), "dir"),
        _nodes(each, "lines", _id(2, F.col("doc_id") * 100_000 + F.col("k")), _id(1, F.col("doc_id")), F.concat(F.lit("line"), "k"), "file", F.length("line")),
    )


TREES = {f.__name__: f for f in (star, shelf, web, threads, calendar, flat, catalogue, vectors, lines)}


def tree(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """The nodes of one of the trees: tree, node_id, parent_id (null: the root), name, kind (dir, file), size, mtime."""
    return TREES[name](spark, sf_dir)


def hard_links(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Documents with the text of an earlier one: src_id (the later document), dst_id, link_kind."""
    d = load(spark, sf_dir, "documents", "doc_id", "text").select(_id(3, F.col("doc_id")).alias("src_id"), F.md5("text").alias("t"))
    first = d.groupBy("t").agg(F.min("src_id").alias("dst_id"))
    return d.join(first, "t").where("src_id <> dst_id").select("src_id", "dst_id", F.lit("hard").alias("link_kind"))


def page_links(spark: SparkSession, sf_dir: str) -> DataFrame:
    """References of pages, resolved against their own host and path: page_id, target, dangling."""
    p = load(spark, sf_dir, "pages")
    steps = F.array_join(url_steps(F.col("url")), "/")
    host = F.array_join(F.reverse(F.split(F.regexp_extract("url", "^[a-z]+://([^/?#]*)", 1), r"\.")), "/")
    refs = p.select("page_id", host.alias("host"), F.explode(F.regexp_extract_all("html", F.lit('href="([^"]*)"'), F.lit(1))).alias("ref"))
    # a path of its own host is told from one with a scheme by its first character
    target = F.when(F.col("ref").startswith("/"), F.concat("host", F.regexp_replace("ref", "[?#].*$|/$", ""))).otherwise(F.array_join(url_steps(F.col("ref")), "/"))
    refs = refs.withColumn("target", target)
    known = p.select(steps.alias("known")).distinct()
    return refs.join(known, refs.target == known.known, "left").select("page_id", "target", F.col("known").isNull().alias("dangling"))
