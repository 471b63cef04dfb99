"""The trees, their walks and their links as DuckDB SQL, against which the queries are compared."""

from grovewalk.functions.draws import key48_sql as key

CODE = 10**15
NULL_TIME = "CAST(NULL AS TIMESTAMP)"


def _n(node: str, parent: str, name: str, kind: str, size: str, source: str, mtime: str = NULL_TIME) -> str:
    return f"SELECT {node} AS node_id, {parent} AS parent_id, {name} AS name, '{kind}' AS kind, CAST({size} AS BIGINT) AS size, {mtime} AS mtime FROM {source}"


def _id(code: int, k: str) -> str:
    return f"{code * CODE} + CAST({k} AS BIGINT)"


def _root(name: str) -> str:
    return f"SELECT CAST(0 AS BIGINT) AS node_id, CAST(NULL AS BIGINT) AS parent_id, '{name}' AS name, 'dir' AS kind, CAST(0 AS BIGINT) AS size, {NULL_TIME} AS mtime"


def _all(*parts: str) -> str:
    return "\nUNION ALL ".join(parts)


_LINES = """(SELECT *, row_number() OVER (PARTITION BY l_orderkey ORDER BY l_partkey, l_suppkey, l_linenumber, l_quantity, l_extendedprice, l_discount, l_tax, l_returnflag, l_linestatus, l_shipdate) AS rn FROM lineitem)"""
_STEPS = r"""(SELECT page_id, html, list_concat(list_reverse(string_split(split_part(bare, '/', 1), '.')), list_filter(string_split(regexp_replace(bare, '^[^/]*', ''), '/'), lambda s: s <> '')) AS steps
  FROM (SELECT page_id, html, regexp_replace(regexp_replace(url, '^[a-z]+://', ''), '[?#].*$', '') AS bare FROM pages))"""
_PREFIXES = f"""(SELECT DISTINCT list_aggregate(steps[1:k], 'string_agg', '/') AS at, list_aggregate(steps[1:k-1], 'string_agg', '/') AS up, steps[k] AS name, k FROM (SELECT steps, unnest(range(1, len(steps) + 1)) AS k FROM {_STEPS}))"""
_EVENTS = "(SELECT *, strftime(ts, '%Y-%m-%d') AS day, user_id || '/' || strftime(ts, '%Y-%m-%d') AS at_day, user_id || '/' || strftime(ts, '%Y-%m-%d') || '/' || event_type AS at_type FROM events)"

TREE_SQL = {
    "star": _all(
        _root("star"),
        _n(_id(1, "r_regionkey"), "0", "r_name", "dir", "0", "region"),
        _n(_id(2, "n_nationkey"), _id(1, "n_regionkey"), "n_name", "dir", "0", "nation"),
        _n(_id(3, "c_custkey"), _id(2, "c_nationkey"), "c_name", "dir", "0", "customer"),
        _n(_id(4, "o_orderkey"), _id(3, "o_custkey"), "'o' || o_orderkey", "dir", "0", "orders", "o_orderdate"),
        _n(_id(5, "l_orderkey * 1000 + rn"), _id(4, "l_orderkey"), "'l' || l_orderkey || '-' || rn", "file", "round(l_extendedprice * 100)", _LINES, "l_shipdate"),
    ),
    "shelf": _all(
        _root("shelf"),
        _n(_id(1, key("source")), "0", "source", "dir", "0", "(SELECT DISTINCT source FROM documents)"),
        _n(_id(2, key("source || '/' || lang")), _id(1, key("source")), "lang", "dir", "0", "(SELECT DISTINCT source, lang FROM documents)"),
        _n(_id(3, "doc_id"), _id(2, key("source || '/' || lang")), "'d' || doc_id", "file", "n_chars", "documents"),
    ),
    "web": _all(
        _root("web"),
        _n(_id(1, key("at_path")), f"CASE WHEN k = 1 THEN 0 ELSE {_id(1, key('up'))} END", "name", "dir", "0", _PREFIXES.replace(" AS at,", " AS at_path,")),
        _n(_id(2, "page_id"), _id(1, key("list_aggregate(steps, 'string_agg', '/')")), "'p' || page_id", "file", "length(html)", _STEPS),
    ),
    "threads": _all(
        _root("threads"),
        _n(_id(1, "conv_id"), "0", "'conv' || conv_id", "dir", "0", "(SELECT DISTINCT conv_id FROM conversations)"),
        "SELECT 2000000000000000 + conv_id * 1000 + turn, CASE WHEN turn = 0 THEN 1000000000000000 + conv_id ELSE 2000000000000000 + conv_id * 1000 + turn - 1 END, 'turn' || turn, CASE WHEN turn < max(turn) OVER (PARTITION BY conv_id) THEN 'dir' ELSE 'file' END, CAST(length(text) AS BIGINT), CAST(NULL AS TIMESTAMP) FROM conversations",
    ),
    "calendar": _all(
        _root("calendar"),
        _n(_id(1, "user_id"), "0", "'u' || user_id", "dir", "0", "(SELECT DISTINCT user_id FROM events)"),
        _n(_id(2, key("at_day")), _id(1, "user_id"), "day", "dir", "0", f"(SELECT DISTINCT user_id, day, at_day FROM {_EVENTS})"),
        _n(_id(3, key("at_type")), _id(2, key("at_day")), "event_type", "dir", "0", f"(SELECT DISTINCT event_type, at_day, at_type FROM {_EVENTS})"),
        _n(_id(4, "event_id"), _id(3, key("at_type")), "'e' || event_id", "file", "round(value * 100)", _EVENTS, "ts"),
    ),
    "flat": _all(_root("flat"), _n(_id(1, "p_partkey"), "0", "'part' || p_partkey", "file", "round(p_retailprice * 100)", "part")),
    "catalogue": _all(
        _root("catalogue"),
        _n(_id(1, key("p_brand")), "0", "p_brand", "dir", "0", "(SELECT DISTINCT p_brand FROM part)"),
        _n(_id(2, key("p_brand || '/' || p_type")), _id(1, key("p_brand")), "p_type", "dir", "0", "(SELECT DISTINCT p_brand, p_type FROM part)"),
        _n(_id(3, "p_partkey"), _id(2, key("p_brand || '/' || p_type")), "'part' || p_partkey", "file", "round(p_retailprice * 100)", "part"),
    ),
    "vectors": _all(
        _root("vectors"),
        _n(_id(1, "label"), "0", "CAST(label AS VARCHAR)", "dir", "0", "(SELECT DISTINCT label FROM embeddings)"),
        _n(_id(2, "vec_id"), _id(1, "label"), "'v' || vec_id", "file", "len(embedding) * 4", "embeddings"),
    ),
    "lines": _all(
        _root("lines"),
        _n(_id(1, "doc_id"), "0", "'d' || doc_id", "dir", "0", "documents"),
        _n(_id(2, "doc_id * 100000 + k"), _id(1, "doc_id"), "'line' || k", "file", "length(line)", "(SELECT doc_id, unnest(string_split(text, chr(10))) AS line, unnest(range(0, len(string_split(text, chr(10))))) AS k FROM documents)"),
    ),
}

HARD_LINKS = f"SELECT {CODE * 3} + doc_id AS src_id, {CODE * 3} + min(doc_id) OVER (PARTITION BY md5(text)) AS dst_id FROM documents QUALIFY doc_id <> min(doc_id) OVER (PARTITION BY md5(text))"


def nodes(tree: str) -> str:
    return f"nodes AS MATERIALIZED ({TREE_SQL[tree]})"


def walked(tree: str, prune: str = "false", first: str = "parent_id IS NULL") -> str:
    """CTEs nodes and w (the nodes with depth, and path and names from the root) of a walk; prune is a condition on the node above, `a`."""
    return f"""WITH RECURSIVE {nodes(tree)},
w AS (
  SELECT *, 0 AS depth, [node_id] AS path, [name] AS names FROM nodes WHERE {first}
  UNION ALL
  SELECT n.*, a.depth + 1, list_append(a.path, n.node_id), list_append(a.names, n.name) FROM w a JOIN nodes n ON n.parent_id = a.node_id WHERE NOT ({prune}))
"""
