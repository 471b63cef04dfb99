"""DuckDB SQL of the experiments whose rows follow from the tables alone."""

from grovewalk.functions.draws import draw_sql
from grovewalk.plans.tree_sql import CODE, HARD_LINKS, nodes, walked

LINKS = f"""
WITH {nodes("shelf")},
links AS ({HARD_LINKS}),
every AS (SELECT count(*) AS n FROM nodes),
known AS (SELECT count(*) AS n FROM links)
SELECT every.n - known.n AS ignored, every.n AS followed, known.n AS links FROM every, known
"""


def _copies(tree: str) -> str:
    """Tasks of the pool, file by file and in segments, and their greedy bounds and schedule."""
    return f"""
{tree}_files AS (SELECT node_id, size FROM ({nodes(tree).split("(", 1)[1][:-1]}) WHERE kind = 'file'),
{tree}_tasks AS (
  SELECT 'files' AS how, node_id, 0 AS seg, size AS bytes FROM {tree}_files
  UNION ALL
  SELECT 'segments', node_id, seg, least(4096, size - seg * 4096)
  FROM (SELECT *, unnest(range(0, greatest(1, CAST(ceil(size / 4096) AS BIGINT)))) AS seg FROM {tree}_files)),
{tree}_order AS (
  SELECT how, 0.001 + bytes / 1e6 AS cost,
         (row_number() OVER (
            PARTITION BY how
            ORDER BY length(bin(bytes)) DESC, {draw_sql("'copy'", "node_id", "seg")} % 64, bytes DESC, node_id, seg) - 1) % 32 AS turn
  FROM {tree}_tasks),
{tree}_loads AS (
  SELECT how, CASE WHEN turn < 16 THEN turn ELSE 31 - turn END AS worker, round(sum(cost), 6) AS seconds FROM {tree}_order GROUP BY 1, 2),
{tree}_pool AS (
  SELECT how, count(*) AS tasks, 2 * count(*) AS messages,
         round(greatest(max(cost), sum(cost) / 16), 6) AS least_seconds, round(sum(cost) / 16 + max(cost), 6) AS most_seconds
  FROM {tree}_order GROUP BY how),
{tree}_serial AS (SELECT count(*) AS files, round(count(*) * 0.001 + sum(size) / 1e6, 6) AS seconds FROM {tree}_files)"""


def _copy_rows(tree: str) -> str:
    return f"""
SELECT '{tree}' AS tree, 'serial' AS how, files AS tasks, CAST(0 AS BIGINT) AS messages,
       round(seconds, 3) AS least_seconds, round(seconds, 3) AS most_seconds, round(seconds, 3) AS scheduled FROM {tree}_serial
UNION ALL
SELECT '{tree}', how, tasks, messages, round(least_seconds, 3), round(most_seconds, 3),
       (SELECT round(max(seconds), 3) FROM {tree}_loads l WHERE l.how = p.how) FROM {tree}_pool p"""


COPIES = "WITH " + ",".join(map(_copies, ("shelf", "lines"))) + "\nUNION ALL".join(map(_copy_rows, ("shelf", "lines")))

SEARCH = """
WITH pieces AS (
  SELECT doc_id AS id, text, 1 AS d, 0 AS p FROM documents
  UNION ALL
  SELECT page_id, regexp_replace(html, '<[^>]*>', '', 'g'), 0, 1 FROM pages),
found AS (SELECT DISTINCT b.item_id, x.id, x.d, x.p FROM pieces x JOIN benchmark b ON b.text <> '' AND contains(x.text, b.text))
SELECT item_id, CAST(sum(d) AS BIGINT) AS documents, CAST(sum(p) AS BIGINT) AS pages FROM found GROUP BY item_id
"""

CHAINS = walked("threads") + "SELECT CAST(depth AS INTEGER) AS depth, count(*) AS n, count(*) AS by_doubling FROM w GROUP BY depth"

LISTING = """
SELECT o_orderstatus AS status, o_orderpriority AS priority, true AS has_files, count(*) AS orders FROM orders GROUP BY 1, 2
"""

STOLEN = """
WITH dirs AS (SELECT DISTINCT o_orderstatus AS a, o_orderpriority AS b FROM orders)
SELECT 'dir' AS kind, CAST(0 AS BIGINT) AS level, CAST(1 AS BIGINT) AS n
UNION ALL SELECT 'dir', 1, count(DISTINCT a) FROM dirs
UNION ALL SELECT 'dir', 2, count(*) FROM dirs
"""

CURVES = """
WITH g AS (
  SELECT day, n, CAST(pow(2, k) AS BIGINT) AS p FROM (SELECT o_orderdate AS day, 1 + count(*) AS n FROM orders GROUP BY 1) a, range(1, 11) b(k)),
c AS (
  SELECT day, n, p, n / p AS depth, (n - 1) * (2 * 0.5::DOUBLE + 0.001) + 0.001::DOUBLE * n * (n - 1) / 2 AS transfer,
         2 * (n - 1)::DOUBLE * p * (p - 2) * (0.5 + 0.001) AS fruitless
  FROM g)
SELECT *, CASE WHEN transfer >= fruitless THEN 'transfer' ELSE 'fruitless' END AS term FROM c
"""

TOTALS = """
SELECT user_id, count(*) AS events, CAST(sum(CAST(round(value * 100) AS BIGINT)) AS BIGINT) AS hundredths FROM events GROUP BY user_id
"""

TOKENS = """
WITH t AS (SELECT doc_id, unnest(string_split_regex(lower(text), '[^a-z]+')) AS token FROM documents)
SELECT token, count(DISTINCT doc_id) AS documents, count(*) AS occurrences, min(doc_id) AS first_doc
FROM t WHERE token <> '' GROUP BY token HAVING count(DISTINCT doc_id) >= 2
"""

#: By the name of the experiment; the others replay protocols, which SQL cannot.
WORKLOAD_SQL = {
    "links_followed": LINKS, "archive_copy": COPIES, "content_search": SEARCH, "content_index": TOKENS, "deep_chains": CHAINS, "changing_tree": TOTALS,
    "real_listing": LISTING, "stolen_listing": STOLEN, "cost_curves": CURVES,
}

#: Ids of the tree of regions whose rows a query takes out.
GONE = f"node_id NOT BETWEEN {3 * CODE} AND {3 * CODE + 20}"
EMPTY = f"""
WITH {nodes("star")}
SELECT n.node_id, n.name FROM nodes n LEFT JOIN (SELECT DISTINCT parent_id AS p FROM nodes) c ON c.p = n.node_id WHERE n.kind = 'dir' AND c.p IS NULL
"""
ORPHANS = f"""
WITH {nodes("star")}, left_over AS (SELECT node_id, parent_id FROM nodes WHERE {GONE})
SELECT n.node_id, n.parent_id FROM left_over n LEFT JOIN left_over u ON u.node_id = n.parent_id WHERE n.parent_id IS NOT NULL AND u.node_id IS NULL
"""
ONCE = walked("web") + """, v AS (SELECT node_id, count(*) AS times FROM w GROUP BY node_id)
SELECT count(*) FILTER (v.node_id IS NULL) AS missing, CAST(coalesce(sum(v.times - 1), 0) AS BIGINT) AS extra
FROM nodes n LEFT JOIN v ON v.node_id = n.node_id
"""
