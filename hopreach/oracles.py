"""DuckDB SQL of the registered graph queries, put together from named subqueries."""

from __future__ import annotations

from hopreach.operators.workload import U_SHIFT, U_STEP, V_SHIFT, V_STEP

_ITEMS = "l_orderkey ORDER BY l_linenumber, l_partkey, l_suppkey, l_quantity, l_extendedprice, l_discount, l_tax, l_shipdate, l_returnflag, l_linestatus"
_BOUGHT = f"SELECT l_partkey AS src, lead(l_partkey) OVER (PARTITION BY {_ITEMS}) AS dst, l_returnflag AS f, l_quantity AS q FROM lineitem"
_FLOW = "SELECT user_id AS src, lead(user_id) OVER (ORDER BY ts, event_id) AS dst, event_type AS t FROM events"

#: Raw edges of each graph.
RAW = {
    "g1": "SELECT src, dst FROM (SELECT o_custkey AS src, lead(o_custkey) OVER (PARTITION BY o_orderpriority ORDER BY o_orderdate, o_orderkey) AS dst, o_orderstatus AS s FROM orders) WHERE s = 'F'",
    "g2": f"SELECT src, dst FROM ({_BOUGHT}) WHERE f = 'R' AND q >= 35",
    "g3": f"SELECT src, dst FROM ({_BOUGHT})",
    "g4": "SELECT 'p' || l_partkey AS src, 's' || l_suppkey AS dst FROM lineitem WHERE l_returnflag = 'A' UNION ALL SELECT 's' || l_suppkey, 'p' || l_partkey FROM lineitem WHERE l_returnflag = 'R'",
    "g5": "SELECT 'c' || o_custkey AS src, 'p' || l_partkey AS dst FROM lineitem JOIN orders ON l_orderkey = o_orderkey UNION ALL SELECT 'p' || l_partkey, 's' || l_suppkey FROM lineitem UNION ALL SELECT 's' || s_suppkey, 'n' || s_nationkey FROM supplier UNION ALL SELECT 'n' || n_nationkey, 'r' || n_regionkey FROM nation",
    "g6": "SELECT 'r' || n_regionkey AS src, 'n' || n_nationkey AS dst FROM nation UNION ALL SELECT 'n' || s_nationkey, 's' || s_suppkey FROM supplier UNION ALL SELECT 'n' || c_nationkey, 'c' || c_custkey FROM customer UNION ALL SELECT 'c' || o_custkey, 'o' || o_orderkey FROM orders",
    "g7": "SELECT src, dst FROM (SELECT a.vec_id AS src, b.vec_id AS dst, row_number() OVER (PARTITION BY a.vec_id ORDER BY list_cosine_similarity(a.embedding::DOUBLE[], b.embedding::DOUBLE[]) DESC, b.vec_id) AS nth FROM embeddings a JOIN embeddings b ON a.vec_id <> b.vec_id) WHERE nth <= 3",
    "g8": "SELECT o_orderkey AS src, lead(o_orderkey) OVER (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey) AS dst FROM orders",
    "g9": "SELECT 'h' || regexp_extract(url, '^[a-z]+://([^/]+)', 1) AS src, 'g' || page_id AS dst FROM pages UNION ALL SELECT 'g' || page_id, 'a' || unnest(regexp_extract_all(html, 'href=\"([^\"]*)\"', 1)) FROM pages",
    "g10": f"SELECT src, dst FROM ({_FLOW})",
    "g10e": f"SELECT src, dst FROM ({_FLOW}) WHERE t = 'error'",
    "g11": "SELECT conv_id || ':' || turn AS src, conv_id || ':' || lead(turn) OVER (PARTITION BY conv_id ORDER BY turn) AS dst FROM (SELECT DISTINCT conv_id, turn FROM conversations)",
}


def graph(name: str) -> str:
    """e (src, dst) over numbers, names (vid, vkey), v (vid)."""
    return f"""raw AS (SELECT DISTINCT src, dst FROM ({RAW[name]}) WHERE src IS NOT NULL AND dst IS NOT NULL AND src <> dst),
names AS MATERIALIZED (SELECT key AS vkey, (row_number() OVER (ORDER BY key) - 1)::BIGINT AS vid FROM (SELECT src AS key FROM raw UNION SELECT dst FROM raw)),
e AS MATERIALIZED (SELECT a.vid AS src, b.vid AS dst FROM raw JOIN names a ON a.vkey = raw.src JOIN names b ON b.vkey = raw.dst),
v AS (SELECT vid FROM names)"""


def sql(name: str, *more: str, select: str) -> str:
    return "WITH RECURSIVE " + ",\n".join([graph(name), *more]) + f"\n{select}"


CLOSURE = "reach(s, t) AS (SELECT vid, vid FROM v UNION SELECT reach.s, e.dst FROM reach JOIN e ON e.src = reach.t)"
COMP = "comp AS MATERIALIZED (SELECT a.s AS vid, min(a.t) AS comp FROM reach a JOIN reach b ON a.s = b.t AND a.t = b.s GROUP BY a.s)"
SOURCES = "roots AS MATERIALIZED (SELECT min(vid) AS vid FROM comp WHERE comp NOT IN (SELECT d.comp FROM e JOIN comp s ON s.vid = e.src JOIN comp d ON d.vid = e.dst WHERE s.comp <> d.comp) GROUP BY comp)"
#: For DAGs components are vertices: roots need no closure.
DAG_SOURCES = "roots AS MATERIALIZED (SELECT vid FROM v WHERE vid NOT IN (SELECT dst FROM e))"
LEVELS = """walk(vid, lvl) AS (SELECT vid, 1 FROM roots UNION SELECT e.dst, walk.lvl + 1 FROM walk JOIN e ON e.src = walk.vid WHERE walk.lvl < 60 AND walk.lvl < (SELECT count(*) FROM v)),
levels AS MATERIALIZED (SELECT vid, min(lvl) AS lvl FROM walk GROUP BY vid)"""
TREE = """parents AS MATERIALIZED (SELECT e.dst AS vid, min(e.src) AS parent FROM e JOIN levels a ON a.vid = e.src JOIN levels b ON b.vid = e.dst WHERE a.lvl = b.lvl - 1 GROUP BY e.dst),
tree AS MATERIALIZED (SELECT -1::BIGINT AS parent, vid, false AS is_echo, 1 AS lvl FROM roots
  UNION ALL SELECT p.parent, p.vid, false, l.lvl FROM parents p JOIN levels l ON l.vid = p.vid WHERE p.vid NOT IN (SELECT vid FROM roots)
  UNION ALL SELECT e.src, e.dst, true, l.lvl + 1 FROM e JOIN levels l ON l.vid = e.src WHERE e.dst IN (SELECT vid FROM roots) OR e.src <> (SELECT parent FROM parents p WHERE p.vid = e.dst)),
paths(vid, is_echo, path) AS (SELECT vid, is_echo, [vid] FROM tree WHERE parent = -1
  UNION ALL SELECT t.vid, t.is_echo, list_append(p.path, t.vid) FROM paths p JOIN tree t ON t.parent = p.vid AND NOT p.is_echo),
nodes AS MATERIALIZED (SELECT vid, is_echo, len(path) AS lvl, path, row_number() OVER (ORDER BY path) AS nth FROM paths),
above AS MATERIALIZED (SELECT unnest(CASE WHEN is_echo THEN path[1:len(path) - 1] ELSE path END) AS vid, unnest(range(0, CASE WHEN is_echo THEN len(path) - 1 ELSE len(path) END)) AS deep, is_echo, lvl FROM nodes),
sums AS (SELECT vid, count(*) AS size, coalesce(min(CASE WHEN is_echo THEN lvl - deep - 1 END), 2147483647)::INTEGER AS echo_gap FROM above GROUP BY vid),
labels AS MATERIALIZED (SELECT n.vid, n.is_echo, n.lvl, 2 * n.nth - n.lvl AS tin, s.size, s.echo_gap FROM nodes n LEFT JOIN sums s ON s.vid = n.vid)"""


def rooted(name: str) -> list[str]:
    return [DAG_SOURCES, LEVELS] if name in ("g5", "g6", "g8", "g9", "g11") else [CLOSURE, COMP, SOURCES, LEVELS]


def uniform(k: str, queries: int = 100) -> str:
    return f"q AS MATERIALIZED (SELECT g AS qid, (g * {U_STEP} + {U_SHIFT}) % n AS u, (g * {V_STEP} + {V_SHIFT}) % n AS v, {k} AS k FROM (SELECT range AS g FROM range({queries})), (SELECT count(*) AS n FROM v))"


SEARCH = """hit(qid, t, hop) AS (SELECT qid, u, 0 FROM q WHERE k >= 0 UNION SELECT hit.qid, e.dst, hit.hop + 1 FROM hit JOIN q ON q.qid = hit.qid JOIN e ON e.src = hit.t WHERE hit.hop < q.k),
met AS (SELECT DISTINCT qid, t FROM hit)"""
FREE_SEARCH = "met(qid, t) AS (SELECT qid, u FROM q UNION SELECT met.qid, e.dst FROM met JOIN e ON e.src = met.t)"
ANSWER = "SELECT q.qid, q.u, q.v, q.k::INTEGER AS k, met.t IS NOT NULL AS reachable FROM q LEFT JOIN met ON met.qid = q.qid AND met.t = q.v"


def answers(name: str, k: int | None) -> str:
    if k is None:
        return sql(name, uniform("NULL::INTEGER"), FREE_SEARCH, select=ANSWER)
    return sql(name, uniform(str(k)), SEARCH, select=ANSWER)


DISTANCES = """far(s, t, hops) AS (SELECT vid, vid, 0 FROM v UNION SELECT far.s, e.dst, far.hops + 1 FROM far JOIN e ON e.src = far.t WHERE far.hops < 64),
dist AS MATERIALIZED (SELECT s, t, min(hops) AS hops FROM far WHERE s <> t GROUP BY s, t)"""


def within(name: str, k: int) -> str:
    return sql(name, f"far(s, t, hops) AS (SELECT vid, vid, 0 FROM v WHERE vid % 97 = 0 UNION SELECT far.s, e.dst, far.hops + 1 FROM far JOIN e ON e.src = far.t WHERE far.hops < {k})", select="SELECT s AS src, t AS dst, min(hops)::INTEGER AS hops FROM far GROUP BY s, t HAVING min(hops) > 0")
