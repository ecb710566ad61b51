"""DuckDB SQL for the catalog's queries: derived graphs, reach-closure trees, measures of SQL-expressible partitions."""

from __future__ import annotations


def _pair(a: str, b: str, source: str) -> str:
    return f"SELECT DISTINCT least(a, b) AS src, greatest(a, b) AS dst FROM (SELECT {a} AS a, {b} AS b FROM {source}) WHERE a <> b"


def _named(pairs: str) -> str:
    """Edges between text columns a, b of a query, by bytewise dense ids."""
    return f"""SELECT DISTINCT least(x.vid, y.vid) AS src, greatest(x.vid, y.vid) AS dst FROM ({pairs}) p
JOIN (SELECT key, row_number() OVER (ORDER BY key) - 1 AS vid FROM (SELECT a AS key FROM ({pairs}) UNION SELECT b FROM ({pairs}))) x ON p.a = x.key
JOIN (SELECT key, row_number() OVER (ORDER BY key) - 1 AS vid FROM (SELECT a AS key FROM ({pairs}) UNION SELECT b FROM ({pairs}))) y ON p.b = y.key WHERE x.vid <> y.vid"""


_LINES = "SELECT DISTINCT doc_id, trim(line) AS line FROM (SELECT doc_id, unnest(string_split(text, chr(10))) AS line FROM documents) WHERE length(trim(line)) >= 20"
DOC_LINES = f"SELECT doc_id, line FROM ({_LINES}) WHERE line IN (SELECT line FROM ({_LINES}) GROUP BY line HAVING count(*) > 1)"
PAGE_LINKS = "SELECT DISTINCT host, path FROM (SELECT regexp_extract(url, '^[a-z]+://([^/?#]+)', 1) AS host, regexp_extract(link, '^([^?#]*)', 1) AS path FROM (SELECT url, unnest(regexp_extract_all(html, 'href=\"([^\"]*)\"', 1)) AS link FROM pages)) WHERE host <> '' AND path <> ''"
_ORDERED = "lineitem JOIN orders ON l_orderkey = o_orderkey"

EDGES = {
    "part_supp": _pair("l_partkey * 8", "l_suppkey * 8 + 1", "lineitem"),
    "cust_part": _pair("o_custkey * 8 + 2", "l_partkey * 8", _ORDERED),
    "cust_supp": _pair("o_custkey * 8 + 2", "l_suppkey * 8 + 1", _ORDERED),
    "order_part": _pair("l_orderkey * 8 + 3", "l_partkey * 8", "lineitem"),
    "part_copurchase": _pair("x.l_partkey * 8", "y.l_partkey * 8", "lineitem x JOIN lineitem y USING (l_orderkey)"),
    "supp_coship": _pair("x.l_suppkey * 8 + 1", "y.l_suppkey * 8 + 1", "lineitem x JOIN lineitem y USING (l_orderkey)"),
    "cust_order": _pair("o_custkey * 8 + 2", "o_orderkey * 8 + 3", "orders"),
    "user_prop": _pair("user_id * 8 + 4", "CAST(json_extract_string(props, '$.k') AS BIGINT) * 8 + 5", "events"),
    "user_transition": _pair("user_id * 8 + 4", "nxt * 8 + 4", "(SELECT user_id, lead(user_id) OVER (ORDER BY ts, event_id) AS nxt FROM events)"),
    "geo_tree": "SELECT least(a, b) AS src, greatest(a, b) AS dst FROM (SELECT n_regionkey::BIGINT * 8 + 7 AS a, n_nationkey::BIGINT * 8 + 6 AS b FROM nation UNION ALL SELECT c_nationkey::BIGINT * 8 + 6, c_custkey * 8 + 2 FROM customer UNION ALL SELECT s_nationkey::BIGINT * 8 + 6, s_suppkey * 8 + 1 FROM supplier)",
    "doc_line": _named(f"SELECT 'd' || doc_id AS a, 'l' || line AS b FROM ({DOC_LINES})"),
    "page_link": _named(f"SELECT 'h' || host AS a, 'u' || path AS b FROM ({PAGE_LINKS})"),
    "conv_chain": _pair("x.conv_id * 1024 + x.turn", "y.conv_id * 1024 + y.turn", "conversations x JOIN conversations y ON x.conv_id = y.conv_id AND y.turn = x.turn + 1"),
}


def tree_ctes(name: str, measure: str = "count(*)") -> str:
    """e edges, d degrees, t tree (vid, measure, parent, k rank, p parent's rank): parents are the least later ranks that a walk through earlier ones reaches."""
    return f"""WITH RECURSIVE e AS MATERIALIZED ({EDGES[name]}),
d AS MATERIALIZED (SELECT vid, measure, row_number() OVER (ORDER BY measure, vid) AS k FROM (SELECT vid, ({measure})::BIGINT AS measure FROM (SELECT src AS vid FROM e UNION ALL SELECT dst FROM e) GROUP BY vid)),
a AS MATERIALIZED (SELECT x.k AS u, y.k AS v FROM e JOIN d x ON src = x.vid JOIN d y ON dst = y.vid UNION ALL SELECT y.k, x.k FROM e JOIN d x ON src = x.vid JOIN d y ON dst = y.vid),
reach AS (SELECT k AS x, k AS w FROM d UNION SELECT reach.x, a.v FROM reach JOIN a ON reach.w = a.u WHERE reach.w <= reach.x),
t AS MATERIALIZED (SELECT d.vid, d.measure, z.vid AS parent, d.k, z.k AS p FROM d LEFT JOIN (SELECT x, min(w) AS p FROM reach WHERE w > x GROUP BY x) g ON g.x = d.k LEFT JOIN d z ON z.k = g.p)"""


_UP = """, up AS (SELECT k AS x, k AS z FROM t UNION ALL SELECT up.x, t.p FROM up JOIN t ON up.z = t.k WHERE t.p IS NOT NULL)"""


def tree(name: str, measure: str = "count(*)") -> str:
    return tree_ctes(name, measure) + " SELECT vid, measure, parent FROM t"


def depth(name: str) -> str:
    return tree_ctes(name) + _UP + " SELECT max(n) AS depth FROM (SELECT x, count(*) AS n FROM up GROUP BY x)"


def sizes(name: str) -> str:
    return tree_ctes(name) + _UP + " SELECT t.vid, s.n AS supr, b.n AS subt FROM t JOIN (SELECT x, count(*) AS n FROM up GROUP BY x) s ON s.x = t.k JOIN (SELECT z, count(*) AS n FROM up GROUP BY z) b ON b.z = t.k"


def weights(name: str) -> str:
    return tree_ctes(name) + _UP + """, w AS (SELECT t.k, count(a.v) AS weight FROM t LEFT JOIN a ON a.u = t.k AND a.v > t.k GROUP BY t.k)
SELECT t.vid, w.weight, s.n AS subtree_weight FROM t JOIN w USING (k) JOIN (SELECT z, sum(weight)::BIGINT AS n FROM up JOIN w ON w.k = up.x GROUP BY z) s ON s.z = t.k"""


def levels(name: str) -> str:
    return tree_ctes(name) + _UP + " SELECT n AS supr, count(*) AS vertices FROM (SELECT x, count(*) AS n FROM up GROUP BY x) GROUP BY n"


def attack(name: str, measure: str = "count(*)") -> str:
    return tree_ctes(name, measure) + _UP + " SELECT k AS kept, max(n) OVER (ORDER BY k) AS largest FROM (SELECT z AS k, count(*) AS n FROM up GROUP BY z)"


def roots(name: str) -> str:
    return tree_ctes(name) + " SELECT count(*) AS vertices, count(*) FILTER (WHERE parent IS NULL) AS trees FROM t"


def _parts(name: str, expression: str) -> str:
    return f"WITH e AS ({EDGES[name]}), p AS (SELECT src, dst, ({expression})::INTEGER AS part FROM e), i AS (SELECT DISTINCT vid, part FROM (SELECT src AS vid, part FROM p UNION ALL SELECT dst, part FROM p))"


#: The arithmetic hashes of an edge and of its earlier id; the prime keeps ids that share a factor apart.
EDGE_HASH = "((src % 1000003 * 7919 + dst % 1000003 * 104729) % 1000003)"
VERTEX_HASH = "(src % 1000003 * 7919 % 1000003)"
_HASH = f"{EDGE_HASH} % 8"


def hash_parts(name: str) -> str:
    return _parts(name, _HASH) + " SELECT * FROM p"


def hash_volume(name: str) -> str:
    return _parts(name, _HASH) + " SELECT (count(*) - count(DISTINCT vid)) AS volume FROM i"


def hash_by_part(name: str) -> str:
    return _parts(name, _HASH) + " SELECT part, count(*) FILTER (WHERE part < last) AS separators FROM i JOIN (SELECT vid, max(part) AS last FROM i GROUP BY vid) USING (vid) GROUP BY part"


def hash_balance(name: str) -> str:
    return _parts(name, _HASH) + " SELECT round(max(n) * 8 / sum(n) - 1, 6) AS imbalance FROM (SELECT count(*) AS n FROM p GROUP BY part)"


def hash_replication(name: str) -> str:
    return _parts(name, _HASH) + " SELECT round(avg(n), 6) AS replication_factor FROM (SELECT count(*) AS n FROM i GROUP BY vid)"


def hash_norm(name: str) -> str:
    return _parts(name, _HASH) + " SELECT round((SELECT count(*) - count(DISTINCT vid) FROM i) / (SELECT count(*) FROM p), 6) AS volume_per_edge"


def vertex_parts(name: str) -> str:
    return _parts(name, f"{VERTEX_HASH} % 8") + " SELECT * FROM p"


def hub_parts(name: str, threshold: int) -> str:
    return f"""WITH e AS ({EDGES[name]}), d AS (SELECT vid, count(*) AS m FROM (SELECT src AS vid FROM e UNION ALL SELECT dst FROM e) GROUP BY vid),
o AS (SELECT src, dst, CASE WHEN (x.m, src) < (y.m, dst) THEN src ELSE dst END AS lo, CASE WHEN (x.m, src) < (y.m, dst) THEN dst ELSE src END AS hi, CASE WHEN (x.m, src) < (y.m, dst) THEN x.m ELSE y.m END AS lo_m FROM e JOIN d x ON src = x.vid JOIN d y ON dst = y.vid)
SELECT src, dst, (CASE WHEN lo_m < {threshold} THEN {VERTEX_HASH.replace('src', 'lo')} % 8 ELSE {VERTEX_HASH.replace('src', 'hi')} % 8 END)::INTEGER AS part FROM o"""


def chunk_parts(name: str, k: int) -> str:
    return f"""WITH e AS ({EDGES[name]}), d AS (SELECT vid, count(*) AS m FROM (SELECT src AS vid FROM e UNION ALL SELECT dst FROM e) GROUP BY vid),
o AS (SELECT src, dst, CASE WHEN (x.m, src) < (y.m, dst) THEN src ELSE dst END AS lo FROM e JOIN d x ON src = x.vid JOIN d y ON dst = y.vid),
w AS (SELECT lo, m, count(*) AS w FROM o JOIN d ON lo = vid GROUP BY lo, m),
r AS (SELECT lo, sum(w) OVER (ORDER BY m, lo) - w AS before, sum(w) OVER () AS total FROM w)
SELECT src, dst, floor(before * {k} / total)::INTEGER AS part FROM o JOIN r USING (lo)"""


def mod_cut(name: str) -> str:
    return f"WITH e AS ({EDGES[name]}) SELECT count(*) FILTER (WHERE src // 8 % 4 <> dst // 8 % 4) AS cut FROM e"


def mod_volume(name: str) -> str:
    return f"""WITH e AS ({EDGES[name]}), b AS (SELECT src AS v, dst AS o FROM e UNION ALL SELECT dst, src FROM e),
i AS (SELECT DISTINCT v, part FROM (SELECT v, o // 8 % 4 AS part FROM b UNION ALL SELECT v, v // 8 % 4 FROM b)) SELECT count(*) - count(DISTINCT v) AS volume FROM i"""


def degrees(name: str) -> str:
    return f"WITH e AS ({EDGES[name]}) SELECT vid, count(*) AS measure FROM (SELECT src AS vid FROM e UNION ALL SELECT dst FROM e) GROUP BY vid"


def ranks(name: str) -> str:
    return f"SELECT vid, measure, row_number() OVER (ORDER BY measure, vid) - 1 AS rank FROM ({degrees(name)})"


def stats(names: list[str]) -> str:
    one = lambda n: f"SELECT '{n}' AS graph, count(*) AS n, (sum(measure) / 2)::BIGINT AS m, (sum(measure) * 6)::BIGINT AS bytes, max(measure) AS max_degree, quantile_cont(measure, 0.5)::DOUBLE AS median_degree FROM ({degrees(n)})"
    return " UNION ALL ".join(map(one, names))
