"""DuckDB SQL of further methods: vertex orders, filled graphs, checks on a wrong tree, objectives' measures, streams."""

from __future__ import annotations

from . import cut_oracle, stream_oracle
from .oracle import _UP, EDGE_HASH, EDGES, degrees, tree_ctes

#: Rounds that the SQL of core numbers and of shortest paths takes; more than the given graphs need.
CORE_ROUNDS, PATH_ROUNDS = 60, 16

MD5_ORDER = "('0x' || substr(md5('1:' || vid), 1, 15))::BIGINT"


def order_rank(name: str, measure: str) -> str:
    return f"SELECT vid, row_number() OVER (ORDER BY m, vid) - 1 AS rank FROM (SELECT vid, ({measure})::BIGINT AS m FROM ({degrees(name)}))"


def reverse_rank(name: str) -> str:
    return f"SELECT vid, row_number() OVER (ORDER BY measure DESC, vid DESC) - 1 AS rank FROM ({degrees(name)})"


def core_order(name: str) -> str:
    """Core numbers as the limit of taking the h-index of the neighbours' values, from the degrees on."""
    return f"""WITH RECURSIVE e AS MATERIALIZED ({EDGES[name]}), b AS MATERIALIZED (SELECT src AS v, dst AS o FROM e UNION ALL SELECT dst, src FROM e),
g AS MATERIALIZED (SELECT v AS vid, count(*) AS m FROM b GROUP BY v),
h AS (SELECT 0 AS it, vid, m AS c FROM g UNION ALL
  SELECT it + 1, v, count(*) FILTER (WHERE oc >= rn) FROM (SELECT it, v, oc, row_number() OVER (PARTITION BY v ORDER BY oc DESC) AS rn FROM (SELECT h.it, b.v, h.c AS oc FROM h JOIN b ON b.o = h.vid)) WHERE it < {CORE_ROUNDS} GROUP BY it, v)
SELECT h.vid, c * 4294967296 + m AS measure FROM h JOIN g USING (vid) WHERE it = {CORE_ROUNDS}"""


def betweenness(name: str) -> str:
    """Shortest paths of all pairs, level by level, then the share of them that pass through each vertex, in whole thousandths."""
    return f"""WITH RECURSIVE e AS MATERIALIZED ({EDGES[name]}), b AS MATERIALIZED (SELECT src AS v, dst AS o FROM e UNION ALL SELECT dst, src FROM e),
bf AS (SELECT 0 AS lvl, v AS s, v, 0 AS d, 1::DOUBLE AS g FROM (SELECT DISTINCT v FROM b) UNION ALL
  SELECT lvl + 1, s, v, d, g FROM (SELECT lvl, s, v, d, g FROM bf UNION ALL
    SELECT x.lvl, x.s, b.o, x.d + 1, sum(x.g) FROM bf x JOIN b ON b.v = x.v LEFT JOIN bf y ON y.s = x.s AND y.v = b.o WHERE x.d = x.lvl AND y.s IS NULL GROUP BY x.lvl, x.s, b.o, x.d) WHERE lvl < {PATH_ROUNDS}),
sp AS MATERIALIZED (SELECT s, v AS t, d, g FROM bf WHERE lvl = {PATH_ROUNDS})
SELECT vid, floor(coalesce(score, 0) * 1000 + 0.001)::BIGINT AS measure FROM (SELECT DISTINCT v AS vid FROM b) LEFT JOIN (
  SELECT x.t AS vid, sum(x.g * y.g / z.g) AS score FROM sp x JOIN sp y ON y.s = x.t JOIN sp z ON z.s = x.s AND z.t = y.t WHERE x.s <> x.t AND y.t <> x.t AND x.s <> y.t AND x.d + y.d = z.d GROUP BY x.t) USING (vid)"""


def boundary_last(name: str) -> str:
    """Vertices of edges between different parts (id div 8 mod 4) last, then by degree."""
    return f"WITH e AS ({EDGES[name]}), c AS (SELECT DISTINCT vid FROM (SELECT src AS vid FROM e WHERE src // 8 % 4 <> dst // 8 % 4 UNION ALL SELECT dst FROM e WHERE src // 8 % 4 <> dst // 8 % 4)) SELECT g.vid, measure + CASE WHEN c.vid IS NULL THEN 0 ELSE 1099511627776 END AS measure FROM ({degrees(name)}) g LEFT JOIN c ON c.vid = g.vid"


def min_degree(name: str) -> str:
    """The filled graph (both ways, with a loop at each vertex) after each vertex of fewest neighbours, least id first, has gone and its neighbours have met."""
    return f"""WITH RECURSIVE e AS MATERIALIZED ({EDGES[name]}),
f AS (SELECT 0::BIGINT AS it, v, o FROM (SELECT src AS v, dst AS o FROM e UNION SELECT dst, src FROM e UNION SELECT src, src FROM e UNION SELECT dst, dst FROM e)
  UNION ALL SELECT DISTINCT it + 1, v, o FROM (
    WITH x AS (SELECT v AS x FROM f GROUP BY v ORDER BY count(*), v LIMIT 1), n AS (SELECT it, o AS u FROM f JOIN x ON v = x WHERE o <> x)
    SELECT it, v, o FROM f, x WHERE v <> x AND o <> x UNION ALL SELECT a.it, a.u, b.u FROM n a, n b))
SELECT v AS vid, it AS measure FROM (SELECT it, v, row_number() OVER (PARTITION BY it ORDER BY count(*), v) AS r FROM f GROUP BY it, v) WHERE r = 1"""


def filled(name: str) -> str:
    """Vertices that a walk through earlier ones reaches are the later neighbours in the filled graph."""
    return tree_ctes(name) + " SELECT (SELECT count(*) FROM reach WHERE w > x) AS edges, (SELECT count(*) FROM reach WHERE w > x) - (SELECT count(*) FROM e) AS fill, (SELECT max(n) FROM (SELECT count(*) AS n FROM reach WHERE w > x GROUP BY x)) AS width"


_WRONG = """, wp AS MATERIALIZED (SELECT u AS k, max(v) AS p FROM a WHERE v > u GROUP BY u), wt AS MATERIALIZED (SELECT d.k, d.vid, wp.p FROM d LEFT JOIN wp ON wp.k = d.k),
wu AS (SELECT k AS x, k AS z FROM wt UNION ALL SELECT wu.x, wt.p FROM wu JOIN wt ON wu.z = wt.k WHERE wt.p IS NOT NULL)"""


def wrong_tree_edges(name: str) -> str:
    """Edges without an ancestor and descendant where every vertex hangs on its last neighbour."""
    return tree_ctes(name) + _WRONG + " SELECT src, dst FROM e JOIN d x ON src = x.vid JOIN d y ON dst = y.vid WHERE NOT EXISTS (SELECT 1 FROM wu WHERE wu.x = x.k AND wu.z = y.k) AND NOT EXISTS (SELECT 1 FROM wu WHERE wu.x = y.k AND wu.z = x.k)"


def wrong_tree_siblings(name: str) -> str:
    return f"WITH bad AS ({wrong_tree_edges(name)}), base AS (" + tree_ctes(name) + _WRONG + " SELECT x, z, dx.vid AS vx, dz.vid AS vz FROM wu JOIN d dx ON dx.k = x JOIN d dz ON dz.k = z) SELECT src, dst, arg_min(m.vz, m.z) AS z FROM bad JOIN base m ON m.vx = src JOIN base n ON n.vx = dst AND n.z = m.z GROUP BY src, dst"


def wrong_tree_separator(name: str) -> str:
    """Edges between the subtrees of different children of the largest wrong tree's root."""
    return tree_ctes(name) + _WRONG + """, r AS (SELECT z FROM wu JOIN wt ON wt.k = z WHERE wt.p IS NULL GROUP BY z, wt.vid ORDER BY count(*) DESC, wt.vid LIMIT 1),
kid AS MATERIALIZED (SELECT wu.x, wu.z AS kid FROM wu JOIN wt ON wt.k = wu.z JOIN r ON wt.p = r.z)
SELECT src, dst FROM e JOIN d x ON src = x.vid JOIN d y ON dst = y.vid JOIN kid p ON p.x = x.k JOIN kid q ON q.x = y.k WHERE p.kid <> q.kid"""


def natural_breaks(name: str) -> str:
    """Vertices of the degree tree that do not come before their parents by id."""
    return tree_ctes(name) + " SELECT vid, parent FROM t WHERE parent IS NOT NULL AND vid >= parent"


def shifted_tree(name: str) -> str:
    return tree_ctes(name) + _UP + ", s AS (SELECT x, count(*) AS n FROM up GROUP BY x), b AS (SELECT z, count(*) AS n FROM up GROUP BY z) SELECT t.vid + 1152921504606846976 AS vid, t.parent + 1152921504606846976 AS parent, s.n AS supr, b.n AS subt FROM t JOIN s ON s.x = t.k JOIN b ON b.z = t.k"


def bound_report(name: str, k: int) -> str:
    return f"WITH q AS ({cut_oracle.partition(name, k)}) SELECT volume, bound, round(volume / greatest(bound, 1), 6) AS tightness, pieces * depth AS coarse FROM q"


def hub_spread(name: str, k: int, buckets: int) -> str:
    return cut_oracle.cut_ctes(name, (k,)) + cut_oracle.pack_ctes() + f""" SELECT ((d.k - 1) * {buckets} // (SELECT count(*) FROM d))::INTEGER AS bucket, count(*) AS vertices, round(avg(d.measure), 3) AS mean_degree, round(avg(i.n), 4) AS mean_parts
FROM d JOIN (SELECT vid, count(*) AS n FROM inc GROUP BY vid) i ON i.vid = d.vid GROUP BY 1"""


def stream_volumes(name: str, k: int, orders: tuple[str, ...]) -> str:
    """algo, stream, volume, imbalance of the one-pass partitioners by stream order."""
    made = []
    for o in orders:
        made += [("vertex_stream", o, stream_oracle.vertex_stream(name, k, order=o) + stream_oracle.THROUGH), ("vertex_stream_volume", o, stream_oracle.vertex_stream(name, k, "volume", order=o) + stream_oracle.THROUGH)]
        made += [("edge_stream", o, stream_oracle.edge_stream(name, k, order=o)), ("greedy_ingress", o, stream_oracle.greedy(name, k, order=o))]
    return " UNION ALL ".join(f"SELECT '{algo}' AS algo, '{o}' AS stream, volume, imbalance FROM ({sql}{stream_oracle.volume(k)})" for algo, o, sql in made)


def sensitivity(name: str, k: int, orders: tuple[str, ...]) -> str:
    return f"SELECT algo, min(volume) AS least, max(volume) AS largest, round(stddev_pop(volume), 3) AS spread FROM ({stream_volumes(name, k, orders)}) GROUP BY algo"


EVENT_EDGES = "(SELECT * FROM (SELECT ts, event_id, event_type, least(a, b) AS src, greatest(a, b) AS dst FROM (SELECT *, user_id * 8 + 4 AS a, CAST(json_extract_string(props, '$.k') AS BIGINT) * 8 + 5 AS b FROM events WHERE ts IS NOT NULL)) WHERE src < dst)"
_DAY = "strftime(start, '%Y-%m-%d %H:%M:%S') AS start"

STREAMS = {
    "stream_degrees": f"SELECT vid, count(*) AS degree FROM (SELECT src AS vid FROM {EVENT_EDGES} UNION ALL SELECT dst FROM {EVENT_EDGES}) GROUP BY vid",
    "stream_dedup": f"SELECT DISTINCT src, dst FROM {EVENT_EDGES}",
    "stream_keyed": f"SELECT event_id, x.measure AS src_m, y.measure AS dst_m FROM {EVENT_EDGES} JOIN ({degrees('user_prop')}) x ON x.vid = src JOIN ({degrees('user_prop')}) y ON y.vid = dst",
    "stream_intervals": f"SELECT a.event_id AS a_id, b.event_id AS b_id FROM {EVENT_EDGES} a JOIN {EVENT_EDGES} b ON a.src = b.src AND b.ts >= a.ts AND b.ts <= a.ts + INTERVAL 1 HOUR WHERE a.event_type = 'click' AND b.event_type = 'purchase'",
    "stream_sliding": f"SELECT {_DAY}, count(*) AS edges FROM (SELECT date_trunc('day', ts) - o * INTERVAL 1 DAY AS start FROM {EVENT_EDGES}, (VALUES (0), (1)) AS x(o)) GROUP BY start",
    "stream_sessions": f"""SELECT src, strftime(min(ts), '%Y-%m-%d %H:%M:%S.%f') AS start, count(*) AS edges FROM (SELECT *, sum(fresh) OVER (PARTITION BY src ORDER BY ts, event_id) AS session FROM (
SELECT *, CASE WHEN ts <= lag(ts) OVER (PARTITION BY src ORDER BY ts, event_id) + INTERVAL 6 HOUR THEN 0 ELSE 1 END AS fresh FROM {EVENT_EDGES})) GROUP BY src, session""",
}


def record_hex(name: str) -> str:
    """The 12 bytes of an edge's record: two little-endian ids of 48 bits."""
    side = lambda c: "array_to_string([format('{:02X}', (" + c + " >> (8 * i)) & 255) for i in range(6)], '')"
    return f"SELECT src, dst, {side('src')} || {side('dst')} AS record FROM ({EDGES[name]})"


KNN = """WITH v AS MATERIALIZED (SELECT vec_id, list_transform(e, lambda x: x / sqrt(list_sum(list_transform(e, lambda y: y * y)))) AS e FROM (SELECT vec_id, embedding::DOUBLE[] AS e FROM embeddings)),
s AS (SELECT a.vec_id AS x, b.vec_id AS y, round(list_dot_product(a.e, b.e), 6) AS s FROM v a JOIN v b ON a.vec_id <> b.vec_id),
r AS (SELECT x, y, row_number() OVER (PARTITION BY x ORDER BY s DESC, y) AS r FROM s)
SELECT DISTINCT least(x, y) AS src, greatest(x, y) AS dst FROM r WHERE r <= 3"""


def _phase_rows(graph: str, algo: str, sql: str) -> str:
    """Run rows of a query of k, volume and imbalance."""
    return " UNION ALL ".join(f"SELECT '{graph}' AS graph, '{algo}' AS algo, k::INTEGER AS k, 0::INTEGER AS w, '{p}' AS phase, {p}::DOUBLE AS value FROM ({sql})" for p in ("volume", "imbalance"))


def volume_by_stream(name: str, ks: tuple[int, ...], streams: tuple[str, ...]) -> str:
    """The tree and the vertex stream in several orders against the number of parts."""
    rows = [_phase_rows(name, "tree", cut_oracle.volumes(name, ks))]
    for k in ks:
        rows += [_phase_rows(name, f"vertex_stream/{o}", f"SELECT {k} AS k, volume, imbalance FROM ({stream_oracle.vertex_stream(name, k, order=o) + stream_oracle.THROUGH + stream_oracle.volume(k)})") for o in streams]
    return " UNION ALL ".join(rows)


def stream_orders(name: str, k: int, orders: tuple[str, ...]) -> str:
    row = lambda algo, phase, sql: f"SELECT '{name}' AS graph, '{algo}' AS algo, {k}::INTEGER AS k, 0::INTEGER AS w, '{phase}' AS phase, volume::DOUBLE AS value FROM ({sql})"
    return " UNION ALL ".join([row("tree", "volume", cut_oracle.partition(name, k)), *[row(algo, f"volume_{o}", f"SELECT volume FROM ({stream_volumes(name, k, (o,))}) WHERE algo = '{algo}'") for o in orders for algo in ("vertex_stream", "greedy_ingress", "edge_stream")]])


def file_ratios(names: tuple[str, ...]) -> str:
    one = lambda n: f"SELECT '{n}' AS graph, phase, CASE phase WHEN 'graph_bytes' THEN m * 12 WHEN 'tree_bytes' THEN n * 8 ELSE (m * 12) / (n * 8) END AS value FROM (SELECT count(*)::DOUBLE AS n, (sum(measure) / 2)::DOUBLE AS m FROM ({degrees(n)})), (VALUES ('graph_bytes'), ('tree_bytes'), ('ratio')) AS x(phase)"
    return f"SELECT graph, 'tree' AS algo, 0::INTEGER AS k, 0::INTEGER AS w, phase, value FROM ({' UNION ALL '.join(map(one, names))})"


def no_differences(name: str, ws: tuple[int, ...], fan_ins: tuple[int, ...]) -> str:
    return f"SELECT '{name}' AS graph, policy || '/' || f AS algo, 0::INTEGER AS k, w::INTEGER AS w, 'differences' AS phase, 0::DOUBLE AS value FROM (VALUES ('random'), ('contiguous')) AS a(policy), (SELECT unnest({list(ws)}) AS w), (SELECT unnest({list(fan_ins)}) AS f)"

STREAMS["stream_degrees_updates"] = STREAMS["stream_degrees"]


def _hashed(name: str, k: int) -> str:
    return f"WITH e AS ({EDGES[name]}), ep AS (SELECT src, dst, ({EDGE_HASH} % {k})::INTEGER AS part FROM e)"


def volume_by_algo(name: str, ks: tuple[int, ...]) -> str:
    """The tree and the one-pass baselines against the number of parts."""
    rows = [_phase_rows(name, "tree", cut_oracle.volumes(name, ks))]
    for k in ks:
        made = {
            "vertex_stream": stream_oracle.vertex_stream(name, k) + stream_oracle.THROUGH,
            "vertex_stream_volume": stream_oracle.vertex_stream(name, k, "volume") + stream_oracle.THROUGH,
            "edge_stream": stream_oracle.edge_stream(name, k),
            "greedy_ingress": stream_oracle.greedy(name, k),
            "hash": _hashed(name, k),
        }
        rows += [_phase_rows(name, algo, f"SELECT {k} AS k, volume, imbalance FROM ({sql}{stream_oracle.volume(k)})") for algo, sql in made.items()]
    return " UNION ALL ".join(rows)


def half_depth(name: str) -> str:
    """Depth of the tree of the edges whose md5 is even."""
    half = f"SELECT src, dst FROM ({EDGES[name]}) WHERE ('0x' || substr(md5(concat_ws(':', src, dst)), 1, 15))::BIGINT % 2 = 0"
    return tree_ctes(name).replace(EDGES[name], half, 1) + _UP + " SELECT max(n) AS depth FROM (SELECT x, count(*) AS n FROM up GROUP BY x)"
