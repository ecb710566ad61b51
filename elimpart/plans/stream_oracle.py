"""DuckDB SQL of the one-pass partitioners: recursion over the stream, the state in lists."""

from __future__ import annotations

from .oracle import EDGES


def _base(name: str, k: int, order: str) -> str:
    """e, v (vid, i place from 1 by id, degree) and s: the edges with their place in the stream and the ends' places."""
    keys = {"natural": "src, dst", "degree": "m, src, dst", "reverse_degree": "-m, src, dst", "random": "('0x' || substr(md5(concat_ws(':', 1, src, dst)), 1, 15))::BIGINT, src, dst"}[order]
    return f"""WITH RECURSIVE e AS MATERIALIZED ({EDGES[name]}),
v AS MATERIALIZED (SELECT vid, count(*) AS m, row_number() OVER (ORDER BY vid) AS i FROM (SELECT src AS vid FROM e UNION ALL SELECT dst FROM e) GROUP BY vid),
c AS MATERIALIZED (SELECT (SELECT count(*) FROM e)::DOUBLE AS m, (SELECT count(*) FROM v)::DOUBLE AS n),
s0 AS MATERIALIZED (SELECT src, dst, x.i AS x, y.i AS y, row_number() OVER (ORDER BY {keys.replace('m,', 'x.m,')}) AS rn FROM e JOIN v x ON src = x.vid JOIN v y ON dst = y.vid),
inc AS (SELECT rn, x AS i FROM s0 UNION ALL SELECT rn, y FROM s0),
lft AS MATERIALIZED (SELECT rn, i, count(*) OVER (PARTITION BY i ORDER BY rn DESC) AS n FROM inc),
s AS MATERIALIZED (SELECT s0.*, a.n AS lx, b.n AS ly FROM s0 JOIN lft a ON a.rn = s0.rn AND a.i = x JOIN lft b ON b.rn = s0.rn AND b.i = y)"""


def _lightest(k: int, mask: str) -> str:
    return f"(list_min([loads[j + 1] * {k} + j for j in range({k}) if ({mask} >> j::BIGINT) & 1 = 1]) % {k})"


_MARK = "list_transform(here, lambda h, i: CASE WHEN i = x OR i = y THEN h | (1::BIGINT << p) ELSE h END)"


def _edge_run(k: int, pick: str) -> str:
    return f""",
run AS (
  SELECT 0::BIGINT AS rn, NULL::BIGINT AS src, NULL::BIGINT AS dst, NULL::BIGINT AS part, list_transform(range({k}), lambda j: 0::BIGINT) AS loads, (SELECT list_transform(range(count(*)), lambda j: 0::BIGINT) FROM v) AS here
  UNION ALL
  SELECT rn, src, dst, p, list_transform(loads, lambda l, j: CASE WHEN j = p + 1 THEN l + 1 ELSE l END), {_MARK} FROM (
    SELECT s.rn, s.src, s.dst, s.x, s.y, loads, here, ({pick})::BIGINT AS p FROM run JOIN s ON s.rn = run.rn + 1, c)),
ep AS MATERIALIZED (SELECT src, dst, part::INTEGER AS part FROM run WHERE rn > 0)"""


def greedy(name: str, k: int, order: str = "natural") -> str:
    a, b = "here[s.x]", "here[s.y]"
    mask = f"CASE WHEN {a} & {b} <> 0 THEN {a} & {b} WHEN {a} <> 0 AND {b} <> 0 THEN CASE WHEN s.lx >= s.ly THEN {a} ELSE {b} END WHEN {a} | {b} <> 0 THEN {a} | {b} ELSE {2**k - 1}::BIGINT END"
    return _base(name, k, order) + _edge_run(k, _lightest(k, f"({mask})"))


def edge_stream(name: str, k: int, b: float = 0.03, order: str = "natural") -> str:
    penalty = f"(sqrt({k}::DOUBLE) * 2 / sqrt(c.m)) * 1.5::DOUBLE * sqrt(loads[j + 1] / greatest(1.0::DOUBLE, c.m / {k}))"
    score = f"[CASE WHEN loads[j + 1] + 1 > greatest(1.0, ceil({1 + b!r}::DOUBLE * c.m / {k})) THEN -1e300::DOUBLE ELSE ((here[s.x] >> j::BIGINT) & 1)::DOUBLE + ((here[s.y] >> j::BIGINT) & 1)::DOUBLE - {penalty} END for j in range({k})]"
    pick = f"list_min([loads[j + 1] * {k} + j for j in range({k}) if ({score})[j + 1] = list_max({score})]) % {k}"
    return _base(name, k, order) + _edge_run(k, pick)


def _vertex_run(name: str, k: int, order: str, fresh: str, penalty: str, weight: str, cap: str) -> str:
    keys = {"natural": "vid", "degree": "m, vid", "reverse_degree": "-m, vid", "random": "('0x' || substr(md5('1:' || v.vid), 1, 15))::BIGINT, v.vid"}[order]
    score = f"[CASE WHEN loads[j + 1] + {weight} > {cap} THEN -1e300::DOUBLE ELSE {fresh} - {penalty} END for j in range({k})]"
    return _base(name, k, "natural") + f""",
nb AS MATERIALIZED (SELECT a AS i, list(b ORDER BY b) AS near FROM (SELECT x AS a, y AS b FROM s0 UNION ALL SELECT y, x FROM s0) GROUP BY a),
q AS MATERIALIZED (SELECT v.i, v.vid, near, row_number() OVER (ORDER BY {keys}) AS rn FROM v JOIN nb ON nb.i = v.i),
run AS (
  SELECT 0::BIGINT AS rn, NULL::BIGINT AS vid, NULL::BIGINT AS part, list_transform(range({k}), lambda j: 0::BIGINT) AS loads, (SELECT list_transform(range(count(*)), lambda j: -1::BIGINT) FROM v) AS placed, (SELECT list_transform(range(count(*)), lambda j: 0::BIGINT) FROM v) AS here
  UNION ALL
  SELECT rn, vid, p, list_transform(loads, lambda l, j: CASE WHEN j = p + 1 THEN l + weight ELSE l END), list_transform(placed, lambda l, j: CASE WHEN j = i THEN p ELSE l END),
    list_transform(here, lambda h, j: CASE WHEN j = i OR list_contains(near, j) THEN h | (1::BIGINT << p) ELSE h END) FROM (
    SELECT *, (list_min([loads[j + 1] * {k} + j for j in range({k}) if score[j + 1] = list_max(score)]) % {k})::BIGINT AS p FROM (
      SELECT *, {score} AS score FROM (
        SELECT q.rn, q.vid, q.i, q.near, loads, placed, here, ({weight.replace('weight', '1') if weight == '1' else 'len(q.near)'})::BIGINT AS weight, list_transform(near, lambda u: placed[u]) AS seen, c.n, c.m FROM run JOIN q ON q.rn = run.rn + 1, c)))),
vp AS MATERIALIZED (SELECT vid, part::INTEGER AS part FROM run WHERE rn > 0)"""


def vertex_stream(name: str, k: int, objective: str = "cut", slack: float = 0.1, order: str = "natural") -> str:
    if objective == "cut":
        alpha = f"(sqrt({k}::DOUBLE) * m / pow(n, 1.5))"
        return _vertex_run(name, k, order, "len(list_filter(seen, lambda u: u = j))::DOUBLE", f"{alpha} * 1.5::DOUBLE * sqrt(loads[j + 1]::DOUBLE)", "1", f"{1 + slack!r}::DOUBLE * n / {k}")
    alpha = f"(sqrt({k}::DOUBLE) * n / pow(m, 1.5))"
    fresh = "-(len(list_filter(near, lambda u: (here[u] >> j::BIGINT) & 1 = 0)) + len(list_distinct(list_filter(seen, lambda u: u >= 0))) - list_contains(seen, j)::BIGINT)::DOUBLE"
    return _vertex_run(name, k, order, fresh, f"{alpha} * 1.5::DOUBLE * sqrt(loads[j + 1]::DOUBLE)", "weight", f"{1 + slack!r}::DOUBLE * 2 * m / {k}")


#: From vertex parts (vp) to edge parts (ep), by degree and hash.
THROUGH = """,
ep AS MATERIALIZED (SELECT src, dst, CASE WHEN (('0x' || substr(md5(concat_ws(':', 1, src, dst)), 1, 15))::BIGINT % 1000003)::DOUBLE / 1000003.0::DOUBLE < y.m::DOUBLE / (x.m::DOUBLE + y.m::DOUBLE) THEN p.part ELSE r.part END AS part
  FROM e JOIN v x ON src = x.vid JOIN v y ON dst = y.vid JOIN vp p ON p.vid = src JOIN vp r ON r.vid = dst)"""


def volume(k: int) -> str:
    """volume, imbalance of ep."""
    return f""" SELECT (SELECT count(*) - count(DISTINCT vid) FROM (SELECT DISTINCT vid, part FROM (SELECT src AS vid, part FROM ep UNION ALL SELECT dst, part FROM ep))) AS volume,
  (SELECT round(max(n) * {k} / sum(n) - 1, 6) FROM (SELECT count(*) AS n FROM ep GROUP BY part)) AS imbalance"""
