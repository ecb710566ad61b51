"""DuckDB SQL of the cut, the packing and the measures of a partition, by recursion over levels and pieces."""

from __future__ import annotations

from .oracle import _UP, tree_ctes

#: Grains that the SQL tries; partitions that need finer pieces than these have no SQL.
TURNS = 3


def _parameters(ks: tuple[int, ...], b: float, grain: int, turns: int) -> str:
    rows = [f"({k}, {t}, {1 if k == 1 else grain << t})" for k in ks for t in range(turns if max(ks) > 1 else 1)]
    return f"prm AS MATERIALIZED (SELECT k AS kk, turn, (SELECT sum(weight) FROM node)::DOUBLE / k AS share, {1 + b!r}::DOUBLE * ((SELECT sum(weight) FROM node)::DOUBLE / k) AS cap, {1 + b!r}::DOUBLE * ((SELECT sum(weight) FROM node)::DOUBLE / k) / grain AS lim FROM (VALUES {', '.join(rows)}) AS x(k, turn, grain))"


def cut_ctes(name: str, ks: tuple[int, ...], b: float = 0.03, grain: int = 4, turns: int = TURNS, weight: str = "edges", measure: str = "count(*)") -> str:
    """node (k, p, vid, supr, subt, weight), prm (kk, turn, cap, lim), piece (kk, turn, k, piece), pw (weight, vertices and cost of a piece).

    A level at a time from the deepest: where a vertex and what its children still hold are too heavy, the children go,
    heaviest first, as long as it is so. A vertex's piece is topped by the lowest of its ancestors that went, or a root.
    """
    own = "count(a.v)" if weight == "edges" else "1"
    return tree_ctes(name, measure) + _UP + f""",
node AS MATERIALIZED (
  SELECT t.k, t.p, t.vid, s.n AS supr, b.n AS subt, w.weight FROM t
  JOIN (SELECT x, count(*) AS n FROM up GROUP BY x) s ON s.x = t.k
  JOIN (SELECT z, count(*) AS n FROM up GROUP BY z) b ON b.z = t.k
  JOIN (SELECT t.k, {own} AS weight FROM t LEFT JOIN a ON a.u = t.k AND a.v > t.k GROUP BY t.k) w ON w.k = t.k),
{_parameters(ks, b, grain, turns)},
walk AS (
  SELECT kk, turn, lim, supr AS d, k, p, weight::BIGINT AS r, []::BIGINT[] AS gone FROM node, prm WHERE supr = (SELECT max(supr) FROM node)
  UNION ALL
  SELECT q.kk, q.turn, q.lim, n.supr, n.k, n.p, (n.weight + coalesce(c.r, 0))::BIGINT, coalesce(c.gone, []::BIGINT[])
  FROM (SELECT DISTINCT kk, turn, lim, d FROM walk) q JOIN node n ON n.supr = q.d - 1
  LEFT JOIN (
    SELECT kk, turn, p, sum(r) FILTER (WHERE total - run + r <= lim)::BIGINT AS r, list(k) FILTER (WHERE total - run + r > lim) AS gone FROM (
      SELECT x.kk, x.turn, x.lim, x.p, x.k, x.r, m.weight + sum(x.r) OVER (PARTITION BY x.kk, x.turn, x.p) AS total,
        sum(x.r) OVER (PARTITION BY x.kk, x.turn, x.p ORDER BY x.r DESC, x.k ROWS UNBOUNDED PRECEDING) AS run
      FROM walk x JOIN node m ON m.k = x.p) GROUP BY kk, turn, p) c ON c.kk = q.kk AND c.turn = q.turn AND c.p = n.k),
tops AS MATERIALIZED (SELECT kk, turn, unnest(gone) AS k FROM walk UNION SELECT kk, turn, k FROM prm, node WHERE p IS NULL),
piece AS MATERIALIZED (SELECT kk, turn, up.x AS k, min(up.z) AS piece FROM up JOIN tops ON tops.k = up.z GROUP BY kk, turn, up.x),
pw AS MATERIALIZED (
  SELECT x.*, y.vid, CASE WHEN y.p IS NULL THEN 0 ELSE y.supr - 1 END AS cost, row_number() OVER (PARTITION BY kk, turn ORDER BY x.weight DESC, y.vid) AS rn
  FROM (SELECT kk, turn, piece, sum(n.weight)::BIGINT AS weight, count(*) AS vertices FROM piece JOIN node n ON n.k = piece.k GROUP BY kk, turn, piece) x JOIN node y ON y.k = x.piece)"""


def pack_ctes(method: str = "ffd") -> str:
    """part (kk, turn, piece, part): bin by bin in the order of pw, and best (kk, turn): the first grain whose bins keep within the cap."""
    lightest = "list_position(loads, list_min(loads))"
    fits = f"coalesce(list_position(list_transform(loads, lambda v: v + w.weight <= q.cap), true), {lightest})"
    pick = lightest if method == "lpt" else fits
    return f""",
bins AS (
  SELECT kk, turn, cap, 0::BIGINT AS rn, list_transform(range(kk), lambda v: 0::BIGINT) AS loads, NULL::BIGINT AS piece, NULL::BIGINT AS part FROM prm
  UNION ALL
  SELECT kk, turn, cap, rn, list_transform(loads, lambda v, i: CASE WHEN i = bin THEN v + weight ELSE v END), piece, bin - 1 FROM (
    SELECT q.kk, q.turn, q.cap, w.rn, q.loads, w.weight, w.piece, {pick} AS bin FROM bins q JOIN pw w ON w.kk = q.kk AND w.turn = q.turn AND w.rn = q.rn + 1)),
final AS MATERIALIZED (SELECT kk, turn, cap, list_max(max_by(loads, rn)) AS load FROM bins GROUP BY kk, turn, cap),
best AS MATERIALIZED (SELECT kk, first(turn ORDER BY (load > cap), CASE WHEN load > cap THEN load END, turn) AS turn FROM final GROUP BY kk),
vp AS MATERIALIZED (SELECT b.kk, n.k, n.vid, w.vid AS piece, q.part::INTEGER AS part FROM best b JOIN piece USING (kk, turn) JOIN node n ON n.k = piece.k JOIN bins q ON q.kk = b.kk AND q.turn = b.turn AND q.piece = piece.piece JOIN pw w ON w.kk = b.kk AND w.turn = b.turn AND w.piece = piece.piece),
ep AS MATERIALIZED (SELECT vp.kk, e.src, e.dst, vp.part FROM e JOIN d x ON e.src = x.vid JOIN d y ON e.dst = y.vid JOIN vp ON vp.k = least(x.k, y.k)),
inc AS MATERIALIZED (SELECT DISTINCT kk, vid, part FROM (SELECT kk, src AS vid, part FROM ep UNION ALL SELECT kk, dst, part FROM ep))"""


def partition(name: str, k: int, **options) -> str:
    """volume, bound, imbalance, pieces and depth of the flagship's partition."""
    return cut_ctes(name, (k,), **options) + pack_ctes() + f"""
SELECT (SELECT count(*) - count(DISTINCT vid) FROM inc) AS volume, (SELECT sum(cost)::BIGINT FROM best JOIN pw USING (kk, turn)) AS bound,
  (SELECT round(max(n) * {k} / sum(n) - 1, 6) FROM (SELECT count(*) AS n FROM ep GROUP BY part)) AS imbalance,
  (SELECT count(*) FROM best JOIN pw USING (kk, turn)) AS pieces, (SELECT max(supr) FROM node) AS depth"""


def volumes(name: str, ks: tuple[int, ...], **options) -> str:
    """k, volume, imbalance of the partitions into ks parts."""
    return cut_ctes(name, ks, **options) + pack_ctes() + """
SELECT i.kk::INTEGER AS k, i.volume, j.imbalance FROM (SELECT kk, count(*) - count(DISTINCT vid) AS volume FROM inc GROUP BY kk) i
JOIN (SELECT kk, round(max(n) * kk / sum(n) - 1, 6) AS imbalance FROM (SELECT kk, part, count(*) AS n FROM ep GROUP BY kk, part) GROUP BY kk) j USING (kk)"""


def edge_parts(name: str, k: int, **options) -> str:
    return cut_ctes(name, (k,), **options) + pack_ctes() + " SELECT src, dst, part FROM ep"


def vertex_pieces(name: str, k: int, **options) -> str:
    """vid, piece of the cut with the first grain."""
    return cut_ctes(name, (k,), turns=1, **options) + " SELECT n.vid, y.vid AS piece FROM piece JOIN node n ON n.k = piece.k JOIN node y ON y.k = piece.piece"


def piece_rows(name: str, k: int, **options) -> str:
    """piece, weight, vertices, cost, oversized of the cut with the first grain."""
    return cut_ctes(name, (k,), turns=1, **options) + " SELECT pw.vid AS piece, weight, vertices, cost, weight > lim AS oversized FROM pw JOIN prm USING (kk, turn)"


def packed(name: str, k: int, method: str, **options) -> str:
    """piece, part of the first grain's pieces by a packing method."""
    return cut_ctes(name, (k,), turns=1, **options) + pack_ctes(method) + " SELECT w.vid AS piece, q.part::INTEGER AS part FROM bins q JOIN pw w ON w.kk = q.kk AND w.piece = q.piece"
