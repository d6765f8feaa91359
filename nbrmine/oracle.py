"""SQL that states what the miners compute, in the dialect of the checking engine."""

from __future__ import annotations

from .sources.maps import SQL


def base(name: str, eps: float) -> str:
    """CTEs p (points), f (dictionary), pt (encoded, with cells), nb (directed neighbour pairs)."""
    side = f"CAST({float(eps) * (1 + 1e-9)!r} AS DOUBLE)"
    return f"""p AS (SELECT * FROM ({SQL[name]}) WHERE feature IS NOT NULL AND x IS NOT NULL AND y IS NOT NULL),
f AS (SELECT feature, CAST(row_number() OVER (ORDER BY feature) - 1 AS INTEGER) AS fid, count(*) AS total FROM p GROUP BY feature),
pt AS (SELECT oid, fid, x, y, CAST(floor(x / {side}) AS BIGINT) AS cx, CAST(floor(y / {side}) AS BIGINT) AS cy FROM p JOIN f USING (feature)),
nb AS (SELECT a.oid AS a_oid, a.fid AS a_fid, b.oid AS b_oid, b.fid AS b_fid, a.x AS ax, a.y AS ay, b.x AS bx, b.y AS by_
       FROM pt a JOIN (SELECT pt.*, cx + dx AS ccx, cy + dy AS ccy FROM pt, (VALUES (-1), (0), (1)) AS i(dx), (VALUES (-1), (0), (1)) AS j(dy)) b
         ON a.cx = b.ccx AND a.cy = b.ccy
       WHERE a.fid <> b.fid AND (a.x - b.x) * (a.x - b.x) + (a.y - b.y) * (a.y - b.y) <= CAST({float(eps) * float(eps)!r} AS DOUBLE))"""


def label(mask: str) -> str:
    return f"(SELECT string_agg(feature, ',' ORDER BY fid) FROM f WHERE ({mask} >> fid) & 1 = 1)"


def name(fid: str) -> str:
    return f"(SELECT feature FROM f WHERE f.fid = {fid})"


SETS = """cs AS (SELECT pt.oid, pt.fid, coalesce(bit_or(CAST(1 AS BIGINT) << b_fid), 0) AS mask FROM pt LEFT JOIN nb ON a_oid = oid AND a_fid = pt.fid GROUP BY 1, 2),
hist AS (SELECT fid, mask, count(*) AS n FROM cs GROUP BY 1, 2)"""

SUBSETS = """sub AS (SELECT hist.fid, s AS mask, CAST(sum(n) AS BIGINT) AS support
  FROM hist, (SELECT unnest(range(1, CAST(1 AS BIGINT) << (SELECT count(*) FROM f))) AS s) WHERE hist.mask & s = s GROUP BY 1, 2)"""

#: All cliques, of any length: each carries the objects that are near all of its members and have a later feature.
CLIQUES = """e AS (SELECT a_oid * 64 + a_fid AS a, b_oid * 64 + b_fid AS b FROM nb WHERE a_fid < b_fid),
later AS (SELECT a, list(b) AS bs FROM e GROUP BY 1),
clq AS (
  SELECT (CAST(1 AS BIGINT) << (e.a & 63)) | (CAST(1 AS BIGINT) << (e.b & 63)) AS mask, [e.a, e.b] AS ms, list_intersect(x.bs, coalesce(y.bs, [])) AS cand
  FROM e JOIN later x ON x.a = e.a LEFT JOIN later y ON y.a = e.b
  UNION ALL
  SELECT mask | (CAST(1 AS BIGINT) << (g.m & 63)), list_append(ms, g.m), list_intersect(cand, coalesce(z.bs, []))
  FROM (SELECT mask, ms, cand, unnest(cand) AS m FROM clq) g LEFT JOIN later z ON z.a = g.m),
marks AS (SELECT DISTINCT mask, m & 63 AS fid, m >> 6 AS oid FROM (SELECT mask, unnest(ms) AS m FROM clq)),
part AS (SELECT mask, fid, count(*) AS hits, any_value(total) AS total, count(*) / any_value(total) AS pr FROM marks JOIN f USING (fid) GROUP BY 1, 2),
cat AS (SELECT mask, CAST(bit_count(mask) AS INTEGER) AS k, min(pr) AS prevalence, max(pr) AS confidence FROM part GROUP BY 1)"""
