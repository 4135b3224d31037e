"""DuckDB SQL that computes the same results by other means: bounds and deletions as recursive queries."""

from __future__ import annotations


def fixpoint(edges: str, schedule: str = "alternate", init: str = "degree") -> str:
    """CTEs e, du, dv, ed, it (every round), fin, ub, vb (id, alpha, beta) and va of the folded form."""
    source = "nbu" if schedule == "alternate" else "bu"
    return f"""WITH RECURSIVE e AS MATERIALIZED (SELECT u, v FROM ({edges}) WHERE u IS NOT NULL AND v IS NOT NULL),
du AS (SELECT u, count(*) AS d FROM e GROUP BY u), dv AS (SELECT v, count(*) AS d FROM e GROUP BY v),
ed AS MATERIALIZED (SELECT e.u, e.v, du.d AS du, dv.d AS dv FROM e JOIN du USING (u) JOIN dv USING (v)),
it(r, a, u, v, bu, bv, cu, cv, changed) AS (
  SELECT 0, a, u, v, bu, bv, true, true, true FROM (SELECT u, v, unnest(range(1, du + 1)) AS a, max(dv) OVER (PARTITION BY u) AS bu, dv AS bv FROM ed)
  UNION ALL
  SELECT r + 1, a, u, v, nbu, nbv, nbu <> bu, nbv <> bv, bool_or(nbu <> bu OR nbv <> bv) OVER () FROM (
    SELECT *, max(least({source}, rk)) OVER (PARTITION BY a, v) AS nbv FROM (
      SELECT *, row_number() OVER (PARTITION BY a, v ORDER BY {source} DESC) AS rk FROM (
        SELECT *, max(CASE WHEN rn = a THEN bv END) OVER (PARTITION BY a, u) AS nbu FROM (
          SELECT *, row_number() OVER (PARTITION BY a, u ORDER BY bv DESC) AS rn FROM it WHERE changed))))),
fin AS MATERIALIZED (SELECT * FROM it WHERE r = (SELECT max(r) FROM it)),
ub AS (SELECT DISTINCT u AS id, a AS alpha, bu AS beta FROM fin), vb AS (SELECT DISTINCT v AS id, a AS alpha, bv AS beta FROM fin),
va AS (SELECT id, max(alpha) AS alpha, b AS beta FROM (SELECT id, alpha, unnest(range(1, beta + 1)) AS b FROM vb) GROUP BY id, b),
ua AS (SELECT id, max(alpha) AS alpha, b AS beta FROM (SELECT id, alpha, unnest(range(1, beta + 1)) AS b FROM ub) GROUP BY id, b)
"""


PROFILES = "SELECT 'U' AS side, id::VARCHAR AS id, alpha::BIGINT AS alpha, beta::BIGINT AS beta FROM ub UNION ALL SELECT 'V', id::VARCHAR, alpha::BIGINT, beta::BIGINT FROM va"
SLOTS = "SELECT 'U' AS side, u::VARCHAR AS id, a::BIGINT AS alpha, bu::BIGINT AS beta FROM (SELECT DISTINCT u, a, bu FROM it WHERE r = {0}) UNION ALL SELECT 'V', v::VARCHAR, a::BIGINT, bv::BIGINT FROM (SELECT DISTINCT v, a, bv FROM it WHERE r = {0})"


def core(edges: str, a: int, b: int, name: str = "it") -> str:
    """CTEs e and core(u, v): rows that survive until a wave deletes nothing."""
    return f"""WITH RECURSIVE e AS MATERIALIZED (SELECT u, v FROM ({edges}) WHERE u IS NOT NULL AND v IS NOT NULL),
{name}(r, u, v, n, before) AS (SELECT 0, u, v, count(*) OVER (), -1::BIGINT FROM e
  UNION ALL SELECT r + 1, u, v, count(*) OVER (), n FROM (SELECT *, count(*) OVER (PARTITION BY u) AS cu, count(*) OVER (PARTITION BY v) AS cv FROM {name} WHERE n <> before) WHERE cu >= {a} AND cv >= {b}),
core AS MATERIALIZED (SELECT u, v FROM {name} WHERE n = before)
"""


COMPONENTS = """, comp(r, u, v, c, changed) AS (SELECT 0, u, v, u, true FROM core
  UNION ALL SELECT r + 1, u, v, nc, bool_or(nc <> c) OVER () FROM (SELECT *, min(m) OVER (PARTITION BY u) AS nc FROM (SELECT *, min(c) OVER (PARTITION BY v) AS m FROM comp WHERE changed)))
SELECT u::VARCHAR AS u, v::VARCHAR AS v, c::BIGINT AS component_id FROM comp WHERE r = (SELECT max(r) FROM comp)"""


def peel(edges: str) -> str:
    """CTEs ub and vb by deletion over all slots at once: b rises where a wave deletes nothing."""
    return f"""WITH RECURSIVE e AS MATERIALIZED (SELECT u, v FROM ({edges}) WHERE u IS NOT NULL AND v IS NOT NULL),
du AS (SELECT u, count(*) AS d FROM e GROUP BY u),
it(r, a, b, u, v, n, before) AS (SELECT 0, a, 1::BIGINT, u, v, count(*) OVER (PARTITION BY a), -1::BIGINT FROM (SELECT u, v, unnest(range(1, d + 1)) AS a FROM e JOIN du USING (u))
  UNION ALL SELECT r + 1, a, CASE WHEN m = n THEN b + 1 ELSE b END, u, v, m, n FROM (
    SELECT *, count(*) OVER (PARTITION BY a) AS m FROM (SELECT *, count(*) OVER (PARTITION BY a, u) AS cu, count(*) OVER (PARTITION BY a, v) AS cv FROM it) WHERE cu >= a AND cv >= b)),
ub AS (SELECT u AS id, a AS alpha, max(b) - 1 AS beta FROM it GROUP BY u, a), vb AS (SELECT v AS id, a AS alpha, max(b) - 1 AS beta FROM it GROUP BY v, a),
va AS (SELECT id, max(alpha) AS alpha, b AS beta FROM (SELECT id, alpha, unnest(range(1, beta + 1)) AS b FROM vb) GROUP BY id, b)
"""
