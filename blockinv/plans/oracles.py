"""DuckDB SQL that checks the matrix queries: Gauss-Jordan on arrays in a recursive query."""

from __future__ import annotations

_INVERSE = """
tab AS (SELECT list(r ORDER BY i) AS t, count(*) AS n FROM (
  SELECT i, list_concat(list(CAST(v AS DOUBLE) ORDER BY j), list_transform(range((SELECT max(i) + 1 FROM cells)), lambda k: CASE WHEN k = i THEN 1.0::DOUBLE ELSE 0.0::DOUBLE END)) AS r
  FROM cells GROUP BY i)),
gj(k, n, t) AS (
  SELECT CAST(0 AS BIGINT), n, t FROM tab
  UNION ALL
  SELECT k + 1, n, list_transform(u, lambda r, i: CASE WHEN i = k + 1 THEN pr ELSE list_transform(r, lambda x, j: x - r[k + 1] * pr[j]) END)
  FROM (SELECT k, n, p, list_transform(t, lambda r, i: CASE WHEN i = k + 1 THEN t[p] WHEN i = p THEN t[k + 1] ELSE r END) AS u,
               list_transform(t[p], lambda x: x / t[p][k + 1]) AS pr
        FROM (SELECT k, n, t, k + list_position(c, list_max(c)) AS p
              FROM (SELECT k, n, t, list_transform(t[k + 1 : n], lambda r: abs(r[k + 1])) AS c FROM gj WHERE k < n)))),
inv AS (SELECT i, j, t[i + 1][n + j + 1] AS v FROM (SELECT t, n, unnest(range(n)) AS i FROM gj WHERE k = n), (SELECT unnest(range((SELECT n FROM tab))) AS j))
"""


def inverse(cells: str, digits: int = 6, tail: str | None = None) -> str:
    """Inverse of the CTE ``cells`` (i, j, v) that ``cells`` defines; ``tail`` replaces the final select over ``inv``."""
    final = tail or f"SELECT i, j, round(v, {digits}) + 0.0 AS v FROM inv"
    return f"WITH RECURSIVE {cells}, {_INVERSE} {final}"


def plain(cells: str, final: str) -> str:
    return f"WITH {cells} {final}"
