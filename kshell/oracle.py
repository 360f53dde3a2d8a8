"""Generators of DuckDB SQL that recompute levels from an edge set, independent of any incremental path."""

from __future__ import annotations

from collections.abc import Iterable

BOUND = 30


def level_ctes(edges: str, ks: Iterable[int], *, bound: int = BOUND, tag: str = "") -> str:
    """CTEs ``ec`` (u, v), ``e`` (src, dst) and ``lv`` (id, level): from the level of the plain degree down, each
    vertex takes the greatest level at which enough neighbours stand, ``bound`` times."""
    ks = list(ks)
    first = " + ".join(f"(deg >= {k})::INT" for k in ks)
    counts = ", ".join(f"count(*) FILTER (WHERE t.level >= {j}) AS c{j}" for j in range(1, len(ks) + 1))
    best = ", ".join(f"CASE WHEN c{j} >= {k} AND s.level >= {j} THEN {j} ELSE 0 END" for j, k in enumerate(ks, 1))
    return f"""ec{tag} AS ({edges}),
e{tag} AS (SELECT u AS src, v AS dst FROM ec{tag} UNION ALL SELECT v, u FROM ec{tag}),
st{tag}(r, id, level) AS (
  SELECT 0, src, {first} FROM (SELECT src, count(*) AS deg FROM e{tag} GROUP BY src)
  UNION ALL
  SELECT * FROM (
    WITH s AS (SELECT * FROM st{tag} WHERE r < {bound}),
    c AS (SELECT e{tag}.src AS id, {counts} FROM e{tag} JOIN s AS t ON t.id = e{tag}.dst GROUP BY e{tag}.src)
    SELECT s.r + 1, s.id, coalesce(greatest(0, {best}), 0)::INT FROM s LEFT JOIN c ON c.id = s.id)),
lv{tag} AS (SELECT id, level::INT AS level FROM st{tag} WHERE r = {bound})"""


def peel_sql(edges: str, k: int, *, bound: int = BOUND) -> str:
    """Directed edges of the k-core by rounds that keep edges with both ends of enough degree."""
    return f"""WITH RECURSIVE ec AS ({edges}),
p(r, src, dst) AS (
  SELECT 0, * FROM (SELECT u, v FROM ec UNION ALL SELECT v, u FROM ec)
  UNION ALL
  SELECT * FROM (
    WITH s AS (SELECT * FROM p WHERE r < {bound}),
    d AS (SELECT src AS id FROM s GROUP BY src HAVING count(*) >= {k})
    SELECT s.r + 1, s.src, s.dst FROM s JOIN d AS a ON a.id = s.src JOIN d AS b ON b.id = s.dst))
SELECT src, dst FROM p WHERE r = {bound}"""


def sample_sql(edges: str, n: int, seed: str) -> str:
    """The edges of ``kshell.operators.workload.sampled_edges``."""
    return f"""SELECT DISTINCT u, v FROM (
  SELECT z.u, z.v, row_number() OVER (PARTITION BY z.id ORDER BY md5('{seed}:' || z.u || ':' || z.v), z.u, z.v) AS q
  FROM (SELECT u AS id, u, v FROM ({edges}) UNION ALL SELECT v, u, v FROM ({edges})) AS z
  JOIN (SELECT id FROM (SELECT u AS id FROM ({edges}) UNION SELECT v FROM ({edges})) ORDER BY md5('{seed}:' || id), id LIMIT {n}) AS chosen ON chosen.id = z.id)
WHERE q = 1"""


def without_sql(edges: str, gone: str) -> str:
    return f"SELECT u, v FROM ({edges}) EXCEPT SELECT u, v FROM ({gone})"


def degree_ctes(n: int) -> str:
    """CTE ``ld`` (id, j, deg) over ``e`` and ``lv``."""
    return f"""js AS (SELECT unnest(range(0, {n} + 1)) AS j),
ld AS (SELECT a.id, j, count(*) FILTER (WHERE b.level >= j) AS deg
       FROM lv AS a JOIN js ON j <= a.level JOIN e ON e.src = a.id JOIN lv AS b ON b.id = e.dst GROUP BY a.id, j)"""


def qualified_ctes(ks: Iterable[int]) -> str:
    """CTE ``lq`` (id, j, qual) over ``e``, ``lv`` and ``ld``."""
    nexts = ", ".join(f"({j}, {k})" for j, k in enumerate(ks))
    return f"""nx(j, k) AS (VALUES {nexts}),
lq AS (SELECT ld.id, ld.j, count(b.id) FILTER (WHERE b.deg >= nx.k) AS qual
       FROM ld LEFT JOIN nx ON nx.j = ld.j JOIN e ON e.src = ld.id LEFT JOIN ld AS b ON b.id = e.dst AND b.j = ld.j GROUP BY ld.id, ld.j)"""
