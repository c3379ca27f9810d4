"""DuckDB SQL for peeling, written from the definitions.

Edges are carried through a recursive table; in each step windows count the edges of both ends, and edges
with an end below its threshold are left out of the next step. Many lanes (thresholds) run in one table.
"""

from __future__ import annotations

Lane = tuple[str, int, int]


def _steps(name: str, edges: str, lanes: list[Lane]) -> str:
    """Two tables: ``name`` (all steps) and ``name``_end (edges of the last step of lanes that reached a fixed point)."""
    values = ", ".join(f"('{lane}', {a}, {b})" for lane, a, b in lanes)
    counted = "count(*) OVER (PARTITION BY lane, u) < a AS low_u, count(*) OVER (PARTITION BY lane, v) < b AS low_v"
    return f"""{name}_lanes(lane, a, b) AS (VALUES {values}),
{name}_edges AS ({edges}),
{name} AS (
  SELECT lane, a, b, u, v, 0 AS it, {counted} FROM {name}_lanes CROSS JOIN {name}_edges
  UNION ALL
  SELECT lane, a, b, u, v, it + 1, {counted} FROM (
    SELECT *, count_if(low_u OR low_v) OVER (PARTITION BY lane) AS bad FROM {name}
  ) WHERE bad > 0 AND NOT low_u AND NOT low_v
),
{name}_last AS (
  SELECT *, max(it) OVER (PARTITION BY lane) AS last FROM {name}
),
{name}_end AS (
  SELECT lane, u, v FROM (SELECT *, count_if(low_u OR low_v) OVER (PARTITION BY lane) AS bad FROM {name}_last WHERE it = last) WHERE bad = 0
)"""


def core_edges(edges: str, a: int, b: int) -> str:
    return f"WITH RECURSIVE {_steps('s', edges, [('x', a, b)])} SELECT u, v FROM s_end"


def _sides(table: str, extra: str = "") -> str:
    return f"SELECT DISTINCT {extra}0::TINYINT AS side, u AS id FROM {table} UNION ALL SELECT DISTINCT {extra}1::TINYINT, v FROM {table}"


def core_nodes(edges: str, a: int, b: int) -> str:
    """side, id of the (a, b)-core; both parameters at least 1."""
    return f"WITH RECURSIVE {_steps('s', edges, [('x', a, b)])} {_sides('s_end')}"


def core_left(edges: str, a: int, b: int) -> str:
    """``u`` of the left nodes of the (a, b)-core, for containment edges."""
    return f"WITH RECURSIVE {_steps('s', edges, [('x', a, b)])} SELECT DISTINCT u FROM s_end"


def raised(edges: str, direction: str, fixed: int, start: int, upto: int) -> str:
    """side, id, reach: the largest raised parameter of start..upto whose core has the node."""
    lanes = [(str(k), *((k, k) if direction == "K" else (k, fixed) if direction == "A" else (fixed, k))) for k in range(start, upto + 1)]
    return f"""WITH RECURSIVE {_steps('s', edges, lanes)}
SELECT side, id, max(lane::INT)::INT AS reach FROM ({_sides('s_end', 'lane, ')}) GROUP BY side, id"""


def layers(edges: str, point: tuple[int, int], direction: str) -> str:
    """side, id, layer of one stage; -1 for nodes that stay.

    A node seen last in step j leaves in batch j + 1 if it is below its threshold there, and in batch j + 2 if not (its last
    neighbours left in batch j + 1).
    """
    a, b = point
    target = (a + (direction in "AK"), b + (direction in "BK"))
    seen = "SELECT 0::TINYINT AS side, u AS id, it, last, low_u AS low FROM t_last UNION ALL SELECT 1::TINYINT, v, it, last, low_v FROM t_last"
    return f"""WITH RECURSIVE {_steps('s', edges, [('x', a, b)])},
{_steps('t', 'SELECT u, v FROM s_end', [('x', *target)])},
n AS (SELECT side, id, max(it) AS j, max(last) AS last, bool_or(low) FILTER (WHERE it = j_) AS low FROM (
  SELECT *, max(it) OVER (PARTITION BY side, id) AS j_ FROM ({seen})
) GROUP BY side, id),
q AS (SELECT count(*) > 0 AS fixed_point FROM t_end)
SELECT side, id, (CASE WHEN j = last AND fixed_point THEN -1 WHEN low THEN j + 1 ELSE j + 2 END)::INT AS layer FROM n CROSS JOIN q"""


def lane_layers(edges: str, direction: str, fixed: int, start: int, upto: int) -> str:
    """side, id, reach, layer of a lane: for every stage the nodes that leave in it."""
    stages = []
    for k in range(start, upto + 1):
        point = (k, k) if direction == "K" else (k, fixed) if direction == "A" else (fixed, k)
        stages.append(f"SELECT side, id, {k}::INT AS reach, layer FROM ({layers(edges, point, direction)}) WHERE layer > 0")
    return " UNION ALL ".join(stages)


def without(edges: str, batch: str) -> str:
    return f"SELECT u, v FROM ({edges}) EXCEPT SELECT u, v FROM ({batch})"


def union(*edges: str) -> str:
    return " UNION ".join(f"SELECT u, v FROM ({e})" for e in edges)


def containment(cliques: str, size: int, r: int) -> str:
    """``u`` (key of r vertices), ``v`` (key of all) for cliques with columns m1..m<size> in ascending order."""
    from itertools import combinations

    whole = " || '-' || ".join(f"m{k}" for k in range(1, size + 1))
    parts = [" || '-' || ".join(f"m{k + 1}" for k in chosen) for chosen in combinations(range(size), r)]
    return " UNION ALL ".join(f"SELECT {p if r > 1 else p + ' || ' + repr('')} AS u, {whole} AS v FROM ({cliques})" for p in parts)


def cliques(edges: str, size: int) -> str:
    """m1 < m2 < ... of all cliques of ``size`` (2 to 4) over general edges a < b."""
    froms, wheres = ["e e12"], []
    names = {(1, 2): "e12"}
    for k in range(3, size + 1):
        for j in range(1, k):
            name = f"e{j}{k}"
            names[j, k] = name
            froms.append(f"e {name}")
            wheres.append(f"{name}.a = {'e12.a' if j == 1 else 'e12.b' if j == 2 else f'e1{j}.b'}")
            if j > 1:
                wheres.append(f"{name}.b = e1{k}.b")
    columns = ["e12.a AS m1", "e12.b AS m2"] + [f"e1{k}.b AS m{k}" for k in range(3, size + 1)]
    return f"WITH e AS ({edges}) SELECT {', '.join(columns)} FROM {', '.join(froms)}" + (f" WHERE {' AND '.join(wheres)}" if wheres else "")


def butterflies(edges: str) -> str:
    return f"""WITH e AS ({edges}) SELECT p.u AS u1, q.u AS u2, p.v AS v1, r.v AS v2 FROM e p JOIN e q ON p.v = q.v AND p.u < q.u
JOIN e r ON r.u = p.u AND r.v > p.v JOIN e s ON s.u = q.u AND s.v = r.v"""
