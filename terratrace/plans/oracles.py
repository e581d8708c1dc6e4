"""SQL twins (DuckDB) of maps, profiles, searches and measures at the middle scale."""

from __future__ import annotations

from terratrace.functions.steps import MOVES
from terratrace.workloads import STARTS, walk_cells

CENTS = "CAST(round({c} * 100) AS BIGINT)"
BOX = """SELECT x, y, CAST(sum(t) OVER (PARTITION BY x ORDER BY y RANGE BETWEEN {r} PRECEDING AND {r} FOLLOWING) AS DOUBLE) / ({d} * CAST(sum(n) OVER (PARTITION BY x ORDER BY y RANGE BETWEEN {r} PRECEDING AND {r} FOLLOWING) AS DOUBLE)) AS z
FROM (SELECT x, y, sum(c) OVER w AS t, count(c) OVER w AS n FROM ({raw}) WINDOW w AS (PARTITION BY y ORDER BY x RANGE BETWEEN {r} PRECEDING AND {r} FOLLOWING))"""


def raster(table: str, key: str, width: int, value: str, name: str = "c") -> str:
    return f"SELECT CAST({key} // {width} + 1 AS INT) AS x, CAST({key} % {width} + 1 AS INT) AS y, {value} AS {name} FROM {table}"


MAPS = {
    "EVT1": raster("events", "event_id", 100, CENTS.format(c="value") + " / 100.0", "z"),
    "EVTK": raster("events", "event_id", 100, "TRY_CAST(json_extract_string(props, '$.k') AS DOUBLE)", "z") + " WHERE TRY_CAST(json_extract_string(props, '$.k') AS DOUBLE) IS NOT NULL",
    "EVT3": BOX.format(r=3, d=100, raw=raster("events", "event_id", 100, CENTS.format(c="value"))),
    "ORD2": BOX.format(r=2, d=2000000, raw=raster("orders", "o_orderkey", 125, CENTS.format(c="o_totalprice"))),
    "LIQ": "SELECT CAST(l_partkey % 200 + 1 AS INT) AS x, CAST(l_suppkey % 100 + 1 AS INT) AS y, CAST(sum(CAST(l_quantity AS BIGINT)) AS DOUBLE) / count(*) AS z FROM lineitem GROUP BY 1, 2",
    "EMB": "SELECT CAST(vec_id + 1 AS INT) AS x, CAST(j AS INT) AS y, CAST(embedding[j] AS DOUBLE) AS z FROM (SELECT vec_id, embedding, unnest(generate_series(1, len(embedding))) AS j FROM embeddings)",
    "PRT": raster("part", "p_partkey", 50, CENTS.format(c="p_retailprice") + " / 100.0", "z"),
    "CUS": raster("customer", "c_custkey", 50, CENTS.format(c="c_acctbal") + " / 100.0", "z"),
    "W0": "SELECT x, y, round(1000 * exp(-((x - 3) * (x - 3) + (y - 3) * (y - 3))), 1) AS z FROM (SELECT CAST(unnest(generate_series(1, 5)) AS INT) AS x) a, (SELECT CAST(unnest(generate_series(1, 5)) AS INT) AS y) b",
}
OFFSETS = "SELECT * FROM (VALUES " + ", ".join(f"({dx}, {dy}, {'sqrt(2.0)' if dx and dy else '1.0'})" for dx, dy in MOVES) + ") AS o(dx, dy, len)"
SEG = "SELECT a.x AS x0, a.y AS y0, b.x AS x1, b.y AS y1, (a.z - b.z) / CAST(len AS DOUBLE) AS slope, CAST(len AS DOUBLE) AS len FROM m a, o JOIN m b ON b.x = a.x + dx AND b.y = a.y + dy"


def walk_values(cells: list[tuple[int, int]]) -> str:
    return "SELECT * FROM (VALUES " + ", ".join(f"({i}, {x}, {y})" for i, (x, y) in enumerate(cells)) + ") AS w(i, x, y)"


def profile(cells: list[tuple[int, int]], of: str = "m") -> str:
    """Steps (i from 1, s, l) of a walk on map ``of``."""
    return f"""SELECT i, (z - nz) / l AS s, l FROM (
  SELECT w.i + 1 AS i, m.z, lead(m.z) OVER (ORDER BY w.i) AS nz, CASE WHEN w.x <> lead(w.x) OVER (ORDER BY w.i) AND w.y <> lead(w.y) OVER (ORDER BY w.i) THEN sqrt(2.0) ELSE CAST(1 AS DOUBLE) END AS l
  FROM ({walk_values(cells)}) w JOIN {of} m ON m.x = w.x AND m.y = w.y) WHERE nz IS NOT NULL"""


def base(name: str, k: int = 7, where: str = "") -> list[str]:
    """CTEs m (map), o (moves), seg, and for maps with a sampled walk q (its profile of k steps)."""
    sampled = [f"q AS ({profile(walk_cells(STARTS[name]['0.01'], k))})"] if name in STARTS else []
    return [f"m AS ({MAPS[name]})" if not where else f"m AS (SELECT * FROM ({MAPS[name]}) WHERE {where})", f"o AS ({OFFSETS})", f"seg AS ({SEG})", *sampled]


def search(delta_s: float, delta_l: float, q: str = "q", out: str = "answers", seg: str = "seg", m: str = "m") -> list[str]:
    """CTEs with all answers: path_key, cells (list of structs), d_s, d_l, i."""
    return [
        f"""{out}_walks AS (
  SELECT x, y, 0 AS i, x || ':' || y AS path_key, [{{'x': x, 'y': y}}] AS cells, CAST(0 AS DOUBLE) AS d_s, CAST(0 AS DOUBLE) AS d_l FROM {m}
  UNION ALL
  SELECT g.x1, g.y1, p.i + 1, p.path_key || '>' || g.x1 || ':' || g.y1, list_append(p.cells, {{'x': g.x1, 'y': g.y1}}), p.d_s + abs(g.slope - q.s), p.d_l + abs(g.len - q.l)
  FROM {out}_walks p JOIN {q} q ON q.i = p.i + 1 JOIN {seg} g ON g.x0 = p.x AND g.y0 = p.y
  WHERE p.d_s + abs(g.slope - q.s) <= {delta_s} + 1e-9 AND p.d_l + abs(g.len - q.l) <= {delta_l} + 1e-9)""",
        f"{out} AS MATERIALIZED (SELECT * FROM {out}_walks WHERE i = (SELECT max(i) FROM {q}))",
    ]


def with_(parts: list[str], select: str) -> str:
    return "WITH RECURSIVE " + ",\n".join(parts) + "\n" + select


PATHS = "SELECT path_key, round(d_s, 6) AS d_s, round(d_l, 6) AS d_l FROM answers"


def answers(name: str, k: int, delta_s: float, delta_l: float, select: str = PATHS) -> str:
    return with_(base(name, k) + search(delta_s, delta_l), select)


def dp(k: int, tau: float, b_s: float, b_l: float, start: str, q: str = "q", name: str = "c", reverse: bool = False) -> list[str]:
    """CTEs name0..namek: cells and least costs within the threshold."""
    out = [f"{name}0 AS (SELECT x, y, CAST(0 AS DOUBLE) AS cost FROM {start})"]
    for i in range(1, k + 1):
        j, sign = (k - i + 1, "-") if reverse else (i, "")
        cost = f"c.cost + abs(g.slope - ({sign}q.s)) / {b_s}" + (f" + abs(g.len - q.l) / {b_l}" if b_l else "")
        hard = "" if b_l else " AND abs(g.len - q.l) <= 1e-9"
        out.append(f"{name}{i} AS (SELECT g.x1 AS x, g.y1 AS y, min({cost}) AS cost FROM {name}{i - 1} c JOIN seg g ON g.x0 = c.x AND g.y0 = c.y JOIN {q} q ON q.i = {j} WHERE {cost} <= {tau} + 1e-9{hard} GROUP BY 1, 2)")
    return out
