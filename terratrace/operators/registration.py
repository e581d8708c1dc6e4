"""Placing a small map (or a track) on a large one by profile queries."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from terratrace.functions.steps import ROOT2, is_walk
from terratrace.model import Query, QueryOptions
from terratrace.operators.lineage import cut
from terratrace.operators.search import adjacency, extend_answers, profile_queries


def serpentine(height: int, width: int, n_points: int, row_step: int = 3) -> list[tuple[int, int]]:
    """Cells of a path along y that turns at the border and climbs row_step rows."""
    out, x, y, turn = [(1, 1)], 1, 1, 1
    while len(out) < n_points:
        if 1 <= y + turn <= width:
            y += turn
            out.append((x, y))
            continue
        for _ in range(row_step):
            if x + 1 > height:
                raise ValueError("the sub-map is too small for the path")
            x += 1
            out.append((x, y))
        turn = -turn
    return out[:n_points]


def diagonal(height: int, width: int, n_points: int) -> list[tuple[int, int]]:
    if n_points > min(height, width):
        raise ValueError("the sub-map is too small for the path")
    return [(i, i) for i in range(1, n_points + 1)]


def hash_walk(height: int, width: int, n_points: int, seed: int = 1) -> list[tuple[int, int]]:
    """A walk whose moves come from a fixed integer recurrence, kept inside the map."""
    from terratrace.functions.steps import MOVES

    x, y, state, out = (height + 1) // 2, (width + 1) // 2, seed, []
    out.append((x, y))
    while len(out) < n_points:
        state = (state * 1103515245 + 12345) % (1 << 31)
        dx, dy = MOVES[(state >> 16) % 8]
        if 1 <= x + dx <= height and 1 <= y + dy <= width:
            x, y = x + dx, y + dy
            out.append((x, y))
    return out


PICKERS = {"serpentine": serpentine, "diagonal": diagonal, "hash_walk": hash_walk}


def walk_query(cells: DataFrame, walk: list[tuple[int, int]], query_id: str, delta_s: float, delta_l: float) -> Query:
    """The query of a walk on a map; its k + 1 points are read by one small semi-join."""
    spark = cells.sparkSession
    at = spark.createDataFrame([(i, x, y) for i, (x, y) in enumerate(walk)], "i int, x int, y int")
    z = {r.i: r.z for r in cells.join(F.broadcast(at), ["x", "y"]).select("i", "z").collect()}  # k + 1 rows
    if len(z) != len(walk):
        raise ValueError("the walk leaves the map or crosses a void")
    steps = []
    for i, (a, b) in enumerate(zip(walk, walk[1:])):
        length = ROOT2 if a[0] != b[0] and a[1] != b[1] else 1.0
        steps.append(((z[i] - z[i + 1]) / length, length))
    return Query(query_id, tuple(steps), delta_s, delta_l)


def same_shape(pts, walk: list[tuple[int, int]]):
    """Whether a path makes the walk's moves."""
    wanted = F.array(*[F.struct(F.lit(x).alias("x"), F.lit(y).alias("y")) for x, y in walk])
    dx, dy = pts[0]["x"] - walk[0][0], pts[0]["y"] - walk[0][1]
    return F.forall(F.zip_with(pts, wanted, lambda a, b: (a["x"] - b["x"] == dx) & (a["y"] - b["y"] == dy)), lambda v: v) & is_walk(pts)


def placements(paths: DataFrame, walk: list[tuple[int, int]], height: int, width: int, shape_only: bool = False) -> DataFrame:
    """Corner pairs of the sub-map that the answers imply, with support."""
    if shape_only:
        paths = paths.where(same_shape(F.col("pts"), walk))
    lo_x, lo_y = F.col("pts")[0]["x"] - (walk[0][0] - 1), F.col("pts")[0]["y"] - (walk[0][1] - 1)
    return paths.groupBy("query_id", lo_x.alias("x_lo"), lo_y.alias("y_lo")).agg(F.count(F.lit(1)).alias("support")).select("query_id", "x_lo", "y_lo", (F.col("x_lo") + height - 1).alias("x_hi"), (F.col("y_lo") + width - 1).alias("y_hi"), "support")


def register_map(big: DataFrame, sub: DataFrame, height: int, width: int, n_points: int, delta_s: float, delta_l: float, kind: str = "serpentine", shape_only: bool = False, opts: QueryOptions | None = None) -> DataFrame:
    """Placements of a sub-map with local coordinates on the large map."""
    walk = PICKERS[kind](height, width, n_points)
    query = walk_query(sub, walk, f"register_{n_points}", delta_s, delta_l)
    return placements(profile_queries(big, [query], opts), walk, height, width, shape_only)


def register_until_unique(big: DataFrame, sub: DataFrame, height: int, width: int, delta_s: float, delta_l: float, start: int = 20, step: int = 20, limit: int = 80, opts: QueryOptions | None = None) -> DataFrame:
    """Grows the path until one placement is left or the limit is reached.

    The first length is searched; each further one extends the answers of the one
    before, as the serpentine of fewer points begins that of more.  The result's
    ``query_id`` tells the length that was reached.
    """
    n, done, paths, adj, out = start, 0, None, None, None
    while n <= limit:
        try:
            walk = serpentine(height, width, n)
            query = walk_query(sub, walk, f"register_{n}", delta_s, delta_l)
        except ValueError:
            break
        if paths is None:
            paths = cut(profile_queries(big, [query], opts))
        else:
            adj = adjacency(big, QueryOptions()) if adj is None else adj
            paths = cut(extend_answers(paths, big, query, done, None, adj))
        out, done = placements(paths, walk, height, width), query.k
        if out.limit(2).count() <= 1:
            break
        n += step
    return out


def register_track(big: DataFrame, track: list[tuple[float, float]], query_id: str, delta_s: float, delta_l: float, opts: QueryOptions | None = None) -> DataFrame:
    """Paths that a track of (height change down, distance travelled in space) may have taken."""
    steps = []
    for dz, g in track:
        if g < abs(dz):
            raise ValueError("a step is shorter than its climb")
        length = (g * g - dz * dz) ** 0.5
        steps.append((dz / length, length))
    return profile_queries(big, [Query(query_id, tuple(steps), delta_s, delta_l)], opts)
