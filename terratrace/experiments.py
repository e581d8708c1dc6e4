"""Registered queries of the experiments: sweeps, ablations, registration studies, times and work.

Counts have SQL twins.  Queries that report seconds have none, as times differ from run to run.
"""

from __future__ import annotations

import time

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from terratrace.model import Query, QueryOptions
from terratrace.operators import baselines, measures, registration, scoring, search, terrain, tiled
from terratrace.operators.lineage import cut
from terratrace.plans import oracles as O
from terratrace.sources import maps
from terratrace.workloads import CORNERS, FRACTIONS, K_SERIES, Workload, delta, random_query

TILED = QueryOptions(strategy="tiled")
BASIC = QueryOptions(assembly="forward", precomputed=False)
#: Slope tolerances (share of the roughness) at which the index is compared, zero included.
INDEX_FRACTIONS = [0.0, 0.1, 0.25, 0.5, 1.0]
#: Sides of the random sub-maps, ten of each.
SIDES = [14, 20, 26]


def _filled(wanted: DataFrame, got: DataFrame) -> DataFrame:
    return wanted.join(got, "query_id", "left").withColumn("n_paths", F.coalesce("n_paths", F.lit(0)))


def random_sweep(spark: SparkSession, d: str) -> DataFrame:
    """Answers to a profile that no walk was sampled for, for each slope and length tolerance."""
    w = Workload(spark, d, "EVT3")
    grid = [(f, dl) for f in FRACTIONS for dl in (0.0, 0.5)]
    one = random_query(1.0, 0.5)
    batch = [Query(f"{f}|{dl}", one.steps, delta("EVT3", w.scale, f), dl) for f, dl in grid]
    wanted = spark.createDataFrame([(f"{f}|{dl}", f, dl) for f, dl in grid], "query_id string, f double, delta_l double")
    return _filled(wanted, tiled.count_queries(w.cells, batch, TILED)).select("f", "delta_l", "n_paths")


def _random_sweep_sql(random_q: str) -> str:
    parts, rows = O.base("EVT3")[:3] + [random_q], []
    for i, f in enumerate(FRACTIONS):
        for j, dl in enumerate((0.0, 0.5)):
            parts += O.search(delta("EVT3", "0.01", f), dl, out=f"a{i}{j}")
            rows.append(f"SELECT CAST({f} AS DOUBLE) AS f, CAST({dl} AS DOUBLE) AS delta_l, count(*) AS n_paths FROM a{i}{j}")
    return O.with_(parts, " UNION ALL ".join(rows))


def index_sweep(spark: SparkSession, d: str) -> DataFrame:
    """Answers that the slope index finds and that there are, for each tolerance; the index is written once."""
    w = Workload(spark, d, "EVT3")
    index = cut(baselines.build_segment_index(w.cells))
    out = None
    for f in INDEX_FRACTIONS:
        for dl in (0.0, 0.5):
            q = w.query(7, f, dl)
            row = measures.recall(baselines.segment_index_query(index, w.cells, q), search.profile_query(w.cells, q, TILED))
            row = cut(row.select(F.lit(f).alias("f"), F.lit(dl).alias("delta_l"), "n_found", "n_true", F.round("recall", 9).alias("recall")))
            out = row if out is None else out.unionByName(row)
    return out


def _index_sweep_sql() -> str:
    parts, rows = O.base("EVT3"), []
    qs = ", ".join(f"(SELECT s, l FROM q WHERE i = {i}) q{i}" for i in range(1, 8))
    d_s, d_l = (" + ".join(f"abs(g{i}.{c} - q{i}.{v})" for i in range(1, 8)) for c, v in (("slope", "s"), ("len", "l")))
    for n, f in enumerate(INDEX_FRACTIONS):
        ds = delta("EVT3", "0.01", f)
        near = [f"g{i}.slope BETWEEN q{i}.s - {ds} / 7 - 1e-9 AND q{i}.s + {ds} / 7 + 1e-9" for i in range(1, 8)]
        chain = " ".join(f"JOIN seg g{i} ON g{i}.x0 = g{i - 1}.x1 AND g{i}.y0 = g{i - 1}.y1 AND {near[i - 1]}" for i in range(2, 8))
        parts.append(f"f{n} AS MATERIALIZED (SELECT {d_s} AS d_s, {d_l} AS d_l FROM {qs} JOIN seg g1 ON {near[0]} {chain})")
        for j, dl in enumerate((0.0, 0.5)):
            parts += O.search(ds, dl, out=f"a{n}{j}")
            rows.append(f"SELECT CAST({f} AS DOUBLE) AS f, CAST({dl} AS DOUBLE) AS delta_l, a AS n_found, b AS n_true, round(a / b, 9) AS recall FROM (SELECT count(*) AS a FROM f{n} WHERE d_s <= {ds} + 1e-9 AND d_l <= {dl} + 1e-9), (SELECT count(*) AS b FROM a{n}{j})")
    return O.with_(parts, " UNION ALL ".join(rows))


def corners(height: int, width: int, sides: list[int], each: int = 10) -> list[tuple[int, int, int]]:
    """Lowest corners and side of square sub-maps inside the map, from a fixed integer recurrence."""
    state, out = 7, []
    for side in sides:
        for _ in range(each if side < min(height, width) else 0):
            state = (state * 1103515245 + 12345) % (1 << 31)
            x = 1 + (state >> 8) % (height - side)
            state = (state * 1103515245 + 12345) % (1 << 31)
            out.append((x, 1 + (state >> 8) % (width - side), side))
    return out


def register_sizes(spark: SparkSession, d: str) -> DataFrame:
    """Random sub-maps of several sizes, 40 points each: placements found, success, and how far off the nearest one is."""
    w = Workload(spark, d, "EVT3")
    size = w.cells.agg(F.max("x").alias("h"), F.max("y").alias("w")).first()
    places = corners(size.h, size.w, SIDES)
    batch, rows = [], []
    for i, (x, y, side) in enumerate(places):
        walk = registration.serpentine(side, side, 40)
        batch.append(registration.walk_query(maps.crop(w.cells, x, y, side, side), walk, str(i), delta("EVT3", w.scale, 0.5), 0.5))
        rows.append((str(i), side, x, y))
    # All walks begin in their sub-map's lowest corner, so the first point is the placement.
    found = search.profile_queries(w.cells, batch).select("query_id", F.col("pts")[0]["x"].alias("x"), F.col("pts")[0]["y"].alias("y")).distinct()
    truth = spark.createDataFrame(rows, "query_id string, side int, tx int, ty int")
    off_x, off_y = F.abs(F.col("x") - F.col("tx")), F.abs(F.col("y") - F.col("ty"))
    return truth.join(found, "query_id", "left").groupBy("query_id", "side", "tx", "ty").agg(F.count("x").alias("n_placements"), F.coalesce(F.max((off_x + off_y == 0).cast("int")) == 1, F.lit(False)).alias("hit"), F.max(off_x).cast("int").alias("err_x"), F.max(off_y).cast("int").alias("err_y"))


def _register_sizes_sql() -> str:
    parts, rows = O.base("EVT3")[:3], []
    for i, (x, y, side) in enumerate(corners(100, 100, SIDES)):
        walk = [(a + x - 1, b + y - 1) for a, b in registration.serpentine(side, side, 40)]
        parts += [f"q{i} AS ({O.profile(walk)})"] + O.search(delta("EVT3", "0.01", 0.5), 0.5, q=f"q{i}", out=f"a{i}")
        rows.append(f"SELECT '{i}' AS query_id, CAST({side} AS INT) AS side, CAST({x} AS INT) AS tx, CAST({y} AS INT) AS ty, count(DISTINCT cells[1]) AS n_placements, coalesce(bool_or(cells[1].x = {x} AND cells[1].y = {y}), false) AS hit, CAST(max(abs(cells[1].x - {x})) AS INT) AS err_x, CAST(max(abs(cells[1].y - {y})) AS INT) AS err_y FROM a{i}")
    return O.with_(parts, " UNION ALL ".join(rows))


def same_shape(spark: SparkSession, d: str) -> DataFrame:
    """Placements whose answer makes the walk's very moves."""
    w = Workload(spark, d, "EVT3")
    x, y = CORNERS[w.scale]
    return registration.register_map(w.cells, maps.crop(w.cells, x, y, 20, 20), 20, 20, 20, delta("EVT3", w.scale, 2.0), 0.5, shape_only=True).drop("query_id")


def _same_shape_sql() -> str:
    local = registration.serpentine(20, 20, 20)
    parts = O.base("EVT3")[:3] + [f"q AS ({O.profile([(a + 33, b + 33) for a, b in local])})"] + O.search(delta("EVT3", "0.01", 2.0), 0.5)
    key = " || '>' || ".join(f"(cells[1].x + {a - 1}) || ':' || (cells[1].y + {b - 1})" for a, b in local)
    return O.with_(parts, f"SELECT CAST(cells[1].x AS INT) AS x_lo, CAST(cells[1].y AS INT) AS y_lo, CAST(cells[1].x + 19 AS INT) AS x_hi, CAST(cells[1].y + 19 AS INT) AS y_hi, count(*) AS support FROM answers WHERE path_key = {key} GROUP BY ALL")


def track(spark: SparkSession, d: str) -> DataFrame:
    """Where a track of height changes and distances travelled in space may run; here that of the sampled walk."""
    w = Workload(spark, d, "EVT3")
    q = w.query(7, 0.5, 0.5)
    said = [(s * ln, (ln * ln + (s * ln) ** 2) ** 0.5) for s, ln in q.steps]
    out = registration.register_track(w.cells, said, "track", q.delta_s, q.delta_l)
    return out.select("path_key", F.round("d_s", 6).alias("d_s"), F.round("d_l", 6).alias("d_l"))


def zone_tiles(spark: SparkSession, d: str, tile: int = 10) -> DataFrame:
    """Tiles whose zone map leaves the query possible."""
    w = Workload(spark, d, "EVT3")
    q = w.query(7, 0.1, 0.5)
    return terrain.possible_tiles(terrain.tile_stats(w.cells, tile), [s for s, _ in q.steps], q.delta_s, tile)


def _zone_parts(tile: int, reach: int) -> list[str]:
    return [
        f"z AS (SELECT CAST((x0 - 1) // {tile} AS INT) AS tx, CAST((y0 - 1) // {tile} AS INT) AS ty, min(slope) AS lo, max(slope) AS hi FROM seg GROUP BY 1, 2)",
        f"wide AS (SELECT a.tx, a.ty, min(b.lo) AS lo, max(b.hi) AS hi FROM z a JOIN z b ON abs(a.tx - b.tx) <= {reach} AND abs(a.ty - b.ty) <= {reach} GROUP BY 1, 2)",
    ]


def _zone_select(f: float) -> str:
    return f"SELECT tx, ty FROM wide, q GROUP BY tx, ty HAVING sum(greatest(lo - s, s - hi, 0)) <= {delta('EVT3', '0.01', f)} + 1e-9"


def _zone_sql(tile: int = 10) -> str:
    return O.with_(O.base("EVT3") + _zone_parts(tile, 1), _zone_select(0.1))


def zoned_query(spark: SparkSession, d: str) -> DataFrame:
    """The search over the cells near possible tiles only: the same answers."""
    w = Workload(spark, d, "EVT3")
    q = w.query(7, 0.1, 0.5)
    part = terrain.near_tiles(w.cells, zone_tiles(spark, d), 10, q.k)
    out = search.profile_query(part, q, TILED)
    return out.select("path_key", F.round("d_s", 6).alias("d_s"), F.round("d_l", 6).alias("d_l"))


def downhill(w: Workload, steep: float, f: float, k: int = 4) -> Query:
    """A steady descent of ``steep`` times the map's roughness a cell, along rows or columns or askew."""
    return Query("downhill", ((delta("EVT3", w.scale, steep), 1.0),) * k, delta("EVT3", w.scale, f), 2.0)


def _answers(cells: DataFrame, q: Query) -> DataFrame:
    out = search.profile_query(cells, q, TILED)
    return out.select("path_key", F.round("d_s", 6).alias("d_s"), F.round("d_l", 6).alias("d_l"))


def downhill_paths(spark: SparkSession, d: str) -> DataFrame:
    """Where the ground falls steadily: a query from a template, not from a map."""
    w = Workload(spark, d, "EVT3")
    return _answers(w.cells, downhill(w, 2.0, 1.0))


#: Side of the finest tiles of the pyramid, and its levels.
PYRAMID = (2, 4)


def _start_tiles(w: Workload, q: Query) -> DataFrame:
    return terrain.pyramid_tiles(terrain.pyramid(w.cells, *PYRAMID), [s for s, _ in q.steps], q.delta_s, PYRAMID[0])


def pyramid_tiles(spark: SparkSession, d: str) -> DataFrame:
    """Finest tiles in which a very steep descent may begin, from the coarsest level down: about half of them."""
    w = Workload(spark, d, "EVT3")
    return _start_tiles(w, downhill(w, 4.0, 1.0)).select("tx", "ty")


def pyramid_query(spark: SparkSession, d: str) -> DataFrame:
    """Steep descents, searched near possible tiles only: the same answers."""
    w = Workload(spark, d, "EVT3")
    q = downhill(w, 3.0, 2.0)
    return _answers(terrain.near_tiles(w.cells, _start_tiles(w, q), PYRAMID[0], q.k), q)


def _downhill_sql(steep: float, f: float, more: list[str] | None = None, select: str = O.PATHS) -> str:
    s = delta("EVT3", "0.01", steep)
    q = f"q AS (SELECT CAST(i AS INT) AS i, CAST({s} AS DOUBLE) AS s, CAST(1 AS DOUBLE) AS l FROM (SELECT unnest(generate_series(1, 4)) AS i))"
    return O.with_(O.base("EVT3")[:3] + [q] + (O.search(delta("EVT3", "0.01", f), 2.0) if more is None else more), select)


def tied_predecessors(spark: SparkSession, d: str) -> DataFrame:
    """All best predecessors of each cell after the first step of the worked example."""
    from terratrace.functions.steps import ROOT2, cell_x, cell_y

    cells = maps.worked_example(spark)
    start = scoring.uniform_prior(cells)
    out = scoring.best_predecessors(start, terrain.adjacency_on_the_fly(cells), -81.7, ROOT2, 100.0, 5.0)
    return out.select(*[f(F.col(c)).alias(n) for c, f, n in (("cell", cell_x, "x"), ("cell", cell_y, "y"), ("from", cell_x, "px"), ("from", cell_y, "py"))])


_TIED_SQL = O.with_(O.base("W0")[:3] + ["w AS (SELECT x1 AS x, y1 AS y, x0 AS px, y0 AS py, 0.04 * (exp(-abs(slope - (-81.7)) / 100.0) / 200.0 * exp(-abs(len - sqrt(2.0)) / 5.0) / 10.0) AS w FROM seg)"], "SELECT CAST(x AS INT) AS x, CAST(y AS INT) AS y, CAST(px AS INT) AS px, CAST(py AS INT) AS py FROM (SELECT *, max(w) OVER (PARTITION BY x, y) AS m FROM w) WHERE w >= m * (1 - 1e-12)")


# Times and work ------------------------------------------------------------------


def _seconds(ask) -> tuple[int, float]:
    """Rows of ask() and the seconds from the call to the last row (steps that cut lineage run in the call)."""
    t = time.perf_counter()
    n = ask().count()
    return n, time.perf_counter() - t


def time_against_answers(spark: SparkSession, d: str) -> DataFrame:
    """Answers and seconds of each tolerance, for the sampled and the random profile."""
    w, rows = Workload(spark, d, "EVT3"), []
    search.profile_query(w.cells, w.query(7, 0.1, 0.5), TILED).count()  # started processes do not count
    for kind in ("sampled", "random"):
        for f in FRACTIONS:
            ds = delta("EVT3", w.scale, f)
            q = w.query(7, f, 0.5) if kind == "sampled" else random_query(ds, 0.5)
            rows.append((kind, f, *_seconds(lambda q=q: search.profile_query(w.cells, q, TILED))))
    return spark.createDataFrame(rows, "profile string, f double, n_paths long, seconds double")


def time_fit(spark: SparkSession, d: str) -> DataFrame:
    """Line through seconds against answers, for each profile."""
    points = cut(time_against_answers(spark, d))
    return points.groupBy("profile").agg(F.regr_slope("seconds", "n_paths").alias("seconds_per_path"), F.regr_r2("seconds", "n_paths").alias("r2"))


def ablations(spark: SparkSession, d: str) -> DataFrame:
    """Answers and seconds of the basic method, of each optimisation on its own, and of all."""
    w = Workload(spark, d, "EVT3")
    q = w.query(7, 0.5, 0.5)
    ways = {"basic": BASIC, "precomputed": QueryOptions(assembly="forward"), "reversed": QueryOptions(precomputed=False), "selective": QueryOptions(assembly="forward", precomputed=False, selective=True, tile=20), "all": QueryOptions(selective=True, tile=20), "tiled": TILED}
    return spark.createDataFrame([(k, *_seconds(lambda o=o: search.profile_query(w.cells, q, o))) for k, o in ways.items()], "way string, n_paths long, seconds double")


def selective_times(spark: SparkSession, d: str) -> DataFrame:
    """Seconds of both passes and the assembly with and without selective evaluation, for short and long profiles."""
    w, rows = Workload(spark, d, "EVT3"), []
    for k in (K_SERIES[0], K_SERIES[-1]):
        q = w.query(k, 0.5, 0.0)
        for on in (False, True):
            t = measures.phase_times(w.cells, q, QueryOptions(selective=on, tile=20))
            rows.append((k, on, t["phase1_s"], t["phase2_s"], t["assembly_s"]))
    return spark.createDataFrame(rows, "k int, selective boolean, phase1_s double, phase2_s double, assembly_s double")


def registration_methods(spark: SparkSession, d: str) -> DataFrame:
    """A 20-point placement by shape scan, by the basic and by the optimised search: results and seconds."""
    w = Workload(spark, d, "EVT3")
    x, y = CORNERS[w.scale]
    walk = registration.serpentine(20, 20, 20)
    q = registration.walk_query(maps.crop(w.cells, x, y, 20, 20), walk, "place", delta("EVT3", w.scale, 0.5), 0.5)
    moves = [(b[0] - a[0], b[1] - a[1]) for a, b in zip(walk, walk[1:])]
    ways = {"shape_scan": lambda: baselines.template_scan(w.cells, moves, q), "basic": lambda: search.profile_query(w.cells, q, BASIC), "optimised": lambda: search.profile_query(w.cells, q, TILED)}
    return spark.createDataFrame([(k, *_seconds(f)) for k, f in ways.items()], "way string, n_found long, seconds double")


def add(register, random_q: str) -> None:
    """Registers all queries of this module."""
    register("random_sweep", _random_sweep_sql(random_q))(random_sweep)
    register("random_fit", f"SELECT round(regr_slope(ln(n_paths), f), 6) AS slope, round(regr_r2(ln(n_paths), f), 6) AS r2, round(corr(f, ln(n_paths)), 6) AS corr FROM ({_random_sweep_sql(random_q)}) WHERE delta_l = 0.5 AND n_paths > 0")(
        lambda spark, d: measures.exponential_fit(random_sweep(spark, d).where("delta_l = 0.5"), "f", "n_paths").select(*[F.round(c, 6).alias(c) for c in ("slope", "r2", "corr")])
    )
    register("index_sweep", _index_sweep_sql())(index_sweep)
    register("register_sizes", _register_sizes_sql())(register_sizes)
    register("register_same_shape", _same_shape_sql())(same_shape)
    register("register_track", O.answers("EVT3", 7, delta("EVT3", "0.01", 0.5), 0.5))(track)
    register("zone_tiles", _zone_sql())(lambda spark, d: zone_tiles(spark, d).drop("map_id"))
    register("zone_query", O.answers("EVT3", 7, delta("EVT3", "0.01", 0.1), 0.5))(zoned_query)
    register("downhill_paths", _downhill_sql(2.0, 1.0))(downhill_paths)
    register("pyramid_tiles", _downhill_sql(4.0, 1.0, _zone_parts(PYRAMID[0], 2), _zone_select(1.0)))(pyramid_tiles)
    register("pyramid_query", _downhill_sql(3.0, 2.0))(pyramid_query)
    register("w0_tied_predecessors", _TIED_SQL)(tied_predecessors)
    register("profile_query_basic", O.answers("EVT3", 7, delta("EVT3", "0.01", 0.5), 0.5))(lambda spark, d: search.profile_query((w := Workload(spark, d, "EVT3")).cells, w.query(7, 0.5, 0.5), BASIC).select("path_key", F.round("d_s", 6).alias("d_s"), F.round("d_l", 6).alias("d_l")))
    for f in (time_against_answers, time_fit, ablations, selective_times, registration_methods):
        register(f.__name__)(f)
