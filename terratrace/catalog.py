"""Registered queries of the profile engine, each with its SQL twin where SQL can say it."""

from __future__ import annotations

import uuid
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from terratrace import experiments, relational
from terratrace.functions import steps as S
from terratrace.model import Query, QueryOptions
from terratrace.operators import baselines, measures, registration, scoring, search, terrain, tiled
from terratrace.operators.lineage import checkpoint_folder
from terratrace.plans import oracles as O
from terratrace.sources import maps
from terratrace.streaming import profiles
from terratrace.workloads import CORNERS, FRACTIONS, K_SERIES, STARTS, Workload, delta, random_query, walk_cells

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
ORACLES: dict[str, str] = {}
TILED = QueryOptions(strategy="tiled")


def register(name: str, sql: str | None = None):
    def add(f):
        QUERIES[name] = f
        if sql is not None:
            ORACLES[name] = sql
        return f

    return add


def plain(paths: DataFrame) -> DataFrame:
    return paths.select("path_key", F.round("d_s", 6).alias("d_s"), F.round("d_l", 6).alias("d_l"))


# Maps and segments -----------------------------------------------------------

for _name in O.MAPS:
    register(f"map_{_name.lower()}", f"SELECT x, y, z FROM ({O.MAPS[_name]})")(lambda spark, d, n=_name: maps.fixture_map(spark, d, n).select("x", "y", "z"))

register("segments_evt3", O.with_(O.base("EVT3"), "SELECT * FROM seg"))(lambda spark, d: terrain.segments(Workload(spark, d, "EVT3").cells).drop("map_id"))
register("adjacency_counts_liq", O.with_(O.base("LIQ"), "SELECT CAST(n AS BIGINT) AS n_neighbours, count(*) AS n_cells FROM (SELECT count(*) AS n FROM seg GROUP BY x0, y0) GROUP BY 1"))(
    lambda spark, d: terrain.precompute(Workload(spark, d, "LIQ").cells).groupBy(F.size("nbrs").cast("bigint").alias("n_neighbours")).agg(F.count(F.lit(1)).alias("n_cells"))
)
register("neighbours_four_ord2", O.with_(O.base("ORD2"), "SELECT count(*) AS n, round(sum(abs(slope)), 6) AS total FROM seg WHERE len = 1"))(
    lambda spark, d: terrain.segments(Workload(spark, d, "ORD2").cells, conn=4).agg(F.count(F.lit(1)).alias("n"), F.round(F.sum(F.abs("slope")), 6).alias("total"))
)
register("tile_stats_evt3", O.with_(O.base("EVT3"), "SELECT CAST((x0 - 1) // 20 AS INT) AS tx, CAST((y0 - 1) // 20 AS INT) AS ty, min(slope) AS s_min, max(slope) AS s_max, count(*) AS n_segments FROM seg GROUP BY 1, 2"))(
    lambda spark, d: terrain.tile_stats(Workload(spark, d, "EVT3").cells, 20).drop("map_id")
)
register("tile_chunks_liq", O.with_(O.base("LIQ"), "SELECT CAST((x - 1) // 32 AS INT) AS tx, CAST((y - 1) // 32 AS INT) AS ty, count(*) AS n_cells, round(sum(z), 6) AS total FROM m GROUP BY 1, 2"))(
    lambda spark, d: terrain.chunk_tiles(Workload(spark, d, "LIQ").cells, 32).select("tx", "ty", F.size(F.filter("z", lambda v: ~F.isnan(v))).cast("bigint").alias("n_cells"), F.round(F.aggregate(F.filter("z", lambda v: ~F.isnan(v)), F.lit(0.0), lambda a, v: a + v), 6).alias("total"))
)
register("crop_ord2", f"SELECT CAST(x - 9 AS INT) AS x, CAST(y - 19 AS INT) AS y, z FROM ({O.MAPS['ORD2']}) WHERE x BETWEEN 10 AND 39 AND y BETWEEN 20 AND 59")(
    lambda spark, d: maps.crop(Workload(spark, d, "ORD2").cells, 10, 20, 30, 40).select("x", "y", "z")
)
register("half_cell_evt3", f"WITH m AS ({O.MAPS['EVT3']}) SELECT a.x, a.y, (a.z + b.z + c.z + e.z) / 4 AS z FROM m a JOIN m b ON b.x = a.x + 1 AND b.y = a.y JOIN m c ON c.x = a.x AND c.y = a.y + 1 JOIN m e ON e.x = a.x + 1 AND e.y = a.y + 1")(
    lambda spark, d: maps.half_cell_map(Workload(spark, d, "EVT3").cells).select("x", "y", "z")
)
register("nested_sizes_evt3", f"SELECT h AS height, count(*) AS n_cells FROM ({O.MAPS['EVT3']}) m JOIN (SELECT unnest([6, 12, 25, 50, 100]) AS h) s ON m.x <= h GROUP BY 1")(
    lambda spark, d: _union([m.agg(F.lit(h).alias("height"), F.count(F.lit(1)).alias("n_cells")) for h, m in zip((6, 12, 25, 50, 100), maps.nested_maps(Workload(spark, d, "EVT3").cells, [6, 12, 25, 50, 100]))])
)


def _union(frames: list[DataFrame]) -> DataFrame:
    out = frames[0]
    for f in frames[1:]:
        out = out.unionByName(f)
    return out


# Profiles of walks -----------------------------------------------------------

WALKS = 12


def walk_points(spark: SparkSession, d: str, k: int = 7) -> DataFrame:
    """Walks from twelve starts along a row: w, pts."""
    load = Workload(spark, d, "EVT3")
    x, y = STARTS["EVT3"][load.scale]
    rows = [(w, i, a, b) for w in range(WALKS) for i, (a, b) in enumerate(walk_cells((x - w, y - w % 5), k))]
    at = spark.createDataFrame(rows, "w int, i int, x int, y int")
    pts = load.cells.join(F.broadcast(at), ["x", "y"]).groupBy("w").agg(F.array_sort(F.collect_list(F.struct("i", "x", "y", "z"))).alias("p"))  # 12 walks of k + 1 cells
    return pts.select("w", F.transform("p", lambda v: F.struct(v["x"].alias("x"), v["y"].alias("y"), v["z"].alias("z"))).alias("pts"))


def _walk_sql(k: int = 7) -> list[str]:
    x, y = STARTS["EVT3"]["0.01"]
    values = ", ".join(f"({w}, {i}, {a}, {b})" for w in range(WALKS) for i, (a, b) in enumerate(walk_cells((x - w, y - w % 5), k)))
    return O.base("EVT3", k) + [
        f"wp AS (SELECT * FROM (VALUES {values}) AS t(w, i, x, y))",
        "pt AS (SELECT w, i, x, y, z FROM wp JOIN m USING (x, y))",
        "st AS (SELECT a.w, a.i + 1 AS i, a.x, a.y, (a.z - b.z) / l AS s, l FROM (SELECT a.*, b.z AS bz FROM pt a JOIN pt b ON b.w = a.w AND b.i = a.i + 1) a JOIN pt b ON b.w = a.w AND b.i = a.i + 1, LATERAL (SELECT CASE WHEN a.x <> b.x AND a.y <> b.y THEN sqrt(2.0) ELSE CAST(1 AS DOUBLE) END AS l) v)",
        "dist AS (SELECT w, sum(abs(st.s - q.s)) AS d_s, sum(abs(st.l - q.l)) AS d_l FROM st JOIN q USING (i) GROUP BY w)",
    ]


def _lit_profile(q: Query):
    return F.array(*[F.struct(F.lit(s).alias("s"), F.lit(ln).alias("l")) for s, ln in q.steps])


@register("profile_of_path", O.with_(_walk_sql(), "SELECT w, CAST(i AS INT) AS i, round(s, 9) AS s, round(l, 9) AS l FROM st"))
def _(spark, d):
    return walk_points(spark, d).select("w", F.posexplode(S.profile_of(F.col("pts"))).alias("i", "v")).select("w", (F.col("i") + 1).alias("i"), F.round("v.s", 9).alias("s"), F.round("v.l", 9).alias("l"))


@register("profile_reverse", O.with_(_walk_sql(), "SELECT w, CAST(8 - i AS INT) AS i, round(-s, 9) AS s, round(l, 9) AS l FROM st"))
def _(spark, d):
    return walk_points(spark, d).select("w", F.posexplode(S.profile_of(S.reverse_path(F.col("pts")))).alias("i", "v")).select("w", (F.col("i") + 1).alias("i"), F.round("v.s", 9).alias("s"), F.round("v.l", 9).alias("l"))


@register("profile_prefixes", O.with_(_walk_sql(), "SELECT w, n, round(sum(s), 8) AS sum_s, count(*) AS size FROM st JOIN (SELECT unnest([2, 4, 6]) AS n) p ON i <= n GROUP BY w, n"))
def _(spark, d):
    u = walk_points(spark, d).select("w", S.profile_of(F.col("pts")).alias("u"), F.explode(F.array(*map(F.lit, (2, 4, 6)))).alias("n"))
    cut_ = S.prefix(F.col("u"), F.col("n"))
    return u.select("w", "n", F.round(F.aggregate(cut_, F.lit(0.0), lambda a, v: a + v["s"]), 8).alias("sum_s"), F.size(cut_).cast("bigint").alias("size"))


@register("profile_curve", O.with_(_walk_sql(), "SELECT w, CAST(i AS INT) AS i, round(coalesce(sum(l) OVER (PARTITION BY w ORDER BY i ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0), 9) AS dist, round(z, 9) AS z FROM (SELECT p.w, p.i, p.z, st.l FROM pt p LEFT JOIN st ON st.w = p.w AND st.i = p.i + 1)"))
def _(spark, d):
    from pyspark.sql.window import Window

    w = Window.partitionBy("w").orderBy("i")
    pts = walk_points(spark, d).select("w", F.posexplode("pts").alias("i", "p")).select("w", "i", F.col("p.x").alias("x"), F.col("p.y").alias("y"), F.col("p.z").alias("z"))
    step = F.coalesce(S.step_length(F.col("x") - F.lag("x").over(w), F.col("y") - F.lag("y").over(w)), F.lit(0.0))
    run = pts.withColumn("l", F.when(F.lag("x").over(w).isNull(), 0.0).otherwise(step))
    return run.select("w", "i", F.round(F.sum("l").over(w.rowsBetween(Window.unboundedPreceding, 0)), 9).alias("dist"), F.round("z", 9).alias("z"))


@register("true_distance", O.with_(_walk_sql(), "SELECT w, round(sum(sqrt(l * l + (s * l) * (s * l))), 8) AS travelled FROM st GROUP BY w"))
def _(spark, d):
    return walk_points(spark, d).select("w", F.round(S.true_distance(S.profile_of(F.col("pts"))), 8).alias("travelled"))


@register("geodesic_projection", O.with_(_walk_sql(), "SELECT w, CAST(i AS INT) AS i, round(CASE WHEN g >= abs(s * l) THEN sqrt(g * g - (s * l) * (s * l)) END, 6) AS len FROM (SELECT *, sqrt(l * l + (s * l) * (s * l)) - 0.25 AS g FROM st)"))
def _(spark, d):
    v = walk_points(spark, d).select("w", F.posexplode(S.profile_of(F.col("pts"))).alias("i", "v")).select("w", (F.col("i") + 1).alias("i"), (F.col("v.s") * F.col("v.l")).alias("dz"), F.col("v.l").alias("l"))
    g = F.sqrt(F.col("l") * F.col("l") + F.col("dz") * F.col("dz")) - 0.25
    return v.select("w", "i", F.round(S.projected_length(g, F.col("dz")), 6).alias("len"))


@register("profile_distances", O.with_(_walk_sql(), "SELECT w, round(d_s, 8) AS d_s, round(d_l, 8) AS d_l FROM dist"))
def _(spark, d):
    q = _lit_profile(Workload(spark, d, "EVT3").query())
    u = walk_points(spark, d).withColumn("u", S.profile_of(F.col("pts")))
    return u.select("w", F.round(S.slope_distance(F.col("u"), q), 8).alias("d_s"), F.round(S.length_distance(F.col("u"), q), 8).alias("d_l"))


@register("match_flags", O.with_(_walk_sql(), "SELECT w, d_s <= 25.0 + 1e-9 AND d_l <= 0.5 + 1e-9 AS hit FROM dist"))
def _(spark, d):
    q = _lit_profile(Workload(spark, d, "EVT3").query())
    return walk_points(spark, d).select("w", S.matches(S.profile_of(F.col("pts")), q, 25.0, 0.5).alias("hit"))


@register("better_path_rank", O.with_(_walk_sql(), "SELECT w, round(d_s / 25.0 + d_l / 5.0, 8) AS distance, CAST(rank() OVER (ORDER BY round(d_s / 25.0 + d_l / 5.0, 8)) AS INT) AS place FROM dist"))
def _(spark, d):
    from pyspark.sql.window import Window

    q = _lit_profile(Workload(spark, d, "EVT3").query())
    u = walk_points(spark, d).select("w", F.round(S.weighted_distance(S.profile_of(F.col("pts")), q, 25.0, 5.0), 8).alias("distance"))
    return u.withColumn("place", F.rank().over(Window.orderBy("distance")))  # twelve rows


#: The code of a move is its place in the fixed order of moves.
_CODES = " ".join(f"WHEN b.x - a.x = {dx} AND b.y - a.y = {dy} THEN '{n}'" for n, (dx, dy) in enumerate(S.MOVES))
_WALK_CHECKS = f"""SELECT w, bool_and(far = 1) AS is_walk, (SELECT count(DISTINCT (x, y)) = count(*) FROM pt WHERE pt.w = s.w) AS is_simple, string_agg(code, '' ORDER BY i) AS code
FROM (SELECT a.w, a.i, greatest(abs(b.x - a.x), abs(b.y - a.y)) AS far, CASE {_CODES} END AS code FROM pt a JOIN pt b ON b.w = a.w AND b.i = a.i + 1) s GROUP BY w"""


@register("walk_checks", O.with_(_walk_sql(), _WALK_CHECKS))
def _(spark, d):
    u = walk_points(spark, d)
    return u.select("w", S.is_walk(F.col("pts")).alias("is_walk"), S.is_simple(F.col("pts")).alias("is_simple"), S.chain_code(F.col("pts")).alias("code"))


def _walk_counts_sql(k: int) -> str:
    parts = O.base("W0")[:3] + ["n0 AS (SELECT x, y, CAST(1 AS BIGINT) AS n FROM m)"]
    parts += [f"n{i} AS (SELECT g.x1 AS x, g.y1 AS y, sum(n) AS n FROM n{i - 1} c JOIN seg g ON g.x0 = c.x AND g.y0 = c.y GROUP BY 1, 2)" for i in range(1, k + 1)]
    return O.with_(parts, " UNION ALL ".join(f"SELECT {i} AS k, CAST(sum(n) AS BIGINT) AS n_walks FROM n{i}" for i in range(k + 1)))


register("walk_counts_w0", _walk_counts_sql(4))(lambda spark, d: baselines.count_walks(maps.worked_example(spark), 4).drop("map_id"))


# The worked example: probabilities -------------------------------------------

W0_STEPS = ((-11.1, 1.0), (-81.7, S.ROOT2))
W0_QUERY = Query("w0", W0_STEPS, 10.0, 0.5, 100.0, 5.0)


def _w0_sql(select: str) -> str:
    t = "exp(-abs(g.slope - ({s})) / 100.0) / 200.0 * exp(-abs(g.len - {l}) / 5.0) / 10.0"
    parts = O.base("W0")[:3] + ["p0 AS (SELECT x, y, CAST(0.04 AS DOUBLE) AS p FROM m)"]
    for i, (s, ln) in enumerate((("-11.1", "1.0"), ("-81.7", "sqrt(2.0)")), 1):
        w = t.format(s=s, l=ln)
        parts += [f"r{i} AS (SELECT g.x1 AS x, g.y1 AS y, max(p * ({w})) AS w FROM p{i - 1} c JOIN seg g ON g.x0 = c.x AND g.y0 = c.y GROUP BY 1, 2)", f"a{i} AS (SELECT 1 / sum(w) AS alpha FROM r{i})", f"p{i} AS (SELECT x, y, w * alpha AS p FROM r{i}, a{i})"]
    return O.with_(parts, select)


def _w0(spark):
    cells = maps.worked_example(spark)
    return scoring.model_trace(cells, terrain.adjacency_on_the_fly(cells), W0_QUERY)


register("w0_posterior", _w0_sql("SELECT x, y, round(p, 9) AS p FROM p2"))(lambda spark, d: _w0(spark)[0][2].select(S.cell_x(F.col("cell")).alias("x"), S.cell_y(F.col("cell")).alias("y"), F.round("p", 9).alias("p")))
register("w0_alphas", _w0_sql("SELECT CAST(1 AS INT) AS i, round(alpha, 4) AS alpha, round(0.04 * alpha / 2000 * exp(-0.1 - 0.1), 8) AS p_min FROM a1 UNION ALL SELECT 2, round(a2.alpha, 4), round(0.04 * a1.alpha * a2.alpha / 4000000 * exp(-0.1 - 0.1), 8) FROM a1, a2"))(
    lambda spark, d: spark.createDataFrame([(i, round(a, 4), round(p, 8)) for i, a, p in _w0(spark)[1]], "i int, alpha double, p_min double")
)


@register("w0_best_paths", _w0_sql("SELECT x, y, round(p, 9) AS p, true AS ends_here FROM p2"))
def _(spark, d):
    out = scoring.best_paths(_w0(spark)[0])
    return out.select("x", "y", F.round("p", 9).alias("p"), F.col("path_key").endswith(F.concat_ws(":", F.col("x").cast("string"), F.col("y").cast("string"))).alias("ends_here"))


_W0_Q = "q AS (SELECT * FROM (VALUES (1, CAST(-11.1 AS DOUBLE), CAST(1 AS DOUBLE)), (2, CAST(-81.7 AS DOUBLE), sqrt(2.0))) AS t(i, s, l))"
register("w0_matches", O.with_(O.base("W0")[:3] + [_W0_Q] + O.search(10.0, 0.5), O.PATHS))(lambda spark, d: plain(search.profile_query(maps.worked_example(spark), W0_QUERY)))


# Searches ---------------------------------------------------------------------


def search_query(name: str, k: int = 7, f: float = 1.0, delta_l: float = 0.5, opts: QueryOptions = TILED):
    return lambda spark, d: plain(search.profile_query((w := Workload(spark, d, name)).cells, w.query(k, f, delta_l), opts))


for _name, _f in (("EVT3", 1.0), ("ORD2", 0.5), ("LIQ", 0.5), ("EMB", 0.5), ("EVT1", 0.5)):
    for _dl in (0.0, 0.5):
        _q = f"profile_query_{_name.lower()}" + ("_dl0" if _dl == 0 else "")
        register(_q, O.answers(_name, 7, delta(_name, "0.01", _f), _dl))(search_query(_name, 7, _f, _dl, QueryOptions() if _q == "profile_query_evt3" else TILED))
_W1 = O.answers("EVT3", 7, delta("EVT3", "0.01", 1.0), 0.5)
_W1_HALF = O.answers("EVT3", 7, delta("EVT3", "0.01", 0.5), 0.5)
for _name, _opts in {
    "forward_assembly": QueryOptions(assembly="forward"),
    "single_phase": QueryOptions(strategy="single_phase"),
    "no_precompute": QueryOptions(precomputed=False),
    "selective": QueryOptions(selective=True, tile=20),
    "remaining_bound": QueryOptions(remaining=True, separate=True),
    "scorer_gaussian": QueryOptions(scorer="gaussian"),
    "scorer_chebyshev": QueryOptions(scorer="chebyshev"),
    "tiled_gaussian": QueryOptions(strategy="tiled", scorer="gaussian", tile=32),
    "auto": QueryOptions(strategy="auto"),
}.items():
    register(f"profile_query_{_name}", _W1_HALF)(search_query("EVT3", 7, 0.5, 0.5, _opts))
for _k in K_SERIES[1:]:
    register(f"profile_query_k{_k}", O.answers("EVT3", _k, delta("EVT3", "0.01", 0.5), 0.5))(search_query("EVT3", _k, 0.5, 0.5))
register("zero_tolerance_query", O.answers("EVT3", 7, 0.0, 0.0))(lambda spark, d: plain(search.profile_query((w := Workload(spark, d, "EVT3")).cells, w.query(7, delta_l=0.0, delta_s=0.0), TILED)))

_RANDOM_Q = "q AS (SELECT * FROM (VALUES " + ", ".join(f"({i}, CAST({s} AS DOUBLE), {'sqrt(2.0)' if b else 'CAST(1 AS DOUBLE)'})" for i, (s, b) in enumerate(zip((1.5, -3.0, 0.5, 2.0, -1.0, -2.5, 4.0), (0, 1, 0, 0, 1, 0, 0)), 1)) + ") AS t(i, s, l))"
register("profile_query_random", O.with_(O.base("EVT3")[:3] + [_RANDOM_Q] + O.search(delta("EVT3", "0.01", 0.75), 0.5), O.PATHS))(
    lambda spark, d: plain(search.profile_query((w := Workload(spark, d, "EVT3")).cells, random_query(delta("EVT3", w.scale, 0.75), 0.5), TILED))
)
register("top_matches_evt3", O.answers("EVT3", 7, delta("EVT3", "0.01", 1.0), 0.5, "SELECT path_key, round(d_s / 28.414 + d_l / 5.0, 6) AS cost FROM answers ORDER BY d_s / 28.414 + d_l / 5.0, path_key LIMIT 10"))(
    lambda spark, d: search.top_matches(search.profile_query((w := Workload(spark, d, "EVT3")).cells, w.query(), TILED), 10).select("path_key", F.round("cost", 6).alias("cost"))
)


@register("multi_query_batch", None)
def _(spark, d):
    w = Workload(spark, d, "EVT3")
    long = w.query(23, 0.5, 0.5)
    out = search.profile_queries(w.cells, [long.prefix(k) for k in K_SERIES])
    return out.groupBy("query_id").agg(F.count(F.lit(1)).alias("n_paths"))


ORACLES["multi_query_batch"] = " UNION ALL ".join(f"(SELECT 'EVT3_k23_k{k}' AS query_id, count(*) AS n_paths FROM ({O.answers('EVT3', k, delta('EVT3', '0.01', 0.5), 0.5)}))" for k in K_SERIES)

# Passes and traces -------------------------------------------------------------

_TAU = 0.2
_B = (10 * delta("EVT3", "0.01", 1.0), 5.0)
_PASS1 = O.base("EVT3") + O.dp(7, _TAU, *_B, "m")
_PASS2 = _PASS1 + ["ends AS (SELECT x, y FROM c7)"] + O.dp(7, _TAU, *_B, "ends", name="r", reverse=True)


def _passes(spark, d, **kw):
    w = Workload(spark, d, "EVT3")
    q, opts = w.query(), QueryOptions(**kw)
    return w.cells, q, opts, search.adjacency(w.cells, opts)


@register("phase1_endpoints", O.with_(_PASS1, "SELECT x, y, round(cost, 9) AS cost FROM c7"))
def _(spark, d):
    cells, q, opts, adj = _passes(spark, d)
    return search.phase1(cells, adj, q, opts)[-1].select(S.cell_x(F.col("cell")).alias("x"), S.cell_y(F.col("cell")).alias("y"), F.round("cost", 9).alias("cost"))


@register("phase2_candidates", O.with_(_PASS2, " UNION ALL ".join(f"SELECT {i} AS i, x, y, round(cost, 9) AS cost FROM r{i}" for i in range(8))))
def _(spark, d):
    cells, q, opts, adj = _passes(spark, d)
    ends = search.cut(search.phase1(cells, adj, q, opts)[-1].select("map_id", "cell"))
    return _union([s.select(F.lit(i).alias("i"), S.cell_x(F.col("cell")).alias("x"), S.cell_y(F.col("cell")).alias("y"), F.round("cost", 9).alias("cost")) for i, s in enumerate(search.phase2(ends, adj, q, opts))])


def _anc_sql(i: int) -> str:
    j = 8 - i
    cost = f"c.cost + abs(g.slope - (-q.s)) / {_B[0]} + abs(g.len - q.l) / {_B[1]}"
    return f"SELECT {i} AS i, count(*) AS n_links, count(DISTINCT (g.x1, g.y1)) AS n_cells FROM r{i - 1} c JOIN seg g ON g.x0 = c.x AND g.y0 = c.y JOIN q ON q.i = {j} WHERE {cost} <= {_TAU} + 1e-9"


@register("phase2_ancestors", O.with_(_PASS2, " UNION ALL ".join(_anc_sql(i) for i in range(1, 8))))
def _(spark, d):
    cells, q, opts, adj = _passes(spark, d)
    ends = search.cut(search.phase1(cells, adj, q, opts)[-1].select("map_id", "cell"))
    return _union([s.agg(F.lit(i).alias("i"), F.sum(F.size("anc").cast("bigint")).alias("n_links"), F.count(F.lit(1)).alias("n_cells")) for i, s in enumerate(search.phase2(ends, adj, q, opts)) if i])


register("candidate_trace", O.with_(_PASS2, " UNION ALL ".join(f"SELECT {p} AS phase, {i} AS i, count(*) AS n FROM {c}{i}" for p, c in ((1, "c"), (2, "r")) for i in range(8))))(
    lambda spark, d: measures.candidate_trace((w := Workload(spark, d, "EVT3")).cells, w.query())
)


def _assembly_sql(order: str) -> str:
    ds, dl, cost = delta("EVT3", "0.01", 1.0), 0.5, []
    parts = list(_PASS2)
    for i in range(1, 8):
        c = f"c.cost + abs(g.slope - (-q.s)) / {_B[0]} + abs(g.len - q.l) / {_B[1]}"
        parts.append(f"link{i} AS (SELECT c.x AS px, c.y AS py, g.x1 AS x, g.y1 AS y, abs(g.slope - (-q.s)) AS es, abs(g.len - q.l) AS el FROM r{i - 1} c JOIN seg g ON g.x0 = c.x AND g.y0 = c.y JOIN q ON q.i = {8 - i} WHERE {c} <= {_TAU} + 1e-9)")
    if order == "reversed":
        parts.append("t0 AS (SELECT x, y, CAST(0 AS DOUBLE) AS d_s, CAST(0 AS DOUBLE) AS d_l FROM r7)")
        steps = [(n, 8 - n, "l.px, l.py", "l.x = t.x AND l.y = t.y") for n in range(1, 8)]
    else:
        parts.append("t0 AS (SELECT x, y, CAST(0 AS DOUBLE) AS d_s, CAST(0 AS DOUBLE) AS d_l FROM r0)")
        steps = [(n, n, "l.x, l.y", "l.px = t.x AND l.py = t.y") for n in range(1, 8)]
    for n, i, to, on in steps:
        parts.append(f"t{n}(x, y, d_s, d_l) AS (SELECT {to}, t.d_s + l.es, t.d_l + l.el FROM t{n - 1} t JOIN link{i} l ON {on} WHERE t.d_s + l.es <= {ds} + 1e-9 AND t.d_l + l.el <= {dl} + 1e-9)")
    return O.with_(parts, " UNION ALL ".join(f"SELECT {n} AS i, count(*) AS n FROM t{n}" for n in range(8)))


for _o in ("forward", "reversed"):
    register(f"assembly_trace_{_o}", _assembly_sql(_o))(lambda spark, d, o=_o: measures.assembly_trace((w := Workload(spark, d, "EVT3")).cells, w.query(), o))

register("end_false_positives", O.with_(_PASS1 + O.search(delta("EVT3", "0.01", 1.0), 0.5), "SELECT count(*) AS n_ends, (SELECT count(DISTINCT (x, y)) FROM answers) AS n_true, round(1 - (SELECT count(DISTINCT (x, y)) FROM answers) / count(*), 9) AS fp_rate FROM c7"))(
    lambda spark, d: _false_positives(spark, d)
)


def _false_positives(spark, d):
    cells, q, opts, adj = _passes(spark, d)
    ends = search.phase1(cells, adj, q, opts)[-1].select(S.cell_x(F.col("cell")).alias("x"), S.cell_y(F.col("cell")).alias("y"))
    return measures.false_positive_rate(ends, search.profile_query(cells, q, TILED)).withColumn("fp_rate", F.round("fp_rate", 9))


# Baselines ---------------------------------------------------------------------


def _index_sql(name: str, k: int, ds: float, dl: float, full: bool, select: str = O.PATHS) -> str:
    width = f"{ds}" if full else f"({ds} / {k})"
    chain = " ".join(f"JOIN seg g{i} ON g{i}.x0 = g{i - 1}.x1 AND g{i}.y0 = g{i - 1}.y1 AND g{i}.slope BETWEEN q{i}.s - {width} - 1e-9 AND q{i}.s + {width} + 1e-9" for i in range(2, k + 1))
    qs = ", ".join(f"(SELECT s, l FROM q WHERE i = {i}) q{i}" for i in range(1, k + 1))
    d_s = " + ".join(f"abs(g{i}.slope - q{i}.s)" for i in range(1, k + 1))
    d_l = " + ".join(f"abs(g{i}.len - q{i}.l)" for i in range(1, k + 1))
    key = "g1.x0 || ':' || g1.y0 || " + " || ".join(f"'>' || g{i}.x1 || ':' || g{i}.y1" for i in range(1, k + 1))
    body = f"SELECT {key} AS path_key, {d_s} AS d_s, {d_l} AS d_l FROM {qs} JOIN seg g1 ON g1.slope BETWEEN q1.s - {width} - 1e-9 AND q1.s + {width} + 1e-9 {chain}"
    return O.with_(O.base(name, k) + [f"found AS MATERIALIZED (SELECT * FROM ({body}) WHERE d_s <= {ds} + 1e-9 AND d_l <= {dl} + 1e-9)"] + O.search(ds, dl), select)


def _indexed(spark, d, name, f, how, k=7):
    w = Workload(spark, d, name)
    q = w.query(k, f, 0.5)
    path = f"{checkpoint_folder(spark).rstrip('/')}/segments-{uuid.uuid4().hex}"
    return w, q, baselines.segment_index_query(baselines.build_segment_index(w.cells, path), w.cells, q, how)


register("segment_index_paths", _index_sql("EVT3", 7, delta("EVT3", "0.01", 1.0), 0.5, False, O.PATHS.replace("answers", "found")))(lambda spark, d: plain(_indexed(spark, d, "EVT3", 1.0, "share")[2]))
register("segment_index_full", O.answers("ORD2", 3, delta("ORD2", "0.01", 0.2), 0.5))(lambda spark, d: plain(_indexed(spark, d, "ORD2", 0.2, "full", 3)[2]))


def _missed(spark, d):
    w, q, found = _indexed(spark, d, "EVT3", 0.5, "share")
    return plain(search.profile_query(w.cells, q, TILED)).join(found.select("path_key"), "path_key", "left_anti")


def _recall(spark, d):
    w, q, found = _indexed(spark, d, "EVT3", 1.0, "share")
    return measures.recall(found, search.profile_query(w.cells, q, TILED)).withColumn("recall", F.round("recall", 9))


register("segment_index_missed", _index_sql("EVT3", 7, delta("EVT3", "0.01", 0.5), 0.5, False, O.PATHS + " WHERE NOT EXISTS (SELECT 1 FROM found f WHERE f.path_key = answers.path_key)"))(_missed)
register("baseline_recall", _index_sql("EVT3", 7, delta("EVT3", "0.01", 1.0), 0.5, False, "SELECT (SELECT count(*) FROM found) AS n_found, (SELECT count(*) FROM answers) AS n_true, round((SELECT count(*) FROM found) / (SELECT count(*) FROM answers), 9) AS recall"))(_recall)

_CROP = "x BETWEEN 51 AND 60 AND y BETWEEN 45 AND 54"


def _small(spark, d):
    w = Workload(spark, d, "EVT3")
    x, y = STARTS["EVT3"][w.scale]
    return maps.crop(w.cells, x, y, 10, 10, local=False), w.query(3, 0.5, 0.5)


register("path_index_query", O.with_(O.base("EVT3", 3) [:1] + [f"m2 AS (SELECT * FROM m WHERE {_CROP})"] + O.base("EVT3", 3)[1:2] + [f"seg AS ({O.SEG.replace('FROM m a', 'FROM m2 a').replace('JOIN m b', 'JOIN m2 b')})"] + O.base("EVT3", 3)[3:] + O.search(delta("EVT3", "0.01", 0.5), 0.5, m="m2"), O.PATHS))(
    lambda spark, d: plain(baselines.path_index_query(baselines.build_path_index((c := _small(spark, d))[0], 3), c[0], c[1]))
)
register("enumerate_pruned", O.answers("ORD2", 4, delta("ORD2", "0.01", 0.2), 0.5))(lambda spark, d: plain(baselines.enumerate_pruned((w := Workload(spark, d, "ORD2")).cells, w.query(4, 0.2, 0.5))))


def _template_sql() -> str:
    shape = ", ".join(f"({i}, {x}, {y})" for i, (x, y) in enumerate(walk_cells((0, 0), 7)))
    parts = O.base("EVT3") + [f"shape AS (SELECT * FROM (VALUES {shape}) AS t(i, dx, dy))", "pt AS MATERIALIZED (SELECT m.x - dx AS x, m.y - dy AS y, i, z FROM m, shape)"]
    total = "SELECT a.x, a.y, sum(abs((a.z - b.z) / q.l - q.s)) AS d_s, count(*) AS n FROM pt a JOIN pt b ON b.x = a.x AND b.y = a.y AND b.i = a.i + 1 JOIN q ON q.i = b.i GROUP BY 1, 2"
    return O.with_(parts, f"SELECT x, y, round(d_s, 6) AS d_s FROM ({total}) WHERE n = 7 AND d_s <= {delta('EVT3', '0.01', 2.0)} + 1e-9")


register("template_scan", _template_sql())(
    lambda spark, d: baselines.template_scan((w := Workload(spark, d, "EVT3")).cells, [(b[0] - a[0], b[1] - a[1]) for a, b in zip(w.walk(7), w.walk(7)[1:])], w.query(7, 2.0, 0.5)).select("x", "y", F.round("d_s", 6).alias("d_s"))
)

# Sweeps ------------------------------------------------------------------------


def tolerance_sweep(spark, d, name: str = "ORD2") -> DataFrame:
    """Answers for each slope tolerance (share of the roughness) and length tolerance; one tiled scan."""
    w = Workload(spark, d, name)
    one = w.query()
    grid = [(f, dl) for f in FRACTIONS for dl in (0.0, 0.5)]
    batch = [Query(f"{f}|{dl}", one.steps, delta(name, w.scale, f), dl) for f, dl in grid]
    got = tiled.count_queries(w.cells, batch, TILED)
    wanted = spark.createDataFrame([(f"{f}|{dl}", f, dl) for f, dl in grid], "query_id string, f double, delta_l double")
    return wanted.join(got, "query_id", "left").select("f", "delta_l", F.coalesce("n_paths", F.lit(0)).alias("n_paths"))


def _sweep_sql(name: str) -> str:
    parts, rows = O.base(name), []
    for i, f in enumerate(FRACTIONS):
        for j, dl in enumerate((0.0, 0.5)):
            parts += O.search(delta(name, "0.01", f), dl, out=f"a{i}{j}")
            rows.append(f"SELECT CAST({f} AS DOUBLE) AS f, CAST({dl} AS DOUBLE) AS delta_l, count(*) AS n_paths FROM a{i}{j}")
    return O.with_(parts, " UNION ALL ".join(rows))


for _name in ("EVT3", "ORD2", "LIQ", "EMB", "EVT1"):
    register(f"tolerance_sweep_{_name.lower()}", _sweep_sql(_name))(lambda spark, d, n=_name: tolerance_sweep(spark, d, n))
register("tolerance_fit", f"SELECT round(regr_slope(ln(n_paths), f), 6) AS slope, round(regr_r2(ln(n_paths), f), 6) AS r2, round(corr(f, ln(n_paths)), 6) AS corr FROM ({_sweep_sql('ORD2')}) WHERE delta_l = 0.5 AND n_paths > 0")(
    lambda spark, d: measures.exponential_fit(tolerance_sweep(spark, d).where("delta_l = 0.5"), "f", "n_paths").select(*[F.round(c, 6).alias(c) for c in ("slope", "r2", "corr")])
)
_HEIGHTS = (6, 12, 25, 50, 100)


def _size_sweep(spark, d):
    w = Workload(spark, d, "EVT3")
    q = w.query()
    tallest = w.cells.agg(F.max("x")).first()[0]
    heights = [max(1, tallest * h // 100) for h in _HEIGHTS]
    sizes = zip(heights, maps.nested_maps(w.cells, heights))
    return _union([search.profile_query(part, q, TILED).agg(F.lit(h).alias("height"), F.count(F.lit(1)).alias("n_paths")) for h, part in sizes])


def _size_sql() -> str:
    rows = " UNION ALL ".join(f"SELECT {h} AS height, count(*) AS n_paths FROM answers WHERE list_max(list_transform(cells, lambda c: c.x)) <= {h}" for h in _HEIGHTS)
    return O.answers("EVT3", 7, delta("EVT3", "0.01", 1.0), 0.5, rows)


register("size_sweep", _size_sql())(_size_sweep)
register("size_fit", f"SELECT round(regr_slope(n_paths, height), 6) AS slope, round(regr_r2(n_paths, height), 6) AS r2, round(corr(height, n_paths), 6) AS corr FROM ({_size_sql()})")(
    lambda spark, d: measures.linear_fit(_size_sweep(spark, d), "height", "n_paths").select(*[F.round(c, 6).alias(c) for c in ("slope", "r2", "corr")])
)

# Registration ------------------------------------------------------------------


def _register(spark, d, n, f=0.5, half=False):
    w = Workload(spark, d, "EVT3")
    x, y = CORNERS[w.scale]
    source = maps.half_cell_map(w.cells) if half else w.cells
    return registration.register_map(w.cells, maps.crop(source, x, y, 20, 20), 20, 20, n, delta("EVT3", w.scale, f), 0.5).drop("query_id")


def _register_sql(n: int, f: float, half: bool = False) -> str:
    walk = [(a + 33, b + 33) for a, b in registration.serpentine(20, 20, n)]
    parts = O.base("EVT3")[:3]
    if half:
        parts.append("h AS (SELECT a.x, a.y, (a.z + b.z + c.z + e.z) / 4 AS z FROM m a JOIN m b ON b.x = a.x + 1 AND b.y = a.y JOIN m c ON c.x = a.x AND c.y = a.y + 1 JOIN m e ON e.x = a.x + 1 AND e.y = a.y + 1)")
    parts.append(f"q AS ({O.profile(walk, 'h' if half else 'm')})")
    parts += O.search(delta("EVT3", "0.01", f), 0.5)
    return O.with_(parts, "SELECT CAST(cells[1].x AS INT) AS x_lo, CAST(cells[1].y AS INT) AS y_lo, CAST(cells[1].x + 19 AS INT) AS x_hi, CAST(cells[1].y + 19 AS INT) AS y_hi, count(*) AS support FROM answers GROUP BY ALL")


def _register_growing(spark, d):
    """The sub-map's path grown from 20 points on until one placement is left; the length reached is a column."""
    w = Workload(spark, d, "EVT3")
    x, y = CORNERS[w.scale]
    out = registration.register_until_unique(w.cells, maps.crop(w.cells, x, y, 20, 20), 20, 20, delta("EVT3", w.scale, 2.0), 0.5)
    return out.withColumn("n_points", F.regexp_extract("query_id", r"\d+", 0).cast("int")).drop("query_id")


def _register_growing_sql() -> str:
    parts, rows, lengths = O.base("EVT3")[:3], [], (20, 40, 60, 80)
    for n in lengths:
        walk = [(a + 33, b + 33) for a, b in registration.serpentine(20, 20, n)]
        parts += [f"q{n} AS ({O.profile(walk)})"] + O.search(delta("EVT3", "0.01", 2.0), 0.5, q=f"q{n}", out=f"a{n}")
        rows.append(f"SELECT {n} AS n_points, cells[1].x AS x, cells[1].y AS y, count(*) AS support FROM a{n} GROUP BY ALL")
    parts += [f"placed AS ({' UNION ALL '.join(rows)})", "few AS (SELECT n_points FROM placed GROUP BY n_points HAVING count(*) <= 1)"]
    return O.with_(parts, f"SELECT CAST(x AS INT) AS x_lo, CAST(y AS INT) AS y_lo, CAST(x + 19 AS INT) AS x_hi, CAST(y + 19 AS INT) AS y_hi, support, CAST(n_points AS INT) AS n_points FROM placed WHERE n_points = coalesce((SELECT min(n_points) FROM few), {lengths[-1]})")


register("register_growing", _register_growing_sql())(_register_growing)
for _n, _f in ((20, 2.0), (40, 0.5)):
    register(f"register_{_n}", _register_sql(_n, _f))(lambda spark, d, n=_n, f=_f: _register(spark, d, n, f))
register("register_half_cell_40", _register_sql(40, 3.0, True))(lambda spark, d: _register(spark, d, 40, 3.0, True))
register("register_half_cell", _register_sql(20, 2.5, True))(lambda spark, d: _register(spark, d, 20, 2.5, True))


def random_corners(height: int, width: int, n: int = 10, size: int = 20) -> list[tuple[int, int]]:
    """Lowest corners from a fixed integer recurrence."""
    state, out = 7, []
    for _ in range(n):
        state = (state * 1103515245 + 12345) % (1 << 31)
        x = 1 + (state >> 8) % (height - size)
        state = (state * 1103515245 + 12345) % (1 << 31)
        out.append((x, 1 + (state >> 8) % (width - size)))
    return out


def _register_random(spark, d):
    """Random sub-maps of 20 x 20, 40 points: how many placements each has and whether the true one is among them."""
    w = Workload(spark, d, "EVT3")
    size = w.cells.agg(F.max("x").alias("h"), F.max("y").alias("w")).first()
    walk = registration.serpentine(20, 20, 40)
    corners = random_corners(size.h, max(size.w, 21) if size.w > 20 else 21)
    batch = []
    for i, (x, y) in enumerate(corners):
        q = registration.walk_query(maps.crop(w.cells, x, y, 20, 20), walk, str(i), delta("EVT3", w.scale, 0.5), 0.5)
        batch.append(q)
    found = registration.placements(search.profile_queries(w.cells, batch), walk, 20, 20)
    truth = spark.createDataFrame([(str(i), x, y) for i, (x, y) in enumerate(corners)], "query_id string, tx int, ty int")
    hit = F.max(((F.col("x_lo") == F.col("tx")) & (F.col("y_lo") == F.col("ty"))).cast("int")) == 1
    return truth.join(found, "query_id", "left").groupBy("query_id", "tx", "ty").agg(F.count("support").alias("n_placements"), F.coalesce(hit, F.lit(False)).alias("hit"))


def _register_random_sql() -> str:
    parts, rows = O.base("EVT3")[:3], []
    for i, (x, y) in enumerate(random_corners(100, 100)):
        walk = [(a + x - 1, b + y - 1) for a, b in registration.serpentine(20, 20, 40)]
        parts += [f"q{i} AS ({O.profile(walk)})"] + O.search(delta("EVT3", "0.01", 0.5), 0.5, q=f"q{i}", out=f"a{i}")
        rows.append(f"SELECT '{i}' AS query_id, CAST({x} AS INT) AS tx, CAST({y} AS INT) AS ty, count(DISTINCT cells[1]) AS n_placements, coalesce(bool_or(cells[1].x = {x} AND cells[1].y = {y}), false) AS hit FROM a{i}")
    return O.with_(parts, " UNION ALL ".join(rows))


register("register_random", _register_random_sql())(_register_random)

# Answers on the map ------------------------------------------------------------

register("match_heatmap", O.answers("EVT3", 7, delta("EVT3", "0.01", 1.0), 0.5, "SELECT (c.x - 1) // 10 AS tx, (c.y - 1) // 10 AS ty, count(DISTINCT path_key) AS n_paths FROM (SELECT path_key, unnest(cells) AS c FROM answers) GROUP BY 1, 2"))(
    lambda spark, d: measures.match_heatmap(search.profile_query((w := Workload(spark, d, "EVT3")).cells, w.query(), TILED), 10)
)
register("match_cells", O.answers("EVT3", 7, delta("EVT3", "0.01", 1.0), 0.5, "SELECT DISTINCT CAST(c.x AS INT) AS x, CAST(c.y AS INT) AS y FROM (SELECT unnest(cells) AS c FROM answers)"))(
    lambda spark, d: search.profile_query((w := Workload(spark, d, "EVT3")).cells, w.query(), TILED).select(F.explode("pts").alias("p")).select("p.x", "p.y").distinct()
)

relational.add(register)
experiments.add(register, _RANDOM_Q)

# Tracks --------------------------------------------------------------------------

_TRACK = "SELECT user_id, row_number() OVER (PARTITION BY user_id ORDER BY ts, event_id) AS t, ts, event_id, CAST(round(value * 100) AS BIGINT) / 100.0 AS z FROM events"
TRACK_QUERY = Query("track", ((20.0, 1.0), (-15.0, 1.0), (5.0, 1.0)), 30.0, 0.0)
register("tracks", f"SELECT user_id, CAST(t AS INT) AS t, ts, event_id, z FROM ({_TRACK})")(lambda spark, d: maps.tracks(spark, d))
_TRACK_HITS = f"""SELECT user_id, t, round(d_s, 6) AS d_s FROM (
  SELECT user_id, CAST(t AS BIGINT) AS t, abs(lag(z, 3) OVER w - lag(z, 2) OVER w - 20) + abs(lag(z, 2) OVER w - lag(z, 1) OVER w + 15) + abs(lag(z, 1) OVER w - z - 5) AS d_s FROM ({_TRACK}) WINDOW w AS (PARTITION BY user_id ORDER BY t))
WHERE d_s <= 30 + 1e-9"""
register("track_matches", _TRACK_HITS)(lambda spark, d: profiles.track_matches(maps.tracks(spark, d), TRACK_QUERY).select("user_id", F.col("t").cast("bigint").alias("t"), F.round("d_s", 6).alias("d_s")))


@register("track_matches_stream", _TRACK_HITS)
def _(spark, d):
    name = "track_hits"
    run = profiles.online_matches(profiles.replay(spark, d), TRACK_QUERY).writeStream.format("memory").queryName(name).outputMode("append").trigger(availableNow=True).start()
    run.awaitTermination()
    return spark.table(name).select("user_id", "t", F.round("d_s", 6).alias("d_s"))


for _how, _sql in {
    "tumbling": "SELECT user_id, date_trunc('hour', ts) AS \"start\", date_trunc('hour', ts) + INTERVAL 1 HOUR AS \"end\", count(*) AS n, CAST(sum(CAST(round(z * 100) AS BIGINT)) AS BIGINT) AS cents FROM ({t}) GROUP BY 1, 2",
    "sliding": "SELECT user_id, s AS \"start\", s + INTERVAL 1 HOUR AS \"end\", count(*) AS n, CAST(sum(CAST(round(z * 100) AS BIGINT)) AS BIGINT) AS cents FROM (SELECT *, time_bucket(INTERVAL 15 MINUTE, ts) - k * INTERVAL 15 MINUTE AS s FROM ({t}), (SELECT unnest([0, 1, 2, 3]) AS k)) GROUP BY 1, 2",
    "session": "SELECT user_id, min(ts) AS \"start\", max(ts) + INTERVAL 30 MINUTE AS \"end\", count(*) AS n, CAST(sum(CAST(round(z * 100) AS BIGINT)) AS BIGINT) AS cents FROM (SELECT *, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS g FROM (SELECT *, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) < INTERVAL 30 MINUTE THEN 0 ELSE 1 END AS fresh FROM ({t}))) GROUP BY user_id, g",
}.items():
    register(f"track_windows_{_how}", _sql.format(t=_TRACK))(lambda spark, d, how=_how: profiles.window_heights(maps.tracks(spark, d), how))
register("rerun_tiles", O.with_(O.base("EVT3")[:1] + ["ch AS (SELECT x, y FROM m WHERE z > (SELECT avg(z) FROM m) + 15)"], "SELECT DISTINCT CAST(tx AS BIGINT) AS tx, CAST(ty AS BIGINT) AS ty FROM (SELECT y, unnest(generate_series(CAST(floor((x - 8) / 20.0) AS BIGINT), CAST(floor((x + 6) / 20.0) AS BIGINT))) AS tx FROM ch) a, LATERAL (SELECT unnest(generate_series(CAST(floor((a.y - 8) / 20.0) AS BIGINT), CAST(floor((a.y + 6) / 20.0) AS BIGINT))) AS ty) b"))(
    lambda spark, d: profiles.rerun_tiles((c := Workload(spark, d, "EVT3").cells).where(F.col("z") > c.agg(F.avg("z")).first()[0] + 15), 20, 7).drop("map_id")
)
