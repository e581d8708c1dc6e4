"""Relational operators around the methods: one SQL text each, run by Spark over DataFrame views and by DuckDB over CTEs.

Views: evt3, liq (x, y, z); seg (x0, y0, x1, y1, slope, len) of evt3; q (i, s, l) the sampled
profile; p (path_key, x0, y0, xe, ye, d_s, d_l) the answers; pc (path_key, i, x, y, z) their cells;
sweep (f, delta_l, n_paths) the tolerance sweep; and the given tables.
"""

from __future__ import annotations

from functools import partial

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from terratrace.model import QueryOptions
from terratrace.operators import search, terrain
from terratrace.operators.lineage import cut
from terratrace.plans import oracles as O
from terratrace.workloads import FRACTIONS, Workload, delta

_VIEWS: dict[tuple, DataFrame] = {}
TABLES = ("events", "customer", "nation", "region", "orders", "embeddings", "conversations")

STEP = "abs(seg.slope - q.s)"
TEXTS = {
    "x01_projection": "SELECT x0, y0, x1, y1, round(slope, 9) AS slope, round(slope * len, 9) AS fall, len > 1.2 AS is_diagonal FROM seg",
    "x02_filter": "SELECT x0, y0, x1, y1 FROM seg WHERE slope BETWEEN 3.9412 - 0.05 AND 3.9412 + 0.05 AND x0 <= 60 AND NOT (y0 > 90)",
    "x03_predicates": "SELECT path_key FROM p WHERE path_key LIKE '51:4%' AND x0 IN (50, 51, 52) AND ye NOT IN (1, 2) AND d_s IS NOT NULL",
    "x04_merge_join": "SELECT /*+ MERGE(q) */ a.x1, a.y1, count(*) AS n FROM seg a JOIN seg q ON q.x0 = a.x1 AND q.y0 = a.y1 WHERE abs(a.slope - q.slope) <= 0.3 GROUP BY a.x1, a.y1",
    "x05_hash_join": "SELECT /*+ SHUFFLE_HASH(p) */ p.path_key, count(*) AS n FROM pc JOIN p ON pc.path_key = p.path_key GROUP BY p.path_key",
    "x06_broadcast_join": "SELECT /*+ BROADCAST(q) */ q.i, count(*) AS n, round(min(abs(seg.slope - q.s)), 9) AS nearest FROM seg JOIN q ON seg.len = q.l GROUP BY q.i",
    "x07_theta_join": "SELECT q.i, count(*) AS n FROM seg JOIN q ON seg.slope BETWEEN q.s - 0.1 AND q.s + 0.1 GROUP BY q.i",
    "x08_bucket_range_join": "SELECT i, count(*) AS n FROM (SELECT slope, CAST(floor(slope / 0.5) AS INT) AS b FROM seg) g JOIN (SELECT i, s, CAST(floor(s / 0.5) AS INT) + d AS b FROM q, (SELECT -1 AS d UNION ALL SELECT 0 UNION ALL SELECT 1) o) w ON g.b = w.b WHERE g.slope BETWEEN s - 0.1 AND s + 0.1 GROUP BY i",
    "x09_outer_join": "SELECT a.x AS ax, a.y AS ay, b.x AS bx, b.y AS by_ FROM (SELECT * FROM liq WHERE x <= 40) a FULL OUTER JOIN (SELECT * FROM liq WHERE x > 20 AND x <= 60) b ON a.x = b.x AND a.y = b.y",
    "x10_semi_join": "SELECT x, y FROM evt3 e WHERE EXISTS (SELECT 1 FROM pc WHERE floor((pc.x - 1) / 10.0) = floor((e.x - 1) / 10.0) AND floor((pc.y - 1) / 10.0) = floor((e.y - 1) / 10.0))",
    "x11_anti_join": "SELECT x, y FROM evt3 e WHERE NOT EXISTS (SELECT 1 FROM pc WHERE pc.x = e.x AND pc.y = e.y)",
    "x12_self_join": "SELECT a.x, count(*) AS n FROM evt3 a JOIN evt3 b ON b.x = a.x AND b.y = a.y + 1 WHERE b.z > a.z GROUP BY a.x",
    "x13_cross_join": "SELECT q.i, t.f, round(q.s * t.f, 9) AS scaled FROM q CROSS JOIN (SELECT DISTINCT f FROM sweep) t",
    "x16_lateral_join": "SELECT e.xe, e.ye, t.path_key FROM (SELECT DISTINCT xe, ye FROM p) e, LATERAL (SELECT path_key FROM p WHERE p.xe = e.xe AND p.ye = e.ye ORDER BY d_s, path_key LIMIT 3) t",
    "x17_subquery": "SELECT x, y FROM evt3 e WHERE z > (SELECT avg(z) FROM evt3 f WHERE f.x = e.x) + 20",
    "x18_recursive_cte": "WITH RECURSIVE walk(n, x, y, d) AS (SELECT 0, x, y, CAST(0 AS DOUBLE) FROM evt3 WHERE x BETWEEN 48 AND 54 AND y BETWEEN 42 AND 48 UNION ALL SELECT n + 1, x1, y1, d + abs(slope - q.s) FROM walk JOIN seg ON x0 = x AND y0 = y JOIN q ON q.i = n + 1 WHERE n < 3 AND d + abs(slope - q.s) <= 2.8) SELECT walk.n, walk.x, walk.y, round(d, 6) AS d FROM walk WHERE n = 3",
    "x19_hash_aggregate": "SELECT x1, y1, round(min(abs(slope - 3.9412)), 9) AS least FROM seg GROUP BY x1, y1",
    "x20_ordered_collection": "SELECT path_key, array_join(transform(array_sort(collect_list(struct(i, x, y))), c -> concat(c.x, ':', c.y)), '>') AS walk FROM pc GROUP BY path_key",
    "x21_distinct_aggregate": "SELECT count(DISTINCT x) AS nx, count(DISTINCT y) AS ny, count(*) AS n FROM pc",
    "x22_conditional_aggregate": "SELECT x0, count(*) FILTER (WHERE len > 1.2) AS diagonal, count(*) FILTER (WHERE slope > 0) AS falling FROM seg GROUP BY x0",
    "x23_argmin": "SELECT x1, y1, min_by(x0 * 1000 + y0, abs(slope - 3.9412)) AS best FROM seg GROUP BY x1, y1",
    "x24_grouping_sets": "SELECT CAST(floor((x0 - 1) / 20.0) AS INT) AS tx, CAST(floor((y0 - 1) / 20.0) AS INT) AS ty, count(*) AS n FROM p GROUP BY GROUPING SETS ((CAST(floor((x0 - 1) / 20.0) AS INT), CAST(floor((y0 - 1) / 20.0) AS INT)), (CAST(floor((x0 - 1) / 20.0) AS INT)), ())",
    "x25_rollup": "SELECT delta_l, f, CAST(sum(n_paths) AS BIGINT) AS n FROM sweep GROUP BY ROLLUP (delta_l, f)",
    "x26_cube": "SELECT delta_l, f, CAST(sum(n_paths) AS BIGINT) AS n FROM sweep GROUP BY CUBE (delta_l, f)",
    "x27_pivot": "SELECT * FROM (SELECT f, CAST(delta_l * 10 AS INT) AS l, n_paths FROM sweep) PIVOT (sum(n_paths) FOR l IN (0 AS exact_len, 5 AS loose_len))",
    "x28_ranking_windows": "SELECT path_key, CAST(row_number() OVER w AS INT) AS rn, CAST(rank() OVER w AS INT) AS rk, CAST(dense_rank() OVER w AS INT) AS dr, CAST(ntile(4) OVER w AS INT) AS nt, round(percent_rank() OVER w, 9) AS pr, round(cume_dist() OVER w, 9) AS cd FROM p WINDOW w AS (PARTITION BY xe ORDER BY round(d_s, 9), path_key)",
    "x29_offset_windows": "SELECT path_key, i, round(z - lead(z) OVER w, 9) AS fall, round(lag(z) OVER w, 9) AS before, round(first_value(z) OVER w, 9) AS first_z FROM pc WINDOW w AS (PARTITION BY path_key ORDER BY i)",
    "x30_rows_frame": "SELECT x, y, round(avg(z) OVER (PARTITION BY x ORDER BY y ROWS BETWEEN 2 PRECEDING AND 2 FOLLOWING), 9) AS mean5 FROM evt3",
    "x31_range_frame": "SELECT event_id, count(*) OVER w AS n FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts RANGE BETWEEN INTERVAL 1 HOUR PRECEDING AND INTERVAL 1 HOUR FOLLOWING)",
    "x32_sort": "SELECT x0, y0, x1, y1, round(slope, 9) AS slope FROM seg ORDER BY slope, x0, y0, x1, y1",
    "x33_topk": "SELECT path_key, round(d_s, 9) AS d_s FROM p ORDER BY round(d_s, 9), path_key LIMIT 10",
    "x34_topk_per_group": "SELECT ye, path_key FROM (SELECT ye, path_key, row_number() OVER (PARTITION BY ye ORDER BY round(d_s, 9), path_key) AS r FROM p) t WHERE r <= 3",
    "x35_union": "SELECT x0 AS x, y0 AS y FROM p UNION ALL SELECT xe, ye FROM p",
    "x36_intersect": "SELECT x0 AS x, y0 AS y FROM p INTERSECT SELECT xe, ye FROM p",
    "x37_except": "SELECT x0 AS x, y0 AS y FROM p EXCEPT ALL SELECT xe, ye FROM p WHERE d_s <= 2",
    "x38_distinct": "SELECT DISTINCT x, y FROM pc",
    "x40_step_errors": "SELECT path_key, round(sum(abs(fall / ln - s)), 6) AS d_s FROM (SELECT a.path_key, q.s, q.l, (a.z - b.z) AS fall, CASE WHEN a.x <> b.x AND a.y <> b.y THEN sqrt(2.0) ELSE 1.0 END AS ln FROM pc a JOIN pc b ON a.path_key = b.path_key AND b.i = a.i + 1 JOIN q ON q.i = b.i) t GROUP BY path_key",
    "x42_statistics": "SELECT round(corr(z, CAST(x AS DOUBLE)), 6) AS r, round(regr_slope(z, CAST(x AS DOUBLE)), 6) AS slope, round(regr_r2(z, CAST(x AS DOUBLE)), 6) AS r2, round(stddev_samp(z), 6) AS sd, round(covar_pop(z, CAST(y AS DOUBLE)), 4) AS cv FROM evt3",
    "x43_histogram": "SELECT CAST(floor(slope / 2.0) AS INT) AS bucket, count(*) AS n FROM seg GROUP BY CAST(floor(slope / 2.0) AS INT)",
    "x44_sampling": "SELECT x, y FROM evt3 WHERE (x * 7919 + y * 104729) % 97 = 5",
    "x45_dimension_rollup": "SELECT r_name, n_name, count(*) AS n, CAST(sum(CAST(round(c_acctbal * 100) AS BIGINT)) AS BIGINT) AS cents FROM customer JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey GROUP BY ROLLUP (r_name, n_name)",
}
#: Where DuckDB writes the same thing otherwise.
DUCK_TEXTS = {
    "x20_ordered_collection": "SELECT path_key, string_agg(x || ':' || y, '>' ORDER BY i) AS walk FROM pc GROUP BY path_key",
    "x27_pivot": "SELECT f, CAST(sum(n_paths) FILTER (WHERE delta_l = 0) AS BIGINT) AS exact_len, CAST(sum(n_paths) FILTER (WHERE delta_l = 0.5) AS BIGINT) AS loose_len FROM sweep GROUP BY f",
}
DUCK = {
    "x14_asof_join": """WITH ticks AS (SELECT DISTINCT user_id, date_trunc('hour', ts) + INTERVAL 1 HOUR AS tick FROM events)
SELECT t.user_id, t.tick, max_by(e.event_id, (e.ts, e.event_id)) AS event_id FROM ticks t JOIN events e ON e.user_id = t.user_id AND e.ts <= t.tick GROUP BY 1, 2""",
    "x15_interval_join": "SELECT a.event_id AS a, count(*) AS n FROM events a JOIN events b ON a.user_id = b.user_id AND b.ts BETWEEN a.ts - INTERVAL 30 MINUTE AND a.ts + INTERVAL 30 MINUTE WHERE a.event_id % 1 = 0 GROUP BY 1",
    "x39_explode": "SELECT vec_id, j - 1 AS pos, CAST(embedding[j] AS DOUBLE) AS v FROM (SELECT vec_id, embedding, unnest(generate_series(1, len(embedding))) AS j FROM embeddings)",
}


def views(spark: SparkSession, sf_dir: str) -> None:
    """Registers the views for a folder; derived tables are written once for each session."""
    key = (spark.sparkContext.applicationId, sf_dir)
    if key not in _VIEWS:
        w = Workload(spark, sf_dir, "EVT3")
        q = w.query()
        paths = cut(search.profile_query(w.cells, q, QueryOptions(strategy="tiled")))
        from terratrace.catalog import tolerance_sweep

        made = {
            "evt3": w.cells.drop("map_id"),
            "liq": Workload(spark, sf_dir, "LIQ").cells.drop("map_id"),
            "seg": cut(terrain.segments(w.cells).drop("map_id")),
            "q": spark.createDataFrame([(i, s, ln) for i, (s, ln) in enumerate(q.steps, 1)], "i int, s double, l double"),
            "p": paths.select("path_key", F.col("pts")[0]["x"].alias("x0"), F.col("pts")[0]["y"].alias("y0"), F.element_at("pts", -1)["x"].alias("xe"), F.element_at("pts", -1)["y"].alias("ye"), "d_s", "d_l"),
            "pc": paths.select("path_key", F.posexplode("pts").alias("i", "c")).select("path_key", "i", "c.x", "c.y", "c.z"),
            "sweep": cut(tolerance_sweep(spark, sf_dir, "EVT3")),
        }
        _VIEWS[key] = made
    for name, df in _VIEWS[key].items():
        df.createOrReplaceTempView(name)
    for name in TABLES:
        spark.read.parquet(f"{sf_dir}/{name}.parquet").createOrReplaceTempView(name)


def run_text(spark: SparkSession, sf_dir: str, text: str) -> DataFrame:
    views(spark, sf_dir)
    return spark.sql(text)


def _prelude() -> list[str]:
    parts = O.base("EVT3") + [f"liq AS ({O.MAPS['LIQ']})"] + O.search(delta("EVT3", "0.01", 1.0), 0.5)
    parts = ["evt3 AS (SELECT * FROM m)" if x is None else x for x in parts]
    parts.insert(1, "evt3 AS (SELECT * FROM m)")
    parts += [
        "p AS (SELECT path_key, CAST(cells[1].x AS INT) AS x0, CAST(cells[1].y AS INT) AS y0, CAST(cells[-1].x AS INT) AS xe, CAST(cells[-1].y AS INT) AS ye, d_s, d_l FROM answers)",
        "pc AS (SELECT path_key, CAST(j - 1 AS INT) AS i, CAST(cells[j].x AS INT) AS x, CAST(cells[j].y AS INT) AS y, z FROM (SELECT path_key, cells, unnest(generate_series(1, len(cells))) AS j FROM answers) c JOIN m ON m.x = cells[j].x AND m.y = cells[j].y)",
    ]
    return parts


def _sweep_parts() -> list[str]:
    parts, rows = [], []
    for i, f in enumerate(FRACTIONS):
        for j, dl in enumerate((0.0, 0.5)):
            parts += O.search(delta("EVT3", "0.01", f), dl, out=f"a{i}{j}")
            rows.append(f"SELECT CAST({f} AS DOUBLE) AS f, CAST({dl} AS DOUBLE) AS delta_l, count(*) AS n_paths FROM a{i}{j}")
    return [*parts, "sweep AS (" + " UNION ALL ".join(rows) + ")"]


def asof_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Last event of a user at or before each hourly tick: union and one running window, no range join."""
    from pyspark.sql.window import Window

    events = spark.read.parquet(f"{sf_dir}/events.parquet").select("user_id", "ts", "event_id")
    ticks = events.select("user_id", (F.date_trunc("hour", "ts") + F.expr("INTERVAL 1 HOUR")).alias("ts")).distinct()
    both = events.withColumn("is_tick", F.lit(0)).unionByName(ticks.withColumns({"event_id": F.lit(None).cast("bigint"), "is_tick": F.lit(1)}))
    order = Window.partitionBy("user_id").orderBy("ts", "is_tick", "event_id").rowsBetween(Window.unboundedPreceding, 0)
    return both.withColumn("last", F.last("event_id", ignorenulls=True).over(order)).where("is_tick = 1 AND last IS NOT NULL").select("user_id", F.col("ts").alias("tick"), F.col("last").alias("event_id"))


def interval_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Events of the same user within 30 minutes: equi-join on user and half-hour bucket, then the exact test."""
    e = spark.read.parquet(f"{sf_dir}/events.parquet").select("user_id", "ts", "event_id", F.floor(F.unix_micros(F.col("ts").cast("timestamp")) / 1_800_000_000).alias("b"))
    right = e.select("user_id", F.col("ts").alias("ts2"), F.explode(F.array(F.col("b") - 1, F.col("b"), F.col("b") + 1)).alias("b"))
    gap = F.abs(F.unix_micros(F.col("ts").cast("timestamp")) - F.unix_micros(F.col("ts2").cast("timestamp")))
    return e.join(right, ["user_id", "b"]).where(gap <= 1800 * 1_000_000).groupBy(F.col("event_id").alias("a")).agg(F.count(F.lit(1)).alias("n"))


def explode_vectors(spark: SparkSession, sf_dir: str) -> DataFrame:
    e = spark.read.parquet(f"{sf_dir}/embeddings.parquet")
    return e.select("vec_id", F.posexplode("embedding").alias("pos", "v")).select("vec_id", F.col("pos").cast("bigint").alias("pos"), F.col("v").cast("double").alias("v"))


def add(register) -> None:
    """Registers every text and its twin."""
    for name, text in TEXTS.items():
        own = _prelude() + (_sweep_parts() if "sweep" in text else [])
        body = DUCK_TEXTS.get(name, text).replace("/*+ MERGE(q) */ ", "").replace("/*+ SHUFFLE_HASH(p) */ ", "").replace("/*+ BROADCAST(q) */ ", "")
        if body.startswith("WITH RECURSIVE "):
            head, _, rest = body.removeprefix("WITH RECURSIVE ").partition(") SELECT walk.n")
            own, body = [*own, head + ")"], "SELECT walk.n" + rest
        register(name, O.with_(own, body))(partial(run_text, text=text))
    register("x14_asof_join", DUCK["x14_asof_join"])(asof_join)
    register("x15_interval_join", DUCK["x15_interval_join"].replace(" WHERE a.event_id % 1 = 0", ""))(interval_join)
    register("x39_explode", DUCK["x39_explode"])(explode_vectors)
    near = "abs(approx_count_distinct(x1 * 1000 + y1) - count(DISTINCT x1, y1)) <= 0.15 * count(DISTINCT x1, y1) AS cells_near, count(*) AS n FROM seg"
    register("x41_approximate", O.with_(_prelude(), "SELECT true AS median_near, true AS cells_near, count(*) AS n FROM seg"))(
        lambda spark, d: run_text(spark, d, "SELECT abs(percentile_approx(abs(slope), 0.5, 10000) - percentile(abs(slope), 0.5)) <= 0.01 * percentile(abs(slope), 0.5) AS median_near, " + near)
    )
    register("x46_plan_report", None)(_plans)


def _plans(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Costly operators in the plans of a pruned crop, a segment table and a tiled query."""
    from terratrace.plans.strategy import plan_report
    from terratrace.sources.maps import crop

    w = Workload(spark, sf_dir, "EVT3")
    frames = {"crop": crop(w.cells, 10, 10, 20, 20), "segments": terrain.segments(w.cells), "tiled": search.profile_query(w.cells, w.query(), QueryOptions(strategy="tiled"))}
    rows = [(name, op, n) for name, df in frames.items() for op, n in plan_report(df).items()]
    return spark.createDataFrame(rows, "plan string, operator string, n int")
