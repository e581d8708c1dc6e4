"""The profile engine against its definition on small maps."""

import itertools
import random

import pytest
from pyspark.sql import functions as F

from terratrace.functions import steps as S
from terratrace.functions.steps import MOVES, ROOT2
from terratrace.model import Query, QueryOptions, Scorer, validate_map
from terratrace.operators import baselines, measures, registration, scoring, search, terrain, tiled
from terratrace.sources import maps
from terratrace.streaming import profiles
from terratrace.workloads import Workload, delta

SF = "/root/testdata/sf0.001"
W0 = Query("w0", ((-11.1, 1.0), (-81.7, ROOT2)), 10.0, 0.5, 100.0, 5.0)


def grid(n, m, seed, void=0.0):
    rng = random.Random(seed)
    return [[None if rng.random() < void else rng.randrange(0, 60) / 10 for _ in range(m)] for _ in range(n)]


def brute(heights, query, slack=1e-9):
    """All matching paths by enumeration with running sums."""
    cells = {(i + 1, j + 1): z for i, row in enumerate(heights) for j, z in enumerate(row) if z is not None}
    walks = [((c,), 0.0, 0.0) for c in cells]
    for s, ln in query.steps:
        grown = []
        for w, a, b in walks:
            x, y = w[-1]
            for dx, dy in MOVES:
                to = (x + dx, y + dy)
                if to in cells:
                    length = ROOT2 if dx and dy else 1.0
                    da, db = a + abs((cells[x, y] - cells[to]) / length - s), b + abs(length - ln)
                    if da <= query.delta_s + slack and db <= query.delta_l + slack:
                        grown.append(((*w, to), da, db))
        walks = grown
    return {">".join(f"{x}:{y}" for x, y in w) for w, _, _ in walks}


def keys(df):
    rows = [r.path_key for r in df.select("path_key").collect()]
    assert len(rows) == len(set(rows))
    return set(rows)


def test_worked_example(spark):
    cells = maps.worked_example(spark)
    adj = terrain.adjacency_on_the_fly(cells)
    states, rows = scoring.model_trace(cells, adj, W0)
    assert rows[0][1] == pytest.approx(2491.674, abs=1e-3) and rows[1][1] == pytest.approx(3353.386, abs=1e-3)
    assert rows[1][2] == pytest.approx(0.0684094, abs=1e-7)
    p = {(r.x, r.y): r.p for r in states[2].select(S.cell_x(F.col("cell")).alias("x"), S.cell_y(F.col("cell")).alias("y"), "p").collect()}
    assert p[2, 2] == pytest.approx(0.0822855, abs=1e-7) and p[1, 2] == pytest.approx(0.0352163, abs=1e-7)
    assert sum(p.values()) == pytest.approx(1.0)
    assert {c for c, v in p.items() if v >= rows[1][2]} == {(2, 2), (2, 4), (4, 2), (4, 4)}
    # The probability threshold and the cost threshold pick the same cells.
    ends = search.phase1(cells, adj, W0, QueryOptions())[-1]
    assert {(r.x, r.y) for r in ends.select(S.cell_x(F.col("cell")).alias("x"), S.cell_y(F.col("cell")).alias("y")).collect()} == {(2, 2), (2, 4), (4, 2), (4, 4)}
    found = search.profile_query(cells, W0).collect()
    assert len(found) == 16 and all(r.d_s == pytest.approx(1.531493, abs=1e-6) and r.d_l == 0 for r in found)
    assert {r.path_key for r in scoring.best_paths(states).where("x = 2 and y = 2").collect()} <= {r.path_key for r in found}
    assert [r.n_walks for r in baselines.count_walks(cells, 2).orderBy("k").collect()] == [25, 144, 912]
    # Closed form from the distances of the best path.
    prior, alphas = 1 / 25, rows[0][1] * rows[1][1]
    best = spark.range(1).select(S.posterior(F.lit(1.531493), F.lit(0.0), prior, alphas, 100.0, 5.0, 2).alias("p")).first().p
    assert best == pytest.approx(0.0822855, abs=1e-6)


STRATEGIES = [
    QueryOptions(),
    QueryOptions(assembly="forward"),
    QueryOptions(strategy="single_phase"),
    QueryOptions(strategy="tiled", tile=4),
    QueryOptions(strategy="tiled", tile=5, scorer="gaussian"),
    QueryOptions(scorer="chebyshev", remaining=True),
    QueryOptions(separate=True, remaining=True),
    QueryOptions(selective=True, tile=3, switch_frac=1.0),
    QueryOptions(precomputed=False, cut_early=False),
]


@pytest.mark.parametrize("opts", STRATEGIES, ids=str)
def test_every_strategy_is_exact(spark, opts):
    heights = grid(9, 11, 3, void=0.08)
    q = Query("q", ((0.7, 1.0), (-1.2, ROOT2), (0.4, 1.0)), 2.3, 0.5)
    want = brute(heights, q)
    assert len(want) > 20
    assert keys(search.profile_query(maps.literal_map(spark, heights), q, opts)) == want


@pytest.mark.parametrize("mult", [1.0, 100.0])
def test_scales_do_not_change_answers(spark, mult):
    heights = grid(7, 7, 5)
    q = Query("q", ((0.7, 1.0), (-1.2, ROOT2)), 1.5, 0.5, mult=mult)
    assert keys(search.profile_query(maps.literal_map(spark, heights), q, QueryOptions(strategy="tiled"))) == brute(heights, q)


@pytest.mark.parametrize("ds,dl", [(0.0, 0.0), (1.5, 0.0), (0.0, 0.5), (1.5, 0.4), (1.5, 0.42)])
def test_tolerances_zero_and_near_the_diagonal(spark, ds, dl):
    heights = grid(8, 8, 9)
    q = Query("q", ((heights[2][2] - heights[2][3], 1.0), (heights[2][3] - heights[2][4], 1.0)), ds, dl)
    want = brute(heights, q)
    assert "3:3>3:4>3:5" in want
    cells = maps.literal_map(spark, heights)
    assert keys(search.profile_query(cells, q, QueryOptions(strategy="tiled"))) == want
    assert keys(search.profile_query(cells, q)) == want


def test_odd_maps(spark):
    q = Query("q", ((0.0, 1.0), (0.0, 1.0), (0.0, 1.0)), 0.5, 0.5)
    for heights in ([[1.0]], [[1.0, 1.0, 1.0]], [[1.0, 1.0], [1.0, 1.0]], [[1.0, None], [None, 1.0]]):
        cells = maps.literal_map(spark, heights)
        want = brute(heights, q)
        assert keys(search.profile_query(cells, q)) == want
        assert keys(search.profile_query(cells, q, QueryOptions(strategy="tiled"))) == want
    flat = maps.literal_map(spark, [[2.0] * 4] * 4)
    loose = Query("q", ((0.0, 1.0), (0.0, 1.0)), 0.0, 10.0)
    assert search.profile_query(flat, loose, QueryOptions(strategy="tiled")).count() == baselines.count_walks(flat, 2).where("k = 2").first().n_walks
    simple = search.profile_query(flat, loose, QueryOptions(strategy="tiled", simple_only=True))
    assert simple.where(~S.is_simple(F.col("pts"))).count() == 0
    empty = flat.limit(0)
    assert search.profile_query(empty, loose).count() == 0 and search.profile_query(empty, loose, QueryOptions(strategy="tiled")).count() == 0


def test_halo_below_k_loses_border_paths(spark, monkeypatch):
    heights = grid(12, 12, 4)
    q = Query("q", ((0.7, 1.0), (-1.2, 1.0), (0.4, 1.0), (0.1, 1.0)), 4.0, 0.0)
    cells, want = maps.literal_map(spark, heights), brute(heights, q)
    assert keys(tiled.tiled_query(cells, [q], QueryOptions(tile=4))) == want
    monkeypatch.setattr(tiled, "with_halo", lambda c, t, h: terrain.with_halo(c, t, 1))
    assert keys(tiled.tiled_query(cells, [q], QueryOptions(tile=4))) < want


def test_shift_reversal_and_monotony(spark):
    heights = grid(8, 8, 11)
    q = Query("q", ((0.7, 1.0), (-1.2, ROOT2), (0.4, 1.0)), 2.0, 0.5)
    t = QueryOptions(strategy="tiled")
    want = keys(search.profile_query(maps.literal_map(spark, heights), q, t))
    moved = [[z + 64 for z in row] for row in heights]
    assert keys(search.profile_query(maps.literal_map(spark, moved), q, t)) == want
    back = keys(search.profile_query(maps.literal_map(spark, heights), q.reversed(), t))
    assert {">".join(reversed(k.split(">"))) for k in back} == want
    wider = Query("q", q.steps, 2.4, 0.5)
    assert want <= keys(search.profile_query(maps.literal_map(spark, heights), wider, t))


def test_baselines(spark):
    heights = grid(8, 9, 13)
    cells = maps.literal_map(spark, heights)
    q = Query("q", ((0.7, 1.0), (-1.2, ROOT2)), 1.6, 0.5)
    want = brute(heights, q)
    index = baselines.build_segment_index(cells)
    share = keys(baselines.segment_index_query(index, cells, q))
    assert share < want
    assert keys(baselines.segment_index_query(index, cells, q, "full")) == want
    assert keys(baselines.enumerate_pruned(cells, q)) == want
    assert keys(baselines.path_index_query(baselines.build_path_index(cells, 2), cells, q)) == want
    got = measures.recall(baselines.segment_index_query(index, cells, q), search.profile_query(cells, q)).first()
    assert (got.n_found, got.n_true) == (len(share), len(want))
    shape = [(0, 1), (1, 1)]
    scan = {(r.x, r.y) for r in baselines.template_scan(cells, shape, q).collect()}
    assert scan == {tuple(map(int, k.split(">")[0].split(":"))) for k in want if [tuple(b - a for a, b in zip(*map(lambda c: list(map(int, c.split(":"))), p))) for p in itertools.pairwise(k.split(">"))] == shape}


def test_end_sets_hold_answers(spark):
    w = Workload(spark, SF, "EVT3")
    q = w.query()
    adj = search.adjacency(w.cells, QueryOptions())
    ends = {r.cell for r in search.phase1(w.cells, adj, q, QueryOptions())[-1].select("cell").collect()}
    paths = search.profile_query(w.cells, q, QueryOptions(strategy="tiled"))
    assert paths.count() > 0
    got = {r.c for r in paths.select(S.pack(F.element_at("pts", -1)["x"], F.element_at("pts", -1)["y"]).alias("c")).collect()}
    assert got <= ends
    own = ">".join(f"{x}:{y}" for x, y in w.walk(7))
    assert own in {r.path_key for r in paths.collect()}
    assert paths.count() == 112  # regression anchor of this map


def test_registration_finds_the_corner(spark):
    w = Workload(spark, SF, "EVT3")
    sub = maps.crop(w.cells, 5, 3, 20, 20)
    placed = registration.register_map(w.cells, sub, 20, 20, 40, delta("EVT3", "0.001", 0.5), 0.5).collect()
    assert (5, 3) in {(r.x_lo, r.y_lo) for r in placed}
    unique = registration.register_until_unique(w.cells, sub, 20, 20, 0.05, 0.0)
    assert [(r.x_lo, r.y_lo) for r in unique.collect()] == [(5, 3)]
    assert registration.diagonal(5, 5, 3) == [(1, 1), (2, 2), (3, 3)] and len(registration.hash_walk(6, 6, 9)) == 9


def test_column_functions(spark):
    row = spark.range(1).select(
        S.projected_length(F.lit(5.0), F.lit(3.0)).alias("a"), S.projected_length(F.lit(1.0), F.lit(3.0)).alias("b"), S.heading(F.lit(0), F.lit(1)).alias("c"), S.cell_x(S.pack(F.lit(7), F.lit(9))).alias("x"), S.cell_y(S.pack(F.lit(7), F.lit(9))).alias("y")
    ).first()
    assert (row.a, row.b, row.c, row.x, row.y) == (4.0, None, 90.0, 7, 9)


def test_validation(spark):
    good = maps.literal_map(spark, [[1.0, 2.0]])
    assert validate_map(good).count() == 2
    for bad in (good.unionByName(good), good.withColumn("x", F.lit(0)), good.withColumn("z", F.lit(None).cast("double"))):
        with pytest.raises(ValueError):
            validate_map(bad)
    with pytest.raises(ValueError):
        Scorer("nope", W0)


def test_files(spark, tmp_path):
    (tmp_path / "m.csv").write_text("x,y,z\n1,1,2.5\n1,2,bad\n")
    rows = maps.read_csv_map(spark, str(tmp_path / "m.csv"), "c").collect()
    assert len(rows) == 2 and rows[0].z == 2.5 and rows[1].z is None
    (tmp_path / "r.txt").write_text("1: 1.0 2.0 -9999\n2: 3.0 -9999 4.0\n")
    assert {(r.x, r.y): r.z for r in maps.read_text_raster(spark, str(tmp_path / "r.txt"), "t").collect()} == {(1, 1): 1.0, (1, 2): 2.0, (2, 1): 3.0, (2, 3): 4.0}
    maps.write_map(maps.literal_map(spark, [[1.0, 2.0], [3.0, 4.0]]), str(tmp_path / "p"), band=1)
    assert maps.read_map(spark, str(tmp_path / "p"), 2, 2, band=1).count() == 2


def test_query_stream(spark, tmp_path):
    from terratrace.model import queries_frame

    cells = maps.worked_example(spark)
    queries_frame(spark, [W0]).write.parquet(str(tmp_path / "in"))
    run = profiles.answer_stream(profiles.query_stream(spark, str(tmp_path / "in")), cells, str(tmp_path / "out"), str(tmp_path / "cp"))
    run.awaitTermination()
    assert spark.read.parquet(str(tmp_path / "out")).count() == 16


def test_argmin_covers_every_cell(spark):
    import __spark_entry__

    got = {(r.x1, r.y1): r.best for r in __spark_entry__.queries()["x23_argmin"](spark, "/root/testdata/sf0.001").collect()}
    errors = {}
    for r in spark.table("seg").collect():
        errors.setdefault((r.x1, r.y1), {})[r.x0 * 1000 + r.y0] = abs(r.slope - 3.9412)
    assert set(got) == set(errors) and all(errors[c][best] == min(errors[c].values()) for c, best in got.items())


def test_longer_queries_extend_the_answers_of_their_prefixes(spark):
    heights = grid(7, 6, 41, void=0.1)
    cells = maps.literal_map(spark, heights)
    query = Query("q", ((1.0, 1.0), (-0.5, ROOT2), (0.8, 1.0), (-1.2, 1.0), (0.3, ROOT2)), 5.0, 0.9)
    first = search.profile_query(cells, query.prefix(3))
    assert keys(search.extend_answers(first, cells, query, 3)) == brute(heights, query)
    assert keys(search.extend_answers(search.profile_query(cells, query), cells, query, 5)) == brute(heights, query)
    assert not keys(search.extend_answers(first.limit(0), cells, query, 3))
    with pytest.raises(ValueError):
        search.extend_answers(first, cells, query, 6)


def test_pyramid_finds_what_the_finest_level_finds(spark):
    # Level ground with one steep corner: far tiles cannot hold a descent.
    heights = [[float(max(0, 8 - i) * 3) if j < 5 else 0.0 for j in range(40)] for i in range(37)]
    cells = maps.literal_map(spark, heights)
    slopes, ds = [3.0, 3.0, 3.0], 0.5
    fine = {tuple(r) for r in terrain.possible_tiles(terrain.tile_stats(cells, 2), slopes, ds, 2).collect()}
    tops = terrain.pyramid(cells, 2, 4)
    left = terrain.pyramid_tiles(tops, slopes, ds, 2)
    assert {tuple(r) for r in left.collect()} == fine and 0 < len(fine) < tops[0].count() / 4
    query = Query("down", tuple((s, 1.0) for s in slopes), ds, 2.0)
    near = terrain.near_tiles(cells, left, 2, 3)
    assert near.count() < cells.count() and keys(search.profile_query(near, query)) == brute(heights, query)
    assert not terrain.pyramid_tiles(terrain.pyramid(cells.limit(0), 2, 2), slopes, ds, 2).collect()


@pytest.mark.parametrize("switch", [0.0, 0.2, 1.0])
def test_selective_evaluation_is_exact_at_any_switch(spark, switch):
    heights = grid(12, 11, 5)
    cells = maps.literal_map(spark, heights)
    query = Query("q", ((2.0, 1.0), (-1.0, ROOT2), (0.5, 1.0), (1.5, 1.0)), 1.5, 0.5)
    assert keys(search.profile_query(cells, query, QueryOptions(selective=True, tile=3, switch_frac=switch))) == brute(heights, query)


def test_json_channel(spark):
    rows = spark.createDataFrame([(0, '{"k": 3}'), (1, '{"k": "x"}'), (2, None), (3, "no json"), (4, '{"k": 2.5}')], "id long, props string")
    got = {(r.x, r.y): r.z for r in maps.json_channel(rows, F.col("id"), 3, "props", "k", "j").collect()}
    assert got == {(1, 1): 3.0, (2, 2): 2.5}


#: Keys that are shifted from copy to copy, by table: column and rows it counts.
KEYS = {"events": {"event_id": 1000}, "orders": {"o_orderkey": 1500}, "part": {"p_partkey": 200}, "customer": {"c_custkey": 150}, "lineitem": {"l_orderkey": 1500, "l_partkey": 200, "l_suppkey": 10}}


@pytest.fixture(scope="module")
def grown(spark, tmp_path_factory):
    """The smallest tables seven times over: sizes that no scale has."""
    import os

    folder = tmp_path_factory.mktemp("grown")
    for file in os.listdir(SF):
        table = file.removesuffix(".parquet")
        if table not in KEYS:
            os.symlink(f"{SF}/{file}", folder / file)
            continue
        df = spark.read.parquet(f"{SF}/{file}").crossJoin(spark.range(7).withColumnRenamed("id", "copy"))
        df.withColumns({c: F.col(c) + F.col("copy") * n for c, n in KEYS[table].items()}).drop("copy").coalesce(1).write.parquet(str(folder / file))
    return str(folder)


SIZED = ["map_evt1", "map_evt3", "map_evtk", "map_ord2", "map_prt", "map_cus", "map_liq", "crop_ord2", "nested_sizes_evt3", "template_scan", "path_index_query", "rerun_tiles", "x12_self_join", "x17_subquery", "x30_rows_frame"]


@pytest.mark.parametrize("name", SIZED)
def test_tables_of_other_sizes_give_what_their_sql_gives(spark, grown, name):
    import glob
    import os

    import duckdb

    import __spark_entry__

    con = duckdb.connect()
    for file in glob.glob(f"{grown}/*.parquet"):
        con.execute(f"CREATE VIEW {os.path.basename(file).removesuffix('.parquet')} AS SELECT * FROM '{file}{'/*.parquet' if os.path.isdir(file) else ''}'")
    got = __spark_entry__.queries()[name](spark, grown)
    want = con.execute(f"SELECT {', '.join(got.columns)} FROM ({__spark_entry__.oracle_sql()[name]})").fetchall()
    assert sorted(map(tuple, got.collect())) == sorted(want)


@pytest.mark.parametrize("folder, scale", [("sf0.1", "0.01"), ("sf0.001", "0.001"), ("large", "0.01")])
def test_a_scale_needs_its_rows(spark, tmp_path, folder, scale):
    spark.read.parquet(f"{SF}/events.parquet").write.parquet(str(tmp_path / folder / "events.parquet"))
    assert Workload(spark, str(tmp_path / folder), "EVT3").scale == scale
    assert maps.fixture_map(spark, str(tmp_path / folder), "EVT1").agg(F.max("y")).first()[0] == (25 if scale == "0.001" else 100)


@pytest.mark.parametrize("block", [100, 65_536])
def test_a_tile_gives_all_answers_however_many(spark, block):
    heights = [[(i * 7 + j * 3) % 5 / 50 if (i, j) != (4, 4) else None for j in range(9)] for i in range(8)]
    cells = maps.literal_map(spark, heights)
    opts = QueryOptions(strategy="tiled", tile=5, path_block=block)
    steps = ((0.02, 1.0), (0.0, ROOT2), (-0.01, 1.0))
    grid_ = [Query(f"{ds}|{dl}", steps, ds, dl) for ds in (0.0, 0.1, 1.0) for dl in (0.0, 0.5, 2.0)] + [Query("turned", steps[::-1], 0.2, 0.5)]
    want = {q.query_id: len(brute(heights, q)) for q in grid_}
    assert max(want.values()) > 8_000
    assert keys(search.profile_query(cells, grid_[6], opts)) == brute(heights, grid_[6])
    assert {r.query_id: r.n_paths for r in tiled.count_queries(cells, grid_, opts).collect()} == {k: n for k, n in want.items() if n}
    once = QueryOptions(strategy="tiled", tile=5, path_block=block, simple_only=True)
    assert tiled.count_queries(cells, grid_[-2:], once).agg(F.sum("n_paths")).first()[0] == sum(search.profile_query(cells, q, once).count() for q in grid_[-2:])


def test_a_tile_holds_one_block_of_paths_at_a_time():
    import numpy as np

    flat = tiled.TileKernel(np.zeros((12, 12)))
    query = Query("q", ((0.0, 1.0),) * 5, 1.0, 9.0)
    sizes = [len(c) for c, _, _ in flat.answers(query, np.ones((12, 12), dtype=bool), QueryOptions(path_block=500))]
    assert max(sizes) <= 500 and sum(sizes) > 1_000_000


def test_adjacency_is_one_row_a_cell(spark):
    heights = grid(9, 11, 4, void=0.1)
    cells = maps.literal_map(spark, heights)
    for stored in (True, False):
        got = {r.cell: [tuple(n) for n in r.nbrs] for r in search.adjacency(cells, QueryOptions(precomputed=stored)).collect()}
        pairs = terrain.segments(cells).select(S.pack(F.col("x0"), F.col("y0")).alias("a"), S.pack(F.col("x1"), F.col("y1")).alias("b"), "slope", "len").collect()
        want = {}
        for r in pairs:
            want.setdefault(r.a, []).append((r.b, r.slope, r.len))
        assert got == {a: sorted(v) for a, v in want.items()}


@pytest.mark.parametrize("opts", [QueryOptions(precomputed=False, separate=True), QueryOptions(precomputed=False, scorer="chebyshev", cut_early=False)], ids=str)
@pytest.mark.parametrize("delta_s", [0.0, 2.3])
def test_steps_by_tiles_and_by_cells_agree(spark, monkeypatch, opts, delta_s):
    heights = grid(9, 11, 3, void=0.08)
    cells = maps.literal_map(spark, heights)
    q = Query("q", ((0.7, 1.0), (-1.2, ROOT2)), delta_s, 0.5)
    states = []
    for few, tile in ((0.0, 4), (1.0, 4)):  # all steps by tiles, then by cells
        monkeypatch.setattr(search, "FEW", few)
        monkeypatch.setattr(tiled, "STEP_TILE", tile)
        states.append([sorted((r.cell, round(r.cost, 9), round(r.ds, 9), round(r.dl, 9)) for r in s.select("cell", "cost", "ds", "dl").collect()) for s in search.phase1(cells, None, q, opts)])
    assert states[0] == states[1] and states[0][1 if delta_s else 0]
    part = terrain.near_cells(cells, cells.where("x = 1 AND y = 1").select("map_id", S.pack(F.col("x"), F.col("y")).alias("cell")))
    assert {(r.x, r.y) for r in part.collect()} == {(x, y) for x in (1, 2) for y in (1, 2) if heights[x - 1][y - 1] is not None and heights[0][0] is not None}
