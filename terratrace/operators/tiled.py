"""The tiled form: one shuffle brings each tile and its halo together, one kernel answers there.

A walk of k steps that begins in a tile's core stays within k cells of it, so with
a halo of k cells the kernel sees all of it; a path belongs to the tile of its first
cell, so it is found once.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import replace

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from terratrace.functions.steps import MOVES, cell_x, cell_y, move_length
from terratrace.model import MAX_BROADCAST_STEPS, SLACK, Query, QueryOptions, Scorer
from terratrace.operators.terrain import with_halo


def shifted(a: np.ndarray, dx: int, dy: int, fill=np.inf) -> np.ndarray:
    """out[x, y] = a[x - dx, y - dy]."""
    out = np.full_like(a, fill)
    n, m = a.shape
    if abs(dx) < n and abs(dy) < m:
        out[max(dx, 0) : n + min(dx, 0), max(dy, 0) : m + min(dy, 0)] = a[max(-dx, 0) : n + min(-dx, 0), max(-dy, 0) : m + min(-dy, 0)]
    return out


class TileKernel:
    """Heights of a block (NaN: void) and the query algorithm on it."""

    def __init__(self, z: np.ndarray):
        self.z = z
        self.slope = []  # of the step that arrives by each move
        for dx, dy in MOVES:
            self.slope.append((shifted(z, dx, dy, np.nan) - z) / move_length(dx, dy))

    def step(self, cost: np.ndarray, scorer: Scorer, s: float, ln: float) -> np.ndarray:
        """Least cost after one more step; infinite beyond the threshold."""
        out = np.full_like(cost, np.inf)
        for (dx, dy), sl in zip(MOVES, self.slope):
            es, el = np.abs(sl - s), np.full_like(sl, abs(move_length(dx, dy) - ln))
            new = scorer.extend(shifted(cost, dx, dy), es, el, np.abs, lambda *a: np.maximum.reduce(np.broadcast_arrays(*a)))
            ok = scorer.admits(es, el, np.abs)
            if ok is not None:
                new = np.where(ok, new, np.inf)
            out = np.fmin(out, new)
        out[~(out <= scorer.threshold() + SLACK)] = np.inf
        return out

    def candidates(self, query: Query, opts: QueryOptions) -> list[np.ndarray]:
        """Masks of the cells from which the last 0..k steps of an answer may be made, by both passes."""
        scorer = Scorer(opts.scorer, query)
        cost = np.where(np.isnan(self.z), np.inf, 0.0)
        for s, ln in query.steps:
            cost = self.step(cost, scorer, s, ln)
        cost = np.where(np.isfinite(cost), 0.0, np.inf)
        sets = [np.isfinite(cost)]
        for s, ln in query.reversed().steps:
            cost = self.step(cost, scorer, s, ln)
            sets.append(np.isfinite(cost))
        return sets

    def remainders(self, query: Query, sets: list[np.ndarray]) -> list[tuple[np.ndarray, np.ndarray]]:
        """Least slope and length distances of the last 0..k steps from each candidate, each on its own."""
        zero = np.where(sets[0], 0.0, np.inf)
        out = [(zero, zero)]
        for member, (s, ln) in zip(sets[1:], reversed(query.steps)):
            ahead, rest = out[-1], [np.full_like(zero, np.inf), np.full_like(zero, np.inf)]
            for (dx, dy), sl in zip(MOVES, self.slope):
                el = abs(move_length(dx, dy) - ln)
                if el <= query.delta_l + SLACK:
                    rest[0] = np.fmin(rest[0], shifted(np.abs(sl - s) + ahead[0], -dx, -dy))
                    rest[1] = np.fmin(rest[1], shifted(np.where(np.isnan(sl), np.inf, el + ahead[1]), -dx, -dy))
            out.append(tuple(np.where(member, r, np.inf) for r in rest))
        return out

    def answers(self, query: Query, core: np.ndarray, opts: QueryOptions, paths: bool = True) -> Iterator[tuple[np.ndarray, np.ndarray, np.ndarray]]:
        """Flat cell indices (paths x points), slope and length distances of answers that begin in the core.

        Partial paths are grown depth first, ``opts.path_block`` at a time, so memory does not depend on
        the number of answers; those that cannot end within a tolerance are dropped.  Without
        ``paths`` only last cells are kept.
        """
        k, width = query.k, self.z.shape[1] + 2
        z = np.pad(self.z, 1, constant_values=np.nan).ravel()
        rests = [tuple(np.pad(r, 1, constant_values=np.inf).ravel() for r in rest) for rest in self.remainders(query, self.candidates(query, opts))]
        first = np.flatnonzero(np.pad(core, 1).ravel() & (rests[k][0] <= query.delta_s + 2 * SLACK) & (rests[k][1] <= query.delta_l + 2 * SLACK)).astype(np.int32)
        stack = [(k, first[:, None], np.zeros(len(first)), np.zeros(len(first)))]
        while stack:
            i, cells, d_s, d_l = stack.pop()
            if len(cells) > opts.path_block:
                n = opts.path_block
                stack.append((i, cells[n:], d_s[n:], d_l[n:]))
                cells, d_s, d_l = cells[:n], d_s[:n], d_l[:n]
            if not i:
                if len(cells):
                    yield (cells // width - 1) * (width - 2) + cells % width - 1, d_s, d_l
                continue
            s, ln = query.steps[k - i]
            rest_s, rest_l = rests[i - 1]
            tail = cells[:, -1]
            here, grown = z[tail], []
            for dx, dy in MOVES:
                length = move_length(dx, dy)
                to = tail + np.int32(dx * width + dy)
                a, b = d_s + np.abs((here - z[to]) / length - s), d_l + abs(length - ln)
                keep = np.flatnonzero((a <= query.delta_s + SLACK) & (b <= query.delta_l + SLACK) & (a + rest_s[to] <= query.delta_s + 2 * SLACK) & (b + rest_l[to] <= query.delta_l + 2 * SLACK))
                to = to[keep, None]
                grown.append((np.hstack([cells[keep], to]) if paths else to, a[keep], b[keep]))
            more = tuple(np.concatenate([g[j] for g in grown]) for j in range(3))
            if len(more[0]):
                stack.append((i - 1, *more))


_POINT = pa.struct([("x", pa.int32()), ("y", pa.int32()), ("z", pa.float64())])
PATHS = pa.schema([("map_id", pa.string()), ("query_id", pa.string()), ("path_key", pa.string()), ("pts", pa.list_(_POINT)), ("d_s", pa.float64()), ("d_l", pa.float64()), ("cost", pa.float64())])


def path_table(map_id: str, query: Query, scorer: Scorer, keys: pa.Array, x: np.ndarray, y: np.ndarray, z: np.ndarray, d_s: np.ndarray, d_l: np.ndarray) -> pa.RecordBatch:
    """Answers as an Arrow batch, from matrices (paths x points) of coordinates and heights, and the keys of all those points in a row."""
    n, points = x.shape
    cost = np.zeros(n)
    for i, (s, ln) in enumerate(query.steps):
        length = np.where((x[:, i] != x[:, i + 1]) & (y[:, i] != y[:, i + 1]), move_length(1, 1), move_length(0, 1))
        cost = scorer.extend(cost, (z[:, i] - z[:, i + 1]) / length - s, length - ln, np.abs, lambda *a: np.maximum.reduce(np.broadcast_arrays(*a)))
    ends = pa.array(np.arange(0, n * points + 1, points, dtype=np.int32))
    pts = pa.StructArray.from_arrays([pa.array(x.ravel()), pa.array(y.ravel()), pa.array(z.ravel())], fields=list(_POINT))
    same = [pa.repeat(pa.scalar(v, pa.string()), n) for v in (map_id, query.query_id)]
    return pa.record_batch([*same, pc.binary_join(pa.ListArray.from_arrays(ends, keys), ">"), pa.ListArray.from_arrays(ends, pts), pa.array(d_s), pa.array(d_l), pa.array(cost)], schema=PATHS)


class Tile:
    """One tile and its halo, from its rows; ``core`` is None where no cell of the tile itself is given."""

    def __init__(self, rows: Iterator[pa.RecordBatch], tile: int, halo: int):
        table = pa.Table.from_batches(list(rows))
        x, y, z = (table.column(c).to_numpy() for c in ("x", "y", "z"))
        self.map_id, tx, ty = (table.column(c)[0].as_py() for c in ("map_id", "tx", "ty"))
        x0, y0 = tx * tile + 1 - halo, ty * tile + 1 - halo
        self.core = None
        if not ((x >= x0 + halo) & (x < x0 + halo + tile) & (y >= y0 + halo) & (y < y0 + halo + tile)).any():
            return  # halo cells only: no path begins here
        block = np.full((tile + 2 * halo, tile + 2 * halo), np.nan)
        block[x - x0, y - y0] = z
        self.kernel = TileKernel(block)
        at_x, at_y = (a.ravel().astype(np.int32) for a in np.indices(block.shape))
        self.x, self.y = at_x + np.int32(x0), at_y + np.int32(y0)
        self.keys = pc.binary_join_element_wise(pc.cast(pa.array(self.x), pa.string()), pc.cast(pa.array(self.y), pa.string()), ":")
        self.core = np.zeros(block.shape, dtype=bool)
        self.core[halo : halo + tile, halo : halo + tile] = True


def simple(cells: np.ndarray) -> np.ndarray:
    """Which paths visit no cell twice."""
    ordered = np.sort(cells, axis=1)
    return (ordered[:, 1:] != ordered[:, :-1]).all(axis=1)


def _sizes(queries: list[Query], opts: QueryOptions) -> tuple[int, int]:
    """Side of a tile and its halo."""
    if not queries:
        raise ValueError("no queries")
    if sum(q.k for q in queries) > MAX_BROADCAST_STEPS:
        raise ValueError("too many profile steps for one batch")
    halo = max(q.k for q in queries)
    return max(opts.tile, halo), halo


def _tiles(cells: DataFrame, tile: int, halo: int):
    parts = int(cells.sparkSession.conf.get("spark.sql.shuffle.partitions"))  # else few small tiles meet in one task, however much is found in them
    return with_halo(cells.where(F.col("z").isNotNull()), tile, halo).repartition(parts, "map_id", "tx", "ty").groupBy("map_id", "tx", "ty")


def tiled_query(cells: DataFrame, queries: list[Query], opts: QueryOptions) -> DataFrame:
    """Answers of all queries (map_id, query_id, path_key, pts, d_s, d_l, cost) with one shuffle."""
    tile, halo = _sizes(queries, opts)
    batch = list(queries)

    def run(rows: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        at = Tile(rows, tile, halo)
        if at.core is None:
            return
        flat = at.kernel.z.ravel()
        for q in batch:
            for found, d_s, d_l in at.kernel.answers(q, at.core, opts):
                if opts.simple_only:
                    kept = simple(found)
                    found, d_s, d_l = found[kept], d_s[kept], d_l[kept]
                if len(found):
                    yield path_table(at.map_id, q, Scorer(opts.scorer, q), at.keys.take(pa.array(found.ravel())), at.x[found], at.y[found], flat[found], d_s, d_l)

    return _tiles(cells, tile, halo).applyInArrow(run, "map_id string, query_id string, path_key string, pts array<struct<x:int,y:int,z:double>>, d_s double, d_l double, cost double")


def count_queries(cells: DataFrame, queries: list[Query], opts: QueryOptions) -> DataFrame:
    """How many answers each query has that has any (query_id, n_paths): they are counted in their tiles and not written.

    Queries with the same steps are followed once, with the widest of their tolerances.
    """
    tile, halo = _sizes(queries, opts)
    batch: dict[tuple, list[Query]] = {}
    for q in queries:
        batch.setdefault(q.steps, []).append(q)

    def run(rows: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        at = Tile(rows, tile, halo)
        if at.core is None:
            return
        for same in batch.values():
            wide = replace(same[0], delta_s=max(q.delta_s for q in same), delta_l=max(q.delta_l for q in same), b_s=None, b_l=None)
            n = [0] * len(same)
            for found, d_s, d_l in at.kernel.answers(wide, at.core, opts, paths=opts.simple_only):
                kept = simple(found) if opts.simple_only else True
                for j, q in enumerate(same):
                    n[j] += int(np.count_nonzero((d_s <= q.delta_s + SLACK) & (d_l <= q.delta_l + SLACK) & kept))
            if any(n):
                yield pa.record_batch([pa.array([q.query_id for q in same], pa.string()), pa.array(n, pa.int64())], names=["query_id", "n_paths"])

    counts = _tiles(cells, tile, halo).applyInArrow(run, "query_id string, n_paths bigint")
    return counts.groupBy("query_id").agg(F.sum("n_paths").alias("n_paths")).where("n_paths > 0")


#: Side of the tiles in which one step is made.
STEP_TILE = 256


def arrivals(z: np.ndarray, state: list[np.ndarray], query: Query, i: int, opts: QueryOptions) -> list[np.ndarray]:
    """Least cost, slope and length distance after step i in a block, each on its own; infinite where none arrives within the threshold."""
    (s, ln), scorer = query.steps[i - 1], Scorer(opts.scorer, query)
    out = [np.full_like(z, np.inf) for _ in state]
    for (dx, dy), sl in zip(MOVES, TileKernel(z).slope):
        cost, ds, dl = (shifted(a, dx, dy) for a in state)
        es, el = np.abs(sl - s), np.full_like(sl, abs(move_length(dx, dy) - ln))
        new = [scorer.extend(cost, es, el, np.abs, lambda *a: np.maximum.reduce(np.broadcast_arrays(*a))), ds + es, dl + el]
        ok, admits = np.isfinite(new[0]), scorer.admits(es, el, np.abs)
        if admits is not None:
            ok &= admits
        if opts.cut_early:
            ok &= new[0] <= scorer.threshold() + SLACK
        if opts.separate:
            ok &= (new[1] <= query.delta_s + SLACK) & (new[2] <= query.delta_l + SLACK)
        out = [np.where(ok, np.fmin(a, b), a) for a, b in zip(out, new)]
    return out


def dense_step(cells: DataFrame, state: DataFrame, query: Query, i: int, opts: QueryOptions) -> DataFrame:
    """The state (map_id, cell, cost, ds, dl) after step i where most of the map may be reached: slopes are taken from the heights, tile by tile."""
    named, none = ("cost", "ds", "dl"), F.lit(None).cast("double")
    heights = cells.where(F.col("z").isNotNull()).select("map_id", "x", "y", "z", *[none.alias(c) for c in named])
    held = state.select("map_id", cell_x(F.col("cell")).alias("x"), cell_y(F.col("cell")).alias("y"), none.alias("z"), *named)

    def run(rows: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        table = pa.Table.from_batches(list(rows))
        map_id, tx, ty = (table.column(c)[0].as_py() for c in ("map_id", "tx", "ty"))
        x0, y0 = tx * STEP_TILE, ty * STEP_TILE  # of the halo
        x, y = (table.column(c).to_numpy() - o for c, o in (("x", x0), ("y", y0)))
        blocks = []
        for c, fill in (("z", np.nan), *((c, np.inf) for c in named)):
            block, given = np.full((STEP_TILE + 2, STEP_TILE + 2), fill), table.column(c).is_valid().to_numpy()
            block[x[given], y[given]] = table.column(c).to_numpy()[given]
            blocks.append(block)
        core = [a[1:-1, 1:-1] for a in arrivals(blocks[0], blocks[1:], query, i, opts)]
        at_x, at_y = np.nonzero(np.isfinite(core[0]))
        if len(at_x):
            cell = (at_x.astype(np.int64) + x0 + 1 << 32) + at_y + y0 + 1
            yield pa.record_batch([pa.repeat(pa.scalar(map_id, pa.string()), len(cell)), pa.array(cell), *[pa.array(a[at_x, at_y]) for a in core]], names=["map_id", "cell", *named])

    tiles = with_halo(heights.unionAll(held), STEP_TILE, 1, named)
    return tiles.groupBy("tx", "ty", "map_id").applyInArrow(run, "map_id string, cell bigint, cost double, ds double, dl double")
