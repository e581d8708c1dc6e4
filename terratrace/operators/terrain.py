"""Neighbours, segments, pre-computed adjacency, tiles and their statistics."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from terratrace.functions.steps import MOVES, move_length, pack, slope
from terratrace.operators.lineage import cut


def offsets(conn: int = 8):
    """Array column of the moves (dx, dy, len)."""
    moves = [(dx, dy) for dx, dy in MOVES if conn == 8 or not (dx and dy)]
    return F.array(*[F.struct(F.lit(dx).alias("dx"), F.lit(dy).alias("dy"), F.lit(move_length(dx, dy)).alias("len")) for dx, dy in moves])


def neighbors(cells: DataFrame, conn: int = 8) -> DataFrame:
    """Directed neighbour pairs with both heights: one generated row per move, one equi-join."""
    out = cells.select("map_id", F.col("x").alias("x0"), F.col("y").alias("y0"), F.col("z").alias("z0"), F.explode(offsets(conn)).alias("o"))
    out = out.select("map_id", "x0", "y0", "z0", (F.col("x0") + F.col("o.dx")).alias("x1"), (F.col("y0") + F.col("o.dy")).alias("y1"), F.col("o.len").alias("len"))
    return out.join(cells.select("map_id", F.col("x").alias("x1"), F.col("y").alias("y1"), F.col("z").alias("z1")), ["map_id", "x1", "y1"])


def segments(cells: DataFrame, conn: int = 8) -> DataFrame:
    """All directed segments with slope (start height less end height over length)."""
    return neighbors(cells, conn).select("map_id", "x0", "y0", "x1", "y1", slope(F.col("z0"), F.col("z1"), F.col("len")).alias("slope"), "len")


def precompute(cells: DataFrame) -> DataFrame:
    """Adjacency: per cell the array of (cell, slope, len) of its neighbours, slopes oriented outwards.

    Each cell sends its height to itself and to the cells around it, where the heights of
    one cell meet in one row: they are aggregated before the shuffle and no pair is joined.
    """
    around = [(0, 0), *MOVES]
    sent = F.explode(F.array(*[F.struct(F.lit(i).alias("i"), F.lit((dx << 32) + dy).alias("by")) for i, (dx, dy) in enumerate(around)])).alias("o")
    rows = cells.where(F.col("z").isNotNull()).select("map_id", pack(F.col("x"), F.col("y")).alias("at"), "z", sent)
    heights = [F.max(F.when(F.col("o.i") == i, F.col("z"))).alias(f"z{i}") for i in range(len(around))]
    met = rows.groupBy((F.col("at") - F.col("o.by")).alias("cell"), "map_id").agg(*heights).where(F.col("z0").isNotNull())
    far = [F.when(F.col(f"z{i}").isNotNull(), F.struct((F.col("cell") + F.lit((dx << 32) + dy)).alias("cell"), slope(F.col("z0"), F.col(f"z{i}"), F.lit(move_length(dx, dy))).alias("slope"), F.lit(move_length(dx, dy)).alias("len"))) for i, (dx, dy) in enumerate(MOVES, 1)]
    return met.where(F.coalesce(*[F.col(f"z{i}") for i in range(1, len(around))]).isNotNull()).select("map_id", "cell", F.array_compact(F.array(*far)).alias("nbrs"))


def near_cells(cells: DataFrame, state: DataFrame) -> DataFrame:
    """The part of the map that holds the state's cells and all their neighbours."""
    by = F.explode(F.array(*[F.lit((dx << 32) + dy) for dx, dy in [(0, 0), *MOVES]]))
    wanted = state.select("map_id", "cell", by.alias("by")).select((F.col("cell") + F.col("by")).alias("cell"), "map_id").distinct()
    return cells.withColumn("cell", pack(F.col("x"), F.col("y"))).join(wanted, ["cell", "map_id"], "left_semi").select("map_id", "x", "y", "z")


def adjacency_on_the_fly(cells: DataFrame) -> DataFrame:
    """The same pairs as rows, computed anew at each use (no stored adjacency)."""
    return segments(cells).select("map_id", pack(F.col("x0"), F.col("y0")).alias("cell"), F.struct(pack(F.col("x1"), F.col("y1")).alias("cell"), F.col("slope").alias("slope"), F.col("len").alias("len")).alias("nbr"))


def tile_of(x, y, tile: int):
    return F.floor((x - 1) / tile).cast("int").alias("tx"), F.floor((y - 1) / tile).cast("int").alias("ty")


def with_halo(cells: DataFrame, tile: int, halo: int, more: tuple[str, ...] = ()) -> DataFrame:
    """Each cell, with ``more`` of its columns, once for every tile whose core or halo holds it (at most nine when tile >= halo)."""

    def touched(c):
        return F.sequence(F.floor((c - 1 - halo) / tile), F.floor((c - 1 + halo) / tile))

    out = cells.select("map_id", "x", "y", "z", *more, F.explode(touched(F.col("x"))).alias("tx"))
    out = out.select("map_id", "x", "y", "z", *more, "tx", F.explode(touched(F.col("y"))).alias("ty"))
    return out.withColumns({"tx": F.col("tx").cast("int"), "ty": F.col("ty").cast("int")})


def tile_stats(cells: DataFrame, tile: int) -> DataFrame:
    """Zone map: cells and the range of outgoing slopes of each tile."""
    seg = segments(cells)
    tx, ty = tile_of(F.col("x0"), F.col("y0"), tile)
    return seg.groupBy("map_id", tx, ty).agg(F.min("slope").alias("s_min"), F.max("slope").alias("s_max"), F.count(F.lit(1)).alias("n_segments"))


def _around(reach: int):
    """Array column of the tiles within ``reach`` of a tile (differences a, b)."""
    return F.array(*[F.struct(F.lit(a).alias("a"), F.lit(b).alias("b")) for a in range(-reach, reach + 1) for b in range(-reach, reach + 1)])


def possible_tiles(stats: DataFrame, slopes: list[float], delta_s: float, tile: int, among: DataFrame | None = None) -> DataFrame:
    """Tiles (map_id, tx, ty) in which an answer to the profile may begin; only those of ``among`` where given.

    A path of k steps stays within ceil(k / tile) tiles of its first one; where even the
    nearest slopes of that neighbourhood err by more than delta_s in sum, none begins.
    """
    reach = -(-len(slopes) // tile)
    if among is None:
        spread = stats.select("map_id", "s_min", "s_max", "tx", "ty", F.explode(_around(reach)).alias("o")).select("map_id", (F.col("tx") + F.col("o.a")).alias("tx"), (F.col("ty") + F.col("o.b")).alias("ty"), "s_min", "s_max")
    else:
        asked = among.select("map_id", "tx", "ty", F.explode(_around(reach)).alias("o")).select("map_id", F.col("tx").alias("ax"), F.col("ty").alias("ay"), (F.col("tx") + F.col("o.a")).alias("tx"), (F.col("ty") + F.col("o.b")).alias("ty"))
        spread = asked.join(stats, ["map_id", "tx", "ty"]).select("map_id", F.col("ax").alias("tx"), F.col("ay").alias("ty"), "s_min", "s_max")
    wide = spread.groupBy("map_id", "tx", "ty").agg(F.min("s_min").alias("s_min"), F.max("s_max").alias("s_max"))
    gap = F.lit(0.0)
    for s in slopes:
        gap = gap + F.greatest(F.col("s_min") - s, F.lit(s) - F.col("s_max"), F.lit(0.0))
    return wide.where(gap <= delta_s + 1e-9).join(stats.select("map_id", "tx", "ty"), ["map_id", "tx", "ty"], "left_semi").select("map_id", "tx", "ty")


def near_tiles(cells: DataFrame, tiles: DataFrame, tile: int, halo: int) -> DataFrame:
    """Cells within ``halo`` cells of the given tiles (tx, ty), which hold every path of so many steps that begins there."""
    held = cells.withColumns({"tx": F.floor((F.col("x") - 1) / tile).cast("int"), "ty": F.floor((F.col("y") - 1) / tile).cast("int")})
    wanted = tiles.select("map_id", "tx", "ty", F.explode(_around(-(-halo // tile))).alias("o")).select("map_id", (F.col("tx") + F.col("o.a")).alias("tx"), (F.col("ty") + F.col("o.b")).alias("ty")).distinct()
    return held.join(wanted, ["map_id", "tx", "ty"], "left_semi").select("map_id", "x", "y", "z")


def pyramid(cells: DataFrame, tile: int, levels: int) -> list[DataFrame]:
    """Zone maps of tiles with sides tile, 2 tile, 4 tile, ...: each level aggregates the one below, not the map."""
    out = [cut(tile_stats(cells, tile))]
    for _ in range(levels - 1):
        up = out[-1].groupBy("map_id", F.floor(F.col("tx") / 2).cast("int").alias("tx"), F.floor(F.col("ty") / 2).cast("int").alias("ty"))
        out.append(cut(up.agg(F.min("s_min").alias("s_min"), F.max("s_max").alias("s_max"), F.sum("n_segments").alias("n_segments"))))
    return out


def pyramid_tiles(levels: list[DataFrame], slopes: list[float], delta_s: float, tile: int) -> DataFrame:
    """Finest tiles in which an answer may begin, found from the coarsest level down.

    The neighbourhood of a coarse tile holds those of all its parts, so a part is
    possible only where the whole is: the result is that of the finest level
    alone, but finer levels are read around the survivors only.
    """
    left = None
    for n in range(len(levels) - 1, -1, -1):
        if left is not None:
            halves = F.array(*[F.struct(F.lit(a).alias("a"), F.lit(b).alias("b")) for a in (0, 1) for b in (0, 1)])
            left = left.select("map_id", "tx", "ty", F.explode(halves).alias("o")).select("map_id", (F.col("tx") * 2 + F.col("o.a")).alias("tx"), (F.col("ty") * 2 + F.col("o.b")).alias("ty"))
        left = possible_tiles(levels[n], slopes, delta_s, tile << n, left)
    return left


def chunk_tiles(cells: DataFrame, tile: int) -> DataFrame:
    """Dense row-major chunks of heights, NaN for voids (storage form at scale)."""
    tx, ty = tile_of(F.col("x"), F.col("y"), tile)
    at = F.pmod(F.col("x") - 1, F.lit(tile)) * tile + F.pmod(F.col("y") - 1, F.lit(tile))
    packed = cells.groupBy("map_id", tx, ty).agg(F.map_from_entries(F.collect_list(F.struct(at.cast("int"), F.col("z")))).alias("m"))
    dense = F.transform(F.sequence(F.lit(0), F.lit(tile * tile - 1)), lambda i: F.coalesce(F.col("m")[i], F.lit(float("nan"))))
    return packed.select("map_id", "tx", "ty", (F.col("tx") * tile + 1).alias("x0"), (F.col("ty") * tile + 1).alias("y0"), F.lit(tile).alias("nx"), F.lit(tile).alias("ny"), dense.alias("z"))
