"""Methods that the search is compared with: slope index, path points, shape scan, enumeration."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from terratrace.functions.steps import pack
from terratrace.model import SLACK, Query, QueryOptions
from terratrace.operators.search import finalise
from terratrace.operators.terrain import segments


def build_segment_index(cells: DataFrame, path: str | None = None, partitions: int | None = None) -> DataFrame:
    """All directed segments in order of slope; as Parquet, row-group ranges play the tree's descent."""
    seg = segments(cells).select("map_id", pack(F.col("x0"), F.col("y0")).alias("a"), pack(F.col("x1"), F.col("y1")).alias("b"), "slope", "len")
    ordered = (seg.repartitionByRange(partitions, "slope") if partitions else seg.repartitionByRange("slope")).sortWithinPartitions("slope")
    if path is None:
        return ordered
    ordered.write.mode("overwrite").parquet(path)
    return cells.sparkSession.read.parquet(path)


def segment_index_query(index: DataFrame, cells: DataFrame, query: Query, per_segment: str = "share") -> DataFrame:
    """k range look-ups joined end to start, then the length test.

    With "share" each step may err by delta_s / k: a subset of the answers.  With
    "full" each may err by delta_s and the sums are tested: complete and dear.
    """
    if per_segment not in ("share", "full"):
        raise ValueError(f"unknown per_segment {per_segment}")
    width = query.delta_s / query.k if per_segment == "share" else query.delta_s
    part = None
    for i, (s, ln) in enumerate(query.steps):
        hits = index.where(F.col("slope").between(s - width - SLACK, s + width + SLACK)).select("map_id", "a", "b", F.abs(F.col("slope") - s).alias("es"), F.abs(F.col("len") - ln).alias("el"))
        if part is None:
            part = hits.select("map_id", F.array("a", "b").alias("cells"), F.col("b").alias("tail"), F.col("es").alias("d_s"), F.col("el").alias("d_l"))
        else:
            part = part.join(hits.withColumnRenamed("a", "tail"), ["map_id", "tail"]).select("map_id", F.concat("cells", F.array("b")).alias("cells"), F.col("b").alias("tail"), (F.col("d_s") + F.col("es")).alias("d_s"), (F.col("d_l") + F.col("el")).alias("d_l"))
        if per_segment == "full":
            part = part.where(F.col("d_s") <= query.delta_s + SLACK)
        if i == query.k - 1:
            part = part.where((F.col("d_s") <= query.delta_s + SLACK) & (F.col("d_l") <= query.delta_l + SLACK))
    return finalise(part.select("map_id", "cells", "d_s", "d_l"), cells, query, QueryOptions())


def enumerate_paths(cells: DataFrame, k: int) -> DataFrame:
    """All walks of k steps with their profiles; only for tiny maps (cells times up to 8**k rows)."""
    seg = segments(cells).select("map_id", pack(F.col("x0"), F.col("y0")).alias("tail"), pack(F.col("x1"), F.col("y1")).alias("b"), "slope", "len")
    out = cells.select("map_id", pack(F.col("x"), F.col("y")).alias("tail"), F.array(pack(F.col("x"), F.col("y"))).alias("cells"), F.array().cast("array<double>").alias("s"), F.array().cast("array<double>").alias("l"))
    for _ in range(k):
        out = out.join(seg, ["map_id", "tail"]).select("map_id", F.col("b").alias("tail"), F.concat("cells", F.array("b")).alias("cells"), F.concat("s", F.array("slope")).alias("s"), F.concat("l", F.array("len")).alias("l"))
    return out.drop("tail")


def build_path_index(cells: DataFrame, k: int) -> DataFrame:
    """Every walk as a point of 2k dimensions."""
    return enumerate_paths(cells, k).select("map_id", "cells", F.concat("s", "l").alias("point"), F.col("s")[0].alias("first_slope"))


def path_index_query(index: DataFrame, cells: DataFrame, query: Query) -> DataFrame:
    """Box test in each dimension, then the two sums."""
    box = reduce(lambda a, b: a & b, [F.abs(F.col("point")[i] - s) <= query.delta_s + SLACK for i, (s, _) in enumerate(query.steps)] + [F.abs(F.col("point")[query.k + i] - ln) <= query.delta_l + SLACK for i, (_, ln) in enumerate(query.steps)])
    near = index.where(F.col("first_slope").between(query.steps[0][0] - query.delta_s - SLACK, query.steps[0][0] + query.delta_s + SLACK)).where(box)
    return finalise(near.select("map_id", "cells", F.lit(0.0).alias("d_s"), F.lit(0.0).alias("d_l")), cells, query, QueryOptions())


def enumerate_pruned(cells: DataFrame, query: Query) -> DataFrame:
    """Enumeration that drops walks whose running sums exceed a tolerance."""
    seg = segments(cells).select("map_id", pack(F.col("x0"), F.col("y0")).alias("tail"), pack(F.col("x1"), F.col("y1")).alias("b"), "slope", "len")
    out = cells.select("map_id", pack(F.col("x"), F.col("y")).alias("tail"), F.array(pack(F.col("x"), F.col("y"))).alias("cells"), F.lit(0.0).alias("d_s"), F.lit(0.0).alias("d_l"))
    for s, ln in query.steps:
        out = out.join(seg, ["map_id", "tail"]).select("map_id", F.col("b").alias("tail"), F.concat("cells", F.array("b")).alias("cells"), (F.col("d_s") + F.abs(F.col("slope") - s)).alias("d_s"), (F.col("d_l") + F.abs(F.col("len") - ln)).alias("d_l"))
        out = out.where((F.col("d_s") <= query.delta_s + SLACK) & (F.col("d_l") <= query.delta_l + SLACK))
    return finalise(out.drop("tail"), cells, query, QueryOptions())


def template_scan(cells: DataFrame, moves: list[tuple[int, int]], query: Query) -> DataFrame:
    """A known x-y shape laid on every anchor: map_id, x, y, d_s of anchors within delta_s.

    Each cell is sent to the anchors that would see it as point i of the shape; a
    count of k + 1 points guards borders and voids.
    """
    shape, x, y = [(0, 0)], 0, 0
    for dx, dy in moves:
        x, y = x + dx, y + dy
        shape.append((x, y))
    points = F.array(*[F.struct(F.lit(i).alias("i"), F.lit(a).alias("dx"), F.lit(b).alias("dy")) for i, (a, b) in enumerate(shape)])
    seen = cells.select("map_id", "x", "y", "z", F.explode(points).alias("p"))
    anchored = seen.groupBy("map_id", (F.col("x") - F.col("p.dx")).alias("ax"), (F.col("y") - F.col("p.dy")).alias("ay")).agg(F.array_sort(F.collect_list(F.struct(F.col("p.i").alias("i"), "z"))).alias("h"))
    full = anchored.where(F.size("h") == len(shape))
    total = F.lit(0.0)
    for i, (s, ln) in enumerate(query.steps):
        total = total + F.abs((F.col("h")[i]["z"] - F.col("h")[i + 1]["z"]) / ln - s)
    return full.select("map_id", F.col("ax").alias("x"), F.col("ay").alias("y"), total.alias("d_s")).where(F.col("d_s") <= query.delta_s + SLACK)


def count_walks(cells: DataFrame, k: int) -> DataFrame:
    """Exact number of walks of 0..k steps, by counting per end cell."""
    seg = segments(cells).select("map_id", pack(F.col("x0"), F.col("y0")).alias("cell"), pack(F.col("x1"), F.col("y1")).alias("b"))
    now = cells.select("map_id", pack(F.col("x"), F.col("y")).alias("cell"), F.lit(1).cast("bigint").alias("n"))
    out = now.groupBy("map_id").agg(F.lit(0).alias("k"), F.sum("n").alias("n_walks"))
    for i in range(1, k + 1):
        now = now.join(seg, ["map_id", "cell"]).groupBy("map_id", F.col("b").alias("cell")).agg(F.sum("n").alias("n"))
        out = out.unionByName(now.groupBy("map_id").agg(F.lit(i).alias("k"), F.sum("n").alias("n_walks")))
    return out


def walk_bound(n_rows: int, n_cols: int, k: int) -> int:
    return n_rows * n_cols * 8**k
