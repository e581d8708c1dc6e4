"""Python and SQL function surface: for SQL users and for comparison; no query needs them for its result."""

from __future__ import annotations

import math
from collections.abc import Iterator

import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from terratrace.functions.steps import MOVES


@F.pandas_udf(T.DoubleType())
def profile_distance(u: pd.Series, q: pd.Series) -> pd.Series:
    """Sum of absolute slope differences of two arrays of slopes (Arrow batches); null for unequal sizes."""
    return pd.Series([sum(abs(a - b) for a, b in zip(x, y)) if len(x) == len(y) else None for x, y in zip(u, q)])


@F.pandas_udf(T.StringType())
def shape_signature(move: pd.Series) -> str:
    """Chain code of a path from its (position, dx, dy) packed as position * 100 + index of the move."""
    return "".join(str(int(v) % 100) for v in sorted(move))


@F.udtf(returnType="i: int, s: double, l: double")
class ProfileSegments:
    """Steps of an array of points (x, y, z) as rows."""

    def eval(self, points) -> Iterator[tuple]:
        for i, (a, b) in enumerate(zip(points or [], (points or [])[1:]), 1):
            length = math.sqrt(2.0) if a["x"] != b["x"] and a["y"] != b["y"] else 1.0
            yield i, (a["z"] - b["z"]) / length, length


@F.udtf(returnType="i: int, x: int, y: int")
class Walk:
    """Cells of a walk from (x, y) along a chain code."""

    def eval(self, x: int, y: int, moves: str) -> Iterator[tuple]:
        yield 0, x, y
        for i, c in enumerate(moves or "", 1):
            dx, dy = MOVES[int(c)]
            x, y = x + dx, y + dy
            yield i, x, y


SQL_FUNCTIONS = {
    "step_length(dx INT, dy INT) RETURNS DOUBLE": "CASE WHEN dx <> 0 AND dy <> 0 THEN sqrt(2.0D) ELSE 1.0D END",
    "step_slope(z0 DOUBLE, z1 DOUBLE, len DOUBLE) RETURNS DOUBLE": "(z0 - z1) / len",
    "step_cost(slope DOUBLE, len DOUBLE, s DOUBLE, l DOUBLE, b_s DOUBLE, b_l DOUBLE) RETURNS DOUBLE": "abs(slope - s) / b_s + abs(len - l) / b_l",
}


def register_functions(spark: SparkSession) -> None:
    """SQL names: step_length, step_slope, step_cost (optimizer-transparent), profile_segments, walk (table functions)."""
    for head, body in SQL_FUNCTIONS.items():
        spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION {head} RETURN {body}")
    spark.udtf.register("profile_segments", ProfileSegments)
    spark.udtf.register("walk", Walk)
    spark.udf.register("profile_distance", profile_distance)
    spark.udf.register("shape_signature", shape_signature)
