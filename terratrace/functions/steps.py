"""Scalar and array functions: steps, profiles, distances, path keys.  All are JVM expressions."""

from __future__ import annotations

import math

from pyspark.sql import Column
from pyspark.sql import functions as F

ROOT2 = math.sqrt(2.0)
#: The eight moves of a cell (dx, dy), in lexicographic order.
MOVES = [(dx, dy) for dx in (-1, 0, 1) for dy in (-1, 0, 1) if (dx, dy) != (0, 0)]


def move_length(dx: int, dy: int) -> float:
    return ROOT2 if dx and dy else 1.0


def pack(x: Column, y: Column) -> Column:
    """One long for a cell."""
    return F.shiftleft(x.cast("bigint"), 32) + y.cast("bigint")


def cell_x(cell: Column) -> Column:
    return F.shiftright(cell, 32).cast("int")


def cell_y(cell: Column) -> Column:
    return cell.bitwiseAND(F.lit(0xFFFFFFFF)).cast("int")


def slope(z_from: Column, z_to: Column, length: Column) -> Column:
    """Start height less end height over projected length: positive is downhill."""
    return (z_from - z_to) / length


def step_length(dx: Column, dy: Column) -> Column:
    return F.when((dx != 0) & (dy != 0), F.sqrt(F.lit(2.0))).otherwise(F.lit(1.0))


def projected_length(travelled: Column, dz: Column) -> Column:
    """Horizontal length of a step given its length in space; null where that is shorter than the climb."""
    return F.when(travelled >= F.abs(dz), F.sqrt(travelled * travelled - dz * dz))


def profile_of(points: Column) -> Column:
    """Profile (array of (s, l)) of an array of points (x, y, z)."""
    follow = F.slice(points, 2, F.greatest(F.size(points) - 1, F.lit(0)))

    def step(a, b):
        length = step_length(b["x"] - a["x"], b["y"] - a["y"])
        return F.when(b.isNotNull(), F.named_struct(F.lit("s"), slope(a["z"], b["z"], length), F.lit("l"), length))

    return F.filter(F.zip_with(points, follow, step), lambda v: v.isNotNull())


def prefix(profile: Column, i) -> Column:
    return F.slice(profile, 1, i)


def reverse_profile(profile: Column) -> Column:
    """The profile of the path walked backwards."""
    return F.reverse(F.transform(profile, lambda v: F.named_struct(F.lit("s"), -v["s"], F.lit("l"), v["l"])))


def reverse_path(points: Column) -> Column:
    return F.reverse(points)


def _sum(array: Column) -> Column:
    return F.aggregate(array, F.lit(0.0), lambda acc, v: acc + v)


def _distance(u: Column, v: Column, name: str) -> Column:
    return F.when(F.size(u) == F.size(v), _sum(F.zip_with(u, v, lambda a, b: F.abs(a[name] - b[name]))))


def slope_distance(u: Column, v: Column) -> Column:
    """Sum of absolute slope differences; null for profiles of unequal size."""
    return _distance(u, v, "s")


def length_distance(u: Column, v: Column) -> Column:
    return _distance(u, v, "l")


def matches(u: Column, q: Column, delta_s, delta_l, slack: float = 1e-9) -> Column:
    return (slope_distance(u, q) <= delta_s + slack) & (length_distance(u, q) <= delta_l + slack)


def weighted_distance(u: Column, q: Column, b_s, b_l) -> Column:
    """The order of paths: the smaller, the better."""
    return slope_distance(u, q) / b_s + length_distance(u, q) / b_l


def transition(s: Column, length: Column, s_q, l_q, b_s, b_l) -> Column:
    """Product of two Laplace weights of the step errors."""
    return F.exp(-F.abs(s - s_q) / b_s) / (2 * b_s) * F.exp(-F.abs(length - l_q) / b_l) / (2 * b_l)


def posterior(d_s: Column, d_l: Column, prior, alphas: float, b_s: float, b_l: float, k: int) -> Column:
    """Closed form of a cell's probability from the distances of its best path."""
    return F.lit(prior * alphas * (1 / (4 * b_s * b_l)) ** k) * F.exp(-d_s / b_s - d_l / b_l)


def is_walk(points: Column) -> Column:
    """Whether consecutive points are neighbours (a cell is not its own neighbour)."""
    follow = F.slice(points, 2, F.greatest(F.size(points) - 1, F.lit(0)))
    near = F.zip_with(points, follow, lambda a, b: b.isNull() | (F.greatest(F.abs(a["x"] - b["x"]), F.abs(a["y"] - b["y"])) == 1))
    return F.forall(near, lambda v: v)


def is_simple(points: Column) -> Column:
    """Whether no cell comes twice."""
    return F.size(F.array_distinct(F.transform(points, lambda p: F.struct(p["x"], p["y"])))) == F.size(points)


def path_key(points: Column) -> Column:
    return F.array_join(F.transform(points, lambda p: F.concat_ws(":", p["x"].cast("string"), p["y"].cast("string"))), ">")


def chain_code(points: Column) -> Column:
    """Moves as digits 0-7 (index in MOVES)."""
    follow = F.slice(points, 2, F.greatest(F.size(points) - 1, F.lit(0)))

    def digit(a, b):
        at = (b["x"] - a["x"] + 1) * 3 + (b["y"] - a["y"] + 1)
        return F.when(b.isNull(), F.lit("")).otherwise((at - (at > 4).cast("int")).cast("string"))

    return F.array_join(F.zip_with(points, follow, digit), "")


def true_distance(profile: Column) -> Column:
    """Length travelled in space."""
    return _sum(F.transform(profile, lambda v: F.sqrt(v["l"] * v["l"] + (v["s"] * v["l"]) * (v["s"] * v["l"]))))


def heading(dx: Column, dy: Column) -> Column:
    """Compass bearing of a move in degrees, 0 along growing x."""
    return F.pmod(F.degrees(F.atan2(dy.cast("double"), dx.cast("double"))) + 360, F.lit(360.0))
