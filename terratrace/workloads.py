"""Query profiles and tolerances of the experiments, over the fixture maps."""

from __future__ import annotations

import math

from pyspark.sql import DataFrame, SparkSession

from terratrace.model import Query
from terratrace.operators.lineage import cut
from terratrace.operators.registration import walk_query
from terratrace.sources.maps import fixture_map, scale_of

#: Moves of the sampled walks, repeated cyclically.
WALK_MOVES = [(1, 0), (1, 1), (0, 1), (1, 0), (-1, 1), (0, 1), (1, 1)]
#: First cells by number of documents scale.
STARTS = {
    "EVT3": {"0.001": (21, 7), "0.01": (51, 45), "0.1": (201, 120)},
    "EVT1": {"0.001": (21, 7), "0.01": (51, 45), "0.1": (201, 120)},
    "ORD2": {"0.001": (16, 20), "0.01": (61, 57), "0.1": (201, 182)},
    "LIQ": {"0.001": (51, 1), "0.01": (101, 45), "0.1": (251, 95)},
    "EMB": {"0.001": (251, 27), "0.01": (251, 27), "0.1": (1001, 27)},
}
#: Mean absolute height step along x.
SIGMA = {
    "EVT1": {"0.001": 49.2907, "0.01": 49.1946, "0.1": 49.5769},
    "EVT3": {"0.001": 2.6464, "0.01": 2.8414, "0.1": 2.9756},
    "ORD2": {"0.001": 0.7910, "0.01": 0.7340, "0.1": 0.7330},
    "LIQ": {"0.001": 7.3945, "0.01": 10.7482, "0.1": 7.3693},
    "EMB": {"0.001": 0.1410, "0.01": 0.1407, "0.1": 0.1408},
}
#: A profile that was not sampled from a map.
RANDOM_SLOPES = [1.5, -3.0, 0.5, 2.0, -1.0, -2.5, 4.0]
RANDOM_DIAGONAL = [False, True, False, False, True, False, False]
FRACTIONS = [0.1, 0.2, 0.3, 0.4, 0.5, 0.6]
K_SERIES = [7, 11, 15, 19, 23]
#: Registration: lowest corner of the 20 x 20 sub-map.
CORNERS = {"0.001": (5, 3), "0.01": (34, 34), "0.1": (134, 84)}


def delta(name: str, scale: str, f: float) -> float:
    """A tolerance of f times the map's roughness, frozen at four decimals."""
    return round(f * SIGMA[name][scale], 4)


def walk_cells(start: tuple[int, int], k: int) -> list[tuple[int, int]]:
    out, (x, y) = [start], start
    for i in range(k):
        dx, dy = WALK_MOVES[i % len(WALK_MOVES)]
        x, y = x + dx, y + dy
        out.append((x, y))
    return out


def random_query(delta_s: float, delta_l: float) -> Query:
    return Query("random", tuple((s, math.sqrt(2.0) if d else 1.0) for s, d in zip(RANDOM_SLOPES, RANDOM_DIAGONAL)), delta_s, delta_l)


class Workload:
    """A map with its sampled query; the map is written once for each session and folder."""

    _maps: dict[tuple, DataFrame] = {}

    def __init__(self, spark: SparkSession, sf_dir: str, name: str):
        self.spark, self.sf_dir, self.name, self.scale = spark, sf_dir, name, scale_of(spark, sf_dir, name)
        key = (spark.sparkContext.applicationId, sf_dir, name)
        if key not in self._maps:
            self._maps[key] = cut(fixture_map(spark, sf_dir, name))
        self.cells = self._maps[key]

    def walk(self, k: int) -> list[tuple[int, int]]:
        return walk_cells(STARTS[self.name][self.scale], k)

    def query(self, k: int = 7, f: float = 1.0, delta_l: float = 0.5, delta_s: float | None = None) -> Query:
        d = delta(self.name, self.scale, f) if delta_s is None else delta_s
        return walk_query(self.cells, self.walk(k), f"{self.name}_k{k}", d, delta_l)
