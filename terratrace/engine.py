"""One object for the usual calls: named maps, queries, baselines, registration, traces."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from terratrace.functions.udfs import register_functions
from terratrace.model import Query, QueryOptions, validate_map
from terratrace.operators import baselines, measures, registration, scoring, search, terrain
from terratrace.operators.lineage import cut


class ProfileEngine:
    """Named maps of a session and what can be asked of them."""

    def __init__(self, spark: SparkSession):
        self.spark, self.maps, self.adjacency = spark, {}, {}
        register_functions(spark)

    def register_map(self, name: str, cells: DataFrame, validate: bool = True) -> ProfileEngine:
        """Names a map and makes it a view; a map with faults is refused."""
        self.maps[name] = validate_map(cells) if validate else cells
        cells.createOrReplaceTempView(name)
        return self

    def precompute(self, name: str) -> DataFrame:
        """Stores the adjacency of a map once; later queries reuse it."""
        self.adjacency[name] = cut(terrain.precompute(self.maps[name]))
        return self.adjacency[name]

    def tile(self, name: str, tile: int) -> DataFrame:
        return terrain.chunk_tiles(self.maps[name], tile)

    def query(self, name: str, queries: list[Query], opts: QueryOptions | None = None) -> DataFrame:
        opts = opts or QueryOptions(strategy="tiled")
        if opts.strategy == "frontier" and name in self.adjacency and len(queries) == 1:
            return search.profile_query(self.maps[name], queries[0], opts, self.adjacency[name])
        return search.profile_queries(self.maps[name], queries, opts)

    def explain_query(self, name: str, query: Query) -> DataFrame:
        """Cells over the threshold after each step of both passes."""
        return measures.candidate_trace(self.maps[name], query)

    def baseline(self, kind: str, name: str, query: Query) -> DataFrame:
        cells = self.maps[name]
        if kind in ("index", "index_full"):
            return baselines.segment_index_query(baselines.build_segment_index(cells), cells, query, "full" if kind == "index_full" else "share")
        if kind == "points":
            return baselines.path_index_query(baselines.build_path_index(cells, query.k), cells, query)
        if kind == "enumerate":
            return baselines.enumerate_pruned(cells, query)
        raise ValueError(f"unknown baseline {kind}")

    def register_submap(self, name: str, sub: DataFrame, height: int, width: int, n_points: int, delta_s: float, delta_l: float) -> DataFrame:
        return registration.register_map(self.maps[name], sub, height, width, n_points, delta_s, delta_l)

    def model_trace(self, name: str, query: Query) -> list[tuple[int, float, float]]:
        """Step, normaliser and least probability of each step."""
        cells = self.maps[name]
        return scoring.model_trace(cells, terrain.adjacency_on_the_fly(cells), query)[1]
