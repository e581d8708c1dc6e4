"""Which form of the query to run, from two numbers of the map."""

from __future__ import annotations

from dataclasses import replace

from pyspark.sql import DataFrame

from terratrace.model import Query, QueryOptions

#: Maps up to this many cells with a selective first step run as joins.
FRONTIER_CELLS = 2_000_000
FRONTIER_SHARE = 0.5


def choose(cells: DataFrame, query: Query, opts: QueryOptions) -> QueryOptions:
    """Frontier for selective queries on small maps, otherwise tiles of at least eight times the halo."""
    from terratrace.operators.search import adjacency, initial_state, propagate

    n = cells.count()
    if n <= FRONTIER_CELLS:
        passing = propagate(initial_state(cells), adjacency(cells, opts), query, 1, opts).count()
        if passing <= FRONTIER_SHARE * max(n, 1):
            return replace(opts, strategy="frontier")
    return replace(opts, strategy="tiled", tile=max(opts.tile, 8 * query.k))


def plan_text(df: DataFrame, mode: str = "formatted") -> str:
    """The plan as text, for assertions on pushdown, broadcasts and Cartesian products."""
    return df._sc._jvm.PythonSQLUtils.explainString(df._jdf.queryExecution(), mode)


def plan_report(df: DataFrame) -> dict[str, int]:
    """How often each costly operator stands in the plan."""
    text = plan_text(df, "simple")
    return {name: text.count(name) for name in ("Exchange", "BroadcastHashJoin", "SortMergeJoin", "CartesianProduct", "BroadcastNestedLoopJoin", "Window", "MapInArrow", "FlatMapGroups")}
