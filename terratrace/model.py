"""Schemas, query options, and the link between tolerances and score thresholds."""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

STEP = "struct<s:double,l:double>"
MAP_SCHEMA = "map_id string, x int, y int, z double"
QUERY_SCHEMA = "query_id string, seg array<struct<s:double,l:double>>, delta_s double, delta_l double, b_s double, b_l double"
#: Sums and costs are compared with this slack; answers are decided by sums in path order.
SLACK = 1e-9
#: Largest step error that counts as zero when a tolerance is zero.
EPS = 1e-9
#: Queries are broadcast with their profiles; more than this many steps in all is refused.
MAX_BROADCAST_STEPS = 2_000_000


@dataclass(frozen=True)
class Query:
    """One profile query; a scale that is not given is ten times its tolerance."""

    query_id: str
    steps: tuple[tuple[float, float], ...]
    delta_s: float
    delta_l: float
    b_s: float | None = None
    b_l: float | None = None
    mult: float = 10.0

    @property
    def k(self) -> int:
        return len(self.steps)

    def scales(self) -> tuple[float, float]:
        """Scales in use; a zero tolerance has none (0), its steps are held to EPS instead."""
        s = (self.b_s or self.mult * self.delta_s) if self.delta_s > 0 else 0.0
        ln = (self.b_l or self.mult * self.delta_l) if self.delta_l > 0 else 0.0
        return s, ln

    def prefix(self, k: int) -> Query:
        return Query(f"{self.query_id}_k{k}", self.steps[:k], self.delta_s, self.delta_l, self.b_s, self.b_l, self.mult)

    def reversed(self) -> Query:
        """The query whose answers are this one's answers walked backwards: order and slope signs turn."""
        return Query(self.query_id, tuple((-s, ln) for s, ln in reversed(self.steps)), self.delta_s, self.delta_l, self.b_s, self.b_l, self.mult)


@dataclass(frozen=True)
class QueryOptions:
    """How a query is run; every setting gives the same answers."""

    strategy: str = "frontier"  # frontier, single_phase, tiled, auto
    scorer: str = "laplace"  # laplace, gaussian, chebyshev
    assembly: str = "reversed"  # reversed, forward
    precomputed: bool = True
    selective: bool = False
    tile: int = 64
    switch_frac: float = 0.1
    separate: bool = False  # prune by the two sums on their own too
    remaining: bool = False  # prune partial paths by what the rest must cost
    cut_early: bool = True
    checkpoint_every: int = 8
    path_block: int = 65_536  # partial paths that a tile grows at a time
    simple_only: bool = False


@dataclass
class Scorer:
    """How step errors make a path cost, and the cost that the tolerances allow."""

    name: str
    query: Query
    b: tuple[float, float] = field(init=False)

    def __post_init__(self) -> None:
        if self.name not in ("laplace", "gaussian", "chebyshev"):
            raise ValueError(f"unknown scorer {self.name}")
        self.b = self.query.scales()

    def threshold(self) -> float:
        """Every path within both tolerances costs at most this, after any number of steps."""
        s = self.query.delta_s / self.b[0] if self.b[0] else 0.0
        ln = self.query.delta_l / self.b[1] if self.b[1] else 0.0
        return {"laplace": s + ln, "gaussian": s * s + ln * ln, "chebyshev": max(s, ln)}[self.name]

    def extend(self, cost, err_s, err_l, absolute=F.abs, greatest=F.greatest):
        """Cost after one more step with these errors (columns, or arrays with NumPy functions)."""
        s = absolute(err_s) / self.b[0] if self.b[0] else 0.0 * err_s
        ln = absolute(err_l) / self.b[1] if self.b[1] else 0.0 * err_l
        if self.name == "laplace":
            return cost + s + ln
        if self.name == "gaussian":
            return cost + s * s + ln * ln
        return greatest(cost, s, ln)

    def admits(self, err_s, err_l, absolute=F.abs):
        """The step condition of zero tolerances; None where there is none."""
        out = None
        for delta, err in ((self.query.delta_s, err_s), (self.query.delta_l, err_l)):
            if delta <= 0:
                ok = absolute(err) <= EPS
                out = ok if out is None else out & ok
        return out


def queries_frame(spark: SparkSession, queries: list[Query]) -> DataFrame:
    rows = [(q.query_id, [tuple(s) for s in q.steps], q.delta_s, q.delta_l, *q.scales()) for q in queries]
    return spark.createDataFrame(rows, QUERY_SCHEMA)


def queries_from_frame(frame: DataFrame) -> list[Query]:
    """Queries of a table; profiles are literals of the plan, so their total size is checked first."""
    steps = frame.agg(F.coalesce(F.sum(F.size("seg")), F.lit(0))).first()[0]
    if steps > MAX_BROADCAST_STEPS:
        raise ValueError(f"{steps} profile steps in one batch; split it into batches of {MAX_BROADCAST_STEPS}")
    return [Query(r.query_id, tuple((s.s, s.l) for s in r.seg), r.delta_s, r.delta_l, r.b_s, r.b_l) for r in frame.orderBy("query_id").collect()]


def validate_map(cells: DataFrame) -> DataFrame:
    """The map, or an error naming what is wrong with it: nulls, coordinates below 1, duplicate cells."""
    bad = cells.agg(
        F.count_if(F.col("z").isNull() | F.col("x").isNull() | F.col("y").isNull()).alias("nulls"),
        F.count_if((F.col("x") < 1) | (F.col("y") < 1)).alias("low"),
    ).first()
    twice = cells.groupBy("map_id", "x", "y").count().where("count > 1").limit(1).count()
    if bad.nulls or bad.low or twice:
        raise ValueError(f"map has {bad.nulls} null cells, {bad.low} coordinates below 1, {'some' if twice else 'no'} duplicate cells")
    return cells

