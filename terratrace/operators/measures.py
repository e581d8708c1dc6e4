"""Cost and accuracy measures of queries."""

from __future__ import annotations

import time

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from terratrace.model import Query, QueryOptions
from terratrace.operators import search
from terratrace.operators.lineage import cut


def candidate_trace(cells: DataFrame, query: Query, opts: QueryOptions | None = None) -> DataFrame:
    """Cells over the threshold after each step of both passes: phase, i, n."""
    opts = opts or QueryOptions()
    adj = search.adjacency(cells, opts)
    states = search.phase1(cells, adj, query, QueryOptions(**{**opts.__dict__, "strategy": "single_phase"}))
    ends = cut(states[-1].select("map_id", "cell"))
    sets = search.phase2(ends, adj, query, opts)
    rows = [df.agg(F.lit(phase).alias("phase"), F.lit(i).alias("i"), F.count(F.lit(1)).alias("n")) for phase, group in ((1, states), (2, sets)) for i, df in enumerate(group)]
    out = rows[0]
    for r in rows[1:]:
        out = out.unionByName(r)
    return out


def assembly_trace(cells: DataFrame, query: Query, order: str, opts: QueryOptions | None = None) -> DataFrame:
    """Partial paths before and after each assembly step: i, n."""
    opts = QueryOptions(**{**(opts or QueryOptions()).__dict__, "assembly": order, "checkpoint_every": 1})
    adj = search.adjacency(cells, opts)
    ends = cut(search.phase1(cells, adj, query, opts)[-1].select("map_id", "cell"))
    sets = search.phase2(ends, adj, query, opts)
    sizes: list[DataFrame] = []
    search.assemble(sets, query, opts, sizes)
    first = sets[query.k] if order == "reversed" else sets[0]
    out = first.agg(F.lit(0).alias("i"), F.count(F.lit(1)).alias("n"))
    for i, part in enumerate(sizes, 1):
        out = out.unionByName(part.agg(F.lit(i).alias("i"), F.count(F.lit(1)).alias("n")))
    return out


def recall(found: DataFrame, truth: DataFrame) -> DataFrame:
    """Answers found, true answers, and their ratio (null without answers)."""
    t = truth.select("path_key").distinct().withColumn("t", F.lit(1))
    f = found.select("path_key").distinct().withColumn("f", F.lit(1))
    both = t.join(f, "path_key", "left")
    return both.agg(F.count("f").alias("n_found"), F.count("t").alias("n_true")).withColumn("recall", F.when(F.col("n_true") > 0, F.col("n_found") / F.col("n_true")))


def false_positive_rate(ends: DataFrame, answers: DataFrame) -> DataFrame:
    """Share of possible end cells (x, y) at which no answer ends."""
    true = answers.select(F.element_at("pts", -1).alias("p")).select(F.col("p.x").alias("x"), F.col("p.y").alias("y")).distinct().withColumn("hit", F.lit(1))
    return ends.join(true, ["x", "y"], "left").agg(F.count(F.lit(1)).alias("n_ends"), F.count("hit").alias("n_true")).withColumn("fp_rate", 1 - F.col("n_true") / F.col("n_ends"))


def timed(df: DataFrame) -> float:
    """Seconds to compute all rows (nothing is written)."""
    t = time.perf_counter()
    df.write.format("noop").mode("overwrite").save()
    return time.perf_counter() - t


def phase_times(cells: DataFrame, query: Query, opts: QueryOptions | None = None) -> dict[str, float]:
    """Seconds of each part of the relational query on its own."""
    opts = opts or QueryOptions()
    adj = search.adjacency(cells, opts)
    t0 = time.perf_counter()
    ends = cut(search.phase1(cells, adj, query, opts)[-1].select("map_id", "cell"))
    t1 = time.perf_counter()
    sets = search.phase2(ends, adj, query, opts, cells.count() if opts.selective else None)
    t2 = time.perf_counter()
    search.assemble(sets, query, opts).write.format("noop").mode("overwrite").save()
    return {"phase1_s": t1 - t0, "phase2_s": t2 - t1, "assembly_s": time.perf_counter() - t2}


def linear_fit(points: DataFrame, x: str, y: str) -> DataFrame:
    """Slope, R squared and correlation of y on x."""
    return points.agg(F.regr_slope(y, x).alias("slope"), F.regr_r2(y, x).alias("r2"), F.corr(x, y).alias("corr"))


def exponential_fit(points: DataFrame, x: str, y: str) -> DataFrame:
    """The same of ln y on x, over positive y."""
    return linear_fit(points.where(F.col(y) > 0).withColumn("_ln", F.log(F.col(y).cast("double"))), x, "_ln")


def match_heatmap(paths: DataFrame, tile: int) -> DataFrame:
    """Answers that touch each tile."""
    at = paths.select("path_key", F.explode("pts").alias("p")).select("path_key", F.floor((F.col("p.x") - 1) / tile).alias("tx"), F.floor((F.col("p.y") - 1) / tile).alias("ty"))
    return at.distinct().groupBy("tx", "ty").agg(F.count(F.lit(1)).alias("n_paths"))
