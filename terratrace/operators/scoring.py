"""The probabilistic reading of the score: priors, weights, normalisers, posteriors, thresholds.

Reporting only: answers need the cost form, which has no normaliser and cannot underflow.
"""

from __future__ import annotations

import math

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from terratrace.functions.steps import cell_x, cell_y, pack, transition
from terratrace.model import Query
from terratrace.operators.lineage import cut


def uniform_prior(cells: DataFrame) -> DataFrame:
    """Probability 1 / cells everywhere."""
    n = cells.groupBy("map_id").agg(F.count(F.lit(1)).alias("n"))
    return cells.join(F.broadcast(n), "map_id").select("map_id", pack(F.col("x"), F.col("y")).alias("cell"), (1.0 / F.col("n")).alias("p"))  # one row a map


def restricted_prior(cells: DataFrame) -> DataFrame:
    """Probability 1 / size on a set of cells (map_id, cell); all others are absent, that is 0."""
    n = cells.groupBy("map_id").agg(F.count(F.lit(1)).alias("n"))
    return cells.join(F.broadcast(n), "map_id").select("map_id", "cell", (1.0 / F.col("n")).alias("p"))


def posterior_step(state: DataFrame, adj: DataFrame, s: float, ln: float, b_s: float, b_l: float) -> tuple[DataFrame, float]:
    """Best-predecessor scores after one step, normalised to sum 1, and the multiplier used.

    Cells without any predecessor are absent.  ``from`` is the best predecessor,
    the smallest cell among equals.
    """
    moved = state.select("map_id", F.col("cell").alias("prev"), "p").join(adj.withColumnRenamed("cell", "prev"), ["map_id", "prev"])
    w = F.col("p") * transition(F.col("nbr.slope"), F.col("nbr.len"), s, ln, b_s, b_l)
    best = moved.select("map_id", F.col("nbr.cell").alias("cell"), "prev", w.alias("w")).groupBy("map_id", "cell").agg(F.max("w").alias("w"), F.max(F.struct("w", (-F.col("prev")).alias("neg"))).alias("b"))
    best = cut(best.select("map_id", "cell", "w", (-F.col("b.neg")).alias("from")))
    alpha = 1.0 / best.agg(F.sum("w")).first()[0]
    return best.select("map_id", "cell", (F.col("w") * alpha).alias("p"), "from"), alpha


def best_predecessors(state: DataFrame, adj: DataFrame, s: float, ln: float, b_s: float, b_l: float) -> DataFrame:
    """All predecessors (map_id, cell, from) whose score equals a cell's best one, ties included."""
    moved = state.select("map_id", F.col("cell").alias("prev"), "p").join(adj.withColumnRenamed("cell", "prev"), ["map_id", "prev"])
    rows = moved.select("map_id", F.col("nbr.cell").alias("cell"), F.col("prev").alias("from"), (F.col("p") * transition(F.col("nbr.slope"), F.col("nbr.len"), s, ln, b_s, b_l)).alias("w"))
    best = rows.groupBy("map_id", "cell").agg(F.max("w").alias("m"))
    return rows.join(best, ["map_id", "cell"]).where(F.col("w") >= F.col("m") * (1 - 1e-12)).select("map_id", "cell", "from")


def model_trace(cells: DataFrame, adj: DataFrame, query: Query) -> tuple[list[DataFrame], list[tuple[int, float, float]]]:
    """States after 0..k steps, and (step, multiplier, threshold) of each step."""
    b_s, b_l = query.scales()
    n = cells.count()
    states, rows = [uniform_prior(cells)], []
    floor = math.exp(-query.delta_s / b_s - query.delta_l / b_l) / n
    for i, (s, ln) in enumerate(query.steps, 1):
        now, alpha = posterior_step(states[-1].select("map_id", "cell", "p"), adj, s, ln, b_s, b_l)
        floor *= alpha / (4 * b_s * b_l)
        rows.append((i, alpha, floor))
        states.append(now)
    return states, rows


def best_paths(states: list[DataFrame]) -> DataFrame:
    """The best path to each cell of the last state, followed back through best predecessors."""
    out = states[-1].select("map_id", F.col("cell").alias("end"), "p", F.col("from").alias("at"), F.array("cell", "from").alias("cells"))
    for state in reversed(states[1:-1]):
        out = out.join(state.select("map_id", F.col("cell").alias("at"), F.col("from").alias("next")), ["map_id", "at"])
        out = out.select("map_id", "end", "p", F.col("next").alias("at"), F.concat("cells", F.array("next")).alias("cells"))
    walk = F.reverse("cells")
    key = F.array_join(F.transform(walk, lambda c: F.concat_ws(":", cell_x(c).cast("string"), cell_y(c).cast("string"))), ">")
    return out.select("map_id", cell_x(F.col("end")).alias("x"), cell_y(F.col("end")).alias("y"), "p", key.alias("path_key"))


def threshold(query: Query, n_cells: int, alphas: list[float]) -> float:
    """Least probability of a cell at which a matching path ends, after len(alphas) steps."""
    b_s, b_l = query.scales()
    return math.prod(alphas) * (1 / (4 * b_s * b_l)) ** len(alphas) / n_cells * math.exp(-query.delta_s / b_s - query.delta_l / b_l)
