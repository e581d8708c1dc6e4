"""The relational form of the profile query: two scoring passes and path assembly.

A state holds, for the cells that may still lie on an answer, the least cost of any
walk that follows the profile so far and ends there.  One step explodes the
adjacency of those cells, drops what exceeds the threshold before the shuffle, and
takes the least cost per cell.  Costs never fall, so dropped cells cannot return.
"""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from terratrace.functions.steps import MOVES, cell_x, cell_y, pack, path_key
from terratrace.model import SLACK, Query, QueryOptions, Scorer
from terratrace.operators import terrain
from terratrace.operators.lineage import cut


def adjacency(cells: DataFrame, opts: QueryOptions) -> DataFrame:
    """map_id, cell and the array of its neighbours, stored once or computed anew at each use."""
    return cut(terrain.precompute(cells)) if opts.precomputed else terrain.precompute(cells)


def with_neighbours(rows: DataFrame, adj: DataFrame, cell: str) -> DataFrame:
    """Each row once for every neighbour ``nbr`` of its column ``cell``.

    Arrays of neighbours are joined before they are exploded.  The cell leads the join's keys, as
    sorting goes by the first one and one map is most often all there is.
    """
    out = rows.join(adj.withColumnRenamed("cell", cell), [cell, "map_id"])
    return out if "nbr" in adj.columns else out.withColumn("nbr", F.explode("nbrs")).drop("nbrs")


def initial_state(cells: DataFrame) -> DataFrame:
    """Every cell may begin a path; cost 0."""
    return cells.select("map_id", pack(F.col("x"), F.col("y")).alias("cell"), F.lit(0.0).alias("cost"), F.lit(0.0).alias("ds"), F.lit(0.0).alias("dl"))


def scattered(state: DataFrame, adj: DataFrame, query: Query, i: int, opts: QueryOptions) -> DataFrame:
    """Rows (cell, cost, ds, dl, prev, es, el, prev_cost) reached by step i (from 1) within the threshold."""
    s, ln = query.steps[i - 1]
    scorer = Scorer(opts.scorer, query)
    moved = state.select("map_id", F.col("cell").alias("prev"), F.col("cost").alias("prev_cost"), F.col("ds").alias("prev_ds"), F.col("dl").alias("prev_dl"))
    out = with_neighbours(moved, adj, "prev")
    out = out.withColumns({"es": F.abs(F.col("nbr.slope") - F.lit(s)), "el": F.abs(F.col("nbr.len") - F.lit(ln))})
    ok = scorer.admits(F.col("es"), F.col("el"))
    if ok is not None:
        out = out.where(ok)
    out = out.select("map_id", F.col("nbr.cell").alias("cell"), scorer.extend(F.col("prev_cost"), F.col("es"), F.col("el")).alias("cost"), (F.col("prev_ds") + F.col("es")).alias("ds"), (F.col("prev_dl") + F.col("el")).alias("dl"), "prev", "es", "el", "prev_cost")
    if opts.cut_early:
        out = out.where(F.col("cost") <= scorer.threshold() + SLACK)
    if opts.separate:
        out = out.where((F.col("ds") <= query.delta_s + SLACK) & (F.col("dl") <= query.delta_l + SLACK))
    return out


def propagate(state: DataFrame, adj: DataFrame, query: Query, i: int, opts: QueryOptions) -> DataFrame:
    """The state after step i."""
    return scattered(state, adj, query, i, opts).groupBy("cell", "map_id").agg(F.min("cost").alias("cost"), F.min("ds").alias("ds"), F.min("dl").alias("dl"))


#: States of up to this share of the map are followed cell by cell where no adjacency is stored; larger ones tile by tile.
FEW = 1 / 64


def computed_anew(cells: DataFrame, state: DataFrame, total: int) -> DataFrame:
    """Neighbours of a state's cells from the heights; of the whole map where the state may reach most of it."""
    few = (len(MOVES) + 1) * state.count() <= total
    return terrain.precompute(terrain.near_cells(cells, state) if few else cells)


def phase1(cells: DataFrame, adj: DataFrame | None, query: Query, opts: QueryOptions, trace: list | None = None) -> list[DataFrame]:
    """States after 0..k steps; the last one is the set of possible end cells.

    Each state but the last is written, so that a step's plan does not hold those before it.
    Without ``adj`` slopes are computed anew at each step, tile by tile as long as the state
    may reach most of the map.  With ``opts.selective`` the cells that pass are counted; below ``switch_frac`` of the map only the tiles that hold them, grown
    by the steps left, stay in the adjacency, which is written once in that form.
    """
    states, narrowed = [initial_state(cells)], False
    total = cells.count() if opts.selective or adj is None else 0
    if adj is None:
        from terratrace.operators.tiled import dense_step
    for i in range(1, query.k + 1):
        if adj is None and states[-1].count() > FEW * total:
            now = dense_step(cells, states[-1], query, i, opts)
        else:
            now = propagate(states[-1], computed_anew(cells, states[-1], total) if adj is None else adj, query, i, opts)
        if i < query.k or opts.strategy == "single_phase":
            now = cut(now)
        if opts.selective and not narrowed and i < query.k:
            n = now.count()
            if trace is not None:
                trace.append((i, n))
            if n <= opts.switch_frac * total:
                adj, narrowed = active_adjacency(cells, adj, now, opts.tile, query.k - i), True
        states.append(now)
    states[-1] = states[-1].where(F.col("cost") <= Scorer(opts.scorer, query).threshold() + SLACK)
    return states


def active_tiles(state: DataFrame, tile: int, halo: int) -> DataFrame:
    """Tiles that hold a cell of the state or may be reached from one in ``halo`` steps."""

    def span(c):
        return F.sequence(F.floor((c - 1 - halo) / tile), F.floor((c - 1 + halo) / tile))

    return state.select("map_id", F.explode(span(cell_x(F.col("cell")))).alias("tx"), cell_y(F.col("cell")).alias("y")).distinct().select("map_id", "tx", F.explode(span(F.col("y"))).alias("ty")).distinct()


def active_part(adj: DataFrame, state: DataFrame, tile: int, halo: int) -> DataFrame:
    """Adjacency of the active tiles only."""
    tiled = adj.withColumns({"tx": F.floor((cell_x(F.col("cell")) - 1) / tile), "ty": F.floor((cell_y(F.col("cell")) - 1) / tile)})
    return tiled.join(active_tiles(state, tile, halo), ["map_id", "tx", "ty"], "left_semi").drop("tx", "ty")


def active_adjacency(cells: DataFrame, adj: DataFrame | None, state: DataFrame, tile: int, halo: int) -> DataFrame:
    """Adjacency of the active tiles, written once; without ``adj`` it is computed from their heights and those of the tiles around."""
    if adj is not None:
        return cut(active_part(adj, state, tile, halo))
    part = active_part(cells.withColumn("cell", pack(F.col("x"), F.col("y"))), state, tile, halo + 1)
    return cut(terrain.precompute(part.drop("cell")))


def phase2(ends: DataFrame, adj: DataFrame | None, query: Query, opts: QueryOptions, total: int | None = None, cells: DataFrame | None = None) -> list[DataFrame]:
    """Candidate sets 0..k of the reversed query from the end cells, with ancestor arrays.

    ``anc`` of a cell at step i lists the cells of step i - 1 that reach it within
    the threshold, with the step's errors and their own cost.  Without ``adj`` neighbours are
    computed anew from ``cells`` at each step.  With ``opts.selective``
    the end cells are counted before the first step; where they are at most
    ``switch_frac`` of the ``total`` cells of the map (or the total is not given), all
    steps read an adjacency that is narrowed to the tiles around them and written once.
    """
    back = query.reversed()
    sets = [ends.select("map_id", "cell", F.lit(0.0).alias("cost"), F.lit(0.0).alias("ds"), F.lit(0.0).alias("dl"))]
    if opts.selective and (total is None or ends.count() <= opts.switch_frac * total):
        adj = active_adjacency(cells, adj, sets[0], opts.tile, query.k)
    if adj is None and total is None:
        total = cells.count()
    for i in range(1, query.k + 1):
        rows = scattered(sets[-1], computed_anew(cells, sets[-1], total) if adj is None else adj, back, i, opts)
        anc = F.struct("prev", "es", "el", "prev_cost")
        now = rows.groupBy("cell", "map_id").agg(F.min("cost").alias("cost"), F.min("ds").alias("ds"), F.min("dl").alias("dl"), F.collect_list(anc).alias("anc"))
        sets.append(cut(now))  # each set is read twice: by the next step and by the assembly
    return sets


def _limits(query: Query):
    return (F.col("d_s") <= query.delta_s + SLACK) & (F.col("d_l") <= query.delta_l + SLACK)


def assemble(sets: list[DataFrame], query: Query, opts: QueryOptions, sizes: list[DataFrame] | None = None) -> DataFrame:
    """Answers (map_id, cells, d_s, d_l) by chaining candidates.

    Reversed order begins at the last set, which holds first cells of answers, and
    follows ancestor arrays; forward order begins at the end cells.  ``sizes``
    receives the partial paths of each step.
    """
    k = query.k
    scorer = Scorer(opts.scorer, query)
    if opts.assembly == "reversed":
        part = sets[k].select("map_id", F.col("cell").alias("tail"), F.array("cell").alias("cells"), F.lit(0.0).alias("d_s"), F.lit(0.0).alias("d_l"), F.lit(0.0).alias("spent"))
        order = range(k, 0, -1)
    elif opts.assembly == "forward":
        part = sets[0].select("map_id", F.col("cell").alias("tail"), F.array("cell").alias("cells"), F.lit(0.0).alias("d_s"), F.lit(0.0).alias("d_l"), F.lit(0.0).alias("spent"))
        order = range(1, k + 1)
    else:
        raise ValueError(f"unknown assembly {opts.assembly}")
    for n, i in enumerate(order, 1):
        if opts.assembly == "reversed":
            links = sets[i].select("map_id", F.col("cell").alias("tail"), "anc")
            grown = part.join(links, ["map_id", "tail"]).select("map_id", "cells", "d_s", "d_l", "spent", F.inline("anc")).withColumnRenamed("prev", "next")
        else:
            links = sets[i].select("map_id", F.col("cell").alias("next"), F.inline("anc")).withColumnRenamed("prev", "tail")
            grown = part.join(links, ["map_id", "tail"])
        grown = grown.select("map_id", F.col("next").alias("tail"), F.concat("cells", F.array("next")).alias("cells"), (F.col("d_s") + F.col("es")).alias("d_s"), (F.col("d_l") + F.col("el")).alias("d_l"), scorer.extend(F.col("spent"), F.col("es"), F.col("el")).alias("spent"), "prev_cost")
        grown = grown.where(_limits(query))
        if opts.remaining and opts.assembly == "reversed":
            if opts.scorer == "chebyshev":
                grown = grown.where(F.greatest("spent", "prev_cost") <= scorer.threshold() + SLACK)
            else:
                grown = grown.where(F.col("spent") + F.col("prev_cost") <= scorer.threshold() + SLACK)
        part = grown.drop("prev_cost")
        if n < k:
            part = cut(part)  # a chain of joins takes longer to plan anew after each stage than to write
        if sizes is not None:
            sizes.append(part)
    if opts.assembly == "forward":
        part = part.withColumn("cells", F.reverse("cells"))
    return part.select("map_id", "cells", "d_s", "d_l")


def finalise(answers: DataFrame, cells: DataFrame, query: Query, opts: QueryOptions) -> DataFrame:
    """Points with heights, and both distances summed anew in path order from the map."""
    at = answers.select("map_id", F.col("cells").alias("walk"), F.posexplode("cells").alias("i", "cell"))
    joined = at.join(cells.select("map_id", pack(F.col("x"), F.col("y")).alias("cell"), "z"), ["map_id", "cell"])
    point = F.struct("i", cell_x(F.col("cell")).alias("x"), cell_y(F.col("cell")).alias("y"), "z")
    paths = joined.groupBy("map_id", "walk").agg(F.array_sort(F.collect_list(point)).alias("p"))
    pts = F.transform("p", lambda v: F.struct(v["x"].alias("x"), v["y"].alias("y"), v["z"].alias("z")))
    return validated(paths.select("map_id", pts.alias("pts")), query, opts)


def validated(paths: DataFrame, query: Query, opts: QueryOptions) -> DataFrame:
    """Paths (map_id, pts) that match by their own profile, with distances and cost."""
    from terratrace.functions.steps import is_simple, profile_of

    wanted = F.array(*[F.struct(F.lit(s).alias("s"), F.lit(ln).alias("l")) for s, ln in query.steps])
    scorer = Scorer(opts.scorer, query)
    u = profile_of(F.col("pts"))
    errors = F.zip_with(u, wanted, lambda a, b: F.struct(F.abs(a["s"] - b["s"]).alias("s"), F.abs(a["l"] - b["l"]).alias("l")))
    out = paths.withColumn("e", errors)
    out = out.withColumns({"d_s": F.aggregate("e", F.lit(0.0), lambda a, v: a + v["s"]), "d_l": F.aggregate("e", F.lit(0.0), lambda a, v: a + v["l"]), "cost": F.aggregate("e", F.lit(0.0), lambda a, v: scorer.extend(a, v["s"], v["l"]))})
    out = out.where(_limits(query))
    if opts.simple_only:
        out = out.where(is_simple(F.col("pts")))
    return out.select("map_id", F.lit(query.query_id).alias("query_id"), path_key(F.col("pts")).alias("path_key"), "pts", "d_s", "d_l", "cost")


def single_phase_sets(states: list[DataFrame], adj: DataFrame, query: Query, opts: QueryOptions) -> list[DataFrame]:
    """Candidate sets of the first pass alone, with ancestors: index i holds cells after i steps."""
    sets = [states[0]]
    for i in range(1, query.k + 1):
        rows = scattered(states[i - 1], adj, query, i, opts)
        sets.append(rows.groupBy("cell", "map_id").agg(F.min("cost").alias("cost"), F.min("ds").alias("ds"), F.min("dl").alias("dl"), F.collect_list(F.struct("prev", "es", "el", "prev_cost")).alias("anc")))
    return sets


def profile_query(cells: DataFrame, query: Query, opts: QueryOptions | None = None, adj: DataFrame | None = None) -> DataFrame:
    """All paths of the map whose profile is within both tolerances of the query."""
    opts = opts or QueryOptions()
    if opts.strategy == "auto":
        from terratrace.plans.strategy import choose

        opts = choose(cells, query, opts)
    if opts.strategy == "tiled":
        from terratrace.operators.tiled import tiled_query

        return tiled_query(cells, [query], opts)
    if query.k < 1:
        raise ValueError("a profile has at least one step")
    if adj is None and (opts.precomputed or opts.strategy == "single_phase"):
        adj = adjacency(cells, opts)
    if opts.strategy == "single_phase":
        # Answers end in the last set; following ancestors yields them backwards.
        states = phase1(cells, adj, query, opts)
        sets = [cut(s) for s in single_phase_sets(states, adj, query, opts)]
        return finalise(assemble(sets, query, opts).withColumn("cells", F.reverse("cells")), cells, query, opts)
    if opts.strategy != "frontier":
        raise ValueError(f"unknown strategy {opts.strategy}")
    ends = cut(phase1(cells, adj, query, opts)[-1].select("map_id", "cell"))
    sets = phase2(ends, adj, query, opts, cells.count() if opts.selective else None, cells)
    return finalise(assemble(sets, query, opts), cells, query, opts)


def extend_answers(paths: DataFrame, cells: DataFrame, query: Query, done: int, opts: QueryOptions | None = None, adj: DataFrame | None = None) -> DataFrame:
    """Answers to the query from the answers (map_id, pts) to its first ``done`` steps.

    Neither distance falls as a path grows, so an answer's first steps answer the
    shorter query; only those are followed further, and no cell is scored again.
    """
    opts = opts or QueryOptions()
    if not 0 < done <= query.k:
        raise ValueError(f"{done} steps are not a part of {query.k}")
    adj = adjacency(cells, opts) if adj is None else adj
    part = validated(paths, query.prefix(done), opts).select("map_id", F.transform("pts", lambda p: pack(p["x"], p["y"])).alias("cells"), "d_s", "d_l")
    for n, (s, ln) in enumerate(query.steps[done:], 1):
        grown = with_neighbours(part.withColumn("tail", F.element_at("cells", -1)), adj, "tail")
        part = grown.select("map_id", F.concat("cells", F.array("nbr.cell")).alias("cells"), (F.col("d_s") + F.abs(F.col("nbr.slope") - s)).alias("d_s"), (F.col("d_l") + F.abs(F.col("nbr.len") - ln)).alias("d_l")).where(_limits(query))
        if n % opts.checkpoint_every == 0 and done + n < query.k:
            part = cut(part)
    return finalise(part, cells, query, opts)


def profile_queries(cells: DataFrame, queries: list[Query], opts: QueryOptions | None = None) -> DataFrame:
    """Answers of many queries of any lengths, told apart by query_id; the tiled form shares one scan."""
    opts = opts or QueryOptions(strategy="tiled")
    if opts.strategy == "tiled":
        from terratrace.operators.tiled import tiled_query

        return tiled_query(cells, queries, opts)
    adj = adjacency(cells, opts)
    return reduce(DataFrame.unionByName, [profile_query(cells, q, opts, adj) for q in queries])


def top_matches(paths: DataFrame, n: int, by_query: bool = False) -> DataFrame:
    """The best n answers by cost, ties by path key; over all, or of each query."""
    from pyspark.sql.window import Window

    if not by_query:
        return paths.orderBy("cost", "path_key").limit(n)
    ranked = paths.withColumn("rank", F.row_number().over(Window.partitionBy("query_id").orderBy("cost", "path_key")))
    return ranked.where(F.col("rank") <= n)
