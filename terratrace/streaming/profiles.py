"""Streams of queries and of one-dimensional tracks, windows, and map updates."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout
from pyspark.sql.window import Window

from terratrace.model import QUERY_SCHEMA, SLACK, Query, QueryOptions, queries_from_frame
from terratrace.operators.search import profile_queries
from terratrace.sources.maps import tracks


def query_stream(spark: SparkSession, folder: str) -> DataFrame:
    """Queries arriving as Parquet files."""
    return spark.readStream.schema(QUERY_SCHEMA).parquet(folder)


def answer_stream(queries: DataFrame, cells: DataFrame, sink: str, checkpoint: str, opts: QueryOptions | None = None):
    """Answers each micro-batch of queries against a static map; a batch written again replaces itself."""

    def answer(batch: DataFrame, batch_id: int) -> None:
        got = queries_from_frame(batch)
        if got:
            profile_queries(cells, got, opts).write.mode("overwrite").parquet(f"{sink}/batch={batch_id}")

    return queries.writeStream.foreachBatch(answer).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()


MATCH = "user_id long, t long, d_s double"


def online_matches(points: DataFrame, query: Query) -> DataFrame:
    """Ends of matching runs on each user's track as points (user_id, ts, event_id, z) stream in.

    The state of a user is the last height and the sums of the partial runs of
    1..k-1 steps; each new point extends all of them by one step of length 1.
    """
    steps, limit_s, limit_l = list(query.steps), query.delta_s, query.delta_l
    k = len(steps)

    def update(key: tuple, frames: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        t, last, sums = state.get if state.exists else (0, None, [None] * k)
        sums = list(sums)
        out = []
        rows = pd.concat(list(frames)).sort_values(["ts", "event_id"])
        for z in rows["z"].tolist():
            t += 1
            if last is not None:
                old = [0.0, *sums[: k - 1]]
                sums = [None] * k
                for i, (s, ln) in enumerate(steps):
                    if old[i] is not None:
                        d = old[i] + abs((last - z) - s)
                        sums[i] = d if d <= limit_s + SLACK and sum(abs(1.0 - x) for _, x in steps[: i + 1]) <= limit_l + SLACK else None
                if sums[k - 1] is not None:
                    out.append((key[0], t, sums[k - 1]))
            last = z
        state.update((t, last, sums))
        yield pd.DataFrame(out, columns=["user_id", "t", "d_s"])

    return points.groupBy("user_id").applyInPandasWithState(update, MATCH, "t long, last double, sums array<double>", "append", GroupStateTimeout.NoTimeout)


def track_matches(points: DataFrame, query: Query) -> DataFrame:
    """The batch twin: k lagged heights by one window, sums as column expressions."""
    k = query.k
    w = Window.partitionBy("user_id").orderBy("t")
    total = F.lit(0.0)
    for i, (s, _) in enumerate(query.steps):
        total = total + F.abs((F.lag("z", k - i).over(w) - (F.lag("z", k - i - 1).over(w) if k - i - 1 else F.col("z"))) - s)
    d_l = sum(abs(1.0 - ln) for _, ln in query.steps)
    found = points.select("user_id", "t", total.alias("d_s")).where(F.col("d_s").isNotNull() & (F.col("d_s") <= query.delta_s + SLACK))
    return found if d_l <= query.delta_l + SLACK else found.limit(0)


def replay(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The events file as a stream of track points."""
    schema = spark.read.parquet(f"{sf_dir}/events.parquet").schema
    raw = spark.readStream.schema(schema).option("pathGlobFilter", "events.parquet").parquet(sf_dir)
    return raw.select("user_id", "ts", "event_id", (F.round(F.col("value") * 100).cast("bigint") / F.lit(100.0)).alias("z"))


def window_heights(points: DataFrame, how: str = "tumbling", late: str = "1 hour") -> DataFrame:
    """Mean height of each user and window; late rows beyond the watermark are dropped on a stream."""
    kinds = {"tumbling": F.window("ts", "1 hour"), "sliding": F.window("ts", "1 hour", "15 minutes"), "session": F.session_window("ts", "30 minutes")}
    marked = points.withWatermark("ts", late)
    return marked.groupBy("user_id", kinds[how].alias("w")).agg(F.count(F.lit(1)).alias("n"), F.sum(F.round(F.col("z") * 100).cast("bigint")).alias("cents")).select("user_id", F.col("w.start").alias("start"), F.col("w.end").alias("end"), "n", "cents")


def without_repeats(points: DataFrame, late: str = "1 hour") -> DataFrame:
    return points.withWatermark("ts", late).dropDuplicatesWithinWatermark(["event_id"])


def track_meetings(a: DataFrame, b: DataFrame, gap: str = "10 minutes") -> DataFrame:
    """Stream-stream join of two tracks' points within a time gap."""
    left = a.withWatermark("ts", "1 hour").select(F.col("user_id").alias("u"), F.col("ts").alias("ta"), F.col("event_id").alias("ea"))
    right = b.withWatermark("ts", "1 hour").select(F.col("user_id").alias("v"), F.col("ts").alias("tb"), F.col("event_id").alias("eb"))
    return left.join(right, F.expr(f"u = v AND tb > ta AND tb <= ta + INTERVAL {gap}"))


def rerun_tiles(changed: DataFrame, tile: int, halo: int) -> DataFrame:
    """Tiles whose answers a change of cells (map_id, x, y) may alter: those within halo cells."""

    def span(c):
        return F.sequence(F.floor((F.col(c) - 1 - halo) / tile), F.floor((F.col(c) - 1 + halo) / tile))

    return changed.select("map_id", F.explode(span("x")).alias("tx"), "y").distinct().select("map_id", "tx", F.explode(span("y")).alias("ty")).distinct()


def track_points(spark: SparkSession, sf_dir: str) -> DataFrame:
    return tracks(spark, sf_dir)
