"""Arcs as a stream: watermarks and windows, chains from events, upkeep of a relevant set."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from rulenet.plans.layout import Grid, append_arcs, route, view_by_post

EVENT = "event_id long, ts timestamp, user_id long, event_type string, value double, props string"


def read_events(spark: SparkSession, path: str, files_per_trigger: int = 1) -> DataFrame:
    return spark.readStream.schema(EVENT).option("maxFilesPerTrigger", files_per_trigger).parquet(path)


def once_each(stream: DataFrame, keys: list[str], ts: str = "ts", late: str = "1 hour") -> DataFrame:
    """Rows once by key within the watermark; later ones are dropped with the watermark."""
    return stream.withWatermark(ts, late).dropDuplicatesWithinWatermark(keys)


def arc_rates(stream: DataFrame, ts: str = "ts", size: str = "1 hour", slide: str | None = None, late: str = "1 hour", by: str = "event_type") -> DataFrame:
    """Counts by tumbling or sliding window."""
    w = F.window(ts, size, slide) if slide else F.window(ts, size)
    return stream.withWatermark(ts, late).groupBy(w, by).agg(F.count(F.lit(1)).alias("n"))


def session_rates(stream: DataFrame, key: str = "user_id", ts: str = "ts", gap: str = "30 minutes", late: str = "1 hour") -> DataFrame:
    return stream.withWatermark(ts, late).groupBy(F.session_window(ts, gap), key).agg(F.count(F.lit(1)).alias("n"))


def chain_arcs_stream(events: DataFrame) -> DataFrame:
    """preplace, trans, postplace from each user's previous event to the next one; one event id a user is kept.

    Events of a user are chained in the order of (ts, event_id) within a batch,
    after the last one of the batches before.
    """

    def step(key, frames: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        rows = pd.concat(list(frames)).sort_values(["ts", "event_id"])
        ids = ([state.get[0]] if state.exists else []) + rows["event_id"].tolist()
        state.update((ids[-1],))
        yield pd.DataFrame({"preplace": ids[:-1], "trans": [key[0]] * (len(ids) - 1), "postplace": ids[1:]})

    return events.groupBy("user_id").applyInPandasWithState(step, "preplace long, trans long, postplace long", "last long", "append", GroupStateTimeout.NoTimeout)


class RelevantSet:
    """Relevant arcs of fixed goals, kept up as arcs are added.

    Retrieval is monotone: a new arc counts if its postplace is a goal or a
    place that an arc of the set leaves, and then the loop goes on from there.
    """

    def __init__(self, grid: Grid, goals: list[int]):
        from rulenet.operators.retrieve import retrieve

        self.grid, self.goals = grid, [int(g) for g in goals]
        self.arcs = retrieve(grid, self.goals).drop("generation")

    def add(self, arcs: DataFrame) -> None:
        from rulenet.operators.retrieve import retrieve

        spark = self.grid.spark
        self.grid = append_arcs(self.grid, arcs)
        goals = spark.createDataFrame([(g,) for g in self.goals], "postplace long")
        wanted = self.arcs.select(F.col("preplace").alias("postplace")).union(goals).distinct()
        start = arcs.select("preplace", "trans", "postplace").join(wanted, "postplace", "left_semi").select("preplace", "trans", "postplace")
        more = retrieve(self.grid, start.select("preplace")).drop("generation")
        self.arcs = self.arcs.union(start).union(more).distinct()

    def follow(self, stream: DataFrame, checkpoint: str):
        """Run over all available input of a stream of arcs, batch by batch."""
        query = stream.writeStream.foreachBatch(lambda batch, _: self.add(batch.select("preplace", "trans", "postplace"))).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()
        query.awaitTermination()
        return self.arcs


def append_stream(stream: DataFrame, grid: Grid, checkpoint: str):
    """Append arriving arcs to a stored grid's directories; exactly once by the file sink's log."""
    routed = route(stream, grid.n_pre, grid.n_post)
    return routed.writeStream.format("parquet").partitionBy("post_bucket", "pre_bucket").option("path", grid.path).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()


def touched(grid: Grid, arcs: DataFrame) -> DataFrame:
    """The stored buckets that a batch falls in."""
    return view_by_post(grid, [r["post_bucket"] for r in route(arcs, grid.n_pre, grid.n_post).select("post_bucket").distinct().collect()])
