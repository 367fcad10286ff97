"""Edge streams from ``events`` (S1-S7): windows of degree, late rows, interval joins, incremental levels and components."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from levelset.checkpoints import cut
from levelset.operators.components import connected_components
from levelset.operators.graph import Graph

EVENTS = "event_id bigint, ts timestamp_ntz, user_id bigint, event_type string, value double, props string"


def event_stream(spark: SparkSession, path: str, files_per_trigger: int = 1) -> DataFrame:
    """A file stream of events with an explicit schema and event time as a timestamp."""
    raw = spark.readStream.schema(EVENTS).option("maxFilesPerTrigger", files_per_trigger).parquet(path)
    return raw.withColumn("ts", F.col("ts").cast("timestamp"))


def user_edges(events: DataFrame) -> DataFrame:
    """ts, a (user), b (property value) of each event."""
    return events.select("ts", "event_id", (F.col("user_id") * 8 + 5).alias("a"), (F.get_json_object("props", "$.k").cast("long") * 8 + 6).alias("b"))


def distinct_edges(events: DataFrame, delay: str = "1 hour") -> DataFrame:
    """The edge stream with repeats within the watermark removed."""
    return user_edges(events).withWatermark("ts", delay).dropDuplicatesWithinWatermark(["a", "b"])


def windowed_degree(edges: DataFrame, kind: str = "tumbling", delay: str | None = None) -> DataFrame:
    """Start, vertex, degree per tumbling (1 day), sliding (1 day by 12 hours) or session (30 minutes) window; batch or stream."""
    e = edges.withWatermark("ts", delay) if delay else edges
    w = {"tumbling": F.window("ts", "1 day"), "sliding": F.window("ts", "1 day", "12 hours"), "session": F.session_window("ts", "30 minutes")}[kind]
    return e.groupBy(w.alias("w"), F.col("a").alias("vertex")).agg(F.count("*").alias("degree")).select(F.col("w.start").alias("start"), "vertex", "degree")


def view_then_click(views: DataFrame, clicks: DataFrame, within: str = "1 hour") -> DataFrame:
    """Pairs of a view and a later click of the same user within an interval; watermarked streams or batches."""
    v = views.where("event_type = 'view'").select(F.col("user_id").alias("v_user"), F.col("event_id").alias("view_id"), F.col("ts").alias("v_ts"))
    c = clicks.where("event_type = 'click'").select(F.col("user_id").alias("c_user"), F.col("event_id").alias("click_id"), F.col("ts").alias("c_ts"))
    if views.isStreaming:
        v, c = v.withWatermark("v_ts", within), c.withWatermark("c_ts", within)
    return v.join(c, F.expr(f"v_user = c_user and c_ts > v_ts and c_ts <= v_ts + interval {within}"))


class IncrementalLevels:
    """Levels of a growing graph. Only vertices whose level can fall are relaxed, up to a fixpoint, in each batch.

    Insertions only; the edges and levels so far are checkpoints that each batch replaces.
    """

    def __init__(self, spark: SparkSession, root: int):
        self.spark = spark
        self.levels = cut(spark.range(root, root + 1).select(F.col("id").alias("vertex"), F.lit(0).alias("level")))
        self.edges: DataFrame | None = None

    def apply(self, batch: DataFrame, batch_id: int = 0) -> None:
        new = batch.select("a", "b").where("a <> b")
        new = new.unionByName(new.select(F.col("b").alias("a"), F.col("a").alias("b"))).distinct()
        self.edges = cut(new if self.edges is None else self.edges.unionByName(new).distinct())
        touched = cut(self.levels.join(new.select(F.col("a").alias("vertex")).distinct(), "vertex", "left_semi"))
        while not touched.isEmpty():
            offers = self.edges.join(touched.select(F.col("vertex").alias("a"), "level"), "a").groupBy(F.col("b").alias("vertex")).agg((F.min("level") + 1).alias("offer"))
            better = offers.join(self.levels, "vertex", "left").where("level is null or offer < level").select("vertex", F.col("offer").alias("level"))
            touched = cut(better)
            self.levels = cut(self.levels.join(touched.select("vertex"), "vertex", "left_anti").unionByName(touched))


def degree_state(edges: DataFrame) -> DataFrame:
    """Vertex, degree kept online per vertex in keyed state, one row per vertex and batch."""

    def update(key: tuple, frames: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        n = (state.get[0] if state.exists else 0) + sum(len(f) for f in frames)
        state.update((n,))
        yield pd.DataFrame({"vertex": [key[0]], "degree": [n]})

    return edges.groupBy("a").applyInPandasWithState(update, "vertex bigint, degree bigint", "n bigint", "update", GroupStateTimeout.NoTimeout)


class ComponentMonitor:
    """Component labels under edge insertion; a batch joins the labels that its edges touch."""

    def __init__(self, spark: SparkSession):
        self.labels = cut(spark.createDataFrame([], "vertex bigint, component bigint"))

    def apply(self, batch: DataFrame, batch_id: int = 0) -> None:
        e = cut(batch.select("a", "b"))
        seen = e.select(F.explode(F.array("a", "b")).alias("vertex")).distinct().join(self.labels, "vertex", "left_anti")
        known = cut(self.labels.unionByName(seen.select("vertex", F.col("vertex").alias("component"))))
        ends = e.join(known.select(F.col("vertex").alias("a"), F.col("component").alias("ca")), "a").join(known.select(F.col("vertex").alias("b"), F.col("component").alias("cb")), "b")
        joined = ends.where("ca <> cb").select("ca", "cb")
        if joined.isEmpty():
            self.labels = known
            return
        merged = connected_components(joined).select(F.col("vertex").alias("component"), F.col("component").alias("to"))
        self.labels = cut(known.join(merged, "component", "left").select("vertex", F.coalesce("to", "component").alias("component")))


def run_batches(stream: DataFrame, apply, checkpoint: str) -> None:
    """Replay what a stream holds through ``foreachBatch``."""
    stream.writeStream.foreachBatch(apply).option("checkpointLocation", checkpoint).trigger(availableNow=True).start().awaitTermination()


def stream_table(stream: DataFrame, name: str, mode: str = "append") -> DataFrame:
    """Replay what a stream holds into memory (tests and small reports)."""
    q = stream.writeStream.format("memory").queryName(name).outputMode(mode).trigger(availableNow=True).start()
    q.awaitTermination()
    return stream.sparkSession.table(name)


def graph_levels(graph: Graph, root: int) -> DataFrame:
    from levelset.operators.search import search

    return search(graph, root).tree.select("vertex", "level")
