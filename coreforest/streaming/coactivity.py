"""Co-activity edges from event streams, running degrees, and refreshes of the forest."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming import StatefulProcessor, StatefulProcessorHandle

from coreforest.operators import coreness, forest, graph
from coreforest.plans.durable import stored


def source(spark: SparkSession, path: str, schema, files_per_batch: int = 1) -> DataFrame:
    """Parquet files of events as a stream, with ts as an instant."""
    rows = spark.readStream.schema(schema).option("maxFilesPerTrigger", files_per_batch).parquet(path)
    return rows.withColumn("ts", F.col("ts").cast("timestamp"))


def windows(events: DataFrame, kind: str = "tumbling", watermark: str = "2 hours") -> DataFrame:
    """(window, event_type, users): the users of each event type in each window; late rows beyond the watermark are dropped.

    tumbling: one hour; sliding: two hours every half hour; session: gaps of half an hour, per event type.
    """
    span = {"tumbling": F.window("ts", "1 hour"), "sliding": F.window("ts", "2 hours", "30 minutes"), "session": F.session_window("ts", "30 minutes")}[kind]
    rows = events.withWatermark("ts", watermark) if events.isStreaming else events
    return rows.groupBy(span.alias("window"), "event_type").agg(F.array_sort(F.collect_set("user_id")).alias("users"))


def pairs(windowed: DataFrame) -> DataFrame:
    """(u, v, at) of users that share a window; within a window's bounded set of users."""
    a = F.explode("users").alias("u")
    rows = windowed.select(a, "users", F.col("window.end").alias("at"))
    return rows.select("u", F.explode(F.filter("users", lambda x: x > F.col("u"))).alias("v"), "at")


def new_edges(rows: DataFrame, watermark: str = "2 hours") -> DataFrame:
    """Each edge once within the watermark."""
    return rows.withWatermark("at", watermark).dropDuplicatesWithinWatermark(["u", "v"]) if rows.isStreaming else rows.dropDuplicates(["u", "v"])


class DegreeProcessor(StatefulProcessor):
    """Keeps each vertex's distinct neighbours; emits its degree, an upper bound of its coreness."""

    def init(self, handle: StatefulProcessorHandle) -> None:
        self.known = handle.getMapState("known", "w bigint", "seen boolean")

    def handleInputRows(self, key, rows: Iterator[pd.DataFrame], timerValues) -> Iterator[pd.DataFrame]:
        for part in rows:
            for w in part["w"]:
                if not self.known.containsKey((int(w),)):
                    self.known.updateValue((int(w),), (True,))
        yield pd.DataFrame({"v": [key[0]], "deg": [sum(1 for _ in self.known.keys())]})

    def close(self) -> None:
        pass


def running_degrees(edges: DataFrame) -> DataFrame:
    """(v, deg) updates from a stream of edges (u, v).  Map state needs the RocksDB state store provider in the session."""
    both = edges.select(F.col("u").alias("v"), F.col("v").alias("w")).union(edges.select("v", F.col("u").alias("w")))
    return both.groupBy("v").transformWithStateInPandas(DegreeProcessor(), outputStructType="v bigint, deg bigint", outputMode="Update", timeMode="None")


def edges_with_activity(edges: DataFrame, events: DataFrame, within: str = "1 hour") -> DataFrame:
    """Stream-stream join: an edge with the later events of its first end, `within` the given time."""
    left = edges.withWatermark("at", "2 hours")
    right = events.select("user_id", F.col("ts").alias("seen"), "event_id").withWatermark("seen", "2 hours")
    return left.join(right, (F.col("u") == F.col("user_id")) & (F.col("seen") >= F.col("at")) & (F.col("seen") <= F.col("at") + F.expr(f"interval {within}")))


class Refresher:
    """foreachBatch target: adds edges, and recomputes coreness and forest.

    An insertion raises any coreness by at most one, so min(degree, old coreness + inserted edges) bounds the new one from
    above, and the fixpoint starts there.
    """

    def __init__(self) -> None:
        self.edges: DataFrame | None = None
        self.cores: DataFrame | None = None
        self.forest: forest.Forest | None = None

    def __call__(self, batch: DataFrame, batch_id: int) -> None:
        fresh = graph.normalise(batch.select("u", "v"))
        if self.edges is not None:
            fresh = fresh.join(self.edges, ["u", "v"], "left_anti")
        fresh = stored(fresh, "fresh")
        n = fresh.count()
        if not n:
            return
        edges = stored(fresh if self.edges is None else self.edges.unionByName(fresh), "edges")
        start = None if self.cores is None else self.cores.select("v", (F.col("c") + n).alias("c"))
        # a vertex that is new has no bound but its degree
        cores = stored(coreness.hindex(edges, start=start), "cores")
        nodes, membership = forest.build(edges, cores)
        self.edges, self.cores, self.forest = edges, cores, (stored(nodes, "nodes"), stored(membership, "membership"))
