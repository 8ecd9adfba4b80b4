"""Edges as streams: windows, sessions, duplicates, semijoins, and upkeep of the neighbourhood index."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from ..store import StoredIndex, stage, unstage

SCHEMA = "event_id bigint, ts timestamp_ntz, user_id bigint, event_type string, value double, props string"


def as_edges(raw: DataFrame) -> DataFrame:
    """Events as edges user -> part with event time; a table as well as a stream."""
    return raw.select("event_id", "ts", F.col("user_id").alias("k"), F.get_json_object("props", "$.k").cast("long").alias("v"), "event_type", "value")


def edge_stream(spark: SparkSession, path: str) -> DataFrame:
    """A folder of event files as edges with event time (UTC)."""
    return as_edges(spark.readStream.schema(SCHEMA).parquet(path)).withColumn("ts", F.col("ts").cast("timestamp"))


def timed(edges: DataFrame, late: str, column: str = "ts") -> DataFrame:
    """With a watermark, where it is a stream; a table has no late rows."""
    return edges.withWatermark(column, late) if edges.isStreaming else edges


def windowed_degree(edges: DataFrame, width: str = "1 day", slide: str | None = None, late: str = "1 day") -> DataFrame:
    return timed(edges, late).groupBy(F.window("ts", width, slide) if slide else F.window("ts", width), "k").agg(F.count(F.lit(1)).alias("n"))


def session_activity(edges: DataFrame, gap: str = "6 hours", late: str = "1 day") -> DataFrame:
    return timed(edges, late).groupBy(F.session_window("ts", gap), "k").agg(F.count(F.lit(1)).alias("n"))


def dedup_edges(edges: DataFrame, late: str = "1 day") -> DataFrame:
    return timed(edges, late).dropDuplicatesWithinWatermark(["event_id"]) if edges.isStreaming else edges.dropDuplicates(["event_id"])


def stream_semijoin_static(edges: DataFrame, nodes: DataFrame, column: str = "k") -> DataFrame:
    return edges.join(nodes.select(F.col("k").alias("__n")).distinct(), F.col(column) == F.col("__n"), "left_semi")


def stream_semijoin_stream(a: DataFrame, b: DataFrame, within: str = "1 hour", late: str = "1 day", on: tuple[str, ...] = ("k", "v")) -> DataFrame:
    """Rows of a for which a row of b with the same ``on`` columns follows in time."""
    b = timed(b.select(F.col("ts").alias("__ts"), *(F.col(c).alias(f"__{c}") for c in on)), late, "__ts")
    same = " and ".join(f"{c} = __{c}" for c in on)
    return timed(a, late).join(b, F.expr(f"{same} and __ts >= ts and __ts <= ts + interval {within}"), "left_semi")


def late_report(query) -> int:
    """Rows that a finished or running query dropped as too late."""
    return sum(op.get("numRowsDroppedByWatermark", 0) for p in query.recentProgress for op in p["stateOperators"])


def maintain_adjacency(edges: DataFrame, path: str, checkpoint: str, buckets: int = 64):
    """Keep a StoredIndex under path: batch n writes version n + 1, of the buckets it touches only, from version n, so
    a batch that runs twice writes the same again. A column ``removed`` (boolean), if there is one, tells which edges go.
    """
    deletes = "removed" in edges.columns

    def upkeep(batch: DataFrame, n: int) -> None:
        index = StoredIndex(batch.sparkSession, path, buckets)
        gone = F.coalesce(F.col("removed"), F.lit(False)) if deletes else F.lit(False)
        batch = stage(batch.select("k", "v", gone.alias("gone")), "batch")  # read twice, and the same both times
        if n == 0:
            index.create(batch.sparkSession.createDataFrame([], "k long, v long, mult long"))
        index.apply(batch.where("not gone"), batch.where("gone"), n + 1)
        unstage(batch)

    return edges.writeStream.foreachBatch(upkeep).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()


def running_degrees(edges: DataFrame) -> DataFrame:
    """Each node's number of edges so far, kept as state, sent out whenever it changes."""

    def count(key: tuple, batches: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        n = (state.get[0] if state.exists else 0) + sum(len(b) for b in batches)
        state.update((n,))
        yield pd.DataFrame({"k": [key[0]], "n": [n]})

    return edges.groupBy("k").applyInPandasWithState(count, "k long, n long", "n long", "update", GroupStateTimeout.NoTimeout)


def running_hub(edges: DataFrame, path: str, checkpoint: str):
    """The nodes with most edges so far, all ties, as (k, n) under path/version=<batch + 1>.

    Degrees only grow, so the new hubs are among the old ones and the nodes whose degree changed in the batch.
    """

    def keep(batch: DataFrame, n: int) -> None:
        spark = batch.sparkSession
        batch = stage(batch, "degrees")
        old = spark.read.schema("k long, n long").parquet(f"{path}/version={n}") if n else spark.createDataFrame([], "k long, n long")
        both = old.union(batch.select("k", "n")).groupBy("k").agg(F.max("n").alias("n"))
        both.join(both.agg(F.max("n").alias("n")), "n", "left_semi").select("k", "n").write.mode("overwrite").parquet(f"{path}/version={n + 1}")
        unstage(batch)

    return running_degrees(edges).writeStream.foreachBatch(keep).outputMode("update").option("checkpointLocation", checkpoint).trigger(availableNow=True).start()
