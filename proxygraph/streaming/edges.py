"""Streams of edges from the event table: placement by a frozen policy, windows per host, duplicates."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.model import grid_shape
from ..plans.lineage import scratch

EVENTS = "event_id long, ts timestamp_ntz, user_id long, event_type string, value double, props string"


def event_stream(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(event_id, ts timestamp, src, dst): user -> key of its properties; a watermark needs the zoned type."""
    raw = spark.readStream.schema(EVENTS).option("pathGlobFilter", "events.parquet").parquet(sf_dir)
    return raw.select("event_id", F.col("ts").cast("timestamp").alias("ts"), F.col("user_id").alias("src"), F.get_json_object("props", "$.k").cast("long").alias("dst"))


def place(stream: DataFrame, hosts: int, blocks: int = 1024) -> DataFrame:
    """Stateless Cartesian placement over hashed blocks of ids."""
    _, c = grid_shape(hosts)
    block = lambda x: F.pmod(F.col(x) * 7919, F.lit(blocks)) * hosts
    row, col = F.floor(block("src") / blocks), F.floor(block("dst") / blocks)
    return stream.withColumn("host", (F.floor(row / c) * c + col % c).cast("int"))


def balance_windows(stream: DataFrame, width: str, slide: str | None = None, late: str = "1 hour") -> DataFrame:
    """(start, host, edges) of tumbling or sliding windows; rows later than ``late`` are dropped."""
    w = F.window("ts", width, slide) if slide else F.window("ts", width)
    return stream.withWatermark("ts", late).groupBy(w.alias("w"), "host").agg(F.count("*").alias("edges")).select(F.col("w.start").alias("start"), "host", "edges")


def sessions(stream: DataFrame, gap: str, late: str = "1 hour") -> DataFrame:
    """(src, start, edges) of bursts of one node's edges."""
    return stream.withWatermark("ts", late).groupBy(F.session_window("ts", gap).alias("w"), "src").agg(F.count("*").alias("edges")).select("src", F.col("w.start").alias("start"), "edges")


def first_edges(stream: DataFrame, late: str = "1 hour") -> DataFrame:
    """Repeats of one event id within the watermark go."""
    return stream.withWatermark("ts", late).dropDuplicatesWithinWatermark(["event_id"])


def with_owner(stream: DataFrame, owners: DataFrame) -> DataFrame:
    """Edges with the host that owns their source: a stream joined with a partition's static owner table; unknown sources go."""
    return stream.join(owners.select(F.col("id").alias("src"), "host"), "src")


def follow_ups(stream: DataFrame, within: str, late: str = "1 hour") -> DataFrame:
    """(first_id, next_id, src): later edges of the same source within an interval; state older than that is dropped."""
    a = stream.withWatermark("ts", late).select(F.col("event_id").alias("first_id"), "src", F.col("ts").alias("t"))
    b = stream.withWatermark("ts", late).select(F.col("event_id").alias("next_id"), F.col("src").alias("s"), F.col("ts").alias("u"))
    return a.join(b, F.expr(f"src = s AND u > t AND u <= t + INTERVAL {within}")).select("first_id", "next_id", "src", "t", "u")


def degree_states(stream: DataFrame, hub: int) -> DataFrame:
    """(src, degree, hub) after every batch that touched a source: its degree so far is kept as state, so that it turns hub once."""
    import pandas as pd

    def count(key, batches, state):
        degree = (state.get[0] if state.exists else 0) + sum(len(b) for b in batches)
        state.update((degree,))
        yield pd.DataFrame({"src": [key[0]], "degree": [degree], "hub": [degree >= hub]})

    narrow = stream.select("src", "event_id")
    return narrow.groupBy("src").applyInPandasWithState(count, "src long, degree long, hub boolean", "degree long", "update", "NoTimeout")


def drain(stream: DataFrame, mode: str = "append") -> DataFrame:
    """Run over all that is there, into a table of the shared folder; 'complete' keeps the last state of the result."""
    spark, root = stream.sparkSession, scratch(stream.sparkSession)
    w = stream.writeStream.outputMode(mode).trigger(availableNow=True).option("checkpointLocation", f"{root}/state")
    if mode == "append":
        query = w.format("parquet").start(f"{root}/out")
    else:
        query = w.foreachBatch(lambda df, _: df.write.mode("overwrite").parquet(f"{root}/out")).start()
    query.awaitTermination()
    return spark.read.schema(stream.schema).parquet(f"{root}/out")
