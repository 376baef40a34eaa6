"""Data-driven vertex programs with a trace of the nodes that changed in every round.

Each round adds one folder ``round=k`` to the trace, so long runs keep a plan of constant size.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..plans.lineage import scratch, settle
from ..sources.carriers import Graph
from .policies import symmetrize


@dataclass
class Run:
    """values: (id, value); changed: (round, id), round 0 holds the initial values; rounds: the last, changeless one included; trace: changed with values."""

    values: DataFrame
    changed: DataFrame
    rounds: int
    trace: DataFrame | None = None


def least_values(g: Graph, start: DataFrame, along, max_rounds: int = 100_000) -> Run:
    """Least value reachable: ``start`` (id, value); ``along(value, w)`` is the value an edge hands on."""
    edges = settle(g.edges)
    spark = edges.sparkSession
    trace = scratch(spark)
    best = settle(start.select("id", "value", F.lit(True).alias("fresh")))
    for k in range(max_rounds):
        front = settle(best.where("fresh").select("id", "value"), f"{trace}/round={k}")
        if k and front.isEmpty():
            found = spark.read.schema("id long, value long, round int").parquet(trace)
            return Run(best.select("id", "value"), found.select("round", "id"), k, found)
        cand = edges.join(front.withColumnRenamed("id", "src"), "src").groupBy(F.col("dst").alias("id")).agg(F.min(along(F.col("value"), F.col("w"))).alias("cand"))
        fresh = F.col("cand").isNotNull() & (F.col("value").isNull() | (F.col("cand") < F.col("value")))
        best = settle(best.select("id", "value").join(cand, "id", "full").select("id", F.least("value", "cand").alias("value"), fresh.alias("fresh")))
    raise RuntimeError("values did not settle")


def _at(g: Graph, source: int) -> DataFrame:
    return g.edges.sparkSession.range(1).select(F.lit(source).cast("long").alias("id"), F.lit(0).cast("long").alias("value"))


def run_bfs(g: Graph, source: int) -> Run:
    return least_values(g, _at(g, source), lambda v, w: v + 1)


def run_sssp(g: Graph, source: int) -> Run:
    return least_values(g, _at(g, source), lambda v, w: v + w)


def run_components(g: Graph, symmetric: bool = False) -> Run:
    """``symmetric``: the graph already has every edge both ways."""
    return least_values(g if symmetric else symmetrize(g), g.nodes().withColumn("value", F.col("id")), lambda v, w: v)


def every_round(g: Graph, rounds: int) -> DataFrame:
    """(round, id) of a program that touches every node in every round."""
    return g.nodes().select(F.explode(F.sequence(F.lit(0), F.lit(rounds - 1))).alias("round"), "id")


def check_values(g: Graph, values: DataFrame, along) -> DataFrame:
    """Edges (src, dst) that could still improve their end; empty means a fixed point."""
    a, b = values.select(F.col("id").alias("src"), F.col("value").alias("vs")), values.select(F.col("id").alias("dst"), F.col("value").alias("vd"))
    got: Column = along(F.col("vs"), F.col("w"))
    return g.edges.join(a, "src").join(b, "dst", "left").where(F.col("vd").isNull() | (got < F.col("vd"))).select("src", "dst")
