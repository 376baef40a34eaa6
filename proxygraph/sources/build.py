"""Graphs from edge tables: loops, parallel edges, dense ids in natural or random order."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from ..plans.lineage import settle
from .carriers import Graph

COMBINE = {"min": F.min, "max": F.max, "sum": F.sum}


def simplify(edges: DataFrame, loops: str = "drop", combine: str = "min") -> DataFrame:
    """One edge per (src, dst); parallel weights combine by min, max, sum or count.  Edges that lack an end go, loops go or stay."""
    kept = edges.where("src is not null and dst is not null" + (" and src <> dst" if loops == "drop" else ""))
    weight = F.count("*") if combine == "count" else COMBINE[combine]("w").cast("long")
    return kept.groupBy("src", "dst").agg(weight.alias("w"))


def dense_ids(keys: DataFrame, order: str = "natural", seed: int = 1) -> DataFrame:
    """(key, id): ids 0..N-1 of the distinct keys, by key or by a seeded digest of it.

    Keys are range-partitioned and numbered inside their partition; only the partitions' sizes are summed in one place.
    """
    one = keys.select("key").where("key is not null").distinct()
    line = [F.col("key")] if order == "natural" else [F.md5(F.concat(F.lit(f"{seed}:"), F.col("key").cast("string"))), F.col("key")]
    parts = int(keys.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    placed = settle(one.repartitionByRange(parts, *line).withColumn("pid", F.spark_partition_id()))
    sizes = placed.groupBy("pid").agg(F.count("*").alias("c"))
    before = W.orderBy("pid").rowsBetween(W.unboundedPreceding, -1)
    offsets = sizes.select("pid", F.coalesce(F.sum("c").over(before), F.lit(0)).alias("o"))
    inside = F.row_number().over(W.partitionBy("pid").orderBy(*line)) - 1
    # one row a partition
    return placed.withColumn("i", inside).join(F.broadcast(offsets), "pid").select("key", (F.col("i") + F.col("o")).cast("long").alias("id"))


def assign_dense_ids(edges: DataFrame, order: str = "natural", seed: int = 1) -> tuple[Graph, DataFrame]:
    """The graph over ids 0..N-1 of the keys that occur in an edge, and the (key, id) table."""
    ids = settle(dense_ids(edges.select(F.col("src").alias("key")).union(edges.select("dst")), order, seed))
    to = lambda end: ids.select(F.col("key").alias(end), F.col("id").alias(f"{end}_id"))
    e = edges.join(to("src"), "src").join(to("dst"), "dst")
    return Graph(e.select(F.col("src_id").alias("src"), F.col("dst_id").alias("dst"), "w"), ids.count()), ids


def graph_from_edges(edges: DataFrame, src: str = "src", dst: str = "dst", w: str | None = None, drop_loops: bool = True, combine: str = "min", order: str = "natural", seed: int = 1) -> tuple[Graph, DataFrame]:
    """Any edge table as a graph with dense ids; keys may be of any orderable type.  An empty table gives the empty graph."""
    raw = edges.select(F.col(src).alias("src"), F.col(dst).alias("dst"), (F.col(w) if w else F.lit(1)).cast("long").alias("w"))
    return assign_dense_ids(simplify(raw, "drop" if drop_loops else "keep", combine), order, seed)


def affine_permutation(g: Graph, a: int, b: int) -> Graph:
    """Ids scattered over the next power of two by an odd multiplier: map-only; ids that no node takes stay without edges."""
    if a % 2 == 0:
        raise ValueError("the multiplier must be odd")
    size = 1 << max(g.n - 1, 0).bit_length()
    move = lambda c: F.pmod(F.col(c) * F.lit(a % size).cast("long") + F.lit(b % size).cast("long"), F.lit(size).cast("long")).alias(c)
    return Graph(g.edges.select(move("src"), move("dst"), "w"), size)
