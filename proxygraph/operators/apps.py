"""Vertex programs as rounds of joins and aggregations; every round settles one table in the shared folder."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..plans.lineage import scratch, settle
from ..sources.carriers import Graph
from . import programs
from .policies import Partitioned, degrees
from .proxies import proxies


def pick_source(g: Graph) -> int:
    """Node of greatest out-degree, least id on ties."""
    row = g.edges.groupBy("src").agg(F.count("*").alias("d")).orderBy(F.desc("d"), "src").first()
    return row["src"] if row else 0


def bfs(g: Graph, source: int) -> DataFrame:
    """(id, level) of reached nodes; only nodes that changed push on, and one table holds what is known."""
    return programs.run_bfs(g, source).values.select("id", F.col("value").cast("int").alias("level"))


def sssp(g: Graph, source: int) -> DataFrame:
    """(id, dist) of reached nodes; only nodes that changed push on."""
    return programs.run_sssp(g, source).values.withColumnRenamed("value", "dist")


def components(g: Graph, max_rounds: int = 200) -> DataFrame:
    """(id, component): least id, by label propagation with pointer jumping."""
    sym = settle(g.edges.select("src", "dst").union(g.edges.select("dst", "src")).distinct())
    lab = settle(g.nodes().withColumn("c", F.col("id")))
    for _ in range(max_rounds):
        near = sym.join(lab.select(F.col("id").alias("src"), "c"), "src").groupBy(F.col("dst").alias("id")).agg(F.min("c").alias("near"))
        step = lab.join(near, "id", "left").select("id", "c", F.least("c", "near").alias("to"))
        new = settle(step.join(lab.select(F.col("id").alias("to"), F.col("c").alias("via")), "to").select("id", F.least("to", "via").alias("new"), "c"))
        done = new.where("new <> c").isEmpty()
        lab = new.select("id", F.col("new").alias("c"))
        if done:
            return lab.select("id", F.col("c").alias("component"))
    raise RuntimeError("components did not settle")


def pagerank(g: Graph, rounds: int = 100, damping: float = 0.85, tol: float | None = None) -> DataFrame:
    """(id, rank): pull over incoming edges, all nodes each round; dangling mass is dropped."""
    deg = degrees(g).select("id", "out_deg")
    edges = settle(g.edges.select("src", "dst").join(deg.withColumnRenamed("id", "src"), "src"))
    rank = settle(g.nodes().withColumn("rank", F.lit(1.0 / max(g.n, 1))))
    for _ in range(rounds):
        got = edges.join(rank.withColumnRenamed("id", "src"), "src").groupBy(F.col("dst").alias("id")).agg(F.sum(F.col("rank") / F.col("out_deg")).alias("g"))
        new = settle(rank.join(got, "id", "left").select("id", (F.lit((1 - damping) / max(g.n, 1)) + damping * F.coalesce("g", F.lit(0.0))).alias("rank"), F.col("rank").alias("old")))
        moved = tol is not None and new.agg(F.max(F.abs(F.col("rank") - F.col("old")))).first()[0] > tol
        rank = new.select("id", "rank")
        if tol is not None and not moved:
            break
    return rank


def betweenness(g: Graph, source: int, weighted: bool = False) -> DataFrame:
    """(id, sigma, delta): path counts forward, dependencies backward, layer by layer of equal distance; the source's own dependency is 0.

    Layers are the distances that occur, so a tight edge of a weighted graph may skip some.
    """
    spark = g.edges.sparkSession
    dist = sssp(g, source) if weighted else bfs(g, source).withColumnRenamed("level", "dist")
    dist = settle(dist)
    layers = [r["dist"] for r in dist.select("dist").distinct().orderBy("dist").collect()]  # as many as rounds follow
    a, b = dist.select(F.col("id").alias("src"), F.col("dist").alias("ls")), dist.select(F.col("id").alias("dst"), F.col("dist").alias("ld"))
    step = F.col("w") if weighted else F.lit(1)
    tight = settle(g.edges.join(a, "src").join(b, "dst").where(F.col("ld") == F.col("ls") + step).select("src", "dst", "ls", "ld"))
    known = scratch(spark)
    settle(dist.where(F.col("dist") == layers[0]).select("id", F.lit(1.0).alias("sigma")), f"{known}/at=0")
    for k, d in enumerate(layers[1:], 1):
        sigma = spark.read.schema("id long, sigma double, at int").parquet(known).select(F.col("id").alias("src"), "sigma")
        settle(tight.where(F.col("ld") == d).join(sigma, "src").groupBy(F.col("dst").alias("id")).agg(F.sum("sigma").alias("sigma")), f"{known}/at={k}")
    sigma = settle(spark.read.schema("id long, sigma double, at int").parquet(known).select("id", "sigma"))
    behind = scratch(spark)
    nodes = dist.join(sigma, "id")
    for k, d in enumerate(reversed(layers)):
        here = nodes.where(F.col("dist") == d).select("id", "sigma")
        if k:
            past = spark.read.schema("id long, sigma double, delta double, at int").parquet(behind)
            share = past.select(F.col("id").alias("dst"), ((1 + F.col("delta")) / F.col("sigma")).alias("x"))
            up = tight.where(F.col("ls") == d).join(share, "dst").groupBy(F.col("src").alias("id")).agg(F.sum("x").alias("x"))
            here = here.join(up, "id", "left")
        else:
            here = here.withColumn("x", F.lit(0.0))
        settle(here.select("id", "sigma", (F.col("sigma") * F.coalesce("x", F.lit(0.0))).alias("delta")), f"{behind}/at={k}")
    delta = spark.read.schema("id long, sigma double, delta double, at int").parquet(behind)
    out = g.nodes().join(delta, "id", "left")
    return out.select("id", F.coalesce("sigma", F.lit(0.0)).alias("sigma"), F.when(F.col("id") == source, 0.0).otherwise(F.coalesce("delta", F.lit(0.0))).alias("delta"))


def bfs_messages(pg: Partitioned, levels: DataFrame) -> DataFrame:
    """(phase, messages) of a partition-aware bfs: counted from the same relation the rounds use.

    A mirror with incoming edges sends once, if its earliest candidate is the node's level or it has no outgoing edge there; the
    owner of a changed node sends to every mirror with outgoing edges.
    """
    lv = levels.select("id", "level")
    cand = pg.edges.join(lv.select(F.col("id").alias("src"), F.col("level").alias("ls")), "src").groupBy(F.col("dst").alias("id"), "host").agg((F.min("ls") + 1).alias("cand"))
    mirrors = proxies(pg).where("not is_master").join(lv, "id")
    red = mirrors.join(cand, ["id", "host"]).where("cand = level or not has_out").agg(F.count("*").alias("messages")).select(F.lit("reduce").alias("phase"), "messages")
    out = mirrors.where("has_out").agg(F.count("*").alias("messages")).select(F.lit("broadcast").alias("phase"), "messages")
    return red.union(out)
