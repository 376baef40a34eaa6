"""Partitions on disk: one folder a host, so a host's edges are read by partition pruning."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators.policies import Partitioned
from .carriers import Graph


def save_partition(pg: Partitioned, path: str) -> None:
    pg.edges.repartition("host", "src").sortWithinPartitions("host", "src", "dst").write.partitionBy("host").parquet(f"{path}/edges")
    pg.owners.write.partitionBy("host").parquet(f"{path}/owners")
    pg.edges.sparkSession.createDataFrame([(pg.policy, pg.hosts, pg.graph.n)], "policy string, hosts int, n long").coalesce(1).write.json(f"{path}/meta")


def load_partition(spark: SparkSession, path: str, hosts: list[int] | None = None) -> Partitioned:
    """``hosts``: only these hosts' slices are listed and read."""
    meta = spark.read.schema("policy string, hosts int, n long").json(f"{path}/meta").first()
    edges = spark.read.schema("src long, dst long, w long, host int").parquet(f"{path}/edges")
    owners = spark.read.schema("id long, host int").parquet(f"{path}/owners")
    if hosts is not None:
        edges, owners = edges.where(F.col("host").isin(hosts)), owners.where(F.col("host").isin(hosts))
    return Partitioned(Graph(edges.select("src", "dst", "w"), meta["n"]), edges, owners, meta["hosts"], meta["policy"])


def read_edges(spark: SparkSession, path: str, kind: str = "parquet", src: str = "src", dst: str = "dst", w: str | None = None) -> DataFrame:
    """(src, dst, w) from Parquet, ORC, JSON, CSV with a header, or a text list of blank-separated ids ('#' starts a comment)."""
    if kind == "text":
        parts = F.split(F.trim("value"), r"\s+")
        rows = spark.read.text(path).where("trim(value) <> '' and not startswith(trim(value), '#')").select(parts.alias("p"))
        weight = F.coalesce(F.get("p", 2), F.lit("1"))
        return rows.select(F.get("p", 0).cast("long").alias("src"), F.get("p", 1).cast("long").alias("dst"), weight.cast("long").alias("w"))
    reader = spark.read.option("header", True) if kind == "csv" else spark.read
    rows = reader.format(kind).load(path)
    return rows.select(F.col(src).cast("long").alias("src"), F.col(dst).cast("long").alias("dst"), (F.col(w) if w else F.lit(1)).cast("long").alias("w"))


def register_views(pg: Partitioned, prefix: str) -> None:
    from ..operators.proxies import proxies

    for name, df in {"edges": pg.edges, "owners": pg.owners, "proxies": proxies(pg)}.items():
        df.createOrReplaceTempView(f"{prefix}_{name}")
