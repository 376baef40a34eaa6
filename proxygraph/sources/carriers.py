"""Graphs carried by the given tables: edges (src, dst, w), all long, without loops."""

from __future__ import annotations

import math
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

M31 = 1 << 31


@dataclass
class Graph:
    """Dense ids 0..n-1; ``edges``: distinct (src, dst, w); ``deg``: (id, out_deg, in_deg) if already written."""

    edges: DataFrame
    n: int
    deg: DataFrame | None = None

    def nodes(self) -> DataFrame:
        return self.edges.sparkSession.range(self.n).select("id")


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def _once(value: Column, body) -> Column:
    return F.transform(F.array(value), body)[0]


def mix31(x: Column) -> Column:
    """Portable 31-bit mixer; every intermediate is bound once, so the plan stays linear in size."""

    def step(v: Column) -> Column:
        return F.pmod(v * F.lit(1103515245).cast("long") + 12345, F.lit(M31))

    first = _once(step(x), lambda v: v.bitwiseXOR(F.shiftright(v, 15)))
    return _once(step(first), lambda v: v.bitwiseXOR(F.shiftright(v, 13)))


def rmat_from_seeds(seeds: DataFrame, scale: int) -> DataFrame:
    """(src, dst) of one edge per row of ``seeds`` (column x in [0, 2**31)): ``scale`` quadrant choices folded in one expression."""
    start = F.struct(F.col("x").cast("long").alias("x"), F.lit(0).cast("long").alias("a"), F.lit(0).cast("long").alias("b"))

    def level(acc: Column, k: Column) -> Column:
        def pick(x: Column) -> Column:
            r = F.pmod(F.shiftright(x, 8), F.lit(100))
            bit_a, bit_b = (r >= 76).cast("long"), (((r >= 57) & (r < 76)) | (r >= 95)).cast("long")
            return F.struct(x.alias("x"), (acc["a"] * 2 + bit_a).alias("a"), (acc["b"] * 2 + bit_b).alias("b"))

        return _once(mix31(F.pmod(acc["x"] + k * 40503, F.lit(M31))), pick)

    size = 1 << scale
    m = (81007 % size) | 1
    end = F.aggregate(F.sequence(F.lit(0).cast("long"), F.lit(scale - 1).cast("long")), start, level)
    out = seeds.select(end.alias("e"))
    return out.select(((F.col("e.a") * m + 12345) % size).alias("src"), ((F.col("e.b") * m + 12345) % size).alias("dst"))


def rmat_edges(spark: SparkSession, scale: int, edge_factor: int = 16, seed: int = 1) -> Graph:
    """A generated power-law graph of 2**scale nodes; any size, map-only but for the duplicate removal."""
    rows = spark.range((1 << scale) * edge_factor).select(F.pmod(F.col("id") * 1000003 + seed, F.lit(M31)).alias("x"))
    e = rmat_from_seeds(rows, scale).where("src <> dst").distinct()
    return Graph(e.withColumn("w", F.lit(1).cast("long")), 1 << scale)


def rmat(spark: SparkSession, sf_dir: str) -> Graph:
    li = table(spark, sf_dir, "lineitem")
    scale = int(math.floor(math.log2(li.count() / 16)))
    x = F.pmod(F.col("l_orderkey") * 1000003 + F.col("l_partkey") * 7919 + F.col("l_suppkey") * 104729 + F.col("l_linenumber") * 31, F.lit(M31))
    e = rmat_from_seeds(li.select(x.alias("x")), scale).where("src <> dst").distinct()
    return Graph(e.withColumn("w", F.lit(1).cast("long")), 1 << scale)


def basket(spark: SparkSession, sf_dir: str) -> Graph:
    """part -> next part of the same order, least quantity as weight."""
    w = W.partitionBy("l_orderkey").orderBy("l_linenumber", "l_partkey", "l_suppkey", "l_quantity", "l_extendedprice")
    li = table(spark, sf_dir, "lineitem").select("l_orderkey", F.col("l_partkey").alias("src"), F.lead("l_partkey").over(w).alias("dst"), F.col("l_quantity").cast("long").alias("q"))
    e = li.where("dst is not null and src <> dst").groupBy("src", "dst").agg(F.min("q").alias("w"))
    return Graph(e, table(spark, sf_dir, "part").count())


def trade(spark: SparkSession, sf_dir: str) -> Graph:
    """customer -> supplier, supplier ids behind the customers'."""
    n = table(spark, sf_dir, "customer").count()
    li = table(spark, sf_dir, "lineitem").select("l_orderkey", "l_suppkey", "l_quantity")
    o = table(spark, sf_dir, "orders").select(F.col("o_orderkey").alias("l_orderkey"), "o_custkey")
    e = li.join(o, "l_orderkey").groupBy(F.col("o_custkey").alias("src"), (F.col("l_suppkey") + n).alias("dst")).agg(F.sum("l_quantity").cast("long").alias("w"))
    return Graph(e, n + table(spark, sf_dir, "supplier").count())


def chain(spark: SparkSession, sf_dir: str) -> Graph:
    """event -> next event of the same user, whole seconds between (1 at least) as weight: paths of many rounds."""
    ev = table(spark, sf_dir, "events").select("event_id", "user_id", "ts")
    w = W.partitionBy("user_id").orderBy("ts", "event_id")
    e = ev.select(F.col("event_id").alias("src"), F.lead("event_id").over(w).alias("dst"), "ts", F.lead("ts").over(w).alias("later")).where("dst is not null")
    gap = F.greatest(F.timestamp_diff("SECOND", F.col("ts"), F.col("later")), F.lit(1))
    return Graph(e.select("src", "dst", gap.cast("long").alias("w")), ev.count())


def handoff(spark: SparkSession, sf_dir: str) -> Graph:
    """user -> next other user of the same hour; small and dense."""
    ev = table(spark, sf_dir, "events").select("event_id", "user_id", "ts")
    w = W.partitionBy(F.date_trunc("hour", "ts")).orderBy("ts", "event_id")
    e = ev.select(F.col("user_id").alias("src"), F.lead("user_id").over(w).alias("dst")).where("dst is not null and src <> dst").distinct()
    return Graph(e.withColumn("w", F.lit(1).cast("long")), (ev.agg(F.max("user_id")).first()[0] or -1) + 1)


def sparse_op(spark: SparkSession, sf_dir: str) -> Graph:
    """order -> part of its lines of quantity 49 or more, dense ids (orders first) of the nodes that have an edge: many fragments."""
    from .build import graph_from_edges

    n = table(spark, sf_dir, "orders").count()
    li = table(spark, sf_dir, "lineitem").where("l_quantity >= 49").select(F.col("l_orderkey").alias("src"), (F.col("l_partkey") + n).alias("dst"))
    return graph_from_edges(li)[0]


def _second_kind(links: DataFrame, n: int) -> Graph:
    """(src long, name): names get ids behind the ``n`` of the first kind, in their order."""
    from .build import dense_ids

    ids = dense_ids(links.select(F.col("name").alias("key")))
    e = links.join(ids.withColumnRenamed("key", "name"), "name").select("src", (F.col("id") + n).alias("dst")).distinct()
    return Graph(e.withColumn("w", F.lit(1).cast("long")), n + ids.count())


def doclines(spark: SparkSession, sf_dir: str) -> Graph:
    """document -> its distinct lines of 20 characters or more: many components, one large."""
    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    lines = docs.select(F.col("doc_id").alias("src"), F.explode(F.split("text", "\n")).alias("name")).where("length(name) >= 20")
    return _second_kind(lines, docs.count())


def web(spark: SparkSession, sf_dir: str) -> Graph:
    """page -> path of each link in it."""
    pages = table(spark, sf_dir, "pages").select("page_id", "html")
    links = pages.select(F.col("page_id").alias("src"), F.explode(F.regexp_extract_all("html", F.lit('href="([^"]*)"'), F.lit(1))).alias("name"))
    return _second_kind(links, pages.count())


CARRIERS = {"rmat": rmat, "basket": basket, "trade": trade, "chain": chain, "handoff": handoff, "sparse_op": sparse_op, "doclines": doclines, "web": web}
