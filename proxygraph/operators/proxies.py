"""Proxies of nodes on hosts, and the static measures over them."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .policies import Partitioned


def proxies(pg: Partitioned) -> DataFrame:
    """(id, host, is_master, has_in, has_out): combined on the map side before one shuffle."""
    t, f = F.lit(True), F.lit(False)
    rows = pg.edges.select(F.col("src").alias("id"), "host", f.alias("m"), f.alias("i"), t.alias("o")).union(pg.edges.select("dst", "host", f, t, f)).union(pg.owners.select("id", "host", t, f, f))
    return rows.groupBy("id", "host").agg(F.bool_or("m").alias("is_master"), F.bool_or("i").alias("has_in"), F.bool_or("o").alias("has_out"))


def replication(pg: Partitioned) -> DataFrame:
    """One row: proxies, nodes, avg_replication, max_replication."""
    per = proxies(pg).groupBy("id").agg(F.count("*").alias("r"))
    return per.agg(F.sum("r").alias("proxies"), F.count("*").alias("nodes"), F.round(F.sum("r") / F.count("*"), 6).alias("avg_replication"), F.max("r").alias("max_replication"))


def static_balance(pg: Partitioned) -> DataFrame:
    """One row: edges, max_edges, balance (max over mean of all hosts, empty ones too)."""
    per = pg.edges.groupBy("host").agg(F.count("*").alias("c"))
    return per.agg(F.sum("c").alias("edges"), F.max("c").alias("max_edges"), F.round(F.max("c") * pg.hosts / F.sum("c"), 6).alias("balance"))


def partners(pg: Partitioned) -> DataFrame:
    """(phase, from_host, to_host, n): in-mirrors reduce to owners, owners broadcast to out-mirrors."""
    m = proxies(pg).where("not is_master").join(pg.owners.withColumnRenamed("host", "owner"), "id")
    red = m.where("has_in").select(F.lit("reduce").alias("phase"), F.col("host").alias("from_host"), F.col("owner").alias("to_host"))
    out = m.where("has_out").select(F.lit("broadcast").alias("phase"), F.col("owner").alias("from_host"), F.col("host").alias("to_host"))
    return red.union(out).groupBy("phase", "from_host", "to_host").agg(F.count("*").alias("n"))


def partner_summary(pg: Partitioned) -> DataFrame:
    """(phase, pairs, mirrors)."""
    return partners(pg).groupBy("phase").agg(F.count("*").alias("pairs"), F.sum("n").alias("mirrors"))


def check_partition(pg: Partitioned) -> DataFrame:
    """(rule, id): broken invariants; empty means sound."""
    p = proxies(pg)
    masters = p.groupBy("id").agg(F.sum(F.col("is_master").cast("int")).alias("c")).where("c <> 1").select(F.lit("one master").alias("rule"), "id")
    out = masters
    if pg.policy == "oec":
        out = out.union(p.where("has_out and not is_master").select(F.lit("source is master"), "id"))
    if pg.policy == "iec":
        out = out.union(p.where("has_in and not is_master").select(F.lit("destination is master"), "id"))
    if pg.policy == "cart":
        from ..functions.model import grid_shape

        r, c = grid_shape(pg.hosts)
        out = out.union(p.groupBy("id").count().where(F.col("count") > r + c - 1).select(F.lit("replication bound"), "id"))
    return out


def replication_profile(pg: Partitioned) -> DataFrame:
    """(r, nodes): how many nodes have r proxies."""
    return proxies(pg).groupBy("id").agg(F.count("*").alias("r")).groupBy("r").agg(F.count("*").alias("nodes"))


def partner_counts(pg: Partitioned) -> DataFrame:
    """(host, reduce_partners, bcast_partners): other hosts a host sends to, per phase."""
    p = partners(pg)
    count = lambda phase: F.count(F.when(F.col("phase") == phase, 1))
    return p.groupBy(F.col("from_host").alias("host")).agg(count("reduce").alias("reduce_partners"), count("broadcast").alias("bcast_partners"))


def mirrors_per_host(pg: Partitioned) -> DataFrame:
    """(host, masters, in_mirrors, out_mirrors, interior): interior nodes have no mirror at all."""
    p = proxies(pg)
    alone = p.groupBy("id").agg(F.count("*").alias("r")).where("r = 1").select("id", F.lit(1).alias("alone"))
    mirror = ~F.col("is_master")
    return p.join(alone, "id", "left").groupBy("host").agg(
        F.count(F.when(F.col("is_master"), 1)).alias("masters"), F.count(F.when(mirror & F.col("has_in"), 1)).alias("in_mirrors"),
        F.count(F.when(mirror & F.col("has_out"), 1)).alias("out_mirrors"), F.count("alone").alias("interior"),
    )


def moved_edges(a: Partitioned, b: Partitioned) -> DataFrame:
    """(from_host, to_host, edges) that differ between two partitions of one graph."""
    to = b.edges.select("src", "dst", F.col("host").alias("to_host"))
    return a.edges.select("src", "dst", F.col("host").alias("from_host")).join(to, ["src", "dst"]).where("from_host <> to_host").groupBy("from_host", "to_host").agg(F.count("*").alias("edges"))
