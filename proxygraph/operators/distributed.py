"""Applications on a partitioned graph: hosts compute on their own edges, mirrors reduce to masters, masters broadcast to mirrors.

A host is a value of the column ``host``; nothing but the two phases joins rows of different hosts.  Every proxy has a value of its own, and an
edge only reads the proxy of its source on its own host, so answers can be right only if the phases carry what is needed.  Routes (who
has a proxy where) are built once a partition and serve every round.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..plans.lineage import drop, scratch, settle
from .policies import Partitioned, degrees
from .proxies import proxies

TRAFFIC = "phase string, from_host int, to_host int, n long, round int"


@dataclass
class Outcome:
    """values: (id, value) at the masters; traffic: (round, phase, from_host, to_host, n), values sent between hosts; rounds."""

    values: DataFrame
    traffic: DataFrame
    rounds: int


def routes(pg: Partitioned) -> DataFrame:
    """(id, host, owner, is_master, has_in, has_out) of every proxy."""
    return proxies(pg).join(pg.owners.withColumnRenamed("host", "owner"), "id")


def reduce_to_master(partials: DataFrame, routes_: DataFrame, combine) -> DataFrame:
    """(id, x): what the hosts found, combined at the owners.  ``partials``: (host, id, x)."""
    return partials.join(routes_.select("host", "id", "owner", "is_master"), ["host", "id"]).groupBy("id").agg(combine("x").alias("x"))


def broadcast_from_master(changed: DataFrame, routes_: DataFrame, gas: bool = False) -> DataFrame:
    """(host, id, owner, x): new values of changed nodes at their mirrors, those with outgoing edges only unless ``gas``.  ``changed``: (id, x)."""
    mirrors = routes_.where("not is_master" if gas else "not is_master and has_out")
    return changed.join(mirrors.select("id", "host", "owner"), "id")


def _count(sent: DataFrame, phase: str, a: str, b: str) -> DataFrame:
    return sent.groupBy(F.lit(phase).alias("phase"), F.col(a).alias("from_host"), F.col(b).alias("to_host")).agg(F.count("*").alias("n"))


def least_values(pg: Partitioned, start: DataFrame, along, sync: str = "aware", max_rounds: int = 100_000) -> Outcome:
    """Least value reachable from ``start`` (id, value); ``along(value, w)`` is the value an edge hands on.

    aware: a mirror sends if it improved on the best value it has seen, and mirrors with outgoing edges hear of changes.  gas: all mirrors of a node that
    any host found a value for send, and all mirrors of a changed node hear of it.  Masters start; round 0 is the broadcast of their values.
    """
    gas = sync == "gas"
    spark = pg.edges.sparkSession
    ways = settle(routes(pg))
    edges = settle(pg.edges.select("host", "src", "dst", "w"))
    trace = scratch(spark)
    masters = ways.where("is_master").select("host", "id")
    heard = settle(broadcast_from_master(start.select("id", F.col("value").alias("x")), ways, gas))
    settle(_count(heard, "broadcast", "owner", "host"), f"{trace}/round=0")
    state = settle(masters.join(start, "id").select("host", "id", "value", F.lit(True).alias("fresh")).union(heard.select("host", "id", "x", F.lit(True))))
    for k in range(1, max_rounds + 1):
        front = state.where("fresh").select("host", F.col("id").alias("src"), "value")
        if front.isEmpty():
            return Outcome(state.join(masters, ["host", "id"]).select("id", "value"), spark.read.schema(TRAFFIC).parquet(trace), k - 1)
        found = edges.join(front, ["host", "src"]).groupBy("host", F.col("dst").alias("id")).agg(F.min(along(F.col("value"), F.col("w"))).alias("x"))
        better = F.col("value").isNull() | (F.col("x") < F.col("value"))
        local = settle(found.join(state.select("host", "id", "value"), ["host", "id"], "left").withColumn("better", better).join(ways.select("host", "id", "owner", "is_master"), ["host", "id"]))
        if gas:
            sent = local.select("id").distinct().join(ways.where("not is_master").select("id", "host", "owner"), "id")
        else:
            sent = local.where("better and not is_master")
        at_master = local.where("better").groupBy("id", "owner").agg(F.min("x").alias("x"))
        old = state.select(F.col("host").alias("owner"), "id", "value")
        changed = settle(at_master.join(old, ["owner", "id"], "left").where(F.col("value").isNull() | (F.col("x") < F.col("value"))).select("id", "owner", "x"))
        heard = settle(broadcast_from_master(changed.select("id", "x"), ways, gas))
        settle(_count(sent, "reduce", "host", "owner").union(_count(heard, "broadcast", "owner", "host")), f"{trace}/round={k}")
        rows = state.select("host", "id", "value", F.lit(False).alias("fresh")).union(local.where("better").select("host", "id", "x", F.lit(False)))
        rows = rows.union(changed.select("owner", "id", "x", F.lit(True))).union(heard.select("host", "id", "x", F.lit(True)))
        new = settle(rows.groupBy("host", "id").agg(F.min("value").alias("value"), F.bool_or("fresh").alias("fresh")))
        for t in (state, local, changed, heard):
            drop(t)
        state = new
    raise RuntimeError("values did not settle")


def pagerank(pg: Partitioned, rounds: int = 100, damping: float = 0.85) -> Outcome:
    """Damped ranks: partial sums of every host reduce to the masters, new ranks go to the mirrors with outgoing edges; dangling mass is dropped."""
    spark, n = pg.edges.sparkSession, max(pg.graph.n, 1)
    ways = settle(routes(pg))
    deg = degrees(pg.graph).select(F.col("id").alias("src"), "out_deg")
    edges = settle(pg.edges.join(deg, "src").select("host", "src", "dst", "out_deg"))
    masters = ways.where("is_master").select("id", "host", "owner")
    rank = settle(ways.where("is_master or has_out").select("host", "id", "is_master", F.lit(1.0 / n).alias("value")))
    for _ in range(rounds):
        part = edges.join(rank.select("host", F.col("id").alias("src"), "value"), ["host", "src"]).groupBy("host", F.col("dst").alias("id")).agg(F.sum(F.col("value") / F.col("out_deg")).alias("x"))
        got = reduce_to_master(part, ways, F.sum)
        at_master = masters.join(got, "id", "left").select("id", "host", (F.lit((1 - damping) / n) + damping * F.coalesce("x", F.lit(0.0))).alias("x"))
        at_master = settle(at_master)
        heard = broadcast_from_master(at_master.select("id", "x"), ways)
        new = settle(at_master.select("host", "id", F.lit(True).alias("is_master"), F.col("x").alias("value")).union(heard.select("host", "id", F.lit(False), "x")))
        drop(at_master)
        drop(rank)
        rank = new
    # every round sends the same: all in-mirrors reduce, all out-mirrors receive
    one = _count(ways.where("not is_master and has_in"), "reduce", "host", "owner").union(_count(ways.where("not is_master and has_out"), "broadcast", "owner", "host"))
    traffic = one.withColumn("round", F.explode(F.sequence(F.lit(0), F.lit(rounds - 1)))) if rounds else one.limit(0).withColumn("round", F.lit(0))
    return Outcome(rank.where("is_master").select("id", "value"), traffic, rounds)


def run(pg: Partitioned, app: str, source: int = 0, sync: str = "aware", rounds: int = 100) -> Outcome:
    """bfs, sssp, cc (on a symmetrised graph) or pr."""
    if app == "pr":
        return pagerank(pg, rounds)
    one = pg.edges.sparkSession.range(1).select(F.lit(source).cast("long").alias("id"), F.lit(0).cast("long").alias("value"))
    if app == "cc":
        return least_values(pg, pg.graph.nodes().withColumn("value", F.col("id")), lambda v, w: v, sync)
    return least_values(pg, one, (lambda v, w: v + 1) if app == "bfs" else (lambda v, w: v + w), sync)
