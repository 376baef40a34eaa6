"""Partitioning policies: a host for every edge and an owner for every node.

Blocks come from a two-level prefix sum (no global window); their P boundaries are literals in a balanced CASE tree, so placing M
edges is map-only.  Only boundary tables of P (Cartesian) or P rows of P cuts (jagged) leave the executors.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from ..functions.model import grid_shape
from ..plans.lineage import drop, settle
from ..sources.carriers import M31, Graph, mix31


@dataclass
class Partitioned:
    """edges: (src, dst, w, host int); owners: (id, host int)."""

    graph: Graph
    edges: DataFrame
    owners: DataFrame
    hosts: int
    policy: str


def degrees(g: Graph) -> DataFrame:
    """(id, out_deg, in_deg), nodes without edges included."""
    if g.deg is not None:
        return g.deg
    ends = g.edges.select(F.col("src").alias("id"), F.lit(1).alias("o"), F.lit(0).alias("i")).union(g.edges.select("dst", F.lit(0), F.lit(1))).union(g.nodes().select("id", F.lit(0), F.lit(0)))
    return ends.groupBy("id").agg(F.sum("o").alias("out_deg"), F.sum("i").alias("in_deg"))


def prefix_sum(df: DataFrame, group: list[str], key: str, x: str, width: int) -> DataFrame:
    """``df`` plus ``s``: exclusive running sum of ``x`` by ``key``; buckets of ``width`` keys are summed first."""
    b = df.withColumn("__b", F.expr(f"{key} div {width}"))
    tot = b.groupBy(*group, "__b").agg(F.sum(x).alias("__t"))
    off = tot.select(*group, "__b", F.coalesce(F.sum("__t").over(W.partitionBy(*group).orderBy("__b").rowsBetween(W.unboundedPreceding, -1)), F.lit(0)).alias("__o"))
    inside = W.partitionBy(*group, "__b").orderBy(key).rowsBetween(W.unboundedPreceding, -1)
    return b.withColumn("__l", F.coalesce(F.sum(x).over(inside), F.lit(0))).join(off, [*group, "__b"]).withColumn("s", F.col("__l") + F.col("__o")).drop("__b", "__l", "__o")


def _width(n: int) -> int:
    return max(1, n // 1024)


def node_blocks(g: Graph, hosts: int, balance: str = "edges", side: str = "out", alpha: int = 1, beta: int = 1) -> DataFrame:
    """(id, block int): contiguous blocks; ``balance`` is nodes, edges or mix (alpha + beta * degree)."""
    if balance == "nodes":
        return g.nodes().select("id", F.expr(f"id * {hosts} div {max(g.n, 1)}").cast("int").alias("block"))
    deg = degrees(g).withColumn("x", F.col(f"{side}_deg") if balance == "edges" else alpha + beta * F.col(f"{side}_deg"))
    total = deg.agg(F.sum("x")).first()[0] or 0
    if not total:
        return node_blocks(g, hosts, "nodes")
    s = prefix_sum(deg.select("id", "x"), [], "id", "x", _width(g.n))
    return s.select("id", F.least(F.lit(hosts - 1), F.expr(f"s * {hosts} div {total}")).cast("int").alias("block"))


def block_bounds(blocks: DataFrame) -> list[tuple[int, int]]:
    """(first id, block) of every non-empty block: at most P rows."""
    return sorted((r["lo"], r["block"]) for r in blocks.groupBy("block").agg(F.min("id").alias("lo")).collect())


def block_of(col: Column, bounds: list[tuple[int, int]]) -> Column:
    """Block of an id by a balanced tree of comparisons with literal boundaries."""
    if len(bounds) < 2:  # no node at all: everything, that is nothing, is on host 0
        return F.lit(bounds[0][1] if bounds else 0)
    mid = len(bounds) // 2
    return F.when(col < bounds[mid][0], block_of(col, bounds[:mid])).otherwise(block_of(col, bounds[mid:]))


def cut_outgoing(g: Graph, hosts: int, balance: str = "edges") -> Partitioned:
    blocks = node_blocks(g, hosts, balance, "out")
    e = g.edges.withColumn("host", block_of(F.col("src"), block_bounds(blocks)))
    return Partitioned(g, e, blocks.withColumnRenamed("block", "host"), hosts, "oec")


def cut_incoming(g: Graph, hosts: int, balance: str = "edges") -> Partitioned:
    blocks = node_blocks(g, hosts, balance, "in")
    e = g.edges.withColumn("host", block_of(F.col("dst"), block_bounds(blocks)))
    return Partitioned(g, e, blocks.withColumnRenamed("block", "host"), hosts, "iec")


def cut_hybrid(g: Graph, hosts: int, side: str = "in", factor: int = 4, balance: str = "edges", threshold: int | None = None) -> Partitioned:
    """Edges of low-degree nodes follow that node's owner, edges of hubs the other end's; hubs exceed ``factor`` mean degrees, or ``threshold`` edges.

    ``side`` 'auto' takes the side of the greater maximum degree.
    """
    deg = degrees(g)
    if side == "auto":
        top = deg.agg(F.max("in_deg").alias("i"), F.max("out_deg").alias("o")).first()
        side = "in" if (top["i"] or 0) >= (top["o"] or 0) else "out"
    key, other = ("dst", "src") if side == "in" else ("src", "dst")
    hub = F.col(f"{side}_deg") * g.n > factor * g.edges.count() if threshold is None else F.col(f"{side}_deg") > threshold
    hubs = deg.where(hub).select(F.col("id").alias(key), F.lit(True).alias("hub"))
    blocks = node_blocks(g, hosts, balance, side)
    bounds = block_bounds(blocks)
    # fewer than n / factor nodes can be hubs; the planner broadcasts them only below its size limit
    e = g.edges.join(hubs, key, "left").withColumn("host", F.when(F.col("hub"), block_of(F.col(other), bounds)).otherwise(block_of(F.col(key), bounds)))
    return Partitioned(g, e.select(*g.edges.columns, "host"), blocks.withColumnRenamed("block", "host"), hosts, "hvc")


def cut_checkerboard(g: Graph, hosts: int) -> Partitioned:
    r, c = grid_shape(hosts)
    e = g.edges.withColumn("host", F.expr(f"(src * {r} div {max(g.n, 1)}) * {c} + dst * {c} div {max(g.n, 1)}").cast("int"))
    return Partitioned(g, e, node_blocks(g, hosts, "nodes").withColumnRenamed("block", "host"), hosts, "bvc")


def cut_cartesian(g: Graph, hosts: int, balance: str = "edges", initial: str = "OE") -> Partitioned:
    """Block rows, cyclic columns; an incoming initial cut transposes the roles of the two ends."""
    r, c = grid_shape(hosts)
    side, row, col = ("out", "src", "dst") if initial == "OE" else ("in", "dst", "src")
    blocks = node_blocks(g, hosts, balance, side)
    bounds = block_bounds(blocks)
    host = F.floor(block_of(F.col(row), bounds) / c) * c + block_of(F.col(col), bounds) % c
    return Partitioned(g, g.edges.withColumn("host", host.cast("int")), blocks.withColumnRenamed("block", "host"), hosts, "cart")


def cut_jagged(g: Graph, hosts: int, granularity: str = "block", balance: str = "edges") -> Partitioned:
    """Row blocks as the Cartesian cut; each row block (or each grid row, for 'stripe') has column cuts of its own that balance its edges."""
    r, c = grid_shape(hosts)
    blocks = node_blocks(g, hosts, balance, "out")
    e = g.edges.withColumn("rb", block_of(F.col("src"), block_bounds(blocks)))
    if granularity == "stripe":
        e = e.withColumn("rb", (F.floor(F.col("rb") / c) * c).cast("int"))
    per = e.groupBy("rb", "dst").agg(F.count("*").alias("x"))
    s = prefix_sum(per, ["rb"], "dst", "x", _width(g.n)).join(F.broadcast(e.groupBy("rb").agg(F.count("*").alias("t"))), "rb")
    cuts = s.withColumn("cb", F.least(F.lit(hosts - 1), F.expr(f"s * {hosts} div t")).cast("int")).groupBy("rb", "cb").agg(F.min("dst").alias("lo"))
    arrays = cuts.groupBy("rb").agg(F.sort_array(F.collect_list(F.struct("lo", "cb"))).alias("cuts"))  # P rows of at most P cuts
    cb = F.element_at(F.filter("cuts", lambda x: x["lo"] <= F.col("dst")), -1)["cb"]
    placed = e.join(F.broadcast(arrays), "rb").withColumn("host", (F.floor(F.col("rb") / c) * c + cb % c).cast("int"))
    return Partitioned(g, placed.select(*g.edges.columns, "host"), blocks.withColumnRenamed("block", "host"), hosts, "jvc")


def cut_random(g: Graph, hosts: int) -> Partitioned:
    """Unrestricted control: a hash of both ends."""
    host = F.pmod(mix31(F.pmod(F.col("src") * 1000003 + F.col("dst") * 7919, F.lit(M31))), F.lit(hosts)).cast("int")
    return Partitioned(g, g.edges.withColumn("host", host), node_blocks(g, hosts, "edges", "out").withColumnRenamed("block", "host"), hosts, "random")


def symmetrize(g: Graph) -> Graph:
    both = g.edges.select("src", "dst", "w").union(g.edges.select("dst", "src", "w"))
    return Graph(both.groupBy("src", "dst").agg(F.min("w").alias("w")), g.n)


def cut_undirected(g: Graph, hosts: int) -> Partitioned:
    return cut_outgoing(symmetrize(g), hosts)


def cut_from_owners(g: Graph, owners: DataFrame, hosts: int, end: str = "src", policy: str = "table") -> Partitioned:
    """A given (id, host) table owns the nodes; edges follow the owner of ``end``.  Owners need not be contiguous, so this is a join."""
    e = g.edges.join(owners.select(F.col("id").alias(end), "host").hint("merge"), end)
    return Partitioned(g, e.select("src", "dst", "w", "host"), owners.select("id", "host"), hosts, policy)


def cut_communities(g: Graph, hosts: int, rounds: int = 5, edge_imbalance: float = 1.1) -> Partitioned:
    """Label propagation from balanced blocks: nodes move to the part of most neighbours while it has room for their edges.

    Room is dealt out by a hash of the node in the share of free to asked capacity, so no part's movers are gathered in one task.
    """
    deg = degrees(g).select("id", F.col("out_deg").alias("x"))
    sym = settle(symmetrize(g).edges.select("src", "dst"))
    part = settle(node_blocks(g, hosts, "edges", "out").withColumnRenamed("block", "host").join(deg.hint("merge"), "id"))
    cap = edge_imbalance * (g.edges.count() or 1) / hosts
    for k in range(rounds):
        # a table of all nodes takes few bytes as Parquet and many as a hash table, so no join here may broadcast one
        near = settle(sym.join(part.select(F.col("id").alias("dst"), "host").hint("merge"), "dst").groupBy(F.col("src").alias("id"), "host").agg(F.count("*").alias("c")))
        both = near.join(part.select("id", F.col("host").alias("at"), "x").hint("merge"), "id")
        best = both.groupBy("id").agg(F.max(F.struct("c", (-F.col("host")).alias("h"))).alias("best"), F.max(F.when(F.col("host") == F.col("at"), F.col("c"))).alias("own"), F.first("x").alias("x"))
        want = settle(best.where(F.col("best.c") > F.coalesce("own", F.lit(0))).select("id", (-F.col("best.h")).alias("to"), "x"))
        load = {r["host"]: r["x"] for r in part.groupBy("host").agg(F.sum("x").alias("x")).collect()}  # one row a host
        asked = {r["to"]: r["x"] for r in want.groupBy("to").agg(F.sum("x").alias("x")).collect()}
        share = {h: min(1.0, max(0.0, cap - load.get(h, 0)) / x) if x else 1.0 for h, x in asked.items()}
        if not share:
            break
        limit = F.create_map(*(F.lit(v) for h, s in share.items() for v in (h, int(s * 1_000_000))))
        moved = want.where(F.pmod(F.xxhash64("id", F.lit(k)), F.lit(1_000_000)) < F.element_at(limit, F.col("to"))).select("id", "to")
        old, part = part, settle(part.join(moved.hint("merge"), "id", "left").select("id", F.coalesce("to", "host").alias("host"), "x"))
        for t in (near, want, old):
            drop(t)
    return cut_from_owners(g, part.select("id", "host"), hosts, "src", "xec")


def reverse(g: Graph) -> Graph:
    return Graph(g.edges.select(F.col("dst").alias("src"), F.col("src").alias("dst"), "w"), g.n)


def adjacency(g: Graph, side: str = "out", chunk: int = 4096) -> DataFrame:
    """(id, part, nbrs): sorted neighbour lists; a hub's list is split by neighbour range into parts of at most ``chunk`` ids."""
    a, b = ("src", "dst") if side == "out" else ("dst", "src")
    return g.edges.groupBy(F.col(a).alias("id"), F.expr(f"{b} div {chunk}").alias("part")).agg(F.sort_array(F.collect_list(F.struct(F.col(b).alias("nbr"), "w"))).alias("nbrs"))


def subgraph(g: Graph, keep: DataFrame) -> Graph:
    """Edges between nodes of ``keep`` (id)."""
    ids = keep.select("id")
    e = g.edges.join(ids.withColumnRenamed("id", "src"), "src", "left_semi").join(ids.withColumnRenamed("id", "dst"), "dst", "left_semi")
    return Graph(e, g.n)


CUTS = {"oec": cut_outgoing, "iec": cut_incoming, "hvc": cut_hybrid, "bvc": cut_checkerboard, "jvc": cut_jagged, "cart": cut_cartesian, "random": cut_random, "xec": cut_communities}


def with_degrees(g: Graph) -> Graph:
    """The graph with its degrees written once, for several cuts of it."""
    return Graph(g.edges, g.n, settle(degrees(g)))


def place_all(g: Graph, names: tuple[str, ...], hosts: int) -> DataFrame:
    """The edges with a column ``host_<policy>`` for each policy: several cuts in one pass."""
    e = g.edges
    for p in sorted(names, key=lambda p: p == "hvc"):  # the only cut that moves edges comes last
        e = CUTS[p](Graph(e, g.n, g.deg), hosts).edges.withColumnRenamed("host", f"host_{p}")
    return e


def by_policy(names: tuple[str, ...]) -> Column:
    """Generator of (policy, host) from the columns of ``place_all``."""
    return F.inline(F.array(*(F.struct(F.lit(p).alias("policy"), F.col(f"host_{p}").alias("host")) for p in names)))
