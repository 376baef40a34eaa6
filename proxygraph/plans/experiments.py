"""The registered queries: experiment workloads on the given tables."""

from __future__ import annotations

from functools import partial

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from ..functions import model, surface
from ..operators import apps, distributed, policies, programs, proxies, sync
from ..sources import build, store
from ..sources.carriers import CARRIERS, Graph, table
from ..streaming import edges as streams
from . import oracle, rows
from .lineage import scratch, settle

HOSTS = 8
CELL_GRAPHS, CELL_HOSTS, CELL_POLICIES = ("basket", "trade"), (32, 256), ("oec", "iec", "cart")
SIMPLIFY = (("drop", "min"), ("drop", "sum"), ("keep", "max"), ("keep", "count"))
POLICIES = ("oec", "iec", "hvc", "bvc", "jvc", "cart", "random")
#: The value that an edge hands on, by app.
ALONG = {"bfs": lambda v, w: v + 1, "sssp": lambda v, w: v + w, "cc": lambda v, w: v}

# fixed values: published seconds on crawl and power-law inputs, columns ec, cart and the best of all policies, at 32 and 256 hosts
PUBLISHED = [
    ("kron30", "bc", 32, 40.9, 22.6, 22.6), ("kron30", "bfs", 32, 3.0, 2.9, 2.6), ("kron30", "cc", 32, 4.8, 4.2, 4.2), ("kron30", "pr", 32, 211.6, 339.9, 191.9), ("kron30", "sssp", 32, 6.1, 4.8, 4.8),
    ("clueweb12", "bc", 32, 439.1, 539.1, 136.2), ("clueweb12", "bfs", 32, 8.9, 19.2, 8.9), ("clueweb12", "cc", 32, 16.9, 19.6, 7.5), ("clueweb12", "pr", 32, 219.6, 217.9, 193.5), ("clueweb12", "sssp", 32, 13.1, 31.7, 13.1),
    ("kron30", "bc", 256, 39.1, 10.0, 10.0), ("kron30", "bfs", 256, 2.4, 1.0, 1.0), ("kron30", "cc", 256, 4.2, 1.9, 1.9), ("kron30", "pr", 256, 64.2, 72.9, 57.6), ("kron30", "sssp", 256, 3.8, 1.8, 1.8),
    ("clueweb12", "bc", 256, 420.0, 266.9, 266.9), ("clueweb12", "bfs", 256, 27.1, 14.6, 14.6), ("clueweb12", "cc", 256, 84.7, 7.3, 7.3), ("clueweb12", "pr", 256, 82.3, 60.8, 58.6), ("clueweb12", "sssp", 256, 32.5, 21.8, 21.8),
]


def graph(spark: SparkSession, sf_dir: str, carrier: str) -> Graph:
    g = CARRIERS[carrier](spark, sf_dir)
    return Graph(settle(g.edges), g.n)


def placed(spark: SparkSession, sf_dir: str, carrier: str, policy: str) -> policies.Partitioned:
    pg = policies.CUTS[policy](graph(spark, sf_dir, carrier), HOSTS)
    pg.edges, pg.owners = settle(pg.edges), settle(pg.owners)
    return pg


def assign(spark, sf_dir, policy: str) -> DataFrame:
    return placed(spark, sf_dir, "basket", policy).edges.select("src", "dst", "host")


def balance(spark, sf_dir, policy: str) -> DataFrame:
    return proxies.static_balance(placed(spark, sf_dir, "rmat", policy))


def replication(spark, sf_dir, policy: str) -> DataFrame:
    return proxies.replication(placed(spark, sf_dir, "rmat", policy))


def partners(spark, sf_dir, policy: str) -> DataFrame:
    return proxies.partners(placed(spark, sf_dir, "rmat", policy))


def properties(spark, sf_dir, carrier: str) -> DataFrame:
    g = graph(spark, sf_dir, carrier)
    one = policies.degrees(g).agg(F.count("*").alias("nodes"), F.sum("out_deg").alias("edges"), F.max("out_deg").alias("max_out"), F.max("in_deg").alias("max_in"))
    ratio = F.round(F.col("edges").cast("double") / F.col("nodes"), 6)
    return one.withColumn("edges_per_node", ratio).withColumn("csr_bytes", 8 * (F.col("nodes") + 1 + F.col("edges")))


def dense_edges(spark, sf_dir, order: str) -> DataFrame:
    """customer -> part, quantities summed, keys far apart made dense."""
    li = table(spark, sf_dir, "lineitem").select("l_orderkey", (F.col("l_partkey") + 1000000007).alias("part"), F.col("l_quantity").cast("long").alias("q"))
    rows = li.join(table(spark, sf_dir, "orders").select(F.col("o_orderkey").alias("l_orderkey"), "o_custkey"), "l_orderkey")
    return build.graph_from_edges(rows, "o_custkey", "part", "q", combine="sum", order=order)[0].edges


def simplified(spark, sf_dir, loops: str, combine: str) -> DataFrame:
    w = W.partitionBy("l_orderkey").orderBy("l_linenumber", "l_partkey", "l_suppkey", "l_quantity", "l_extendedprice")
    rows = table(spark, sf_dir, "lineitem").select(F.col("l_partkey").alias("src"), F.lead("l_partkey").over(w).alias("dst"), F.col("l_quantity").cast("long").alias("w"))
    return build.simplify(rows, loops, combine)


def scattered(spark, sf_dir, carrier: str) -> DataFrame:
    return build.affine_permutation(graph(spark, sf_dir, carrier), 81007, 12345).edges


def bfs(spark, sf_dir, carrier: str) -> DataFrame:
    g = graph(spark, sf_dir, carrier)
    return apps.bfs(g, apps.pick_source(g))


def bfs_messages(spark, sf_dir, policy: str) -> DataFrame:
    pg = placed(spark, sf_dir, "rmat", policy)
    return apps.bfs_messages(pg, settle(apps.bfs(pg.graph, apps.pick_source(pg.graph))))


def sssp(spark, sf_dir, carrier: str) -> DataFrame:
    g = graph(spark, sf_dir, carrier)
    return apps.sssp(g, apps.pick_source(g))


def pagerank(spark, sf_dir, carrier: str) -> DataFrame:
    return apps.pagerank(graph(spark, sf_dir, carrier), rounds=10).select("id", F.round("rank", 8).alias("rank"))


def components(spark, sf_dir, carrier: str) -> DataFrame:
    return apps.components(graph(spark, sf_dir, carrier))


def betweenness(spark, sf_dir, carrier: str) -> DataFrame:
    g = graph(spark, sf_dir, carrier)
    return apps.betweenness(g, apps.pick_source(g)).select("id", F.round("sigma", 6).alias("sigma"), F.round("delta", 6).alias("delta"))


def traced_bfs(spark, sf_dir, policy: str) -> tuple[policies.Partitioned, programs.Run]:
    pg = placed(spark, sf_dir, "rmat", policy)
    return pg, programs.run_bfs(pg.graph, apps.pick_source(pg.graph))


def sync_bfs(spark, sf_dir, policy: str) -> DataFrame:
    """Every way to synchronise one bfs: (sync, phase, messages, pairs)."""
    pg, run = traced_bfs(spark, sf_dir, policy)
    mirrors, out = settle(sync.routes(pg)), None
    for kind in sync.SYNCS:
        one = sync.summary(sync.messages(pg, run.changed, kind, mirrors)).select(F.lit(kind).alias("sync"), "phase", "messages", "pairs")
        out = one if out is None else out.union(one)
    return out


def sync_sssp(spark, sf_dir, policy: str) -> DataFrame:
    pg = placed(spark, sf_dir, "basket", policy)
    run = programs.run_sssp(pg.graph, apps.pick_source(pg.graph))
    return sync.summary(sync.messages(pg, run.changed))


def sync_cc(spark, sf_dir, policy: str) -> DataFrame:
    g = policies.symmetrize(graph(spark, sf_dir, "rmat"))
    pg = policies.CUTS[policy](Graph(settle(g.edges), g.n), HOSTS)
    pg.edges = settle(pg.edges)
    return sync.summary(sync.messages(pg, programs.run_components(pg.graph).changed))


def sync_pr(spark, sf_dir, policy: str) -> DataFrame:
    pg = placed(spark, sf_dir, "rmat", policy)
    return sync.summary(sync.messages(pg, programs.every_round(pg.graph, 10)))


def dynamic_balance(spark, sf_dir) -> DataFrame:
    """(policy, edges_touched, balance) of bfs: one graph, one trace of changed nodes and one pass over the edges serve every cut."""
    g = policies.with_degrees(graph(spark, sf_dir, "rmat"))
    run = programs.run_bfs(g, apps.pick_source(g))
    return sync.dynamic_balances(policies.place_all(g, POLICIES, HOSTS), POLICIES, HOSTS, run.changed)


def model_check(spark, sf_dir) -> DataFrame:
    """Estimated and observed bytes of bfs under three cuts, and the rank of each cut by either (1 moves least)."""
    out = None
    for p in ("iec", "hvc", "cart"):
        one = settle(sync.model_check(*(lambda x: (x[0], x[1].changed))(traced_bfs(spark, sf_dir, p))))
        out = one if out is None else out.union(one)
    by = lambda c: F.rank().over(W.orderBy(c)).cast("long")  # noqa: E731  three rows
    return out.withColumn("rank_estimated", by("estimated")).withColumn("rank_observed", by("observed"))


def round_volume(spark, sf_dir, policy: str) -> DataFrame:
    """(round, phase, bytes) of a bfs, the cheapest encoding of each pair of hosts."""
    pg, run = traced_bfs(spark, sf_dir, policy)
    mirrors = settle(sync.routes(pg))
    return sync.volume(pg, sync.messages(pg, run.changed, "aware", mirrors), mirrors)


def volume_classes(spark, sf_dir) -> DataFrame:
    per = settle(round_volume(spark, sf_dir, "cart"))
    return sync.volume_classes(per, 10_000, 100_000)


def placed_for(spark, sf_dir, app: str, policy: str, hosts: int = HOSTS) -> tuple[policies.Partitioned, int]:
    """A partition for an app: weighted basket for sssp and pr, power-law for bfs, its symmetric closure for cc."""
    g = graph(spark, sf_dir, "basket" if app in ("sssp", "pr") else "rmat")
    if app == "cc":
        g = policies.symmetrize(g)
        g = Graph(settle(g.edges), g.n)
    pg = policies.CUTS[policy](g, hosts)
    pg.edges, pg.owners = settle(pg.edges), settle(pg.owners)
    return pg, apps.pick_source(g)


def partitioned_answer(spark, sf_dir, app: str, policy: str, hosts: int = HOSTS) -> DataFrame:
    """The app run host by host with both phases; the answer must not depend on the cut or the number of hosts."""
    pg, source = placed_for(spark, sf_dir, app, policy, hosts)
    value = distributed.run(pg, app, source, rounds=10).values
    names = {"bfs": "level", "sssp": "dist", "cc": "component", "pr": "rank"}
    kind = {"bfs": F.col("value").cast("int"), "pr": F.round("value", 8)}.get(app, F.col("value"))
    return value.select("id", kind.alias(names[app]))


def partitioned_messages(spark, sf_dir, app: str, policy: str) -> DataFrame:
    """(phase, messages) that the run itself sent."""
    pg, source = placed_for(spark, sf_dir, app, policy)
    sent = distributed.run(pg, app, source, rounds=10).traffic.groupBy("phase").agg(F.sum("n").alias("messages"))
    both = spark.createDataFrame([("reduce",), ("broadcast",)], "phase string")
    return both.join(sent, "phase", "left").select("phase", F.coalesce("messages", F.lit(0)).alias("messages"))


def compare_sync(spark, sf_dir, app: str) -> DataFrame:
    """(policy, sync, messages) of edge-cuts synchronised aware of the partition and not: what the rival comparison moves."""
    g = graph(spark, sf_dir, "basket" if app == "sssp" else "rmat")
    if app == "cc":
        g = policies.symmetrize(g)
        g = Graph(settle(g.edges), g.n)
    g, source, along = policies.with_degrees(g), apps.pick_source(g), ALONG[app]
    run = programs.run_components(g, True) if app == "cc" else programs.run_sssp(g, source) if app == "sssp" else programs.run_bfs(g, source)
    out = None
    for p in ("oec", "iec"):
        one = sync.totals(policies.CUTS[p](g, HOSTS), run, along).select(F.lit(p).alias("policy"), "sync", "messages")
        out = one if out is None else out.union(one)
    return out


def dynamic_balance_of(spark, sf_dir, app: str) -> DataFrame:
    """(policy, edges_touched, balance) of sssp or cc: one trace of changed nodes serves every cut, as answers do not depend on it."""
    g = graph(spark, sf_dir, "basket" if app == "sssp" else "rmat")
    if app == "cc":
        g = policies.symmetrize(g)
        g = Graph(settle(g.edges), g.n)
    run, out = programs.run_sssp(g, apps.pick_source(g)) if app == "sssp" else programs.run_components(g), None
    for p in POLICIES:
        one = sync.dynamic_balance(policies.CUTS[p](g, HOSTS), run.changed).select(F.lit(p).alias("policy"), "edges_touched", "balance")
        out = one if out is None else out.union(one)
    return out


def host_edges_balance(spark, sf_dir) -> DataFrame:
    """(policy, edges_touched, balance) of pr, which touches every edge in every round: ten rounds.  One graph and one pass over its edges serve every cut."""
    g = policies.with_degrees(graph(spark, sf_dir, "rmat"))
    per = policies.place_all(g, POLICIES, HOSTS).select(policies.by_policy(POLICIES)).groupBy("policy", "host").agg(F.count("*").alias("c"))
    return per.groupBy("policy").agg((F.sum("c") * 10).alias("edges_touched"), F.round(F.max("c") * HOSTS / F.sum("c"), 6).alias("balance"))


def layout(spark, sf_dir, policy: str) -> DataFrame:
    """(row_block, col_block, host, edges): how a cut lays out the blocks of the adjacency matrix."""
    pg = placed(spark, sf_dir, "rmat", policy)
    block = lambda c: F.expr(f"{c} * {HOSTS} div {pg.graph.n}").cast("int")
    return pg.edges.groupBy(block("src").alias("row_block"), block("dst").alias("col_block"), "host").agg(F.count("*").alias("edges"))


def mirrors(spark, sf_dir, policy: str) -> DataFrame:
    return proxies.mirrors_per_host(placed(spark, sf_dir, "rmat", policy))


def profile(spark, sf_dir, policy: str) -> DataFrame:
    return proxies.replication_profile(placed(spark, sf_dir, "rmat", policy))


def replication_scaling(spark, sf_dir) -> DataFrame:
    """(policy, hosts, avg_replication) from 4 to 256 hosts."""
    g, out = graph(spark, sf_dir, "rmat"), None
    for p in ("oec", "bvc", "cart"):
        for hosts in (4, 16, 64, 256):
            one = proxies.replication(policies.CUTS[p](g, hosts)).select(F.lit(p).alias("policy"), F.lit(hosts).alias("hosts"), "avg_replication")
            out = one if out is None else out.union(one)
    return out


def pattern_table(spark, sf_dir) -> DataFrame:
    """Phases, partners and messages of one full round that moves eight bytes for every unit sold, by return flag, under three cuts."""
    cells = [model.pattern_row(p, h, 0)[:5] for p in ("ec", "hvc", "cart") for h in (8, 32, 256)]
    shapes = spark.createDataFrame(cells, "policy string, hosts int, phases int, partners int, messages long")
    total = table(spark, sf_dir, "lineitem").groupBy("l_returnflag").agg((F.sum(F.col("l_quantity").cast("long")) * 8).alias("total"))
    return total.crossJoin(F.broadcast(shapes)).select("l_returnflag", *shapes.columns, F.expr("total div messages").alias("bytes_each"))


def initial_cuts(spark, sf_dir) -> DataFrame:
    """(app, policy, skew, initial) of the trade graph; its skew is 'both' if each greatest degree exceeds four means, else 'crawl'."""
    cells = [(a, p, k, model.initial_cut(a, p, k)) for a in model.INITIAL for p in ("ec", "hvc", "bvc", "jvc", "cart") for k in ("both", "crawl")]
    every = spark.createDataFrame(cells, "app string, policy string, skew string, initial string")
    skewed = F.least("max_out", "max_in") * F.col("nodes") > 4 * F.col("edges")
    return every.join(properties(spark, sf_dir, "trade").select(F.when(skewed, "both").otherwise("crawl").alias("skew")), "skew").select(*every.columns)


def published(spark) -> DataFrame:
    """The published cells, for checks of the closed forms."""
    return spark.createDataFrame(PUBLISHED, "graph string, app string, hosts int, ec double, cart double, best double")


def cells(spark, sf_dir) -> DataFrame:
    """(graph, hosts, ec, cart, best): edges of the busiest host under an outgoing edge-cut, a Cartesian cut, and the best of CELL_POLICIES."""
    out = None
    for carrier in CELL_GRAPHS:
        g = policies.with_degrees(graph(spark, sf_dir, carrier))
        for hosts in CELL_HOSTS:
            per = policies.place_all(g, CELL_POLICIES, hosts).select(policies.by_policy(CELL_POLICIES)).groupBy("policy", "host").agg(F.count("*").alias("c"))
            one = per.groupBy(F.lit(carrier).alias("graph"), F.lit(hosts).alias("hosts"), "policy").agg(F.max("c").cast("double").alias("most"))
            out = one if out is None else out.union(one)
    of = lambda policy: F.max(F.when(F.col("policy") == policy, F.col("most")))
    return out.groupBy("graph", "hosts").agg(of("oec").alias("ec"), of("cart").alias("cart"), F.min("most").alias("best"))


def geomean_published(spark, sf_dir) -> DataFrame:
    """Geometric mean of edge-cut over Cartesian work of the busiest host, by number of hosts."""
    return cells(spark, sf_dir).groupBy("hosts").agg(F.round(model.geomean_ratio(F.col("ec"), F.col("cart")), 4).alias("speedup"))


def moved(spark, sf_dir) -> DataFrame:
    return proxies.moved_edges(placed(spark, sf_dir, "rmat", "oec"), placed(spark, sf_dir, "rmat", "cart"))


def two_hop(spark, sf_dir) -> DataFrame:
    """(src, paths): two-step paths from every node, counted by degree, not listed."""
    g = graph(spark, sf_dir, "basket")
    deg = policies.degrees(g).select(F.col("id").alias("dst"), "out_deg")
    return g.edges.join(deg, "dst").groupBy("src").agg(F.sum("out_deg").alias("paths"))


def best_policy(spark, sf_dir) -> DataFrame:
    """Which of two cuts wins each cell, with subtotals."""
    return cells(spark, sf_dir).rollup("hosts", "graph").agg(F.count(F.when(F.col("cart") < F.col("ec"), 1)).alias("cart_wins"), F.count("*").alias("cells"))


def stream_windows(spark, sf_dir) -> DataFrame:
    placed_ = streams.place(streams.event_stream(spark, sf_dir), HOSTS)
    return streams.drain(streams.balance_windows(placed_, "1 day"), "complete").select(F.unix_micros("start").alias("start_us"), "host", "edges")


def stream_assign(spark, sf_dir) -> DataFrame:
    return streams.drain(streams.place(streams.event_stream(spark, sf_dir), HOSTS)).select("event_id", "src", "dst", "host")


def stream_dedup(spark, sf_dir) -> DataFrame:
    """Every third event comes twice; one of the two stays."""
    once = streams.event_stream(spark, sf_dir)
    again = streams.event_stream(spark, sf_dir).where("event_id % 3 = 0")
    return streams.drain(streams.first_edges(once.union(again))).select("event_id", "src", "dst")


def relational(spark, sf_dir, name: str) -> DataFrame:
    """A relational row over views of the Cartesian cut of the basket graph: e, asg, own, deg, and the given tables."""
    pg = placed(spark, sf_dir, "basket", "cart")
    views = {"e": pg.graph.edges, "asg": pg.edges, "own": pg.owners, "deg": policies.degrees(pg.graph)} | {t: table(spark, sf_dir, t) for t in ("pages", "orders", "events")}
    named = {f"rel_{k}": v for k, v in views.items()}
    for k, v in named.items():
        v.createOrReplaceTempView(k)
    return spark.sql(rows.spark_text(name))


def pivot_phases(spark, sf_dir) -> DataFrame:
    """(host, reduce, broadcast): mirrors a host sends for, one column a phase."""
    wide = proxies.partners(placed(spark, sf_dir, "basket", "cart")).groupBy(F.col("from_host").alias("host")).pivot("phase", ["reduce", "broadcast"]).agg(F.sum("n"))
    return wide.na.fill(0)


def stored_layout(spark, sf_dir) -> DataFrame:
    """(host, parts, edges): a layout by host keeps a host's edges together."""
    e = placed(spark, sf_dir, "basket", "cart").edges.repartitionByRange(HOSTS, "host").withColumn("part", F.spark_partition_id())
    return e.groupBy("host").agg(F.count_distinct("part").alias("parts"), F.count("*").alias("edges"))


def sql_function(spark, sf_dir) -> DataFrame:
    """(src, dst, host) of the checkerboard cut by a function that SQL users can call."""
    g = graph(spark, sf_dir, "basket")
    surface.register(spark, g.n, HOSTS)
    g.edges.createOrReplaceTempView("udf_edges")
    return spark.sql("SELECT src, dst, host_of_edge(src, dst) AS host FROM udf_edges")


def grid_function(spark, sf_dir) -> DataFrame:
    """(hosts, host, grid_row, grid_col) by a table function; clusters have as many hosts as some line has units."""
    surface.register(spark, 1, HOSTS)
    table(spark, sf_dir, "lineitem").createOrReplaceTempView("grid_lines")
    return spark.sql("SELECT hosts, g.host, g.grid_row, g.grid_col FROM (SELECT DISTINCT CAST(l_quantity AS INT) AS hosts FROM grid_lines) t, LATERAL grid_layout(hosts) g")


def store_round_trip(spark, sf_dir) -> DataFrame:
    """(host, edges, nodes) of two hosts, read back by partition pruning."""
    path = scratch(spark)
    store.save_partition(placed(spark, sf_dir, "basket", "cart"), path)
    pg = store.load_partition(spark, path, [1, 4])
    nodes = pg.owners.groupBy("host").agg(F.count("*").alias("nodes"))
    return pg.edges.groupBy("host").agg(F.count("*").alias("edges")).join(nodes, "host")


def stream_owners(spark, sf_dir) -> DataFrame:
    owners = placed(spark, sf_dir, "basket", "cart").owners
    return streams.drain(streams.with_owner(streams.event_stream(spark, sf_dir), owners)).select("event_id", "src", "host")


def stream_pairs(spark, sf_dir) -> DataFrame:
    return streams.drain(streams.follow_ups(streams.event_stream(spark, sf_dir), "1 hour")).select("first_id", "next_id", "src")


def stream_degrees(spark, sf_dir) -> DataFrame:
    return streams.drain(streams.degree_states(streams.event_stream(spark, sf_dir), 50), "update").select("src", "degree", "hub")


def regrets(t: DataFrame) -> DataFrame:
    """The cells' own columns and the regret of the policy that the decision tree chooses for long runs."""
    pick = model.choose_policy(F.lit(False), F.lit(True), F.col("hosts"))
    chosen = F.when(pick == "ec", F.col("ec")).otherwise(F.col("cart"))
    return t.select(*(c for c in t.columns if c not in ("ec", "cart", "best")), F.round(model.regret(chosen, F.col("best")), 2).alias("regret"))


def regret_published(spark, sf_dir) -> DataFrame:
    return regrets(cells(spark, sf_dir))


def decision_tree(spark, sf_dir) -> DataFrame:
    """(offline, long_running, hosts, policy, jobs): orders as jobs; low priorities may wait, dear ones run long, customers have clusters of four sizes."""
    t = table(spark, sf_dir, "orders").select(
        F.col("o_orderpriority").startswith("5").alias("offline"), (F.col("o_totalprice") > 100_000).alias("long_running"),
        F.element_at(F.array(*map(F.lit, (8, 32, 64, 256))), (F.col("o_custkey") % 4 + 1).cast("int")).alias("hosts"),
    )
    chosen = t.withColumn("policy", model.choose_policy(F.col("offline"), F.col("long_running"), F.col("hosts")))
    return chosen.groupBy("offline", "long_running", "hosts", "policy").agg(F.count("*").alias("jobs"))


def queries() -> dict:
    out = {f"q_graph_properties_{c}": partial(properties, carrier=c) for c in CARRIERS}
    for p in POLICIES:
        out |= {f"q_assign_{p}": partial(assign, policy=p), f"q_static_balance_{p}": partial(balance, policy=p), f"q_replication_{p}": partial(replication, policy=p), f"q_partners_{p}": partial(partners, policy=p)}
    out |= {f"q_bfs_messages_{p}": partial(bfs_messages, policy=p) for p in ("oec", "iec", "hvc", "bvc", "cart")}
    out |= {"q_bfs_basket": partial(bfs, carrier="basket"), "q_bfs_rmat": partial(bfs, carrier="rmat"), "q_sssp_basket": partial(sssp, carrier="basket"), "q_pr_basket": partial(pagerank, carrier="basket")}
    out |= {"q_cc_rmat": partial(components, carrier="rmat"), "q_bc_basket": partial(betweenness, carrier="basket"), "q_regret_published": regret_published, "q_decision_tree": decision_tree}
    for p in ("oec", "iec", "hvc", "bvc", "jvc", "cart"):
        out |= {f"q_sync_bfs_{p}": partial(sync_bfs, policy=p), f"q_sync_pr_{p}": partial(sync_pr, policy=p), f"q_mirrors_{p}": partial(mirrors, policy=p), f"q_replication_profile_{p}": partial(profile, policy=p)}
    out |= {f"q_sync_sssp_{p}": partial(sync_sssp, policy=p) for p in ("oec", "cart")} | {f"q_sync_cc_{p}": partial(sync_cc, policy=p) for p in ("oec", "cart")}
    out |= {"q_static_balance_xec": partial(balance, policy="xec"), "q_replication_xec": partial(replication, policy="xec"), "q_round_volume_cart": partial(round_volume, policy="cart")}
    out |= {"q_dynamic_balance_bfs": dynamic_balance, "q_model_check": model_check, "q_volume_classes": volume_classes, "q_replication_scaling": replication_scaling, "q_pattern_table": pattern_table}
    out |= {"q_initial_cut": initial_cuts, "q_geomean_published": geomean_published, "q_rel_moved_edges": moved, "q_rel_two_hop": two_hop, "q_rel_best_policy_rollup": best_policy}
    out |= {f"q_dist_bfs_{p}": partial(partitioned_answer, app="bfs", policy=p) for p in POLICIES} | {f"q_dist_messages_{p}": partial(partitioned_messages, app="bfs", policy=p) for p in ("oec", "iec", "hvc", "bvc", "jvc", "cart")}
    out |= {f"q_dist_{a}_{p}": partial(partitioned_answer, app=a, policy=p) for a in ("sssp", "cc", "pr") for p in ("oec", "hvc", "cart")} | {"q_dist_bfs_cart_4": partial(partitioned_answer, app="bfs", policy="cart", hosts=4)}
    out |= {f"q_sync_gas_vs_aware_{a}": partial(compare_sync, app=a) for a in ("bfs", "sssp", "cc")} | {"q_dynamic_balance_pr": host_edges_balance}
    out |= {f"q_dynamic_balance_{a}": partial(dynamic_balance_of, app=a) for a in ("sssp", "cc")}
    out |= {f"q_layout_{p}": partial(layout, policy=p) for p in ("bvc", "cart", "jvc")}
    out |= {f"q_rel_{x}": partial(relational, name=x) for x in rows.NAMES} | {"q_rel_pivot_phases": pivot_phases, "q_rel_layout_by_host": stored_layout}
    out |= {"q_udf_host_of_edge": sql_function, "q_udf_grid_layout": grid_function, "q_src_partition_store": store_round_trip}
    out |= {"q_stream_static_join": stream_owners, "q_stream_interval_join": stream_pairs, "q_stream_degrees": stream_degrees}
    out |= {f"q_dense_ids_{o}": partial(dense_edges, order=o) for o in ("natural", "random")} | {"q_affine_ids_basket": partial(scattered, carrier="basket")}
    out |= {f"q_simplify_{lo}_{c}": partial(simplified, loops=lo, combine=c) for lo, c in SIMPLIFY}
    out |= {f"q_cc_{c}": partial(components, carrier=c) for c in ("doclines", "sparse_op", "handoff")} | {f"q_bfs_{c}": partial(bfs, carrier=c) for c in ("chain", "handoff", "web")}
    out |= {"q_stream_windows": stream_windows, "q_stream_assign": stream_assign, "q_stream_dedup": stream_dedup}
    return out


def oracle_sql() -> dict[str, str]:
    out = {f"q_graph_properties_{c}": oracle.properties(c) for c in CARRIERS}
    for p in POLICIES:
        out |= {
            f"q_assign_{p}": oracle.assign("basket", p, HOSTS), f"q_static_balance_{p}": oracle.balance("rmat", p, HOSTS),
            f"q_replication_{p}": oracle.replication("rmat", p, HOSTS), f"q_partners_{p}": oracle.partners("rmat", p, HOSTS),
        }
    out |= {f"q_bfs_messages_{p}": oracle.bfs_messages("rmat", p, HOSTS) for p in ("oec", "iec", "hvc", "bvc", "cart")}
    out |= {"q_bfs_basket": oracle.bfs("basket"), "q_bfs_rmat": oracle.bfs("rmat"), "q_sssp_basket": oracle.sssp("basket"), "q_pr_basket": oracle.pagerank("basket", 10)}
    for p in ("oec", "iec", "hvc", "bvc", "jvc", "cart"):
        out |= {f"q_sync_bfs_{p}": oracle.sync_bfs("rmat", p, HOSTS), f"q_sync_pr_{p}": oracle.sync_pr("rmat", p, HOSTS, 10), f"q_mirrors_{p}": oracle.mirrors("rmat", p, HOSTS), f"q_replication_profile_{p}": oracle.profile("rmat", p, HOSTS)}
    out["q_dynamic_balance_bfs"] = oracle.dynamic_balance("rmat", POLICIES, HOSTS)
    out |= {f"q_dist_bfs_{p}": oracle.bfs("rmat") for p in (*POLICIES, "cart_4")} | {f"q_dist_messages_{p}": oracle.bfs_messages("rmat", p, HOSTS) for p in ("oec", "iec", "hvc", "bvc", "jvc", "cart")}
    for p in ("oec", "hvc", "cart"):
        out |= {f"q_dist_sssp_{p}": oracle.sssp("basket"), f"q_dist_cc_{p}": oracle.components("rmat"), f"q_dist_pr_{p}": oracle.pagerank("basket", 10)}
    out |= {"q_cc_rmat": oracle.components("rmat"), "q_bc_basket": oracle.betweenness("basket"), "q_dynamic_balance_pr": oracle.static_rounds("rmat", POLICIES, HOSTS, 10)}
    out |= {f"q_layout_{p}": oracle.layout("rmat", p, HOSTS) for p in ("bvc", "cart", "jvc")}
    out |= {f"q_rel_{x}": rows.duckdb_text(x, oracle.placement("basket", "cart", HOSTS)) for x in rows.NAMES} | rows.others(oracle, HOSTS)
    out |= {f"q_sync_{a}_{p}": oracle.sync_traced(a, p, HOSTS) for a in ("sssp", "cc") for p in ("oec", "cart")} | {f"q_dynamic_balance_{a}": oracle.dynamic_traced(a, POLICIES, HOSTS) for a in ("sssp", "cc")}
    out |= {"q_replication_scaling": oracle.replication_scaling("rmat", ("oec", "bvc", "cart"), (4, 16, 64, 256)), "q_round_volume_cart": oracle.round_volume("rmat", "cart", HOSTS), "q_volume_classes": oracle.volume_classes("rmat", "cart", HOSTS, 10_000, 100_000)}
    out |= {f"q_dense_ids_{o}": oracle.dense_edges(o) for o in ("natural", "random")} | {"q_affine_ids_basket": oracle.scattered("basket", 81007, 12345)}
    out |= {f"q_simplify_{lo}_{c}": oracle.simplified(lo, c) for lo, c in SIMPLIFY}
    out |= {f"q_cc_{c}": oracle.components(c) for c in ("doclines", "sparse_op", "handoff")} | {f"q_bfs_{c}": oracle.bfs(c) for c in ("handoff", "web")} | {"q_bfs_chain": oracle.bfs("chain", 1000)}
    out |= {"q_pattern_table": oracle.pattern_table(), "q_initial_cut": oracle.initial_cuts("trade")}
    out["q_sync_gas_vs_aware_bfs"] = oracle.gas_vs_aware_bfs("rmat", HOSTS)
    out["q_rel_moved_edges"] = oracle.moved("rmat", "oec", "cart", HOSTS)
    out["q_rel_two_hop"] = oracle.two_hop("basket")
    cut_cells = oracle.cells(CELL_GRAPHS, CELL_HOSTS, CELL_POLICIES)
    out["q_geomean_published"] = f"SELECT hosts, round(exp(avg(ln(ec / cart))), 4) AS speedup FROM ({cut_cells}) GROUP BY hosts"
    out["q_rel_best_policy_rollup"] = f"SELECT hosts, graph, count(*) FILTER (cart < ec) AS cart_wins, count(*) AS cells FROM ({cut_cells}) GROUP BY ROLLUP (hosts, graph)"
    out["q_regret_published"] = f"SELECT graph, hosts, round(100 * (c - best) / c, 2) AS regret FROM (SELECT *, CASE WHEN hosts > 32 THEN cart ELSE ec END AS c FROM ({cut_cells}))"
    out |= {"q_stream_windows": oracle.stream_windows(HOSTS), "q_stream_assign": oracle.stream_assign(HOSTS), "q_stream_dedup": "SELECT event_id, user_id AS src, CAST(json_extract_string(props, '$.k') AS BIGINT) AS dst FROM events"}
    out["q_decision_tree"] = (
        "SELECT offline, long_running, hosts, CASE WHEN hosts > 32 AND (offline OR long_running) THEN 'cart' ELSE 'ec' END AS policy, count(*) AS jobs FROM ("
        "SELECT o_orderpriority LIKE '5%' AS offline, o_totalprice > 100000 AS long_running, CAST([8, 32, 64, 256][o_custkey % 4 + 1] AS INTEGER) AS hosts FROM orders) GROUP BY ALL"
    )
    return out
