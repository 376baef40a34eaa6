"""Partitioned runs, hand-sized goldens, degenerate graphs, published values."""

import pytest
from pyspark.sql import functions as F

from proxygraph.operators import apps, distributed, policies, programs, proxies, sync
from proxygraph.plans import experiments
from proxygraph.sources import store
from proxygraph.sources.carriers import Graph
from proxygraph.streaming import edges as streams

SF = "/root/testdata/sf0.001"
TINY = [(0, 1), (0, 4), (0, 5), (1, 2), (2, 3), (3, 7), (4, 0), (5, 6), (6, 7), (7, 0)]
#: policy -> (arguments, host of each edge, proxies, in-mirrors, out-mirrors), owners balanced by nodes.
PLACED = {
    "oec": ({"balance": "nodes"}, "0000112233", 15, 7, 0), "iec": ({"balance": "nodes"}, "0221130330", 14, 0, 6), "hvc": ({"balance": "nodes", "threshold": 1}, "0221112333", 13, 3, 3),
    "bvc": ({}, "0110012332", 17, 6, 4), "cart": ({"balance": "nodes"}, "0001112332", 15, 4, 3), "jvc": ({"balance": "nodes"}, "0011002222", 18, 7, 6),
}
COLS = "src long, dst long, w long"


@pytest.fixture(scope="module")
def tiny(spark):
    return Graph(spark.createDataFrame([(s, d, 1 + (s + 2 * d) % 5) for s, d in TINY], COLS), 8)


@pytest.mark.parametrize("policy", PLACED)
def test_hand_placement(tiny, policy):
    how, hosts, n, ins, outs = PLACED[policy]
    pg = policies.CUTS[policy](tiny, 4, **how)
    got = {(r["src"], r["dst"]): r["host"] for r in pg.edges.collect()}
    assert "".join(str(got[e]) for e in TINY) == hosts
    p = proxies.proxies(pg).collect()
    assert (len(p), sum(r["has_in"] and not r["is_master"] for r in p), sum(r["has_out"] and not r["is_master"] for r in p)) == (n, ins, outs)


@pytest.mark.parametrize("policy", ["oec", "hvc", "cart"])
def test_partitioned_runs_give_the_plain_answers(tiny, policy):
    for hosts in (1, 3, 4):
        pg = policies.CUTS[policy](tiny, hosts)
        get = lambda app, g=pg: [r["value"] for r in distributed.run(g, app, 0, rounds=5).values.orderBy("id").collect()]
        assert get("bfs") == [0, 1, 2, 3, 1, 1, 2, 3]
        assert get("sssp") == [0, 3, 4, 8, 4, 1, 4, 5]
        assert get("pr") == pytest.approx([r["rank"] for r in apps.pagerank(tiny, 5).orderBy("id").collect()])


def test_gas_moves_more_for_the_same_answer(tiny):
    pg = policies.cut_cartesian(tiny, 4)
    aware, gas = (distributed.run(pg, "sssp", 0, kind) for kind in ("aware", "gas"))
    assert aware.values.exceptAll(gas.values).isEmpty()
    total = lambda x: x.traffic.agg(F.sum("n")).first()[0]
    assert total(aware) < total(gas)


def test_weighted_betweenness(tiny):
    for weighted in (False, True):
        got = apps.betweenness(tiny, 0, weighted).orderBy("id").collect()
        assert [r["delta"] for r in got] == [0, 2, 1, 0, 0, 2, 1, 0] and all(r["sigma"] == 1 for r in got)


@pytest.mark.parametrize("policy", ["oec", "iec", "hvc", "bvc", "jvc", "cart", "random"])
def test_empty_graphs(spark, policy):
    for n in (0, 1, 3):
        pg = policies.CUTS[policy](Graph(spark.createDataFrame([], COLS), n), 4)
        assert pg.edges.count() == 0 and pg.owners.count() == n
        assert proxies.proxies(pg).count() == n


def test_empty_answers(spark):
    g = Graph(spark.createDataFrame([], COLS), 0)
    assert apps.pagerank(g, 2).count() == 0 and apps.components(g).count() == 0
    assert distributed.run(policies.cut_outgoing(g, 2), "bfs", 0).values.count() == 0


def test_published_regrets(spark):
    """All cells of the published table at 32 and 256 hosts, fixed values."""
    want = {
        ("kron30", 32): [44.74, 13.33, 12.5, 9.31, 21.31], ("kron30", 256): [0, 0, 0, 20.99, 0],
        ("clueweb12", 32): [68.98, 0, 55.62, 11.89, 0], ("clueweb12", 256): [0, 0, 0, 3.62, 0],
    }
    got = {(r["graph"], r["hosts"], r["app"]): r["regret"] for r in experiments.regrets(experiments.published(spark)).collect()}
    for (graph, hosts), cells in want.items():
        assert [got[graph, hosts, a] for a in ("bc", "bfs", "cc", "pr", "sssp")] == pytest.approx(cells, abs=0.011)


def test_stored_partition_and_text_edges(spark, tiny, tmp_path):
    pg = policies.cut_cartesian(tiny, 4)
    store.save_partition(pg, f"{tmp_path}/p")
    back = store.load_partition(spark, f"{tmp_path}/p", [1])
    assert {(r["src"], r["dst"]) for r in back.edges.collect()} == {(r["src"], r["dst"]) for r in pg.edges.where("host = 1").collect()}
    (tmp_path / "list.txt").write_text("# ids\n1 2\n  2   3  7\n\n")
    assert sorted(map(tuple, store.read_edges(spark, f"{tmp_path}/list.txt", "text").collect())) == [(1, 2, 1), (2, 3, 7)]


def test_values_are_checked(tiny):
    good = apps.bfs(tiny, 0).withColumnRenamed("level", "value")
    assert programs.check_values(tiny, good, lambda v, w: v + 1).isEmpty()
    bad = good.withColumn("value", F.when(F.col("id") == 3, 9).otherwise(F.col("value")))
    assert programs.check_values(tiny, bad, lambda v, w: v + 1).count() == 1


def test_sessions_and_duplicates(spark):
    once = streams.drain(streams.first_edges(streams.event_stream(spark, SF).union(streams.event_stream(spark, SF))))
    assert once.count() == spark.read.parquet(f"{SF}/events.parquet").count()
    bursts = streams.drain(streams.sessions(streams.event_stream(spark, SF), "1 hour"), "complete")
    assert bursts.agg(F.sum("edges")).first()[0] == once.count()


def test_community_cut_broadcasts_no_table_of_nodes(spark):
    """Hash tables of all nodes filled the driver; small ones here would be broadcast too if the planner could."""
    rows = [(i, (i * k + 1) % 40, 1) for i in range(40) for k in (3, 7) if i != (i * k + 1) % 40]
    pg = policies.CUTS["xec"](Graph(spark.createDataFrame(rows, COLS).distinct(), 40), 4)
    assert "Broadcast" not in pg.edges._jdf.queryExecution().executedPlan().toString()
    assert pg.edges.count() == len(set(rows)) and pg.owners.count() == 40


@pytest.mark.parametrize("policy", ["oec", "iec", "hvc", "cart", "jvc"])
def test_totals_are_what_hosts_send(spark, tiny, policy):
    """Messages counted from one trace are those of the host-by-host runs."""
    more = Graph(spark.createDataFrame([(i, (i * k + 1) % 30, 1 + i * k % 9) for i in range(30) for k in (3, 7, 11) if i != (i * k + 1) % 30], COLS).dropDuplicates(["src", "dst"]), 30)
    g = tiny if policy == "jvc" else more
    pg = policies.CUTS[policy](g, 4)
    run = programs.run_sssp(g, 0)
    got = {r["sync"]: r["messages"] for r in sync.totals(pg, run, experiments.ALONG["sssp"]).collect()}
    assert got == {k: distributed.run(pg, "sssp", 0, k).traffic.agg(F.sum("n")).first()[0] for k in ("aware", "gas")}


def test_one_pass_places_as_each_cut_does(tiny):
    g = policies.with_degrees(tiny)
    names = experiments.POLICIES
    rows = policies.place_all(g, names, 4).collect()
    for p in names:
        assert {(r["src"], r["dst"]): r[f"host_{p}"] for r in rows} == {(r["src"], r["dst"]): r["host"] for r in policies.CUTS[p](tiny, 4).edges.collect()}
    changed = programs.run_bfs(tiny, 0).changed
    got = {r["policy"]: (r["edges_touched"], r["balance"]) for r in sync.dynamic_balances(policies.place_all(g, names, 4), names, 4, changed).collect()}
    assert got == {p: tuple(sync.dynamic_balance(policies.CUTS[p](tiny, 4), changed).first()) for p in names}
