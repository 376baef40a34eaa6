import glob

import duckdb
import pytest

from proxygraph.functions import model
from proxygraph.operators import apps, policies, proxies
from proxygraph.plans import experiments
from proxygraph.sources.carriers import Graph

SF = "/root/testdata/sf0.001"
TINY = [(0, 1), (0, 4), (0, 5), (1, 2), (2, 3), (3, 7), (4, 0), (5, 6), (6, 7), (7, 0)]
PLACED = {"oec": "0000112233", "iec": "0221130330", "bvc": "0110012332", "cart": "0001112332", "jvc": "0011002222"}


@pytest.fixture(scope="module")
def tiny(spark):
    return Graph(spark.createDataFrame([(s, d, 1 + (s + 2 * d) % 5) for s, d in TINY], "src long, dst long, w long"), 8)


@pytest.mark.parametrize("policy", ["bvc"])
def test_hand_placement(tiny, policy):
    got = {(r["src"], r["dst"]): r["host"] for r in policies.CUTS[policy](tiny, 4).edges.collect()}
    assert "".join(str(got[e]) for e in TINY) == PLACED[policy]


def test_hand_answers(tiny):
    assert [r["level"] for r in apps.bfs(tiny, 0).orderBy("id").collect()] == [0, 1, 2, 3, 1, 1, 2, 3]
    assert [r["dist"] for r in apps.sssp(tiny, 0).orderBy("id").collect()] == [0, 3, 4, 8, 4, 1, 4, 5]
    assert [r["delta"] for r in apps.betweenness(tiny, 0).orderBy("id").collect()] == [0, 2, 1, 0, 0, 2, 1, 0]


def test_invariants(tiny):
    for cut in (policies.cut_outgoing, policies.cut_incoming, policies.cut_cartesian):
        assert proxies.check_partition(cut(tiny, 4)).isEmpty()


def test_closed_forms(spark):
    assert [model.grid_shape(p) for p in (8, 32, 128, 256, 7)] == [(4, 2), (8, 4), (16, 8), (16, 16), (7, 1)]
    got = {(r["graph"], r["app"], r["hosts"]): r["regret"] for r in experiments.regrets(experiments.published(spark)).collect()}
    assert got["kron30", "bc", 32] == 44.74 and got["clueweb12", "pr", 256] == 3.62 and got["kron30", "pr", 256] == 20.99


@pytest.mark.parametrize("name", ["q_assign_oec", "q_assign_hvc", "q_assign_jvc", "q_assign_cart", "q_assign_random", "q_partners_cart", "q_bfs_messages_cart", "q_sssp_basket", "q_pr_basket"])
def test_oracle(spark, name):
    con = duckdb.connect()
    for f in glob.glob(f"{SF}/*.parquet"):
        con.sql(f"create view {f.split('/')[-1][:-8]} as select * from '{f}'")
    want = con.sql(experiments.oracle_sql()[name])
    got = experiments.queries()[name](spark, SF)
    cols = sorted(got.columns)
    assert cols == sorted(want.columns)
    assert sorted(map(tuple, got.select(*cols).collect())) == sorted(want.select(*cols).fetchall())


@pytest.mark.parametrize("name", ["q_decision_tree", "q_pattern_table", "q_initial_cut", "q_udf_grid_layout", "q_geomean_published", "q_regret_published", "q_rel_best_policy_rollup"])
def test_closed_forms_on_given_tables(spark, name):
    test_oracle(spark, name)
