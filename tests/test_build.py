"""Graphs from edge tables, and the carriers' golden sizes."""

import pytest

from proxygraph.operators.policies import degrees
from proxygraph.sources import build
from proxygraph.sources.carriers import CARRIERS

EDGES = [("b", "a", 3), ("b", "a", 5), ("a", "a", 1), ("c", "b", 2), (None, "c", 9), ("z", "z", 4)]


def edges(spark, rows=EDGES):
    return spark.createDataFrame(rows, "src string, dst string, w long")


@pytest.mark.parametrize("combine,value", [("min", 3), ("max", 5), ("sum", 8), ("count", 2)])
def test_simplify(spark, combine, value):
    got = {(r["src"], r["dst"]): r["w"] for r in build.simplify(edges(spark), combine=combine).collect()}
    assert got == {("b", "a"): value, ("c", "b"): 1 if combine == "count" else 2}
    assert len(build.simplify(edges(spark), "keep").collect()) == 4


def test_dense_ids(spark):
    g, ids = build.graph_from_edges(edges(spark), w="w", combine="sum")
    assert g.n == 3 and {r["key"]: r["id"] for r in ids.collect()} == {"a": 0, "b": 1, "c": 2}
    assert sorted(map(tuple, g.edges.collect())) == [(1, 0, 8), (2, 1, 2)]


def test_random_ids_are_a_permutation(spark):
    keys = spark.range(0, 3000, 3).selectExpr("id AS key")
    natural, mixed, again = ({r["key"]: r["id"] for r in build.dense_ids(keys, o).collect()} for o in ("natural", "random", "random"))
    assert natural == {k: k // 3 for k in range(0, 3000, 3)}
    assert sorted(mixed.values()) == list(range(1000)) and mixed != natural and mixed == again
    assert {r["key"]: r["id"] for r in build.dense_ids(keys, "random", seed=2).collect()} != mixed


def test_affine_permutation(spark):
    g, _ = build.graph_from_edges(edges(spark))
    out = build.affine_permutation(g, 81007, 12345)
    assert out.n == 4 and len({x for r in out.edges.collect() for x in (r["src"], r["dst"])}) == 3
    with pytest.raises(ValueError):
        build.affine_permutation(g, 2, 0)


def test_empty_edge_table(spark):
    g, ids = build.graph_from_edges(edges(spark, []))
    assert g.n == 0 and ids.count() == 0 and g.edges.count() == 0


@pytest.mark.parametrize("carrier,nodes,links,most", [("chain", 1000, 985, (1, 1)), ("handoff", 15, 181, (14, 14)), ("sparse_op", 380, 255, (3, 4)), ("web", 305, 279, (6, 6))])
def test_carrier_sizes(spark, carrier, nodes, links, most):
    g = CARRIERS[carrier](spark, "/root/testdata/sf0.001")
    deg = degrees(g).collect()
    assert (g.n, g.edges.count()) == (nodes, links)
    assert sorted((max(r["out_deg"] for r in deg), max(r["in_deg"] for r in deg))) == sorted(most)
