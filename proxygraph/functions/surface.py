"""Functions for SQL users: the placement rule as an expression Catalyst inlines, the grid as a table function."""

from __future__ import annotations

from pyspark.sql import SparkSession
from pyspark.sql.functions import udtf

from .model import grid_shape


@udtf(returnType="host: int, grid_row: int, grid_col: int")
class GridLayout:
    """One row a host: its place on the grid."""

    def eval(self, hosts: int):
        _, c = grid_shape(hosts)
        for host in range(hosts):
            yield host, host // c, host % c


def register(spark: SparkSession, n: int, hosts: int) -> None:
    """``host_of_edge(src, dst)`` of the checkerboard cut of n nodes, ``regret(chosen, best)``, and ``grid_layout(hosts)``."""
    r, c = grid_shape(hosts)
    n = max(n, 1)
    spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION host_of_edge(src BIGINT, dst BIGINT) RETURNS INT RETURN CAST((src * {r} div {n}) * {c} + dst * {c} div {n} AS INT)")
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION regret(chosen DOUBLE, best DOUBLE) RETURNS DOUBLE RETURN 100 * (chosen - best) / chosen")
    spark.udtf.register("grid_layout", GridLayout)
