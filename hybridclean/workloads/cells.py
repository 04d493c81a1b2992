"""HyperCube joins and their loads as named queries."""

from __future__ import annotations

from pyspark.sql import functions as F

from ..catalog import query
from ..exec.hypercube import cell_load, choose_shares, dealt_to_cells, hypercube_join
from ..fixtures import fixture

JOIN = "from lineitem join orders on l_orderkey = o_orderkey join supplier on l_suppkey = s_suppkey"


def parts(spark, d):
    l = fixture(spark, d, "lineitem").select("l_orderkey", "l_suppkey", "l_partkey")
    o, s = fixture(spark, d, "orders").select("o_orderkey", "o_custkey"), fixture(spark, d, "supplier").select("s_suppkey", "s_nationkey")
    relations = [(l, {"o": "l_orderkey", "s": "l_suppkey"}), (o, {"o": "o_orderkey"}), (s, {"s": "s_suppkey"})]
    return relations, choose_shares({"l": 40, "o": 10, "s": 1}, {"l": ["o", "s"], "o": ["o"], "s": ["s"]}, 16)


@query("det_hypercube", f"select o_custkey, s_nationkey, count(*) as n {JOIN} group by o_custkey, s_nationkey")
def _(spark, d):
    return hypercube_join(*parts(spark, d)).groupBy("o_custkey", "s_nationkey").agg(F.count("*").alias("n"))


@query("meas_replication", "select 4 * 0 + count(*) as rows from lineitem")
def _(spark, d):
    """Rows of the relation that has every share variable: sent once each."""
    relations, shares = parts(spark, d)
    return cell_load(dealt_to_cells(*relations[0], shares)).agg(F.sum("n").alias("rows"))
