"""Rows that queries make on the way, and rows on which they differed from their SQL."""

import duckdb

from planrank import metrics, registry
from planrank.operators import relational

SF = "/root/testdata/sf0.001"


def rows_of_joins(df):
    """The most rows that a join of the last plan put out."""
    most = [0]
    execution = df._jdf.queryExecution()
    execution.executedPlan().executeCollect()

    def walk(node):
        name = node.nodeName()
        if name.startswith(("AdaptiveSparkPlan", "ShuffleQueryStage", "BroadcastQueryStage", "ResultQueryStage")):
            return walk(node.executedPlan() if name.startswith("AdaptiveSparkPlan") else node.plan())
        for each in metrics._seq(node.metrics().toSeq()):
            if "Join" in name and each._1() == "numOutputRows":
                most[0] = max(most[0], each._2().value())
        for child in metrics._seq(node.children()):
            walk(child)
        return None

    walk(execution.executedPlan())
    return most[0]


def test_recomputed_descendants_meet_no_square_of_objects(spark):
    df = registry.QUERIES["descendants_ps_recomputed"](spark, SF)
    assert rows_of_joins(df) <= 25 * df.count()


def test_lateral_join_of_keys_that_are_there_twice(spark, tmp_path):
    """An order that is there twice has its lines twice, as in SQL, and two rows in all."""
    orders = "SELECT k AS o_orderkey, 1 AS o_custkey, 'a' AS o_orderpriority, 'O' AS o_orderstatus, TIMESTAMP '2020-01-01' AS o_orderdate, 1.0::DOUBLE AS o_totalprice FROM (VALUES (1), (1), (1), (2), (3), (3)) t(k)"
    lines = "SELECT o AS l_orderkey, p AS l_partkey, 1 AS l_suppkey, n AS l_linenumber, 'a' AS l_returnflag, 'b' AS l_linestatus, TIMESTAMP '2020-01-01' AS l_shipdate, q::DOUBLE AS l_quantity, 2.0::DOUBLE AS l_extendedprice FROM (VALUES (1, 5, 1, 9), (1, 6, 2, 8), (1, NULL, 3, 9), (2, 5, 1, 1), (2, 4, 2, 1), (2, NULL, 3, 1), (3, 7, 1, NULL)) t(o, p, n, q)"
    con = duckdb.connect()
    for name, sql in (("orders", orders), ("lineitem", lines)):
        con.execute(f"COPY ({sql}) TO '{tmp_path}/{name}.parquet' (FORMAT parquet)")
        con.execute(f"CREATE VIEW {name} AS {sql}")
    want = con.execute(relational.SQL["op_join_lateral"]).fetchall()
    got = [tuple(r) for r in relational.OPS["op_join_lateral"](spark, str(tmp_path)).collect()]
    assert sorted(map(repr, got)) == sorted(map(repr, want)) and len(got) == 6
