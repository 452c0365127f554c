"""Lists that are cut where they are made: against those of all pairs, on odd rows, and without pairs in Spark's plans."""

import numpy as np
import pytest

from planrank import metrics, registry
from planrank.plans import costlists
from planrank.sources import lists, offers

SF = "/root/testdata/sf0.001"


def same(got, want):
    columns = ["object_id", "supplier_id", "cost", "pos", "step", "lift"]
    return sorted(map(tuple, got.select(columns).collect())) == sorted(map(tuple, want.select(columns).collect()))


@pytest.fixture(scope="module")
def odd(spark, tmp_path_factory):
    """Null keys and balances, a nation without suppliers, repeated balances, differences that round to one cost, ids of one remainder and below zero."""
    d = str(tmp_path_factory.mktemp("odd"))
    spark.createDataFrame([(5,), (None,), (5 + offers.MODULUS,), (0,), (-7,)], "p_partkey long").write.parquet(f"{d}/part.parquet")
    suppliers = [(i, i % 2, float(i // 4)) for i in range(40)] + [(90, 0, None), (91, None, 1.0), (50, 0, 7.001), (49, 0, 7.002), (48, 0, 7.003), (None, 1, 3.0)]
    spark.createDataFrame(suppliers, "s_suppkey long, s_nationkey int, s_acctbal double").write.parquet(f"{d}/supplier.parquet")
    customers = [(1, 0, 7.0), (2, 1, -50.0), (3, 1, 50.0), (4, 2, 1.0), (5, None, 1.0), (6, 0, None), (7, 0, 4.5)]
    spark.createDataFrame(customers, "c_custkey long, c_nationkey int, c_acctbal double").write.parquet(f"{d}/customer.parquet")
    return d


@pytest.mark.parametrize("k", [1, 3, 100])
@pytest.mark.parametrize("rel", ["dense", "cs"])
def test_cut_lists_are_those_of_all_pairs(spark, odd, rel, k):
    for d in (odd, SF):
        assert same(lists.LISTED[rel](spark, d, k), costlists.build(offers.RELATIONS[rel](spark, d), k=k))


def test_weighted_dense_lists(spark):
    w = offers.weights(spark, SF, "uniform")
    assert same(lists.dense(spark, SF, 4, w), costlists.build(offers.dense(spark, SF), w, 4, "weight"))


def test_nearest_of_random_balances():
    rng = np.random.default_rng(0)
    for spread in (1, 30, 3000):
        ids, balances, x = rng.permutation(200), rng.integers(0, spread, 200) / 300, rng.integers(0, spread, 50) / 300
        for got, want in zip(lists.nearest(x, ids, balances, 7), lists._ranked_pairs(x, ids, balances, 7), strict=True):
            assert np.array_equal(got, want)
    twice = lists.nearest(np.array([5.0]), np.array([3, 3, 4]), np.array([1.0, 5.0, 2.0]), 2)
    assert twice[0].tolist() == [[3, 4]] and twice[1].tolist() == [[0, 300]]


def _sorts_pairs(df):
    shape = metrics.plan_shape(df)
    return shape.get("Window", 0) + shape.get("SortAggregate", 0) + df._jdf.queryExecution().executedPlan().toString().count("SortAggregate")


#: Queries that sorted or aggregated all pairs before.
LISTED = ["best_plan_dense", "kbest_dense_native", "weights_dense", "kbest_cs_native", "selective_cs_covered_or_none", "selective_cs_uncovered"]


@pytest.mark.parametrize("name", LISTED)
def test_no_pair_reaches_a_sort(spark, name):
    assert not _sorts_pairs(registry.QUERIES[name](spark, SF))
