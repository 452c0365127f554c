"""Searches over many lists: what they hold doesn't follow the plans times the objects."""

import tracemalloc
from itertools import islice

import numpy as np
import pytest

from planrank import metrics, registry
from planrank.operators import search, udfs

SF = "/root/testdata/sf0.001"


def many(objects=50_000):
    rng = np.random.default_rng(5)
    return search.Lists.of(np.repeat(np.arange(objects), 3), rng.integers(0, 10**6, 3 * objects))


def peak(f):
    tracemalloc.start()
    try:
        f()
        return tracemalloc.get_traced_memory()[1]
    finally:
        tracemalloc.stop()


def test_uncapped_frontier_holds_a_descendant_a_plan():
    lists = many()
    assert peak(lambda: search.take(lists, 8, "frontier", cap="none")) < 10_000_000
    assert lists.counters["pushed"] > 7 * 40_000
    assert search.take(many(), 8, "chain") == search.take(many(), 8, "frontier", cap="none")


@pytest.mark.parametrize("name", ["counters_ps", "counters_ps_fixed"])
def test_counters_come_from_one_pass(spark, name):
    assert metrics.plan_shape(registry.QUERIES[name](spark, SF))["FlatMapGroupsInPandas"] == 1


def test_siblings_without_a_cap_take_four_bytes_each():
    lists = many()
    assert peak(lambda: search.take(lists, 12, "chain", sibling_cap=None)) < 8_000_000


def test_counted_lists_come_a_row_an_object(spark):
    plan = registry.QUERIES["counters_ps_fixed"](spark, SF)._jdf.queryExecution().executedPlan().toString()
    assert "collect_list(cost" in plan


@pytest.mark.parametrize("scale", [1, 10**5, 10**12])
def test_gathered_lists_are_those_of_their_rows(scale):
    rng = np.random.default_rng(3)
    objects, costs = rng.permutation(3000)[:2000], rng.integers(-(10**4), 10**4, (2000, 3)) * scale
    rows = search.Lists.of(np.repeat(objects, 3), costs.ravel())
    each = [(objects[i : i + 300], np.full(len(objects[i : i + 300]), 3), np.sort(costs[i : i + 300]).ravel()) for i in range(0, 2000, 300)]
    got = search.Lists.gathered(each)
    assert got.cost.dtype == (np.int32 if scale < 10**12 else np.int64)
    for method in search.METHODS:
        assert search.take(got.fresh(), 12, method) == search.take(rows.fresh(), 12, method)
    assert not len(search.Lists.gathered([]).objects)


def test_gathered_lists_are_narrow():
    objects, costs = np.arange(100_000), np.arange(20_000)

    def made():
        return search.Lists.gathered((objects[i : i + 1000], np.full(1000, 20), costs) for i in range(0, 100_000, 1000))

    assert peak(made) < 30_000_000


def test_explicit_plans_hold_a_byte_a_position():
    assert peak(lambda: search.take(many(20_000), 20, "explicit")) < 15_000_000


@pytest.mark.parametrize("name", ["op_udtf", "sql_k_best"])
def test_table_function_takes_batches(spark, name):
    assert "ArrowEvalPythonUDTF" in registry.QUERIES[name](spark, SF)._jdf.queryExecution().executedPlan().toString()


def test_table_function_runs_by_parts_of_the_objects(spark):
    plan = registry.QUERIES["sql_k_best"](spark, SF)._jdf.queryExecution().executedPlan().toString()
    below = plan.split("k_best_merged")[1]
    assert "k_best_of_parts" in below
    assert "SinglePartition" not in below.split("k_best_of_parts")[1]


def test_plans_of_parts_are_those_of_the_whole(spark):
    rng = np.random.default_rng(7)
    rows = [(int(o), f"s{s}", int(c)) for o, s, c in zip(rng.integers(-40, 40, 900), rng.integers(0, 9, 900), rng.integers(-5, 5, 900), strict=True)]
    udfs.register(spark)
    spark.createDataFrame(rows, "object_id bigint, supplier_id string, cost bigint").createOrReplaceTempView("repeated_offers")
    whole = [tuple(r) for r in spark.sql("SELECT * FROM k_best_plans(TABLE(repeated_offers) WITH SINGLE PARTITION, 12)").collect()]
    for parts in (1, 7, 500):
        each = f"SELECT * FROM k_best_of_parts(TABLE(SELECT *, pmod(xxhash64(object_id), {parts}) AS part FROM repeated_offers) PARTITION BY (part), 12)"
        assert [tuple(r) for r in spark.sql(f"SELECT * FROM k_best_merged(TABLE({each}) WITH SINGLE PARTITION, 12)").collect()] == whole
    assert len(whole) == 12
    none = f"SELECT * FROM k_best_merged(TABLE({each.replace('FROM repeated_offers', 'FROM repeated_offers WHERE cost > 99')}) WITH SINGLE PARTITION, 12)"
    assert not spark.sql(none).collect()


def test_table_function_leaves_prices_out_that_are_null(spark, tmp_path):
    rows = [(0, 0, 1.0, 5.0), (0, 0, 1.0, None), (0, 1, 1.0, 6.0), (1, 0, 2.0, 8.0), (1, 1, None, 1.0)]
    spark.createDataFrame(rows, "l_partkey bigint, l_suppkey bigint, l_quantity double, l_extendedprice double").write.parquet(f"{tmp_path}/lineitem.parquet")
    assert sorted(map(tuple, registry.QUERIES["sql_k_best"](spark, str(tmp_path)).collect())) == [(1, 900), (2, 1000)]


def test_least_lists_of_repeated_pairs():
    rng = np.random.default_rng(2)
    o, s, c = rng.integers(-9, 9, 600), rng.integers(0, 8, 600), rng.integers(0, 50, 600)
    best = {}
    for x, y, z in zip(o.tolist(), s.tolist(), c.tolist(), strict=True):
        best[x, y] = min(z, best.get((x, y), z))
    want = [sorted(z for (x, _), z in best.items() if x == i)[:3] for i in sorted({x for x, _ in best})]
    got = search.Lists.least(o, s, c, 3)
    assert got.objects.tolist() == sorted(set(o.tolist()))
    assert [got.cost[a : a + n].tolist() for a, n in zip(got.start, got.size, strict=True)] == want


def test_cursor_state_is_a_row_a_plan():
    now = search.State()
    page = list(islice(search.frontier(many(), None, "none", state=now), 5))
    assert len(now.rows()) <= 10
    rest = search.State.of([{"n": None, "at": None, "ids": None, **r} for r in now.rows()], "frontier")
    assert [*page, *islice(search.frontier(many(), None, "none", state=rest), 5)] == search.take(many(), 10, "chain")


def test_lists_are_sorted_once():
    objects = np.repeat(np.arange(200_000)[::-1], 3)
    costs = np.arange(len(objects))
    assert peak(lambda: search.Lists.of(objects, costs)) < 35_000_000
    assert not len(search.Lists.of(objects[:0], costs[:0]).objects)
