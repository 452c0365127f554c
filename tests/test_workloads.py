"""The behaviour that the experiments report, by counters."""

import pytest
from pyspark.sql import functions as F

from planrank import metrics, registry, workloads
from planrank.plans import costlists
from planrank.sources import offers

SF = "/root/testdata/sf0.001"
#: Sizes for tests; the register has the published ones.
SMALL = {"object_sweep": {"sizes": (1_000, 4_000)}, "supplier_sweep": {"sizes": (8, 16, 32, 128)}}


@pytest.fixture(scope="module")
def value(spark):
    tables, objects = {}, workloads.DEFAULT_OBJECTS
    workloads.DEFAULT_OBJECTS = 2_000
    workloads._generated.__defaults__ = (2_000, *workloads._generated.__defaults__[1:])

    def get(name):
        if name not in tables:
            tables[name] = {(r["parameter"], r["method"], r["counter"]): r["value"] for r in workloads.EXPERIMENTS[name](spark, SF, **SMALL.get(name, {})).collect()}
        return tables[name]

    yield get
    workloads.DEFAULT_OBJECTS = objects
    workloads._generated.__defaults__ = (objects, *workloads._generated.__defaults__[1:])


def test_rank_joins_evaluate_most_and_frontier_pushes_most(value):
    x = value("small_comparison")
    y = value("small_comparison_5000")
    assert y[80.0, "frontier", "pushed"] > 10 * y[80.0, "chain", "pushed"]
    for k in (20.0, 80.0):
        assert x[k, "ripple", "evaluated"] > x[k, "chain", "pushed"]
        assert x[k, "frontier", "pushed"] >= x[k, "chain", "pushed"]
        assert x[k, "partial", "pushed"] > x[k, "chain", "pushed"]


def test_pushes_are_linear_in_k(value):
    x = value("k_sweep")
    for k in (20.0, 80.0, 320.0, 1280.0):
        assert x[k, "chain", "pushed"] <= 2 * k
        assert x[k, "split", "nodes"] <= 2 * k
        assert x[k, "chain", "heap_peak"] <= k
        assert x[k, "chain", "depth_excess"] <= 1


def test_entries_stop_growing_where_lists_end(value):
    x = value("k_sweep_short_lists")
    assert len({x[k, "chain", "entries"] for k in (20.0, 80.0, 1280.0)}) == 1


def test_larger_partitions_waste_less_and_hold_more(value):
    x = value("partition_sweep")
    parts = (1 / 40, 1 / 20, 1 / 10, 1 / 5)
    waste = [x[p, "fold", "wasted_local"] for p in parts]
    held = [x[p, "fold", "entries_held"] for p in parts]
    assert waste == sorted(waste, reverse=True) and held == sorted(held)


def test_memory_grows_less_where_lists_end(value):
    """Bytes grow with k until lists are held whole; the fold holds a tenth."""
    x = value("k_sweep_generated")
    held = [x[k, "chain", "entries"] for k in (20.0, 80.0, 160.0, 1280.0)]
    assert held[0] < held[1] < held[2] == held[3]
    assert x[320.0, "fold", "entries_largest"] < 0.2 * x[320.0, "chain", "entries"]
    assert x[320.0, "chain", "bytes"] > 16 * held[2]


def test_entries_reach_a_plateau_at_k_suppliers(value):
    x = value("supplier_sweep")
    held = [x[n, "chain", "entries"] for n in (8.0, 16.0, 32.0, 128.0)]
    assert held[0] < held[1] < held[2] == held[3]


def test_pushes_do_not_follow_the_objects(spark, value):
    x = value("object_sweep")
    for n in (1_000, 4_000):
        assert x[float(n), "chain", "entries"] == 20 * offers.lines(spark, SF, n).count()
    assert x[4_000.0, "chain", "pushed"] <= 2 * 20 * workloads.PARTITIONS


@pytest.mark.parametrize("name", ["workers", "workers_generated"])
def test_workers_share_the_same_entries(value, name):
    x = value(name)
    for method in ("chain", "split"):
        assert len({x[m, method, "entries"] for m in (1.0, 2.0, 3.0, 4.0)}) == 1
        assert x[4.0, method, "entries_largest"] < x[2.0, method, "entries_largest"] < x[1.0, method, "entries_largest"]
        assert [x[m, method, "local_plans"] for m in (1.0, 2.0, 3.0, 4.0)] == [20, 40, 60, 80]


@pytest.mark.parametrize("name", ["weights_uniform", "weights_zipf", "weights_generated"])
def test_weights_leave_the_searches_alike(value, name):
    x, y = value(name), value("k_sweep_generated" if name == "weights_generated" else "k_sweep")
    for k in (20.0, 320.0, 1280.0):
        assert x[k, "chain", "entries"] == y[k, "chain", "entries"]
        assert x[k, "chain", "pushed"] <= 2 * k * (workloads.PARTITIONS if name == "weights_generated" else 1)


@pytest.mark.parametrize("name", [f"kbest_generated_{n}" for n in ("10000x8", "10000x32", "10000x128", "10000x512", "50000x128")])
def test_generated_relations_read_a_table(spark, name):
    assert any("l_extendedprice" in x for x in metrics.read_schema(registry.QUERIES[name](spark, SF)))


@pytest.mark.parametrize("weighted", [False, True])
def test_lists_of_lines_are_those_of_the_pairs(spark, weighted):
    rows = offers.lines(spark, SF, 300)
    weights = rows.select("object_id", (1 + (F.col("object_id") * 7919) % 9973).alias("w"))
    want = costlists.build(offers.lined(spark, SF, 300, 30), weights if weighted else None, 7, "w" if weighted else None, unique=True)
    columns = ["object_id", "supplier_id", "cost", "pos"]
    assert sorted(map(tuple, offers.lined_lists(rows, 30, 7, weighted).select(columns).collect())) == sorted(map(tuple, want.select(columns).collect()))


def test_generated_experiments_follow_the_table(spark, tmp_path):
    """As many lists as lines, where these are fewer than the classes."""
    rows = spark.read.parquet(f"{SF}/lineitem.parquet")
    rows.where("l_orderkey < 100").write.parquet(f"{tmp_path}/lineitem.parquet")
    few = workloads._generated(spark, str(tmp_path), 20, 1_000_000).select("object_id").distinct().count()
    assert 0 < few == rows.where("l_orderkey < 100").select("l_orderkey", "l_linenumber").distinct().count()
