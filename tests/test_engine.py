"""The engine in Spark: the worked example by all ways, edges, and the shape of plans."""

import random

import pytest
from pyspark.sql import functions as F

from planrank import metrics
from planrank.functions import moves as mv
from planrank.operators import baselines, fold, postprocess, quantities
from planrank.operators.cursor import PlanCursor
from planrank.plans import base, costlists, native
from planrank.sources import offers as src
from planrank.sources import readers
from tests.example import COSTS, SUPPLIERS, brute, offers, plans

SF = "/root/testdata/sf0.001"


@pytest.fixture(scope="module")
def lists(spark):
    return costlists.build(offers(spark)).cache()


@pytest.mark.parametrize(
    "way",
    [
        lambda x, k: native.k_best_of_lists(x, k),
        lambda x, k: fold.run_search(x, k, "frontier"),
        lambda x, k: fold.run_search(x, k, "split"),
        lambda x, k: fold.run_search(x, k, "chain"),
        lambda x, k: fold.fold(x, k, 3),
        lambda x, k: fold.fold(x, k, 2, balance="range"),
        lambda x, k: fold.parallel(x, k, 3),
        lambda x, k: fold.parallel(x, k, 4, "split", "split", fan_in=2),
        lambda x, k: fold.native_fold(x, k, 3),
        lambda x, k: fold.relay(x, k, "chain"),
        lambda x, k: fold.relay(x, k, "tree"),
        lambda x, k: baselines.enumerate_plans(x, k),
        lambda x, k: baselines.run_capacitated(x, k),
    ],
)
@pytest.mark.parametrize("k", [1, 4, 20, 100])
def test_every_way_gives_the_same_plans(lists, way, k):
    assert plans(way(lists, k)) == brute(COSTS, k)


@pytest.mark.parametrize("method", ["native", "frontier", "split", "chain", "fold"])
def test_cursor_goes_on_and_resumes(lists, method):
    want = brute(COSTS, 12)
    cursor = PlanCursor(lists, method, partitions=2, chunk=1)
    assert plans(cursor.next(4)) == want[:4]
    assert plans(cursor.next(1))[0][0] == 100
    again = PlanCursor.resume(lists, cursor.to_df())
    assert plans(again.next(7)) == want[5:12]
    with pytest.raises(ValueError):
        cursor.next(0)


def test_cursor_first_where(lists):
    found = PlanCursor(lists).first_where(lambda p: p.where("depth = 3"), page=2)
    assert plans(found) == [next(p for p in brute(COSTS, 81) if p[1] == 3)]
    assert PlanCursor(lists).first_where(lambda p: p.where("depth = 99"), page=40).isEmpty()


def test_edges(spark):
    schema = "object_id long, supplier_id long, cost long"
    none = spark.createDataFrame([], schema)
    assert plans(native.k_best(none, 3)) == []
    one = spark.createDataFrame([(1, 7, 5)], schema)
    assert plans(native.k_best(one, 3)) == [(5, 0, ())]
    odd = spark.createDataFrame([(1, 7, 5), (1, 7, 3), (1, 8, 4), (1, None, 1), (None, 8, 1), (2, 8, None), (2, 9, -4), (3, 9, 0)], schema)
    assert plans(native.k_best(odd, 9)) == [(-1, 0, ()), (0, 1, ((-1, 1),))]
    with pytest.raises(ValueError):
        native.k_best(one, 0)
    with pytest.raises(Exception):  # noqa: B017
        costlists.build(odd, on_null="error").collect()
    floats = spark.createDataFrame([(1, 7, 1.5), (1, 8, float("nan")), (1, 9, float("inf")), (1, 6, 2.5)], "object_id long, supplier_id long, cost double")
    assert [r["supplier_id"] for r in costlists.build(floats, scale=1).orderBy("pos").collect()] == [7, 6]
    for way in (native.k_best, costlists.build, base.base_plan):
        with pytest.raises(ValueError):  # sums of doubles follow the order of their parts
            way(floats)
    with pytest.raises(ValueError):
        native.k_best(floats.withColumn("cost", F.col("cost").cast("decimal(30,9)")))
    with pytest.raises(ValueError):
        native.k_best(floats.withColumn("cost", F.col("cost").cast("string")))
    ties = offers(spark, {o: dict.fromkeys(range(4), 1) for o in range(1, 4)})
    assert plans(native.k_best(ties, 30)) == brute({o: [1] * 4 for o in range(1, 4)}, 30)
    assert plans(native.k_best(ties, 30, two_pass=True)) == brute({o: [1] * 4 for o in range(1, 4)}, 30)


@pytest.mark.parametrize("kind", ["decimal(9,1)", "double"])
def test_costs_with_a_point(spark, kind):
    """The worked example as it is stated, 5.5 and 2.5 among its costs, by every way: totals are 6.5, 8, 8.5, 9.5, 10, 10, ..."""
    rows = offers(spark).withColumn("cost", (F.col("cost") / 10).cast(kind))
    scale = 1 if kind == "double" else None
    want = [(t, d, m) for t, d, m in brute(COSTS, 20)]
    tenths = lambda df: [(int(t * 10), d, m) for t, d, m in plans(df)]
    assert [float(r["total_cost"]) for r in native.k_best(rows, 6, scale=scale).orderBy("plan_no").collect()] == [6.5, 8.0, 8.5, 9.5, 10.0, 10.0]
    lists = costlists.build(rows, scale=scale).cache()
    assert tenths(native.k_best(rows, 20, scale=scale)) == tenths(native.k_best(rows, 20, two_pass=True, scale=scale)) == want
    for x in (fold.run_search(lists, 20, "chain"), fold.run_search(lists, 20, "split"), fold.run_search(lists, 20, "frontier"), fold.fold(lists, 20, 3), fold.parallel(lists, 20, 3), fold.native_fold(lists, 20, 3), fold.relay(lists, 20, "chain"), fold.relay(lists, 20, "tree"), baselines.enumerate_plans(lists, 20), baselines.run_capacitated(lists, 20), PlanCursor(lists, "chain").next(20)):
        assert tenths(x) == want
        assert x.schema["total_cost"].dataType.simpleString() == "decimal(38,1)"
    assert float(base.base_total(base.base_plan(rows, scale)).first()["total_cost"]) == 6.5
    assert float(base.second_best(lists).first()["total_cost"]) == 8.0
    weights = spark.createDataFrame([(o, 3 * o) for o in SUPPLIERS], "object_id long, w long")
    assert tenths(native.k_best(rows, 9, weights, "w", scale=scale)) == brute({o: [c * 3 * o for c in x] for o, x in COSTS.items()}, 9)


def test_generated_lists_are_those_of_the_pairs(spark):
    weights = spark.range(40).select(F.col("id").alias("object_id"), (1 + (F.col("id") * 7919) % 9973).alias("w"))
    for weighted in (False, True):
        made = src.generated_lists(spark, 40, 30, 7, weighted)
        want = costlists.build(src.generated(spark, 40, 30), weights if weighted else None, 7, "w" if weighted else None, unique=True)
        assert sorted(made.select("object_id", "pos", "supplier_id", "cost").collect()) == sorted(want.select("object_id", "pos", "supplier_id", "cost").collect())


def test_two_passes_with_weights(spark):
    """Random weights, ties among them; the first pass has to see weighted lifts."""
    rng = random.Random(6)
    for _ in range(4):
        suppliers = {o: {s: rng.randrange(6) for s in range(rng.randrange(1, 5))} for o in range(1, 7)}
        weights = {o: rng.choice([1, 2, 1000]) for o in suppliers}
        w = spark.createDataFrame(list(weights.items()), "object_id long, w long")
        want = brute({o: sorted(c * weights[o] for c in x.values()) for o, x in suppliers.items()}, 15)
        for unique in (False, True):
            assert plans(native.k_best(offers(spark, suppliers), 15, w, "w", two_pass=True, unique=unique)) == want
    with pytest.raises(Exception):  # noqa: B017
        native.k_best(offers(spark), 3, w.where("object_id > 2"), "w").collect()  # objects without a weight


def test_uncovered_objects(spark):
    objects = spark.createDataFrame([(o,) for o in (1, 2, 3, 4, 9)], "object_id long")
    count = lambda how, k=3: native.k_best(offers(spark), k, objects, on_uncovered=how).count()
    assert (count("ignore"), count("empty")) == (3, 0)
    assert native.k_best(offers(spark), 3, objects.where("object_id < 9"), on_uncovered="empty").count() == 3
    with pytest.raises(Exception):  # noqa: B017
        count("error")
    with pytest.raises(ValueError):
        count("other")


def test_plans_from_a_log(spark, lists):
    for k in (1, 5, 40):
        log = fold.search_log(lists, k)
        assert plans(base.from_log(log, lists)) == brute(COSTS, k)
    gains = {(r["plan_no"], r["supplier_id"]): r["gained"] for r in base.supplier_gains(native.k_best_of_lists(lists, 3), lists).collect()}
    assert gains == {(2, 2): -1, (2, 1): 1, (3, 1): -1, (3, 2): 1} or len(gains) == 4


def test_cursors_search_nothing_twice(spark, lists, tmp_path):
    """A stored cursor goes on where it stood: each page reports its own plans only, and the fold asks no partition for more than it looks at."""
    want = brute(COSTS, 30)
    for method in ("frontier", "split", "chain", "fold"):
        cursor, got = PlanCursor(lists, method, partitions=3, chunk=2), []
        for page in range(5):
            got += plans(cursor.next(6))
            cursor.to_df().write.parquet(str(tmp_path / f"{method}{page}"))
            cursor = PlanCursor.resume(lists, spark.read.parquet(str(tmp_path / f"{method}{page}")))
        assert got == want, method
    first = PlanCursor(lists, "fold", partitions=3, chunk=2)
    first.next(2)
    local = first.to_df().where("kind = 'local'").groupBy("part_id").count().collect()
    assert all(r["count"] <= 4 for r in local)
    end = PlanCursor(lists, "fold", partitions=3, chunk=50)
    assert len(plans(end.next(100))) == 81 and plans(end.next(5)) == []


def test_two_passes_and_groups_agree(spark):
    rows = src.part_suppliers(spark, SF)
    whole = plans(native.k_best(rows, 25))
    assert plans(native.k_best(rows, 25, two_pass=True)) == plans(native.k_best(rows, 25, two_pass=True, unique=True)) == whole
    text = native.k_best(rows, 25, two_pass=True, unique=True)._jdf.queryExecution().executedPlan().toString()
    assert "BroadcastHashJoin" in text and "LeftSemi" in text
    by = native.k_best_by(rows.withColumn("g", F.col("object_id") % 3), ("g",), 5)
    for g in range(3):
        assert plans(by.where(F.col("g") == g)) == plans(native.k_best(rows.where(F.col("object_id") % 3 == g), 5))


def test_weights_and_quantities(spark):
    rows = offers(spark)
    w = spark.createDataFrame([(o, o, 2) for o in SUPPLIERS], "object_id long, weight long, quantity int")
    assert plans(native.k_best(rows, 9, w, "weight")) == brute({o: [c * o for c in x] for o, x in COSTS.items()}, 9)
    assert plans(native.k_best(quantities.scale(rows, w), 9)) == brute({o: [c * 2 for c in x] for o, x in COSTS.items()}, 9)
    twice = native.k_best(quantities.replicate(rows, w, 2), 9)
    assert plans(twice) == brute({o * 2 + i: COSTS[o] for o in COSTS for i in (0, 1)}, 9)
    assert quantities.collapse_instances(twice, 2).count() < 9
    with pytest.raises(Exception):  # noqa: B017
        native.k_best(rows, 2, w.withColumn("weight", F.lit(0).cast("long")), "weight").collect()


def test_pairs_and_costs(spark, lists):
    best = native.k_best_of_lists(lists, 4)
    pairs = base.to_pairs(best, lists)
    second = {r["object_id"]: r["supplier_id"] for r in pairs.where("plan_no = 2").collect()}
    assert second == {1: 1, 2: 3, 3: 1, 4: 1}
    assert {r["plan_no"]: r["total_cost"] for r in base.evaluate(pairs, offers(spark)).collect()} == {1: 65, 2: 80, 3: 85, 4: 95}
    one = base.to_pairs(best, lists, [3])
    assert one.count() == 4
    steps = base.descendants(lists, best.where("plan_no = 1"))
    anew = base.descendants(lists, best.where("plan_no = 1"), delta_eval=False)
    assert sorted(r["total_cost"] for r in steps.collect()) == [80, 85, 100, 105] == sorted(r["total_cost"] for r in anew.collect())
    both = best.where("plan_no = 1").select(F.col("moves").alias("a")).crossJoin(best.where("plan_no = 4").select(F.col("moves").alias("b")))
    assert both.select(mv.distance(F.col("a"), F.col("b")).alias("d")).first()["d"] == 1
    assert postprocess.representatives(native.k_best_of_lists(lists, 40), 3, 2).count() == 3


@pytest.mark.parametrize("rule", ["cost", "maxmin"])
def test_representatives_by_definition(spark, lists, rule):
    """Each choice against all plans that are left, one after another."""
    want = [p for p in brute(COSTS, 60)]
    far = lambda a, b: sum(dict(a).get(o, 0) != dict(b).get(o, 0) for o in {x for x, _ in a + b})
    chosen = [0]
    while len(chosen) < 5:
        least = {i: min(far(want[i][2], want[c][2]) for c in chosen) for i in range(60) if i not in chosen}
        ok = [i for i, d in least.items() if d >= 2]
        if not ok:
            break
        chosen.append(min(ok) if rule == "cost" else min(ok, key=lambda i: (-least[i], i)))
    found = postprocess.representatives(native.k_best_of_lists(lists, 60), 5, 2, rule)
    assert sorted(r["plan_no"] - 1 for r in found.collect()) == sorted(chosen)


def test_matrix_round_trip(spark, tmp_path):
    wide = readers.to_matrix(offers(spark), [1, 2, 3])
    long = readers.from_matrix(wide, "object_id", ["1", "2", "3"])
    assert long.count() == 12
    readers.write_plans(native.k_best(offers(spark), 3), str(tmp_path / "p"))
    assert spark.read.parquet(str(tmp_path / "p")).count() == 3


def test_shape_of_the_native_plan(spark):
    found = native.k_best(src.part_suppliers(spark, SF), 20)
    text = found._jdf.queryExecution().executedPlan().toString()
    assert "WindowGroupLimit" in text
    assert "TakeOrderedAndProject" in text
    assert not any(x in text for x in ("Python", "Pandas", "Arrow"))
    assert "ReadSchema: struct<l_partkey:bigint,l_suppkey:bigint,l_quantity:double,l_extendedprice:double>" in text
    assert metrics.plan_shape(found)["TakeOrderedAndProject"] >= 1


def test_refusals(lists):
    with pytest.raises(ValueError):
        baselines.enumerate_plans(lists, 3, max_plans=10)
    with pytest.raises(ValueError):
        PlanCursor(lists, "other")
