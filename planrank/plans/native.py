"""The default search: only the k - 1 least lifts of a whole relation can be in its k cheapest plans.

A plan that holds an entry other than its object's first comes after the plan that differs by that entry alone. If k - 1 others of
these come before, so do they and the cheapest plan, which makes k. So one ranked pass leaves at most k - 1 entries of at most
k - 1 objects, however many objects there are; their small lists are merged, and all else is one sum.
"""

from __future__ import annotations

from functools import reduce
from operator import and_

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from planrank.model import MOVES, exact_sum, require_k, total_type
from planrank.plans import costlists


def k_best(offers: DataFrame, k: int = 20, objects: DataFrame | None = None, weight: str | None = None, two_pass: bool = False, unique: bool = False, scale: int | None = None, on_uncovered: str = "ignore") -> DataFrame:
    """The k cheapest plans, or all if there are fewer; none if there is no offer.

    unique: no pair repeats. scale: see model. two_pass: see two_pass_of_pairs(). on_uncovered says what becomes of plans if one of `objects` has no
    offer at all: 'ignore' leaves that object out, 'empty' gives no plan, as none is valid, and 'error' fails.
    """
    rows = costlists.pairs(offers, objects, weight, unique=unique, scale=scale)
    plans = two_pass_of_pairs(rows, k) if two_pass else k_best_of_lists(costlists.ranked(rows, require_k(k)), k)
    return _if_covered(plans, objects, rows, on_uncovered)


def _if_covered(plans: DataFrame, objects: DataFrame | None, rows: DataFrame, on_uncovered: str) -> DataFrame:
    if on_uncovered not in ("ignore", "empty", "error"):
        raise ValueError("on_uncovered is 'ignore', 'empty' or 'error'")
    if on_uncovered == "ignore" or objects is None:
        return plans
    bare = costlists.uncovered(objects, rows).agg(F.count("*").alias("__bare"))
    said = F.lit(False) if on_uncovered == "empty" else F.raise_error(F.lit("an object has no offer")).cast("boolean")
    return plans.crossJoin(F.broadcast(bare)).where(F.when(F.col("__bare") > 0, said).otherwise(F.lit(True))).drop("__bare")


def k_best_of_lists(lists: DataFrame, k: int, objects: DataFrame | None = None, on_uncovered: str = "ignore") -> DataFrame:
    """As k_best, from cost lists of k entries at least."""
    return _if_covered(_best(lists, lists, require_k(k)), objects, lists.where("pos = 0"), on_uncovered)


def two_pass_of_pairs(rows: DataFrame, k: int) -> DataFrame:
    """As k_best, from (weighted) pairs, in two scans that shuffle two rows an object and task, whatever k is.

    An object whose second entry isn't among the k - 1 least of all second entries can have no entry in the plans but its first: deeper ones have no
    lesser lift, and k - 1 second entries come before them. The first pass ranks two entries an object for the sum of heads and the k - 1 objects;
    these are broadcast to the second, which reads their offers alone into any shuffle and ranks them whole.
    """
    kind, two = total_type(rows), costlists.ranked(rows, 2)
    near = two.where("pos = 1").select("object_id", F.col("lift").cast(kind).alias("lift")).orderBy("lift", F.desc("object_id")).limit(max(1, require_k(k) - 1)).select("object_id")
    return _best(two, costlists.ranked(rows.join(F.broadcast(near), "object_id", "left_semi"), k), k)


def _best(heads: DataFrame, lists: DataFrame, k: int) -> DataFrame:
    """The sum of all heads, and what the entries of lists make of it."""
    kind = total_type(lists)
    total = heads.where("pos = 0").agg(exact_sum(F.col("cost"), kind).alias("base"), F.count("*").alias("n")).where("n > 0")
    near = lists.where("pos > 0").select("object_id", "pos", "lift")
    near = near.orderBy("lift", "pos", F.desc("object_id")).limit(k - 1) if k > 1 else near.where("1 = 0")
    found = _merged(near, k, (), kind).crossJoin(F.broadcast(total.select("base")))  # without survivors the cheapest plan alone; without offers none
    return found.select("plan_no", (F.col("total_cost") + F.col("base")).cast(kind).alias("total_cost"), "depth", "moves").orderBy("plan_no")


def _merged(near: DataFrame, k: int, groups: tuple[str, ...], kind: str) -> DataFrame:
    """Plans of surviving entries, relative to the cheapest plan.

    There are k - 1 entries a group at most, so one row takes them all, and one expression adds object after object to the k best so
    far. An entry j of an object is only put to the i-th best where i * j <= k; see merge.
    """
    zero = f"CAST(0 AS {kind})"
    start = f"CAST(array(named_struct('total_cost', {zero}, 'depth', CAST(0 AS BIGINT), 'moves', array())) AS array<struct<total_cost: {kind}, depth: bigint, moves: {MOVES}>>)"
    own = near.groupBy(*groups, "object_id").agg(F.array_sort(F.collect_list(F.struct("pos", F.col("lift").cast(kind).alias("lift")))).alias("e"))
    rows = own.groupBy(*groups).agg(F.array_sort(F.collect_list(F.struct("object_id", "e"))).alias("objects"))
    fold = f"""
        aggregate(objects, {start}, (best, o) -> slice(array_sort(flatten(transform(best, (b, i) -> transform(
            filter(concat(array(named_struct('pos', 0, 'lift', {zero})), o.e), (e, j) -> (i + 1) * (j + 1) <= {k}),
            e -> named_struct('total_cost', CAST(b.total_cost + e.lift AS {kind}), 'depth', b.depth + e.pos, 'moves', CAST(
                IF(e.pos = 0, b.moves, concat(b.moves, array(named_struct('neg_object', -o.object_id, 'pos', e.pos)))) AS {MOVES})))))), 1, {k}))"""
    return rows.select(*groups, F.posexplode(F.expr(fold)).alias("n", "p")).select(*groups, (F.col("n") + 1).cast("long").alias("plan_no"), "p.total_cost", "p.depth", "p.moves")


def k_best_by(offers: DataFrame, groups: tuple[str, ...], k: int = 20, unique: bool = False, scale: int | None = None) -> DataFrame:
    """The k cheapest plans of each group by itself; a group that is null is one too. unique: no pair repeats within a group."""
    lists = costlists.build(offers, k=require_k(k), groups=groups, unique=unique, scale=scale)
    kind = total_type(lists)
    total = lists.where("pos = 0").groupBy(*groups).agg(exact_sum(F.col("cost"), kind).alias("base"))
    own = Window.partitionBy(*groups).orderBy("lift", "pos", F.desc("object_id"))
    near = lists.where("pos > 0").select(*groups, "object_id", "pos", "lift").withColumn("n", F.row_number().over(own)).where(F.col("n") < k).drop("n")
    heads = total.select(*groups, F.lit(1).cast("long").alias("plan_no"), F.lit(0).cast(kind).alias("total_cost"), F.lit(0).cast("long").alias("depth"), F.array().cast(MOVES).alias("moves"))
    plans = _merged(near, k, groups, kind).where("plan_no > 1").unionByName(heads).alias("p")  # a group without survivors has its heads alone
    same = [F.col(f"p.{g}").eqNullSafe(F.col(f"t.{g}")) for g in groups]
    found = plans.join(total.alias("t"), reduce(and_, same))
    return found.select(*[F.col(f"p.{g}") for g in groups], "plan_no", (F.col("total_cost") + F.col("base")).cast(kind).alias("total_cost"), "depth", "moves")
