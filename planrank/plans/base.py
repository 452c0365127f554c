"""The cheapest plan, the second cheapest, neighbours of a plan, and explicit pairs."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from planrank.model import MOVES, clean_offers, exact_sum, total_type


def base_plan(offers: DataFrame, scale: int | None = None) -> DataFrame:
    """object_id, supplier_id and cost of each object's cheapest offer, by one partial aggregation."""
    best = clean_offers(offers, scale=scale).groupBy("object_id").agg(F.min(F.struct("cost", "supplier_id")).alias("b"))
    return best.select("object_id", "b.supplier_id", "b.cost")


def base_total(base: DataFrame) -> DataFrame:
    """One row: total_cost of the cheapest plan and its number of objects."""
    return base.agg(exact_sum(F.col("cost"), total_type(base)).alias("total_cost"), F.count("*").alias("objects"))


def second_best(lists: DataFrame) -> DataFrame:
    """The cheapest single step from the cheapest plan, as a plan."""
    kind = total_type(lists)
    total = lists.where("pos = 0").agg(exact_sum(F.col("cost"), kind).alias("base"))
    step = lists.where("pos = 1").orderBy("lift", F.desc("object_id")).limit(1)
    move = F.array(F.struct((-F.col("object_id")).alias("neg_object"), F.col("pos"))).cast(MOVES)
    return step.crossJoin(F.broadcast(total)).select(F.lit(2).cast("long").alias("plan_no"), (F.col("base") + F.col("lift")).cast(kind).alias("total_cost"), F.lit(1).cast("long").alias("depth"), move.alias("moves"))


def descendants(lists: DataFrame, plan: DataFrame, delta_eval: bool = True) -> DataFrame:
    """All single steps from each plan of `plan` (plans rows, few): plan_no, object_id, pos, step, total_cost.

    With delta_eval a descendant's cost is its plan's cost and the step; else the pairs of its plan are summed anew, with its own pair in the place of
    the one that it replaces: the sum of all pairs, once a plan, less the one and with the other.
    """
    moves = F.broadcast(plan.select("plan_no", F.explode("moves").alias("m")).select("plan_no", (-F.col("m.neg_object")).alias("object_id"), F.col("m.pos").alias("at")))
    few, kind = F.broadcast(plan.select("plan_no", "total_cost")), total_type(lists)
    now = lists.select("object_id").distinct().crossJoin(few).join(moves, ["plan_no", "object_id"], "left").withColumn("at", F.coalesce("at", F.lit(0)))
    entry = lists.select("object_id", "pos", "step", "cost")
    steps = now.join(entry, "object_id").where("pos = at + 1").select("plan_no", "object_id", "pos", "step", "total_cost", F.col("cost").alias("next"))
    if delta_eval:
        return steps.select("plan_no", "object_id", "pos", "step", (F.col("total_cost") + F.col("step")).cast(kind).alias("total_cost"))
    chosen = now.join(entry.select("object_id", F.col("pos").alias("at"), "cost"), ["object_id", "at"]).select("plan_no", "object_id", "cost")
    sums = F.broadcast(chosen.groupBy("plan_no").agg(exact_sum(F.col("cost"), kind).alias("sum")))
    anew = (F.col("sum") - F.col("cost") + F.col("next")).cast(kind).alias("total_cost")
    return steps.drop("total_cost").join(chosen, ["plan_no", "object_id"]).join(sums, "plan_no").select("plan_no", "object_id", "pos", "step", anew)


def to_pairs(plans: DataFrame, lists: DataFrame, plan_nos: list[int] | None = None) -> DataFrame:
    """plan_no, object_id, supplier_id and cost of every pair: the cheapest plan with the moves of each laid over it.

    Plans are few (k rows); the base plan, which may be large, is neither shuffled for the overlay nor broadcast.
    """
    chosen = plans.where(F.col("plan_no").isin(plan_nos)) if plan_nos else plans
    moves = chosen.select("plan_no", F.explode("moves").alias("m")).select("plan_no", (-F.col("m.neg_object")).alias("object_id"), F.col("m.pos").alias("pos"))
    moved = F.broadcast(moves.join(lists.select("object_id", "pos", "supplier_id", "cost"), ["object_id", "pos"]).select("plan_no", "object_id", F.col("supplier_id").alias("s"), F.col("cost").alias("c")))
    base = lists.where("pos = 0").crossJoin(F.broadcast(chosen.select("plan_no")))
    over = base.join(moved, ["plan_no", "object_id"], "left")
    return over.select("plan_no", "object_id", F.coalesce("s", "supplier_id").alias("supplier_id"), F.coalesce("c", "cost").alias("cost"))


def evaluate(pairs: DataFrame, offers: DataFrame) -> DataFrame:
    """plan_no and total_cost, summed from the least offers of the pairs."""
    least = clean_offers(offers).groupBy("object_id", "supplier_id").agg(F.min("cost").alias("least"))
    return pairs.join(least, ["object_id", "supplier_id"]).groupBy("plan_no").agg(exact_sum(F.col("least"), total_type(least, "least")).alias("total_cost"), F.count("*").alias("objects"))


def supplier_gains(plans: DataFrame, lists: DataFrame) -> DataFrame:
    """plan_no, supplier_id and `gained`: how many objects more (or fewer) than in the cheapest plan a supplier serves. Only what moves is looked up."""
    moves = F.broadcast(plans.select("plan_no", F.explode("moves").alias("m")).select("plan_no", (-F.col("m.neg_object")).alias("object_id"), F.col("m.pos").alias("to")))
    served = lists.select("object_id", "pos", "supplier_id").join(moves, "object_id").where("pos = 0 or pos = to")
    change = served.groupBy("plan_no", "supplier_id").agg(F.sum(F.when(F.col("pos") == 0, -1).otherwise(1)).alias("gained"))
    return change.where("gained != 0")


def from_log(log: DataFrame, lists: DataFrame) -> DataFrame:
    """Plans from a search's log (plan_no, seed_no, object_id): plan 1 is the cheapest, each other its seed with one more step of the object.

    The log has k rows, which one task follows from seed to plan; costs are then looked up in the lists of objects that move.
    """

    def run(rows: pd.DataFrame) -> pd.DataFrame:
        moves: dict[int, dict[int, int]] = {1: {}}
        for no, seed, obj in sorted(zip(rows["plan_no"], rows["seed_no"], rows["object_id"], strict=True)):
            if no > 1:
                own = moves[int(no)] = dict(moves[int(seed)])
                own[int(obj)] = own.get(int(obj), 0) + 1
        order = sorted(moves)
        return pd.DataFrame({"plan_no": order, "moves": [[{"neg_object": -o, "pos": p} for o, p in sorted(moves[n].items())] for n in order]})

    kind = total_type(lists)
    found = log.select("plan_no", "seed_no", "object_id").groupBy().applyInPandas(run, f"plan_no bigint, moves {MOVES}")
    total = lists.where("pos = 0").agg(exact_sum(F.col("cost"), kind).alias("base"))
    steps = found.select("plan_no", F.explode("moves").alias("m")).select("plan_no", (-F.col("m.neg_object")).alias("object_id"), F.col("m.pos").alias("pos"))
    lifts = lists.select("object_id", "pos", "lift").join(F.broadcast(steps), ["object_id", "pos"]).groupBy("plan_no").agg(F.sum(F.col("lift").cast(kind)).cast(kind).alias("lift"), F.sum("pos").alias("depth"))
    out = found.join(lifts, "plan_no", "left").crossJoin(F.broadcast(total))
    return out.select("plan_no", (F.col("base") + F.coalesce("lift", F.lit(0).cast(kind))).cast(kind).alias("total_cost"), F.coalesce("depth", F.lit(0)).cast("bigint").alias("depth"), "moves")
