"""Merging ranked lists of plans over disjoint objects.

The k best of the union combine the i-th of one list with the j-th of the other only where i * j <= k: the i * j combinations of
no later ones come before it or are it. So a merge is a join with that condition, of k * (1 + 1/2 + ... + 1/k) rows, and a ranking.
"""

from __future__ import annotations

import math
from collections.abc import Callable

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from planrank.model import ORDER

COLUMNS = ("plan_no", "total_cost", "depth", "moves")


def ranked(plans: DataFrame, k: int, groups: tuple[str, ...]) -> DataFrame:
    """The first k plans of each group, numbered from 1."""
    own = Window.partitionBy(*groups).orderBy(*ORDER)
    return plans.withColumn("plan_no", F.row_number().over(own).cast("long")).where(F.col("plan_no") <= k)


def pairwise(left: DataFrame, right: DataFrame, k: int, groups: tuple[str, ...]) -> DataFrame:
    """Merges the two lists of each group; a group without a right list keeps the left one.

    The right side has k rows a group. Moves are put in order by object.
    """
    other = right.select(*[F.col(g).alias(f"r_{g}") for g in groups], *[F.col(c).alias(f"r_{c}") for c in COLUMNS])
    same = [F.col(g).eqNullSafe(F.col(f"r_{g}")) for g in groups]
    cond = F.col("plan_no") * F.col("r_plan_no") <= k
    for c in same:
        cond = cond & c
    both = left.join(other, cond, "left").select(
        *groups,
        F.lit(0).cast("long").alias("plan_no"),
        (F.col("total_cost") + F.coalesce("r_total_cost", F.lit(0).cast("long"))).alias("total_cost"),
        (F.col("depth") + F.coalesce("r_depth", F.lit(0).cast("long"))).alias("depth"),
        F.when(F.col("r_moves").isNull(), F.col("moves")).otherwise(F.reverse(F.array_sort(F.concat("moves", "r_moves")))).alias("moves"),
    )
    return ranked(both, k, groups)


def tree(plans: DataFrame, k: int, lists: int, groups: tuple[str, ...] = (), kept: Callable[[DataFrame], DataFrame] | None = None) -> DataFrame:
    """Merges lists with slot numbers 0 .. lists - 1 of each group two by two, in log2(lists) rounds. Rows of plans: groups, slot, plan columns.

    A round reads the one before twice, so that Spark's plan doubles with each: `kept` gives a round's rows without their lineage.
    """
    for _ in range(math.ceil(math.log2(max(1, lists)))):
        up = F.floor(F.col("slot") / 2).cast("int")
        left = plans.where(F.col("slot") % 2 == 0).select(*groups, up.alias("slot"), *COLUMNS)
        right = plans.where(F.col("slot") % 2 == 1).select(*groups, up.alias("slot"), *COLUMNS)
        plans = pairwise(left, right, k, (*groups, "slot"))
        plans = kept(plans) if kept else plans
    return plans.drop("slot")
