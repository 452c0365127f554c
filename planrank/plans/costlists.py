"""Cost lists from offers."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from planrank.model import clean_offers, require_k, total_type


def pairs(offers: DataFrame, objects: DataFrame | None = None, weight: str | None = None, groups: tuple[str, ...] = (), on_null: str = "drop", unique: bool = False, scale: int | None = None) -> DataFrame:
    """The least (weighted) cost of each pair, by partial aggregation. unique: the caller knows that no pair repeats. An object without a weight is an error."""
    rows = clean_offers(offers, on_null, scale, groups)
    least = rows if unique else rows.groupBy(*groups, "object_id", "supplier_id").agg(F.min("cost").alias("cost"))
    if weight is None or objects is None:
        return least
    kind = total_type(least)
    w = objects.select("object_id", F.col(weight).cast("bigint").alias("__w"))
    weighed = least.join(w, "object_id", "left").withColumn("__w", F.when(F.col("__w") > 0, F.col("__w")).otherwise(F.raise_error(F.lit("an object's weight must be positive")).cast("bigint")))
    return weighed.withColumn("cost", (F.col("cost") * (F.col("__w") if kind == "bigint" else F.col("__w").cast("decimal(19,0)"))).cast(kind)).drop("__w")


def build(offers: DataFrame, objects: DataFrame | None = None, k: int | None = None, weight: str | None = None, groups: tuple[str, ...] = (), on_null: str = "drop", unique: bool = False, scale: int | None = None) -> DataFrame:
    """Each object's suppliers by ascending (weighted) cost, cut to k entries.

    The rank filter stands right on its window, so that Spark keeps k rows of an object before the shuffle already; steps and lifts are
    computed on what is left. With `unique`, see pairs(), nothing but those k rows is shuffled.
    """
    return ranked(pairs(offers, objects, weight, groups, on_null, unique, scale), k, groups)


def ranked(rows: DataFrame, k: int | None = None, groups: tuple[str, ...] = ()) -> DataFrame:
    """Cost lists of pairs that don't repeat."""
    own = Window.partitionBy(*groups, "object_id").orderBy("cost", "supplier_id")
    placed = rows.withColumn("__n", F.row_number().over(own))
    if k is not None:
        placed = placed.where(F.col("__n") <= require_k(k))  # on the rank itself, or Spark wouldn't see the limit
    return with_steps(placed.withColumn("pos", F.col("__n") - 1).drop("__n"), groups)


def truncate(lists: DataFrame, k: int) -> DataFrame:
    """The first k entries; no deeper one can be in the k cheapest plans."""
    return lists.where(F.col("pos") < require_k(k))


def with_steps(ranked: DataFrame, groups: tuple[str, ...] = ()) -> DataFrame:
    """step: cost over that of the entry before, 0 for the first; lift: cost over that of the first entry."""
    own = Window.partitionBy(*groups, "object_id").orderBy("pos")
    step = F.coalesce(F.col("cost") - F.lag("cost").over(own), F.lit(0).cast(ranked.schema["cost"].dataType))
    lift = F.col("cost") - F.first("cost").over(own)
    return ranked.select(*groups, "object_id", "supplier_id", "cost", F.col("pos").cast("int").alias("pos"), step.alias("step"), lift.alias("lift"))


def nested(lists: DataFrame) -> DataFrame:
    """A row per object with its entries in order; a list has k entries at most."""
    return lists.groupBy("object_id").agg(F.array_sort(F.collect_list(F.struct("pos", "supplier_id", "cost"))).alias("entries"))


def uncovered(objects: DataFrame, lists: DataFrame) -> DataFrame:
    """Objects that nobody offers."""
    return objects.select("object_id").join(lists.select("object_id"), "object_id", "left_anti")
