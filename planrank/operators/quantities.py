"""Objects that are wanted several times."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def replicate(offers: DataFrame, objects: DataFrame, most: int) -> DataFrame:
    """An object per instance, each with a supplier of its own: instance i of object o is object o * most + i. Quantities are `most` at most."""
    known = objects.select("object_id", F.when(F.col("quantity").between(1, most), F.col("quantity")).otherwise(F.raise_error(F.lit("a quantity is out of range")).cast("int")).alias("quantity"))
    each = known.select("object_id", F.explode(F.sequence(F.lit(0), F.col("quantity") - 1)).alias("i"))
    return offers.join(each, "object_id").select((F.col("object_id") * most + F.col("i")).alias("object_id"), "supplier_id", "cost")


def scale(offers: DataFrame, objects: DataFrame) -> DataFrame:
    """All instances from one supplier: costs times the quantity."""
    return offers.join(objects.select("object_id", "quantity"), "object_id").select("object_id", "supplier_id", (F.col("cost") * F.col("quantity")).alias("cost"))


def collapse_instances(plans: DataFrame, most: int) -> DataFrame:
    """Plans that differ only in which instance of an object moves, as one: the first of each set. Instances are known by object * most + i."""
    kind = F.array_sort(F.transform("moves", lambda m: F.struct(F.floor(-m["neg_object"] / most).alias("o"), m["pos"].alias("p"))))
    first = plans.withColumn("kind", kind).groupBy(F.to_json("kind").alias("kind")).agg(F.min(F.struct("plan_no", "total_cost", "depth", "moves")).alias("f"))
    return first.select("f.*")
