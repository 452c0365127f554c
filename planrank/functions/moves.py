"""Column functions on moves."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F


def as_map(moves: Column | str) -> Column:
    """object to position."""
    return F.map_from_entries(F.transform(moves, lambda m: F.struct(-m["neg_object"], m["pos"])))


def objects(moves: Column | str) -> Column:
    """The objects that move, ascending."""
    return F.transform(moves, lambda m: -m["neg_object"])


def distance(a: Column, b: Column) -> Column:
    """The number of objects that two plans serve from different suppliers."""
    return F.size(F.array_distinct(F.concat(objects(F.array_except(a, b)), objects(F.array_except(b, a)))))


def depth(moves: Column | str) -> Column:
    return F.aggregate(moves, F.lit(0).cast("long"), lambda a, m: a + m["pos"])
