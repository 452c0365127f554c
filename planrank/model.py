"""Relations of the engine, their checks, and the order of plans.

offers      object_id long, supplier_id, cost long          a pair may repeat; its least cost counts
objects     object_id long, weight long, quantity int       optional
cost_list   object_id, supplier_id, cost, pos, step, lift   pos from 0; step and lift are differences to the entry before and the first
plans       plan_no, total_cost, depth, moves               a plan as its difference from the cheapest plan

Plans are ordered by (total_cost, depth, moves). depth is the sum of positions. moves has a (neg_object, pos) for each position
that isn't 0, by ascending object with its sign turned; comparing such lists compares the full vectors of positions. So plans of
equal cost have an order, a plan comes after each plan that it is one step away from, and adding the same moves of other objects
to two plans keeps their order.

Costs are whole numbers (BIGINT) or DECIMAL(18, s) with s of 6 at most, and totals are BIGINT or DECIMAL(38, s): sums of either are
exact in any order, or fail if they don't fit. Sums of DOUBLE follow the order of their parts, so such costs are refused, unless `scale`
says to how many places they are to be rounded, half up, and taken as decimals.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

MOST_SCALE = 6
MOVES = "array<struct<neg_object: bigint, pos: int>>"
PLANS = f"plan_no bigint, total_cost bigint, depth bigint, moves {MOVES}"
OFFER_COLUMNS = ("object_id", "supplier_id", "cost")
ORDER = ("total_cost", "depth", "moves")


def require(df: DataFrame, columns: tuple[str, ...], what: str) -> DataFrame:
    if missing := [c for c in columns if c not in df.columns]:
        raise ValueError(f"{what} lacks {', '.join(missing)}")
    return df.select(*columns)


def require_k(k: int) -> int:
    if k < 1:
        raise ValueError("k must be 1 at least")
    return k


def scale_of(df: DataFrame, column: str = "cost") -> int:
    """Decimal places of the costs, 0 for whole numbers; an error for any other type."""
    kind = df.schema[column].dataType
    if isinstance(kind, T.IntegralType):
        return 0
    if isinstance(kind, T.DecimalType) and kind.scale <= MOST_SCALE:
        return kind.scale
    raise ValueError(f"{column} is {kind.simpleString()}: costs are whole numbers or decimals of {MOST_SCALE} places at most; others need a scale to be rounded to")


def is_decimal(df: DataFrame, column: str = "cost") -> bool:
    return isinstance(df.schema[column].dataType, T.DecimalType)


def total_type(lists: DataFrame, column: str = "cost") -> str:
    """The type of sums of costs."""
    scale = scale_of(lists, column)
    return f"decimal(38,{scale})" if is_decimal(lists, column) else "bigint"


def exact_sum(column: Column, kind: str) -> Column:
    """The sum in the type `kind` of totals, by way of decimals."""
    return F.sum(column.cast("decimal(38,0)" if kind == "bigint" else kind)).cast(kind)


def in_units(lists: DataFrame) -> tuple[DataFrame, str]:
    """lists with costs in whole units of the last decimal place, for searches outside Spark's expressions, and the type of totals."""
    kind, scale = total_type(lists), scale_of(lists)
    return (lists.withColumn("cost", (F.col("cost") * 10**scale).cast("bigint")) if is_decimal(lists) else lists), kind


def from_units(plans: DataFrame, kind: str) -> DataFrame:
    """plans whose total_cost is in whole units, with totals of the type."""
    if kind == "bigint":
        return plans
    scale = int(kind.rstrip(")").split(",")[1])
    return plans.withColumn("total_cost", (F.col("total_cost").cast("decimal(20,0)") / F.lit(10**scale)).cast(kind))


def clean_offers(offers: DataFrame, on_null: str = "drop", scale: int | None = None, groups: tuple[str, ...] = ()) -> DataFrame:
    """Offers with all three values, and costs of a type that sums exactly; a cost that is no finite number means that the supplier can't supply."""
    rows = require(offers, (*groups, *OFFER_COLUMNS), "offers")
    if on_null == "error":
        known = F.col("object_id").isNotNull() & F.col("supplier_id").isNotNull() & F.col("cost").isNotNull()
        rows = rows.where(F.when(known, F.lit(True)).otherwise(F.raise_error(F.lit("an offer has a null")).cast("boolean")))
    elif on_null != "drop":
        raise ValueError("on_null is 'drop' or 'error'")
    rows = rows.dropna(subset=list(OFFER_COLUMNS))
    if scale is not None:
        if not 0 <= scale <= MOST_SCALE:
            raise ValueError(f"scale is 0 to {MOST_SCALE}")
        if isinstance(offers.schema["cost"].dataType, T.FractionalType) and not is_decimal(offers):
            rows = rows.where(~F.isnan("cost") & (F.abs("cost") < float("inf")))
        return rows.withColumn("cost", F.round("cost", scale).cast(f"decimal(18,{scale})"))
    places = scale_of(rows)
    return rows.withColumn("cost", F.col("cost").cast(f"decimal(18,{places})" if is_decimal(rows) else "bigint"))


def render_moves(moves: Column | str) -> Column:
    """'object:pos,...', empty for the cheapest plan."""
    return F.array_join(F.transform(moves, lambda m: F.concat_ws(":", (-m["neg_object"]).cast("string"), m["pos"].cast("string"))), ",")


def rendered(plans: DataFrame, *groups: str) -> DataFrame:
    """Plans with moves as text, as the register's queries return them."""
    total = F.col("total_cost") if is_decimal(plans, "total_cost") else F.col("total_cost").cast("long")
    return plans.select(*groups, F.col("plan_no").cast("long"), total, F.col("depth").cast("long"), render_moves("moves").alias("moves"))
