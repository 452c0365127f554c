"""The surface of user functions: scalar, vectorised, grouped and table functions, and SQL names for the searches."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql.functions import arrow_udtf, pandas_udf, udf
from pyspark.sql.types import LongType, StringType, StructField, StructType

from planrank.model import total_type
from planrank.operators import search


@udf(StringType(), useArrow=False)
def supplier_letter(number: int) -> str:
    """A row at a time; only for labels of a few rows."""
    return chr(97 + number % 26)


@pandas_udf(LongType())
def price_class(price: pd.Series) -> pd.Series:
    return price // 100_000


@pandas_udf(LongType())
def third_least(price: pd.Series) -> int:
    """A grouped aggregate: the third least value, or the last if there are fewer."""
    return int(price.nsmallest(3).iloc[-1])


def least_per_batch(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
    """The least offer of each pair within a batch: a combiner before a shuffle."""
    for rows in batches:
        yield rows.groupby(["object_id", "supplier_id"], as_index=False)["cost"].min()


def merged_groups(left: pd.DataFrame, right: pd.DataFrame) -> pd.DataFrame:
    """Two cost lists of one object as one, for cogroup()."""
    both = pd.concat([left, right]).groupby(["object_id", "supplier_id"], as_index=False)["cost"].min()
    return both.sort_values(["cost", "supplier_id"]).head(3)


class _Offers:
    """Offers of a table function's partition, a batch at a time as they come, in the least whole numbers that they fit in."""

    def __init__(self) -> None:
        self.rows: list[tuple[np.ndarray, np.ndarray, np.ndarray]] = []
        self.numbers: dict = {}  # of suppliers that are no whole numbers
        self.k = 20

    def eval(self, offers: pa.RecordBatch, k: pa.Array) -> None:
        if not offers.num_rows:
            return
        suppliers = offers.column("supplier_id")
        if not pa.types.is_integer(suppliers.type):
            suppliers = pa.array([self.numbers.setdefault(x, len(self.numbers)) for x in suppliers.to_pylist()], pa.int64())
        self.rows.append(tuple(_least(c.to_numpy(zero_copy_only=False)) for c in (offers.column("object_id"), suppliers, offers.column("cost"))))
        self.k = k[0].as_py()

    def plans(self) -> list[search.Plan]:
        if not self.rows:
            return []
        objects, suppliers, costs = (np.concatenate([r[i] for r in self.rows]) for i in range(3))
        self.rows = []
        return search.take(search.Lists.least(objects, suppliers, costs, self.k), self.k)


_PLANS = [StructField("plan_no", LongType()), StructField("total_cost", LongType()), StructField("depth", LongType()), StructField("moves", StringType())]


def _table(plans: list[search.Plan]) -> pa.Table:
    totals, depths = ([p[i] for p in plans] for i in (0, 1))
    return pa.table({"plan_no": pa.array(range(1, len(plans) + 1), pa.int64()), "total_cost": pa.array(totals, pa.int64()), "depth": pa.array(depths, pa.int64()), "moves": pa.array([",".join(f"{-o}:{p}" for o, p in m) for _, _, m in plans], pa.string())})


@arrow_udtf(returnType=StructType(_PLANS))
class KBestPlans(_Offers):
    """k_best_plans(TABLE(offers) WITH SINGLE PARTITION, k) in SQL. Holds all offers: for relations that a worker can hold."""

    def terminate(self) -> Iterator[pa.Table]:
        if plans := self.plans():
            yield _table(plans)


@arrow_udtf(returnType=StructType([StructField("part", LongType()), *_PLANS]))
class KBestOfParts(_Offers):
    """k_best_of_parts(TABLE(offers with a column part) PARTITION BY (part), k): the k best plans of each part of the objects, all parts at once."""

    def eval(self, offers: pa.RecordBatch, k: pa.Array) -> None:
        if offers.num_rows:
            self.part = offers.column("part")[0].as_py()
        super().eval(offers, k)

    def terminate(self) -> Iterator[pa.Table]:
        if plans := self.plans():
            yield _table(plans).add_column(0, "part", pa.array([self.part] * len(plans), pa.int64()))


@arrow_udtf(returnType=StructType(_PLANS))
class KBestMerged:
    """k_best_merged(TABLE(plans of parts) WITH SINGLE PARTITION, k): the k best plans of all parts, which have no object in common. Holds k plans a part."""

    def __init__(self) -> None:
        self.parts: dict[int, list[tuple[int, search.Plan]]] = {}
        self.k = 20

    def eval(self, plans: pa.RecordBatch, k: pa.Array) -> None:
        for row in plans.to_pylist():
            moves = tuple((-int(o), int(p)) for o, p in (m.split(":") for m in row["moves"].split(",") if m))
            self.parts.setdefault(row["part"], []).append((row["plan_no"], (row["total_cost"], row["depth"], moves)))
            self.k = k[0].as_py()

    def terminate(self) -> Iterator[pa.Table]:
        best: list[search.Plan] = []
        for own in self.parts.values():
            best = search.merge_two(best, [p for _, p in sorted(own)], self.k)
        if best:
            yield _table(best)


def _least(values: np.ndarray) -> np.ndarray:
    """The same whole numbers in 4 bytes, if they fit."""
    if values.dtype.kind not in "iu":
        raise TypeError("searches take costs and objects in whole numbers, without nulls")
    ends = np.iinfo(np.int32)
    return values.astype(np.int32 if values.min() >= ends.min and values.max() <= ends.max else np.int64)


def register(spark: SparkSession) -> None:
    """SQL names of the functions."""
    spark.udf.register("supplier_letter", supplier_letter)
    spark.udf.register("price_class", price_class)
    spark.udtf.register("k_best_plans", KBestPlans)
    spark.udtf.register("k_best_of_parts", KBestOfParts)
    spark.udtf.register("k_best_merged", KBestMerged)


def offer_views(spark: SparkSession, d: str) -> None:
    """The offer relations over the tables of a folder as views, offers_ps and so on."""
    from planrank.sources import offers

    for name, relation in offers.RELATIONS.items():
        relation(spark, d).createOrReplaceTempView(f"offers_{name}")


def explain_k_best(offers: DataFrame, k: int = 20) -> str:
    """The native search's plan for these offers; costs of other types than it takes are an error here already."""
    from planrank.plans import native

    return f"mode: native, costs {total_type(offers)}\n" + native.k_best(offers, k)._jdf.queryExecution().toString()


