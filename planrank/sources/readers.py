"""Readers and writers of offers, cost matrices and plans."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

OFFERS = "object_id long, supplier_id string, cost long"


def read_offers(spark: SparkSession, path: str, fmt: str = "parquet", schema: str = OFFERS, **options: str) -> DataFrame:
    """Offers with a given schema: parquet, csv, json, orc, or text, whose lines are the values with tabs between them."""
    if fmt == "text":
        fields = T.StructType.fromDDL(schema).fields
        cells = F.split("value", "\t", -1)
        return spark.read.options(**options).text(path).select(*[F.nullif(F.get(cells, F.lit(i)), F.lit("")).cast(f.dataType).alias(f.name) for i, f in enumerate(fields)])
    return spark.read.format(fmt).options(**options).schema(schema).load(path)


def write_offers(offers: DataFrame, path: str, fmt: str = "parquet", **options: str) -> None:
    if fmt == "text":
        cells = [F.coalesce(F.col(c).cast("string"), F.lit("")) for c in offers.columns]
        offers.select(F.concat_ws("\t", *cells).alias("value")).write.mode("overwrite").options(**options).text(path)
        return
    offers.write.mode("overwrite").format(fmt).options(**options).save(path)


def from_matrix(df: DataFrame, object_column: str, suppliers: list[str]) -> DataFrame:
    """A row per object and a column per supplier; null: no offer."""
    return df.unpivot([object_column], suppliers, "supplier_id", "cost").dropna().withColumnRenamed(object_column, "object_id")


def to_matrix(offers: DataFrame, suppliers: list) -> DataFrame:  # noqa: ANN001
    return offers.groupBy("object_id").pivot("supplier_id", suppliers).agg(F.min("cost"))


def write_plans(plans: DataFrame, path: str) -> None:
    plans.write.mode("overwrite").parquet(path)


def write_pairs(pairs: DataFrame, path: str) -> None:
    """Explicit pairs, a folder a plan, so that one plan is read without the others."""
    pairs.write.mode("overwrite").partitionBy("plan_no").parquet(path)


def save_lists(lists: DataFrame, name: str, buckets: int) -> None:
    """Cost lists bucketed by object and sorted by place, so that later joins and searches by object need no shuffle of them."""
    lists.write.mode("overwrite").bucketBy(buckets, "object_id").sortBy("object_id", "pos").saveAsTable(name)


def covers(columns: list[str]) -> Column:
    """Whether any of the columns of a cost matrix has an offer."""
    return reduce(lambda a, b: a | b, [F.col(c).isNotNull() for c in columns])
