"""Offers that arrive as a stream: windows, late rows, repeated rows, each object's cheapest offers, and plans after each batch.

A feed has ts, object_id, supplier_id and cost. Run with availableNow, each stream gives what the batch query gives on the same rows.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from planrank.plans import native

FEED = "event_id long, ts timestamp, user_id long, event_type string, value double, props string"
LATE = "30 days"


def feed(spark: SparkSession, path: str, stream: bool = True, files: int | None = None) -> DataFrame:
    """Events of a folder of Parquet files, or of one file, as a stream (of so many files a batch) or as a batch."""
    read = spark.readStream.schema(FEED) if stream else spark.read.schema(FEED)
    if stream and files:
        read = read.option("maxFilesPerTrigger", files)
    if stream and path.endswith(".parquet"):
        folder, _, name = path.rpartition("/")
        rows = read.option("pathGlobFilter", name).parquet(folder)
    else:
        rows = read.parquet(path)
    return rows.select("event_id", "ts", F.col("user_id").alias("object_id"), F.col("event_type").alias("supplier_id"), F.floor(F.col("value") * 100 + 0.5).cast("long").alias("cost"))


def tumbling(rows: DataFrame, size: str = "7 days") -> DataFrame:
    return rows.withWatermark("ts", LATE).groupBy(F.window("ts", size), "object_id", "supplier_id").agg(F.min("cost").alias("cost")).select(F.col("window.start").alias("start"), "object_id", "supplier_id", "cost")


def sliding(rows: DataFrame, size: str = "7 days", slide: str = "1 day") -> DataFrame:
    return rows.withWatermark("ts", LATE).groupBy(F.window("ts", size, slide), "supplier_id").agg(F.min("cost").alias("cost"), F.count("*").alias("n")).select(F.col("window.start").alias("start"), "supplier_id", "cost", "n")


def session(rows: DataFrame, gap: str = "12 hours") -> DataFrame:
    return rows.withWatermark("ts", LATE).groupBy(F.session_window("ts", gap), "object_id").agg(F.count("*").alias("n"), F.min("cost").alias("cost")).select(F.col("session_window.start").alias("start"), "object_id", "n", "cost")


def deduplicated(rows: DataFrame) -> DataFrame:
    return rows.withWatermark("ts", LATE).dropDuplicatesWithinWatermark(["event_id"]).select("event_id", "object_id", "cost")


def weighted(rows: DataFrame, objects: DataFrame) -> DataFrame:
    """Stream rows with the weights of a static table."""
    return rows.join(objects.select("object_id", "weight"), "object_id").select("event_id", "object_id", (F.col("cost") * F.col("weight")).alias("cost"))


def cheapest_offers(rows: DataFrame, k: int = 3) -> DataFrame:
    """Each object's k cheapest pairs so far, kept as state of k entries: object_id, pos, supplier_id, cost; rewritten with each batch that changes them."""

    def update(key: tuple, frames: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        best = dict(zip(*state.get, strict=True)) if state.exists else {}
        for frame in frames:
            for s, c in zip(frame["supplier_id"], frame["cost"], strict=True):
                best[s] = min(best.get(s, c), c)
        kept = sorted(best.items(), key=lambda x: (x[1], x[0]))[:k]
        state.update(([s for s, _ in kept], [int(c) for _, c in kept]))
        yield pd.DataFrame({"object_id": key[0], "pos": range(len(kept)), "supplier_id": [s for s, _ in kept], "cost": [c for _, c in kept]})

    out = "object_id long, pos int, supplier_id string, cost long"
    return rows.select("object_id", "supplier_id", "cost").groupBy("object_id").applyInPandasWithState(update, out, "suppliers array<string>, costs array<long>", "update", GroupStateTimeout.NoTimeout)


def drained(result: DataFrame, mode: str, folder: str, keep: Callable[[DataFrame], DataFrame] | None = None) -> DataFrame:
    """All that the stream gives on what is there, through Parquet files in a folder that all executors see.

    Each batch writes a folder of its own, named by its number, so a batch that is run again writes the same; of a complete result the last
    batch counts, of rewritten rows what `keep` makes of all batches, whose number is the column `batch`.
    """
    spark = result.sparkSession

    def write(batch: DataFrame, number: int) -> None:
        batch.write.mode("overwrite").parquet(f"{folder}/rows/batch={number}")

    query = result.writeStream.foreachBatch(write).option("checkpointLocation", f"{folder}/state").outputMode(mode).trigger(availableNow=True).start()
    query.awaitTermination()
    rows = spark.read.schema(f"{result._jdf.schema().toDDL()}, batch int").parquet(f"{folder}/rows")
    if mode == "complete":
        rows = rows.join(F.broadcast(rows.agg(F.max("batch").alias("batch"))), "batch")
    return (keep(rows) if keep else rows).drop("batch")


def in_halves(rows: DataFrame, folder: str) -> str:
    """Two files of a feed: first the later half of the time, then the earlier one, so that most of what the second has is late. Their folder."""
    ends = rows.agg(F.min("ts").alias("a"), F.max("ts").alias("b"))
    middle = F.broadcast(ends.select(F.timestamp_seconds((F.unix_timestamp("a") + F.unix_timestamp("b")) / 2).alias("middle")))
    both = rows.crossJoin(middle)
    for name, half in (("1", both.where("ts >= middle")), ("2", both.where("ts < middle"))):
        half.drop("middle").coalesce(1).write.mode("overwrite").parquet(f"{folder}/feed/{name}")
    return f"{folder}/feed/*"


def in_time(rows: DataFrame, size: str = "7 days") -> DataFrame:
    """Offers a window and supplier; rows whose window ended LATE before the newest of an earlier batch are dropped."""
    return rows.withWatermark("ts", LATE).groupBy(F.window("ts", size), "supplier_id").agg(F.count("*").alias("n"), F.min("cost").alias("cost")).select(F.col("window.start").alias("start"), "supplier_id", "n", "cost")


def latest_windows(rows: DataFrame) -> DataFrame:
    """Of rewritten windows, what the last batch made of each."""
    return rows.groupBy("start", "supplier_id").agg(F.max(F.struct("batch", "n", "cost")).alias("x")).select("start", "supplier_id", "x.n", "x.cost")


def latest_lists(rows: DataFrame) -> DataFrame:
    """Of rewritten lists, the last: costs only fall, so the least cost at each place is the newest."""
    last = Window.partitionBy("object_id", "pos").orderBy("cost", "supplier_id")
    return rows.withColumn("n", F.row_number().over(last)).where("n = 1").drop("n")


def k_best_of_feed(rows: DataFrame, k: int, folder: str) -> DataFrame:
    """After each batch the least offer of each pair is stored anew in `folder` and the plans are found on what is stored; the last plans are returned.

    Each batch writes a new version beside the old one, named by its number, so a batch that is run again writes the same.
    """
    spark = rows.sparkSession

    def merge(batch: DataFrame, number: int) -> None:
        new = batch.select("object_id", "supplier_id", "cost")
        if number:
            new = new.unionByName(batch.sparkSession.read.parquet(f"{folder}/lists-{number - 1}"))
        new.groupBy("object_id", "supplier_id").agg(F.min("cost").alias("cost")).write.mode("overwrite").parquet(f"{folder}/lists-{number}")
        native.k_best(batch.sparkSession.read.parquet(f"{folder}/lists-{number}"), k).write.mode("overwrite").parquet(f"{folder}/plans")

    query = rows.writeStream.foreachBatch(merge).option("checkpointLocation", f"{folder}/state").trigger(availableNow=True).start()
    query.awaitTermination()
    return spark.read.parquet(f"{folder}/plans")
