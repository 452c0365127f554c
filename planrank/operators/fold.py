"""Searches in Spark: on one group, on partitions of the objects, and merges of their results.

A search takes one group of rows in one Python worker; what a worker holds is the lists of its partition, k entries an object, so
the number of partitions bounds its memory. Results are k rows a partition.
"""

from __future__ import annotations

import time
from collections.abc import Callable, Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from planrank import store
from planrank.metrics import footprint
from planrank.model import PLANS, from_units, in_units, require_k, total_type
from planrank.operators import search
from planrank.plans import merge

COUNTERS = "method string, counter string, value bigint"


def _frame(plans: list[search.Plan], **more: int) -> pd.DataFrame:
    return pd.DataFrame(
        {
            **{k: np.full(len(plans), v, np.int32) for k, v in more.items()},
            "plan_no": np.arange(1, len(plans) + 1, dtype=np.int64),
            "total_cost": [p[0] for p in plans],
            "depth": [p[1] for p in plans],
            "moves": [[{"neg_object": o, "pos": p} for o, p in plan[2]] for plan in plans],
        }
    )


def _lists(rows: pd.DataFrame) -> search.Lists:
    if len(rows) and not pd.api.types.is_integer_dtype(rows["cost"]):
        raise TypeError("searches take costs in whole units")
    return search.Lists.of(rows["object_id"].to_numpy(np.int64), rows["cost"].to_numpy(np.int64))


def _piece(rows: pd.DataFrame) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Objects, sizes and costs of a batch of whole lists, for Lists.gathered()."""
    sizes, costs = rows["size"].to_numpy(np.int64), np.concatenate([np.zeros(0, np.int64), *rows["costs"]])
    if len(costs) != sizes.sum():
        raise TypeError("searches take costs without nulls")
    return rows["object_id"].to_numpy(np.int64), sizes, costs


def run_search(lists: DataFrame, k: int, method: str = "chain", **options) -> DataFrame:  # noqa: ANN003
    """The literal search over all lists in one task: for relations that a worker can hold, and as a reference for the native search."""
    require_k(k)

    def run(rows: pd.DataFrame) -> pd.DataFrame:
        return _frame(search.take(_lists(rows), k, method, **options))

    units, kind = in_units(lists)
    return from_units(units.where(F.col("pos") < k).select("object_id", "cost").groupBy().applyInPandas(run, PLANS), kind)


def counters(lists: DataFrame, k: int, method: str = "chain", **options) -> DataFrame:  # noqa: ANN003
    """The counters of the same search: reported, pushed, evaluated, heap_peak, sibling_peak, nodes, entries, depth_excess; and its CPU time, cpu_us."""
    return counters_of(lists, k, {method: (method, options)})


def counters_of(lists: DataFrame, k: int, searches: dict[str, tuple[str, dict]]) -> DataFrame:
    """The counters of several named searches, (method, options) each, one after another in one task over lists that are made once.

    The task gets a row an object, with its list in order, a batch at a time, so that it never holds an object's id for each entry.
    """

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        whole, out = search.Lists.gathered(map(_piece, batches)), []
        for name, (method, options) in searches.items():
            own = whole.fresh()
            began = time.process_time_ns()
            search.take(own, k, method, **options)
            own.counters["cpu_us"] = (time.process_time_ns() - began) // 1000
            out += [(name, counter, value) for counter, value in own.counters.items()]
        yield pd.DataFrame(out, columns=["method", "counter", "value"])

    near = in_units(lists)[0].where(F.col("pos") < k)
    whole = near.groupBy("object_id").agg(F.count("*").alias("size"), F.sort_array(F.collect_list(F.col("cost").cast("bigint"))).alias("costs"))
    return whole.groupBy().applyInPandas(run, COUNTERS)


#: Counters of which the largest of all partitions counts; of the others, the sum.
LARGEST = ("depth_excess",)


def sweep(lists: DataFrame, ks: tuple[int, ...], methods: tuple[tuple[str, dict], ...], partitions: int = 1) -> DataFrame:
    """parameter (k), method, counter and value of searches for several k, in one pass over the lists, by partitions of the objects.

    Beside the sums over all partitions: entries_largest and cpu_us_slowest of a partition, and bytes, an estimate of what all searches held.
    """

    def run(rows: pd.DataFrame) -> pd.DataFrame:
        out = []
        for k in ks:
            near = rows[rows["pos"] < k]
            for method, options in methods:
                own = _lists(near)
                began = time.process_time_ns()
                search.take(own, k, method, **options)
                own.counters["cpu_us"] = (time.process_time_ns() - began) // 1000
                out += [(float(k), method, c, v) for c, v in own.counters.items()]
                out.append((float(k), method, "bytes", footprint(own.counters)["bytes"]))
        return pd.DataFrame(out, columns=["parameter", "method", "counter", "value"])

    near = in_units(lists)[0].where(F.col("pos") < max(ks)).select("object_id", "pos", "cost")
    each = assign_parts(near, partitions).groupBy("part_id").applyInPandas(run, f"parameter double, {COUNTERS}")
    most = {"entries": "entries_largest", "cpu_us": "cpu_us_slowest"}
    sums = each.groupBy("parameter", "method", "counter").agg(F.sum("value").alias("sum"), F.max("value").alias("max"))
    named = F.when(F.col("counter").isin(*LARGEST), F.array(F.struct(F.col("counter").alias("c"), F.col("max").alias("v"))))
    for counter, name in most.items():
        named = named.when(F.col("counter") == counter, F.array(F.struct(F.col("counter").alias("c"), F.col("sum").alias("v")), F.struct(F.lit(name).alias("c"), F.col("max").alias("v"))))
    return sums.select("parameter", "method", F.inline(named.otherwise(F.array(F.struct(F.col("counter").alias("c"), F.col("sum").alias("v")))))).toDF("parameter", "method", "counter", "value")


def final_counters(lists: DataFrame, k: int, partitions: int, methods: tuple[str, ...] = ("chain", "split")) -> DataFrame:
    """method, counter and value of the last merge of partition results: plans that came in, and its CPU time, cpu_us_final."""

    def run(rows: pd.DataFrame) -> pd.DataFrame:
        parts, out = _from_rows(rows), []
        for method in methods:
            began = time.process_time_ns()
            search.merge_many(parts, k, method)
            out += [(method, "cpu_us_final", (time.process_time_ns() - began) // 1000), (method, "local_plans", len(rows))]
        return pd.DataFrame(out, columns=["method", "counter", "value"])

    return local_results(lists, k, partitions).groupBy().applyInPandas(run, COUNTERS)


def search_log(lists: DataFrame, k: int) -> DataFrame:
    """plan_no, seed_no and object_id of each plan that the chain search reports, as it pushed them; the first plan has neither seed nor object."""

    def run(rows: pd.DataFrame) -> pd.DataFrame:
        log: list = []
        plans = search.take(_lists(rows), k, "chain", log=log)
        number = {p[2]: n for n, p in enumerate(plans, 1)}
        came = {plan: (number[seed], obj) for plan, seed, obj in log}
        return pd.DataFrame([(n, *came.get(p[2], (None, None))) for n, p in enumerate(plans, 1)], columns=["plan_no", "seed_no", "object_id"], dtype="Int64")

    return in_units(lists)[0].where(F.col("pos") < require_k(k)).select("object_id", "cost").groupBy().applyInPandas(run, "plan_no bigint, seed_no bigint, object_id bigint")


def assign_parts(lists: DataFrame, partitions: int, balance: str = "hash") -> DataFrame:
    """lists and part_id: by a hash of the object, or by equal shares of the objects' range of ids ('range'), which needs their least and greatest."""
    if balance == "hash":
        return lists.withColumn("part_id", F.pmod(F.xxhash64("object_id"), F.lit(partitions)).cast("int"))
    ends = F.broadcast(lists.agg(F.min("object_id").alias("__a"), F.max("object_id").alias("__b")))
    share = F.floor((F.col("object_id") - F.col("__a")) * partitions / (F.col("__b") - F.col("__a") + 1)).cast("int")
    return lists.crossJoin(ends).withColumn("part_id", share).drop("__a", "__b")


def local_results(lists: DataFrame, k: int, partitions: int, method: str = "chain", balance: str = "hash") -> DataFrame:
    """part_id and the k best plans of each partition, all partitions at once; totals are in units of the last decimal place."""

    def run(rows: pd.DataFrame) -> pd.DataFrame:
        return _frame(search.take(_lists(rows), k, method), part_id=int(rows["part_id"].iloc[0]))

    parts = assign_parts(in_units(lists)[0].where(F.col("pos") < require_k(k)).select("object_id", "cost"), partitions, balance)
    return parts.groupBy("part_id").applyInPandas(run, f"part_id int, {PLANS}")


def _plan(total: int, depth: int, moves: list[dict[str, int]]) -> search.Plan:
    return total, depth, tuple((m["neg_object"], m["pos"]) for m in moves)


def _from_rows(rows: pd.DataFrame) -> list[list[search.Plan]]:
    rows = rows.sort_values(["part_id", "plan_no"])
    return [[_plan(int(t), int(d), moves) for t, d, moves in zip(g["total_cost"], g["depth"], g["moves"], strict=True)] for _, g in rows.groupby("part_id")]


def _merge_groups(results: DataFrame, k: int, fan_in: int, merged: Callable[[list[list[search.Plan]]], list[search.Plan]]) -> DataFrame:
    def run(rows: pd.DataFrame) -> pd.DataFrame:
        return _frame(merged(_from_rows(rows)), part_id=int(rows["part_id"].iloc[0]) // fan_in)

    group = F.floor(F.col("part_id") / fan_in).alias("g")
    return results.groupBy(group).applyInPandas(run, f"part_id int, {PLANS}")


def fold(lists: DataFrame, k: int, partitions: int = 10, local: str = "chain", balance: str = "hash") -> DataFrame:
    """Partition results merged one after another, in one task that holds the interim result, one partition's and an Arrow batch."""
    results = local_results(lists, k, partitions, local, balance)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        best: list[search.Plan] = []
        own: list[search.Plan] = []
        part = None
        for batch in batches:
            columns = (batch.column(c).to_pylist() for c in ("part_id", "total_cost", "depth", "moves"))
            for p, *plan in zip(*columns, strict=True):
                if p != part:
                    best, own, part = search.merge_two(best, own, k), [], p
                own.append(_plan(*plan))
        found = _frame(search.merge_two(best, own, k))
        if len(found):
            yield pa.RecordBatch.from_pandas(found, schema=pa.schema([("plan_no", pa.int64()), ("total_cost", pa.int64()), ("depth", pa.int64()), ("moves", pa.list_(pa.struct([("neg_object", pa.int64()), ("pos", pa.int32())])))]), preserve_index=False)

    return from_units(results.repartition(1).sortWithinPartitions("part_id", "plan_no").mapInArrow(run, PLANS), total_type(lists))


def parallel(lists: DataFrame, k: int, partitions: int = 10, local: str = "chain", final: str = "chain", fan_in: int | None = None, balance: str = "hash") -> DataFrame:
    """Partition results merged by one search over all of them, or by rounds of searches over fan_in."""
    results, left = local_results(lists, k, partitions, local, balance), partitions
    step = fan_in or partitions
    while True:
        results = _merge_groups(results, k, step, lambda parts: search.merge_many(parts, k, final))
        left = -(-left // step)
        if left <= 1:
            return from_units(results.drop("part_id"), total_type(lists))


def native_fold(lists: DataFrame, k: int, partitions: int = 10, local: str = "chain") -> DataFrame:
    """Partition results merged by joins, in log2(partitions) rounds."""
    results = local_results(lists, k, partitions, local).withColumnRenamed("part_id", "slot")
    # a partition without objects has no list; slots are numbered anew so that none is missing on the left
    slots = results.select("slot").distinct().withColumn("n", F.expr("dense_rank() OVER (ORDER BY slot) - 1"))  # `partitions` rows
    dense = results.join(F.broadcast(slots), "slot").drop("slot").withColumnRenamed("n", "slot")
    return from_units(merge.tree(dense.select(F.col("slot").cast("int").alias("slot"), *merge.COLUMNS), k, partitions), total_type(lists))


def _numbered(objects: DataFrame) -> DataFrame:
    """object_id and slot, its place among all objects from 0. Partitions of ranges count for themselves, and only their counts meet in a task."""
    own = store.kept(objects.repartitionByRange("object_id").sortWithinPartitions("object_id").select("object_id", F.spark_partition_id().alias("part"), F.monotonically_increasing_id().bitwiseAND(F.lit((1 << 33) - 1)).alias("at")))
    before = own.groupBy("part").agg(F.count("*").alias("n")).select("part", F.expr("coalesce(sum(n) OVER (ORDER BY part ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0)").alias("before"))  # one row a partition
    return own.join(F.broadcast(before), "part").select("object_id", (F.col("before") + F.col("at")).cast("int").alias("slot"))


def relay(lists: DataFrame, k: int, mode: str = "tree", objects: int | None = None, kept: Callable[[DataFrame], DataFrame] | None = None) -> DataFrame:
    """Every object is a partition of its own. 'chain': results go from object to object; 'tree': they are merged two by two.

    `objects` bounds the number of rounds of the tree; by default it is counted. With many objects, `kept` cuts the lineage of each round.
    """
    units, kind = in_units(lists)
    own = units.where(F.col("pos") < require_k(k))
    if mode == "chain":

        def run(rows: pd.DataFrame) -> pd.DataFrame:
            best: list[search.Plan] = []
            for o, g in rows.sort_values(["object_id", "pos"]).groupby("object_id"):
                costs = g["cost"].tolist()
                best = search.merge_two(best, [(c, i, ((-int(o), i),) if i else ()) for i, c in enumerate(costs)], k) if best else [(c, i, ((-int(o), i),) if i else ()) for i, c in enumerate(costs)][:k]
            return _frame(best)

        return from_units(own.select("object_id", "pos", "cost").groupBy().applyInPandas(run, PLANS), kind)
    n = objects or own.select("object_id").distinct().count()
    slot = _numbered(own.select("object_id").distinct())
    move = F.when(F.col("pos") > 0, F.array(F.struct((-F.col("object_id")).alias("neg_object"), F.col("pos")))).otherwise(F.array())
    moves = PLANS.split("moves ")[1]
    rows = own.join(slot, "object_id").select("slot", (F.col("pos") + 1).cast("long").alias("plan_no"), F.col("cost").cast("long").alias("total_cost"), F.col("pos").cast("long").alias("depth"), move.cast(moves).alias("moves"))
    return from_units(merge.tree(kept(rows) if kept else rows, k, n, kept=kept), kind)


def wasted(lists: DataFrame, k: int, partitions: int) -> DataFrame:
    """One row: local plans in all, and those that are no part of a final plan."""
    results = local_results(lists, k, partitions)
    final = fold(lists, k, partitions)
    parts = assign_parts(lists.select("object_id").distinct(), partitions)
    moves = final.select("plan_no", F.explode("moves").alias("m")).select("plan_no", (-F.col("m.neg_object")).alias("object_id"), F.col("m.pos").alias("pos"))
    used = moves.join(parts, "object_id").groupBy("plan_no", "part_id").agg(F.array_sort(F.collect_list(F.struct("object_id", "pos"))).alias("own"))
    every = final.select("plan_no").crossJoin(F.broadcast(results.select("part_id").distinct())).join(used, ["plan_no", "part_id"], "left")
    used = every.select("part_id", F.coalesce(F.to_json("own"), F.lit("[]")).alias("own")).distinct().agg(F.count("*").alias("used"))
    total = results.agg(F.count("*").alias("local"))
    return total.crossJoin(used).select(F.lit("fold").alias("method"), F.lit("wasted_local").alias("counter"), (F.col("local") - F.col("used")).alias("value"))
