"""Measures: time, counters, footprint, and what Spark did."""

from __future__ import annotations

import re
import time
from collections import Counter
from collections.abc import Callable

from pyspark.sql import DataFrame


def timed(f: Callable[[], object]) -> tuple[object, float, float]:
    """Result, seconds by the clock, and CPU seconds of this process."""
    wall, cpu = time.perf_counter(), time.process_time()
    out = f()
    return out, time.perf_counter() - wall, time.process_time() - cpu


def footprint(counters: Counter | dict[str, int], entry_bytes: int = 16, plan_bytes: int = 64) -> dict[str, int]:
    """Entries of cut lists, plans in the heap and in the sibling table, and an estimate of their bytes."""
    entries, heap, siblings = (counters.get(x, 0) for x in ("entries", "heap_peak", "sibling_peak"))
    return {"entries": entries, "plans": heap + siblings, "bytes": entries * entry_bytes + (heap + siblings) * plan_bytes}


def plan_shape(df: DataFrame) -> dict[str, int]:
    """How often each physical operator is in the plan."""
    names = ("Exchange", "BroadcastExchange", "Sort", "Window", "WindowGroupLimit", "TakeOrderedAndProject", "HashAggregate", "SortMergeJoin", "BroadcastHashJoin", "FlatMapGroupsInPandas", "ArrowEvalPython", "MapInArrow")
    text = df._jdf.queryExecution().executedPlan().toString()
    words = Counter(re.findall(r"(?m)^[ :+-]*(?:\*\(\d+\) )?(\w+)", text))
    return {n: words[n] for n in names if words[n]}


def spark_costs(df: DataFrame) -> dict[str, int]:
    """Runs df, and what its last plan's operators counted: rows read, shuffle bytes and records, spill, rows out of joins."""
    execution = df._jdf.queryExecution()
    rows = len(execution.executedPlan().executeCollect())
    out = Counter({"rows to driver": rows})
    wanted = {"shuffleBytesWritten": "shuffle bytes written", "shuffleRecordsWritten": "shuffle records written", "spillSize": "spill bytes", "filesSize": "bytes of files read"}

    def walk(node) -> None:  # noqa: ANN001
        name = node.nodeName()
        if name.startswith(("AdaptiveSparkPlan", "ShuffleQueryStage", "BroadcastQueryStage", "ResultQueryStage", "TableCacheQueryStage")):
            return walk(node.executedPlan() if name.startswith("AdaptiveSparkPlan") else node.plan())
        if name.startswith("ReusedExchange"):
            return None
        for each in _seq(node.metrics().toSeq()):
            key = each._1()
            if key in wanted:
                out[wanted[key]] += max(0, each._2().value())
            elif key == "numOutputRows" and name.startswith("Scan"):
                out["rows read"] += each._2().value()
        for child in _seq(node.children()):
            walk(child)
        return None

    walk(execution.executedPlan())
    return dict(out)


def _seq(x) -> list:  # noqa: ANN001
    return [x.apply(i) for i in range(x.size())]


def read_schema(df: DataFrame) -> list[str]:
    """The ReadSchema and PushedFilters of each scan."""
    text = df._jdf.queryExecution().executedPlan().toString()
    return [x.split(", ReadSchema: ")[-1].split("\n")[0] for x in text.splitlines() if "ReadSchema" in x]


def speed_ratio(seconds: dict[str, float], a: str, b: str) -> float:
    """How many times b's time a takes."""
    return seconds[a] / max(seconds[b], 1e-9)
