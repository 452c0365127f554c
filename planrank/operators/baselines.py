"""What the searches are compared with.

The pull order and threshold of the ripple join, the bound of the best-first search over partial plans, and the augmenting step of
the capacitated ranking follow the published literature on rank joins and on the ranking of assignments.
"""

from __future__ import annotations

import heapq
import itertools
from collections import Counter
from collections.abc import Callable

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from planrank.model import MOVES, PLANS, from_units, in_units, total_type
from planrank.operators.fold import COUNTERS, _frame
from planrank.operators.search import Plan
from planrank.plans import merge

Costs = dict[int, list[int]]


def enumerate_plans(lists: DataFrame, k: int, max_plans: int = 1_000_000) -> DataFrame:
    """All plans, sorted. A product of the lists of very few objects, refused if it has more than max_plans rows."""
    sizes = lists.groupBy("object_id").count().orderBy("object_id").limit(40).collect()  # more objects are refused anyway
    if len(sizes) > 39 or np.prod([float(r["count"]) for r in sizes]) > max_plans:
        raise ValueError("too many plans to enumerate")
    out, kind = None, total_type(lists)
    for r in sizes:
        o = r["object_id"]
        move = F.when(F.col("pos") > 0, F.array(F.struct(F.lit(-o).cast("long").alias("neg_object"), F.col("pos")))).otherwise(F.array()).cast(MOVES)
        one = lists.where(F.col("object_id") == o).select(F.col("cost").cast(kind).alias("c"), F.col("pos").cast("long").alias("p"), move.alias("m"))
        if out is None:
            out = one.select(F.col("c").alias("total_cost"), F.col("p").alias("depth"), F.col("m").alias("moves"))
        else:
            out = out.crossJoin(F.broadcast(one)).select((F.col("total_cost") + F.col("c")).cast(kind).alias("total_cost"), (F.col("depth") + F.col("p")).alias("depth"), F.concat("moves", "m").alias("moves"))
    if out is None:
        return lists.sparkSession.createDataFrame([], PLANS)
    best = out.orderBy("total_cost", "depth", "moves").limit(k)
    return merge.ranked(best.withColumn("one", F.lit(1)), k, ("one",)).select(*merge.COLUMNS)


def _plan(names: list[int], costs: Costs, places: tuple[int, ...]) -> Plan:
    return sum(costs[o][p] for o, p in zip(names, places, strict=True)), sum(places), tuple((-o, p) for o, p in zip(names, places, strict=True) if p)


def ripple(costs: Costs, k: int, counters: Counter) -> list[Plan]:
    """Reads the list whose next entry promises the least, joins the entry with all entries read of the other lists, and stops when k plans are no dearer than anything unread."""
    names = sorted(costs)
    depth = dict.fromkeys(names, 0)
    heads = sum(costs[o][0] for o in names)
    found: list[Plan] = []
    for o in names:
        depth[o] = 1
    found.append(_plan(names, costs, (0,) * len(names)))
    counters["evaluated"] += 1
    while True:
        open_ = [(heads - costs[o][0] + costs[o][depth[o]], o) for o in names if depth[o] < len(costs[o])]
        found = sorted(found)[: k + 1]
        if not open_ or len(found) >= k and found[k - 1][0] < min(open_)[0]:
            return found[:k]
        _, new = min(open_)
        for places in itertools.product(*[[depth[new]] if o == new else range(depth[o]) for o in names]):
            counters["evaluated"] += 1
            found.append(_plan(names, costs, places))
        depth[new] += 1


def partial_best_first(costs: Costs, k: int, counters: Counter) -> list[Plan]:
    """A heap of plans whose last objects aren't set yet, by their cost with the heads of those."""
    names = sorted(costs)
    rest = [sum(costs[o][0] for o in names[i:]) for i in range(len(names) + 1)]
    heap: list[tuple] = [(rest[0], 0, (), 0, ())]
    out: list[Plan] = []
    while heap and len(out) < k:
        counters["heap_peak"] = max(counters["heap_peak"], len(heap))
        bound, depth, moves, i, places = heapq.heappop(heap)
        if i == len(names):
            out.append((bound, depth, moves))
            continue
        sofar = bound - rest[i]
        # this object's entry, and its next one as an alternative: each partial plan is made once
        for p in range(len(costs[names[i]])):
            heapq.heappush(heap, (sofar + costs[names[i]][p] + rest[i + 1], depth + p, moves + (((-names[i], p),) if p else ()), i + 1, (*places, p)))
            counters["pushed"] += 1
    return out


def capacitated(offers: dict[int, dict[int, int]], caps: dict[int, int] | None, k: int, counters: Counter) -> list[Plan]:
    """Ranks plans in which a supplier serves no more objects than its capacity.

    Each node of a branch-decision tree fixes some pairs and forbids others, and is solved by successive shortest augmenting paths.
    A reported plan is parted into nodes that each forbid one of its pairs and fix those before it. Costs are made so that equal
    totals are told apart as the order of plans wants it.
    """
    names = sorted(offers)
    lists = {o: sorted((c, s) for s, c in offers[o].items()) for o in names}
    place = {o: {s: p for p, (_, s) in enumerate(lists[o])} for o in names}
    wide = max((len(x) for x in lists.values()), default=1) + 1
    scale = wide ** len(names)
    weight = {o: {s: (c * (wide * len(names) + 1) + place[o][s]) * scale + place[o][s] * wide ** (len(names) - 1 - i) for c, s in lists[o]} for i, o in enumerate(names)}
    room = {s for o in names for s in offers[o]}
    cap = {s: len(names) if caps is None else caps.get(s, len(names)) for s in room}

    def solve(fixed: dict[int, int], banned: frozenset) -> dict[int, int] | None:
        counters["nodes"] += 1
        chosen = dict(fixed)
        for new in (o for o in names if o not in fixed):
            # distances from the new object over suppliers, along exchanges of those that aren't fixed
            best = {s: (w, None) for s, w in weight[new].items() if (new, s) not in banned}
            for _ in range(len(room)):
                changed = False
                for o, s in chosen.items():
                    if o in fixed or s not in best:
                        continue
                    for t, w in weight[o].items():
                        d = best[s][0] + w - weight[o][s]
                        if t != s and (o, t) not in banned and (t not in best or d < best[t][0]):
                            best[t] = (d, o)
                            changed = True
                if not changed:
                    break
            load = Counter(chosen.values())
            ends = [(d, s) for s, (d, _) in best.items() if load[s] < cap[s]]
            if not ends:
                return None
            _, s = min(ends)
            while True:
                o = best[s][1]
                if o is None:
                    chosen[new] = s
                    break
                s, chosen[o] = chosen[o], s
        return chosen

    def value(chosen: dict[int, int]) -> int:
        return sum(weight[o][s] for o, s in chosen.items())

    heap, out, tie = [], [], itertools.count()
    first = solve({}, frozenset()) if names else None
    if first is not None:
        heap = [(value(first), next(tie), first, {}, frozenset())]
    while heap and len(out) < k:
        _, _, chosen, fixed, banned = heapq.heappop(heap)
        out.append((sum(offers[o][s] for o, s in chosen.items()), sum(place[o][s] for o, s in chosen.items()), tuple((-o, place[o][chosen[o]]) for o in names if place[o][chosen[o]])))
        held = dict(fixed)
        for o in names:
            if o in fixed:
                continue
            without = banned | {(o, chosen[o])}
            other = solve(held, without)
            if other is not None:
                heapq.heappush(heap, (value(other), next(tie), other, dict(held), without))
            held[o] = chosen[o]
    return out


def run_baseline(lists: DataFrame, k: int, method: Callable[[Costs, int, Counter], list[Plan]], max_objects: int = 8) -> DataFrame:
    """A baseline over a few objects, in one task."""

    def run(rows: pd.DataFrame) -> pd.DataFrame:
        return _frame(method(_costs(rows, max_objects), k, Counter()))

    units, kind = in_units(lists)
    return from_units(units.select("object_id", "pos", "cost").groupBy().applyInPandas(run, PLANS), kind)


def baseline_counters(lists: DataFrame, k: int, name: str, method: Callable[[Costs, int, Counter], list[Plan]], max_objects: int = 8) -> DataFrame:
    def run(rows: pd.DataFrame) -> pd.DataFrame:
        counters: Counter = Counter()
        method(_costs(rows, max_objects), k, counters)
        return pd.DataFrame({"method": name, "counter": list(counters), "value": list(counters.values())})

    return in_units(lists)[0].select("object_id", "pos", "cost").groupBy().applyInPandas(run, COUNTERS)


def _costs(rows: pd.DataFrame, max_objects: int) -> Costs:
    out = {int(o): g.sort_values("pos")["cost"].astype(int).tolist() for o, g in rows.groupby("object_id")}
    if len(out) > max_objects:
        raise ValueError("too many objects for this baseline")
    return out


def run_capacitated(lists: DataFrame, k: int, caps: dict[int, int] | None = None, max_objects: int = 12) -> DataFrame:
    """Capacitated ranking over a few objects, in one task. Suppliers are whole numbers."""

    def run(rows: pd.DataFrame) -> pd.DataFrame:
        offers = {int(o): dict(zip(g["supplier_id"].astype(int), g["cost"].astype(int), strict=True)) for o, g in rows.groupby("object_id")}
        if len(offers) > max_objects:
            raise ValueError("too many objects for this baseline")
        return _frame(capacitated(offers, caps, k, Counter()))

    units, kind = in_units(lists)
    return from_units(units.select("object_id", "supplier_id", "cost").groupBy().applyInPandas(run, PLANS), kind)


def top_k(df: DataFrame, by: list[str], k: int) -> DataFrame:
    """The generic ranking of single rows."""
    return df.orderBy(*by).limit(k)
