"""The worked example, in tenths, and brute force over all plans."""

import itertools

import numpy as np

from planrank.operators import search

COSTS = {1: [10, 30, 40], 2: [10, 50, 110], 3: [20, 55, 100], 4: [25, 40, 120]}
SUPPLIERS = {1: {1: 10, 2: 30, 3: 40}, 2: {1: 110, 2: 50, 3: 10}, 3: {1: 20, 2: 55, 3: 100}, 4: {1: 40, 2: 25, 3: 120}}
#: Letters of the entries of each list, in order.
LETTERS = {1: "abc", 2: "def", 3: "ghi", 4: "jkl"}


def lists(costs=None):
    costs = COSTS if costs is None else costs
    return search.Lists.of(np.array([o for o, c in costs.items() for _ in c], np.int64), np.array([x for c in costs.values() for x in c], np.int64))


def letters(moves):
    at = {-o: p for o, p in moves}
    return ",".join(LETTERS[o][at.get(o, 0)] for o in LETTERS)


def brute(costs, k):
    """The k cheapest plans out of all, for objects in ascending order."""
    out = []
    for places in itertools.product(*[range(len(c)) for c in costs.values()]):
        out.append((sum(c[p] for c, p in zip(costs.values(), places)), sum(places), tuple((-o, p) for o, p in zip(costs, places) if p)))
    return sorted(out)[:k]


def offers(spark, suppliers=None):
    rows = [(o, s, c) for o, cs in (SUPPLIERS if suppliers is None else suppliers).items() for s, c in cs.items()]
    return spark.createDataFrame(rows, "object_id long, supplier_id long, cost long")


def plans(df):
    return [(r["total_cost"], r["depth"], tuple((m["neg_object"], m["pos"]) for m in r["moves"])) for r in df.orderBy("plan_no").collect()]
