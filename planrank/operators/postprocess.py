"""A few plans that differ from one another, out of many."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame

from planrank.model import PLANS


def pick(plans: list[frozenset], m: int, min_distance: int, rule: str = "cost") -> list[int]:
    """Numbers of at most m plans, given as sets of (object, position), in order of cost.

    'cost' takes the cheapest plan that differs in min_distance objects from all taken; 'maxmin' the one whose least difference is
    largest, the cheapest of equals. The first plan is always taken.
    """
    if not plans:
        return []
    far = lambda a, b: len({o for o, _ in a ^ b})
    taken, least = [0], np.array([far(plans[0], p) for p in plans])
    while len(taken) < m:
        free = np.setdiff1d(np.flatnonzero(least >= min_distance), taken)
        if not len(free):
            break
        new = int(free[0] if rule == "cost" else free[np.argmax(least[free])])
        taken.append(new)
        least = np.minimum(least, [far(plans[new], p) for p in plans])
    return taken


def representatives(plans: DataFrame, m: int, min_distance: int = 1, rule: str = "cost") -> DataFrame:
    """At most m of the plans (k rows, one task), with their own numbers."""

    def run(rows: pd.DataFrame) -> pd.DataFrame:
        rows = rows.sort_values("plan_no").reset_index(drop=True)
        return rows.iloc[pick([frozenset((x["neg_object"], x["pos"]) for x in moves) for moves in rows["moves"]], m, min_distance, rule)]

    return plans.groupBy().applyInPandas(run, PLANS)
