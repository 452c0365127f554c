"""Plans on demand, a page at a time, with k not known beforehand."""

from __future__ import annotations

from collections.abc import Callable, Iterable
from itertools import islice

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from planrank.model import MOVES, from_units, in_units
from planrank.operators import fold, search
from planrank.plans import native
from planrank.store import kept

#: A cursor's state: a row of the kind 'cursor', and what its searches stand at; see search.State. 'local' are plans of a partition found so far.
STATE = f"kind string, part_id int, n bigint, total_cost bigint, depth bigint, moves {MOVES}, other {MOVES}, ids array<bigint>, at bigint, method string, partitions int, chunk int"
_COLUMNS = [c.split(" ")[0] for c in STATE.replace(MOVES, "m").split(", ")]
_LITERAL = {"frontier": {"cap": "none"}, "split": {}, "chain": {"sibling_cap": None}}
ALL, MERGE = 0, -1


def _table(rows: Iterable[dict], part: int) -> pd.DataFrame:
    return pd.DataFrame([[part if c == "part_id" else r.get(c) for c in _COLUMNS] for r in rows], columns=_COLUMNS, dtype=object)


def _plans(rows: pd.DataFrame) -> list[search.Plan]:
    rows = rows.sort_values("n")
    return [fold._plan(int(t), int(d), moves) for t, d, moves in zip(rows["total_cost"], rows["depth"], rows["moves"], strict=True)]


def _advance(method: str, chunk: int, n: int, kind: str) -> Callable[[pd.DataFrame, pd.DataFrame], pd.DataFrame]:
    """For cogroup(): n plans more of one search over the left rows, whose state the right rows are; plans get the kind."""

    def run(rows: pd.DataFrame, state: pd.DataFrame) -> pd.DataFrame:
        part = int((rows if len(rows) else state)["part_id"].iloc[0])
        now = search.State.of(state.to_dict("records"), method)
        done, lists = now.done, fold._lists(rows)
        options = {**_LITERAL[method], **({"chunk": chunk} if method == "chain" else {})}
        plans = list(islice(search.METHODS[method](lists, None, state=now, **options), n)) if len(rows) else []
        out = [{"kind": kind, "n": done + i, **search._as_row(p)} for i, p in enumerate(plans, 1)]
        return _table([*out, *([{"kind": "end"}] if len(plans) < n else []), *now.rows()], part)

    return run


class PlanCursor:
    """next(n) gives the next n plans as a DataFrame.

    'frontier', 'split' and 'chain' run their search without k in one task, from where it stood to n plans further; 'chain' keeps `chunk` siblings of
    a seed at a time. 'fold' has a local cursor (chain search) for each partition and a global one over their results, which asks a local cursor for
    `chunk` plans more only when it has to look past those that are known. Their heaps, leaves, siblings and local plans are rows, which to_df()
    gives and resume() takes, so nothing is searched twice, and a cursor can be stored and gone on with in another session.

    'native' asks for twice as many plans as before when it runs out: the first k of more are the k best, so nothing changes that was given.
    """

    def __init__(self, lists: DataFrame, method: str = "native", partitions: int = 10, chunk: int = 16, reported: int = 0) -> None:
        if method not in ("native", "fold", *_LITERAL):
            raise ValueError(f"unknown method {method}")
        self.lists, self.method, self.partitions, self.chunk, self.reported = lists, method, partitions, chunk, reported
        self._have: DataFrame | None = None
        self._k = 0
        spark = lists.sparkSession
        self._state = spark.createDataFrame([], STATE)
        if method != "native":
            units, self._kind = in_units(lists)
            self._units = fold.assign_parts(units, partitions) if method == "fold" else units.withColumn("part_id", F.lit(ALL))
            self._units = self._units.select("part_id", "object_id", "cost")

    def next(self, n: int) -> DataFrame:
        if n < 1:
            raise ValueError("n must be 1 at least")
        done, self.reported = self.reported, self.reported + n
        if self.method == "native":
            if self._have is None or self.reported > self._k:
                self._k = max(self.reported, 2 * self._k)
                self._have = native.k_best_of_lists(self.lists, self._k)
            return self._have.where(F.col("plan_no").between(done + 1, done + n))
        found = self._merged(n) if self.method == "fold" else self._advanced(self._units, self._state, self.method, n, "out")
        self._state = found.where("kind != 'out'")
        return from_units(found.where("kind = 'out'").select(F.col("n").alias("plan_no"), "total_cost", "depth", "moves"), self._kind)

    def _advanced(self, rows: DataFrame, state: DataFrame, method: str, n: int, kind: str) -> DataFrame:
        state = state.where("kind NOT IN ('local', 'end')")
        return kept(rows.groupBy("part_id").cogroup(state.groupBy("part_id")).applyInPandas(_advance(method, self.chunk, n, kind), STATE))

    def _merged(self, n: int) -> DataFrame:
        """Rounds of a global step over what is known, and of local steps where it isn't enough."""
        state, out, part = self._state, self._state.limit(0), None
        if self.reported == n:  # the first page
            state = self._advanced(self._units, state, "chain", self.chunk, "local")
        while n:
            stepped = kept(state.where(F.col("part_id") == MERGE).unionByName(state.where("kind IN ('local', 'end')")).groupBy().applyInPandas(_global_step(n), STATE))
            found, wanted = stepped.where("kind = 'out'"), [r["n"] for r in stepped.where("kind = 'wanted'").collect()]  # one row at most
            out, n = out.unionByName(found), n - found.count()
            state = state.where(F.col("part_id") != MERGE).unionByName(stepped.where("kind NOT IN ('out', 'wanted')"))
            if not wanted:
                break
            part = wanted[0]
            own, mine = state.where(F.col("part_id") == part), self._units.where(F.col("part_id") == part)
            state = state.where((F.col("part_id") != part) | (F.col("kind") == "local")).unionByName(self._advanced(mine, own, "chain", self.chunk, "local"))
        return kept(out.unionByName(state))

    def first_where(self, holds: Callable[[DataFrame], DataFrame], limit: int = 1_000, page: int = 16) -> DataFrame:
        """The first further plan for which holds(plans) keeps a row, looking at pages that double up to `limit` plans; no row if there is none."""
        seen = 0
        while seen < limit:
            n = min(page, limit - seen)
            plans = self.next(n)
            found = holds(plans).select("plan_no").distinct().join(plans, "plan_no").orderBy("plan_no").limit(1)
            seen, page = seen + n, 2 * page
            if not found.isEmpty() or seen >= limit or plans.count() < n:
                return found
        return self.next(1).limit(0)

    def to_df(self) -> DataFrame:
        """The state as rows, to be stored."""
        own = [("cursor", None, self.reported, None, None, None, None, None, None, self.method, self.partitions, self.chunk)]
        return self.lists.sparkSession.createDataFrame(own, STATE).unionByName(self._state)

    @classmethod
    def resume(cls, lists: DataFrame, state: DataFrame) -> PlanCursor:
        row = state.where("kind = 'cursor'").first()
        out = cls(lists, row["method"], row["partitions"], row["chunk"], row["n"])
        out._state = state.where("kind != 'cursor'")
        return out


def _global_step(n: int) -> Callable[[pd.DataFrame], pd.DataFrame]:
    """n plans more of the merge of local plans, if these are enough, and the number of the partition that has to be asked otherwise."""

    def run(rows: pd.DataFrame) -> pd.DataFrame:
        local = rows[rows["kind"] == "local"]
        parts = sorted(local["part_id"].unique().tolist())
        known = [_plans(local[local["part_id"] == p]) for p in parts]
        ended = {parts.index(p) for p in rows[rows["kind"] == "end"]["part_id"].unique().tolist() if p in parts}
        mine = rows[rows["part_id"] == MERGE]
        done = int(mine[mine["kind"] == "last"]["n"].max()) if (mine["kind"] == "last").any() else 0
        met = {tuple(int(i) for i in x) for x in mine[mine["kind"].isin(["met", "heap"])]["ids"]}
        heap = [(fold._plan(int(r["total_cost"]), int(r["depth"]), r["moves"]), tuple(int(i) for i in r["ids"])) for r in mine[mine["kind"] == "heap"].to_dict("records")]
        heap.sort()
        found, lacks = search.merge_known(known, ended, n, heap, met)
        out = [{"kind": "out", "n": done + i, **search._as_row(p)} for i, p in enumerate(found, 1)]
        queued = {places for _, places in heap}
        out += [{"kind": "heap", **search._as_row(p), "ids": list(places)} for p, places in heap]
        out += [{"kind": "met", "ids": list(places)} for places in sorted(met - queued)]
        out += [{"kind": "last", "n": done + len(found)}] + ([] if lacks is None else [{"kind": "wanted", "n": parts[lacks]}])
        return _table(out, MERGE)

    return run
