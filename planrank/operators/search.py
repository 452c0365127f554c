"""Searches over the cost lists of one group, held in memory: frontier, split and chain search.

Each is a generator of plans in ascending order, whose whole state stands in a State, so that a cursor can stop, store it as rows and
go on from them; with k known, what can't be reported any more isn't kept. Plans are (total, depth, moves), moves a tuple of (-object, position). A plan that two others lead to is known by its
moves, never by its cost, and counts as met if it was reported too.
"""

from __future__ import annotations

import heapq
from array import array
from bisect import insort
from collections import Counter
from collections.abc import Callable, Iterable, Iterator
from dataclasses import dataclass, field
from itertools import islice

import numpy as np

Moves = tuple[tuple[int, int], ...]
Plan = tuple[int, int, Moves]
NO_STEP = np.iinfo(np.int64).max
NARROW = 1 << 30


class _Numbers:
    """Numbers of objects, which are in ascending order."""

    def __init__(self, objects: np.ndarray) -> None:
        self.objects = objects

    def __getitem__(self, obj: int) -> int:
        return int(np.searchsorted(self.objects, obj))


@dataclass
class Lists:
    """Cost lists of objects in ascending order, one after another."""

    objects: np.ndarray
    start: np.ndarray
    size: np.ndarray
    cost: np.ndarray
    counters: Counter = field(default_factory=Counter)

    def __post_init__(self) -> None:
        self.base = sum(self.cost[self.start].tolist())
        more = self.size > 1
        self.first = np.full(len(self.objects), NO_STEP, np.int64)
        self.first[more] = self.cost[self.start[more] + 1] - self.cost[self.start[more]]
        self.number = _Numbers(self.objects)
        self.counters["entries"] = len(self.cost)
        self.deepest: dict[int, int] = {}
        self.all_deepest: np.ndarray | None = None  # of searches that look at all objects

    @classmethod
    def of(cls, objects: np.ndarray, costs: np.ndarray) -> Lists:
        """From rows of (object, cost) in any order."""
        order = np.lexsort((costs, objects))
        names = objects[order]
        start = np.flatnonzero(np.append(True, names[1:] != names[:-1])) if len(names) else np.zeros(0, np.int64)  # np.unique would sort again
        size = np.diff(np.append(start, len(names)))
        names = names[start]
        return cls(names, start, size, costs[order])

    @classmethod
    def least(cls, objects: np.ndarray, suppliers: np.ndarray, costs: np.ndarray, k: int, shares: int = 16) -> Lists:
        """From offers in any order, in which a pair may repeat: each pair at its least cost, and k entries an object. Sorted by shares of the objects, so that little is held beside them."""
        share = (objects % shares).astype(np.uint8)
        heads, sizes, entries = [], [], []
        for part in range(shares):
            at = np.flatnonzero(share == part)
            if not len(at):
                continue
            o, s, c = objects[at], suppliers[at], costs[at]
            order = np.lexsort((c, s, o))
            o, s, c = o[order], s[order], c[order]
            fresh = np.r_[True, (o[1:] != o[:-1]) | (s[1:] != s[:-1])]
            o, c = o[fresh], c[fresh]
            order = np.lexsort((c, o))
            o, c = o[order], c[order]
            start = np.flatnonzero(np.r_[True, o[1:] != o[:-1]])
            size = np.diff(np.r_[start, len(o)])
            near = np.arange(len(o)) - np.repeat(start, size) < k
            heads.append(o[start].astype(np.int64))
            sizes.append(np.minimum(size, k))
            entries.append(c[near].astype(np.int64))
        names, size, cost = (np.concatenate(x) for x in (heads, sizes, entries))
        start = np.cumsum(size) - size
        order = np.argsort(names)
        return cls(names[order], start[order], size[order], cost)

    @classmethod
    def gathered(cls, pieces: Iterable[tuple[np.ndarray, np.ndarray, np.ndarray]]) -> Lists:
        """From pieces of whole lists, (objects, sizes, costs) each, with each list's costs in ascending order. Costs are held in 4 bytes, if they and their steps fit."""
        names, sizes, costs = [np.zeros(0, np.int64)], [np.zeros(0, np.int64)], [np.zeros(0, np.int32)]
        for o, n, c in pieces:
            names.append(o)
            sizes.append(n)
            costs.append(c.astype(np.int32) if len(c) and -NARROW <= c.min() and c.max() < NARROW else c)
        objects, size, cost = (np.concatenate(x) for x in (names, sizes, costs))
        start = np.cumsum(size) - size
        order = np.argsort(objects)
        return cls(objects[order], start[order], size[order], cost)

    def fresh(self) -> Lists:
        """The same lists, of which no search has counted anything."""
        return Lists(self.objects, self.start, self.size, self.cost)

    def step(self, i: int, pos: int) -> int:
        """What the entry after pos costs more, or NO_STEP."""
        self.deepest[i] = max(self.deepest.get(i, 0), pos + 1)
        at = int(self.start[i]) + pos
        return int(self.cost[at + 1] - self.cost[at]) if pos + 1 < self.size[i] else int(NO_STEP)

    def steps(self, moves: Moves) -> np.ndarray:
        """The step of every object at its position in the plan."""
        if not moves:
            return self.first
        out = self.first.copy()
        for o, pos in moves:
            i = self.number[-o]
            out[i] = self.step(i, pos)
        return out

    def total(self, moves: Moves) -> int:
        """The sum over all objects, from nothing."""
        at = self.start.copy()
        for o, pos in moves:
            at[self.number[-o]] += pos
        return sum(self.cost[at].tolist())


def advanced(moves: Moves, obj: int) -> Moves:
    """The moves with one more step of an object."""
    out = [(o, p + 1) if o == -obj else (o, p) for o, p in moves]
    if len(moves) == len([m for m in moves if m[0] != -obj]):
        insort(out, (-obj, 1), key=lambda m: -m[0])
    return tuple(out)


def cheapest(lists: Lists, steps: np.ndarray, n: int | None, skip: int = 0) -> list[int]:
    """Numbers of the objects with the least steps, without the first `skip`: ascending by step, then by object from the last."""
    return _cheapest(steps, n, skip).tolist()


def _cheapest(steps: np.ndarray, n: int | None, skip: int = 0) -> np.ndarray:
    ok = np.flatnonzero(steps != NO_STEP)
    if n is not None and n + skip < len(ok):
        limit = np.partition(steps[ok], n + skip - 1)[n + skip - 1]
        ok = ok[steps[ok] <= limit]
    order = np.lexsort((-ok, steps[ok]))
    return ok[order][skip : None if n is None else skip + n]


def _numbers(steps: np.ndarray, n: int | None, skip: int = 0) -> array:
    """The same numbers in 4 bytes each: of many objects, they are most of what a search holds."""
    return array("i", _cheapest(steps, n, skip).astype(np.intc).tobytes())


def _children(lists: Lists, plan: Plan, n: int | None, delta: bool, skip: int = 0) -> Iterator[Plan]:
    total, depth, moves = plan
    steps = lists.steps(moves)
    for i in cheapest(lists, steps, n, skip):
        lists.counters["evaluated"] += 1
        more = advanced(moves, int(lists.objects[i]))
        yield (total + int(steps[i]) if delta else lists.total(more), depth + 1, more)


@dataclass
class _Siblings:
    """The descendants of one seed in order, as far as they are kept."""

    seed: Plan
    objects: array
    at: int = 0


@dataclass(order=True)
class Leaf:
    """Plans from `best` on in which the frozen objects stay; other objects start at best's positions."""

    second: Plan
    best: Plan = field(compare=False)
    frozen: frozenset = field(compare=False)
    moved: int = field(compare=False)  # the object in which the second differs from the best


@dataclass
class State:
    """Where a search stands: what it has reported, what it reported last and hasn't gone on from yet, its heap and its siblings.

    heap has plans (frontier), leaves (split) or plans with the number of the seed that they came from (chain). An uncapped frontier search has no heap
    here, but its plans with the number of descendants that have left the heap, from which it is made again.
    """

    done: int = 0
    last: Plan | None = None
    came: int = -1  # chain: the seed that the last plan came from
    leaf: Leaf | None = None  # split: the leaf whose second best was reported last
    heap: list = field(default_factory=list)
    met: set[Moves] = field(default_factory=set)
    table: list[_Siblings] = field(default_factory=list)

    def report(self, lists: Lists, plan: Plan) -> Plan:
        lists.counters["reported"] += 1
        lists.counters["heap_peak"] = max(lists.counters["heap_peak"], len(self.heap))
        self.last, self.done = plan, self.done + 1
        return plan

    def rows(self) -> list[dict]:
        """The state as rows: kind, n, at, a plan, `other` moves and ids. Plans met are those in the heap and those in the kind 'met'."""
        out = [{"kind": "last", "n": self.done, "at": self.came, **_as_row(self.last)}] if self.last else []
        queued: set[Moves] = set()
        for item in [*self.heap, *([self.leaf] if self.leaf else [])]:
            if isinstance(item, Leaf):
                out.append({"kind": "leaf" if item is not self.leaf else "split next", "n": item.moved, "at": item.best[0], **_as_row(item.second), "other": _as_row(item.best)["moves"], "ids": sorted(item.frozen)})
            else:
                plan, seed = item if isinstance(item[0], tuple) else (item, -1)
                queued.add(plan[2])
                out.append({"kind": "heap", "at": seed, **_as_row(plan)})
        out += [{"kind": "met", "moves": [{"neg_object": o, "pos": p} for o, p in m]} for m in sorted(self.met - queued)]
        out += [{"kind": "seed", "n": t, "at": x.at, **_as_row(x.seed), "ids": list(x.objects)} for t, x in enumerate(self.table)]
        return out

    @classmethod
    def of(cls, rows: list[dict], method: str) -> State:
        out, seeds = cls(), []
        for r in rows:
            moves = tuple((int(m["neg_object"]), int(m["pos"])) for m in r["moves"])
            if r["kind"] == "met":
                out.met.add(moves)
                continue
            plan, ids = (int(r["total_cost"]), int(r["depth"]), moves), [int(i) for i in r["ids"]] if r["ids"] is not None else []
            if r["kind"] == "last":
                out.done, out.came, out.last = int(r["n"]), int(r["at"]), plan
            elif r["kind"] == "heap":
                out.met.add(moves)
                out.heap.append((plan, int(r["at"])) if method == "chain" else plan)
            elif r["kind"] == "seed":
                seeds.append((int(r["n"]), _Siblings(plan, array("i", ids), int(r["at"]))))
            else:
                best = (int(r["at"]), plan[1] - 1, tuple((int(m["neg_object"]), int(m["pos"])) for m in r["other"]))
                leaf = Leaf(plan, best, frozenset(ids), int(r["n"]))
                if r["kind"] == "leaf":
                    out.heap.append(leaf)
                else:
                    out.leaf = leaf
        out.table = [x for _, x in sorted(seeds, key=lambda x: x[0])]
        heapq.heapify(out.heap)
        return out


def _as_row(plan: Plan) -> dict:
    return {"total_cost": plan[0], "depth": plan[1], "moves": [{"neg_object": o, "pos": p} for o, p in plan[2]]}


def frontier(lists: Lists, k: int | None = None, cap: str = "k", delta_eval: bool = True, state: State | None = None) -> Iterator[Plan]:
    """Best first over all descendants of what was reported: 'none' pushes all, 'k' the k cheapest, 'remaining' no more than are still wanted."""
    now = State() if state is None else state
    if k is None or cap == "none":
        yield from _uncapped(lists, k, delta_eval, now)
        return
    if now.last is None and len(lists.objects):
        now.met.add(())
        yield now.report(lists, (lists.base, 0, ()))
    while now.last is not None and now.done < k:
        for child in _children(lists, now.last, k if cap == "k" else k - now.done, delta_eval):
            if child[2] not in now.met:
                now.met.add(child[2])
                heapq.heappush(now.heap, child)
                lists.counters["pushed"] += 1
        lists.counters["heap_peak"] = max(lists.counters["heap_peak"], len(now.heap))
        if not now.heap:
            return
        yield now.report(lists, heapq.heappop(now.heap))


def _fewer(moves: Moves) -> Iterator[tuple[int, Moves]]:
    """The plans that the moves are one step of an object away from, and that object."""
    for o, p in moves:
        yield -o, tuple((x, q - (x == o)) for x, q in moves if x != o or q > 1)


def _uncapped(lists: Lists, k: int | None, delta: bool, now: State) -> Iterator[Plan]:
    """Frontier search in which each plan has as many descendants as there are objects. All are pushed and counted, but only the first of each
    plan that is still in the heap is held: the others follow in the order of steps, which all plans have in common but for their own moves.

    now.table has the plans gone on from, with the number of descendants that have left the heap. A descendant was met before if an earlier of
    these plans is one step away from it too.
    """
    ok = np.flatnonzero(lists.first != NO_STEP)
    order = ok[np.lexsort((-ok, lists.first[ok]))]
    number: dict[Moves, int] = {}
    before: dict[Moves, list[Moves]] = {}  # plans by each plan that they are one step away from
    following: list[Iterator[tuple[int, int]]] = []
    heap: list[tuple[Plan, int]] = []
    left = 0  # plans that were pushed and not reported

    def descendants(moves: Moves) -> tuple[int, Iterator[tuple[int, int]]]:
        """Their number; and step and object's number of each in order."""
        own = {lists.number[-o]: lists.step(lists.number[-o], p) for o, p in moves}
        shared = ((int(lists.first[i]), -int(i)) for i in order if int(i) not in own)
        mine = sorted((step, -i) for i, step in own.items() if step != NO_STEP)
        count = len(order) - sum(lists.first[i] != NO_STEP for i in own) + len(mine)
        return count, ((step, -i) for step, i in heapq.merge(shared, mine))

    def push_next(t: int) -> None:
        group = now.table[t]
        total, depth, moves = group.seed
        for step, i in following[t]:
            more = advanced(moves, int(lists.objects[i]))
            if any(number.get(x, t) < t for _, x in _fewer(more)):
                group.at += 1
                continue
            heapq.heappush(heap, ((total + step if delta else lists.total(more), depth + 1, more), t))
            return

    def enter(t: int) -> None:
        """Counts and queues the descendants of the t-th plan from where they stand."""
        nonlocal left
        moves = now.table[t].seed[2]
        count, each = descendants(moves)
        following.append(islice(each, now.table[t].at, None))
        met = set()
        for _, root in _fewer(moves):
            for other in before.get(root, ()):
                met |= {o for o, x in _fewer(other) if x == root}
            before.setdefault(root, []).append(moves)
        number[moves] = t
        left += count - len(met)
        lists.counters["evaluated"] += count
        lists.counters["pushed"] += count - len(met)
        push_next(t)

    for t in range(len(now.table)):
        enter(t)
    left -= max(0, now.done - 1)
    if now.last is None and len(lists.objects):
        yield now.report(lists, (lists.base, 0, ()))
    while now.last is not None and (k is None or now.done < k):
        if len(now.table) < now.done:  # a search that ended has gone on from its last plan already
            now.table.append(_Siblings(now.last, array("i")))
            enter(len(now.table) - 1)
        lists.counters["heap_peak"] = max(lists.counters["heap_peak"], left)
        if not heap:
            return
        plan, t = heapq.heappop(heap)
        left -= 1
        now.table[t].at += 1
        push_next(t)
        yield now.report(lists, plan)


def _leaf(lists: Lists, best: Plan, frozen: frozenset) -> Leaf | None:
    lists.counters["nodes"] += 1
    steps = lists.steps(best[2])
    if frozen:
        steps = steps.copy()
        steps[[lists.number[o] for o in frozen]] = NO_STEP
    found = cheapest(lists, steps, 1)
    if not found:
        return None
    lists.counters["evaluated"] += 1
    obj = int(lists.objects[found[0]])
    return Leaf((best[0] + int(steps[found[0]]), best[1] + 1, advanced(best[2], obj)), best, frozen, obj)


def split(lists: Lists, k: int | None = None, leaf_pick: str = "heap", state: State | None = None) -> Iterator[Plan]:
    """Splits the space of plans: where a leaf's second best is reported, one child keeps the entry in which it differs from the best, and the other goes on from the second best."""
    now = State() if state is None else state
    if now.last is None and len(lists.objects):
        yield now.report(lists, (lists.base, 0, ()))
    while now.last is not None and (k is None or now.done < k):  # so the last split isn't made, which isn't needed
        leaf = now.leaf
        grown = (_leaf(lists, leaf.best, leaf.frozen | {leaf.moved}), _leaf(lists, leaf.second, leaf.frozen)) if leaf else (_leaf(lists, now.last, frozenset()),) if now.done == 1 else ()
        now.leaf = None
        for child in grown:
            if child is not None:
                lists.counters["pushed"] += leaf is not None
                heapq.heappush(now.heap, child) if leaf_pick == "heap" else now.heap.append(child)
        if not now.heap:
            return
        lists.counters["heap_peak"] = max(lists.counters["heap_peak"], len(now.heap))
        if leaf_pick == "heap":
            now.leaf = heapq.heappop(now.heap)
        else:
            now.leaf = min(now.heap)
            now.heap.remove(now.leaf)
        yield now.report(lists, now.leaf.second)


def chain(lists: Lists, k: int | None = None, sibling_cap: str | None = "remaining", chunk: int | None = None, delta_eval: bool = True, log: list | None = None, state: State | None = None) -> Iterator[Plan]:
    """For each plan reported, pushes its next sibling and its own first descendant, each the first that wasn't met.

    sibling_cap 'remaining' keeps as many descendants of a seed as plans are wanted, 'loose' one more, None all. chunk: keep that
    many at a time and look for the next ones when they are used up; for k unknown. log gets (moves, seed's moves, object).
    """
    now = State() if state is None else state
    kept = sum(len(x.objects) - x.at for x in now.table)

    def push_next(t: int) -> None:
        nonlocal kept
        group = now.table[t]
        while True:
            if group.at >= len(group.objects):
                if chunk is None or not (more := _numbers(lists.steps(group.seed[2]), chunk, group.at)):
                    return
                group.objects += more
                kept += len(more)
            i = group.objects[group.at]
            group.at += 1
            kept -= 1
            total, depth, moves = group.seed
            obj = int(lists.objects[i])
            plan = advanced(moves, obj)
            if plan in now.met:
                continue
            pos = next((p for o, p in moves if o == -obj), 0)
            cost = total + lists.step(i, pos) if delta_eval else lists.total(plan)
            now.met.add(plan)
            heapq.heappush(now.heap, ((cost, depth + 1, plan), t))
            lists.counters["pushed"] += 1
            if log is not None:
                log.append((plan, moves, obj))
            return

    def open_seed(plan: Plan) -> None:
        nonlocal kept
        if k is None or sibling_cap is None:
            n = None
        else:
            n = max(k - now.done, 1) if sibling_cap == "remaining" else k - now.done + 1
        if chunk is not None:
            n = chunk if n is None else min(n, chunk)
        steps = lists.steps(plan[2])
        lists.counters["evaluated"] += int((steps != NO_STEP).sum())
        now.table.append(_Siblings(plan, _numbers(steps, n)))
        kept += len(now.table[-1].objects)
        lists.counters["sibling_peak"] = max(lists.counters["sibling_peak"], kept)
        push_next(len(now.table) - 1)

    if now.last is None and len(lists.objects):
        now.met.add(())
        yield now.report(lists, (lists.base, 0, ()))
    while now.last is not None and (k is None or now.done < k):
        if len(now.table) < now.done:  # a search that ended has gone on from its last plan already
            if now.came >= 0:
                push_next(now.came)
            open_seed(now.last)
        lists.counters["heap_peak"] = max(lists.counters["heap_peak"], len(now.heap))
        if not now.heap:
            return
        plan, now.came = heapq.heappop(now.heap)
        yield now.report(lists, plan)


def explicit(lists: Lists, k: int | None = None) -> Iterator[Plan]:
    """Frontier search that holds every plan as all its positions, to show what keeping differences only saves: counter pairs_held.

    A position is a whole number of 1, 2 or 4 bytes, the highest first, so that positions compare as their bytes do.
    """
    n = len(lists.objects)
    if not n:
        return
    longest = int(lists.size.max())
    kind = np.dtype(">u1" if longest <= 1 << 8 else ">u2" if longest <= 1 << 16 else ">u4")
    plan = (lists.base, 0, bytes(n * kind.itemsize))
    heap, met, done = [], {plan[2]}, 0
    while True:
        total, depth, held = plan
        places = np.frombuffer(held, kind)
        lists.counters["reported"] += 1
        yield total, depth, tuple((-int(lists.objects[i]), int(places[i])) for i in np.flatnonzero(places))
        done += 1
        if k is not None and done >= k:
            return
        at = places.astype(np.int64)
        lists.all_deepest = at + 1 if lists.all_deepest is None else np.maximum(lists.all_deepest, at + 1)
        more = np.flatnonzero(at + 1 < lists.size)
        at += lists.start
        steps = np.full(n, NO_STEP, np.int64)
        steps[more] = lists.cost[at[more] + 1] - lists.cost[at[more]]
        for i in cheapest(lists, steps, None if k is None else k - done):
            lists.counters["evaluated"] += 1
            child = places.copy()
            child[i] += 1
            packed = child.tobytes()
            if packed not in met:
                met.add(packed)
                heapq.heappush(heap, (total + int(steps[i]), depth + 1, packed))
                lists.counters["pushed"] += 1
        lists.counters["pairs_held"] = max(lists.counters["pairs_held"], n * len(heap))
        if not heap:
            return
        plan = heapq.heappop(heap)


METHODS: dict[str, Callable[..., Iterator[Plan]]] = {"frontier": frontier, "split": split, "chain": chain, "explicit": explicit}


def take(lists: Lists, k: int, method: str = "chain", **options) -> list[Plan]:  # noqa: ANN003
    plans = list(METHODS[method](lists, k, **options))
    used: Counter = Counter()
    for _, _, moves in plans:
        for o, p in moves:
            used[lists.number[-o]] = max(used[lists.number[-o]], p)
    lists.counters["depth_excess"] = max((d - used[i] for i, d in lists.deepest.items()), default=0)
    if lists.all_deepest is not None and len(lists.all_deepest):
        excess = lists.all_deepest.copy()
        for i, p in used.items():
            excess[i] -= p
        lists.counters["depth_excess"] = int(excess.max())
    return plans


def merge_two(a: list[Plan], b: list[Plan], k: int) -> list[Plan]:
    """Two ranked lists as two cost lists: frontier search over pairs of places, which pushes about 2k."""
    if not a or not b:
        return (a or b)[:k]

    def at(i: int, j: int) -> tuple[Plan, int, int]:
        moves = tuple(sorted(a[i][2] + b[j][2], key=lambda m: -m[0]))
        return (a[i][0] + b[j][0], a[i][1] + b[j][1], moves), i, j

    heap, met, out = [at(0, 0)], {(0, 0)}, []
    while heap and len(out) < k:
        plan, i, j = heapq.heappop(heap)
        out.append(plan)
        for x, y in ((i + 1, j), (i, j + 1)):
            if x < len(a) and y < len(b) and (x, y) not in met:
                met.add((x, y))
                heapq.heappush(heap, at(x, y))
    return out


def merge_known(parts: list[list[Plan]], ended: set[int], n: int, heap: list, met: set[tuple[int, ...]]) -> tuple[list[Plan], int | None]:
    """Up to n further plans of the merge of ranked lists, of each of which a beginning is known; and the list that is needed further, or None.

    heap and met are the state, both empty at first and changed in place: combinations of places, of which all before are reported.
    """
    out: list[Plan] = []

    def push(places: tuple[int, ...]) -> None:
        chosen = [p[i] for p, i in zip(parts, places, strict=True)]
        plan = sum(c[0] for c in chosen), sum(c[1] for c in chosen), tuple(sorted((m for c in chosen for m in c[2]), key=lambda m: -m[0]))
        met.add(places)
        heapq.heappush(heap, (plan, places))

    if not met and parts:
        push((0,) * len(parts))
    while heap and len(out) < n:
        places = heap[0][1]
        for i, at in enumerate(places):
            if at + 1 >= len(parts[i]) and i not in ended:
                return out, i
        plan, places = heapq.heappop(heap)
        out.append(plan)
        for i, at in enumerate(places):
            further = (*places[:i], at + 1, *places[i + 1 :])
            if at + 1 < len(parts[i]) and further not in met:
                push(further)
    return out, None


def merge_many(parts: list[list[Plan]], k: int, method: str = "chain") -> list[Plan]:
    """Ranked lists of plans as the cost lists of a search, whose objects are the lists."""
    parts = [p for p in parts if p]
    if len(parts) < 2:
        return parts[0][:k] if parts else []
    # places of equal cost are in the plans' order; so the search has to compare whole plans, which it does on the combined moves
    out: list[Plan] = parts[0][:k]
    if method == "pairs":
        for p in parts[1:]:
            out = merge_two(out, p, k)
        return out

    def whole(places: tuple[int, ...]) -> Plan:
        chosen = [p[i] for p, i in zip(parts, places, strict=True)]
        return sum(c[0] for c in chosen), sum(c[1] for c in chosen), tuple(sorted((m for c in chosen for m in c[2]), key=lambda m: -m[0]))

    def step(places: tuple[int, ...], i: int) -> tuple[int, ...] | None:
        return (*places[:i], places[i] + 1, *places[i + 1 :]) if places[i] + 1 < len(parts[i]) else None

    start = (0,) * len(parts)
    if method == "split":
        def leaf(places: tuple[int, ...], frozen: frozenset) -> tuple | None:
            found = [(whole(s), i, s) for i in range(len(parts)) if i not in frozen and (s := step(places, i))]
            return (*min(found), places, frozen) if found else None

        found, heap = [whole(start)], []
        node = leaf(start, frozenset())
        heap = [node] if node else []
        while heap and len(found) < k:
            plan, i, second, best, frozen = heapq.heappop(heap)
            found.append(plan)
            for child in (leaf(best, frozen | {i}), leaf(second, frozen)):
                if child:
                    heapq.heappush(heap, child)
        return found
    found, met = [], {start}
    heap: list[tuple[Plan, tuple[int, ...], int]] = [(whole(start), start, -1)]
    table: list[tuple[list[tuple[Plan, tuple[int, ...]]], list[int]]] = []
    while heap and len(found) < k:
        plan, places, came = heapq.heappop(heap)
        found.append(plan)
        own = heapq.nsmallest(max(1, k - len(found)), [(whole(s), s) for i in range(len(parts)) if (s := step(places, i))])
        table.append((own, [0]))
        for t in (came, len(table) - 1):
            if t < 0:
                continue
            siblings, at = table[t]
            while at[0] < len(siblings):
                child, spot = siblings[at[0]]
                at[0] += 1
                if spot not in met:
                    met.add(spot)
                    heapq.heappush(heap, (child, spot, t))
                    break
    return found
