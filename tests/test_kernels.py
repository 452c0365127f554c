"""The searches in memory: the worked example step by step, and all variants against brute force."""

from collections import Counter

import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from planrank.operators import baselines, postprocess, search
from tests.example import COSTS, SUPPLIERS, brute, letters, lists

VARIANTS = [
    ("frontier", {"cap": "none"}),
    ("frontier", {"cap": "k"}),
    ("frontier", {"cap": "remaining"}),
    ("frontier", {"cap": "k", "delta_eval": False}),
    ("split", {"leaf_pick": "heap"}),
    ("split", {"leaf_pick": "scan"}),
    ("chain", {}),
    ("chain", {"sibling_cap": "loose"}),
    ("chain", {"sibling_cap": None}),
    ("chain", {"chunk": 1}),
    ("chain", {"sibling_cap": None, "chunk": 2}),
    ("chain", {"delta_eval": False}),
    ("explicit", {}),
]


@pytest.mark.parametrize(("method", "options"), VARIANTS)
def test_worked_example(method, options):
    found = search.take(lists(), 4, method, **options)
    assert [(letters(m), c) for c, _, m in found] == [("a,d,g,j", 65), ("a,d,g,k", 80), ("b,d,g,j", 85), ("c,d,g,j", 95)]
    more = search.take(lists(), 16, method, **options)
    assert [c for c, _, _ in more] == [65, 80, 85, 95, 100, 100, 105, 110, 115, 120, 120, 125, 130, 135, 135, 140]
    assert [letters(m) for _, _, m in more[4:6]] == ["a,d,h,j", "b,d,g,k"]


def test_frontier_pushes_all_descendants():
    own = lists()
    search.take(own, 4, "frontier", cap="none")
    assert own.counters["pushed"] == 4 + 4 + 3  # those of the third plan without the one met before... and {a,d,g,l}


def test_chain_trace_pushes_two_at_most():
    log = []
    found = list(search.chain(lists(), 4, sibling_cap="loose", log=log))
    assert [(letters(p), letters(s)) for p, s, _ in log][:5] == [
        ("a,d,g,k", "a,d,g,j"),
        ("b,d,g,j", "a,d,g,j"),
        ("b,d,g,k", "a,d,g,k"),
        ("a,d,h,j", "a,d,g,j"),
        ("c,d,g,j", "b,d,g,j"),
    ]
    own = lists()
    assert search.take(own, 4, "chain") == found
    assert own.counters["pushed"] == 5


def test_split_keeps_few_nodes():
    own = lists()
    search.take(own, 4, "split")
    assert own.counters["nodes"] <= 2 * 4


def test_merging_two_lists():
    a = search.take(lists(), 4)
    w = [(c, i, ((-9, i),) if i else ()) for i, c in enumerate([10, 20, 40, 70])]
    assert [c for c, _, _ in search.merge_two(a, w, 4)] == [75, 85, 90, 95]
    assert [c for c, _, _ in search.merge_two(a, w, 8)][4:] == [100, 105, 105, 105]


small = st.lists(st.lists(st.integers(0, 6), min_size=1, max_size=4).map(sorted), min_size=1, max_size=5).map(lambda x: dict(enumerate(x, 1)))


@settings(max_examples=120, deadline=None)
@given(small, st.sampled_from([1, 2, 4, 9, 30]))
def test_all_variants_equal_brute_force_with_ties(costs, k):
    want = brute(costs, k)
    for method, options in VARIANTS:
        own = lists(costs)
        assert search.take(own, k, method, **options) == want, (method, options)
        assert own.counters["depth_excess"] <= 1 or method == "frontier" and options.get("cap") == "none" or method in ("split", "explicit")
        if method == "chain" and not options:
            assert own.counters["pushed"] <= 2 * k
            assert own.counters["heap_peak"] <= max(k, 1)
    assert baselines.ripple(costs, k, Counter()) == want
    assert baselines.partial_best_first(costs, k, Counter()) == want
    names = list(costs)
    for cut in range(1, len(names)):
        parts = [brute({o: costs[o] for o in g}, k) for g in (names[:cut], names[cut:])]
        for method in ("pairs", "chain", "split"):
            assert search.merge_many(parts, k, method) == want


@settings(max_examples=60, deadline=None)
@given(small, st.integers(-50, 50), st.integers(1, 5))
def test_shifts_scales_and_prefixes(costs, shift, weight):
    want = search.take(lists(costs), 12)
    first = next(iter(costs))
    moved = {o: [c + shift for c in x] if o == first else x for o, x in costs.items()}
    assert [(c - shift, d, m) for c, d, m in search.take(lists(moved), 12)] == want
    scaled = {o: [c * weight for c in x] for o, x in costs.items()}
    assert [(c // weight, d, m) for c, d, m in search.take(lists(scaled), 12)] == want
    assert search.take(lists(costs), 5) == want[:5]


def test_capacities():
    free = baselines.capacitated(SUPPLIERS, None, 81, Counter())
    assert free == brute(COSTS, 81)
    tight = baselines.capacitated(SUPPLIERS, {1: 2, 2: 1, 3: 1}, 5, Counter())
    by_place = {o: sorted((c, s) for s, c in x.items()) for o, x in SUPPLIERS.items()}
    for _, _, moves in tight:
        at = {-o: p for o, p in moves}
        used = Counter(by_place[o][at.get(o, 0)][1] for o in SUPPLIERS)
        assert used[1] <= 2 and used[2] <= 1 and used[3] <= 1
    assert tight == sorted(tight)
    assert baselines.capacitated(SUPPLIERS, {1: 1, 2: 1, 3: 1}, 5, Counter()) == []


def test_counters_order_as_reported():
    costs = {o: sorted((o * 37 + s * 91 + o * s * 17) % 211 for s in range(12)) for o in range(1, 40)}
    pushed = {}
    for name, (method, options) in {"all": VARIANTS[0], "k": VARIANTS[1], "chain": VARIANTS[6]}.items():
        own = lists(costs)
        search.take(own, 20, method, **options)
        pushed[name] = own.counters["pushed"]
    assert pushed["chain"] < pushed["k"] < pushed["all"]
    few = {o: costs[o][:6] for o in list(costs)[:7]}
    ripple, chain = Counter(), lists(few)
    baselines.ripple(few, 10, ripple)
    search.take(chain, 10)
    assert ripple["evaluated"] > chain.counters["pushed"]


def test_representatives_differ():
    plans = [frozenset(m) for _, _, m in brute(COSTS, 60)]
    for rule in ("cost", "maxmin"):
        taken = postprocess.pick(plans, 4, 2, rule)
        assert taken[0] == 0
        assert all(len({o for o, _ in plans[a] ^ plans[b]}) >= 2 for a in taken for b in taken if a != b)
    assert postprocess.pick([], 3, 1) == []


def test_empty():
    assert search.take(lists({}), 3) == []
    assert search.take(lists({7: [5]}), 3) == [(5, 0, ())]
