"""The register: a query for each method, variant, baseline, measure, workload and operator, and SQL for the same rows."""

from __future__ import annotations

import uuid
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from planrank import metrics, oracle, workloads
from planrank.functions import moves as mv
from planrank.model import MOVES, rendered
from planrank.operators import baselines, fold, postprocess, quantities, relational, udfs
from planrank.operators.cursor import PlanCursor
from planrank.plans import base, costlists, merge, native
from planrank.sources import lists as listed
from planrank.sources import offers, readers
from planrank.store import folder, kept
from planrank.streaming import quotes

Query = Callable[[SparkSession, str], DataFrame]
#: All relations of sources.offers have each pair once.
QUERIES: dict[str, Query] = {}
SQL: dict[str, str] = {}
K = 20
#: Of the objects, for table functions: a worker holds one at a time.
PARTS = 96


def add(name: str, query: Query, sql: str | None = None) -> None:
    QUERIES[name] = query
    if sql:
        SQL[name] = sql


def _lists(rel: str, k: int = K) -> Query:
    return lambda s, d: costlists.build(offers.RELATIONS[rel](s, d), k=k, unique=True)


def _few(s: SparkSession, d: str, objects: int = 5, entries: int = 5) -> DataFrame:
    """Cost lists of the first parts, a few entries each."""
    return costlists.build(offers.sampled(offers.part_suppliers(s, d), objects, entries))


PS = oracle.OFFERS["ps"]
SMALL = oracle.product(PS, [0, 1, 2, 3, 4])

# cost lists, best plans, neighbours

_LIST_SQL = "WITH {} SELECT object_id, supplier_id, cost, pos, lift, coalesce(cost - lag(cost) OVER (PARTITION BY object_id ORDER BY pos), 0) AS step FROM cl {}"
for _rel in ("ps", "vl", "db"):
    add(f"lists_{_rel}", lambda s, d, r=_rel: costlists.build(offers.RELATIONS[r](s, d)), _LIST_SQL.format(oracle.lists(oracle.OFFERS[_rel]), ""))
add("lists_ps_truncated", _lists("ps"), _LIST_SQL.format(oracle.lists(PS), f"WHERE pos < {K}"))


def _nested(s: SparkSession, d: str) -> DataFrame:
    n = costlists.nested(costlists.build(offers.part_suppliers(s, d), k=3))
    return n.select("object_id", F.array_join(F.transform("entries", lambda e: e["supplier_id"].cast("string")), ",").alias("suppliers"))


add("lists_ps_nested", _nested, f"WITH {oracle.lists(PS)} SELECT object_id, string_agg(CAST(supplier_id AS VARCHAR), ',' ORDER BY pos) AS suppliers FROM cl WHERE pos < 3 GROUP BY 1")
for _rel in offers.RELATIONS:
    _made = listed.LISTED.get(_rel)
    add(
        f"best_plan_{_rel}",
        (lambda s, d, f=_made: base.base_total(f(s, d, 1))) if _made else lambda s, d, r=_rel: base.base_total(base.base_plan(offers.RELATIONS[r](s, d))),
        f"WITH {oracle.lists(oracle.OFFERS[_rel])} SELECT CAST(sum(cost) AS BIGINT) AS total_cost, count(*) AS objects FROM cl WHERE pos = 0",
    )
    add(f"kbest_{_rel}_native", (lambda s, d, f=_made: rendered(native.k_best_of_lists(f(s, d, K), K))) if _made else lambda s, d, r=_rel: rendered(native.k_best(offers.RELATIONS[r](s, d), K, unique=True)), oracle.fold(oracle.OFFERS[_rel], K))
add("second_best_ps", lambda s, d: rendered(base.second_best(_lists("ps")(s, d))), oracle.fold(PS, K, where="WHERE plan_no = 2"))


def _descendants(delta: bool) -> Query:
    def run(s: SparkSession, d: str) -> DataFrame:
        lists = _lists("ps")(s, d)
        return base.descendants(lists, native.k_best_of_lists(lists, 3), delta)

    return run


_DESC_SQL = f"""WITH {oracle.fold_ctes(PS, 3)},
m AS (SELECT plan_no, total, unnest(moves) AS m FROM best),
places AS (SELECT b.plan_no, b.total, o.object_id, coalesce(m.m.p, 0) AS here FROM best b CROSS JOIN (SELECT DISTINCT object_id FROM cl) o LEFT JOIN m ON m.plan_no = b.plan_no AND -m.m.o = o.object_id)
SELECT CAST(a.plan_no AS BIGINT) AS plan_no, a.object_id, n.pos, CAST(n.cost - c.cost AS BIGINT) AS step, CAST(a.total + n.cost - c.cost AS BIGINT) AS total_cost
FROM places a JOIN cl c ON c.object_id = a.object_id AND c.pos = a.here JOIN cl n ON n.object_id = a.object_id AND n.pos = a.here + 1 WHERE n.pos < {K}"""
add("descendants_ps", _descendants(True), _DESC_SQL)
add("descendants_ps_recomputed", _descendants(False), _DESC_SQL)

# searches and their variants

for _m, _o in (
    ("frontier", {"cap": "remaining"}),
    ("split", {}),
    ("chain", {}),
):
    add(f"kbest_ps_{_m}", lambda s, d, m=_m, o=_o: rendered(fold.run_search(_lists("ps")(s, d), K, m, **o)), oracle.fold(PS, K))
for _name, _m, _o in (
    ("frontier_uncapped", "frontier", {"cap": "none"}),
    ("frontier_kcapped", "frontier", {"cap": "k"}),
    ("frontier_remaining", "frontier", {"cap": "remaining"}),
    ("frontier_recomputed", "frontier", {"cap": "k", "delta_eval": False}),
    ("split_scan", "split", {"leaf_pick": "scan"}),
    ("split_heap", "split", {"leaf_pick": "heap"}),
    ("chain_remaining", "chain", {"sibling_cap": "remaining"}),
    ("chain_loose", "chain", {"sibling_cap": "loose"}),
    ("chain_nocap", "chain", {"sibling_cap": None}),
    ("chain_chunk", "chain", {"sibling_cap": None, "chunk": 2}),
    ("chain_recomputed", "chain", {"delta_eval": False}),
    ("explicit_plans", "explicit", {}),
):
    add(f"kbest_ps_{_name}", lambda s, d, m=_m, o=_o: rendered(fold.run_search(_lists("ps")(s, d), K, m, **o)), oracle.fold(PS, K))
add("kbest_ps_two_pass", lambda s, d: rendered(native.k_best(offers.part_suppliers(s, d), K, two_pass=True, unique=True)), oracle.fold(PS, K))
add("kbest_ps_two_pass_weighted", lambda s, d: rendered(native.k_best(offers.part_suppliers(s, d), K, offers.weights(s, d, "uniform"), "weight", two_pass=True, unique=True)), oracle.fold(PS, K, oracle.WEIGHTS["uniform"]))


def _decimal(s: SparkSession, d: str) -> DataFrame:
    return offers.part_suppliers(s, d).withColumn("cost", (F.col("cost") / 100).cast("decimal(12,2)"))


def _cents(plans: DataFrame) -> DataFrame:
    """Totals in hundredths again, so that both engines' numbers are of one type."""
    return rendered(plans.withColumn("total_cost", (F.col("total_cost") * 100).cast("bigint")))


for _name, _f in {
    "native": lambda rows: native.k_best(rows, K, unique=True),
    "two_pass": lambda rows: native.k_best(rows, K, two_pass=True, unique=True),
    "chain": lambda rows: fold.run_search(costlists.build(rows, k=K, unique=True), K),
    "fold": lambda rows: fold.fold(costlists.build(rows, k=K, unique=True), K),
    "double": lambda rows: native.k_best(rows.withColumn("cost", F.col("cost").cast("double")), K, unique=True, scale=2),
}.items():
    add(f"kbest_ps_decimal_{_name}", lambda s, d, f=_f: _cents(f(_decimal(s, d))), oracle.fold(PS, K))
for _k in (1, 2, 80):
    add(f"kbest_ps_k{_k}", lambda s, d, k=_k: rendered(native.k_best(offers.part_suppliers(s, d), k, unique=True)), oracle.fold(PS, _k))

# small instances against the product of all lists

for _name, _f in {
    "native": lambda lists: native.k_best_of_lists(lists, K),
    "enumerate": lambda lists: baselines.enumerate_plans(lists, K),
    "ripple": lambda lists: baselines.run_baseline(lists, K, baselines.ripple),
    "partial": lambda lists: baselines.run_baseline(lists, K, baselines.partial_best_first),
    "capacitated_inf": lambda lists: baselines.run_capacitated(lists, K),
    "frontier": lambda lists: fold.run_search(lists, K, "frontier"),
    "split": lambda lists: fold.run_search(lists, K, "split"),
    "chain": lambda lists: fold.run_search(lists, K, "chain"),
    "fold": lambda lists: fold.fold(lists, K, 2),
    "relay_chain": lambda lists: fold.relay(lists, K, "chain"),
    "relay_tree": lambda lists: fold.relay(lists, K, "tree"),
}.items():
    add(f"kbest_small_{_name}", lambda s, d, f=_f: rendered(f(_few(s, d))), SMALL)
_CAP_SQL = f"""WITH {oracle.lists(PS)},
a AS (SELECT t0.cost + t1.cost + t2.cost + t3.cost AS total, t0.pos + t1.pos + t2.pos + t3.pos AS depth,
  list_filter([{', '.join(f"{{'o': CAST(-{i} AS BIGINT), 'p': t{i}.pos}}" for i in range(4))}], lambda m: m.p > 0) AS moves
  FROM {', '.join(f'(SELECT * FROM cl WHERE object_id = {i} AND pos < 5) t{i}' for i in range(4))}
  WHERE len(list_distinct([t0.supplier_id, t1.supplier_id, t2.supplier_id, t3.supplier_id])) = 4),
best AS (SELECT *, row_number() OVER (ORDER BY total, depth, moves) AS plan_no FROM a)
SELECT {oracle.PLAN_COLUMNS} FROM best WHERE plan_no <= {K}"""


def _capacitated(s: SparkSession, d: str) -> DataFrame:
    lists = _few(s, d, 4)
    caps = {r["supplier_id"]: 1 for r in lists.select("supplier_id").distinct().limit(100).collect()}  # 4 objects of 5 entries
    return rendered(baselines.run_capacitated(lists, K, caps))


add("capacitated_small", _capacitated, _CAP_SQL)

# partitions, merges, relays

for _p in (5, 10, 20):
    add(f"fold_ps_p{_p}", lambda s, d, p=_p: rendered(fold.fold(_lists("ps")(s, d), K, p)), oracle.fold(PS, K))
add("fold_ps_range", lambda s, d: rendered(fold.fold(_lists("ps")(s, d), K, 10, balance="range")), oracle.fold(PS, K))
add("fold_ps_native_merge", lambda s, d: rendered(fold.native_fold(_lists("ps")(s, d), K, 8)), oracle.fold(PS, K))
for _m in ("chain", "split"):
    for _p in (1, 2, 3, 4):
        add(f"parallel_ps_{_m}_m{_p}", lambda s, d, m=_m, p=_p: rendered(fold.parallel(_lists("ps")(s, d), K, p, m, m)), oracle.fold(PS, K))
add("parallel_ps_fanin2", lambda s, d: rendered(fold.parallel(_lists("ps")(s, d), K, 8, fan_in=2)), oracle.fold(PS, K))
for _m in ("chain", "tree"):
    add(f"relay_ps_{_m}", lambda s, d, m=_m: rendered(fold.relay(_lists("ps")(s, d), K, m, kept=kept)), oracle.fold(PS, K))


def _merge_two(s: SparkSession, d: str) -> DataFrame:
    """The parts in two halves by their ids, each with its own list of plans."""
    lists = _lists("ps")(s, d)
    half = lambda m: native.k_best_of_lists(lists.where(F.col("object_id") % 2 == m), K).withColumn("one", F.lit(1))
    return rendered(merge.pairwise(half(0), half(1), K, ("one",)))


add("merge_two_lists", _merge_two, oracle.fold(PS, K))

# cursors


def _cursor(method: str) -> Query:
    def run(s: SparkSession, d: str) -> DataFrame:
        cursor = PlanCursor(_lists("ps")(s, d), method, partitions=4)
        return rendered(cursor.next(5).unionByName(cursor.next(5)).unionByName(cursor.next(5)))

    return run


def _resumed(method: str) -> Query:
    """A cursor's state is stored after seven plans, and another goes on from it."""

    def run(s: SparkSession, d: str) -> DataFrame:
        lists, path = _lists("ps")(s, d), folder(s, "cursor")
        cursor = PlanCursor(lists, method, partitions=4, chunk=4)
        cursor.next(7)
        cursor.to_df().write.parquet(path)
        return rendered(PlanCursor.resume(lists, s.read.parquet(path)).next(5))

    return run


for _m in ("native", "frontier", "split", "chain", "fold"):
    add(f"cursor_ps_{_m}_next5x3", _cursor(_m), oracle.fold(PS, 15))
    add(f"cursor_ps_{_m}_resume", _resumed(_m), oracle.fold(PS, K, where="WHERE plan_no BETWEEN 8 AND 12"))


def _first_where(s: SparkSession, d: str) -> DataFrame:
    return rendered(PlanCursor(_lists("ps", 40)(s, d)).first_where(lambda plans: plans.where("depth >= 3"), limit=40))


add("cursor_ps_first_where", _first_where, oracle.fold(PS, 40, where="WHERE depth >= 3 ORDER BY plan_no LIMIT 1"))



def _first_gain(s: SparkSession, d: str) -> DataFrame:
    """The first plan in which one of the preferred suppliers, every other, serves more parts than in the cheapest."""
    lists = _lists("ps", 40)(s, d)
    return rendered(PlanCursor(lists).first_where(lambda plans: base.supplier_gains(plans, lists).where("gained > 0 AND supplier_id % 2 = 0"), limit=40))


_GAIN_SQL = f"""WITH {oracle.fold_ctes(PS, 40)}, m AS (SELECT plan_no, unnest(moves) AS m FROM best),
g AS (SELECT m.plan_no, c.supplier_id, sum(CASE WHEN c.pos = 0 THEN -1 ELSE 1 END) AS gained FROM m JOIN cl c ON c.object_id = -m.m.o AND c.pos IN (0, m.m.p) GROUP BY 1, 2)
SELECT {oracle.PLAN_COLUMNS} FROM best WHERE plan_no = (SELECT min(plan_no) FROM g WHERE gained > 0 AND supplier_id % 2 = 0)"""
add("cursor_ps_supplier_rule", _first_gain, _GAIN_SQL)

# selective lists, quantities, weights, groups, ties

_UE3 = f"SELECT * FROM ({oracle.OFFERS['ue']}) x WHERE object_id IN (SELECT user_id FROM events GROUP BY 1 ORDER BY 1 LIMIT 3)"


def _exhausted(s: SparkSession, d: str) -> DataFrame:
    rows = offers.user_events(s, d)
    three = F.broadcast(rows.select("object_id").distinct().orderBy("object_id").limit(3))
    return rendered(native.k_best(rows.join(three, "object_id"), 200))


add("selective_ue_exhaust", _exhausted, oracle.fold(_UE3, 200))


def _uncovered(s: SparkSession, d: str) -> DataFrame:
    all_ = offers.table(s, d, "customer").select(F.col("c_custkey").alias("object_id"))
    return costlists.uncovered(all_, listed.customer_suppliers(s, d, 1))


def _covered_or_none(s: SparkSession, d: str) -> DataFrame:
    """No plan at all if some customer has no supplier in its nation."""
    return rendered(native.k_best_of_lists(listed.customer_suppliers(s, d, K), K, offers.table(s, d, "customer").select(F.col("c_custkey").alias("object_id")), "empty"))


add("selective_cs_covered_or_none", _covered_or_none, oracle.fold(oracle.OFFERS["cs"], K, where="WHERE NOT EXISTS (SELECT 1 FROM customer WHERE c_nationkey NOT IN (SELECT s_nationkey FROM supplier))"))
add("selective_cs_uncovered", _uncovered, "SELECT c_custkey AS object_id FROM customer WHERE c_nationkey NOT IN (SELECT s_nationkey FROM supplier)")
_QTY = "(SELECT l_partkey AS object_id, least(count(*), 3) AS quantity FROM lineitem GROUP BY 1)"
add(
    "quantity_replicate_ps",
    lambda s, d: rendered(native.k_best(quantities.replicate(offers.part_suppliers(s, d), offers.quantities(s, d), 3), K)),
    oracle.fold(f"SELECT o.object_id * 3 + i AS object_id, supplier_id, cost FROM ({PS}) o JOIN (SELECT object_id, unnest(range(0, quantity)) AS i FROM {_QTY}) q ON q.object_id = o.object_id", K),
)
add("quantity_scale_ps", lambda s, d: rendered(native.k_best(quantities.scale(offers.part_suppliers(s, d), offers.quantities(s, d)), K)), oracle.fold(f"SELECT object_id, supplier_id, cost * quantity AS cost FROM ({PS}) o JOIN {_QTY} q USING (object_id)", K))
for _w in ("size", "uniform", "zipf"):
    add(f"weights_{_w}_ps", lambda s, d, w=_w: rendered(native.k_best(offers.part_suppliers(s, d), K, offers.weights(s, d, w), "weight")), oracle.fold(PS, K, oracle.WEIGHTS[_w]))
add("weights_dense", lambda s, d: rendered(native.k_best_of_lists(listed.dense(s, d, K, offers.weights(s, d, "uniform")), K)), oracle.fold(oracle.OFFERS["dense"], K, oracle.WEIGHTS["uniform"]))


def _by(rel: Query, groups: str, unique: bool = False) -> Query:
    return lambda s, d: rendered(native.k_best_by(rel(s, d), (groups,), 4, unique), groups)


def _cv_turns(s: SparkSession, d: str) -> DataFrame:
    """Conversations by roles, a group for each number of roles that take part."""
    rows = offers.conversation_roles(s, d)
    return rows.join(rows.groupBy("object_id").agg(F.count("*").alias("roles")), "object_id")


def _grouped_sql(rows: str, group: str, values: str) -> str:
    """Per group, the fold for k = 4 without pruning of lists: up to three survivors a group."""
    steps = []
    for i in (1, 2, 3):
        steps.append(f"""f{i} AS MATERIALIZED (SELECT g, total, depth, moves FROM (
  SELECT f.g, f.total + coalesce(l.lift, 0) AS total, f.depth + coalesce(l.pos, 0) AS depth, CASE WHEN coalesce(l.pos, 0) = 0 THEN f.moves ELSE list_append(f.moves, {{'o': -l.object_id, 'p': l.pos}}) END AS moves,
    row_number() OVER (PARTITION BY f.g ORDER BY f.total + coalesce(l.lift, 0), f.depth + coalesce(l.pos, 0), CASE WHEN coalesce(l.pos, 0) = 0 THEN f.moves ELSE list_append(f.moves, {{'o': -l.object_id, 'p': l.pos}}) END) AS n
  FROM f{i - 1} f LEFT JOIN (SELECT g, slot, object_id, pos, lift FROM surv UNION ALL SELECT DISTINCT g, slot, object_id, 0, 0 FROM surv) l ON l.g = f.g AND l.slot = {i}) WHERE n <= 4)""")
    return f"""WITH u AS MATERIALIZED (SELECT g, object_id, supplier_id, min(cost) AS cost FROM ({rows}) x GROUP BY ALL),
cl AS MATERIALIZED (SELECT *, cost - min(cost) OVER (PARTITION BY g, object_id) AS lift, CAST(row_number() OVER (PARTITION BY g, object_id ORDER BY cost, supplier_id) - 1 AS INTEGER) AS pos FROM u),
surv AS MATERIALIZED (SELECT *, dense_rank() OVER (PARTITION BY g ORDER BY object_id) AS slot FROM (SELECT *, row_number() OVER (PARTITION BY g ORDER BY lift, pos, object_id DESC) AS n FROM cl WHERE pos > 0) WHERE n <= 3),
f0 AS MATERIALIZED (SELECT g, sum(cost) AS total, 0 AS depth, CAST([] AS STRUCT(o BIGINT, p INTEGER)[]) AS moves FROM cl WHERE pos = 0 GROUP BY 1),
{', '.join(steps)}
SELECT g AS {group}, CAST(row_number() OVER (PARTITION BY g ORDER BY total, depth, moves) AS BIGINT) AS plan_no, CAST(total AS BIGINT) AS total_cost, CAST(depth AS BIGINT) AS depth, {oracle.MOVES_TEXT} AS moves FROM f3"""


def _ps_region(s: SparkSession, d: str) -> DataFrame:
    where = offers.table(s, d, "supplier").join(F.broadcast(offers.table(s, d, "nation")), F.col("s_nationkey") == F.col("n_nationkey")).join(F.broadcast(offers.table(s, d, "region")), F.col("n_regionkey") == F.col("r_regionkey"))
    return offers.part_suppliers(s, d).join(where.select(F.col("s_suppkey").alias("supplier_id"), "r_name"), "supplier_id")


def _db_lang(s: SparkSession, d: str) -> DataFrame:
    return offers.document_items(s, d).join(offers.table(s, d, "documents").select(F.col("doc_id").alias("object_id"), "lang"), "object_id")


def _op_month(s: SparkSession, d: str) -> DataFrame:
    rows = offers.table(s, d, "orders")
    return rows.select(F.date_format("o_orderdate", "yyyy-MM").alias("month"), F.col("o_custkey").alias("object_id"), F.col("o_orderpriority").alias("supplier_id"), F.floor(F.col("o_totalprice") * 100 + 0.5).cast("long").alias("cost"))


add("kbest_by_region", _by(_ps_region, "r_name", True), _grouped_sql(f"SELECT r_name AS g, o.* FROM ({PS}) o JOIN supplier ON s_suppkey = supplier_id JOIN nation ON s_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey", "r_name", ""))
add("kbest_by_lang", _by(_db_lang, "lang"), _grouped_sql(f"SELECT lang AS g, o.* FROM ({oracle.OFFERS['db']}) o JOIN documents ON doc_id = object_id", "lang", ""))
add("kbest_by_month", _by(_op_month, "month"), _grouped_sql("SELECT strftime(o_orderdate, '%Y-%m') AS g, o_custkey AS object_id, o_orderpriority AS supplier_id, CAST(floor(o_totalprice * 100 + 0.5) AS BIGINT) AS cost FROM orders", "month", ""))
add("kbest_by_roles", _by(_cv_turns, "roles", True), _grouped_sql(f"SELECT r.roles AS g, o.* FROM ({oracle.OFFERS['cv']}) o JOIN (SELECT conv_id, count(DISTINCT role) AS roles FROM conversations GROUP BY 1) r ON r.conv_id = o.object_id", "roles", ""))
_MOD5 = f"SELECT object_id, supplier_id, cost % 5 AS cost FROM ({PS}) x"


def _mod5(s: SparkSession, d: str) -> DataFrame:
    return offers.part_suppliers(s, d).select("object_id", "supplier_id", (F.col("cost") % 5).alias("cost"))


add("ties_ps_mod5", lambda s, d: rendered(native.k_best(_mod5(s, d), K)), oracle.fold(_MOD5, K))
add("ties_ps_mod5_chain", lambda s, d: rendered(fold.run_search(costlists.build(_mod5(s, d), k=K), K)), oracle.fold(_MOD5, K))
add("ties_small_mod5", lambda s, d: rendered(fold.run_search(costlists.build(offers.sampled(_mod5(s, d), 5, 5)), K, "split")), oracle.product(_MOD5, [0, 1, 2, 3, 4]))

# pairs, logs, representatives


def _pairs(s: SparkSession, d: str) -> DataFrame:
    lists = _lists("ps")(s, d)
    return base.to_pairs(native.k_best_of_lists(lists, 4), lists)


_PAIRS_SQL = f"""WITH {oracle.fold_ctes(PS, 4)}, m AS (SELECT plan_no, unnest(moves) AS m FROM best),
places AS (SELECT b.plan_no, o.object_id, coalesce(m.m.p, 0) AS pos FROM best b CROSS JOIN (SELECT DISTINCT object_id FROM cl) o LEFT JOIN m ON m.plan_no = b.plan_no AND -m.m.o = o.object_id)
SELECT CAST(a.plan_no AS BIGINT) AS plan_no, a.object_id, c.supplier_id, c.cost FROM places a JOIN cl c ON c.object_id = a.object_id AND c.pos = a.pos"""
add("pairs_ps_top4", _pairs, _PAIRS_SQL)
add("plan_cost_check_ps", lambda s, d: base.evaluate(_pairs(s, d), offers.part_suppliers(s, d)).select("plan_no", "total_cost", "objects"), f"WITH {oracle.fold_ctes(PS, 4)} SELECT CAST(plan_no AS BIGINT) AS plan_no, CAST(total AS BIGINT) AS total_cost, (SELECT count(DISTINCT object_id) FROM cl) AS objects FROM best")
_LETTERS = f"WITH {oracle.fold_ctes(PS, K)} SELECT CAST(plan_no AS BIGINT) AS plan_no, CAST(len(moves) AS BIGINT) AS moved, CAST(coalesce(list_sum(list_transform(moves, lambda m: m.p)), 0) AS BIGINT) AS depth FROM best"
add("plan_moves_ps", lambda s, d: native.k_best(offers.part_suppliers(s, d), K).select("plan_no", F.size(mv.as_map("moves")).cast("long").alias("moved"), mv.depth("moves").alias("depth")), _LETTERS)


def _log(s: SparkSession, d: str) -> DataFrame:
    """Each plan with its seed: the cheapest earlier plan that it is one step from, and the object that stepped."""
    plans = native.k_best(offers.part_suppliers(s, d), K)
    back = plans.select("plan_no", F.explode("moves").alias("m"), "moves").select(
        "plan_no", (-F.col("m.neg_object")).alias("object_id"), F.filter(F.transform("moves", lambda x: F.struct(x["neg_object"].alias("neg_object"), (x["pos"] - (x["neg_object"] == F.col("m.neg_object")).cast("int")).alias("pos"))), lambda x: x["pos"] > 0).cast(MOVES).alias("before")
    )
    seeds = plans.select(F.col("plan_no").alias("seed_no"), F.col("moves").alias("before"))
    return back.join(F.broadcast(seeds), "before").groupBy("plan_no").agg(F.min(F.struct("seed_no", "object_id")).alias("s")).select("plan_no", "s.seed_no", "s.object_id")


_LOG_SQL = f"""WITH {oracle.fold_ctes(PS, K)}, b AS (SELECT plan_no, unnest(moves) AS m, moves FROM best),
s AS (SELECT b.plan_no, -b.m.o AS object_id, list_filter(list_transform(b.moves, lambda x: {{'o': x.o, 'p': x.p - CASE WHEN x.o = b.m.o THEN 1 ELSE 0 END}}), lambda x: x.p > 0) AS before FROM b)
SELECT CAST(s.plan_no AS BIGINT) AS plan_no, CAST(min(p.plan_no) AS BIGINT) AS seed_no, CAST(arg_min(s.object_id, p.plan_no * 1000000000 + s.object_id) AS BIGINT) AS object_id
FROM s JOIN best p ON p.moves = s.before GROUP BY 1"""
add("plan_log_ps", _log, _LOG_SQL)
add("plan_log_ps_search", lambda s, d: rendered(base.from_log(fold.search_log(_lists("ps")(s, d), K), _lists("ps")(s, d))), oracle.fold(PS, K))
for _rule in ("cost", "maxmin"):
    add(f"representatives_ps_{_rule}", lambda s, d, r=_rule: rendered(postprocess.representatives(native.k_best(offers.part_suppliers(s, d), 300), 5, 3, r)))

# measures


_SEARCHES = (("frontier", {"cap": "none"}), ("frontier", {"cap": "k"}), ("split", {}), ("chain", {}), ("chain", {"sibling_cap": None}), ("explicit", {}))


def _counters(s: SparkSession, d: str) -> DataFrame:
    return fold.counters_of(_lists("ps")(s, d), K, {" ".join([m, *map(str, o.values())]): (m, o) for m, o in _SEARCHES})


add("counters_ps", _counters)
add(
    "counters_ps_fixed",
    lambda s, d: _counters(s, d).where("counter IN ('entries', 'reported')"),
    f"""WITH {oracle.lists(PS)}, n AS (SELECT count(*) AS entries FROM cl WHERE pos < {K}), m(method) AS (VALUES {', '.join(f"('{' '.join([m, *map(str, o.values())])}')" for m, o in _SEARCHES)})
SELECT method, 'entries' AS counter, CAST(entries AS BIGINT) AS value FROM n, m UNION ALL SELECT method, 'reported', {K} FROM m""",
)
add("depth_excess_ps", lambda s, d: fold.counters(_lists("ps")(s, d), K, "chain").where("counter = 'depth_excess'"))


def _shape(s: SparkSession, d: str) -> DataFrame:
    """How often each physical operator is in the plan of the native search."""
    found = metrics.plan_shape(native.k_best(offers.part_suppliers(s, d), K, unique=True))
    return s.createDataFrame([("native", f"plan {name}", n) for name, n in found.items()], fold.COUNTERS)


def _spark_costs(s: SparkSession, d: str) -> DataFrame:
    """What Spark did for the native search: rows and bytes by operator."""
    found = metrics.spark_costs(native.k_best(offers.part_suppliers(s, d), K, unique=True))
    return s.createDataFrame([("native", name, n) for name, n in sorted(found.items())], fold.COUNTERS)


add("plan_shape_ps", _shape)
add("spark_costs_ps", _spark_costs)
add("wasted_local_ps", lambda s, d: fold.wasted(_lists("ps")(s, d), K, 10))
add("counters_small_baselines", lambda s, d: baselines.baseline_counters(_few(s, d), K, "ripple", baselines.ripple).unionByName(baselines.baseline_counters(_few(s, d), K, "partial", baselines.partial_best_first)))
for _n, _m in ((10_000, 8), (10_000, 32), (10_000, 128), (10_000, 512), (50_000, 128)):
    add(f"kbest_generated_{_n}x{_m}", lambda s, d, n=_n, m=_m: rendered(native.k_best(offers.lined(s, d, n, m), K, unique=True)), oracle.fold(oracle.lined(_n, _m), K))


def _stored(s: SparkSession, d: str) -> DataFrame:
    """Plans from cost lists that were stored in buckets by object."""
    name = f"planrank_lists_{uuid.uuid4().hex}"
    readers.save_lists(_lists("ps")(s, d), name, 8)
    try:
        return kept(rendered(native.k_best_of_lists(s.table(name), K)))
    finally:
        s.sql(f"DROP TABLE {name}")


def _pairs_stored(s: SparkSession, d: str) -> DataFrame:
    """Explicit pairs from a folder a plan."""
    path = folder(s, "pairs")
    readers.write_pairs(_pairs(s, d), path)
    return s.read.parquet(path).select(F.col("plan_no").cast("long").alias("plan_no"), "object_id", "supplier_id", "cost")


add("stored_lists_ps", _stored, oracle.fold(PS, K))
add("stored_pairs_ps", _pairs_stored, _PAIRS_SQL)

# relational operators, formats, user functions

for _name, _f in relational.OPS.items():
    add(_name, _f, relational.SQL.get(_name))


def _round_trip(fmt: str) -> Query:
    def run(s: SparkSession, d: str) -> DataFrame:
        path = folder(s, fmt)
        readers.write_offers(offers.user_events(s, d), path, fmt)
        return readers.read_offers(s, path, fmt)

    return run


for _fmt in ("csv", "json", "orc", "parquet", "text"):
    add(f"op_{_fmt}_roundtrip", _round_trip(_fmt), oracle.OFFERS["ue"])
_KINDS = ["click", "error", "purchase", "signup", "view"]
add("op_matrix_roundtrip", lambda s, d: readers.from_matrix(readers.to_matrix(offers.user_events(s, d).where(F.col("supplier_id").isin(_KINDS)), _KINDS), "object_id", _KINDS), f"SELECT * FROM ({oracle.OFFERS['ue']}) x WHERE supplier_id IN ({', '.join(repr(k) for k in _KINDS)})")
add("op_udf_scalar", lambda s, d: offers.table(s, d, "nation").select("n_nationkey", udfs.supplier_letter("n_nationkey").alias("letter")), "SELECT n_nationkey, chr(97 + n_nationkey % 26) AS letter FROM nation")
add("op_udf_pandas", lambda s, d: relational.orders(s, d).select("o_orderkey", udfs.price_class("price").alias("c")), f"SELECT o_orderkey, price // 100000 AS c FROM {relational.ORD}")
add("op_udf_grouped_agg", lambda s, d: relational.li(s, d).groupBy("l_suppkey").agg(udfs.third_least("price").alias("x")), f"SELECT l_suppkey, max(price) AS x FROM (SELECT l_suppkey, price, row_number() OVER (PARTITION BY l_suppkey ORDER BY price) AS n FROM {relational.LI}) WHERE n <= 3 GROUP BY 1")
add("op_udf_grouped_map", lambda s, d: offers.part_suppliers(s, d).groupBy("object_id").applyInPandas(lambda g: g.nsmallest(1, "cost")[["object_id", "cost"]], "object_id long, cost long"), f"SELECT object_id, min(cost) AS cost FROM ({PS}) x GROUP BY 1")
add("op_udf_map_in_pandas", lambda s, d: offers.part_suppliers(s, d).mapInPandas(udfs.least_per_batch, "object_id long, supplier_id long, cost long").groupBy("object_id", "supplier_id").agg(F.min("cost").alias("cost")), PS)


def _cogroup(s: SparkSession, d: str) -> DataFrame:
    rows = offers.part_suppliers(s, d)
    even, odd = rows.where("supplier_id % 2 = 0"), rows.where("supplier_id % 2 = 1")
    return even.groupBy("object_id").cogroup(odd.groupBy("object_id")).applyInPandas(udfs.merged_groups, "object_id long, supplier_id long, cost long")


add("op_udf_cogroup", _cogroup, f"WITH {oracle.lists(PS)} SELECT object_id, supplier_id, cost FROM cl WHERE pos < 3")


def _udtf(s: SparkSession, d: str) -> DataFrame:
    udfs.register(s)
    offers.part_prices(s, d).dropna(subset=["cost"]).createOrReplaceTempView("planrank_offers")  # the functions take each pair at its least cost
    parts = f"SELECT *, pmod(xxhash64(object_id), {PARTS}) AS part FROM planrank_offers"
    return s.sql(f"SELECT * FROM k_best_merged(TABLE(SELECT * FROM k_best_of_parts(TABLE({parts}) PARTITION BY (part), {K})) WITH SINGLE PARTITION, {K})")


def _views(s: SparkSession, d: str) -> DataFrame:
    """The relations as views for SQL, offers_ps and so on."""
    udfs.offer_views(s, d)
    return s.sql("SELECT 'ue' AS relation, count(*) AS pairs, min(cost) AS least FROM offers_ue UNION ALL SELECT 'cs', count(*), min(cost) FROM offers_cs UNION ALL SELECT 'op', count(*), min(cost) FROM offers_op")


add("op_udtf", _udtf, oracle.fold(PS, K))
add("sql_k_best", lambda s, d: _udtf(s, d).where("plan_no <= 5").selectExpr("plan_no", "total_cost"), f"SELECT plan_no, total_cost FROM ({oracle.fold(PS, K, where='WHERE plan_no <= 5')})")
add("sql_offer_views", _views, " UNION ALL ".join(f"SELECT '{r}' AS relation, count(*) AS pairs, min(cost) AS least FROM ({oracle.OFFERS[r]}) {r}" for r in ("ue", "cs", "op")))

# streams

_E = f"(SELECT event_id, ts, user_id AS object_id, event_type AS supplier_id, {relational._CENTS.format('value')} AS cost FROM events)"


def _stream(f: Callable[[DataFrame], DataFrame], mode: str) -> Query:
    return lambda s, d: quotes.drained(f(quotes.feed(s, f"{d}/events.parquet")), mode, folder(s, "stream"))


add("stream_tumbling", _stream(quotes.tumbling, "complete"), f"SELECT time_bucket(INTERVAL 7 DAY, ts, TIMESTAMP '1970-01-01') AS start, object_id, supplier_id, min(cost) AS cost FROM {_E} GROUP BY 1, 2, 3")
add("stream_sliding", _stream(quotes.sliding, "complete"), f"SELECT time_bucket(INTERVAL 1 DAY, ts, TIMESTAMP '1970-01-01') - to_days(CAST(i AS INTEGER)) AS start, supplier_id, min(cost) AS cost, count(*) AS n FROM {_E}, range(0, 7) r(i) GROUP BY 1, 2")
add(
    "stream_session",
    _stream(quotes.session, "complete"),
    f"""SELECT min(ts) AS start, object_id, count(*) AS n, min(cost) AS cost FROM (SELECT *, sum(fresh) OVER (PARTITION BY object_id ORDER BY ts, event_id) AS run FROM (
SELECT *, CASE WHEN ts - lag(ts) OVER (PARTITION BY object_id ORDER BY ts, event_id) < INTERVAL 12 HOUR THEN 0 ELSE 1 END AS fresh FROM {_E})) GROUP BY object_id, run""",
)
def _late(s: SparkSession, d: str) -> DataFrame:
    """The later half of the events comes first, so that of the earlier half only what the watermark still allows is taken in."""
    path = folder(s, "stream")
    rows = quotes.feed(s, quotes.in_halves(s.read.schema(quotes.FEED).parquet(f"{d}/events.parquet"), path), files=1)
    return quotes.drained(quotes.in_time(rows), "update", path, quotes.latest_windows)


_HALVES = f"""e AS MATERIALIZED (SELECT *, time_bucket(INTERVAL 7 DAY, ts, TIMESTAMP '1970-01-01') AS start FROM {_E}),
m AS (SELECT make_timestamp(CAST(floor((floor(epoch(min(ts))) + floor(epoch(max(ts)))) / 2 * 1000000) AS BIGINT)) AS middle, max(ts) - INTERVAL 30 DAY AS mark FROM e)"""
add("stream_watermark", _late, f"WITH {_HALVES} SELECT start, supplier_id, count(*) AS n, min(cost) AS cost FROM e, m WHERE ts >= middle OR start + INTERVAL 7 DAY > mark GROUP BY 1, 2")
add("stream_dedup", _stream(quotes.deduplicated, "append"), f"SELECT DISTINCT event_id, object_id, cost FROM {_E}")
add("stream_static_join", lambda s, d: quotes.drained(quotes.weighted(quotes.feed(s, f"{d}/events.parquet"), offers.weights(s, d, "size")), "append", folder(s, "stream")), f"SELECT event_id, object_id, cost * p_size AS cost FROM {_E} JOIN part ON p_partkey = object_id")
add("stream_stateful_topk", lambda s, d: quotes.drained(quotes.cheapest_offers(quotes.feed(s, f"{d}/events.parquet")), "update", folder(s, "stream"), quotes.latest_lists), f"SELECT object_id, CAST(n - 1 AS INTEGER) AS pos, supplier_id, cost FROM (SELECT *, row_number() OVER (PARTITION BY object_id ORDER BY cost, supplier_id) AS n FROM (SELECT object_id, supplier_id, min(cost) AS cost FROM {_E} GROUP BY 1, 2)) WHERE n <= 3")


def _stream_kbest(s: SparkSession, d: str) -> DataFrame:
    return rendered(quotes.k_best_of_feed(quotes.feed(s, f"{d}/events.parquet"), K, folder(s, "feed")))


add("stream_kbest", _stream_kbest, oracle.fold(f"SELECT object_id, supplier_id, min(cost) AS cost FROM {_E} GROUP BY 1, 2", K))

# experiments

for _name, _f in workloads.EXPERIMENTS.items():
    add(f"experiment_{_name}", _f)
