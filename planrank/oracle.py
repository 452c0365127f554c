"""SQL for DuckDB that gives the same rows as the queries, without the engine's own methods where the size allows it."""

from __future__ import annotations

OFFERS = {
    "ps": "SELECT l_partkey AS object_id, l_suppkey AS supplier_id, min(CAST(floor(l_extendedprice * 100 / l_quantity + 0.5) AS BIGINT)) AS cost FROM lineitem GROUP BY 1, 2",
    "ue": "SELECT user_id AS object_id, event_type AS supplier_id, -CAST(sum(CAST(floor(value * 100 + 0.5) AS BIGINT)) AS BIGINT) AS cost FROM events GROUP BY 1, 2",
    "vl": """SELECT v.vec_id AS object_id, CAST(f.label AS BIGINT) AS supplier_id, CAST(list_sum(list_transform(list_zip(v.q, f.b), lambda z: (z[1] - z[2]) * (z[1] - z[2]))) AS BIGINT) AS cost
FROM (SELECT vec_id, list_transform(embedding, lambda x: CAST(floor(CAST(x AS DOUBLE) * 1000) AS BIGINT)) AS q FROM embeddings) v,
(SELECT label, min_by(list_transform(embedding, lambda x: CAST(floor(CAST(x AS DOUBLE) * 1000) AS BIGINT)), vec_id) AS b FROM embeddings GROUP BY 1) f""",
    "cs": "SELECT c_custkey AS object_id, s_suppkey AS supplier_id, CAST(floor(abs(c_acctbal - s_acctbal) * 100 + 0.5) AS BIGINT) AS cost FROM customer JOIN supplier ON c_nationkey = s_nationkey",
    "db": """SELECT d.doc_id AS object_id, b.item_id AS supplier_id, -count(*) AS cost
FROM (SELECT DISTINCT doc_id, unnest(string_split(lower(text), ' ')) AS word FROM documents JOIN labels USING (doc_id) WHERE quality = 1 AND toxic = 0) d
JOIN (SELECT DISTINCT item_id, unnest(string_split(lower(text), ' ')) AS word FROM benchmark) b ON d.word = b.word WHERE d.word != '' GROUP BY 1, 2""",
    "op": "SELECT o_custkey AS object_id, o_orderpriority AS supplier_id, min(CAST(floor(o_totalprice * 100 + 0.5) AS BIGINT)) AS cost FROM orders GROUP BY 1, 2",
    "cv": "SELECT conv_id AS object_id, role AS supplier_id, CAST(sum(length(text)) AS BIGINT) AS cost FROM conversations GROUP BY 1, 2",
    "pg": """SELECT p.page_id AS object_id, h.host AS supplier_id, CAST(1000 * levenshtein(h.host, p.own) + p.n AS BIGINT) AS cost
FROM (SELECT page_id, regexp_extract(url, '^[^:]*://([^/?#]*)', 1) AS own, length(url) AS n FROM pages) p, (SELECT regexp_extract(url, '^[^:]*://([^/?#]*)', 1) AS host FROM pages GROUP BY 1 ORDER BY count(*) DESC, host LIMIT 64) h""",
    "dense": "SELECT p_partkey AS object_id, s_suppkey AS supplier_id, CAST((p_partkey * 7919 + s_suppkey * 104729 + p_partkey * s_suppkey * 31) % 100003 AS BIGINT) AS cost FROM part, supplier",
}



def lined(objects: int, suppliers: int) -> str:
    return f"""SELECT p AS object_id, s AS supplier_id, CAST((p * 7919 + s * 104729 + p * s * 31 + price) % 100003 AS BIGINT) AS cost
FROM (SELECT (l_orderkey * 7 + l_linenumber) % {objects} AS p, min(CAST(floor(l_extendedprice * 100 + 0.5) AS BIGINT)) AS price FROM lineitem GROUP BY 1) o, range({suppliers}) t(s)"""


WEIGHTS = {
    "size": "SELECT p_partkey AS object_id, CAST(p_size AS BIGINT) AS weight FROM part",
    "uniform": "SELECT p_partkey AS object_id, 1 + (p_partkey * 7919) % 9973 AS weight FROM part",
    "zipf": "SELECT p_partkey AS object_id, CAST(floor(1000000 * pow(CAST(p_partkey + 1 AS DOUBLE), -0.2)) AS BIGINT) AS weight FROM part",
}


def lists(offers: str, weight: str | None = None) -> str:
    """CTEs `offers` and `cl`: object_id, supplier_id, cost, pos, lift."""
    w = f"JOIN ({weight}) w USING (object_id)" if weight else ""
    cost = "min(cost) * any_value(w.weight)" if weight else "min(cost)"
    return f"""offers AS MATERIALIZED (SELECT object_id, supplier_id, {cost} AS cost FROM ({offers}) o {w} GROUP BY 1, 2),
cl AS MATERIALIZED (
  SELECT *, cost - min(cost) OVER (PARTITION BY object_id) AS lift, CAST(row_number() OVER (PARTITION BY object_id ORDER BY cost, supplier_id) - 1 AS INTEGER) AS pos FROM offers)"""


MOVES_TEXT = "array_to_string(list_transform(moves, lambda m: concat(-m.o, ':', m.p)), ',')"


def fold_ctes(offers: str, k: int, weight: str | None = None) -> str:
    """CTEs that add one surviving object after another to the k best so far; the last is `best`."""
    steps = []
    for i in range(1, max(k, 2)):
        steps.append(f"""l{i} AS MATERIALIZED (SELECT 0 AS lift, 0 AS pos, CAST([] AS STRUCT(o BIGINT, p INTEGER)[]) AS m
  UNION ALL SELECT lift, pos, [{{'o': -object_id, 'p': pos}}] FROM surv WHERE slot = {i}),
f{i} AS MATERIALIZED (
  SELECT total + lift AS total, depth + pos AS depth, list_concat(moves, m) AS moves FROM f{i - 1}, l{i} ORDER BY 1, 2, 3 LIMIT {k})""")
    return f"""{lists(offers, weight)},
near AS MATERIALIZED (SELECT object_id, pos, lift FROM cl WHERE pos > 0 ORDER BY lift, pos, object_id DESC LIMIT {k - 1}),
surv AS MATERIALIZED (SELECT *, dense_rank() OVER (ORDER BY object_id) AS slot FROM near),
f0 AS MATERIALIZED (SELECT sum(cost) AS total, 0 AS depth, CAST([] AS STRUCT(o BIGINT, p INTEGER)[]) AS moves FROM cl WHERE pos = 0 HAVING count(*) > 0),
{', '.join(steps)},
best AS MATERIALIZED (SELECT row_number() OVER (ORDER BY total, depth, moves) AS plan_no, total, depth, moves FROM f{max(k, 2) - 1})"""


PLAN_COLUMNS = f"CAST(plan_no AS BIGINT) AS plan_no, CAST(total AS BIGINT) AS total_cost, CAST(depth AS BIGINT) AS depth, {MOVES_TEXT} AS moves"


def fold(offers: str, k: int = 20, weight: str | None = None, where: str = "") -> str:
    return f"WITH {fold_ctes(offers, k, weight)}\nSELECT {PLAN_COLUMNS} FROM best {where}"


def product(offers: str, objects: list[int], k: int = 20, entries: int = 5) -> str:
    """Every plan of a few objects, sorted: no lemma is used."""
    parts = [f"(SELECT * FROM cl WHERE object_id = {o} AND pos < {entries}) t{i}" for i, o in enumerate(objects)]
    n = range(len(objects))
    moves = "list_filter([" + ", ".join(f"{{'o': CAST(-{o} AS BIGINT), 'p': t{i}.pos}}" for i, o in enumerate(objects)) + "], lambda m: m.p > 0)"
    return f"""WITH {lists(offers)},
a AS (SELECT {' + '.join(f't{i}.cost' for i in n)} AS total, {' + '.join(f't{i}.pos' for i in n)} AS depth, {moves} AS moves FROM {', '.join(parts)}),
best AS (SELECT *, row_number() OVER (ORDER BY total, depth, moves) AS plan_no FROM a)
SELECT {PLAN_COLUMNS} FROM best WHERE plan_no <= {k}"""
