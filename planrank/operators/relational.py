"""Relational operators that users of the searches need around them, each as a DataFrame expression with SQL for the same rows.

Money is taken as whole hundredths, so that sums don't depend on the order of rows.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from planrank.sources.offers import table

Op = Callable[[SparkSession, str], DataFrame]
OPS: dict[str, Op] = {}
SQL: dict[str, str] = {}

_CENTS = "CAST(floor({} * 100 + 0.5) AS BIGINT)"
LI = f"(SELECT l_orderkey, l_partkey, l_suppkey, l_linenumber, l_returnflag, l_linestatus, l_shipdate, CAST(l_quantity AS BIGINT) AS qty, {_CENTS.format('l_extendedprice')} AS price FROM lineitem)"
ORD = f"(SELECT o_orderkey, o_custkey, o_orderpriority, o_orderstatus, o_orderdate, {_CENTS.format('o_totalprice')} AS price FROM orders)"
EV = f"(SELECT event_id, user_id, event_type, ts, props, {_CENTS.format('value')} AS v FROM events)"


def cents(name: str):  # noqa: ANN201
    return F.floor(F.col(name) * 100 + 0.5).cast("long")


def li(s: SparkSession, d: str) -> DataFrame:
    return table(s, d, "lineitem").select("l_orderkey", "l_partkey", "l_suppkey", "l_linenumber", "l_returnflag", "l_linestatus", "l_shipdate", F.col("l_quantity").cast("long").alias("qty"), cents("l_extendedprice").alias("price"))


def orders(s: SparkSession, d: str) -> DataFrame:
    return table(s, d, "orders").select("o_orderkey", "o_custkey", "o_orderpriority", "o_orderstatus", "o_orderdate", cents("o_totalprice").alias("price"))


def events(s: SparkSession, d: str) -> DataFrame:
    return table(s, d, "events").select("event_id", "user_id", "event_type", "ts", "props", cents("value").alias("v"))


def op(name: str, sql: str) -> Callable[[Op], Op]:
    def register(f: Op) -> Op:
        OPS[name], SQL[name] = f, sql
        return f

    return register


# scans, projections, filters


@op("op_scan_project", f"SELECT l_partkey, l_suppkey, price FROM {LI}")
def _(s, d):
    return li(s, d).select("l_partkey", "l_suppkey", "price")


@op("op_filter_pred", f"SELECT l_orderkey, l_linenumber, l_partkey, qty FROM {LI} WHERE qty BETWEEN 10 AND 20 AND l_returnflag IN ('A', 'R') AND l_suppkey % 7 != 3")
def _(s, d):
    return li(s, d).where(F.col("qty").between(10, 20) & F.col("l_returnflag").isin("A", "R") & (F.col("l_suppkey") % 7 != 3)).select("l_orderkey", "l_linenumber", "l_partkey", "qty")


@op("op_filter_text", "SELECT p_partkey, p_name FROM part WHERE p_name LIKE '%a%' AND regexp_matches(p_brand, '[0-9]$') AND p_type IS NOT NULL")
def _(s, d):
    return table(s, d, "part").where(F.col("p_name").like("%a%") & F.col("p_brand").rlike("[0-9]$") & F.col("p_type").isNotNull()).select("p_partkey", "p_name")


@op("op_case_when", f"SELECT l_orderkey, l_linenumber, l_partkey, CASE WHEN qty >= 40 THEN 'bulk' WHEN qty >= 15 THEN 'some' ELSE 'few' END AS size FROM {LI}")
def _(s, d):
    return li(s, d).select("l_orderkey", "l_linenumber", "l_partkey", F.when(F.col("qty") >= 40, "bulk").when(F.col("qty") >= 15, "some").otherwise("few").alias("size"))


@op("op_nullsafe", "SELECT count(*) AS n FROM labels a JOIN documents b ON a.doc_id = b.doc_id AND nullif(a.quality, 0) IS NOT DISTINCT FROM nullif(a.toxic, 0)")
def _(s, d):
    a = table(s, d, "labels")
    return a.join(table(s, d, "documents").select("doc_id"), "doc_id").where(F.nullif("quality", F.lit(0)).eqNullSafe(F.nullif("toxic", F.lit(0)))).agg(F.count("*").alias("n"))


@op("op_sample_mod", f"SELECT l_partkey, count(*) AS n FROM {LI} WHERE l_partkey % 10 = 3 GROUP BY 1")
def _(s, d):
    return li(s, d).where(F.col("l_partkey") % 10 == 3).groupBy("l_partkey").agg(F.count("*").alias("n"))


@op("op_forbidden_pairs", f"SELECT l_partkey, l_suppkey, min(price) AS price FROM {LI} l WHERE NOT EXISTS (SELECT 1 FROM supplier s WHERE s.s_suppkey = l.l_suppkey AND s.s_acctbal < 0) GROUP BY 1, 2")
def _(s, d):
    bad = table(s, d, "supplier").where("s_acctbal < 0").select(F.col("s_suppkey").alias("l_suppkey"))
    return li(s, d).join(bad, "l_suppkey", "left_anti").groupBy("l_partkey", "l_suppkey").agg(F.min("price").alias("price"))


@op("op_pivot", f"SELECT user_id, sum(v) FILTER (event_type = 'click')::BIGINT AS click, sum(v) FILTER (event_type = 'view')::BIGINT AS view FROM {EV} GROUP BY 1")
def _(s, d):
    return events(s, d).groupBy("user_id").pivot("event_type", ["click", "view"]).agg(F.sum("v"))


@op("op_unpivot", f"SELECT user_id, 'n' AS k, count(*) AS v FROM {EV} GROUP BY 1 UNION ALL SELECT user_id, 'total', CAST(sum(v) AS BIGINT) FROM {EV} GROUP BY 1")
def _(s, d):
    wide = events(s, d).groupBy("user_id").agg(F.count("*").alias("n"), F.sum("v").alias("total"))
    return wide.unpivot(["user_id"], ["n", "total"], "k", "v")


# joins


@op("op_join_inner", f"SELECT o_orderpriority, count(*) AS n, CAST(sum(l.price) AS BIGINT) AS price FROM {ORD} o JOIN {LI} l ON o_orderkey = l_orderkey GROUP BY 1")
def _(s, d):
    return li(s, d).join(orders(s, d).select("o_orderkey", "o_orderpriority"), F.col("o_orderkey") == F.col("l_orderkey")).groupBy("o_orderpriority").agg(F.count("*").alias("n"), F.sum("price").alias("price"))


@op("op_join_left", f"SELECT c_custkey, count(o_orderkey) AS n, coalesce(CAST(sum(price) AS BIGINT), 0) AS price FROM customer LEFT JOIN {ORD} o ON c_custkey = o_custkey GROUP BY 1")
def _(s, d):
    o = orders(s, d).groupBy("o_custkey").agg(F.count("*").alias("n"), F.sum("price").alias("price"))
    return table(s, d, "customer").select("c_custkey").join(o, F.col("c_custkey") == F.col("o_custkey"), "left").select("c_custkey", F.coalesce("n", F.lit(0)).cast("long").alias("n"), F.coalesce("price", F.lit(0)).cast("long").alias("price"))


@op("op_join_full", f"SELECT coalesce(a.k, b.k) AS k, a.n AS n_a, b.n AS n_b FROM (SELECT l_suppkey AS k, count(*) AS n FROM {LI} WHERE qty < 3 GROUP BY 1) a FULL JOIN (SELECT l_suppkey AS k, count(*) AS n FROM {LI} WHERE qty > 48 GROUP BY 1) b ON a.k = b.k")
def _(s, d):
    one = lambda cond, n: li(s, d).where(cond).groupBy(F.col("l_suppkey").alias("k")).agg(F.count("*").alias(n))
    return one("qty < 3", "n_a").join(one("qty > 48", "n_b"), "k", "full").select("k", "n_a", "n_b")


@op("op_join_semi", "SELECT c_custkey FROM customer WHERE EXISTS (SELECT 1 FROM orders WHERE o_custkey = c_custkey)")
def _(s, d):
    return table(s, d, "customer").select("c_custkey").join(table(s, d, "orders").select(F.col("o_custkey").alias("c_custkey")), "c_custkey", "left_semi")


@op("op_join_anti", "SELECT c_custkey FROM customer WHERE NOT EXISTS (SELECT 1 FROM orders WHERE o_custkey = c_custkey)")
def _(s, d):
    return table(s, d, "customer").select("c_custkey").join(table(s, d, "orders").select(F.col("o_custkey").alias("c_custkey")), "c_custkey", "left_anti")


@op("op_join_cross", "SELECT r_name, n_name, length(r_name) + length(n_name) AS n FROM region, nation")
def _(s, d):
    return table(s, d, "nation").crossJoin(F.broadcast(table(s, d, "region"))).select("r_name", "n_name", (F.length("r_name") + F.length("n_name")).cast("long").alias("n"))


def _hinted(hint: str) -> Op:
    def run(s: SparkSession, d: str) -> DataFrame:
        sup = table(s, d, "supplier").select("s_suppkey", "s_nationkey").hint(hint)
        return li(s, d).join(sup, F.col("l_suppkey") == F.col("s_suppkey")).groupBy("s_nationkey").agg(F.count("*").alias("n"), F.sum("qty").alias("qty"))

    return run


for _name, _hint in (("broadcast", "broadcast"), ("shuffle_hash", "shuffle_hash"), ("merge", "merge")):
    op(f"op_join_{_name}", f"SELECT s_nationkey, count(*) AS n, CAST(sum(qty) AS BIGINT) AS qty FROM {LI} JOIN supplier ON l_suppkey = s_suppkey GROUP BY 1")(_hinted(_hint))


@op("op_join_theta", "SELECT a.n_nationkey AS a, b.n_nationkey AS b FROM nation a JOIN nation b ON (a.n_nationkey + 1) * (b.n_nationkey + 1) <= 20")
def _(s, d):
    a = table(s, d, "nation").select(F.col("n_nationkey").alias("a"))
    b = table(s, d, "nation").select(F.col("n_nationkey").alias("b"))
    return a.join(F.broadcast(b), (F.col("a") + 1) * (F.col("b") + 1) <= 20)


_BAL = f"(SELECT c_custkey, c_nationkey, {_CENTS.format('c_acctbal')} AS b FROM customer)"
_SBAL = f"(SELECT s_suppkey, s_nationkey, {_CENTS.format('s_acctbal')} AS b FROM supplier)"


@op("op_join_band", f"SELECT c_custkey, s_suppkey FROM {_BAL} c JOIN {_SBAL} s ON c_nationkey = s_nationkey AND abs(c.b - s.b) <= 50000")
def _(s, d):
    c = table(s, d, "customer").select("c_custkey", "c_nationkey", cents("c_acctbal").alias("cb"))
    u = table(s, d, "supplier").select("s_suppkey", "s_nationkey", cents("s_acctbal").alias("sb"))
    return c.join(u, (F.col("c_nationkey") == F.col("s_nationkey")) & (F.abs(F.col("cb") - F.col("sb")) <= 50_000)).select("c_custkey", "s_suppkey")


@op("op_join_range", f"SELECT o_orderkey, count(*) AS n FROM {ORD} o JOIN {LI} l ON l_orderkey = o_orderkey AND l_shipdate >= o_orderdate AND l_shipdate < o_orderdate + INTERVAL 30 DAY GROUP BY 1")
def _(s, d):
    o = orders(s, d).select("o_orderkey", "o_orderdate")
    cond = (F.col("l_orderkey") == F.col("o_orderkey")) & (F.col("l_shipdate") >= F.col("o_orderdate")) & (F.col("l_shipdate") < F.col("o_orderdate") + F.expr("INTERVAL 30 DAYS"))
    return li(s, d).join(o, cond).groupBy("o_orderkey").agg(F.count("*").alias("n"))


def range_join(points: DataFrame, spans: DataFrame, at: str, start: str, stop: str, width: int) -> DataFrame:
    """Points within spans [start, stop) of whole numbers, by buckets of `width`: spans are put into each bucket that they touch, so the join is on equal buckets."""
    b = spans.withColumn("__b", F.explode(F.sequence(F.floor(F.col(start) / width), F.floor((F.col(stop) - 1) / width))))
    p = points.withColumn("__b", F.floor(F.col(at) / width))
    return p.join(b, "__b").where((F.col(at) >= F.col(start)) & (F.col(at) < F.col(stop))).drop("__b")


@op("op_join_interval", f"SELECT event_id, n_nationkey FROM {EV} e JOIN nation ON v >= n_nationkey * 400 AND v < n_nationkey * 400 + 600")
def _(s, d):
    spans = table(s, d, "nation").select("n_nationkey", (F.col("n_nationkey") * 400).cast("long").alias("a"), (F.col("n_nationkey") * 400 + 600).cast("long").alias("b"))
    return range_join(events(s, d).select("event_id", "v"), spans, "v", "a", "b", 1000).select("event_id", "n_nationkey")


def as_of_join(left: DataFrame, right: DataFrame, by: str, left_time: str, right_time: str, value: str) -> DataFrame:
    """Each left row with the value of the latest right row of its key that isn't later: one shuffle of both, and a running last value."""
    both = left.withColumn("__t", F.col(left_time)).withColumn("__side", F.lit(1)).unionByName(right.select(by, F.col(right_time).alias("__t"), F.col(value), F.lit(0).alias("__side")), allowMissingColumns=True)
    upto = Window.partitionBy(by).orderBy("__t", "__side", value).rowsBetween(Window.unboundedPreceding, 0)
    return both.withColumn(value, F.last(value, ignorenulls=True).over(upto)).where("__side = 1").drop("__t", "__side")


@op("op_join_asof", f"""SELECT o.o_orderkey, l.qty FROM {ORD} o ASOF LEFT JOIN (SELECT l_suppkey, l_shipdate, max(qty) AS qty FROM {LI} GROUP BY 1, 2) l
ON o.o_custkey % 10 = l.l_suppkey AND o.o_orderdate >= l.l_shipdate""")
def _(s, d):
    quotes = li(s, d).groupBy("l_suppkey", "l_shipdate").agg(F.max("qty").alias("qty"))
    o = orders(s, d).select("o_orderkey", (F.col("o_custkey") % 10).alias("l_suppkey"), "o_orderdate")
    return as_of_join(o, quotes, "l_suppkey", "o_orderdate", "l_shipdate", "qty").select("o_orderkey", "qty")


@op("op_join_self", f"SELECT a.l_orderkey, count(*) AS n FROM (SELECT DISTINCT l_orderkey, l_suppkey FROM {LI}) a JOIN (SELECT DISTINCT l_orderkey, l_suppkey FROM {LI}) b ON a.l_orderkey = b.l_orderkey AND a.l_suppkey < b.l_suppkey GROUP BY 1")
def _(s, d):
    a = li(s, d).select("l_orderkey", "l_suppkey").distinct()
    return a.alias("a").join(a.alias("b"), F.expr("a.l_orderkey = b.l_orderkey AND a.l_suppkey < b.l_suppkey")).groupBy(F.col("a.l_orderkey").alias("l_orderkey")).agg(F.count("*").alias("n"))


@op("op_join_lateral", f"SELECT o_orderkey, l_partkey, qty FROM (SELECT o_orderkey, l_partkey, qty, row_number() OVER (PARTITION BY o_orderkey ORDER BY qty DESC, l_partkey, l_suppkey, l_linenumber) AS n FROM {ORD} JOIN {LI} ON o_orderkey = l_orderkey) WHERE n <= 2")
def _(s, d):
    orders(s, d).createOrReplaceTempView("planrank_orders")
    li(s, d).createOrReplaceTempView("planrank_li")
    order = "qty DESC NULLS LAST, l_partkey NULLS LAST, l_suppkey NULLS LAST, l_linenumber NULLS LAST"
    keys = "(SELECT o_orderkey, sequence(1, CAST(least(count(*), 2) AS INT)) AS times FROM planrank_orders GROUP BY 1)"  # a key that is there twice meets its lines twice
    found = f"SELECT o_orderkey, times, t.* FROM {keys}, LATERAL (SELECT l_partkey, l_suppkey, l_linenumber, qty FROM planrank_li WHERE l_orderkey = o_orderkey ORDER BY {order} LIMIT 2) t"
    return s.sql(f"SELECT o_orderkey, l_partkey, qty FROM (SELECT *, row_number() OVER (PARTITION BY o_orderkey ORDER BY {order}) AS n FROM (SELECT *, explode(times) FROM ({found}))) WHERE n <= 2")


# aggregates


@op("op_agg_basic", f"SELECT l_suppkey, min(price) AS lo, max(price) AS hi, CAST(sum(price) AS BIGINT) AS total, count(*) AS n FROM {LI} GROUP BY 1")
def _(s, d):
    return li(s, d).groupBy("l_suppkey").agg(F.min("price").alias("lo"), F.max("price").alias("hi"), F.sum("price").alias("total"), F.count("*").alias("n"))


@op("op_agg_minby", f"SELECT l_partkey, min(l_suppkey) AS supplier FROM {LI} JOIN (SELECT l_partkey, min(price) AS price FROM {LI} GROUP BY 1) USING (l_partkey, price) GROUP BY 1")
def _(s, d):
    return li(s, d).groupBy("l_partkey").agg(F.min_by("l_suppkey", F.struct("price", "l_suppkey")).alias("supplier"))


@op("op_agg_distinct", f"SELECT l_partkey, count(DISTINCT l_suppkey) AS suppliers FROM {LI} GROUP BY 1")
def _(s, d):
    return li(s, d).groupBy("l_partkey").agg(F.count_distinct("l_suppkey").alias("suppliers"))


@op("op_agg_stats", f"SELECT l_returnflag, round(stddev_samp(qty), 6) AS sd, round(var_pop(qty), 6) AS var, round(avg(qty), 6) AS mean FROM {LI} GROUP BY 1")
def _(s, d):
    return li(s, d).groupBy("l_returnflag").agg(F.round(F.stddev_samp("qty"), 6).alias("sd"), F.round(F.var_pop("qty"), 6).alias("var"), F.round(F.avg("qty"), 6).alias("mean"))


@op("op_agg_conditional", f"SELECT l_suppkey, count(*) FILTER (qty > 25) AS many, CAST(sum(CASE WHEN l_returnflag = 'R' THEN price ELSE 0 END) AS BIGINT) AS back FROM {LI} GROUP BY 1")
def _(s, d):
    return li(s, d).groupBy("l_suppkey").agg(F.expr("count(*) FILTER (WHERE qty > 25)").alias("many"), F.sum(F.when(F.col("l_returnflag") == "R", F.col("price")).otherwise(0)).alias("back"))


@op("op_agg_collect", f"SELECT l_partkey, array_to_string(list_sort(list(DISTINCT l_suppkey)), ',') AS suppliers FROM {LI} GROUP BY 1")
def _(s, d):
    return li(s, d).groupBy("l_partkey").agg(F.array_join(F.array_sort(F.collect_set("l_suppkey")).cast("array<string>"), ",").alias("suppliers"))


@op("op_agg_median", f"SELECT l_returnflag, CAST(median(qty) AS DOUBLE) AS med, CAST(quantile_cont(qty, 0.9) AS DOUBLE) AS p90 FROM {LI} GROUP BY 1")
def _(s, d):
    return li(s, d).groupBy("l_returnflag").agg(F.median("qty").alias("med"), F.percentile("qty", 0.9).alias("p90"))


def _decision(s: SparkSession, d: str) -> DataFrame:
    sup = table(s, d, "supplier").join(F.broadcast(table(s, d, "nation")), F.col("s_nationkey") == F.col("n_nationkey")).select("s_suppkey", "n_name", "n_regionkey")
    return li(s, d).join(sup, F.col("l_suppkey") == F.col("s_suppkey"))


_DECISION = f"(SELECT l.*, n_name, n_regionkey FROM {LI} l JOIN supplier ON l_suppkey = s_suppkey JOIN nation ON s_nationkey = n_nationkey)"
for _name, _clause, _f in (
    ("grouping_sets", "GROUP BY GROUPING SETS ((n_regionkey), (l_returnflag), ())", None),
    ("cube", "GROUP BY CUBE (n_regionkey, l_returnflag)", "cube"),
    ("rollup", "GROUP BY ROLLUP (n_regionkey, l_returnflag)", "rollup"),
):

    def _grouped(s, d, f=_f, clause=_clause):
        rows = _decision(s, d)
        if f is None:
            rows.createOrReplaceTempView("planrank_decision")
            return s.sql(f"SELECT n_regionkey, l_returnflag, count(*) AS n, sum(price) AS price FROM planrank_decision {clause}")
        return getattr(rows, f)("n_regionkey", "l_returnflag").agg(F.count("*").alias("n"), F.sum("price").alias("price"))

    op(f"op_agg_{_name}", f"SELECT n_regionkey, l_returnflag, count(*) AS n, CAST(sum(price) AS BIGINT) AS price FROM {_DECISION} {_clause}")(_grouped)


@op("op_agg_pivot", f"SELECT l_suppkey, count(*) FILTER (l_returnflag = 'A') AS \"A\", count(*) FILTER (l_returnflag = 'N') AS \"N\", count(*) FILTER (l_returnflag = 'R') AS \"R\" FROM {LI} GROUP BY 1")
def _(s, d):
    return li(s, d).groupBy("l_suppkey").pivot("l_returnflag", ["A", "N", "R"]).agg(F.count("qty")).na.fill(0, ["A", "N", "R"])


@op("op_agg_bool", f"SELECT l_orderkey, bool_and(qty > 5) AS a, bool_or(qty > 45) AS b FROM {LI} GROUP BY 1")
def _(s, d):
    return li(s, d).groupBy("l_orderkey").agg(F.bool_and(F.col("qty") > 5).alias("a"), F.bool_or(F.col("qty") > 45).alias("b"))


def approx_distinct(s: SparkSession, d: str) -> DataFrame:
    return li(s, d).groupBy("l_returnflag").agg(F.approx_count_distinct("l_partkey", 0.02).alias("parts"))


def approx_percentile(s: SparkSession, d: str) -> DataFrame:
    return li(s, d).groupBy("l_returnflag").agg(F.percentile_approx("price", 0.5, 10_000).alias("median"))


OPS |= {"op_agg_approx_distinct": approx_distinct, "op_agg_approx_percentile": approx_percentile}

# windows

_KEY = "l_orderkey, l_linenumber, l_partkey, l_suppkey, qty, price"
_OVER = "PARTITION BY l_partkey ORDER BY price, l_suppkey, l_orderkey, l_linenumber, qty"


def _strict():  # noqa: ANN202
    return Window.partitionBy("l_partkey").orderBy("price", "l_suppkey", "l_orderkey", "l_linenumber", "qty")


def _ties():  # noqa: ANN202
    return Window.partitionBy("l_partkey").orderBy("qty")


_WINDOWS = {
    "rownumber": (lambda: F.row_number().over(_strict()), f"row_number() OVER ({_OVER})"),
    "rank": (lambda: F.rank().over(_ties()), "rank() OVER (PARTITION BY l_partkey ORDER BY qty)"),
    "dense": (lambda: F.dense_rank().over(_ties()), "dense_rank() OVER (PARTITION BY l_partkey ORDER BY qty)"),
    "percent": (lambda: F.round(F.percent_rank().over(_ties()), 9), "round(percent_rank() OVER (PARTITION BY l_partkey ORDER BY qty), 9)"),
    "cume": (lambda: F.round(F.cume_dist().over(_ties()), 9), "round(cume_dist() OVER (PARTITION BY l_partkey ORDER BY qty), 9)"),
    "ntile": (lambda: F.ntile(4).over(_strict()), f"ntile(4) OVER ({_OVER})"),
    "lag": (lambda: F.col("price") - F.lag("price").over(_strict()), f"price - lag(price) OVER ({_OVER})"),
    "lead": (lambda: F.lead("price").over(_strict()) - F.col("price"), f"lead(price) OVER ({_OVER}) - price"),
    "first": (lambda: F.col("price") - F.first("price").over(_strict()), f"price - first_value(price) OVER ({_OVER})"),
    "nth": (lambda: F.nth_value("price", 2).over(_strict()), f"nth_value(price, 2) OVER ({_OVER})"),
    "running": (lambda: F.sum("qty").over(_strict().rowsBetween(Window.unboundedPreceding, 0)), f"sum(qty) OVER ({_OVER} ROWS UNBOUNDED PRECEDING)"),
    "rows": (lambda: F.sum("qty").over(_strict().rowsBetween(-2, 2)), f"sum(qty) OVER ({_OVER} ROWS BETWEEN 2 PRECEDING AND 2 FOLLOWING)"),
    "range": (lambda: F.count("*").over(Window.partitionBy("l_partkey").orderBy("price").rangeBetween(-100_000, 0)), "count(*) OVER (PARTITION BY l_partkey ORDER BY price RANGE BETWEEN 100000 PRECEDING AND CURRENT ROW)"),
}
for _name, (_make, _sql) in _WINDOWS.items():
    _double = _name in ("percent", "cume")

    def _windowed(s, d, make=_make, double=_double):
        return li(s, d).select("l_orderkey", "l_linenumber", "l_partkey", "l_suppkey", "qty", "price", make().cast("double" if double else "long").alias("x"))

    op(f"op_window_{_name}", f"SELECT {_KEY}, CAST({_sql} AS {'DOUBLE' if _double else 'BIGINT'}) AS x FROM {LI}")(_windowed)

# sorts, limits, sets


@op("op_sort", f"SELECT l_partkey, l_suppkey, min(price) AS price FROM {LI} GROUP BY 1, 2 ORDER BY price, l_partkey, l_suppkey")
def _(s, d):
    return li(s, d).groupBy("l_partkey", "l_suppkey").agg(F.min("price").alias("price")).orderBy("price", "l_partkey", "l_suppkey")


@op("op_limit_offset", f"SELECT o_orderkey, price FROM {ORD} ORDER BY price, o_orderkey LIMIT 20 OFFSET 40")
def _(s, d):
    return orders(s, d).select("o_orderkey", "price").orderBy("price", "o_orderkey").offset(40).limit(20)


@op("op_topk", f"SELECT o_orderkey, price FROM {ORD} ORDER BY price DESC, o_orderkey LIMIT 25")
def _(s, d):
    return orders(s, d).select("o_orderkey", "price").orderBy(F.desc("price"), "o_orderkey").limit(25)


@op("op_topk_group", f"SELECT o_custkey, o_orderkey, price FROM (SELECT *, row_number() OVER (PARTITION BY o_custkey ORDER BY price DESC, o_orderkey) AS n FROM {ORD}) WHERE n <= 3")
def _(s, d):
    best = Window.partitionBy("o_custkey").orderBy(F.desc("price"), "o_orderkey")
    return orders(s, d).select("o_custkey", "o_orderkey", "price").withColumn("n", F.row_number().over(best)).where("n <= 3").drop("n")


_A, _B = f"SELECT l_partkey, l_suppkey FROM {LI} WHERE qty < 10", f"SELECT l_partkey, l_suppkey FROM {LI} WHERE price % 3 = 0"
_SETS = {
    "union": ("UNION", lambda a, b: a.union(b).distinct()),
    "union_all": ("UNION ALL", lambda a, b: a.unionAll(b)),
    "intersect": ("INTERSECT", lambda a, b: a.intersect(b)),
    "intersect_all": ("INTERSECT ALL", lambda a, b: a.intersectAll(b)),
    "except": ("EXCEPT", lambda a, b: a.subtract(b)),
    "except_all": ("EXCEPT ALL", lambda a, b: a.exceptAll(b)),
    "distinct": (None, lambda a, b: a.dropDuplicates()),
}
for _name, (_word, _f) in _SETS.items():

    def _set(s, d, f=_f):
        pick = lambda cond: li(s, d).where(cond).select("l_partkey", "l_suppkey")
        return f(pick("qty < 10"), pick("price % 3 = 0"))

    op(f"op_set_{_name}", f"{_A} {_word} {_B}" if _word else f"SELECT DISTINCT l_partkey, l_suppkey FROM {LI} WHERE qty < 10")(_set)

# scalar functions


@op("op_fn_string", "SELECT p_partkey, concat_ws('/', upper(p_brand), substring(p_type, 1, 4)) AS a, array_to_string(string_split(lower(p_name), ' '), '-') AS b, length(p_name) AS n, regexp_replace(p_name, '[aeiou]', '_', 'g') AS r, levenshtein(p_name, p_type) AS e FROM part")
def _(s, d):
    return table(s, d, "part").select("p_partkey", F.concat_ws("/", F.upper("p_brand"), F.substring("p_type", 1, 4)).alias("a"), F.array_join(F.split(F.lower("p_name"), " "), "-").alias("b"), F.length("p_name").cast("long").alias("n"), F.regexp_replace("p_name", "[aeiou]", "_").alias("r"), F.levenshtein("p_name", "p_type").cast("long").alias("e"))


@op("op_fn_date", "SELECT o_orderkey, date_trunc('month', o_orderdate)::TIMESTAMP AS m, date_diff('day', DATE '1992-01-01', o_orderdate::DATE) AS days, CAST(extract(year FROM o_orderdate) AS BIGINT) AS y, strftime((o_orderdate::DATE + INTERVAL 3 MONTH)::DATE, '%Y-%m-%d') AS later FROM orders")
def _(s, d):
    return table(s, d, "orders").select("o_orderkey", F.date_trunc("month", "o_orderdate").alias("m"), F.datediff("o_orderdate", F.lit("1992-01-01").cast("date")).cast("long").alias("days"), F.year("o_orderdate").cast("long").alias("y"), F.add_months("o_orderdate", 3).cast("string").alias("later"))


@op("op_fn_math", f"SELECT o_orderkey, price % 97 AS a, abs(price - 10000000) AS b, greatest(price, 20000000) AS g, CAST(floor(sqrt(CAST(price AS DOUBLE))) AS BIGINT) AS q, CAST(floor(1000000 * pow(CAST(o_orderkey + 1 AS DOUBLE), -0.2)) AS BIGINT) AS z FROM {ORD}")
def _(s, d):
    return orders(s, d).select("o_orderkey", (F.col("price") % 97).alias("a"), F.abs(F.col("price") - 10_000_000).alias("b"), F.greatest("price", F.lit(20_000_000).cast("long")).alias("g"), F.floor(F.sqrt(F.col("price").cast("double"))).alias("q"), F.floor(1_000_000 * F.pow((F.col("o_orderkey") + 1).cast("double"), F.lit(-0.2))).alias("z"))


@op("op_fn_array", """SELECT vec_id, CAST(list_sum(q) AS BIGINT) AS total, CAST(list_max(q) AS BIGINT) AS hi, CAST(len(list_filter(q, lambda x: x > 0)) AS BIGINT) AS up, CAST(list_sum(q[1:3]) AS BIGINT) AS head
FROM (SELECT vec_id, list_transform(embedding, lambda x: CAST(floor(CAST(x AS DOUBLE) * 1000) AS BIGINT)) AS q FROM embeddings)""")
def _(s, d):
    q = table(s, d, "embeddings").select("vec_id", F.transform("embedding", lambda x: F.floor(x.cast("double") * 1000)).alias("q"))
    total = lambda x: F.aggregate(x, F.lit(0).cast("long"), lambda a, b: a + b)
    return q.select("vec_id", total("q").alias("total"), F.array_max("q").alias("hi"), F.size(F.filter("q", lambda x: x > 0)).cast("long").alias("up"), total(F.slice("q", 1, 3)).alias("head"))


@op("op_fn_map", f"SELECT user_id, CAST(sum(v) FILTER (event_type = 'click') AS BIGINT) AS click, count(DISTINCT event_type) AS kinds FROM {EV} GROUP BY 1")
def _(s, d):
    sums = events(s, d).groupBy("user_id", "event_type").agg(F.sum("v").alias("v"))
    m = sums.groupBy("user_id").agg(F.map_from_entries(F.collect_list(F.struct("event_type", "v"))).alias("m"))
    return m.select("user_id", F.try_element_at("m", F.lit("click")).alias("click"), F.size(F.map_keys("m")).cast("long").alias("kinds"))


@op("op_fn_json", "SELECT event_id, CAST(json_valid(props) AS BOOLEAN) AS ok, len(json_keys(props)) AS n FROM events")
def _(s, d):
    return table(s, d, "events").select("event_id", F.get_json_object("props", "$").isNotNull().alias("ok"), F.size(F.json_object_keys("props")).cast("long").alias("n"))


@op("op_fn_struct", f"SELECT l_orderkey, l_linenumber, l_partkey, CAST(price AS VARCHAR) || ':' || CAST(l_suppkey AS VARCHAR) AS k FROM {LI}")
def _(s, d):
    k = li(s, d).select("l_orderkey", "l_linenumber", "l_partkey", F.struct("price", "l_suppkey").alias("k"))
    return k.select("l_orderkey", "l_linenumber", "l_partkey", F.concat_ws(":", F.col("k").getField("price").cast("string"), F.col("k.l_suppkey").cast("string")).alias("k"))


@op("op_fn_decimal", f"SELECT l_suppkey, CAST(sum(CAST(price AS DECIMAL(18, 0)) * qty) AS BIGINT) AS total FROM {LI} GROUP BY 1")
def _(s, d):
    return li(s, d).groupBy("l_suppkey").agg(F.sum(F.col("price").cast("decimal(18,0)") * F.col("qty")).cast("long").alias("total"))


OPS["op_fn_hash"] = lambda s, d: table(s, d, "part").select("p_partkey", F.sha2("p_name", 256).alias("sha"))
SQL["op_fn_hash"] = "SELECT p_partkey, sha256(p_name) AS sha FROM part"
OPS["op_fn_xxhash"] = lambda s, d: table(s, d, "part").select("p_partkey", F.xxhash64("p_name").alias("h"))
