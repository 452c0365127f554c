"""Offer relations over the given tables, each (object_id, supplier_id, cost), and generated ones."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F


BROADCAST_BYTES = 32_000_000
MIRRORS = 64
#: Of the formula of dense and generated costs.
MODULUS = 100003


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def part_prices(spark: SparkSession, d: str) -> DataFrame:
    """Parts by suppliers, at the unit price of each line in hundredths; a pair may repeat."""
    price = F.floor(F.col("l_extendedprice") * 100 / F.col("l_quantity") + 0.5).cast("long")
    return table(spark, d, "lineitem").select(F.col("l_partkey").alias("object_id"), F.col("l_suppkey").alias("supplier_id"), price.alias("cost"))


def part_suppliers(spark: SparkSession, d: str) -> DataFrame:
    """Parts by suppliers, at the least unit price in hundredths."""
    return part_prices(spark, d).groupBy("object_id", "supplier_id").agg(F.min("cost").alias("cost"))


def user_events(spark: SparkSession, d: str) -> DataFrame:
    """Users by kinds of event, at the negated sum of values in hundredths."""
    rows = table(spark, d, "events").select(F.col("user_id").alias("object_id"), F.col("event_type").alias("supplier_id"), F.floor(F.col("value") * 100 + 0.5).cast("long").alias("v"))
    return rows.groupBy("object_id", "supplier_id").agg((-F.sum("v")).alias("cost"))


def vector_labels(spark: SparkSession, d: str) -> DataFrame:
    """Vectors by labels, at the squared distance, in thousandths, to the label's first vector. Labels are few."""
    rows = table(spark, d, "embeddings").select("vec_id", "label", F.transform("embedding", lambda x: F.floor(x.cast("double") * 1000)).alias("q"))
    first = rows.groupBy("label").agg(F.min_by("q", "vec_id").alias("b"))
    pairs = rows.select("vec_id", "q").crossJoin(F.broadcast(first))
    square = F.aggregate(F.zip_with("q", "b", lambda a, b: (a - b) * (a - b)), F.lit(0).cast("long"), lambda a, x: a + x)
    return pairs.select(F.col("vec_id").alias("object_id"), F.col("label").cast("long").alias("supplier_id"), square.alias("cost"))


def customer_suppliers(spark: SparkSession, d: str) -> DataFrame:
    """Customers by suppliers of their nation, at the difference of balances in hundredths."""
    c, s = table(spark, d, "customer"), table(spark, d, "supplier")
    cost = F.floor(F.abs(F.col("c_acctbal") - F.col("s_acctbal")) * 100 + 0.5).cast("long")
    return c.join(s, c["c_nationkey"] == s["s_nationkey"]).select(F.col("c_custkey").alias("object_id"), F.col("s_suppkey").alias("supplier_id"), cost.alias("cost"))


def document_items(spark: SparkSession, d: str) -> DataFrame:
    """Good documents by benchmark items, at the negated number of distinct words that both have."""
    good = table(spark, d, "labels").where("quality = 1 AND toxic = 0").select("doc_id")
    words = lambda df, i: df.select(i, F.explode(F.array_distinct(F.split(F.lower("text"), " "))).alias("word")).where("word != ''")
    docs = words(table(spark, d, "documents").join(good, "doc_id", "left_semi"), "doc_id")
    items = words(table(spark, d, "benchmark"), "item_id")
    few = items.agg(F.coalesce(F.sum(F.length("word") + 24), F.lit(0))).first()[0] <= BROADCAST_BYTES  # then words, however frequent, are joined without a shuffle of texts
    return docs.join(F.broadcast(items) if few else items, "word").groupBy(F.col("doc_id").alias("object_id"), F.col("item_id").alias("supplier_id")).agg((-F.count("*")).alias("cost"))


def order_priorities(spark: SparkSession, d: str) -> DataFrame:
    """Customers by priorities of orders, at the least order price in hundredths."""
    rows = table(spark, d, "orders").select(F.col("o_custkey").alias("object_id"), F.col("o_orderpriority").alias("supplier_id"), F.floor(F.col("o_totalprice") * 100 + 0.5).cast("long").alias("cost"))
    return rows.groupBy("object_id", "supplier_id").agg(F.min("cost").alias("cost"))


def conversation_roles(spark: SparkSession, d: str) -> DataFrame:
    """Conversations by roles, at the characters that the role wrote."""
    rows = table(spark, d, "conversations").select(F.col("conv_id").alias("object_id"), F.col("role").alias("supplier_id"), F.length("text").cast("long").alias("n"))
    return rows.groupBy("object_id", "supplier_id").agg(F.sum("n").alias("cost"))


def page_hosts(spark: SparkSession, d: str) -> DataFrame:
    """Pages by the MIRRORS hosts that have most pages, at the edit distance of hosts."""
    pages = table(spark, d, "pages").select(F.col("page_id").alias("object_id"), F.regexp_extract("url", "^[^:]*://([^/?#]*)", 1).alias("own"), F.length("url").cast("long").alias("n"))
    hosts = pages.groupBy(F.col("own").alias("supplier_id")).agg(F.count("*").alias("pages")).orderBy(F.desc("pages"), "supplier_id").limit(MIRRORS).select("supplier_id")
    return pages.crossJoin(F.broadcast(hosts)).select("object_id", "supplier_id", (F.lit(1000) * F.levenshtein("supplier_id", "own") + F.col("n")).cast("long").alias("cost"))


def dense(spark: SparkSession, d: str) -> DataFrame:
    """All parts by all suppliers, at an arithmetic pseudo-random cost. Parts are dealt out first: a file of ids alone may be one partition, but the product isn't."""
    p = table(spark, d, "part").select(F.col("p_partkey").alias("object_id"))
    s = table(spark, d, "supplier").select(F.col("s_suppkey").alias("supplier_id"))
    return _formula(p.repartition(4 * spark.sparkContext.defaultParallelism, "object_id").crossJoin(F.broadcast(s)))


def generated(spark: SparkSession, objects: int, suppliers: int, partitions: int | None = None) -> DataFrame:
    """The same formula over ranges, of any size."""
    s = spark.range(suppliers).select(F.col("id").alias("supplier_id"))
    return _formula(spark.range(0, objects, 1, partitions).select(F.col("id").alias("object_id")).crossJoin(F.broadcast(s)))


def generated_lists(spark: SparkSession, objects: int, suppliers: int, k: int, weighted: bool = False, partitions: int | None = None) -> DataFrame:
    """The cost lists of generated(), cut to k entries: object_id, supplier_id, cost and pos. A list is sorted where it is made, so nothing is shuffled.

    weighted: costs times 1 + (object_id * 7919) % 9973.
    """
    return _coded_lists(spark.range(0, objects, 1, partitions).select(F.col("id").alias("object_id")), suppliers, k, weighted)


def _coded_lists(objects: DataFrame, suppliers: int, k: int, weighted: bool, price: Column | None = None) -> DataFrame:
    p = F.col("object_id")
    weight = 1 + (p * 7919) % 9973 if weighted else F.lit(1).cast("long")
    coded = F.transform(F.sequence(F.lit(0).cast("long"), F.lit(suppliers - 1).cast("long")), lambda s: _cost(p, s, price) * weight * suppliers + s)  # whole numbers sort fastest
    rows = objects.select("object_id", F.posexplode(F.slice(F.sort_array(coded), 1, k)).alias("pos", "e"))
    return rows.select("object_id", F.expr(f"e % {suppliers}").alias("supplier_id"), F.expr(f"e div {suppliers}").alias("cost"), "pos")


def lines(spark: SparkSession, d: str, objects: int) -> DataFrame:
    """object_id and price: all lines of lineitem in `objects` classes, fewer where there are fewer lines, and the least price of each in hundredths."""
    rows = table(spark, d, "lineitem").select(((F.col("l_orderkey") * 7 + F.col("l_linenumber")) % objects).alias("object_id"), F.floor(F.col("l_extendedprice") * 100 + 0.5).cast("long").alias("price"))
    return rows.groupBy("object_id").agg(F.min("price").alias("price"))


def lined(spark: SparkSession, d: str, objects: int, suppliers: int) -> DataFrame:
    """Classes of lines by suppliers, at the formula's cost over the class and its price. Classes are dealt out, as in dense()."""
    s = spark.range(suppliers).select(F.col("id").alias("supplier_id"))
    pairs = lines(spark, d, objects).repartition(4 * spark.sparkContext.defaultParallelism, "object_id").crossJoin(F.broadcast(s))
    return pairs.select("object_id", "supplier_id", _cost(F.col("object_id"), F.col("supplier_id"), F.col("price")).alias("cost"))


def lined_lists(rows: DataFrame, suppliers: int, k: int, weighted: bool = False, partitions: int = 32) -> DataFrame:
    """The cost lists of lined() from the rows of lines(), cut to k entries where they are made; see generated_lists()."""
    dealt = rows.where("object_id IS NOT NULL AND price IS NOT NULL").repartition(partitions, "object_id")
    return _coded_lists(dealt, suppliers, k, weighted, F.col("price"))


def _cost(p: Column, s: Column, price: Column | None = None) -> Column:
    made = p * 7919 + s * 104729 + p * s * 31
    return ((made if price is None else made + price) % MODULUS).cast("long")


def _formula(pairs: DataFrame) -> DataFrame:
    return pairs.select("object_id", "supplier_id", _cost(F.col("object_id"), F.col("supplier_id")).alias("cost"))


RELATIONS = {
    "ps": part_suppliers,
    "ue": user_events,
    "vl": vector_labels,
    "cs": customer_suppliers,
    "db": document_items,
    "op": order_priorities,
    "cv": conversation_roles,
    "pg": page_hosts,
    "dense": dense,
}


def weights(spark: SparkSession, d: str, kind: str) -> DataFrame:
    """object_id and weight of parts: 'size', 'uniform' or 'zipf' (exponent 0.2), as whole numbers."""
    rank = F.col("p_partkey") + 1
    w = {"size": F.col("p_size").cast("long"), "uniform": 1 + (F.col("p_partkey") * 7919) % 9973, "zipf": F.floor(1_000_000 * F.pow(rank.cast("double"), F.lit(-0.2))).cast("long")}[kind]
    return table(spark, d, "part").select(F.col("p_partkey").alias("object_id"), w.alias("weight"))


def quantities(spark: SparkSession, d: str, most: int = 3) -> DataFrame:
    """object_id and quantity of parts: their rows of lineitem, `most` at most."""
    rows = table(spark, d, "lineitem").groupBy(F.col("l_partkey").alias("object_id")).agg(F.count("*").alias("n"))
    return rows.select("object_id", F.least("n", F.lit(most)).cast("int").alias("quantity"))


def sampled(offers: DataFrame, objects: int, entries: int | None = None) -> DataFrame:
    """Offers of the first objects by id; of each the first entries by cost. A workload of the small comparisons."""
    rows = offers.where(F.col("object_id") < objects)
    if entries is None:
        return rows
    own = Window.partitionBy("object_id").orderBy("cost", "supplier_id")
    return rows.withColumn("__n", F.row_number().over(own)).where(F.col("__n") <= entries).drop("__n")
