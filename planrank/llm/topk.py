"""Exact top-k search by inner product with cover trees over queries and data.

Vectors are lists of integers. Equal vectors are put together first: of each, the k + 1 least ids are all that any query can need,
and equal queries are answered once. Cells part data and queries alike, on two levels: around WIDE centres, spread by farthest-first
choice over a bounded sample, and in each around WIDE more, chosen alike among its own members. So there are WIDE * WIDE balls at most,
each tighter than one level would give at that price. What is still larger than a block is dealt out in blocks.

Within a pair of blocks, both sides have a cover tree: a node has a centre, the radius that covers all its members, and children
whose centres lie far from one another. A pair of nodes is left out if even the most that two members could score,

    c.d + r |d| + s |c| + r s      (centres c and d, radii r and s),

is less than the worst k-th score among the queries of the node. First each query meets the data of its own cell, which gives
that bound a start; then it meets the blocks of all cells that the bound doesn't rule out. How much of all pairs that is can be asked
for; nearly random vectors in many dimensions, such as those of the test tables, leave nothing out, and leaves are large so that such
pairs cost little more than their products.

Defined results: null vectors and those with a null or non-finite component take no part, nor do null ids; shorter vectors count
as filled up with zeros; very long ones are taken whole; rows of an id that are equal count once, and all rows with a query's id are its own; fewer than k
candidates give fewer rows; ties go to the smaller id; an empty table gives none; other columns are not carried, so none can clash.
"""

from __future__ import annotations

import math
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from planrank.llm.common import materialized, tidy

WIDE = 32
SAMPLE = 32_768
BLOCK = 8_192
QUERY_BLOCK = 4_096
LEAF = 512
FANOUT = 24
SHRINK = 1.3
FOUND = "q long, vec_id long, score long"


@dataclass
class Node:
    start: int
    stop: int
    centre: np.ndarray
    radius: float
    children: list[Node]


def spread(points: np.ndarray, most: int, radius: float = 0.0) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Centres, each the farthest from those before, until all points are within the radius or there are `most`; the nearest of each point, and its distance."""
    mean = points.mean(axis=0)
    chosen = [int(((points - mean) ** 2).sum(axis=1).argmin())]
    nearest = np.zeros(len(points), np.int64)
    distance = np.sqrt(((points - points[chosen[0]]) ** 2).sum(axis=1))
    while len(chosen) < most and (far := int(distance.argmax())) not in chosen and distance[far] > radius:
        new = np.sqrt(((points - points[far]) ** 2).sum(axis=1))
        closer = new < distance
        nearest[closer], distance[closer] = len(chosen), new[closer]
        chosen.append(far)
    return np.array(chosen), nearest, distance


def cover_tree(points: np.ndarray) -> tuple[Node, np.ndarray]:
    """The tree, whose nodes are slices of the points in a new order, and that order.

    Children's centres are farther than radius / SHRINK from one another; where more than FANOUT would be needed to come within that,
    points go to the nearest, whose radius is as large as it has to be.
    """
    order = np.arange(len(points))

    def build(start: int, stop: int, centre: np.ndarray) -> Node:
        own = points[order[start:stop]]
        radius = float(np.sqrt(((own - centre) ** 2).sum(axis=1).max()))
        node = Node(start, stop, centre, radius, [])
        if stop - start > LEAF and radius > 0:
            chosen, nearest, _ = spread(own, FANOUT, radius / SHRINK)
            if len(chosen) > 1:
                by = np.argsort(nearest, kind="stable")
                heads = own[chosen]
                order[start:stop] = order[start:stop][by]
                ends = start + np.cumsum(np.bincount(nearest, minlength=len(chosen)))
                for k, end in enumerate(ends.tolist()):
                    begin = node.children[-1].stop if node.children else start
                    if end > begin:
                        node.children.append(build(begin, end, heads[k]))
        return node

    mean = points.mean(axis=0)
    return build(0, len(points), mean), order


def dual_search(queries: np.ndarray, low: np.ndarray, data: np.ndarray, ids: np.ndarray, k: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Query rows, data ids and scores of each query's k best of these data, without those that score less than its `low`."""
    exact = int(np.abs(queries).max(initial=0)) * int(np.abs(data).max(initial=0)) * queries.shape[1] < 2**53
    q_tree, q_order = cover_tree(queries.astype(np.float64))
    d_tree, d_order = cover_tree(data.astype(np.float64))
    q, d = (queries[q_order], data[d_order]) if not exact else (queries[q_order].astype(np.float64), data[d_order].astype(np.float64))
    ids = ids[d_order]
    score = np.full((len(q), k), np.iinfo(np.int64).min, np.int64)
    owner = np.full((len(q), k), np.iinfo(np.int64).max, np.int64)
    worst = low[q_order].astype(np.float64)  # the k-th best so far, or what is known to be reached elsewhere

    def compare(a: Node, b: Node) -> None:
        found = (q[a.start : a.stop] @ d[b.start : b.stop].T).astype(np.int64)
        rows = np.flatnonzero((found >= worst[a.start : a.stop, None]).any(axis=1))
        if not len(rows):
            return
        at = a.start + rows
        both = np.concatenate([score[at], found[rows]], axis=1)
        who = np.concatenate([owner[at], np.broadcast_to(ids[b.start : b.stop], (len(rows), b.stop - b.start))], axis=1)
        best = np.lexsort((who, -both), axis=1)[:, :k] if both.min() > np.iinfo(np.int64).min else np.lexsort((who, -np.maximum(both, -(2**62))), axis=1)[:, :k]
        score[at], owner[at] = np.take_along_axis(both, best, 1), np.take_along_axis(who, best, 1)
        worst[at] = np.maximum(worst[at], score[at, -1])

    stack = [(q_tree, d_tree, math.inf)]
    while stack:
        a, b, most = stack.pop()
        if most < worst[a.start : a.stop].min():
            continue
        if not a.children and not b.children:
            compare(a, b)
            continue
        down_data = b.children and (not a.children or b.radius >= a.radius)
        pairs = [(a, x) for x in b.children] if down_data else [(x, b) for x in a.children]
        bounds = []
        for x, y in pairs:
            c, e = math.sqrt(x.centre @ x.centre), math.sqrt(y.centre @ y.centre)
            bounds.append(float(x.centre @ y.centre) + x.radius * e + y.radius * c + x.radius * y.radius)
        slack = 1e-9 * (1 + abs(max(bounds)))
        for j in np.argsort(bounds):  # the most promising last, so that it is taken first
            stack.append((*pairs[j], bounds[j] + slack + 1e-6))
    rows, cols = np.nonzero((owner != np.iinfo(np.int64).max) & (score >= low[q_order][:, None]))
    return q_order[rows], owner[rows, cols], score[rows, cols]


@dataclass
class Cells:
    """Two levels of centres: those of the first, and of each its own, which are numbered on through all."""

    top: np.ndarray
    centres: np.ndarray
    first: np.ndarray  # the number of the first of each, and the end

    @classmethod
    def of(cls, points: np.ndarray, wanted: int, wide: int = WIDE) -> Cells:
        chosen, nearest, _ = spread(points, max(1, min(wide, math.ceil(math.sqrt(wanted)))))
        each = max(1, min(wide, math.ceil(wanted / len(chosen))))
        own = [points[nearest == k][spread(points[nearest == k], each)[0]] for k in range(len(chosen))]
        return cls(points[chosen], np.concatenate(own), np.cumsum([0, *map(len, own)]))

    def assign(self, points: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """The cell of each point, and its distance from that cell's centre."""
        width = max(points.shape[1], self.top.shape[1])
        points, top, centres = (_padded(x, width) for x in (points, self.top, self.centres))
        near = ((top**2).sum(1) - 2 * points @ top.T).argmin(axis=1)
        cell = np.empty(len(points), np.int64)
        for k in np.unique(near).tolist():
            at = np.flatnonzero(near == k)
            own = centres[self.first[k] : self.first[k + 1]]
            cell[at] = self.first[k] + ((own**2).sum(1) - 2 * points[at] @ own.T).argmin(axis=1)
        return cell, np.sqrt(((points - centres[cell]) ** 2).sum(axis=1))


def _vectors(column: pa.ChunkedArray | pa.Array) -> np.ndarray:
    """Rows of whole numbers, shorter ones filled up with zeros."""
    lists = column.combine_chunks() if isinstance(column, pa.ChunkedArray) else column
    if not len(lists):
        return np.zeros((0, 0), np.int64)
    flat, ends = lists.flatten().to_numpy(zero_copy_only=False), lists.value_lengths().to_numpy(zero_copy_only=False)
    width = int(ends.max())
    if (ends == width).all():
        return flat.reshape(len(ends), width)
    out = np.zeros((len(ends), width), np.int64)
    out[np.arange(width) < ends[:, None]] = flat
    return out


def _padded(a: np.ndarray, width: int) -> np.ndarray:
    return np.pad(a, ((0, 0), (0, width - a.shape[1])))


def _search(k: int):  # noqa: ANN202
    def run(left: pa.Table, right: pa.Table) -> pa.Table:
        if not left.num_rows or not right.num_rows:
            return pa.table({"q": pa.array([], pa.int64()), "vec_id": pa.array([], pa.int64()), "score": pa.array([], pa.int64())})
        queries, data = _vectors(left.column("v")), _vectors(right.column("v"))
        width = max(queries.shape[1], data.shape[1], 1)
        rows, ids, scores = dual_search(_padded(queries, width), left.column("low").to_numpy(), _padded(data, width), right.column("vec_id").to_numpy(), k)
        return pa.table({"q": left.column("q").to_numpy()[rows], "vec_id": ids, "score": scores})

    return run


def integer_vectors(df: DataFrame, id_column: str = "vec_id", vector_column: str = "embedding", scale: int = 64) -> DataFrame:
    """vec_id and v, the components times `scale`, rounded down; without rows that take no part."""
    x = F.col(vector_column).cast("array<double>")
    bad = F.exists(x, lambda c: c.isNull() | F.isnan(c) | (F.abs(c) == float("inf")))
    rows = df.where(F.col(id_column).isNotNull() & F.col(vector_column).isNotNull()).where(~bad)
    return rows.select(F.col(id_column).cast("long").alias("vec_id"), F.transform(x, lambda c: F.floor(c * scale)).alias("v"))


def top_k(vectors: DataFrame, is_query, k: int = 20, block: int = BLOCK, query_block: int = QUERY_BLOCK, wide: int = WIDE, told: dict | None = None) -> DataFrame:  # noqa: ANN001
    """query_id, rank, vec_id and score of the k best of vectors (vec_id, v) for each that the condition is_query picks.

    told, if given, gets `met`: the share of all pairs of different queries and data that blocks are searched for, the rest being pruned by cells.
    """
    spark = vectors.sparkSession
    vectors = materialized(vectors.distinct())
    few = Window.partitionBy("v").orderBy("vec_id")
    data = vectors.withColumn("n", F.row_number().over(few)).where(F.col("n") <= k + 1).drop("n")
    asked = materialized(vectors.where(is_query).withColumnRenamed("vec_id", "query_id"))
    queries = asked.groupBy("v").agg(F.min("query_id").alias("q"))
    sample = vectors.orderBy(F.xxhash64("vec_id"), "vec_id").limit(SAMPLE).toArrow()
    if not sample.num_rows:
        return spark.createDataFrame([], "query_id long, rank int, vec_id long, score long")
    n = vectors.count()
    cells = Cells.of(_vectors(sample.column("v")).astype(np.float64), math.ceil(n / block), wide)
    centres = cells.centres
    sent = spark.sparkContext.broadcast(cells)

    def assign(batches):  # noqa: ANN001, ANN202
        for batch in batches:
            if batch.num_rows:
                cell, away = sent.value.assign(_vectors(batch.column("v")).astype(np.float64))
                yield pa.RecordBatch.from_arrays([batch.column(0), batch.column("v"), pa.array(cell.astype(np.int32)), pa.array(away)], [batch.schema.names[0], "v", "cell", "away"])

    data = materialized(data.select("vec_id", "v").mapInArrow(tidy(assign), "vec_id long, v array<long>, cell int, away double"))
    queries = materialized(queries.select("q", "v").mapInArrow(tidy(assign), "q long, v array<long>, cell int, away double"))
    about = data.groupBy("cell").agg(F.count("*").alias("n"), F.max("away").alias("radius")).collect()  # a row a cell
    parts = {r["cell"]: max(1, math.ceil(r["n"] / block)) for r in about}
    dealt = spark.createDataFrame([(c, p) for c, p in parts.items()], "cell int, parts int")
    data = data.join(F.broadcast(dealt), "cell").withColumn("part", F.pmod(F.xxhash64("vec_id"), "parts").cast("int"))
    # each query first meets one block of its own cell, or of the cell nearest to that which has enough data for a bound
    enough = [r["cell"] for r in about if r["n"] > k] or list(parts)
    heads = {c: enough[int(((centres[enough] - centres[c]) ** 2).sum(axis=1).argmin())] for c in range(len(centres))}
    home = spark.createDataFrame([(c, h, parts[h]) for c, h in heads.items()], "cell int, home int, parts int")
    queries = queries.join(F.broadcast(home), "cell").withColumn("home_part", F.pmod(F.xxhash64("q"), "parts").cast("int")).drop("parts")
    start = queries.select("q", "v", F.lit(np.iinfo(np.int64).min).alias("low"), F.col("home").alias("cell"), F.col("home_part").alias("part"))
    start = start.withColumn("chunk", F.pmod(F.xxhash64("v"), F.lit(max(1, math.ceil(asked.count() / query_block / max(1, sum(parts.values())))))))
    chunks = start.select("cell", "part", F.col("chunk").alias("slot")).distinct()
    near = data.join(chunks, ["cell", "part"]).select("vec_id", "v", F.col("cell").alias("a"), F.col("part").alias("b"), F.col("slot").alias("c"))
    key = ["cell", "part", "chunk"]
    first = materialized(start.groupBy(*key).cogroup(near.groupBy("a", "b", "c")).applyInArrow(_search(k + 1), FOUND))
    lows = first.groupBy("q").agg(F.when(F.count("*") > k, F.min("score")).otherwise(F.lit(np.iinfo(np.int64).min)).alias("low"))
    queries = materialized(queries.join(lows, "q", "left").withColumn("low", F.coalesce("low", F.lit(np.iinfo(np.int64).min))))
    groups = queries.groupBy("cell").agg(F.count("*").alias("n"), F.max("away").alias("radius"), F.min("low").alias("low")).collect()  # a row a cell
    there, radius = np.array([r["cell"] for r in about]), np.array([r["radius"] for r in about])
    counts, norms = np.array([r["n"] for r in about]), np.sqrt((centres**2).sum(axis=1))
    visits, met = [], 0
    for g in groups:
        most = centres[there] @ centres[g["cell"]] + g["radius"] * norms[there] + radius * norms[g["cell"]] + g["radius"] * radius
        open_ = most * (1 + 1e-9 * np.sign(most)) + 1e-6 >= g["low"]
        met += int(g["n"]) * int(counts[open_].sum())
        visits += [(g["cell"], c, parts[c], max(1, math.ceil(g["n"] / query_block))) for c in there[open_].tolist()]
    if told is not None:
        told["met"] = met / max(1, int(counts.sum()) * sum(int(g["n"]) for g in groups))
    seen = F.broadcast(spark.createDataFrame(visits, "cell int, block int, parts int, chunks int"))  # a million pairs of cells at most
    far = queries.join(seen, "cell").withColumn("part", F.explode(F.sequence(F.lit(0), F.col("parts") - 1)))
    far = far.where((F.col("block") != F.col("home")) | (F.col("part") != F.col("home_part")))
    far = far.withColumn("chunk", F.pmod(F.xxhash64("v"), "chunks")).select("q", "v", "low", F.col("cell").alias("asking"), F.col("block").alias("cell"), "part", "chunk")
    key = ["asking", "cell", "part", "chunk"]
    meets = far.select("cell", "part", F.col("asking").alias("a"), F.col("chunk").alias("d")).distinct()
    there = data.join(meets, ["cell", "part"]).select("vec_id", "v", "a", F.col("cell").alias("b"), F.col("part").alias("c"), "d")
    more = far.groupBy(*key).cogroup(there.groupBy("a", "b", "c", "d")).applyInArrow(_search(k + 1), FOUND)
    best = Window.partitionBy("q").orderBy(F.desc("score"), "vec_id")
    top = first.unionByName(more).withColumn("n", F.row_number().over(best)).where(F.col("n") <= k + 1).drop("n")
    named = asked.join(queries.select("v", "q"), "v").select("query_id", "q")
    own = Window.partitionBy("query_id").orderBy(F.desc("score"), "vec_id")
    out = named.join(top, "q").where("vec_id != query_id").withColumn("rank", F.row_number().over(own)).where(F.col("rank") <= k)
    return out.select("query_id", "rank", "vec_id", "score")


def oracle(k: int = 20, modulus: int = 20, scale: int = 64) -> str:
    return f"""
WITH v AS MATERIALIZED (
  SELECT DISTINCT vec_id, list_transform(embedding, lambda x: CAST(floor({scale} * CAST(x AS DOUBLE)) AS BIGINT)) AS v FROM embeddings
  WHERE vec_id IS NOT NULL AND embedding IS NOT NULL AND len(list_filter(embedding, lambda x: x IS NULL OR NOT isfinite(x))) = 0),
s AS (
  SELECT q.vec_id AS query_id, d.vec_id, CAST(list_sum(list_transform(list_zip(q.v, d.v), lambda z: z[1] * z[2])) AS BIGINT) AS score
  FROM v q JOIN v d ON q.vec_id != d.vec_id WHERE q.vec_id % {modulus} = 0),
r AS (SELECT *, row_number() OVER (PARTITION BY query_id ORDER BY score DESC, vec_id) AS rank FROM s)
SELECT query_id, CAST(rank AS INTEGER) AS rank, vec_id, score FROM r WHERE rank <= {k}"""
