"""Near-duplicate documents by a chosen-path set similarity join.

A document is a set of word shingles. Equal sets are put together first, by digest. Each distinct set gets SLOTS minwise tokens.
In every one of several independent trees a set walks down from the root: a node chooses one of the slots, sometimes two, by its
own hash, and a set goes on to the child named by its token in each chosen slot. Two sets of similarity s stay together at a
choice with probability s, and a node makes 1 / THRESHOLD choices on average, so that similar pairs survive any number of levels.
The levels follow the number of sets, so that unrelated sets seldom share a node at the end; the trees follow the recall wanted.

Paths depend on a set alone, so they need no exchange of data: one shuffle brings the members of each final node together. Small
nodes are compared exhaustively on one byte of each token. In larger nodes one member at a time leads: all that resemble it are
tied to it, and those that are nearly its equal need not lead themselves. By the triangle inequality of Jaccard distance, a set
that is linked to such a follower resembles the leader enough to be tied to it too. The ties of a node are at most its members
less one. Followers are already left behind before the shuffle, where many rows of a node come from one task, and a node of any
size passes through a task in parts of which only leaders are kept. A node that has left followers behind is led whatever its size
is then, as its leaders stand for them.

Sets tied to one another, over all trees, form clusters. The documents of clusters are read again, and their full sets are compared,
which alone makes links. Every cluster is dealt out in blocks of BLOCK_BYTES of sets, most of them in one; see verified_links().

Defined results: a text without words has an empty set, is linked with nothing and is its own component; a null text likewise; a very
long text is one set like any other; rows with equal ids are one document that
has the links of all its rows, and stay or go together; a row with a null id is linked with nothing, and its component is null; of
equal sets the least id stays; an empty table gives an empty result; near_duplicates() doesn't carry other columns, without_copies()
carries all, whatever their names.
"""

from __future__ import annotations

import hashlib
import math
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute  # noqa: F401
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from planrank.llm.common import Folder, materialized, pieces, texts_of, tidy

SLOTS = 64
THRESHOLD = 0.8
RECALL = 0.99999
SMALL_NODE = 16
COMBINED_NODE = 64
LARGEST_NODE = 20_000
#: Of SLOTS tokens, as many agree in all but 4.2 of a million pairs of similarity 0.8; in all but 5.7 of ten thousand pairs of similarity 0.6, which
#: only sets linked to a follower at the far end have; and with as many the similarity is over 0.8 as a rule.
LINKED_TOKENS, NEAR_TOKENS, SAME_TOKENS = 36, 26, 58
#: A follower has at least this share of its leader's size. Leaders of two linked followers differ by 0.9 * 0.8 * 0.9 at most, which the loose bar of 0.6 lets pass.
SAME_SIZE = 0.9
#: The same where leaders of several tasks meet, which stand for followers already: only what is all but equal to another leader ends there.
EQUAL_TOKENS, EQUAL_SIZE = SLOTS, 0.98
MOST_TREES = 200
#: Bytes of sets, at 8 a shingle and some for the row, that are compared with one another at a time; or so many sets, where these are more.
BLOCK_BYTES, ROW_BYTES, BLOCK_SETS = 65_536, 64, 16
#: Members of a cluster that stand in each of its blocks.
PIVOTS = 4
#: Links between so few ids are followed to their ends in one task, which holds some hundred bytes a link.
FEW_LINKS = 1_000_000
BROADCAST_BYTES = 32_000_000
SLICE_BYTES = 500_000
_M1, _M2, _BASE = np.uint64(0xBF58476D1CE4E5B9), np.uint64(0x94D049BB133111EB), 0x9E3779B97F4A7C15
_SPACE = np.zeros(256, bool)
_SPACE[[32, 9, 10, 11, 12, 13]] = True


def _mix(x: np.ndarray) -> np.ndarray:
    x = (x ^ (x >> np.uint64(30))) * _M1
    x = (x ^ (x >> np.uint64(27))) * _M2
    return x ^ (x >> np.uint64(31))


_powers = np.ones(1, np.uint64), np.ones(1, np.uint64)


def _power_table(n: int) -> tuple[np.ndarray, np.ndarray]:
    """Powers of the base of the rolling hash and of its inverse, modulo 2^64."""
    global _powers
    if len(_powers[0]) < n:
        size, inverse = 1 << n.bit_length(), pow(_BASE, -1, 1 << 64)
        _powers = tuple(np.cumprod(np.concatenate([np.ones(1, np.uint64), np.full(size, b, np.uint64)]), dtype=np.uint64) for b in (_BASE, inverse))
    return _powers


def shingle_sets(texts: list[str], words: int) -> list[np.ndarray]:
    """The sorted 64-bit hashes of each text's distinct shingles. Words are what white space parts, with A-Z in small letters."""
    raw = [x.encode("utf-8", "surrogatepass").lower() for x in texts]
    data = np.frombuffer(b" ".join([*raw, b""]), np.uint8)
    if not len(data):
        return [np.empty(0, np.uint64) for _ in texts]
    power, inverse = _power_table(len(data) + 1)
    solid = ~_SPACE[data]
    edge = np.diff(np.concatenate([[False], solid, [False]]).astype(np.int8))
    start, stop = np.flatnonzero(edge == 1), np.flatnonzero(edge == -1)
    total = np.concatenate([np.zeros(1, np.uint64), np.cumsum((data.astype(np.uint64) + np.uint64(1)) * power[: len(data)], dtype=np.uint64)])
    word = _mix((total[stop] - total[start]) * inverse[start] + (stop - start).astype(np.uint64))
    ends = np.cumsum([len(x) + 1 for x in raw])
    bounds = np.concatenate([[0], np.searchsorted(start, ends)])
    runs = np.zeros(max(0, len(word) - words + 1), np.uint64)
    for k in range(words):
        runs = _mix(runs * np.uint64(_BASE) + word[k : k + len(runs)])
    out = []
    for a, b in zip(bounds[:-1].tolist(), bounds[1:].tolist(), strict=True):
        if b - a >= words:
            out.append(np.unique(runs[a : b - words + 1]))
        elif b > a:
            h = np.array([b - a], np.uint64)
            for w in word[a:b]:
                h = _mix(h * np.uint64(_BASE) + w)
            out.append(h)
        else:
            out.append(np.empty(0, np.uint64))
    return out


_rng = np.random.default_rng(20_231)
_MULTIPLIERS = _rng.integers(0, 1 << 63, SLOTS, dtype=np.uint64) * np.uint64(2) + np.uint64(1)
_OFFSETS = _rng.integers(0, 1 << 63, SLOTS, dtype=np.uint64)


def tokens_of(hashes: np.ndarray) -> np.ndarray:
    """SLOTS minwise tokens of one set that isn't empty."""
    least = np.full(SLOTS, np.iinfo(np.uint64).max, np.uint64)
    for k in range(0, len(hashes), 4096):
        np.minimum(least, (hashes[None, k : k + 4096] * _MULTIPLIERS[:, None] + _OFFSETS[:, None]).min(axis=1), out=least)
    return (_mix(least) >> np.uint64(32)).astype(np.uint32)


def _survival(levels: int, equal: float) -> float:
    """Chance that a pair with this share of equal tokens shares a node at the end of one tree."""
    two = 1 / THRESHOLD - 1  # a node's chance of a second choice
    lost = 0.0
    for _ in range(levels):
        one = 1 - equal + equal * lost
        lost = (1 - two) * one + two * one * one
    return 1 - lost


def missed(levels: int, trees: int) -> float:
    """Share of the pairs at the threshold that share no node or have too few equal tokens for a tie.

    All trees draw on the same tokens, so this is the average over the binomial number of equal ones.
    """
    chance = [math.comb(SLOTS, m) * THRESHOLD**m * (1 - THRESHOLD) ** (SLOTS - m) for m in range(SLOTS + 1)]
    return sum(c * (1.0 if m < LINKED_TOKENS else (1 - _survival(levels, m / SLOTS)) ** trees) for m, c in enumerate(chance))


def plan_trees(sets: int, recall: float = RECALL) -> tuple[int, int]:
    """Levels, so that unrelated sets seldom meet, and trees, so that pairs at the threshold meet with the recall wanted."""
    levels, trees = max(2, math.ceil(math.log(max(sets, 2) / 8) / math.log(200))), 1
    while missed(levels, trees) > 1 - recall:
        trees += 1
        if trees > MOST_TREES:
            raise ValueError(f"{SLOTS} tokens don't give a recall of {recall}")
    return levels, trees


def paths(tokens: np.ndarray, tree: int, levels: int) -> tuple[np.ndarray, np.ndarray]:
    """Rows of tokens, and the final nodes of one tree that they reach."""
    row = np.arange(len(tokens))
    node = _mix(np.full(len(tokens), tree + 1, np.uint64) * np.uint64(_BASE))
    limit = np.uint64(int((1 / THRESHOLD - 1) * 2**32))
    for _ in range(levels):
        draw = _mix(node + np.uint64(0x632BE59BD9B4E019))
        first = (draw % np.uint64(SLOTS)).astype(np.int64)
        second = (first + 1 + ((draw >> np.uint64(8)) % np.uint64(SLOTS - 1)).astype(np.int64)) % SLOTS
        twice = np.flatnonzero((draw >> np.uint64(32)) < limit)
        at, slot, parent = np.concatenate([row, row[twice]]), np.concatenate([first, second[twice]]), np.concatenate([node, node[twice]])
        node = _mix(_mix(parent ^ (slot.astype(np.uint64) + np.uint64(1)) * np.uint64(_BASE)) + tokens[at, slot].astype(np.uint64))
        row = at
    return row, node


def _runs(batches: Iterator[pa.RecordBatch], key: str) -> Iterator[tuple[pa.Table, np.ndarray]]:
    """Batches cut so that rows of one key, which follow one another, are never parted: a batch and where its keys begin and end."""
    rest: pa.Table | None = None
    for batch in batches:
        part = pa.Table.from_batches([batch])
        rest = part if rest is None else pa.concat_tables([rest, part])
        keys = rest.column(key).to_numpy()
        if len(keys) and keys[0] != keys[-1]:
            last = int(np.flatnonzero(keys != keys[-1])[-1]) + 1
            yield rest.slice(0, last).combine_chunks(), np.concatenate([[0], np.flatnonzero(np.diff(keys[:last])) + 1, [last]])
            rest = rest.slice(last)
    if rest is not None and rest.num_rows:
        keys = rest.column(key).to_numpy()
        yield rest.combine_chunks(), np.concatenate([[0], np.flatnonzero(np.diff(keys)) + 1, [len(keys)]])


def _matrix(column: pa.ChunkedArray, width: int) -> np.ndarray:
    return np.frombuffer(b"".join(column.to_pylist()), np.uint8).reshape(-1, width)


def _small_ties(marks: np.ndarray, sizes: np.ndarray, start: np.ndarray, count: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Ties within many small nodes at once: all pairs are compared, and a forest of those that resemble one another is kept."""
    of = np.repeat(np.arange(len(start)), count)
    row = np.arange(len(of)) - np.repeat(np.cumsum(count) - count, count) + start[of]
    later = np.repeat(start + count, count) - row - 1
    left = np.repeat(row, later)
    right = np.arange(len(left)) - np.repeat(np.cumsum(later) - later, later) + left + 1
    ok = np.minimum(sizes[left], sizes[right]) >= THRESHOLD * np.maximum(sizes[left], sizes[right])
    left, right = left[ok], right[ok]
    keep = np.zeros(len(left), bool)
    for k in range(0, len(left), 200_000):
        keep[k : k + 200_000] = (marks[left[k : k + 200_000]] == marks[right[k : k + 200_000]]).sum(axis=1) >= LINKED_TOKENS
    left, right = left[keep], right[keep]
    parent: dict[int, int] = {}

    def root(x: int) -> int:
        while (up := parent.get(x, x)) != x:
            x = up
        return x

    out = []
    for k, (a, b) in enumerate(zip(left.tolist(), right.tolist(), strict=True)):
        a, b = root(a), root(b)
        if a != b:
            parent[max(a, b)] = min(a, b)
            out.append(k)
    return left[out], right[out]


def _large_ties(marks: np.ndarray, sizes: np.ndarray, label: np.ndarray | None = None, same: int = SAME_TOKENS, even: float = SAME_SIZE) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Ties within one node, by leaders; which members lead, and labels of what is tied. Members that share a label already aren't tied again."""
    n = len(marks)
    label, follows = np.arange(n) if label is None else label, np.zeros(n, bool)
    left, right = [], []
    for k in range(n):
        if follows[k]:
            continue
        agree = (marks == marks[k]).sum(axis=1)
        less, more = np.minimum(sizes, sizes[k]), np.maximum(sizes, sizes[k])
        near = np.flatnonzero((agree >= NEAR_TOKENS) & (less >= (2 * THRESHOLD - 1) * more))
        followers = (agree >= same) & (less >= even * more)
        followers[: k + 1] = False
        follows |= followers
        labels, first = np.unique(label[near], return_index=True)
        other = labels != label[k]
        if other.any():
            left += [k] * int(other.sum())
            right += near[first[other]].tolist()
            label[np.isin(label, labels)] = label[k]
    return np.array(left, np.int64), np.array(right, np.int64), np.flatnonzero(~follows), label


def _in_parts(ids: np.ndarray, sizes: np.ndarray, marks: np.ndarray, most: int = LARGEST_NODE, same: int = SAME_TOKENS, even: float = SAME_SIZE) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Ties of one node as pairs of ids, and the rows that lead; `most` rows and the leaders so far are held against one another."""
    lead, tied, u, v = np.empty(0, np.int64), np.empty(0, np.int64), [], []
    for k in range(0, len(ids), most):
        new = np.arange(k, min(k + most, len(ids)))
        at = np.concatenate([lead, new])
        a, b, first, label = _large_ties(marks[at], sizes[at], np.concatenate([tied, new]), same, even)
        u.append(ids[at[a]])
        v.append(ids[at[b]])
        lead, tied = at[first], label[first]
    return np.concatenate(u), np.concatenate(v), lead


def _walk(batches: Iterator[pa.RecordBatch], levels: int, trees: int, combined: int = COMBINED_NODE) -> Iterator[pa.RecordBatch]:
    """node, id, n and marks of each final node of each set. Where a node has many rows here, its ties are made here: rows of node, id and tie; followers end here."""
    for batch in batches:
        tokens = np.frombuffer(b"".join(batch.column("tokens").to_pylist()), np.uint32).reshape(-1, SLOTS)
        marks = (tokens & 255).astype(np.uint8)
        packed = pa.array([x.tobytes() for x in marks], pa.binary())
        ids, sizes = batch.column("id").to_numpy(), batch.column("n").to_numpy()
        for tree in range(trees):
            row, node = paths(tokens, tree, levels)
            order = np.argsort(node, kind="stable")
            row, node = row[order], node[order]
            edges = np.concatenate([[0], np.flatnonzero(np.diff(node)) + 1, [len(node)]])
            keep = np.ones(len(node), bool)
            for k in np.flatnonzero(np.diff(edges) > combined).tolist():
                a, b = int(edges[k]), int(edges[k + 1])
                u, v, lead = _in_parts(ids[row[a:b]], sizes[row[a:b]], marks[row[a:b]])
                keep[a:b] = False
                keep[a + lead] = True
                yield pa.RecordBatch.from_arrays([pa.array(np.full(len(u), node[a]).view(np.int64)), pa.array(u), pa.nulls(len(u), pa.int64()), pa.nulls(len(u), pa.binary()), pa.array(v)], ["node", "id", "n", "marks", "tie"])
            at = pa.array(row[keep])
            yield pa.RecordBatch.from_arrays([pa.array(node[keep].view(np.int64)), batch.column("id").take(at), batch.column("n").take(at), packed.take(at), pa.nulls(len(at), pa.int64())], ["node", "id", "n", "marks", "tie"])


def _ties(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for table, _ in _runs(batches, "node"):
        made = table.filter(pa.compute.is_valid(table.column("tie")))
        u, v = [made.column("id").to_numpy()], [made.column("tie").to_numpy()]
        rest = table.filter(pa.compute.is_null(table.column("tie")))
        if rest.num_rows:
            ids, sizes, node = rest.column("id").to_numpy(), rest.column("n").to_numpy(), rest.column("node").to_numpy()
            marks = _matrix(rest.column("marks"), SLOTS)
            edges = np.concatenate([[0], np.flatnonzero(np.diff(node)) + 1, [len(node)]])
            count = np.diff(edges)
            shrunk = np.isin(node[edges[:-1]], made.column("node").to_numpy())  # some of these rows stand for followers
            small = np.flatnonzero((count > 1) & (count <= SMALL_NODE) & ~shrunk)
            for k in range(0, len(small), 20_000):
                some = small[k : k + 20_000]
                a, b = _small_ties(marks, sizes, edges[some], count[some])
                u.append(ids[a])
                v.append(ids[b])
            for k in np.flatnonzero((count > SMALL_NODE) | (shrunk & (count > 1))).tolist():
                bars = (EQUAL_TOKENS, EQUAL_SIZE) if shrunk[k] else (SAME_TOKENS, SAME_SIZE)
                a, b, _ = _in_parts(ids[edges[k] : edges[k + 1]], sizes[edges[k] : edges[k + 1]], marks[edges[k] : edges[k + 1]], LARGEST_NODE, *bars)
                u.append(a)
                v.append(b)
        yield pa.RecordBatch.from_arrays([pa.array(np.concatenate(u)), pa.array(np.concatenate(v))], ["u", "v"])


def least_reachable(u: np.ndarray, v: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """All ids in the links, and the least id that each reaches."""
    ids, at = np.unique(np.concatenate([u, v]), return_inverse=True)
    a, b, label = at[: len(u)], at[len(u) :], np.arange(len(ids))
    while len(a):
        high, low = np.maximum(label[a], label[b]), np.minimum(label[a], label[b])
        open_ = high != low
        a, b, high, low = a[open_], b[open_], high[open_], low[open_]
        np.minimum.at(label, high, low)
        while (label[label] != label).any():
            label = label[label]
    return ids, ids[label]


def _least_reachable(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    table = [(b.column("u").to_numpy(), b.column("v").to_numpy()) for b in batches]
    if table:
        ids, label = least_reachable(*(np.concatenate(x) for x in zip(*table, strict=True)))
        yield pa.RecordBatch.from_arrays([pa.array(ids), pa.array(label)], ["id", "label"])


def components(edges: DataFrame, few: int = FEW_LINKS) -> DataFrame:
    """(id, label) of every id in edges (u, v): the smallest id of its component.

    Each round maps an id to the least among it and its neighbours, follows these maps to their ends by doubling, and maps the edges
    along. What remains of an end is smaller than all its neighbours, so ids at least halve each round. All steps are joins and partial
    aggregates; nothing goes to the driver but the number of edges left. Once that is `few` at most, one task follows them to their ends.

    Steps are written to the shared folder and read again: a checkpoint keeps the size that Spark guesses for a join, the product of
    both sides, and a map joined with itself again and again makes that number as long as the driver's memory.
    """
    folder, steps = Folder(edges.sparkSession, "components"), iter(range(1_000_000))

    def kept(df: DataFrame) -> DataFrame:
        path = f"{folder.path}/{next(steps)}"
        df.write.parquet(path)
        return df.sparkSession.read.schema(df.schema).parquet(path)

    def moved(label: DataFrame | None, step: DataFrame) -> DataFrame:
        """Labels so far, mapped on."""
        if label is None:
            return step.select(F.col("u").alias("id"), F.col("p").alias("label"))
        return label.join(step.select(F.col("u").alias("label"), F.col("p").alias("q")), "label", "left").select("id", F.coalesce("q", "label").alias("label"))

    try:
        left = kept(edges.select(F.greatest("u", "v").alias("u"), F.least("u", "v").alias("v")).where("u > v").distinct())
        label: DataFrame | None = None
        while left.count() > few:
            both = left.unionByName(left.select(F.col("v").alias("u"), F.col("u").alias("v")))
            step = kept(both.groupBy("u").agg(F.min("v").alias("v")).select("u", F.least("u", "v").alias("p")))
            jumped = True
            while jumped:
                jump = kept(step.join(step.select(F.col("u").alias("p"), F.col("p").alias("q")), "p").select("u", F.col("q").alias("p"), (F.col("q") != F.col("p")).alias("moved")))
                jumped = not jump.where("moved").isEmpty()
                step = jump.drop("moved")
            ends = step.select(F.col("u").alias("v"), F.col("p").alias("q"))
            left = kept(left.join(step, "u").join(ends, "v").select(F.greatest("p", "q").alias("u"), F.least("p", "q").alias("v")).where("u > v").distinct())
            label = kept(moved(label, step))
        last = left.repartition(1).mapInArrow(tidy(_least_reachable), "u long, p long")
        return materialized(moved(label, kept(last)))
    finally:
        folder.remove()


def exact_links(ids: np.ndarray, sets: list[np.ndarray], percent: int = 80) -> tuple[np.ndarray, np.ndarray]:
    """A forest of the links 100 * intersection >= percent * union among these sets, by breadth-first search.

    A set that is found is compared with those not found yet, so members of a dense cluster are each compared a few times only.
    """
    size = np.array([len(x) for x in sets])
    start = np.cumsum(size) - size
    flat = np.concatenate(sets)
    free = np.ones(len(ids), bool)
    left, right = [], []
    for first in np.argsort(-size, kind="stable").tolist():
        if not free[first]:
            continue
        free[first] = False
        queue = [first]
        while queue:
            k = queue.pop()
            rest = np.flatnonzero(free)
            rest = rest[100 * np.minimum(size[rest], size[k]) >= percent * np.maximum(size[rest], size[k])]
            for some in np.array_split(rest, max(1, int(size[rest].sum()) // 2_000_000 + 1)):
                if not len(some):
                    continue
                ends = np.cumsum(size[some])
                other = flat[np.repeat(start[some] - (ends - size[some]), size[some]) + np.arange(ends[-1])]
                at = np.minimum(np.searchsorted(sets[k], other), len(sets[k]) - 1)
                common = np.add.reduceat((sets[k][at] == other).astype(np.int64), ends - size[some])
                linked = some[100 * common >= percent * (size[some] + size[k] - common)]
                free[linked] = False
                queue += linked.tolist()
                left += [k] * len(linked)
                right += linked.tolist()
    return ids[np.array(left, np.int64)], ids[np.array(right, np.int64)]


def _exact(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for table, edges in _runs(batches, "block"):
        ids, raw = table.column("id").to_numpy(), table.column("hashes").to_pylist()
        for a, b in zip(edges[:-1].tolist(), edges[1:].tolist(), strict=True):
            if b - a > 1:
                u, v = exact_links(ids[a:b], [np.frombuffer(x, np.uint64) for x in raw[a:b]])
                yield pa.RecordBatch.from_arrays([pa.array(u), pa.array(v)], ["u", "v"])


def sketches(df: DataFrame, words: int, id_column: str, text_column: str) -> DataFrame:
    """id, n (shingles), digest (of the set) and tokens of every row."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in pieces(batch, "text", SLICE_BYTES):
                sets = shingle_sets(texts_of(part, "text"), words)
                digest = [hashlib.blake2b(x.tobytes(), digest_size=16).digest() for x in sets]
                tokens = [tokens_of(x).tobytes() if len(x) else b"" for x in sets]
                yield pa.RecordBatch.from_arrays([part.column("id"), pa.array(list(map(len, sets)), pa.int64()), pa.array(digest, pa.binary()), pa.array(tokens, pa.binary())], ["id", "n", "digest", "tokens"])

    return df.select(F.col(id_column).cast("long").alias("id"), F.col(text_column).alias("text")).mapInArrow(tidy(run), "id long, n long, digest binary, tokens binary")


def full_sets(df: DataFrame, words: int, id_column: str, text_column: str, clusters: DataFrame, most: int = BROADCAST_BYTES) -> DataFrame:
    """id, cluster, blocks, pivots and hashes of the rows whose (id, digest) is in clusters. Few clusters are broadcast; else both sides are shuffled."""
    keep = ["id", "cluster", "blocks", "pivots", "digest"]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in pieces(batch, "text", SLICE_BYTES):
                sets = shingle_sets(texts_of(part, "text"), words)
                digest = [hashlib.blake2b(x.tobytes(), digest_size=16).digest() for x in sets]
                yield pa.RecordBatch.from_arrays([*(part.column(c) for c in keep), pa.array(digest, pa.binary()), pa.array([x.tobytes() for x in sets], pa.binary())], [*keep, "own", "hashes"])

    few = clusters.count() * 96 <= most
    docs = df.select(F.col(id_column).cast("long").alias("id"), F.col(text_column).alias("text"))
    joined = docs.join(F.broadcast(clusters) if few else clusters, "id").select("text", *keep)
    rows = joined.mapInArrow(tidy(run), "id long, cluster long, blocks long, pivots array<long>, digest binary, own binary, hashes binary")
    return rows.where("digest = own").drop("digest", "own")


def _parts(size: Column, sets: Column, most: int) -> Column:
    """In how many parts so many sets of so many bytes are dealt out."""
    return F.ceil(F.greatest(F.lit(1.0), F.least(size / most, sets / BLOCK_SETS))).cast("long")


def _with_cluster(rows: DataFrame, about: DataFrame, how: str = "inner", most: int = BROADCAST_BYTES) -> DataFrame:
    """rows with what is known about their cluster, a row each. That is written first: if it is small it is broadcast, and else a cluster that is large is a skewed partition of `rows` alone."""
    about = materialized(about)
    return rows.join(F.broadcast(about) if about.count() * 128 <= most else about, "cluster", how)


def in_blocks(members: DataFrame, most: int = BLOCK_BYTES) -> DataFrame:
    """members (id, digest, n, cluster) with `blocks`, how many blocks the cluster is dealt out in, and its `pivots`, the least ids by several hashes."""
    pivots = [F.min(F.struct(F.xxhash64("id", F.lit(k)), "id"))["id"] for k in range(PIVOTS)]
    sized = members.groupBy("cluster").agg(_parts(F.sum(F.col("n") * 8 + ROW_BYTES), F.count("*"), most).alias("blocks"), F.array_distinct(F.array(*pivots)).alias("pivots"))
    return _with_cluster(members, sized.where("blocks > 1"), "left").select("id", "digest", "cluster", F.coalesce("blocks", F.lit(1).cast("long")).alias("blocks"), "pivots")


def _links(sets: DataFrame) -> DataFrame:
    """Links among the sets of each block, a block in a task."""
    return sets.select("block", "id", "hashes").repartition("block").sortWithinPartitions("block", "id").mapInArrow(tidy(_exact), "u long, v long")


def verified_links(sets: DataFrame, most: int = BLOCK_BYTES) -> DataFrame:
    """Links within clusters (id, cluster, blocks, pivots, hashes): as many as join what is linked.

    First, blocks are compared within themselves, each with the cluster's pivots among them. In a cluster of one block that is all. In
    others, the largest component so far needs no links among itself, so then only what is outside it, in chunks, is compared with
    every block.
    """
    block = lambda df, *more: df.withColumn("block", F.xxhash64("cluster", *more))
    every = F.explode(F.sequence(F.lit(0).cast("long"), F.col("blocks") - 1))
    rows = sets.withColumn("b", F.pmod(F.xxhash64("id"), F.col("blocks"))).withColumn("leads", F.coalesce(F.array_contains("pivots", F.col("id")), F.lit(False))).drop("pivots")
    parted = rows.where("blocks > 1")
    pivots = parted.where("leads").withColumn("b", every)
    first = materialized(_links(block(rows.where("not leads").unionByName(pivots), "b")))
    if parted.isEmpty():
        return first
    label = components(first.join(parted.select(F.col("id").alias("u")).distinct(), "u", "left_semi"))
    told = parted.join(label, "id", "left")
    largest = told.where("label is not null").groupBy("cluster", "label").agg(F.count("*").alias("n")).groupBy("cluster").agg(F.max(F.struct("n", "label"))["label"].alias("main"))
    others = materialized(_with_cluster(told, largest, "left").where("label is null or main is null or label != main").drop("label", "main"))
    chunks = others.groupBy("cluster").agg(_parts(F.sum(F.length("hashes") + ROW_BYTES), F.count("*"), most).alias("chunks"))
    chunks = materialized(chunks)
    dealt = _with_cluster(others, chunks).withColumn("chunk", F.pmod(F.xxhash64("id", F.lit(1)), F.col("chunks"))).withColumn("b", every)
    against = _with_cluster(parted, chunks).withColumn("chunk", F.explode(F.sequence(F.lit(0).cast("long"), F.col("chunks") - 1)))
    return first.unionByName(_links(block(dealt.unionByName(against), "b", "chunk")))


def near_duplicates(df: DataFrame, words: int = 5, id_column: str = "doc_id", text_column: str = "text", recall: float = RECALL, block: int = BLOCK_BYTES) -> DataFrame:
    """One row per row of df: id, n_shingles, component_id and kept."""
    rows = materialized(sketches(df, words, id_column, text_column))
    solid = rows.where("n > 0 and id is not null")
    distinct = materialized(solid.groupBy("digest").agg(F.min(F.struct("id", "n", "tokens")).alias("s")).select("digest", "s.*"))
    levels, trees = plan_trees(distinct.count(), recall)
    nodes = distinct.select("id", "n", "tokens").mapInArrow(tidy(lambda batches: _walk(batches, levels, trees)), "node long, id long, n long, marks binary, tie long")
    ties = nodes.repartition("node").sortWithinPartitions("node").mapInArrow(tidy(_ties), "u long, v long").distinct()
    clusters = components(ties).select("id", F.col("label").alias("cluster"))
    chosen = materialized(in_blocks(clusters.join(distinct.select("id", "digest", "n"), "id"), block))
    links = verified_links(materialized(full_sets(df, words, id_column, text_column, chosen)), block)
    repeated = solid.groupBy("id").agg(F.count_distinct("digest").alias("sets")).where("sets > 1").select("id")
    same = solid.join(repeated, "id", "left_semi").join(distinct.select("digest", F.col("id").alias("v")), "digest").select(F.col("id").alias("u"), "v")
    found = components(links.unionByName(same))
    named = rows.join(distinct.select("digest", F.col("id").alias("first")), "digest", "left")
    out = named.join(found.select(F.col("id").alias("first"), "label"), "first", "left")
    component = F.when(F.col("id").isNotNull(), F.when(F.col("n") > 0, F.coalesce("label", "first")).otherwise(F.col("id")))
    out = out.select(F.col("id").alias(id_column), F.col("n").alias("n_shingles"), component.alias("component_id"))
    return out.withColumn("kept", F.coalesce(F.col(id_column) == F.col("component_id"), F.lit(True)))


def without_copies(df: DataFrame, words: int = 5, id_column: str = "doc_id", text_column: str = "text", most: int = BROADCAST_BYTES) -> DataFrame:
    """The rows of df whose document is the first of its component, with all columns."""
    near = near_duplicates(df, words, id_column, text_column)
    gone = materialized(near.where("not kept").select(id_column).distinct())
    return df.join(F.broadcast(gone) if gone.count() * 16 <= most else gone, id_column, "left_anti").select(df.columns)
