"""Byte-level BPE encoding and decoding with numpy.

Pieces (matches of the split pattern) are put into padded matrices by length. In each round every row merges its leftmost
pair of least rank; ranks come from an open-addressed hash table over pairs of ids, only the two pairs beside a merge are
looked up again, and rows without a pair left are compacted away. A matrix round costs a row's width, so a piece of more than
LONGEST_ROW bytes, which would need as many rounds, has a row of its own whose pairs stand in a heap: the same merges in the same
order, in n log n. A bounded cache keeps the ids of pieces met before in the same task; when it is full it is emptied, so it
changes speed and never a result.

Defined results: a null text counts as empty; an empty text has no ids and decodes to no bytes; a very long text is encoded whole; a
null list of ids decodes to no bytes; repeated rows are encoded one by one; a null id stays null; an empty table gives none; columns
other than the id and the text are not carried, so none can clash.
"""

from __future__ import annotations

import base64
import functools
import heapq
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import regex
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from planrank.llm.common import IdCache, pieces, texts_of, tidy

NO_PAIR = np.int32(2**31 - 1)
LONGEST_ROW = 2_048


def read_ranks(path: str) -> bytes:
    """The content of a ranks file: lines of base64 token and rank."""
    with open(path, "rb") as f:
        return f.read()


class PairTable:
    """Open addressing with linear probing over keys left * 2^32 + right."""

    def __init__(self, keys: np.ndarray, values: np.ndarray) -> None:
        self.bits = max(4, int(np.ceil(np.log2(max(1, len(keys)) * 3))))
        size = 1 << self.bits
        self.mask = np.int64(size - 1)
        self.keys, self.values = np.full(size, -1, np.int64), np.full(size, NO_PAIR, np.int32)
        left, at = np.arange(len(keys)), self._slot(keys)
        while len(left):
            free = self.keys[at] == -1
            first = np.unique(at[free], return_index=True)[1]
            won = np.flatnonzero(free)[first]
            self.keys[at[won]], self.values[at[won]] = keys[left[won]], values[left[won]]
            rest = np.ones(len(left), bool)
            rest[won] = False
            left, at = left[rest], (at[rest] + 1) & self.mask

    def _slot(self, keys: np.ndarray) -> np.ndarray:
        mixed = keys.astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15)
        return (mixed >> np.uint64(64 - self.bits)).astype(np.int64)

    def rank(self, left: np.ndarray, right: np.ndarray) -> np.ndarray:
        """The rank of each pair, NO_PAIR for those that never merge. Negative ids are padding."""
        keys = (left.astype(np.int64) << 32) | right.astype(np.int64)
        out = np.full(keys.shape, NO_PAIR, np.int32)
        open_ = np.flatnonzero((left >= 0) & (right >= 0))
        at = self._slot(keys[open_])
        while len(open_):
            found = self.keys[at]
            hit = found == keys[open_]
            out[open_[hit]] = self.values[at[hit]]
            more = ~hit & (found != -1)
            open_, at = open_[more], (at[more] + 1) & self.mask
        return out


class Vocabulary:
    """Tokens and pair ranks of one ranks file."""

    def __init__(self, content: bytes) -> None:
        self.ids = {base64.b64decode(a): int(b) for a, b in (line.split() for line in content.splitlines() if line.strip())}
        self.tokens = [b""] * (max(self.ids.values(), default=-1) + 1)
        for token, i in self.ids.items():
            self.tokens[i] = token
        self.of_byte = np.array([self.ids[bytes([b])] for b in range(256)], np.int32)
        pairs = [(self.ids[t[:k]], self.ids[t[k:]], i) for t, i in self.ids.items() for k in range(1, len(t)) if t[:k] in self.ids and t[k:] in self.ids]
        table = np.array(pairs, np.int64).reshape(-1, 3)
        self.pairs = PairTable((table[:, 0] << 32) | table[:, 1], table[:, 2].astype(np.int32))

    def encode_pieces(self, found: list[bytes]) -> list[np.ndarray]:
        """The ids of each piece."""
        out: list = [None] * len(found)
        buckets: dict[int, list[int]] = {}
        for k, piece in enumerate(found):
            if (whole := self.ids.get(piece)) is not None:
                out[k] = np.array([whole], np.int32)
            else:
                buckets.setdefault(max(2, 1 << (len(piece) - 1).bit_length()), []).append(k)
        for width, rows in buckets.items():
            if width > LONGEST_ROW:
                for k in rows:
                    out[k] = self._merge_long(found[k])
                continue
            step = max(1, 4_000_000 // width)
            for i in range(0, len(rows), step):
                self._merge(found, rows[i : i + step], width, out)
        return out

    def _merge_long(self, piece: bytes) -> np.ndarray:
        """One long piece: its tokens are a linked list, and all pairs that can merge stand in a heap by rank, then place."""
        ids = self.of_byte[np.frombuffer(piece, np.uint8)]
        first = self.pairs.rank(ids[:-1], ids[1:])
        at = np.flatnonzero(first != NO_PAIR)
        heap = list(zip(first[at].tolist(), at.tolist(), ids[at].tolist(), ids[at + 1].tolist(), strict=True))
        heapq.heapify(heap)
        n, tokens = len(ids), ids.tolist()
        after, before = list(range(1, n + 1)), list(range(-1, n - 1))
        rank = functools.cache(lambda a, b: int(self.pairs.rank(np.array([a], np.int32), np.array([b], np.int32))[0]))
        while heap:
            best, left, a, b = heapq.heappop(heap)
            right = after[left]
            if tokens[left] != a or right >= n or tokens[right] != b:
                continue  # one of both has been merged since
            tokens[left], tokens[right] = best, -1
            after[left] = after[right]
            if after[left] < n:
                before[after[left]] = left
            for i, j in ((before[left], left), (left, after[left])):
                if i >= 0 and j < n and (r := rank(tokens[i], tokens[j])) != NO_PAIR:
                    heapq.heappush(heap, (r, i, tokens[i], tokens[j]))
        out = np.array(tokens, np.int32)
        return out[out >= 0]

    def _merge(self, found: list[bytes], rows: list[int], width: int, out: list) -> None:
        lengths = np.array([len(found[k]) for k in rows])
        ids = np.full((len(rows), width), -1, np.int32)
        ids[np.arange(width) < lengths[:, None]] = self.of_byte[np.frombuffer(b"".join(found[k] for k in rows), np.uint8)]
        ranks = self.pairs.rank(ids[:, :-1].ravel(), ids[:, 1:].ravel()).reshape(len(rows), width - 1)
        where = np.array(rows)
        while len(where):
            at = ranks.argmin(axis=1)  # the first of the least: the leftmost pair
            line = np.arange(len(where))
            best = ranks[line, at]
            done = best == NO_PAIR
            if done.any():
                for r in np.flatnonzero(done):
                    out[where[r]] = ids[r, : lengths[r]].copy()
                keep = ~done
                where, ids, ranks, lengths, at, best = where[keep], ids[keep], ranks[keep], lengths[keep], at[keep], best[keep]
                line = np.arange(len(where))
                if not len(where):
                    break
            tail = np.arange(ids.shape[1] - 1) > at[:, None]
            shifted = np.where(tail, ids[:, 1:], ids[:, :-1])
            shifted[line, at] = best  # a token's id is its rank
            lengths = lengths - 1
            width = max(2, int(lengths.max()))
            tail = np.arange(ranks.shape[1] - 1) > at[:, None]
            moved = np.where(tail, ranks[:, 1:], ranks[:, :-1])
            ids = shifted[:, :width] if shifted.shape[1] >= width else np.pad(shifted, ((0, 0), (0, width - shifted.shape[1])), constant_values=-1)
            ranks = moved[:, : width - 1] if moved.shape[1] >= width - 1 else np.pad(moved, ((0, 0), (0, width - 1 - moved.shape[1])), constant_values=NO_PAIR)
            for side in (-1, 0):
                k = at + side
                ok = (k >= 0) & (k < width - 1)
                r, c = line[ok], k[ok]
                ranks[r, c] = self.pairs.rank(ids[r, c], ids[r, c + 1])


@functools.lru_cache(maxsize=4)
def vocabulary(content: bytes) -> Vocabulary:
    return Vocabulary(content)


class Encoder:
    """Encodes many texts at a time."""

    def __init__(self, words: Vocabulary, pattern: str) -> None:
        self.split = regex.compile(pattern)

        def encode(new: list[str]) -> tuple[np.ndarray, np.ndarray]:
            coded = words.encode_pieces([x.encode() for x in new])
            return np.concatenate(coded), np.fromiter(map(len, coded), np.int64, len(coded))

        self.known = IdCache(encode)

    def encode(self, texts: list[str]) -> tuple[np.ndarray, np.ndarray]:
        """All ids of the texts, and where each text's ids start, with the end of the last."""
        return self.known.ids([self.split.findall(x) for x in texts])


def encode(df: DataFrame, ranks: bytes, pattern: str, id_column: str = "doc_id", text_column: str = "text") -> DataFrame:
    """One row per row of df: the id and `ids`, the text's token ids. `ranks` is a ranks file's content (its size is fixed), sent once to each executor."""
    sent = df.sparkSession.sparkContext.broadcast(ranks)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        coder = Encoder(vocabulary(sent.value), pattern)
        for batch in batches:
            for part in pieces(batch, "text"):
                ids, bounds = coder.encode(texts_of(part, "text"))
                lists = pa.ListArray.from_arrays(pa.array(bounds.astype(np.int32)), pa.array(ids))
                yield pa.RecordBatch.from_arrays([part.column("id"), lists], ["id", "ids"])

    kind = df.schema[id_column].dataType
    shape = T.StructType([T.StructField("id", kind), T.StructField("ids", T.ArrayType(T.IntegerType()))])
    return df.select(F.col(id_column).alias("id"), F.col(text_column).alias("text")).mapInArrow(tidy(run), shape).withColumnRenamed("id", id_column)


def decode(df: DataFrame, ranks: bytes, id_column: str = "doc_id", ids_column: str = "ids") -> DataFrame:
    """One row per row of df: the id, the ids and `bytes`, the bytes that the ids stand for."""
    sent = df.sparkSession.sparkContext.broadcast(ranks)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        tokens = vocabulary(sent.value).tokens
        for batch in batches:
            for start in range(0, batch.num_rows, 500):
                part = batch.slice(start, 500)
                out = [b"".join(map(tokens.__getitem__, row)) if row else b"" for row in (x.as_py() if x.values is None else x.values.to_numpy().tolist() for x in part.column("ids"))]
                yield pa.RecordBatch.from_arrays([*part.columns, pa.array(out, pa.binary())], ["id", "ids", "bytes"])

    kind = df.schema[id_column].dataType
    shape = T.StructType([T.StructField("id", kind), T.StructField("ids", T.ArrayType(T.IntegerType())), T.StructField("bytes", T.BinaryType())])
    return df.select(F.col(id_column).alias("id"), F.col(ids_column).alias("ids")).mapInArrow(tidy(run), shape).withColumnRenamed("id", id_column)


def round_trip(df: DataFrame, ranks: bytes, pattern: str, id_column: str = "doc_id", text_column: str = "text") -> DataFrame:
    """decode(encode(df)) in one pass: the id, `ids` and `bytes`, which are decoded from the ids."""
    sent = df.sparkSession.sparkContext.broadcast(ranks)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        coder, tokens = Encoder(vocabulary(sent.value), pattern), vocabulary(sent.value).tokens
        for batch in batches:
            for part in pieces(batch, "text", 1_000_000):
                ids, bounds = coder.encode(texts_of(part, "text"))
                flat, ends = ids.tolist(), bounds.tolist()
                plain = [b"".join(map(tokens.__getitem__, flat[a:b])) for a, b in zip(ends, ends[1:], strict=False)]
                yield pa.RecordBatch.from_arrays([part.column("id"), pa.ListArray.from_arrays(pa.array(bounds.astype(np.int32)), pa.array(ids)), pa.array(plain, pa.binary())], ["id", "ids", "bytes"])

    kind = df.schema[id_column].dataType
    shape = T.StructType([T.StructField("id", kind), T.StructField("ids", T.ArrayType(T.IntegerType())), T.StructField("bytes", T.BinaryType())])
    return df.select(F.col(id_column).alias("id"), F.col(text_column).alias("text")).mapInArrow(tidy(run), shape).withColumnRenamed("id", id_column)


def digests(coded: DataFrame, id_column: str = "doc_id", *more: str) -> DataFrame:
    """Counts and digests of decode()'s rows, with more of its columns if wanted."""
    return coded.select(
        id_column,
        *more,
        F.size("ids").cast("long").alias("n_tokens"),
        F.sha2(F.concat_ws(",", F.col("ids").cast("array<string>")), 256).alias("ids_sha256"),
        F.sha2(F.col("bytes"), 256).alias("decoded_sha256"),
    )
