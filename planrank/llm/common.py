"""Helpers that the operators of this subpackage share."""

from __future__ import annotations

import contextlib
import ctypes
import functools
import gc
import tempfile
import uuid
from collections.abc import Callable, Iterator
from itertools import accumulate, chain

import numpy as np
import pyarrow as pa
import pyarrow.compute  # noqa: F401
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def shared_dir(spark: SparkSession) -> str:
    """The folder that all executors see: spark.checkpoint.dir. Only a local master, whose executors are this process, may do without."""
    sc = spark.sparkContext
    if not sc.getCheckpointDir():
        named = spark.conf.get("spark.checkpoint.dir", None)
        if named is None and not sc.master.startswith("local"):
            raise ValueError("spark.checkpoint.dir has to name a folder that all executors see")
        sc.setCheckpointDir(named or tempfile.mkdtemp(prefix="planrank-"))
    return sc.getCheckpointDir()


def materialized(df: DataFrame) -> DataFrame:
    """Cuts the lineage by a checkpoint in the shared folder, so a lost executor costs no recomputation."""
    shared_dir(df.sparkSession)
    return df.checkpoint(eager=True)


def fresh(df: DataFrame, name: str) -> str:
    """The name, or one made from it, that no column of df has."""
    have = {c.lower() for c in df.columns}
    while name.lower() in have:
        name = f"_{name}"
    return name


def id_bucket(id_column: str, modulus: int) -> Column:
    """crc32 of the id's decimal text, reduced: the fold that decides which labels may be learnt from."""
    return F.crc32(F.col(id_column).cast("string").cast("binary")) % modulus


Batches = Iterator[pa.RecordBatch]


def tidy(run: Callable[[Batches], Batches]) -> Callable[[Batches], Batches]:
    """Gives memory back to the system when a task ends: workers outlive tasks and stages, and several share an executor's memory."""

    @functools.wraps(run)
    def wrapped(batches: Batches) -> Batches:
        try:
            yield from run(batches)
        finally:
            gc.collect()
            pa.default_memory_pool().release_unused()
            with contextlib.suppress(OSError, AttributeError):  # where there is no GNU C library
                ctypes.CDLL("libc.so.6").malloc_trim(0)

    return wrapped


def pieces(batch: pa.RecordBatch, column: str | int, most: int = 2_000_000) -> Iterator[pa.RecordBatch]:
    """Slices of a batch whose texts have `most` bytes or one row, so that memory follows neither batch nor document count."""
    lengths = pa.compute.binary_length(batch.column(column)).fill_null(0).to_numpy(zero_copy_only=False)
    ends = np.cumsum(lengths)
    start = 0
    while start < batch.num_rows:
        before = ends[start - 1] if start else 0
        stop = max(start + 1, int(np.searchsorted(ends, before + most, side="right")))
        yield batch.slice(start, stop - start)
        start = stop


def texts_of(batch: pa.RecordBatch, column: str | int) -> list[str]:
    """The texts, with an empty one for each null."""
    return [x or "" for x in batch.column(column).to_pylist()]


class _Known(dict):
    """Numbers pieces in the order in which they are first asked for."""

    def __init__(self) -> None:
        self.new: list[str] = []

    def __missing__(self, piece: str) -> int:
        self[piece] = number = len(self)
        self.new.append(piece)
        return number


class IdCache:
    """Token ids of pieces met before. `encode` gives the ids of new pieces, one after another, and their numbers of ids.

    When full it is emptied, so it changes speed only.
    """

    def __init__(self, encode: Callable[[list[str]], tuple[np.ndarray, np.ndarray]], most: int = 200_000, longest: int = 64) -> None:
        self.encode, self.most, self.longest = encode, most, longest
        self._forget()

    def _forget(self) -> None:
        self.known = _Known()
        self.flat, self.starts, self.sizes = np.empty(1 << 16, np.int32), np.empty(1 << 14, np.int64), np.empty(1 << 14, np.int64)
        self.used = 0

    def _add(self, new: list[str]) -> None:
        coded, sizes = self.encode(new)
        n, total = len(self.known) - len(new), len(coded)
        if self.used + total > len(self.flat):
            self.flat = np.resize(self.flat, 2 * (self.used + total))
        if n + len(new) > len(self.starts):
            self.starts, self.sizes = np.resize(self.starts, 2 * (n + len(new))), np.resize(self.sizes, 2 * (n + len(new)))
        self.flat[self.used : self.used + total] = coded
        self.sizes[n : n + len(new)] = sizes
        self.starts[n : n + len(new)] = self.used + np.cumsum(sizes) - sizes
        self.used += total

    def ids(self, found: list[list[str]]) -> tuple[np.ndarray, np.ndarray]:
        """All ids of lists of pieces, and where each list's ids start, with the end of the last."""
        if len(self.known) > self.most:
            self._forget()
        counts = np.fromiter(map(len, found), np.int64, len(found))
        at = np.fromiter(map(self.known.__getitem__, chain.from_iterable(found)), np.int64, int(counts.sum()))
        new, self.known.new = self.known.new, []
        if new:
            self._add(new)
        sizes = self.sizes[at]
        ends = np.cumsum(sizes)
        out = self.flat[np.repeat(self.starts[at] - (ends - sizes), sizes) + np.arange(int(ends[-1]) if len(ends) else 0)]
        bounds = np.concatenate([[0], ends])[np.concatenate([[0], np.cumsum(counts)])]
        if new and max(map(len, new)) > self.longest:  # few and large: not worth keeping
            self._forget()
        return out, bounds


#: A classifier learns from so many labelled texts at most, and from no more than so many bytes in all.
SAMPLE_ROWS = 8_000
SAMPLE_BYTES = 128_000_000


def labelled_sample(docs: DataFrame, labels: DataFrame, label_column: str, learnable: Column, rows: int = SAMPLE_ROWS, most: int = SAMPLE_BYTES, id_column: str = "doc_id", text_column: str = "text") -> list[tuple[str, int]]:
    """(text, label) of labelled documents, the first by a hash of their id, each whole text once: `rows` of them, or as many as have `most` bytes.

    Texts of any length are taken; where `most` is reached, the sample ends, whatever the length of what comes next. Ids with contradictory or
    null labels are left out, and of rows that share an id one is taken, by the hash of its text.
    """
    known = labels.where(learnable & F.col(label_column).isin(0, 1)).groupBy(F.col(id_column).alias("id")).agg(F.min(label_column).alias("y"), F.max(label_column).alias("y_most"))
    order = (F.xxhash64("id"), F.col("id"))
    few = known.where("y = y_most").select("id", "y").orderBy(*order).limit(rows)
    texts = docs.where(F.length(text_column) > 0).select(F.col(id_column).alias("id"), F.col(text_column).alias("text")).join(F.broadcast(few), "id")
    one = materialized(texts.groupBy("id", "y").agg(F.min_by("text", F.xxhash64("text")).alias("text")))
    sizes = one.select("id", F.octet_length("text").alias("n")).orderBy(*order).collect()  # `rows` at most
    whole = list(accumulate(r["n"] for r in sizes))
    first = [r["id"] for r, n in zip(sizes, whole, strict=True) if n <= most]
    found = (one if len(first) == len(sizes) else one.where(F.col("id").isin(first))).select("text", "y", "id").toArrow()
    once: dict[str, tuple[int, int]] = {}
    for text, y, i in zip(found["text"].to_pylist(), found["y"].to_pylist(), found["id"].to_pylist(), strict=True):
        if text not in once or i < once[text][1]:
            once[text] = (int(y), i)
    return [(t, y) for t, (y, i) in sorted(once.items(), key=lambda x: (x[1][1], x[0]))]


def sigmoid(x: np.ndarray) -> np.ndarray:
    return 1 / (1 + np.exp(-np.clip(x, -40, 40)))


def with_column(df: DataFrame, text_column: str, name: str, kind: T.DataType, values) -> DataFrame:  # noqa: ANN001
    """df and one more column, which values(texts) gives for a list of whole texts. Runs in slices of bounded bytes; a column of that name is replaced."""
    names = [c for c in df.columns if c != name]
    place = names.index(text_column)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in pieces(batch, place):
                yield pa.RecordBatch.from_arrays([*part.columns, pa.array(values(texts_of(part, place)))], [*part.schema.names, name])

    return df.select(*names).mapInArrow(tidy(run), T.StructType([*df.select(*names).schema.fields, T.StructField(name, kind)]))


def scored(df: DataFrame, score, id_column: str = "doc_id", text_column: str = "text") -> DataFrame:  # noqa: ANN001
    """The id and `score` of every row."""
    return with_column(df.select(id_column, text_column), text_column, "score", T.DoubleType(), score).select(id_column, "score")


class Folder:
    """A new folder beside the checkpoints, which can be removed again."""

    def __init__(self, spark: SparkSession, name: str) -> None:
        self.spark, self.path = spark, f"{shared_dir(spark)}/{name}-{uuid.uuid4().hex}"

    def remove(self) -> None:
        path = self.spark.sparkContext._jvm.org.apache.hadoop.fs.Path(self.path)
        path.getFileSystem(self.spark.sparkContext._jsc.hadoopConfiguration()).delete(path, True)
