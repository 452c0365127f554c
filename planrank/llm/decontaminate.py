"""Benchmark decontamination with one Aho-Corasick automaton.

Texts are normalised to lower-cased words joined by single blanks. Every window of `width` consecutive words of a benchmark
text (or the whole text, if it has fewer words) is a pattern of one automaton; each document is scanned once, and hits are
mapped back to character offsets of the original text.

The patterns are the only thing that is sent to the executors. Their size is that of the benchmark, which doesn't grow with
the corpus; it is checked against MAX_PATTERN_BYTES, and a larger benchmark is scanned by several automata, one after the
other, each of which is within the limit.

Defined results: a null or wordless text has no words and no hits; a null or wordless item has no windows; an item without an id
has windows that hit like any other's, and is not named; items that share a window are all named, and rows of one id are one item;
very long texts are scanned whole; repeated rows are judged one by one; a null document id stays null; an empty benchmark finds
nothing; an empty table gives none; find() doesn't carry other columns, hits() carries all, whatever their names.
"""

from __future__ import annotations

import re
import uuid
from collections.abc import Iterator

import ahocorasick
import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from planrank.llm.common import pieces, texts_of, tidy, with_column

WIDTH = 10
MAX_PATTERN_BYTES = 32_000_000
#: ASCII that is no part of a word becomes a blank, capitals become small letters, other bytes stay.
_FOLD = bytes(b + 32 if 65 <= b <= 90 else b if 48 <= b <= 57 or 97 <= b <= 122 or b >= 128 else 32 for b in range(256))
#: A word of the original text, whose capitals are still there.
_WORD = re.compile(r"[^\x00-\x2F\x3A-\x40\x5B-\x60\x7B-\x7F]+")

Patterns = tuple[tuple[str, tuple[str, ...]], ...]


def normalised(text: str) -> str:
    """The words, each between single blanks."""
    joined = b" ".join(text.encode().translate(_FOLD).split())
    return f" {joined.decode()} " if joined else ""


def windows(items: list[tuple[str | None, str | None]], width: int = WIDTH) -> Patterns:
    """Each window with the ids of the items that have it; items without an id give none."""
    owners: dict[str, set[str]] = {}
    for item, text in items:
        plain = normalised(text or "")
        found = plain.strip(" ").split(" ") if plain else []  # other blanks, such as U+00A0, are parts of words
        for k in range(max(1, len(found) - width + 1) if found else 0):
            owners.setdefault(f" {' '.join(found[k : k + width])} ", set()).update([] if item is None else [item])
    return tuple((k, tuple(sorted(v))) for k, v in sorted(owners.items()))


def split_patterns(found: Patterns, most: int = MAX_PATTERN_BYTES) -> tuple[Patterns, ...]:
    parts, size = [[]], 0
    for pattern in found:
        size += len(pattern[0].encode())
        if size > most and parts[-1]:
            parts.append([])
            size = len(pattern[0].encode())
        parts[-1].append(pattern)
    return tuple(map(tuple, parts))


def automaton(found: Patterns) -> ahocorasick.Automaton:
    out = ahocorasick.Automaton()
    for pattern, items in found:
        out.add_word(pattern, (pattern.count(" ") - 1, items))
    if len(out):
        out.make_automaton()
    return out


_held: tuple[str, list[ahocorasick.Automaton]] = "", []


def automata(key: str, parts: tuple[Patterns, ...]) -> list[ahocorasick.Automaton]:
    """One automaton a part, built once in each worker: a worker keeps those of the last key from task to task."""
    global _held
    if _held[0] != key:
        _held = "", []  # what was held goes first
        _held = key, [automaton(part) for part in parts]
    return _held[1]


def scan(texts: list[str], machines: list[ahocorasick.Automaton]) -> list[tuple[int, int, list[tuple[int, int]], list[str]]]:
    """Of each text: words, hit words, merged character spans of the original, and items."""
    plain = [normalised(x) for x in texts]
    hits: list[list[tuple[int, int]]] = [[] for _ in texts]
    items: list[set[str]] = [set() for _ in texts]
    for machine in machines if any(plain) else ():
        for k, text in enumerate(plain if len(machine) else ()):
            for end, (size, owners) in machine.iter(text):
                hits[k].append((end, size))
                items[k].update(owners)
    return [(max(0, t.count(" ") - 1), *_covered(x, t, h), sorted(i)) for x, t, h, i in zip(texts, plain, hits, items, strict=True)]


def _covered(text: str, plain: str, hits: list[tuple[int, int]]) -> tuple[int, list[tuple[int, int]]]:
    """Hit words and their spans in the original text, from the ends of hits in the plain one."""
    if not hits:
        return 0, []
    gaps = np.flatnonzero(np.frombuffer(plain.encode("utf-32-le"), np.uint32) == 32)
    last = np.searchsorted(gaps, [e for e, _ in hits])  # the word that ends at a blank has that blank's number
    marks = np.zeros(len(gaps), np.int64)
    np.add.at(marks, last - [s for _, s in hits], 1)
    np.add.at(marks, last, -1)
    inside = np.flatnonzero(np.cumsum(marks) > 0)
    offsets = [m.span() for m in _WORD.finditer(text)]
    runs = np.split(inside, np.flatnonzero(np.diff(inside) > 1) + 1)
    return len(inside), [(offsets[r[0]][0], offsets[r[-1]][1]) for r in runs]


def _patterns(df: DataFrame, benchmark: DataFrame, item_column: str, item_text: str, width: int, most: int):  # noqa: ANN202
    rows = benchmark.select(F.col(item_column).cast("string").alias("i"), F.col(item_text).alias("t")).toLocalIterator()
    return df.sparkSession.sparkContext.broadcast((uuid.uuid4().hex, split_patterns(windows([(r.i, r.t) for r in rows], width), most)))


def find(df: DataFrame, benchmark: DataFrame, id_column: str = "doc_id", text_column: str = "text", item_column: str = "item_id", item_text: str = "text", width: int = WIDTH, most: int = MAX_PATTERN_BYTES) -> DataFrame:
    """One row per row of df: id, n_words, n_hit, items (sorted as strings) and spans of hits in the original text."""
    sent = _patterns(df, benchmark, item_column, item_text, width, most)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        machines = automata(*sent.value)
        for batch in batches:
            for part in pieces(batch, "text"):
                n, hit, spans, items = zip(*scan(texts_of(part, "text"), machines), strict=True)
                yield pa.RecordBatch.from_arrays([part.column("id"), pa.array(n, pa.int64()), pa.array(hit, pa.int64()), pa.array(items, pa.list_(pa.string())), pa.array([[{"start": a, "end": b} for a, b in s] for s in spans], pa.list_(pa.struct([("start", pa.int32()), ("end", pa.int32())])))], ["id", "n_words", "n_hit", "items", "spans"])

    span = T.StructType([T.StructField("start", T.IntegerType()), T.StructField("end", T.IntegerType())])
    shape = T.StructType([T.StructField("id", df.schema[id_column].dataType), T.StructField("n_words", T.LongType()), T.StructField("n_hit", T.LongType()), T.StructField("items", T.ArrayType(T.StringType())), T.StructField("spans", T.ArrayType(span))])
    return df.select(F.col(id_column).alias("id"), F.col(text_column).alias("text")).mapInArrow(tidy(run), shape).withColumnRenamed("id", id_column)


def hits(df: DataFrame, benchmark: DataFrame, name: str, text_column: str = "text", item_column: str = "item_id", item_text: str = "text", width: int = WIDTH, most: int = MAX_PATTERN_BYTES) -> DataFrame:
    """df and one more column: the number of hit words."""
    sent = _patterns(df, benchmark, item_column, item_text, width, most)
    return with_column(df, text_column, name, T.LongType(), lambda texts: [hit for _, hit, _, _ in scan(texts, automata(*sent.value))])


def report(found: DataFrame, id_column: str = "doc_id") -> DataFrame:
    """Counts and digests of find()'s rows."""
    return found.select(
        id_column,
        "n_words",
        "n_hit",
        F.size("items").cast("long").alias("n_items"),
        F.sha2(F.concat_ws(",", "items"), 256).alias("items_sha256"),
        (F.col("n_hit") > 0).alias("contaminated"),
    )


def oracle(width: int = WIDTH) -> str:
    """The same by word lists and a join in DuckDB, for small tables."""
    word = r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+"
    fold = "translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz')"
    return f"""
WITH d AS MATERIALIZED (SELECT doc_id, regexp_extract_all({fold}, '{word}') AS w FROM documents),
b AS MATERIALIZED (SELECT CAST(item_id AS VARCHAR) AS item, regexp_extract_all({fold}, '{word}') AS w FROM benchmark),
p AS MATERIALIZED (
  SELECT DISTINCT item, least({width}, len(w)) AS size, array_to_string(w[k : k + least({width}, len(w)) - 1], ' ') AS win
  FROM (SELECT item, w, unnest(range(1, greatest(1, len(w) - {width} + 1) + 1)) AS k FROM b WHERE len(w) > 0)),
s AS (SELECT DISTINCT size FROM p),
g AS MATERIALIZED (
  SELECT doc_id, size, k, array_to_string(w[k : k + size - 1], ' ') AS win
  FROM (SELECT doc_id, w, size, unnest(range(1, len(w) - size + 2)) AS k FROM d, s WHERE len(w) >= size)),
h AS MATERIALIZED (SELECT g.doc_id, g.k, g.size, p.item FROM g JOIN p ON g.win = p.win AND g.size = p.size),
n AS (SELECT doc_id, count(DISTINCT x) AS n_hit FROM (SELECT doc_id, unnest(range(k, k + size)) AS x FROM h) GROUP BY 1),
i AS (SELECT doc_id, count(DISTINCT item) AS n_items, string_agg(DISTINCT item, ',' ORDER BY item) AS items FROM h GROUP BY 1)
SELECT d.doc_id, CAST(len(d.w) AS BIGINT) AS n_words, CAST(coalesce(n_hit, 0) AS BIGINT) AS n_hit,
  CAST(coalesce(n_items, 0) AS BIGINT) AS n_items, sha256(coalesce(items, '')) AS items_sha256, coalesce(n_hit, 0) > 0 AS contaminated
FROM d LEFT JOIN n USING (doc_id) LEFT JOIN i USING (doc_id)"""
