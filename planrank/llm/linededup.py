"""Line dedup by winnowing, with DataFrame and SQL functions only.

A run of consecutive lines that aren't blank is long enough if it has MIN_WORDS words or MIN_LINES lines. The windows of a document
are, for each line, the shortest such run that begins with it and the shortest that ends with it. A window selects its line of least
hash, the last of equals: equal windows select equal lines, so whatever repeats shares a fingerprint.

1. Selected lines' hashes are counted over all documents. Those met once are told to their documents; what a document has besides
   is shared. Only counts and positions are shuffled, with partial aggregation.
2. Positions of shared fingerprints are joined: a window around one is held against the first place of its like, the least of
   document id, then position. The right side has one row a window, so the join is linear, and a window that a third of all
   documents have makes a skewed partition of the left side alone, which adaptive execution splits.
3. Matches are extended both ways: those of one document with one source that continue one another, at the same distance, are one
   maximal run of equal lines. All that the later place of a run covers is deleted.

The first place of every line stays. A line's identity is 96 bits of two hashes of its text without blanks at the ends, where tabs,
carriage returns and other blanks count as U+0020. Words are parted by blanks; LETTERS_A_WORD signs are a word too, for scripts
without blanks.

Defined results: a null text stays null and has no lines; an empty text has one empty line; blank lines stay and belong to no
run; a very long text is cut like any other; texts of equal ids are ordered by their hash, and rows that are equal in id and text are
one document, kept or cut alike; a null id comes before all others; an empty table gives an empty result. Columns of the input stay
with restored(), whatever their names, and `text` is replaced; report() has none of them.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from planrank.llm.common import fresh, materialized

MIN_WORDS = 8
MIN_LINES = 3
LETTERS_A_WORD = 12
BROADCAST_BYTES = 32_000_000
#: What counts as a blank besides U+0020.
BLANKS = "\t\r\x0b\x0c\x85\xa0\u1680\u2000\u2001\u2002\u2003\u2004\u2005\u2006\u2007\u2008\u2009\u200a\u2028\u2029\u202f\u205f\u3000"

_LINES = f"filter(transform(split(text, '\\n', -1), (x, i) -> named_struct('p', i, 't', trim(translate(x, '{BLANKS}', '{' ' * len(BLANKS)}')))), y -> y.t != '')"
_WORDS = f"CAST(greatest(length(y.t) - length(replace(y.t, ' ', '')) + 1, length(y.t) div {LETTERS_A_WORD}) AS INT)"


def _windows(words: int, lines: int) -> str:
    """All windows of the lines `a`, as start * lines-base + length codes."""
    base = lines + 1
    forward = " ".join(f"WHEN {' + '.join(f'a[s + {k}].w' if k else 'a[s].w' for k in range(n))} >= {words} THEN {n}" if n == 1 else f"WHEN s + {n - 1} < size(a) AND {' + '.join(f'get(a, s + {k}).w' for k in range(n))} >= {words} THEN {n}" for n in range(1, lines))
    backward = " ".join(f"WHEN s - {n - 1} >= 0 AND {' + '.join(f'get(a, s - {k}).w' for k in range(n))} >= {words} THEN {n}" for n in range(1, lines))
    f = f"transform(sequence(0, size(a) - 1), s -> CASE {forward} WHEN s + {lines - 1} < size(a) THEN {lines} END)"
    b = f"transform(sequence(0, size(a) - 1), s -> CASE {backward} WHEN s >= {lines - 1} THEN {lines} END)"
    return (
        f"array_union(filter(transform({f}, (n, s) -> s * {base} + n), c -> c IS NOT NULL), "
        f"filter(transform({b}, (n, s) -> (s - n + 1) * {base} + n), c -> c IS NOT NULL))"
    )


def _selected(lines: int) -> str:
    """The position in `a` of the line that the window `c` selects."""
    base = lines + 1
    return f"array_max(transform(sequence(c div {base}, c div {base} + c % {base} - 1), i -> named_struct('h', ~a[CAST(i AS INT)].h, 'i', CAST(i AS INT)))).i"


def line_hashes(df: DataFrame, id_column: str, text_column: str) -> DataFrame:
    """k1, k2 (which document) and a: position, two hashes and words of each line that isn't blank."""
    rows = df.select(F.coalesce(F.col(id_column).cast("long"), F.lit(-(2**63))).alias("k1"), F.xxhash64(text_column).alias("k2"), F.col(text_column).alias("text"))
    cut = rows.where("text is not null").select("k1", "k2", F.expr(_LINES).alias("lines"))
    return cut.select("k1", "k2", F.expr("transform(lines, y -> named_struct('p', y.p, 'h', xxhash64(y.t), 'g', hash(y.t), 'w', __WORDS__))".replace("__WORDS__", _WORDS)).alias("a")).where("size(a) > 0")


def _shared(df: DataFrame, id_column: str, text_column: str, words: int, lines: int) -> DataFrame:
    """k1, k2, a and `codes`, the windows whose fingerprint is met elsewhere, of each different document that has any."""
    docs = materialized(line_hashes(df, id_column, text_column))
    coded = docs.select("k1", "k2", "a", F.expr(_windows(words, lines)).alias("codes")).where("size(codes) > 0")
    picked = coded.select("k1", "k2", "a", "codes", F.expr(f"transform(codes, c -> {_selected(lines)})").alias("picks"))
    marks = picked.selectExpr("k1", "k2", "inline(transform(array_distinct(picks), i -> named_struct('h', a[i].h, 'g', a[i].g, 'i', i)))")
    once = marks.groupBy("h", "g").agg(F.count("*").alias("n"), F.min("k1").alias("k1"), F.min("k2").alias("k2"), F.min("i").alias("i")).where("n = 1")
    unique = once.groupBy("k1", "k2").agg(F.collect_list("i").alias("unique"))
    told = picked.join(unique, ["k1", "k2"], "left")
    near = told.select("k1", "k2", "a", F.expr("zip_with(codes, picks, (c, i) -> named_struct('c', c, 'i', i))").alias("z"), F.expr("array_except(array_distinct(picks), coalesce(unique, array()))").alias("shared")).where("size(shared) > 0")
    near = near.select("k1", "k2", "a", F.expr("transform(filter(transform(z, y -> named_struct('c', y.c, 'k', array_position(shared, y.i))), y -> y.k > 0), y -> y.c)").alias("codes"))
    return materialized(near.dropDuplicates(["k1", "k2"]))


def _runs(near: DataFrame, base: int) -> DataFrame:
    """Maximal runs that repeat an earlier place: k1, k2, s and e (from which to before which of the lines in `a`), source k1 and k2, and distance."""
    key = lambda function, of: f"{function}(c % {base}, transform(sequence(c div {base}, c div {base} + c % {base} - 1), i -> a[CAST(i AS INT)].{of}))"
    places = near.selectExpr("k1", "k2", f"inline(transform(codes, c -> named_struct('c', c, 'x', {key('xxhash64', 'h')}, 'y', {key('hash', 'g')})))")
    first = places.groupBy("x", "y").agg(F.min(F.struct("k1", "k2", "c")).alias("m"), F.count("*").alias("n")).where("n > 1").select("x", "y", "m")
    first = materialized(first)  # a join right on an aggregate couldn't be split where its left side is skewed
    matches = places.join(first, ["x", "y"]).where(F.struct("k1", "k2", "c") != F.col("m"))
    matches = matches.selectExpr("k1", "k2", "m.k1 AS source_k1", "m.k2 AS source_k2", f"c div {base} AS s", f"c div {base} + c % {base} AS e", f"c div {base} - m.c div {base} AS distance")
    pair = ["k1", "k2", "source_k1", "source_k2", "distance"]
    along = Window.partitionBy(*pair).orderBy("s", "e")
    before = F.max("e").over(along.rowsBetween(Window.unboundedPreceding, -1))
    begun = matches.repartition("k1", "k2").withColumn("new", F.coalesce((F.col("s") > before).cast("int"), F.lit(1)))
    return begun.withColumn("run", F.sum("new").over(along)).groupBy(*pair, "run").agg(F.min("s").alias("s"), F.max("e").alias("e")).drop("run")


def repeated_runs(df: DataFrame, id_column: str = "doc_id", text_column: str = "text", words: int = MIN_WORDS, lines: int = MIN_LINES) -> DataFrame:
    """Every later run with its source: id, first and last line, number of lines that aren't blank, source_id and source_first (line numbers from 0)."""
    near = _shared(df, id_column, text_column, words, lines)
    place = lambda of, i: F.get(F.col(of), i.cast("int"))["p"]
    sources = near.select(F.col("k1").alias("source_k1"), F.col("k2").alias("source_k2"), F.col("a").alias("there"))
    runs = _runs(near, lines + 1).join(near.select("k1", "k2", "a"), ["k1", "k2"]).join(sources, ["source_k1", "source_k2"])
    named = lambda k: F.when(F.col(k) != -(2**63), F.col(k))
    return runs.select(named("k1").alias("id"), place("a", F.col("s")).alias("first"), place("a", F.col("e") - 1).alias("last"), (F.col("e") - F.col("s")).cast("int").alias("lines"), named("source_k1").alias("source_id"), place("there", F.col("s") - F.col("distance")).alias("source_first"))


def repeated_lines(df: DataFrame, id_column: str = "doc_id", text_column: str = "text", words: int = MIN_WORDS, lines: int = MIN_LINES) -> DataFrame:
    """k1, k2 and `removed`, the positions of lines to delete, of each document that has any."""
    near = _shared(df, id_column, text_column, words, lines)
    runs = _runs(near, lines + 1).groupBy("k1", "k2").agg(F.collect_set(F.struct("s", "e")).alias("runs"))
    covered = F.expr("array_distinct(flatten(transform(runs, r -> transform(sequence(r.s, r.e - 1), i -> a[CAST(i AS INT)].p))))")
    return near.join(runs, ["k1", "k2"]).select("k1", "k2", covered.alias("removed"))


def restored(df: DataFrame, id_column: str = "doc_id", text_column: str = "text", words: int = MIN_WORDS, lines: int = MIN_LINES, most: int = BROADCAST_BYTES, counts: tuple[str, str] = ("n_lines", "n_removed")) -> DataFrame:
    """df with its text cut, and two more columns, named by `counts` (columns of those names are replaced): lines before, and lines removed.

    What is to be removed is broadcast if it is measured to be small, and else joined by document.
    """
    df = df.drop(*counts)
    k1, k2, gone, split = (fresh(df, x) for x in ("__k1", "__k2", "__removed", "__lines"))
    removed = materialized(repeated_lines(df, id_column, text_column, words, lines)).select(F.col("k1").alias(k1), F.col("k2").alias(k2), F.col("removed").alias(gone))
    size = removed.agg(F.sum(F.size(gone) * 4 + 64)).first()[0] or 0
    keyed = df.withColumns({k1: F.coalesce(F.col(id_column).cast("long"), F.lit(-(2**63))), k2: F.xxhash64(text_column)})
    joined = keyed.join(F.broadcast(removed) if size <= most else removed, [k1, k2], "left")
    n = F.coalesce(F.length(text_column) - F.length(F.replace(F.col(text_column), F.lit("\n"))) + 1, F.lit(0)).cast("long")
    cut = joined.withColumns({split: F.when(F.col(gone).isNotNull(), F.split(text_column, "\n", -1)), counts[0]: n, counts[1]: F.coalesce(F.size(gone), F.lit(0)).cast("long")})
    kept = F.array_join(F.transform(F.array_except(F.sequence(F.lit(0), F.size(split) - 1), F.col(gone)), lambda i: F.get(F.col(split), i)), "\n")
    return cut.withColumn(text_column, F.when(F.col(gone).isNotNull(), kept).otherwise(F.col(text_column))).select(*df.columns, *counts)


def report(cut: DataFrame, id_column: str = "doc_id", text_column: str = "text") -> DataFrame:
    return cut.select(id_column, "n_lines", "n_removed", F.sha2(F.col(text_column).cast("binary"), 256).alias("text_sha256"))


def oracle(words: int = MIN_WORDS, lines: int = MIN_LINES) -> str:
    """The same by text in DuckDB, without fingerprints."""
    plain = f"trim(translate(x, '{BLANKS}', '{' ' * len(BLANKS)}'), ' ')"
    total = lambda n, sign: " + ".join(f"coalesce({'lead' if sign > 0 else 'lag'}(w, {k}) OVER d, -1000000)" if k else "w" for k in range(n))
    forward = " ".join(f"WHEN {total(n, 1)} >= {words} THEN {n}" for n in range(1, lines))
    backward = " ".join(f"WHEN {total(n, -1)} >= {words} THEN {n}" for n in range(1, lines))
    return f"""
WITH l AS MATERIALIZED (
  SELECT doc_id, unnest(range(0, len(string_split(text, chr(10))))) AS p, unnest(string_split(text, chr(10))) AS x FROM documents),
s AS MATERIALIZED (
  SELECT doc_id, p, {plain} AS t, row_number() OVER (PARTITION BY doc_id ORDER BY p) AS s,
    greatest(length({plain}) - length(replace({plain}, ' ', '')) + 1, length({plain}) // {LETTERS_A_WORD}) AS w FROM l WHERE {plain} != ''),
b AS MATERIALIZED (
  SELECT *, CASE {forward} WHEN lead(w, {lines - 1}) OVER d IS NOT NULL THEN {lines} END AS f,
    CASE {backward} WHEN lag(w, {lines - 1}) OVER d IS NOT NULL THEN {lines} END AS r FROM s WINDOW d AS (PARTITION BY doc_id ORDER BY s)),
c AS MATERIALIZED (
  SELECT doc_id, s, f AS n FROM b WHERE f IS NOT NULL UNION SELECT doc_id, s - r + 1, r FROM b WHERE r IS NOT NULL),
k AS MATERIALIZED (
  SELECT c.doc_id, c.s, c.n, string_agg(s.t, chr(10) ORDER BY s.s) AS t FROM c JOIN s ON s.doc_id = c.doc_id AND s.s >= c.s AND s.s < c.s + c.n GROUP BY ALL),
o AS MATERIALIZED (SELECT *, row_number() OVER (PARTITION BY n, t ORDER BY doc_id, s) AS place FROM k),
gone AS MATERIALIZED (
  SELECT DISTINCT o.doc_id, s.p FROM o JOIN s ON s.doc_id = o.doc_id AND s.s >= o.s AND s.s < o.s + o.n WHERE place > 1),
g AS (SELECT doc_id, count(*) AS n_removed FROM gone GROUP BY 1),
r AS (
  SELECT l.doc_id, string_agg(x, chr(10) ORDER BY l.p) AS text FROM l LEFT JOIN gone ON gone.doc_id = l.doc_id AND gone.p = l.p
  WHERE gone.p IS NULL GROUP BY 1)
SELECT d.doc_id, CAST(coalesce(len(string_split(d.text, chr(10))), 0) AS BIGINT) AS n_lines, CAST(coalesce(n_removed, 0) AS BIGINT) AS n_removed,
  CASE WHEN d.text IS NOT NULL THEN sha256(coalesce(r.text, '')) END AS text_sha256
FROM documents d LEFT JOIN g ON g.doc_id = d.doc_id LEFT JOIN r ON r.doc_id = d.doc_id"""
