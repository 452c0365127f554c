"""Small documents with everything that is odd, and plain Python for what operators should give."""

import re

LONG = " ".join(f"word{i % 977}x{i}" for i in range(40_000))
LOWER = str.maketrans("ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")

#: doc_id, text and columns whose names operators use themselves.
SCHEMA = "doc_id long, text string, lang string, id string, n int, score string, ids int, cluster string, lines int, label int, k1 string, __k1 int"
TEXTS = [
    (1, "The quick brown fox jumps over the lazy dog near the old river bank today\nshort\nmore text follows here for a while, and on it goes"),
    (2, "the quick brown fox jumps over the lazy dog near the old river bank today\nother\nshort"),
    (3, None),
    (4, ""),
    (5, "   \n \t\n"),
    (6, "one"),
    (7, "one"),
    (8, "Ünïcode ñandú — “quotes” 日本語 🙂🙂 ﬁ ß İ ́combining\x00nul"),
    (9, LONG),
    (10, LONG + " tail"),
    (None, "a text without an id"),
    (11, "a\nb\nc\nd\ne"),
    (12, "z\na\nb\nc\nd\nq"),
    (13, "the quick brown fox jumps over the lazy dog near the old river bank today"),
    (13, "the quick brown fox jumps over the lazy dog near the old river bank today"),
    (14, "ONE"),
    (15, "aaaa" * 2_000),
]


def documents(spark, rows=None):
    rows = TEXTS if rows is None else rows
    return spark.createDataFrame([(i, t, "en", "x", 1, "s", 2, "c", 3, 4, "k", 5) for i, t in rows], SCHEMA)


def words(text):
    return re.findall(r"[^\x20\x09-\x0D]+", (text or "").translate(LOWER))


def shingles(text, n):
    w = words(text)
    return {tuple(w[i : i + n]) for i in range(len(w) - n + 1)} if len(w) >= n else {tuple(w)} if w else set()


def components(rows, n):
    """Smallest id reachable, by comparing all pairs; ids are nodes."""
    sets = [(i, shingles(t, n)) for i, t in rows if i is not None]
    up = {i: i for i, _ in sets}

    def root(x):
        while up[x] != x:
            x = up[x]
        return x

    for k, (i, a) in enumerate(sets):
        for j, b in sets[:k]:
            if a and b and 100 * len(a & b) >= 80 * len(a | b):
                x, y = root(i), root(j)
                up[max(x, y)] = min(x, y)
    return {i: root(i) for i, _ in sets}
