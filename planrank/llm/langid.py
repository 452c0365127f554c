"""Language identification of web pages by Bayesian fusion of evidence.

For each page and language, four kinds of evidence are added as logarithms:

1. the likelihood of the page's visible text under character trigrams of all texts whose language is known, whole and of any length;
   as trigrams of a text aren't independent, a text counts as EFFECTIVE_TRIGRAMS of its average at most;
2. the likelihood of the language that the markup declares, and of one that the address names in its path;
3. the likelihood of the address's suffix;
4. a prior of the page's host, smoothed towards that of its domain, which is smoothed towards that of all pages.

The tables of 2 to 4 are expected counts: grouped sums, over all pages, of the posterior that the text alone gives. A page's own
share is taken off the counts that judge it. Sums are of fixed size and aggregated before the shuffle, so a host that has a third
of all pages is but one row of them.

Defined results: null and empty pages have no text and follow the other evidence; a very long page is read whole, and its text counts
for no more than another's; without url or markup those kinds are missing, which is a value of its own; equal posteriors go to the
language that sorts first; repeated rows are judged one by one, and each counts in the sums; a null id stays null; without known texts
there are no languages and every language is null; an empty table gives none; columns other than those named aren't carried, so none
can clash.
"""

from __future__ import annotations

import html
import re
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from planrank.llm.common import materialized, pieces, texts_of, tidy

BUCKETS = 1 << 16
EFFECTIVE_TRIGRAMS = 40
LEAST_COUNT = 0.05
HOST_WEIGHT, DOMAIN_WEIGHT, COUNT_WEIGHT = 4.0, 8.0, 1.0
_HIDDEN = re.compile(r"<(script|style)\b.*?</\1\s*>|<!--.*?-->|<[^>]*>", re.S | re.I)


def visible(page: str) -> str:
    """The text between tags, without scripts, styles and comments."""
    return html.unescape(_HIDDEN.sub(" ", page))


def trigrams(text: str) -> np.ndarray:
    """Buckets of the trigrams of the text in small letters, digits and runs of other signs being one blank."""
    plain = re.sub(r"[\W\d_]+", " ", f" {text.lower()} ")
    c = np.frombuffer(plain.encode("utf-32-le", "surrogatepass"), np.uint32).astype(np.uint64)
    if len(c) < 3:
        return np.empty(0, np.int64)
    mixed = (c[:-2] * np.uint64(0x9E3779B97F4A7C15)) ^ (c[1:-1] * np.uint64(0xC2B2AE3D27D4EB4F)) ^ (c[2:] * np.uint64(0x165667B19E3779F9))
    return ((mixed * np.uint64(0xFF51AFD7ED558CCD)) >> np.uint64(48)).astype(np.int64)


@dataclass
class TextModel:
    languages: list[str]
    table: np.ndarray  # log probability of each bucket, by language

    def average(self, text: str) -> tuple[int, np.ndarray]:
        """Trigrams of the text and its mean log likelihood by language."""
        found = trigrams(text)
        return len(found), self.table[found].mean(axis=0, dtype=np.float64) if len(found) else np.zeros(len(self.languages))


def counted(docs: DataFrame, language_column: str = "lang", text_column: str = "text") -> DataFrame:
    """l, b and n: how often the texts of each language have trigrams of each bucket. A task counts for itself and sends BUCKETS sums a language at most."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        sums: dict[str, np.ndarray] = {}
        for batch in batches:
            for part in pieces(batch, "t"):
                for name, text in zip(part.column("l").to_pylist(), texts_of(part, "t"), strict=True):
                    own = sums.setdefault(name, np.zeros(BUCKETS, np.int64))
                    found, n = np.unique(trigrams(text), return_counts=True)
                    own[found] += n
        for name, own in sums.items():
            has = np.flatnonzero(own)
            yield pa.RecordBatch.from_arrays([pa.array([name] * len(has), pa.string()), pa.array(has.astype(np.int32)), pa.array(own[has])], ["l", "b", "n"])

    known = docs.where(F.col(language_column).isNotNull()).select(F.col(language_column).cast("string").alias("l"), F.col(text_column).alias("t"))
    return known.mapInArrow(tidy(run), "l string, b int, n long").groupBy("l", "b").agg(F.sum("n").alias("n"))


def fit(docs: DataFrame, language_column: str = "lang", text_column: str = "text") -> TextModel:
    """Trigram probabilities of every language, from all texts of a known one. What comes here is BUCKETS sums for each of the languages, which are few."""
    found = counted(docs, language_column, text_column).toArrow()
    names = sorted(set(found["l"].to_pylist()))
    counts = np.full((BUCKETS, len(names)), LEAST_COUNT)
    place = {name: k for k, name in enumerate(names)}
    at = np.array([place[x] for x in found["l"].to_pylist()], np.int64)
    counts[found["b"].to_numpy(), at] += found["n"].to_numpy()
    return TextModel(names, np.log(counts / counts.sum(axis=0)).astype(np.float32))


def _text_evidence(pages: DataFrame, model: TextModel) -> DataFrame:
    """The page's evidence columns, and `l`, the log likelihoods of its text, tempered."""
    sent = pages.sparkSession.sparkContext.broadcast(model)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in pieces(batch, "html"):
                rows = []
                for page in texts_of(part, "html"):
                    n, mean = sent.value.average(visible(page))
                    rows.append((mean * min(n, EFFECTIVE_TRIGRAMS)).astype(np.float64).tolist())
                keep = [c for c in part.schema.names if c != "html"]
                yield pa.RecordBatch.from_arrays([*(part.column(c) for c in keep), pa.array(rows, pa.list_(pa.float64()))], [*keep, "l"])

    kinds = ", ".join(f"{c} {t}" for c, t in pages.dtypes if c != "html")
    return pages.mapInArrow(tidy(run), f"{kinds}, l array<double>")


def address(url: Column) -> dict[str, Column]:
    """host, domain (its last two labels), suffix (its last label) and hint (a language code that begins the path)."""
    host = F.lower(F.regexp_extract(F.coalesce(url, F.lit("")), r"^[a-zA-Z][a-zA-Z0-9+.-]*://(?:[^/?#@]*@)?([^/?#:]*)", 1))
    return {
        "host": host,
        "domain": F.regexp_extract(host, r"([^.]*\.)?[^.]*$", 0),
        "suffix": F.regexp_extract(host, r"\.([^.]*)$", 1),
        "hint": F.lower(F.regexp_extract(F.coalesce(url, F.lit("")), r"^[^:]*://[^/?#]*/([a-zA-Z]{2})(?:[-_][a-zA-Z]{2})?(?:/|$)", 1)),
    }


def softmax(x: Column) -> Column:
    top = F.array_max(x)
    raw = F.transform(x, lambda v: F.exp(v - top))
    total = F.aggregate(raw, F.lit(0.0), lambda a, v: a + v)
    return F.transform(raw, lambda v: v / total)


def _sums(pages: DataFrame, key: str, n: int) -> DataFrame:
    """key and `c_key`, the expected number of its pages by language."""
    totals = pages.groupBy(key).agg(*[F.sum(F.col("p")[k]).alias(f"s{k}") for k in range(n)])
    return totals.select(key, F.array(*[F.col(f"s{k}") for k in range(n)]).alias(f"c_{key}"))


def identify(pages: DataFrame, model: TextModel, id_column: str = "page_id", url_column: str = "url", html_column: str = "html") -> DataFrame:
    """One row per page: its id, lang, confidence, text_lang (by text alone), declared and posterior (by language, in the model's order)."""
    n = len(model.languages)
    declared = F.lower(F.regexp_extract(F.coalesce(F.col(html_column), F.lit("")), r"(?i)<html\b[^>]*?\blang\s*=\s*[\"']?([a-z]{2,3})\b", 1))
    rows = pages.select(F.col(id_column).alias("id"), *[c.alias(k) for k, c in address(F.col(url_column)).items()], declared.alias("declared"), F.col(html_column).alias("html"))
    if not n:
        return rows.select(F.col("id").alias(id_column), F.lit(None).cast("string").alias("lang"), F.lit(0.0).alias("confidence"), F.lit(None).cast("string").alias("text_lang"), "declared", F.array().cast("array<double>").alias("posterior"))
    seen = materialized(_text_evidence(rows, model)).withColumn("p", softmax(F.col("l")))
    total = F.broadcast(seen.agg(*[F.coalesce(F.sum(F.col("p")[k]), F.lit(0.0)).alias(f"s{k}") for k in range(n)]).select(F.array(*[F.col(f"s{k}") for k in range(n)]).alias("all")))
    out = seen
    for key in ("host", "domain", "suffix", "hint", "declared"):
        out = out.join(materialized(_sums(seen, key, n)), key, "left")
    out = out.join(total)  # one row
    less = lambda counts: F.zip_with(counts, "p", lambda c, p: F.greatest(c - p, F.lit(0.0)))
    share = lambda x: F.transform(x, lambda v: v / F.greatest(F.aggregate(x, F.lit(0.0), lambda a, b: a + b), F.lit(1e-12)))
    smooth = lambda counts, prior, weight: F.zip_with(less(F.col(counts)), prior, lambda c, q: c + weight * q)
    everywhere = share(F.transform(less(F.col("all")), lambda v: v + COUNT_WEIGHT))
    out = out.withColumn("prior0", everywhere)
    out = out.withColumn("prior1", share(smooth("c_domain", F.col("prior0"), DOMAIN_WEIGHT)))
    out = out.withColumn("prior", share(smooth("c_host", F.col("prior1"), HOST_WEIGHT)))
    # P(value | language): counts of the value over counts of the language, smoothed by a little of the value's overall share
    score = F.zip_with("l", "prior", lambda a, b: a + F.log(b))
    for key in ("declared", "hint", "suffix"):
        table = F.zip_with(less(F.col(f"c_{key}")), less(F.col("all")), lambda c, a: F.log((c + COUNT_WEIGHT * 0.05) / (a + COUNT_WEIGHT)))
        score = F.zip_with(score, table, lambda a, b: a + b)
    out = out.withColumn("posterior", softmax(score))
    name = lambda x: F.element_at(F.array(*[F.lit(v) for v in model.languages]), F.array_position(x, F.array_max(x)).cast("int"))
    return out.select(F.col("id").alias(id_column), name(F.col("posterior")).alias("lang"), F.array_max("posterior").alias("confidence"), name(F.col("p")).alias("text_lang"), "declared", "posterior")
