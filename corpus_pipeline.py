"""From raw documents to token ids: five stages, each over all that the one before kept.

Every stage keeps null ids, null and empty texts (which have nothing that it looks for), and all columns of documents, whatever their names; the last
gives ids, counts and digests instead. Repeated rows, equal in id and text, are judged alike and stay or go together. Very long texts are taken
whole. Of equal texts the one of the least id stays, a null id counting as none of them in near dedup and as the least in line dedup. Empty
tables give empty results, and without labels nothing is toxic.
"""

from __future__ import annotations

from collections.abc import Callable

from planrank import _tokenizer_assets
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from planrank.llm import bpe, decontaminate, linededup, neardup, toxicity
from planrank.llm.common import Folder, fresh, id_bucket, labelled_sample, materialized, table

TOXIC = 0.7


def drop_toxic(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the weakly supervised classifier scores TOXIC or more go."""
    sample = labelled_sample(docs, table(spark, sf_dir, "labels"), "toxic", id_bucket("doc_id", 3) != 1)
    return toxicity.without_toxic(docs, toxicity.fit(sample), TOXIC)


def drop_repeated_lines(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Later copies of runs of lines go, and with them documents that have no other line. n_chars is counted anew."""
    removed = fresh(docs, "__n_removed")
    cut = linededup.restored(docs, counts=(fresh(docs, "__n_lines"), removed))
    whole = (F.col(removed) == 0) | (F.trim(F.replace(F.col("text"), F.lit("\n"), F.lit(" "))) != "")
    kept = cut.where(whole)
    if "n_chars" in docs.columns:
        kept = kept.withColumn("n_chars", F.when(F.col(removed) > 0, F.length("text")).otherwise(F.col("n_chars")).cast(docs.schema["n_chars"].dataType))
    return kept.select(docs.columns)


def drop_near_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of documents linked by 0.8 of their two-word shingles, as in op7_near_duplicates, the one of least id stays."""
    return neardup.without_copies(docs, words=2)


def drop_contaminated(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that hold ten consecutive words of a benchmark item, or all of a shorter one, go."""
    name = fresh(docs, "__hits")
    return decontaminate.hits(docs, table(spark, sf_dir, "benchmark"), name).where(F.col(name) == 0).select(docs.columns)


def tokenize(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Token ids of every document, with counts and digests of the ids and of the bytes that they decode to."""
    ranks = bpe.read_ranks(_tokenizer_assets.path("byte_bpe_multi_50k.tiktoken"))
    return bpe.digests(bpe.round_trip(docs, ranks, _tokenizer_assets.PATTERN), "doc_id", "ids")


STAGES: list[tuple[str, Callable[[SparkSession, DataFrame, str], DataFrame]]] = [
    ("toxicity", drop_toxic),
    ("line_dedup", drop_repeated_lines),
    ("near_dedup", drop_near_copies),
    ("decontamination", drop_contaminated),
    ("byte_bpe", tokenize),
]

#: Neither the classifier nor byte-level BPE can be said in SQL.
ORACLE_SQL: str | None = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The stages over documents. Each result is written to the shared folder and read again; the last is kept and the others go."""
    folder = Folder(spark, "pipeline")
    try:
        docs = table(spark, sf_dir, "documents")
        for name, stage in STAGES:
            stage(spark, docs, sf_dir).write.parquet(f"{folder.path}/{name}")
            docs = spark.read.parquet(f"{folder.path}/{name}")
        return materialized(docs)
    finally:
        folder.remove()
