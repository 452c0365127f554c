"""Queries of this subpackage's operators, one for each, with SQL where SQL can express the result."""

from __future__ import annotations

from collections.abc import Callable

from planrank import _tokenizer_assets
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from planrank.llm import bpe, decontaminate, langid, licences, linededup, neardup, planes, quality, topk, toxicity
from planrank.llm.common import Folder, id_bucket, labelled_sample, materialized, table

Query = Callable[[SparkSession, str], DataFrame]


def op1_language_id(spark: SparkSession, sf_dir: str) -> DataFrame:
    model = langid.fit(table(spark, sf_dir, "documents"))
    found = langid.identify(table(spark, sf_dir, "pages"), model)
    return found.select("page_id", "lang", F.round("confidence", 6).alias("confidence"), "text_lang", "declared")


def op2_line_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return linededup.report(linededup.restored(table(spark, sf_dir, "documents").select("doc_id", "text")))


def op3_decontaminate(spark: SparkSession, sf_dir: str) -> DataFrame:
    return decontaminate.report(decontaminate.find(table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark")))


def _judged(scores: DataFrame, modulus: int, held: int, threshold: float) -> DataFrame:
    return scores.select("doc_id", F.coalesce(id_bucket("doc_id", modulus) == held, F.lit(False)).alias("held_out"), "score", (F.col("score") >= threshold).cast("int").alias("predicted"))


def op4_licences(spark: SparkSession, sf_dir: str) -> DataFrame:
    return licences.report(licences.scan(table(spark, sf_dir, "documents")))


def op5_planes(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Writes the files to the shared folder, reads them back, keeps the small result and removes them."""
    with open(_tokenizer_assets.path("word_bpe_49k.json"), encoding="utf-8") as f:
        tokenizer = f.read()
    folder = Folder(spark, "planes")
    try:
        return materialized(planes.read(planes.write(table(spark, sf_dir, "documents"), tokenizer, 2, folder.path)))
    finally:
        folder.remove()


def op6_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    sample = labelled_sample(docs, table(spark, sf_dir, "labels"), "quality", id_bucket("doc_id", 5) != 0)
    return _judged(quality.classify(docs, quality.fit(sample)), 5, 0, 0.3)


def op9_top_k(spark: SparkSession, sf_dir: str) -> DataFrame:
    return topk.top_k(topk.integer_vectors(table(spark, sf_dir, "embeddings")), F.col("vec_id") % 20 == 0)


def op10_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    sample = labelled_sample(docs, table(spark, sf_dir, "labels"), "toxic", id_bucket("doc_id", 3) != 1)
    return _judged(toxicity.classify(docs, toxicity.fit(sample)), 3, 1, 0.7)


def op7_near_duplicates(spark: SparkSession, sf_dir: str) -> DataFrame:
    return neardup.near_duplicates(table(spark, sf_dir, "documents"), words=2)


def op8_byte_bpe(spark: SparkSession, sf_dir: str) -> DataFrame:
    ranks = bpe.read_ranks(_tokenizer_assets.path("byte_bpe_multi_50k.tiktoken"))
    return bpe.digests(bpe.round_trip(table(spark, sf_dir, "documents"), ranks, _tokenizer_assets.PATTERN))


QUERIES: dict[str, Query] = {
    "op1_language_id": op1_language_id,
    "op2_line_dedup": op2_line_dedup,
    "op3_decontaminate": op3_decontaminate,
    "op4_licences": op4_licences,
    "op5_planes": op5_planes,
    "op6_quality": op6_quality,
    "op7_near_duplicates": op7_near_duplicates,
    "op8_byte_bpe": op8_byte_bpe,
    "op9_top_k": op9_top_k,
    "op10_toxicity": op10_toxicity,
}

ORACLES: dict[str, str] = {
    "op2_line_dedup": linededup.oracle(),
    "op3_decontaminate": decontaminate.oracle(),
    "op4_licences": licences.oracle(),
    "op9_top_k": topk.oracle(),
}
