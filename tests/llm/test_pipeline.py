"""The pipeline on the smallest tables, stage by stage against what each stage should do."""

from planrank import _tokenizer_assets
import tiktoken

import corpus_pipeline
from planrank.llm import bpe
from tests.llm.helpers import components
from tests.llm.test_operators import plain_hits, plain_line_dedup

SF = "/root/testdata/sf0.001"


def test_stages(spark):
    docs = spark.read.parquet(f"{SF}/documents.parquet").cache()
    columns = docs.columns
    rows = {name: None for name, _ in corpus_pipeline.STAGES}
    for name, stage in corpus_pipeline.STAGES:
        docs = stage(spark, docs, SF).cache()
        rows[name] = docs.collect()
        if name != "byte_bpe":
            assert docs.columns == columns
    ids = {n: [r["doc_id"] for r in x] for n, x in rows.items()}
    assert 0 < len(ids["byte_bpe"]) <= len(ids["decontamination"]) <= len(ids["near_dedup"]) <= len(ids["line_dedup"]) <= len(ids["toxicity"]) <= 200
    cut = {i: t for i, t, n in plain_line_dedup([(r["doc_id"], r["text"]) for r in rows["toxicity"]]) if t.strip() or not n}
    assert {r["doc_id"]: r["text"] for r in rows["line_dedup"]} == cut
    first = components(list(cut.items()), 2)
    assert sorted(ids["near_dedup"]) == sorted(i for i in cut if first[i] == i)
    items = [(r["item_id"], r["text"]) for r in spark.read.parquet(f"{SF}/benchmark.parquet").collect()]
    assert sorted(ids["decontamination"]) == sorted(i for i in ids["near_dedup"] if plain_hits(cut[i], items)[1] == 0)
    library = tiktoken.Encoding("own", pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=bpe.vocabulary(bpe.read_ranks(_tokenizer_assets.path("byte_bpe_multi_50k.tiktoken"))).ids, special_tokens={})
    assert all(r["ids"] == library.encode_ordinary(cut[r["doc_id"]]) for r in rows["byte_bpe"])


def test_run(spark):
    assert corpus_pipeline.run(spark, SF).count() > 50
