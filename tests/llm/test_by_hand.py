"""Language, quality and toxicity recomputed in plain Python, and the pipeline's stages on odd rows."""

import math
import random
import re
from collections import Counter

import numpy as np
import pytest
import zstandard as zstd
from pyspark.sql import functions as F

import corpus_pipeline
from planrank.llm import langid, quality, toxicity
from planrank.llm.common import id_bucket, labelled_sample
from tests.llm.helpers import SCHEMA, TEXTS, documents

SF = "/root/testdata/sf0.001"


# language


def by_hand(known, pages):
    """Posteriors of pages (id, url, html) by language, from known (lang, text)."""
    names = sorted({lang for lang, _ in known if lang is not None})
    counts = {lang: Counter() for lang in names}
    for lang, text in known:
        if lang is not None:
            counts[lang].update(langid.trigrams(text or "").tolist())
    total = {lang: sum(c.values()) + langid.LEAST_COUNT * langid.BUCKETS for lang, c in counts.items()}

    def softmax(x):
        top = max(x)
        raw = [math.exp(v - top) for v in x]
        return [v / sum(raw) for v in raw]

    rows = []
    for i, url, html in pages:
        grams = langid.trigrams(langid.visible(html or "")).tolist()
        mean = [sum(math.log((counts[n][g] + langid.LEAST_COUNT) / total[n]) for g in grams) / len(grams) if grams else 0.0 for n in names]
        text = [m * min(len(grams), langid.EFFECTIVE_TRIGRAMS) for m in mean]
        found = re.match(r"[a-zA-Z][a-zA-Z0-9+.-]*://(?:[^/?#@]*@)?([^/?#:]*)", url or "")
        host = found[1].lower() if found else ""
        hint = re.match(r"[^:]*://[^/?#]*/([a-zA-Z]{2})(?:[-_][a-zA-Z]{2})?(?:/|$)", url or "")
        declared = re.search(r"(?i)<html\b[^>]*?\blang\s*=\s*[\"']?([a-z]{2,3})\b", html or "")
        values = {
            "host": host,
            "domain": ".".join(host.split(".")[-2:]),
            "suffix": host.rpartition(".")[2] if "." in host else "",
            "hint": hint[1].lower() if hint else "",
            "declared": declared[1].lower() if declared else "",
        }
        rows.append((i, text, softmax(text), values))
    out = []
    for i, text, own, values in rows:
        def of(key, values=values, own=own):
            """Expected counts of the page's value without its own share; all pages for key None."""
            sums = [sum(p[k] for _, _, p, v in rows if key is None or v[key] == values[key]) for k in range(len(names))]
            return [max(s - o, 0.0) for s, o in zip(sums, own)]

        share = lambda x: [v / max(sum(x), 1e-12) for v in x]
        everything = of(None)
        prior = share([v + langid.COUNT_WEIGHT for v in everything])
        prior = share([c + langid.DOMAIN_WEIGHT * q for c, q in zip(of("domain"), prior)])
        prior = share([c + langid.HOST_WEIGHT * q for c, q in zip(of("host"), prior)])
        score = [t + math.log(q) for t, q in zip(text, prior)]
        for key in ("declared", "hint", "suffix"):
            score = [s + math.log((c + langid.COUNT_WEIGHT * 0.05) / (a + langid.COUNT_WEIGHT)) for s, c, a in zip(score, of(key), everything)]
        out.append((i, softmax(score)))
    return names, out


def test_language_equals_plain_python(spark):
    docs = [(r["lang"], r["text"]) for r in spark.read.parquet(f"{SF}/documents.parquet").limit(60).collect()]
    docs += [(None, "not known"), ("en", None), ("fr", ""), ("en", "long " * 20_000)]
    pages = [(r["page_id"], r["url"], r["html"]) for r in spark.read.parquet(f"{SF}/pages.parquet").limit(40).collect()]
    pages += [(900, None, None), (901, "", ""), (902, "http://A.example.DE:80/fr-FR/x", '<HTML class=x LANG="de"><p>' + "der die das und " * 5_000), (None, "no address", "<<<>"), (903, "http://a.example.de/", None), (903, "http://a.example.de/", None)]
    known = spark.createDataFrame(docs, "lang string, text string")
    model = langid.fit(known)
    names, want = by_hand(docs, pages)
    assert model.languages == names
    found = langid.identify(spark.createDataFrame(pages, "page_id long, url string, html string"), model).collect()
    key = lambda x: (x[0] is None, x[0] or 0, x[1])
    for (i, p), (j, q) in zip(sorted(((r["page_id"], list(r["posterior"])) for r in found), key=key), sorted(want, key=key), strict=True):
        assert i == j
        assert np.allclose(p, q, atol=2e-4), i
    best = {r["page_id"]: r["lang"] for r in found}
    assert all(best[i] == names[int(np.argmax(p))] for i, p in want if sorted(p)[-1] - sorted(p)[-2] > 1e-3)


# quality


def _texts(seed, n=240):
    rng = random.Random(seed)
    names = [f"term{i}" for i in range(200)]
    out = []
    for i in range(n):
        text = " ".join(rng.choice(names) for _ in range(rng.randrange(20, 90)))
        out.append((text if i % 3 else "!!! ".join(text.upper().split()), int(i % 3 > 0)))
    return out


def test_quality_equals_plain_compression(spark):
    sample = _texts(1)
    model = quality.fit(sample)
    given, kept = sample[::2], sample[1::2]
    for k, (good, bad) in enumerate(model.pairs):
        for label, made in ((1, good), (0, bad)):
            assert made == quality.dictionary([t.encode() for t, y in given if y == label], k)
            assert any(made.startswith(t.encode()[a : a + 40]) for t, y in given if y == label for a in range(max(1, len(t) - 40)))

    def size(data, raw):
        if raw is None:
            return len(zstd.ZstdCompressor(level=quality.LEVEL).compress(data))
        return len(zstd.ZstdCompressor(level=quality.LEVEL, dict_data=zstd.ZstdCompressionDict(raw, dict_type=zstd.DICT_TYPE_RAWCONTENT)).compress(data))

    def features(text):
        data = text.encode()
        n = max(1, len(data))
        difference = sum(size(data, good) - size(data, bad) for good, bad in model.pairs) / len(model.pairs) / n
        return [difference, size(data, None) / n, math.log(n), math.log(n) * difference]

    odd = [t for t, _ in _texts(2, 30)] + ["", "one", "ñ" * 5_000, "x " * 60_000]
    for text, got in zip(odd, model.features(odd), strict=True):
        assert np.allclose(features(text), got, atol=0.02 if len(text) < 400 else 2e-3), text[:30]  # prepared dictionaries may differ by some bytes
    x = (model.features(odd) - model.centre) / model.spread
    want = 1 / (1 + np.exp(-(x @ model.weights[:-1] + model.weights[-1])))
    rows = quality.classify(documents(spark, list(enumerate(odd))), model).collect()
    assert np.allclose([r["score"] for r in sorted(rows, key=lambda r: r["doc_id"])], want, atol=1e-9)
    # the weights are where the penalised likelihood of the kept half has no slope
    x = np.column_stack([(model.features([t for t, _ in kept]) - model.centre) / model.spread, np.ones(len(kept))])
    p = 1 / (1 + np.exp(-(x @ model.weights)))
    assert np.abs(x.T @ (p - np.array([y for _, y in kept])) + 0.01 * model.weights).max() < 1e-6


# toxicity


def _toxic_texts(seed, n=300):
    rng = random.Random(seed)
    names = [f"term{i}" for i in range(300)]
    out = []
    for i in range(n):
        words = [rng.choice(names) for _ in range(40)]
        if i % 5 == 0:
            for w in rng.sample(["idiot", "trash", "grumbled", "grumbler", "grumbling", "grumbles", "clown"], 3):
                words[rng.randrange(40)] = w
        out.append((" ".join(words), int(i % 5 == 0)))
    return out


def plain_score(model, text):
    """By definition: all entries are looked for, one after another."""
    own = set(re.findall(r"[^\W\d_]+", text.lower()))
    cols = set()
    for (n, x), columns in model.entries.columns.items():
        hits = sum(w == x if n == 0 else w.startswith(x) for w in own)
        cols.update(c for m, c in enumerate(columns, 1) if c >= 0 and hits >= m)
    for k, words in enumerate(toxicity.TOPICS.values()):
        if own & set(words.split()):
            cols.add(model.entries.size + k)
    total = sum(model.weights[c] for c in sorted(cols)) + model.weights[-2] * math.log1p(len(cols)) + model.weights[-1]
    return 1 / (1 + math.exp(-max(-40.0, min(40.0, total))))


def test_toxicity_equals_plain_python(spark):
    model = toxicity.fit(_toxic_texts(3))
    assert len(model.entries.voters()) > 15
    texts = [t for t, _ in _toxic_texts(4, 60)] + ["", "IDIOT", "grumbled grumbler grumbled", "a clown, a scum; Trash!", "ñ" * 3_000]
    rows = toxicity.classify(documents(spark, [*enumerate(texts), (900, None)]), model).collect()
    got = {r["doc_id"]: r["score"] for r in rows}
    assert np.allclose([got[k] for k in range(len(texts))], [plain_score(model, t) for t in texts], atol=1e-6)
    assert got[900] == got[texts.index("")]


def test_label_model_equals_plain_expectation_maximisation():
    """Independent voters: prior, tables and posteriors of a plain loop, and a likelihood that no round lowers."""
    rng = random.Random(7)
    votes = []
    for _ in range(150):
        y = rng.random() < 0.4
        votes.append([(1 if y else -1) if rng.random() < a else rng.choice([0, -1, 1]) for a in (0.9, 0.7, 0.8, 0.6)])
    model = toxicity.LabelModel().fit(np.array(votes, np.int8), correlated=2.0)  # no pair is that correlated
    p = [min(0.95, max(0.05, sum(v) / len(v) * 0.5 + 0.5)) for v in votes]
    likelihoods = []
    for _ in range(40):
        prior = min(1 - 1e-3, max(1e-3, sum(p) / len(p)))
        tables = []
        for v in range(4):
            sums = [[0.5, 0.5] for _ in range(3)]
            for row, q in zip(votes, p):
                sums[row[v] + 1][0] += 1 - q
                sums[row[v] + 1][1] += q
            tables.append([[s[c] / sum(t[c] for t in sums) for c in (0, 1)] for s in sums])
        joint = [[math.prod([1 - prior if c == 0 else prior, *(tables[v][row[v] + 1][c] for v in range(4))]) for c in (0, 1)] for row in votes]
        p = [b / (a + b) for a, b in joint]
        smoothing = sum(0.5 * math.log(x) for t in tables for s in t for x in s)
        likelihoods.append(sum(math.log(a + b) for a, b in joint) + smoothing)
    assert abs(model.prior - prior) < 1e-6
    assert all(np.allclose(t, u, atol=1e-6) for t, u in zip(model.tables, tables))
    assert np.allclose(model.posterior(np.array(votes, np.int8)), p, atol=1e-6)
    assert all(b >= a - 1e-6 for a, b in zip(likelihoods, likelihoods[1:]))


# the sample, and the pipeline


def test_sample_takes_texts_of_any_length(spark):
    rows = [(i, "w " * (i * 3_000 + 1)) for i in range(12)] + [(3, "another text of three"), (4, None), (5, "")]
    labels = spark.createDataFrame([(i, int(i % 2), 0) for i in range(14)], "doc_id long, quality int, toxic int")
    whole = labelled_sample(documents(spark, rows), labels, "quality", F.lit(True))
    assert max(len(t) for t, _ in whole) == 2 * (11 * 3_000 + 1) and len(whole) == 12
    few = labelled_sample(documents(spark, rows), labels, "quality", F.lit(True), most=100_000)
    assert sum(len(t) for t, _ in few) <= 100_000 and 0 < len(few) < 12


@pytest.fixture(scope="module")
def odd(spark):
    """Documents of the smallest table with odd ones among them, and more columns whose names the stages use."""
    real = spark.read.parquet(f"{SF}/documents.parquet").limit(80).select("doc_id", "text")
    rows = documents(spark, [(i if i is None else 100_000 + i, t) for i, t in TEXTS])
    more = real.selectExpr("doc_id", "text", "'en' lang", "'x' id", "1 n", "'s' score", "2 ids", "'c' cluster", "3 lines", "4 label", "'k' k1", "5 __k1")
    return rows.unionByName(more).cache()


def test_toxicity_stage_equals_plain_python(spark):
    docs = spark.read.parquet(f"{SF}/documents.parquet")
    model = toxicity.fit(labelled_sample(docs, spark.read.parquet(f"{SF}/labels.parquet"), "toxic", id_bucket("doc_id", 3) != 1))
    kept = {r["doc_id"] for r in corpus_pipeline.drop_toxic(spark, docs, SF).collect()}
    want = {r["doc_id"] for r in docs.collect() if plain_score(model, r["text"] or "") < corpus_pipeline.TOXIC}
    assert kept == want


@pytest.mark.parametrize("name", [name for name, _ in corpus_pipeline.STAGES])
def test_stages_take_odd_rows(spark, odd, name):
    stage = dict(corpus_pipeline.STAGES)[name]
    ids = lambda df: sorted((r["doc_id"] is not None, r["doc_id"] or 0) for r in df.select("doc_id").collect())
    out = stage(spark, odd, SF)
    if name != "byte_bpe":
        assert out.columns == odd.columns
        assert Counter(ids(out)) <= Counter(ids(odd))
    kept = {r["doc_id"] for r in out.select("doc_id").collect()}
    nulls = {100_003, 100_004}  # a null text and an empty one: no stage has a reason to drop them
    assert nulls <= kept and None in kept
    assert stage(spark, odd.limit(0), SF).count() == 0
    assert stage(spark, spark.createDataFrame([(None, None), (None, None)], "doc_id long, text string"), SF).count() == 2
    assert SCHEMA.split(",")[0] == "doc_id long"
