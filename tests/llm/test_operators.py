"""Each operator on odd documents, against the libraries or plain Python."""

import hashlib
import io
import math
import os
import random
import re
import time
import zlib

import numpy as np
from planrank import _tokenizer_assets
import pyarrow as pa
import pytest
import tiktoken
from pyspark.sql import functions as F
from tokenizers import Tokenizer

from planrank.llm import bpe, decontaminate, langid, licences, linededup, neardup, planes, quality, topk, toxicity
from planrank.llm.common import labelled_sample
from tests.llm.helpers import TEXTS, components, documents, shingles


def sha(x):
    return hashlib.sha256(x).hexdigest()


# byte-level BPE


@pytest.fixture(scope="module")
def ranks():
    return bpe.read_ranks(_tokenizer_assets.path("byte_bpe_multi_50k.tiktoken"))


@pytest.fixture(scope="module")
def library(ranks):
    return tiktoken.Encoding("own", pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=bpe.vocabulary(ranks).ids, special_tokens={})


def test_bpe_equals_the_library(spark, ranks, library):
    docs = documents(spark)
    for coded in (bpe.round_trip(docs, ranks, _tokenizer_assets.PATTERN), bpe.decode(bpe.encode(docs, ranks, _tokenizer_assets.PATTERN), ranks)):
        rows = bpe.digests(coded).collect()
        want = [(i, t or "", library.encode_ordinary(t or "")) for i, t in TEXTS]
        assert sorted((r["doc_id"] or -1, r["n_tokens"], r["ids_sha256"], r["decoded_sha256"]) for r in rows) == sorted((i or -1, len(x), sha(",".join(map(str, x)).encode()), sha(t.encode())) for i, t, x in want)
    assert bpe.round_trip(documents(spark, []), ranks, _tokenizer_assets.PATTERN).count() == 0


def test_bpe_random_bytes(ranks, library):
    rng = random.Random(3)
    texts = ["".join(chr(rng.choice([rng.randrange(32, 127), rng.randrange(0x80, 0x2FFF), 32, 10])) for _ in range(rng.randrange(60))) for _ in range(300)]
    coder = bpe.Encoder(bpe.vocabulary(ranks), _tokenizer_assets.PATTERN)
    ids, at = coder.encode(texts)
    assert [ids[a:b].tolist() for a, b in zip(at, at[1:])] == [library.encode_ordinary(t) for t in texts]


def test_bpe_long_pieces(ranks, library):
    """Pieces on both sides of the longest row of a matrix, and one of a megabyte within seconds."""
    rng = random.Random(11)
    words = bpe.vocabulary(ranks)
    for n in (bpe.LONGEST_ROW - 1, bpe.LONGEST_ROW, bpe.LONGEST_ROW + 1, 6_000):
        for alphabet in ("ab", "abcdefghijklmnopqrstuvwxyz", "é"):
            piece = "".join(rng.choice(alphabet) for _ in range(n))
            assert words.encode_pieces([piece.encode()])[0].tolist() == library.encode_ordinary(piece), (n, alphabet)
    began = time.perf_counter()
    piece = "".join(rng.choice("abcdefghijklmnopqrstuvwxyz") for _ in range(1_000_000)).encode()
    assert b"".join(words.tokens[i] for i in words.encode_pieces([piece])[0].tolist()) == piece
    assert time.perf_counter() - began < 60


# planes


@pytest.mark.parametrize("bits", [False, True])
def test_planes_files(spark, tmp_path, bits):
    with open(_tokenizer_assets.path("word_bpe_49k.json"), encoding="utf-8") as f:
        content = f.read()
    tool = Tokenizer.from_str(content)
    texts = [*TEXTS, (90, "a <|endoftext|> b<|startoftext|>Ünï <|ENDOFTEXT|>"), (91, "<|endoftext|>")]
    manifest = planes.write(documents(spark, texts), content, 2, f"file://{tmp_path}/p", bits=bits)
    rows = planes.read_ids(manifest).orderBy("start").collect()
    assert 49407 in rows[-1]["ids"]
    order = sorted(texts, key=lambda x: (x[0] is not None, x[0] or 0, x[1] is not None, (x[1] or "").encode()))
    start = 0
    for r, (i, t) in zip(rows, order, strict=True):
        want = tool.encode(t or "", add_special_tokens=False).ids + [2]
        assert (r["doc_id"], r["start"], r["n_tokens"], r["ids"]) == (i, start, len(want), want)
        assert r["ids_crc32"] == zlib.crc32(np.array(want, "<u4").tobytes())
        start += len(want)
    assert planes.read(planes.write(documents(spark, []), content, 2, f"file://{tmp_path}/q")).count() == 0


def test_planes_are_exact_and_blocks_stand_alone():
    ids = np.random.default_rng(1).integers(0, 2**32, 1000, dtype=np.uint32)
    for bits in (False, True):
        for n in (0, 1, 7, 8, 1000):
            assert (planes.from_planes(planes.to_planes(ids[:n], bits), n) == ids[:n]).all()
        sink = io.BytesIO()
        writer = planes.ShardWriter(sink, bits, block=64)
        writer.add(np.array([5, 6]), ids[:300], np.array([100, 200]))
        writer.add(np.array([7]), ids[300:301], np.array([1]))
        writer.close()

        class Source(io.BytesIO):
            def size(self):
                return len(self.getvalue())

        reader = planes.ShardReader(Source(sink.getvalue()))
        assert (reader.block(2) == ids[128:192]).all()
        assert [(d, s, len(x)) for d, s, x in reader.documents()] == [(5, 0, 100), (6, 100, 200), (7, 300, 1)]


def test_cutting_equals_whole_texts():
    with open(_tokenizer_assets.path("word_bpe_49k.json"), encoding="utf-8") as f:
        content = f.read()
    tool, coder = Tokenizer.from_str(content), planes._encoder(content)
    assert coder.cache is not None
    rng = random.Random(5)
    alphabet = "aAbZ éÉßÀ019.,!?'’-_#\n\t ªºµ×÷²¼ñÑ日́İǅ\x85\xa0\x1c"
    texts = ["".join(rng.choice(alphabet) for _ in range(rng.randrange(40))) for _ in range(3_000)] + ["it's IT'S 'S ''s a.'s", "<|endoftext|>x", "日 <|endoftext|> é<|startoftext|>'s", "<|EndOfText|> <| endoftext |>"]
    ids, at = coder.ids(texts)
    for t, a, b in zip(texts, at, at[1:]):
        assert ids[a:b].tolist() == tool.encode(t, add_special_tokens=False).ids, t


def test_other_tokenizers_get_whole_texts(spark, tmp_path):
    """A tokenizer of another make, whose tokens span blanks and whose case counts."""
    from tokenizers import models, pre_tokenizers

    tool = Tokenizer(models.BPE(vocab={"a": 0, "A": 1, " ": 2, "b": 3, "a ": 4, "a b": 5}, merges=[("a", " "), ("a ", "b")]))
    tool.pre_tokenizer = pre_tokenizers.Split("|", "removed")
    texts = [(1, "a b"), (2, "A ba"), (3, None), (4, "b|a b")]
    manifest = planes.write(documents(spark, texts), tool.to_str(), 9, f"file://{tmp_path}/p")
    assert {r["doc_id"]: r["ids"] for r in planes.read_ids(manifest).collect()} == {i: [*tool.encode(t or "", add_special_tokens=False).ids, 9] for i, t in texts}


# near duplicates


@pytest.mark.parametrize("block", [neardup.BLOCK_BYTES, 4_000])
@pytest.mark.parametrize("n", [2, 5])
def test_near_duplicates_equal_all_pairs(spark, n, block):
    rng = random.Random(n)
    rows = list(TEXTS)
    base = [f"w{rng.randrange(500)}" for _ in range(120)]
    for i in range(100, 160):  # a dense group of near copies, some farther
        copy = list(base)
        for _ in range(rng.choice([1, 2, 5, 9])):
            copy[rng.randrange(120)] = f"x{i}{rng.randrange(99)}"
        rows.append((i, " ".join(copy)))
    rows += [(i, " ".join(base)) for i in range(200, 230)]
    rows += [(i, " ".join(f"u{rng.randrange(50)}" for _ in range(rng.randrange(1, 30)))) for i in range(300, 420)]
    found = neardup.near_duplicates(documents(spark, rows), words=n, block=block).collect()
    want = components(rows, n)
    assert len(found) == len(rows)
    for r in found:
        if r["doc_id"] is None:
            assert r["component_id"] is None and r["kept"]
        else:
            assert r["component_id"] == want[r["doc_id"]], r
            assert r["kept"] == (r["doc_id"] == want[r["doc_id"]])
    sizes = {}
    for i, t in rows:
        sizes.setdefault(i, set()).add(len(shingles(t, n)))
    assert all(r["n_shingles"] in sizes[r["doc_id"]] for r in found)


def test_near_duplicates_of_nothing(spark):
    assert neardup.near_duplicates(documents(spark, [])).count() == 0
    rows = neardup.near_duplicates(documents(spark, [(1, None), (2, ""), (3, None)])).collect()
    assert {(r["doc_id"], r["n_shingles"], r["component_id"], r["kept"]) for r in rows} == {(1, 0, 1, True), (2, 0, 2, True), (3, 0, 3, True)}


def test_rows_of_one_id_are_one_document(spark):
    a, b = " ".join(f"p{i}" for i in range(40)), " ".join(f"q{i}" for i in range(40))
    rows = [(5, a), (5, b), (2, b), (9, a), (7, a + " end")]
    assert {r["component_id"] for r in neardup.near_duplicates(documents(spark, rows), 2).collect()} == {2}


def test_large_nodes_pass_in_parts():
    rng = np.random.default_rng(2)
    base = rng.integers(0, 2**32, 64, dtype=np.uint64).astype(np.uint32)
    tokens = np.tile(base, (400, 1))
    for k in range(400):
        tokens[k, rng.integers(0, 64, 4)] = rng.integers(0, 2**32, 4, dtype=np.uint64)
    marks, ids, sizes = (tokens & 255).astype(np.uint8), np.arange(400), np.full(400, 100)
    u, v, lead = neardup._in_parts(ids, sizes, marks, most=37)
    joined = {0}
    pairs = list(zip(u.tolist(), v.tolist()))
    for _ in range(400):
        joined |= {x for p in pairs for x in p if p[0] in joined or p[1] in joined}
    assert len(joined) == 400 and len(pairs) == 399 and len(lead) < 400


def test_followers_left_behind_are_found_by_other_batches():
    """Cut copies of one set, dealt over two batches that both leave followers behind: links between the batches are never lost."""
    levels, trees = neardup.plan_trees(1_000)
    for seed in range(30):
        own = np.random.default_rng(seed).integers(0, 2**63, 100, dtype=np.uint64)
        sizes = [[100, 98, 96, 94, 93, 92], [74, 73, 72, 71, 70, 69, 68, 67]]
        batches = [pa.RecordBatch.from_arrays([pa.array(x, pa.int64()), pa.array(x, pa.int64()), pa.array([neardup.tokens_of(own[:n]).tobytes() for n in x], pa.binary())], ["id", "n", "tokens"]) for x in sizes]
        nodes = pa.Table.from_batches(neardup._walk(iter(batches), levels, trees, combined=4), pa.schema([("node", pa.int64()), ("id", pa.int64()), ("n", pa.int64()), ("marks", pa.binary()), ("tie", pa.int64())])).sort_by("node")
        pairs = [p for b in neardup._ties(iter(nodes.combine_chunks().to_batches())) for p in zip(b.column("u").to_pylist(), b.column("v").to_pylist(), strict=True)]
        joined = {100}
        for _ in range(20):
            joined |= {x for p in pairs for x in p if p[0] in joined or p[1] in joined}
        assert joined == {n for x in sizes for n in x}, seed  # 74 of 92 is a link


def test_measured_recall():
    """Pairs at similarity 0.8 among sets that have nothing to do with them, through walk and ties: all but a few are tied."""
    rng = np.random.default_rng(4)
    levels, trees = neardup.plan_trees(6_000)
    tokens, sizes = [], []
    for _ in range(3_000):
        own = rng.integers(0, 2**63, 100, dtype=np.uint64)
        for part in (own[:90], own[10:]):  # 80 in both of 100 in all
            tokens.append(neardup.tokens_of(part).tobytes())
            sizes.append(len(part))
    ids = list(range(6_000))
    batch = pa.RecordBatch.from_arrays([pa.array(ids), pa.array(sizes, pa.int64()), pa.array(tokens, pa.binary())], ["id", "n", "tokens"])
    nodes = pa.Table.from_batches(neardup._walk(iter([batch]), levels, trees), pa.schema([("node", pa.int64()), ("id", pa.int64()), ("n", pa.int64()), ("marks", pa.binary()), ("tie", pa.int64())])).sort_by("node")
    tied = {tuple(sorted(p)) for b in neardup._ties(iter(nodes.combine_chunks().to_batches())) for p in zip(b.column("u").to_pylist(), b.column("v").to_pylist(), strict=True)}
    assert sum((k, k + 1) in tied for k in range(0, 6_000, 2)) >= 0.99 * 3_000


def test_components_in_rounds_equal_one_task(spark):
    rng = random.Random(8)
    edges = spark.createDataFrame([(rng.randrange(300), rng.randrange(300)) for _ in range(180)], "u long, v long")
    one, rounds = (sorted(tuple(r) for r in neardup.components(edges, few).collect()) for few in (1_000_000, 0))
    assert one == rounds and one


@pytest.mark.parametrize("sets", [1_000, 256_410, 30_000_000])
def test_planned_trees_reach_the_recall(sets):
    """Trees share their tokens: the misses at similarity 0.8 are averaged over how many of 64 are equal."""
    levels, trees = neardup.plan_trees(sets)

    def lost(p, level):
        one = 1 - p + p * lost(p, level - 1) if level else 0.0
        return 0.75 * one + 0.25 * one * one

    chances = [(m, math.comb(64, m) * 0.8**m * 0.2 ** (64 - m)) for m in range(65)]
    assert sum(c * (lost(m / 64, levels) ** trees if m >= 36 else 1) for m, c in chances) <= 1e-5
    with pytest.raises(ValueError):
        neardup.plan_trees(sets, 0.999999)


def test_components_of_chains(spark):
    rng = random.Random(1)
    edges = [(i, i + 1) for i in range(60) if i % 20 != 19] + [(100, 100), (300, 200), (200, 250)]
    rng.shuffle(edges)
    found = {r["id"]: r["label"] for r in neardup.components(spark.createDataFrame(edges, "u long, v long")).collect()}
    assert found == {**{i: i // 20 * 20 for i in range(60)}, 200: 200, 250: 200, 300: 200}


# line dedup


def plain_line_dedup(rows, words=8, lines=3):
    """By the definition, over ids in order."""
    windows, docs = {}, []
    for i, t in sorted(rows, key=lambda x: (x[0] is not None, x[0] or 0)):
        plain = str.maketrans(linededup.BLANKS, " " * len(linededup.BLANKS))
        solid = [(p, y) for p, x in enumerate((t or "").split("\n")) if (y := x.translate(plain).strip(" "))] if t is not None else []
        w = [max(len(x) - len(x.replace(" ", "")) + 1, len(x) // linededup.LETTERS_A_WORD) for _, x in solid]
        own = set()
        for s in range(len(solid)):
            for n in range(1, lines + 1):
                if s + n <= len(solid) and (sum(w[s : s + n]) >= words or n == lines):
                    own.add((s, n))
                    break
            for n in range(1, lines + 1):
                if s - n + 1 >= 0 and (sum(w[s - n + 1 : s + 1]) >= words or n == lines):
                    own.add((s - n + 1, n))
                    break
        docs.append((i, t, solid, own))
        for s, n in own:
            key = tuple(x for _, x in solid[s : s + n])
            windows.setdefault(key, []).append(((i is not None, i or 0), s))
    out = []
    for i, t, solid, own in docs:
        gone = {solid[s + k][0] for s, n in own for k in range(n) if min(windows[tuple(x for _, x in solid[s : s + n])]) < ((i is not None, i or 0), s)}
        out.append((i, None if t is None else "\n".join(x for p, x in enumerate(t.split("\n")) if p not in gone), len(gone)))
    return out


def test_line_dedup_by_definition(spark):
    rng = random.Random(4)
    pool = [" ".join(f"l{k}w{j}" for j in range(rng.choice([1, 2, 3, 5, 9, 14]))) for k in range(40)] + ["", "  "]
    rows = [*TEXTS, *((i, "\n".join(rng.choice(pool) for _ in range(rng.randrange(1, 14)))) for i in range(100, 190))]
    cut = linededup.restored(documents(spark, rows))
    assert set(documents(spark, []).columns) <= set(cut.columns)
    got = sorted(((r["doc_id"] if r["doc_id"] is not None else -1, r["text"] or "", r["n_removed"]) for r in cut.collect()))
    assert got == sorted((i if i is not None else -1, t or "", n) for i, t, n in plain_line_dedup(rows))
    joined = linededup.restored(documents(spark, rows), most=0)  # without a broadcast
    assert sorted(((r["doc_id"] if r["doc_id"] is not None else -1, r["text"] or "", r["n_removed"]) for r in joined.collect())) == got
    assert linededup.restored(documents(spark, [])).count() == 0


def test_line_dedup_of_other_blanks(spark):
    """Carriage returns, tabs and scripts without blanks."""
    passage, kanji = "one two three four five six seven eight nine", "日本語の長い文章" * 13
    rows = [(1, f"{passage}\n{kanji}\nend"), (2, f"start\n\t{passage.replace(' ', chr(9))}\r\n{kanji}\r\nother"), (3, passage.replace(" ", "\u00a0"))]
    cut = {r["doc_id"]: r["text"] for r in linededup.restored(documents(spark, rows)).collect()}
    assert cut == {1: rows[0][1], 2: "start\nother", 3: ""}
    assert [(i, t) for i, t, _ in plain_line_dedup(rows)] == sorted(cut.items())


def test_runs_are_maximal(spark):
    """A block of lines that an earlier document has is one run, whatever windows it falls into; with its source."""
    block = "\n".join(f"line {k} of the block with quite enough words for one" if k % 3 else f"{k}" for k in range(9))
    rows = [(7, f"head\n{block}\ntail"), (9, f"a\n\nb\n{block}\nc"), (None, "x"), (12, f"{block}\n{block}")]
    runs = sorted((r["id"], r["first"], r["last"], r["lines"], r["source_id"], r["source_first"]) for r in linededup.repeated_runs(documents(spark, rows)).collect())
    assert runs == [(9, 3, 11, 9, 7, 1), (12, 0, 8, 9, 7, 1), (12, 9, 17, 9, 7, 1)]


def test_line_dedup_has_no_python(spark):
    text = linededup.repeated_lines(documents(spark))._jdf.queryExecution().executedPlan().toString()
    assert not re.search("Python|Pandas|Arrow", text)


# decontamination

WORD = re.compile(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+")


def plain_hits(text, items, width=10):
    lower = lambda t: WORD.findall((t or "").translate(str.maketrans("ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")))
    w, hit, names = lower(text), set(), set()
    for i, t in items:
        x = lower(t)
        if not x:
            continue
        n = min(width, len(x))
        for s in range(len(x) - n + 1):
            for k in range(len(w) - n + 1):
                if w[k : k + n] == x[s : s + n]:
                    hit.update(range(k, k + n))
                    names.update([] if i is None else [str(i)])
    return len(w), len(hit), sorted(names)


@pytest.mark.parametrize("most", [32_000_000, 60])
def test_decontamination_by_definition(spark, most):
    q = "Which of the Seven seas is the largest, and how deep is its deepest trench in metres?"
    items = [(1, q), (2, "one"), (3, None), (4, "--"), (10, "the old river bank today"), (11, "the old river bank today"), (12, "ñandú — 日本語"), (None, "without an id"), (1, "deep is its")]
    rows = [*TEXTS[:9], (20, f"Before. {q.upper()}! After that"), (21, "which of the seven seas is the largest and how deep it was"), (22, "one, two; ONE")]
    bench = spark.createDataFrame(items, "item_id long, text string")
    found = {r["doc_id"]: r for r in decontaminate.find(documents(spark, rows), bench, most=most).collect()}
    for i, t in rows:
        assert (found[i]["n_words"], found[i]["n_hit"], found[i]["items"]) == plain_hits(t, items), i
    text = dict(rows)[20]
    assert [text[s["start"] : s["end"]] for s in found[20]["spans"]] == [q.upper().rstrip("?")]
    none = decontaminate.find(documents(spark, rows), bench.limit(0)).agg(F.sum("n_hit")).first()[0]
    assert none == 0
    assert decontaminate.find(documents(spark, []), bench).count() == 0


@pytest.mark.parametrize("blank", ["\u00a0", "\u0085", "\u2003", "\u2028", "\u202f", "\u3000"])
def test_other_blanks_are_parts_of_words(spark, blank):
    short, long = f"la question{blank}: combien", f"voici la question{blank}: combien de mers y a-t-il{blank}? une deux trois quatre cinq{blank}six sept"
    items, rows = [(1, short), (2, long)], [(1, f"Avant. {short} apres"), (2, f"Avant. {long} apres"), (3, "la question : combien")]
    found = {r["doc_id"]: r for r in decontaminate.find(documents(spark, rows), spark.createDataFrame(items, "item_id long, text string")).collect()}
    for i, t in rows:
        assert (found[i]["n_words"], found[i]["n_hit"], found[i]["items"]) == plain_hits(t, items), i
    assert [found[i]["n_hit"] > 0 for i in (1, 2, 3)] == [True, True, False]


# licences


def test_licences(spark):
    mit = licences.TEXTS["MIT"]
    rows = [
        *TEXTS,
        (50, mit),
        (51, "Copyright (c) 2020 Someone\n\n" + mit.upper().replace(",", " ,").replace("SUBLICENSE", "sublicence")),
        (52, mit + " And more."),
        (53, "words\n  released under the MIT Licence \nAll rights reserved.\nAll rights reserved"),
    ]
    found = {r["doc_id"]: r for r in licences.scan(documents(spark, rows)).collect()}
    assert found[50]["license"] == found[51]["license"] == "MIT"
    assert found[52]["license"] is None
    assert found[53]["notices"] == ["MIT", "proprietary"]
    assert all(found[i]["license"] is None and found[i]["notices"] == [] for i, _ in TEXTS)
    assert licences.scan(documents(spark, [])).count() == 0
    text = licences.scan(documents(spark))._jdf.queryExecution().executedPlan().toString()
    assert not re.search("Python|Pandas|Arrow", text)


@pytest.mark.skipif(not os.path.isdir("/usr/share/common-licenses"), reason="no licence texts on this machine")
def test_long_licences(spark):
    """Whole texts as a system has them, with other cases, blanks, signs and copyright lines."""
    read = lambda name: open(f"/usr/share/common-licenses/{name}", encoding="utf-8").read()
    names = {"Apache-2.0": "Apache-2.0", "CC0-1.0": "CC0-1.0", "GPL-2": "GPL-2.0", "GPL-3": "GPL-3.0", "LGPL-2.1": "LGPL-2.1", "LGPL-3": "LGPL-3.0", "MPL-2.0": "MPL-2.0"}
    rows = [(k, read(name)) for k, name in enumerate(names)]
    rows += [(100 + k, "Copyright (C) 1999 Somebody Else\n" + t.upper().replace("\n", " \r\n ").replace("HTTPS:", "http:")) for k, t in rows]
    rows += [(200, read("GPL-2").partition("    How to Apply")[0]), (201, read("GPL-3") + "x"), (300, "A licence of our own, word for word."), (301, "A license of our own (word for word)")]
    found = {r["doc_id"]: r["license"] for r in licences.scan(documents(spark, rows), more={"own": rows[-2][1]}).collect()}
    assert [found[k] for k in range(7)] == [found[100 + k] for k in range(7)] == list(names.values())
    assert (found[200], found[201], found[300], found[301]) == ("GPL-2.0", None, "own", "own")


# classifiers


def _labelled(spark):
    rng = random.Random(9)
    names = [f"term{i}" for i in range(400)]
    rows, labels = [], []
    for i in range(600):
        words = [rng.choice(names) for _ in range(60)]
        toxic, bad = i % 7 == 0, i % 5 == 0
        if toxic:
            for w in rng.sample(["dolt", "oafish", "cretinly", "cretinous", "cretine", "cretinish", "ninny"], 3):
                words[rng.randrange(60)] = w
        text = " ".join(words)
        rows.append((i, "!!! ".join(text.upper().split()) + "!!!" if bad else text))
        labels.append((i, 0 if bad else 1, int(toxic)))
    return documents(spark, rows), spark.createDataFrame(labels, "doc_id long, quality int, toxic int")


def test_classifiers_learn_and_hold_out(spark):
    docs, labels = _labelled(spark)
    for name, fit, classify, cut in (("toxic", toxicity.fit, toxicity.classify, 0.7), ("quality", quality.fit, quality.classify, 0.3)):
        model = fit(labelled_sample(docs, labels, name, F.col("doc_id") % 3 != 1))
        scores = classify(docs, model).join(labels, "doc_id").where("doc_id % 3 = 1").collect()
        right = np.mean([(r["score"] >= cut) == (r[name] == 1) for r in scores])
        assert right > 0.95, (name, right)
        odd = classify(documents(spark), model).collect()
        assert len(odd) == len(TEXTS) and all(0 <= r["score"] <= 1 for r in odd)
        blank = {r["score"] for r in odd if r["doc_id"] in (3, 4)}
        assert len(blank) == 1
        assert classify(documents(spark, []), model).count() == 0


def test_classifiers_without_labels(spark):
    docs, labels = _labelled(spark)
    none = labelled_sample(docs, labels.limit(0), "toxic", F.lit(True))
    assert none == []
    assert {r["score"] for r in toxicity.classify(documents(spark), toxicity.fit(none)).collect()} == {0.0}
    assert {r["score"] for r in quality.classify(documents(spark), quality.fit(none)).collect()} == {0.5}
    twice = spark.createDataFrame([(1, 1, 0), (1, 1, 1), (2, None, None), (None, 1, 1), (4, 0, 1)], "doc_id long, quality int, toxic int")
    assert labelled_sample(docs, twice, "toxic", F.lit(True))[0][1] == 1
    assert len(labelled_sample(docs, labels, "toxic", F.lit(True), rows=10)) == 10


def test_label_model_finds_accuracies_and_correlations():
    rng = np.random.default_rng(0)
    y = rng.random(4_000) < 0.3
    votes = np.zeros((4_000, 5), np.int8)
    for v, accuracy in enumerate((0.9, 0.8, 0.7)):
        right = rng.random(4_000) < accuracy
        votes[:, v] = np.where(right == y, 1, -1)
    votes[:, 3] = votes[:, 2]  # a copy of a voter says nothing new
    votes[:, 4] = np.where(rng.random(4_000) < 0.5, 0, votes[:, 0])
    model = toxicity.LabelModel().fit(votes)
    assert any({2, 3} <= set(g) for g in model.groups)
    assert abs(model.prior - 0.3) < 0.08
    assert ((model.posterior(votes) > 0.5) == y).mean() > 0.88


# language


def test_language_of_pages(spark):
    docs = spark.read.parquet("/root/testdata/sf0.001/documents.parquet")
    pages = spark.read.parquet("/root/testdata/sf0.001/pages.parquet")
    model = langid.fit(docs)
    found = langid.identify(pages, model)
    hint = F.regexp_extract("url", "^[^:]*://[^/]*/([a-z]{2})/", 1)
    both = found.join(pages.select("page_id", hint.alias("want")), "page_id").where("want != ''").collect()
    assert np.mean([r["lang"] == r["want"] for r in both]) > 0.97
    odd = spark.createDataFrame(
        [(1, None, None, 1), (2, "", "", 1), (3, "http://x.example.de/de/a", None, 1), (3, "http://x.example.de/de/a", None, 1), (4, None, "<html lang=fr><p>Le chat de la maison", 2), (None, "nonsense", "<<<>>", 3)],
        "page_id long, url string, html string, host int",
    )
    rows = langid.identify(pages.select("page_id", "url", "html").unionByName(odd.drop("host")), model).where("page_id IS NULL OR page_id < 5").collect()
    assert all(abs(sum(r["posterior"]) - 1) < 1e-9 for r in rows)
    assert len(langid.identify(odd, model).collect()) == 6
    assert {r["lang"] for r in langid.identify(odd, langid.fit(docs.limit(0))).collect()} == {None}
    assert langid.identify(odd.limit(0), model).count() == 0


def test_other_evidence_decides_where_text_says_little(spark):
    docs = spark.read.parquet("/root/testdata/sf0.001/documents.parquet")
    model = langid.fit(docs)
    texts = {r["lang"]: r["text"] for r in docs.groupBy("lang").agg(F.max_by("text", "n_chars").alias("text")).collect()}
    pages = [(i, f"http://h{i % 5}.example.org/", f'<html lang="{lang}"><p>{texts[lang][i * 40 : i * 40 + 300]}</p>') for i, lang in enumerate(["en", "fr"] * 20)]
    pages.append((99, "http://h1.example.org/", '<html lang="fr"><p>...</p>'))
    found = {r["page_id"]: r for r in langid.identify(spark.createDataFrame(pages, "page_id long, url string, html string"), model).collect()}
    assert found[99]["lang"] == "fr"


# exact top-k


def plain_top(rows, k):
    ok = [(i, [int(np.floor(64 * x)) for x in v]) for i, v in rows if i is not None and v is not None and all(x is not None and np.isfinite(x) for x in v)]
    out = []
    for q, v in {(i, tuple(v)) for i, v in ok if i % 3 == 0}:
        best = {(-sum(a * b for a, b in zip(v, w)), i) for i, w in ok if i != q}
        out += [(q, r + 1, i, -s) for r, (s, i) in enumerate(sorted(best)[:k])]
    return sorted(out)


@pytest.mark.parametrize(("block", "wide"), [(8_192, 32), (40, 3), (10, 2)])
def test_top_k_equals_brute_force(spark, block, wide):
    rng = np.random.default_rng(8)
    heads = rng.normal(size=(5, 12))
    rows = [(i, (heads[i % 5] + 0.3 * rng.normal(size=12)).tolist()) for i in range(300)]
    rows += [(i, rows[3][1]) for i in range(300, 360)]  # many equal vectors
    rows += [(400, None), (401, [None] * 12), (402, [float("nan")] * 12), (403, [float("inf")] + [0.0] * 11), (None, rows[0][1]), (405, [0.0] * 12), (0, rows[0][1])]
    df = spark.createDataFrame([(i, v, "x", 1) for i, v in rows], "vec_id long, embedding array<double>, score string, rank int")
    found = topk.top_k(topk.integer_vectors(df), F.col("vec_id") % 3 == 0, 7, block=block, query_block=20 if block < 100 else 4_096, wide=wide)
    assert sorted(tuple(r) for r in found.collect()) == plain_top(rows, 7)


def test_cells_prune_what_is_far(spark):
    """Heaps that lie far apart: most pairs are never met, and the result is that of brute force."""
    rng = np.random.default_rng(5)
    heads = 40 * np.eye(16)
    rows = [(i, (heads[i % 16] + 0.2 * rng.normal(size=16)).tolist()) for i in range(800)]
    told = {}
    df = spark.createDataFrame(rows, "vec_id long, embedding array<double>")
    found = topk.top_k(topk.integer_vectors(df), F.col("vec_id") % 3 == 0, 2, block=16, told=told)
    assert sorted(tuple(r) for r in found.collect()) == plain_top(rows, 2)
    assert told["met"] < 0.5


def test_top_k_of_little(spark):
    schema = "vec_id long, embedding array<double>"
    assert topk.top_k(topk.integer_vectors(spark.createDataFrame([], schema)), F.lit(True)).count() == 0
    assert topk.top_k(topk.integer_vectors(spark.createDataFrame([(0, [1.0])], schema)), F.lit(True)).count() == 0
    two = topk.top_k(topk.integer_vectors(spark.createDataFrame([(0, [1.0]), (5, [-0.01, 2.0])], schema)), F.col("vec_id") == 0)
    assert [tuple(r) for r in two.collect()] == [(0, 1, 5, -64)]


def test_large_numbers_stay_exact():
    big = np.array([[2**31, 3], [2**31 - 1, 7]], np.int64)
    rows, ids, scores = topk.dual_search(big, np.full(2, np.iinfo(np.int64).min), big, np.array([1, 2]), 2)
    assert dict(zip(zip(rows.tolist(), ids.tolist()), scores.tolist()))[0, 2] == 2**31 * (2**31 - 1) + 21
