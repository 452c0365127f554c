"""Token ids in binary files of shuffled planes.

Ids of consecutive documents run on through blocks of BLOCK ids. A block, taken as little-endian 32-bit integers, is transposed
into 4 byte planes or 32 bit planes, and each plane is compressed with zstandard by itself: high planes are nearly constant.
A shard file holds, in this order (all integers little-endian):

    8 bytes      b"IDPLANE1"
    planes       of each block one after another
    documents    zstandard of the ids of documents (8 bytes each), then of their numbers of ids (8 bytes each)
    chunk index  for each block: offset in the file (8 bytes), ids (4 bytes), size of each plane (4 bytes each)
    footer       JSON with counts and offsets, then its length (4 bytes) and b"IDPLANE1"

So any block can be read by itself. Shards follow ascending document ids; a manifest has the ids before each shard.

Files go to a folder that all executors see. A task writes to a name of its own and renames the file when it is whole, and a
repeated task writes the same bytes, so lost executors and repeated attempts leave one file a shard.

Defined results: a null text counts as empty and has the end id alone; a text that spells a special token has that token's id there, as
the library gives it; a very long text runs on through as many blocks as it needs; rows with equal ids follow one another in the order
of their texts, each with its own place, and so do repeated rows; null ids come first; an empty table gives no shard; other columns are
not carried, so none can clash.
"""

from __future__ import annotations

import functools
import json
import re
import struct
import uuid
import zlib
from collections.abc import Iterator
from operator import itemgetter

import numpy as np
import pyarrow as pa
import pyarrow.fs as pafs
import zstandard as zstd
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from tokenizers import Tokenizer

from planrank.llm.common import IdCache, pieces, texts_of, tidy

MAGIC = b"IDPLANE1"
BLOCK = 1 << 16
LEVEL = 3
MANIFEST = "shard int, file string, n_docs long, n_ids long, bytes long"


def to_planes(ids: np.ndarray, bits: bool = False) -> list[bytes]:
    raw = ids.astype("<u4").view(np.uint8).reshape(-1, 4)
    if not bits:
        return [raw[:, k].tobytes() for k in range(4)]
    return [np.packbits(row, bitorder="little").tobytes() for row in np.unpackbits(raw, axis=1, bitorder="little").T]


def from_planes(planes: list[bytes], n: int) -> np.ndarray:
    if len(planes) == 4:
        return np.stack([np.frombuffer(p, np.uint8) for p in planes], axis=1).reshape(-1).view("<u4")
    rows = np.stack([np.unpackbits(np.frombuffer(p, np.uint8), count=n, bitorder="little") for p in planes])
    return np.packbits(rows.T, axis=1, bitorder="little").reshape(-1).view("<u4")


class ShardWriter:
    """Takes documents in order; holds one block and the documents' lengths."""

    def __init__(self, sink, bits: bool = False, block: int = BLOCK, level: int = LEVEL) -> None:  # noqa: ANN001
        self.sink, self.bits, self.block = sink, bits, block
        self.pack = zstd.ZstdCompressor(level=level).compress
        self.rest, self.pending = [], 0
        self.docs: list[np.ndarray] = []
        self.sizes: list[np.ndarray] = []
        self.index: list[bytes] = []
        self.at = self.n_ids = self.n_blocks = 0
        self._write(MAGIC)

    def _write(self, data: bytes) -> None:
        self.sink.write(data)
        self.at += len(data)

    def _chunk(self, ids: np.ndarray) -> None:
        packed = [self.pack(p) for p in to_planes(ids, self.bits)]
        self.index.append(struct.pack(f"<QI{len(packed)}I", self.at, len(ids), *map(len, packed)))
        self._write(b"".join(packed))

    def add(self, docs: np.ndarray, ids: np.ndarray, sizes: np.ndarray) -> None:
        self.docs.append(docs.astype("<i8"))
        self.sizes.append(sizes.astype("<u8"))
        self.rest.append(ids)
        self.pending += len(ids)
        self.n_ids += len(ids)
        if self.pending >= self.block:
            whole = np.concatenate(self.rest)
            stop = len(whole) // self.block * self.block
            for k in range(0, stop, self.block):
                self._chunk(whole[k : k + self.block])
            self.rest, self.pending = [whole[stop:]], len(whole) - stop

    def close(self) -> dict:
        if self.pending:
            self._chunk(np.concatenate(self.rest))
        table, index = b"", b"".join(self.index)
        docs_at = self.at
        sizes = []
        for part in (self.docs, self.sizes):
            packed = self.pack(np.concatenate(part).tobytes() if part else b"")
            sizes.append(len(packed))
            table += packed
        self._write(table)
        index_at = self.at
        self._write(index)
        footer = {"bits": self.bits, "block": self.block, "n_docs": int(sum(map(len, self.docs))), "n_ids": self.n_ids, "n_blocks": len(self.index), "docs_at": docs_at, "docs_bytes": sizes, "index_at": index_at}
        tail = json.dumps(footer).encode()
        self._write(tail + struct.pack("<I", len(tail)) + MAGIC)
        return footer | {"bytes": self.at}


class ShardReader:
    """Random access to blocks, and documents in order."""

    def __init__(self, source) -> None:  # noqa: ANN001
        self.source = source
        end = source.size() if callable(getattr(source, "size", None)) else source.size
        tail = self._bytes(end - 12, 12)
        if tail[4:] != MAGIC:
            raise ValueError("not a file of planes")
        size = struct.unpack("<I", tail[:4])[0]
        self.footer = json.loads(self._bytes(end - 12 - size, size))
        self.planes = 32 if self.footer["bits"] else 4
        entry = struct.Struct(f"<QI{self.planes}I")
        raw = self._bytes(self.footer["index_at"], entry.size * self.footer["n_blocks"])
        self.index = [entry.unpack_from(raw, k * entry.size) for k in range(self.footer["n_blocks"])]
        self.unpack = zstd.ZstdDecompressor().decompress

    def _bytes(self, at: int, n: int) -> bytes:
        self.source.seek(at)
        return self.source.read(n)

    def block(self, k: int) -> np.ndarray:
        at, n, *sizes = self.index[k]
        raw, ends = self._bytes(at, sum(sizes)), np.cumsum(sizes)
        return from_planes([self.unpack(raw[e - s : e]) for s, e in zip(sizes, ends, strict=True)], n)

    def table(self) -> tuple[np.ndarray, np.ndarray]:
        """Ids of the documents and their numbers of token ids."""
        a, b = self.footer["docs_bytes"]
        raw = self._bytes(self.footer["docs_at"], a + b)
        return np.frombuffer(self.unpack(raw[:a]), "<i8"), np.frombuffer(self.unpack(raw[a:]), "<u8").astype(np.int64)

    def documents(self) -> Iterator[tuple[int, int, np.ndarray]]:
        """Document id, ids before it in this shard, its ids. Holds a block and the document."""
        docs, sizes = self.table()
        have, k, start = np.empty(0, np.uint32), 0, 0
        for doc, size in zip(docs.tolist(), sizes.tolist(), strict=True):
            if len(have) < size:
                parts, got = [have], len(have)
                while got < size:
                    parts.append(self.block(k))
                    got += len(parts[-1])
                    k += 1
                have = np.concatenate(parts)
            yield doc, start, have[:size]
            have, start = have[size:], start + size


def filesystem(uri: str) -> tuple[pafs.FileSystem, str]:
    """The file system and the path in it, for any address that pyarrow can write to."""
    if uri.startswith("file:/") and not uri.startswith("file://"):
        uri = f"file://{uri[5:]}"
    return pafs.FileSystem.from_uri(uri)


#: Normaliser and pre-tokenizer of tokenizers that take words for themselves, whatever the white space and the case.
_WORDWISE = (
    {"type": "Sequence", "normalizers": [{"type": "NFC"}, {"type": "Replace", "pattern": {"Regex": "\\s+"}, "content": " "}, {"type": "Lowercase"}]},
    {
        "type": "Sequence",
        "pretokenizers": [
            {"type": "Split", "pattern": {"Regex": "'s|'t|'re|'ve|'m|'ll|'d|[\\p{L}]+|[\\p{N}]|[^\\s\\p{L}\\p{N}]+"}, "behavior": "Removed", "invert": True},
            {"type": "ByteLevel", "add_prefix_space": False, "trim_offsets": True, "use_regex": False},
        ],
    },
)
#: Texts of other characters than these are cut at blanks only.
_PLAIN = re.compile("[^\x00-&(-\xa9\xab-\xb4\xb6-\xb9\xbb-\xff]")
_RUNS = re.compile("[a-zß-öø-ÿ]+|[^a-zß-öø-ÿ ]+")


def cut(text: str) -> list[str]:
    """Pieces whose ids, one after another, are those of the text, for a tokenizer that ignores case and drops white space.

    Its words are runs of letters, single digits, runs of other signs, and an apostrophe with certain letters. So a text in which
    no apostrophe and no sign outside Latin-1 (or one of its letters without case) is can be cut where letters begin or end.
    """
    return text.split(" ") if _PLAIN.search(text) else _RUNS.findall(text.lower())


class TextEncoder:
    """Ids as the library's Tokenizer gives them with add_special_tokens=False.

    A word-wise tokenizer's texts are cut into pieces, whose ids are kept; but not a text in which one of its added tokens stands, such
    as the name of a special token, which is a piece by itself. Any other tokenizer gets whole texts.
    """

    def __init__(self, content: str) -> None:
        self.tokenizer = Tokenizer.from_str(content)
        own = json.loads(content)
        added = own.get("added_tokens") or []
        wordwise = (own.get("normalizer"), own.get("pre_tokenizer")) == _WORDWISE and own.get("post_processor") is None and not any(t["normalized"] or t["lstrip"] or t["rstrip"] or t["single_word"] for t in added)
        self.added = re.compile("|".join(re.escape(t["content"]) for t in added)) if added else None
        self.cache = IdCache(self._pieces, most=1_000_000) if wordwise else None

    def _pieces(self, new: list[str]) -> tuple[np.ndarray, np.ndarray]:
        """All new pieces as one text: no token spans a blank, and offsets tell which piece a token is of."""
        ids, sizes = [], []
        for k in range(0, len(new), 20_000):
            some = new[k : k + 20_000]
            ends = np.cumsum(np.fromiter(map(len, some), np.int64, len(some)) + 1)
            got = self.tokenizer.encode(" ".join(some), add_special_tokens=False)
            at = np.fromiter(map(itemgetter(0), got.offsets), np.int64, len(got))
            ids.append(np.array(got.ids, np.int32))
            sizes.append(np.diff(np.searchsorted(at, ends), prepend=0))
        return np.concatenate(ids), np.concatenate(sizes)

    def ids(self, texts: list[str]) -> tuple[np.ndarray, np.ndarray]:
        """All ids of the texts, and where each text's ids start, with the end of the last."""
        if self.cache is not None:
            return self.cache.ids([[x] if self.added and self.added.search(x) else cut(x) for x in texts])
        found = [np.array(self.tokenizer.encode(x, add_special_tokens=False).ids, np.int32) for x in texts]
        return np.concatenate([np.empty(0, np.int32), *found]), np.cumsum([0, *map(len, found)])


@functools.lru_cache(maxsize=2)
def _encoder(content: str) -> TextEncoder:
    return TextEncoder(content)


def write(df: DataFrame, tokenizer: str, end_id: int, folder: str, id_column: str = "doc_id", text_column: str = "text", bits: bool = False) -> DataFrame:
    """Encodes every text and writes the shards; returns the manifest, in order, once all files are there.

    `tokenizer` is the content of a tokenizers file, of a fixed size. The text is shuffled once, by ranges of ids.
    """
    sent = df.sparkSession.sparkContext.broadcast(tokenizer)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        shard = TaskContext.get().partitionId()
        system, root = filesystem(folder)
        name = f"shard-{shard:06d}.planes"
        draft = f"{root}/.{name}.{uuid.uuid4().hex}"
        writer = sink = None
        coder = _encoder(sent.value)
        for batch in batches:
            for part in pieces(batch, "text"):
                if writer is None:
                    system.create_dir(root, recursive=True)
                    sink = system.open_output_stream(draft)
                    writer = ShardWriter(sink, bits)
                ids, bounds = coder.ids(texts_of(part, "text"))
                docs = part.column("id").fill_null(-(2**63)).to_numpy(zero_copy_only=False)
                writer.add(docs, np.insert(ids, bounds[1:], end_id), np.diff(bounds) + 1)
        if writer is not None:
            made = writer.close()
            sink.close()
            system.move(draft, f"{root}/{name}")
            yield pa.RecordBatch.from_pylist([{"shard": shard, "file": f"{folder}/{name}", "n_docs": made["n_docs"], "n_ids": made["n_ids"], "bytes": made["bytes"]}], pa.schema([("shard", pa.int32()), ("file", pa.string()), ("n_docs", pa.int64()), ("n_ids", pa.int64()), ("bytes", pa.int64())]))

    rows = df.select(F.col(id_column).cast("long").alias("id"), F.col(text_column).alias("text")).repartitionByRange("id").sortWithinPartitions("id", "text").mapInArrow(tidy(run), MANIFEST).collect()
    shards = sorted(rows, key=lambda r: r.shard)  # one row a file
    before = np.cumsum([0, *(r.n_ids for r in shards)]).tolist()
    return df.sparkSession.createDataFrame([(*r, b) for r, b in zip(shards, before, strict=False)], f"{MANIFEST}, start long")


def read(manifest: DataFrame, id_column: str = "doc_id") -> DataFrame:
    """A row per document of the files: its id, `start` (ids of all documents before it), n_tokens and ids_crc32."""
    return _read(manifest, id_column, False)


def read_ids(manifest: DataFrame, id_column: str = "doc_id") -> DataFrame:
    """As read(), with the ids themselves in `ids`."""
    return _read(manifest, id_column, True)


def _read(manifest: DataFrame, id_column: str, with_ids: bool) -> DataFrame:
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for row in batch.to_pylist():
                system, path = filesystem(row["file"])
                with system.open_input_file(path) as source:
                    rows: list[tuple] = []
                    held = 0
                    for doc, start, ids in ShardReader(source).documents():
                        rows.append((None if doc == -(2**63) else doc, row["start"] + start, len(ids), zlib.crc32(ids.astype("<u4").tobytes()), *([ids.astype(np.int32)] if with_ids else [])))
                        held += len(ids) if with_ids else 4
                        if held > 200_000:
                            yield _batch(rows)
                            rows, held = [], 0
                    if rows:
                        yield _batch(rows)

    shape = "id long, start long, n_tokens long, ids_crc32 long" + (", ids array<int>" if with_ids else "")
    files = manifest.select("file", "start").repartition(max(1, manifest.count()), "file")
    return files.mapInArrow(tidy(run), shape).withColumnRenamed("id", id_column)


def _batch(rows: list[tuple]) -> pa.RecordBatch:
    columns = list(zip(*rows, strict=True))
    arrays = [pa.array(c, pa.int64()) for c in columns[:4]] + [pa.array(c, pa.list_(pa.int32())) for c in columns[4:]]
    return pa.RecordBatch.from_arrays(arrays, ["id", "start", "n_tokens", "ids_crc32", "ids"][: len(arrays)])
