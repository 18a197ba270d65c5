"""Token ids in binary files of patched frame-of-reference blocks.

A file (``.pfor``) holds consecutive documents of one partition, in order.  Their ids are cut in blocks of
``BLOCK``; of each block the minimum is subtracted, the rest is packed at the width that holds
``KEEP`` of its values, and larger ones go to an exception list.  An index gives each block's start.

File, little-endian: magic ``PFB1``; u64 documents, u64 ids, u64 ids of the partition before this file,
u32 block size; i64 doc_id and u8 null mark per document; u64 length per document; per block u32 minimum, u8 width,
u32 exceptions; u64 block starts within the payload, in bytes; payload: each block's packed words,
padded to bytes, in order; exception positions (u32, of the file's ids); exception values (u32, before
subtraction).

Scale: documents are dealt by ranges of doc_id, sorted within, encoded, and written at once in files of
bounded size (``FILE_IDS``); nothing else is stored.  The offset of a file needs the
totals of the partitions before it: one number for each partition goes to the driver, whatever the rows.
Files are written under a temporary name and renamed, so that a repeated task writes the same file again.

Defined results: null text counts as empty (the end id alone); null ids come first; rows of one id are
ordered by a hash of the text; an empty table gives no file and no rows; further columns are ignored.
"""

from __future__ import annotations

import json
import os
import re
import string
import struct
import unicodedata
import uuid
import zlib
from array import array
from functools import lru_cache

import numpy as np
from spanwatch import _tokenizer_assets
import pyarrow as pa
import pyarrow.fs
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .bbpe import byte_alphabet
from .common import cut, fresh_path

VOCABULARY = "word_bpe_49k.json"
END_ID = 1
BLOCK = 128
KEEP = 0.9
FILE_IDS = 2_000_000
#: Blocks packed together.
PACK_ROWS = 4096
#: Documents, and bytes as stored (compressed), that a partition is meant to hold at most.
PARTITION_DOCS = 16_384
PARTITION_BYTES = 32 << 20
#: Distinct runs that each of a worker's two caches may hold.
CACHE = 150_000
#: Documents encoded together.
TOGETHER = 256
_HEAD = struct.Struct("<4sQQQI")
_MARKS = string.punctuation.encode()


#: The normaliser, pre-tokeniser and model settings that the shortcuts of Words rest on.
_NORMALISER = {"type": "Sequence", "normalizers": [{"type": "NFC"}, {"type": "Replace", "pattern": {"Regex": r"\s+"}, "content": " "}, {"type": "Lowercase"}]}
_PRE_TOKENISER = {
    "type": "Sequence",
    "pretokenizers": [
        {"type": "Split", "pattern": {"Regex": r"'s|'t|'re|'ve|'m|'ll|'d|[\p{L}]+|[\p{N}]|[^\s\p{L}\p{N}]+"}, "behavior": "Removed", "invert": True},
        {"type": "ByteLevel", "add_prefix_space": False, "trim_offsets": True, "use_regex": False},
    ],
}
_MODEL = {"type": "BPE", "dropout": None, "unk_token": None, "continuing_subword_prefix": None, "end_of_word_suffix": "</w>", "fuse_unk": False, "byte_fallback": False, "ignore_merges": False}


def splits_at_spaces(path: str) -> bool:
    """Whether the file's tokenizer is of the kind whose ids are those of a text's runs without white space."""
    with open(path, encoding="utf-8") as f:
        made = json.load(f)
    model = {k: v for k, v in made["model"].items() if k not in ("vocab", "merges")}
    plain = all(not (t["normalized"] or t["lstrip"] or t["rstrip"] or t["single_word"]) and not set(t["content"]) & set(string.whitespace) for t in made["added_tokens"])
    return plain and (made["normalizer"], made["pre_tokenizer"], model) == (_NORMALISER, _PRE_TOKENISER, _MODEL) and not any(made[k] for k in ("truncation", "padding", "post_processor"))


class Runs(dict):
    """Ids of runs; a run that is missing is taken from the runs before these, or learnt."""

    def __init__(self, learn, older: dict):
        super().__init__()
        self.learn, self.older = learn, dict(older)

    def __missing__(self, p: bytes) -> bytes:
        ids = self.older.get(p)
        if ids is None:
            ids = self.learn(p)
        self[p] = ids
        return ids


class Words:
    """The tokenizer, asked once for each distinct run without ASCII white space.

    With the pre-tokeniser that splits_at_spaces() knows, tokens never hold white space and never join a letter
    to a mark after it, so a text's ids are those of such runs, one after another, and those of letters with marks
    behind are those of the letters, then the marks'.  Its lower-casing commutes with that of A-Z.  A run of
    normalised lower-case letters is a single pre-token and goes to the library's merges at once; any other
    goes through its whole chain.  A text that holds the string of an added token, and every text of a
    tokenizer of another kind, goes to the library as it is."""

    def __init__(self, path: str):
        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        from tokenizers import Tokenizer

        self.tokenizer = Tokenizer.from_file(path)
        self.by_run = splits_at_spaces(path)
        self.added = [t.content.encode().lower() for t in self.tokenizer.get_added_tokens_decoder().values()]
        self.merge = self.tokenizer.model.tokenize
        self.kind = np.dtype("<u2" if self.tokenizer.get_vocab_size() <= 1 << 16 else "<u4")
        self.code = "H" if self.kind.itemsize == 2 else "I"
        self.letters = dict(enumerate(byte_alphabet()))
        self.tails: dict[str, bytes] = {}
        self.cache = Runs(self.learn, {})

    def _pack(self, ids: list[int]) -> bytes:
        return array(self.code, ids).tobytes()

    def _plain(self, run: str) -> bool:
        return run.isalpha() and (run.isascii() or run == run.lower() and unicodedata.is_normalized("NFC", run))

    def _letters(self, run: str) -> bytes:
        mapped = run if run.isascii() else run.encode().decode("latin-1").translate(self.letters)
        return self._pack([t.id for t in self.merge(mapped)])

    def _tail(self, marks: str) -> bytes:
        if (ids := self.tails.get(marks)) is None:
            if len(self.tails) > CACHE:
                self.tails.clear()
            ids = self.tails[marks] = self._pack(self.tokenizer.encode(marks, add_special_tokens=False).ids)
        return ids

    def learn(self, p: bytes) -> bytes:
        """Ids of one lower-cased run."""
        if p.isalpha():
            return array(self.code, [t.id for t in self.merge(p.decode())]).tobytes()
        base = p.rstrip(_MARKS)
        if base and (base.isalpha() or self._plain(base.decode())):
            return self.cache[base] + self._tail(p[len(base) :].decode()) if len(base) < len(p) else self._letters(base.decode())
        return self.whole(p.decode())

    def whole(self, text: str) -> bytes:
        return self._pack(self.tokenizer.encode(text, add_special_tokens=False).ids)

    def encode(self, texts: list[bytes | str | None]) -> list[bytes]:
        """For each text (UTF-8 or decoded) its ids as little-endian unsigned integers of ``kind``."""
        raw = [t.encode() if isinstance(t, str) else t or b"" for t in texts]
        if not self.by_run:
            return [self.whole(t.decode()) for t in raw]
        if len(self.cache) > CACHE:
            self.cache = Runs(self.learn, self.cache)
        known, out = self.cache.__getitem__, []
        for t in raw:
            low = t.lower()
            out.append(self.whole(t.decode()) if any(a in low for a in self.added) else b"".join(map(known, low.split())))
        return out


@lru_cache(2)
def words(path: str) -> Words:
    return Words(path)


def pack_file(doc_ids: list[int | None], lengths: np.ndarray, ids: np.ndarray, before: int, block: int = BLOCK, keep: float = KEEP) -> bytes:
    n, blocks = len(ids), -(-len(ids) // block)
    padded = np.empty(blocks * block, ids.dtype)
    padded[:n] = ids
    padded[n:] = ids[-1] if n else 0
    grid = padded.reshape(blocks, block)
    least = grid.min(axis=1) if blocks else np.zeros(0, ids.dtype)
    rest = grid - least[:, None]
    bits = np.frexp(rest.astype(np.float64 if ids.itemsize > 2 else np.float32))[1].astype(np.uint8)
    place = min(block - 1, int(np.ceil(keep * block)) - 1)
    width = np.partition(bits, place, axis=1)[:, place] if blocks else np.zeros(0, np.uint8)
    large = bits > width[:, None]
    at = np.flatnonzero(large)
    rest[large] = 0
    sizes = -(-block * width.astype(np.int64) // 8)
    starts = np.concatenate([[0], np.cumsum(sizes)])[:-1] if blocks else np.zeros(0, np.int64)
    payload = np.zeros(int(sizes.sum()), np.uint8)
    wide = 8 * ids.itemsize
    for w in np.unique(width):
        for rows in np.array_split(own := np.flatnonzero(width == w), -(-len(own) // PACK_ROWS)) if w else ():
            raw = np.unpackbits(rest[rows].view(np.uint8).reshape(len(rows), block, ids.itemsize), axis=2, bitorder="little", count=min(wide, int(w)))
            packed = np.packbits(raw.reshape(len(rows), -1), axis=1, bitorder="little")
            payload[starts[rows][:, None] + np.arange(packed.shape[1])] = packed
    return b"".join((
        _HEAD.pack(b"PFB1", len(doc_ids), n, before, block),
        np.array([x or 0 for x in doc_ids], "<i8").tobytes(), np.array([x is None for x in doc_ids], np.uint8).tobytes(),
        lengths.astype("<u8").tobytes(), least.astype("<u4").tobytes(), width.astype(np.uint8).tobytes(),
        large.sum(axis=1).astype("<u4").tobytes(), starts.astype("<u8").tobytes(), payload.tobytes(),
        at.astype("<u4").tobytes(), padded[at].astype("<u4").tobytes(),
    ))


class PackedFile:
    """A file's content, opened for reading: all ids, or those of a single block by the index."""

    def __init__(self, data: bytes):
        magic, docs, self.n, self.before, self.block = _HEAD.unpack_from(data)
        if magic != b"PFB1":
            raise ValueError("not a file of packed token ids")
        self.at = _HEAD.size
        self.data = data
        self.blocks = -(-self.n // self.block)
        self.doc_ids, null, self.lengths = self._take("<i8", docs), self._take("u1", docs), self._take("<u8", docs).astype(np.int64)
        self.doc_ids = [None if z else x for x, z in zip(self.doc_ids.tolist(), null)]
        self.least, self.width, self.exceptions, self.starts = (self._take(t, self.blocks) for t in ("<u4", "u1", "<u4", "<u8"))
        self.payload = self._take("u1", int((-(-self.block * self.width.astype(np.int64) // 8)).sum()))
        many = int(self.exceptions.sum())
        self.where, self.values = self._take("<u4", many), self._take("<u4", many)

    def _take(self, kind: str, n: int) -> np.ndarray:
        got = np.frombuffer(self.data, kind, n, self.at)
        self.at += got.nbytes
        return got

    def _unpack(self, rows: np.ndarray) -> np.ndarray:
        out = np.zeros((len(rows), self.block), np.uint32)
        for w in np.unique(self.width[rows]):
            for own in np.array_split(all_ := np.flatnonzero(self.width[rows] == w), -(-len(all_) // PACK_ROWS)) if w else ():
                raw = self.payload[self.starts[rows[own]].astype(np.int64)[:, None] + np.arange(-(-self.block * int(w) // 8))]
                kind = np.dtype("<u2" if w <= 16 else "<u4")
                bits = np.zeros((len(own), self.block, 8 * kind.itemsize), np.uint8)
                bits[:, :, : int(w)] = np.unpackbits(raw, axis=1, bitorder="little")[:, : self.block * int(w)].reshape(len(own), self.block, int(w))
                out[own] = np.packbits(bits.reshape(-1), bitorder="little").view(kind).reshape(len(own), self.block)
        return out + self.least[rows][:, None]

    def ids(self) -> np.ndarray:
        out = self._unpack(np.arange(self.blocks)).reshape(-1)
        out[self.where] = self.values
        return out[: self.n]

    def block_ids(self, i: int) -> np.ndarray:
        out = self._unpack(np.array([i]))[0]
        first = int(self.exceptions[:i].sum())
        own = slice(first, first + int(self.exceptions[i]))
        out[self.where[own] - i * self.block] = self.values[own]
        return out[: self.n - i * self.block]


def encode(docs: DataFrame, path: str | None = None, end_id: int = END_ID) -> DataFrame:
    """Rows (doc_id, ids binary): ids with the end id, as little-endian unsigned 32-bit integers."""
    path = path or _tokenizer_assets.path(VOCABULARY)

    def run(batches):
        for b in batches:
            w = words(path)
            end = np.array(end_id, w.kind).tobytes()
            ids = [np.frombuffer(x + end, w.kind).astype("<u4").tobytes() for at in range(0, b.num_rows, TOGETHER) for x in w.encode(b.column(1)[at : at + TOGETHER].to_pylist())]
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(ids, pa.binary())], ["doc_id", "ids"])

    return docs.select(F.col("doc_id").cast("long"), F.col("text").cast("binary").alias("text")).mapInArrow(run, "doc_id bigint, ids binary")


_WRITTEN = pa.schema([("part", pa.int32()), ("file", pa.string()), ("docs", pa.int64()), ("n", pa.int64())])


def _stored_bytes(docs: DataFrame) -> int:
    """Bytes of the files that the rows come from, as the planner knows them without reading; 0 if it doesn't."""
    known = int(str(docs._jdf.queryExecution().optimizedPlan().stats().sizeInBytes()))
    return known if known < 1 << 60 else 0


def write(docs: DataFrame, folder: str, path: str | None = None, end_id: int = END_ID, file_ids: int = FILE_IDS) -> DataFrame:
    """Encode ``docs`` and write their ids in ascending doc_id order; a row per file: part, file, docs, n."""
    path = path or _tokenizer_assets.path(VOCABULARY)
    rows = docs.select(F.col("doc_id").cast("long"), F.col("text").cast("binary").alias("text"), F.xxhash64("text").alias("h"))
    order = F.col("doc_id").asc_nulls_first(), F.col("h").asc()
    dealt = rows.repartitionByRange(max(docs.count() // PARTITION_DOCS, _stored_bytes(docs) // PARTITION_BYTES) + 1, *order).sortWithinPartitions(*order)

    def run(batches):
        part, seq, before = TaskContext.get().partitionId(), 0, 0
        fs, top = pyarrow.fs.FileSystem.from_uri(folder if ":" in folder else f"file://{folder}")
        fs.create_dir(top, recursive=True)
        w = words(path)
        end = np.array(end_id, w.kind).tobytes()
        names: list[int | None] = []
        kept: list[bytes] = []
        held = 0

        def flush() -> pa.RecordBatch:
            name = f"part-{part:06d}-{seq:06d}.pfor"
            hidden = f"{top}/.{name}.{uuid.uuid4().hex}"
            lengths = np.array([len(x) for x in kept], np.int64) // w.kind.itemsize
            with fs.open_output_stream(hidden) as out:
                out.write(pack_file(names, lengths, np.frombuffer(b"".join(kept), w.kind), before))
            fs.move(hidden, f"{top}/{name}")
            return pa.RecordBatch.from_pylist([{"part": part, "file": name, "docs": len(names), "n": int(lengths.sum())}], _WRITTEN)

        for b in batches:
            for at in range(0, b.num_rows, TOGETHER):
                for doc_id, ids in zip(b.column(0)[at : at + TOGETHER].to_pylist(), w.encode(b.column(1)[at : at + TOGETHER].to_pylist())):
                    names.append(doc_id)
                    kept.append(ids + end)
                    held += len(ids) // w.kind.itemsize + 1
                    if held >= file_ids:
                        yield flush()
                        seq, before = seq + 1, before + held
                        names, kept, held = [], [], 0
        if kept:
            yield flush()

    return cut(dealt.select("doc_id", "text").mapInArrow(run, "part int, file string, docs bigint, n bigint"))


def read_back(spark: SparkSession, folder: str, written: DataFrame, with_ids: bool = True) -> DataFrame:
    """Rows (doc_id, start, n_tokens, ids_crc32, on request ids binary) from the files; ``written`` is what write() returned."""
    totals = {r.part: r.n for r in written.groupBy("part").agg(F.sum("n").alias("n")).collect()}
    before, base = 0, {}
    for part in sorted(totals):
        base[part] = before
        before += totals[part]
    schema = "doc_id bigint, start bigint, n_tokens bigint, ids_crc32 bigint" + ", ids binary" * with_ids
    if not base:
        return spark.createDataFrame([], schema)

    def run(batches):
        for b in batches:
            for name, data in zip(b.column(0).to_pylist(), b.column(1)):
                f = PackedFile(data.as_py())
                raw = memoryview(f.ids().astype("<u4").tobytes())
                ends = np.cumsum(f.lengths)
                starts = ends - f.lengths
                own = [raw[4 * a : 4 * z] for a, z in zip(starts.tolist(), ends.tolist())]
                shift = base[int(re.search(r"part-(\d+)-\d+\.pfor$", name)[1])] + f.before
                for at in range(0, len(own), 10_000):
                    some = slice(at, at + 10_000)
                    out = [pa.array(f.doc_ids[some], pa.int64()), pa.array(starts[some] + shift), pa.array(f.lengths[some]), pa.array([zlib.crc32(x) for x in own[some]], pa.int64())]
                    if with_ids:
                        out.append(pa.array([bytes(x) for x in own[some]], pa.binary()))
                    yield pa.RecordBatch.from_arrays(out, ["doc_id", "start", "n_tokens", "ids_crc32", "ids"][: len(out)])

    files = spark.read.format("binaryFile").option("pathGlobFilter", "part-*.pfor").load(folder)
    return files.select("path", "content").mapInArrow(run, schema)


def round_trip(docs: DataFrame, path: str | None = None) -> DataFrame:
    """doc_id, start, n_tokens, ids_crc32 as the written files give them."""
    folder = fresh_path(docs.sparkSession, "tokens")
    return read_back(docs.sparkSession, folder, write(docs, folder, path), with_ids=False)
