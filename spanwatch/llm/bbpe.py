"""Byte-level BPE by a sentencepiece model that is written straight from a rank file, without training.

Each vocabulary entry becomes a piece: its bytes, mapped one to one onto printable characters, with the
negative rank as score, so that the best-scored merge is the one of lowest rank.  Normalisation is the
identity.  A text is split by the pattern, every match is encoded by itself, and ids are decoded by the
inverse of the byte map.

Scale: a map over rows without shuffle.  Equal matches are encoded once per worker, in a cache of bounded
size (``CACHE``; when full it starts anew, which changes speed only).

Defined results: null text counts as empty (no ids); nulls in other columns, repeated rows, an empty table
and further columns have no effect; texts of any length are encoded whole.
"""

from __future__ import annotations

import base64
import hashlib
import struct
from functools import lru_cache

import numpy as np
from spanwatch import _tokenizer_assets
import pyarrow as pa
import regex
import sentencepiece
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

RANKS = "byte_bpe_multi_50k.tiktoken"
CACHE = 150_000


def byte_alphabet() -> list[str]:
    """For each byte its character: printable Latin-1 stands for itself, the rest for code points from 256 on."""
    own = {*range(33, 127), *range(161, 173), *range(174, 256)}
    rest = iter(range(256, 512))
    return [chr(b) if b in own else chr(next(rest)) for b in range(256)]


def _varint(n: int) -> bytes:
    out = bytearray()
    while n > 127:
        out.append(n & 127 | 128)
        n >>= 7
    return bytes(out) + bytes([n])


def _field(number: int, value: bytes | int | float) -> bytes:
    """One protocol-buffer field: bytes, an integer or a 32-bit float."""
    if isinstance(value, bytes):
        return _varint(number << 3 | 2) + _varint(len(value)) + value
    if isinstance(value, float):
        return _varint(number << 3 | 5) + struct.pack("<f", value)
    return _varint(number << 3) + _varint(value)


def serialise(ranks: dict[bytes, int]) -> bytes:
    """A sentencepiece model whose ids are the ranks; the unknown piece comes after them."""
    # Field numbers and enumeration values of the public sentencepiece model format.
    piece, trainer, normaliser = 1, 2, 3
    text, score, kind = 1, 2, 3
    unknown, bpe = 2, 2
    model_type, vocab_size, unk_id, bos_id, eos_id, pad_id = 3, 4, 40, 41, 42, 43
    name, dummy_prefix, strip_spaces, escape_spaces = 1, 3, 4, 5
    alphabet = byte_alphabet()
    order = sorted(ranks, key=ranks.__getitem__)
    if [ranks[x] for x in order] != list(range(len(order))):
        raise ValueError("ranks must be 0, 1, 2, ... without gaps")
    out = [_field(piece, _field(text, "".join(alphabet[b] for b in x).encode()) + _field(score, -float(i))) for i, x in enumerate(order)]
    out.append(_field(piece, _field(text, "⁇ unknown".encode()) + _field(score, 0.0) + _field(kind, unknown)))
    none = 2**64 - 1
    out.append(_field(trainer, _field(model_type, bpe) + _field(vocab_size, len(order) + 1) + _field(unk_id, len(order)) + b"".join(_field(x, none) for x in (bos_id, eos_id, pad_id))))
    out.append(_field(normaliser, _field(name, b"identity") + b"".join(_field(x, 0) for x in (dummy_prefix, strip_spaces, escape_spaces))))
    return b"".join(out)


def read_ranks(path: str) -> dict[bytes, int]:
    with open(path, "rb") as f:
        return {base64.b64decode(token): int(rank) for token, rank in map(bytes.split, f)}


class Codec:
    """Encoder and decoder for one rank file."""

    def __init__(self, path: str, pattern: str = _tokenizer_assets.PATTERN):
        ranks = read_ranks(path)
        self.tokens = sorted(ranks, key=ranks.__getitem__)
        self.whole = {x: struct.pack("<I", i) for x, i in ranks.items()}
        self.model = sentencepiece.SentencePieceProcessor(model_proto=serialise(ranks))
        self.split = regex.compile(pattern).findall
        self.table = dict(enumerate(byte_alphabet()))
        self.cache: dict[str, bytes] = {}

    def encode(self, text: str) -> bytes:
        """Ids as little-endian unsigned 32-bit integers."""
        parts = self.split(text)
        if len(self.cache) > CACHE:
            self.cache.clear()
        cache = self.cache
        if new := [p for p in dict.fromkeys(parts) if p not in cache]:
            raw = [p.encode() for p in new]
            hard = [i for i, r in enumerate(raw) if r not in self.whole]
            cache.update((p, self.whole[r]) for p, r in zip(new, raw) if r in self.whole)
            mapped = [raw[i].decode("latin-1").translate(self.table) for i in hard]
            cache.update((new[i], np.array(ids, "<u4").tobytes()) for i, ids in zip(hard, self.model.encode(mapped, num_threads=1)))
        return b"".join(map(cache.__getitem__, parts))

    def decode(self, ids: bytes) -> bytes:
        return b"".join(map(self.tokens.__getitem__, np.frombuffer(ids, "<u4").tolist()))


@lru_cache(2)
def codec(path: str) -> Codec:
    return Codec(path)


def encode(docs: DataFrame, path: str | None = None) -> DataFrame:
    """Rows (doc_id, ids binary): ids as little-endian unsigned 32-bit integers."""
    path = path or _tokenizer_assets.path(RANKS)

    def run(batches):
        for b in batches:
            c = codec(path)
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array([c.encode(t or "") for t in b.column(1).to_pylist()], pa.binary())], ["doc_id", "ids"])

    return docs.select(F.col("doc_id").cast("long"), "text").mapInArrow(run, "doc_id bigint, ids binary")


def decode(ids: DataFrame, path: str | None = None) -> DataFrame:
    """Rows (doc_id, decoded binary) of rows (doc_id, ids)."""
    path = path or _tokenizer_assets.path(RANKS)

    def run(batches):
        for b in batches:
            c = codec(path)
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array([c.decode(x or b"") for x in b.column(1).to_pylist()], pa.binary())], ["doc_id", "decoded"])

    return ids.select("doc_id", "ids").mapInArrow(run, "doc_id bigint, decoded binary")


def round_trip(docs: DataFrame, path: str | None = None, with_ids: bool = False) -> DataFrame:
    """doc_id, n_tokens, ids_sha256, decoded_sha256: digests of what encode() and decode() give, in one pass;
    on request also ids."""
    path = path or _tokenizer_assets.path(RANKS)
    names = ["doc_id", "n_tokens", "ids_sha256", "decoded_sha256", *["ids"] * with_ids]

    def run(batches):
        for b in batches:
            c = codec(path)
            ids = [c.encode(t or "") for t in b.column(1).to_pylist()]
            out = [
                b.column(0),
                pa.array([len(x) // 4 for x in ids], pa.int64()),
                pa.array([hashlib.sha256(x).hexdigest() for x in ids], pa.string()),
                pa.array([hashlib.sha256(c.decode(x)).hexdigest() for x in ids], pa.string()),
                pa.array(ids, pa.binary()),
            ]
            yield pa.RecordBatch.from_arrays(out[: len(names)], names)

    schema = "doc_id bigint, n_tokens bigint, ids_sha256 string, decoded_sha256 string" + ", ids binary" * with_ids
    return docs.select(F.col("doc_id").cast("long"), "text").mapInArrow(run, schema)
