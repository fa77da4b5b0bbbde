"""Operator 3: byte-level BPE encoding and decoding through a sentencepiece model written here.

The vocabulary file gives token bytes and ranks. ``serialise`` writes a sentencepiece BPE model in
wire format straight from it: piece r is the byte-mapped form of the token of rank r, its score is
-r (so the lowest rank merges first, leftmost on ties, as byte-pair merging by rank does), and the
normaliser is the identity. Pre-tokens (matches of the pattern) are encoded one by one; decoding
is the inverse map from id to token bytes.

Null text counts as empty: no tokens. Empty tables give empty results; repeated rows and ties each
give their own row; extra columns are not read.
"""

from __future__ import annotations

import functools
import hashlib
import struct
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from identity_link.llm import vocab


def _byte_alphabet() -> list[str]:
    """A printable character for each byte: itself where printable Latin-1, else from U+0100 on."""
    printable = {*range(33, 127), *range(161, 173), *range(174, 256)}
    spare = iter(range(256, 512))
    return [chr(b if b in printable else next(spare)) for b in range(256)]


ALPHABET = _byte_alphabet()
_TO_CHARS = {b: ALPHABET[b] for b in range(256)}


def byte_mapped(data: bytes) -> str:
    return data.decode("latin-1").translate(_TO_CHARS)


def _varint(n: int) -> bytes:
    out = bytearray()
    while n > 127:
        out.append(n & 127 | 128)
        n >>= 7
    out.append(n)
    return bytes(out)


def _field(number: int, value: int | float | bytes) -> bytes:
    if isinstance(value, bytes):
        return _varint(number << 3 | 2) + _varint(len(value)) + value
    if isinstance(value, float):
        return _varint(number << 3 | 5) + struct.pack("<f", value)
    return _varint(number << 3) + _varint(value)


def serialise(ranks: dict[bytes, int]) -> bytes:
    """A sentencepiece model whose ids are the ranks; one unknown piece follows the last rank."""
    order = sorted(ranks.items(), key=lambda x: x[1])
    if [r for _, r in order] != list(range(len(order))):
        raise ValueError("ranks must run from 0 without gaps")
    normal, unknown, bpe = 1, 2, 2
    out = [_field(1, _field(1, byte_mapped(t).encode()) + _field(2, -float(r)) + _field(3, normal)) for t, r in order]
    out.append(_field(1, _field(1, b"<unk>") + _field(2, 0.0) + _field(3, unknown)))
    out.append(_field(2, _field(3, bpe) + _field(4, len(order) + 1) + _field(40, len(order))))
    out.append(_field(3, _field(1, b"identity") + _field(3, 0) + _field(4, 0) + _field(5, 0)))
    return b"".join(out)


class Codec:
    def __init__(self, name: str, folder: str | None = None):
        import regex
        import sentencepiece

        ranks = vocab.ranks(name, folder)
        self.model = sentencepiece.SentencePieceProcessor(model_proto=serialise(ranks))
        self.tokens = [t for t, _ in sorted(ranks.items(), key=lambda x: x[1])]
        self.find = regex.compile(vocab.pattern()).findall
        self.cache = vocab.PretokenCache(self._encode_many)

    def _encode_many(self, pretokens: list[str]) -> list[bytes]:
        mapped = [byte_mapped(p.encode()) for p in pretokens]
        return [np.array(ids, "<u4").tobytes() for ids in self.model.encode(mapped, num_threads=1)]

    def encode(self, text: str | None) -> bytes:
        """Ids of a whole text as little-endian unsigned 32-bit integers."""
        return self.cache.pack(self.find(text)) if text else b""

    def decode(self, ids: bytes) -> bytes:
        return b"".join(map(self.tokens.__getitem__, np.frombuffer(ids, "<u4").tolist()))


@functools.lru_cache(maxsize=2)
def codec(name: str, folder: str | None = None) -> Codec:
    return Codec(name, folder)


def encode_table(df: DataFrame, id_col: str = "doc_id", text_col: str = "text", vocabulary: str = "byte_bpe_50k.tiktoken", folder: str | None = None, keep_ids: bool = True) -> DataFrame:
    """doc_id, n_tokens, ids_sha256, decoded_sha256 and (``keep_ids``) the packed ids and the decoded text."""
    id_type = df.schema[id_col].dataType.simpleString()
    schema = f"doc_id {id_type}, n_tokens long, ids_sha256 string, decoded_sha256 string" + ", ids binary, decoded string" * keep_ids

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        use = codec(vocabulary, folder)
        for batch in batches:
            rows: list[list] = [[] for _ in range(5)]
            for text in batch.column(1):
                ids = use.encode(text.as_py())
                back = use.decode(ids)
                for col, v in zip(rows, (len(ids) // 4, hashlib.sha256(ids).hexdigest(), hashlib.sha256(back).hexdigest(), ids, back.decode("utf-8", "replace")), strict=True):
                    col.append(v)
                if not keep_ids:
                    rows[3].clear(), rows[4].clear()
            cols = [batch.column(0), *(pa.array(c, t) for c, t in zip(rows, (pa.int64(), pa.string(), pa.string(), pa.binary(), pa.string())[: 5 if keep_ids else 3], strict=False))]
            yield pa.RecordBatch.from_arrays(cols, names=[x.split()[0] for x in schema.split(", ")])

    return df.select(F.col(id_col).alias("doc_id"), F.col(text_col).cast("string").alias("text")).mapInArrow(run, schema)
