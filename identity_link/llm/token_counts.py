"""Operator 4: token counts of whole texts, huge ones by overlap resynchronisation.

A text of at most ``chunk`` characters is encoded as it is. A longer one is cut into chunks that
overlap. Each is encoded with character offsets, and neighbouring encodings are spliced at a common
boundary that is proven stable: no vocabulary piece holds the two characters beside it next to each
other, so no merge of either encoding, nor of the whole text's, can cross it, and each side's
merges depend on that side alone. Where an overlap has no such boundary it is widened, at last to
the whole rest of the text, so the count always equals that of one single encoding.

Null text counts as empty (0 bytes, 0 tokens). Empty tables, repeated rows and extra columns are
fine: one output row per input row.
"""

from __future__ import annotations

import functools
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from identity_link.llm import vocab

SPACE = "▁"


class Counter:
    """Counts tokens of a sentencepiece BPE model with identity normalisation and a dummy prefix."""

    def __init__(self, name: str, folder: str | None = None, chunk: int = 32_768, overlap: int = 512):
        import sentencepiece

        self.model = sentencepiece.SentencePieceProcessor(model_file=vocab.path(name, folder))
        self.chunk, self.overlap = chunk, overlap
        self.widened = 0
        joined = set()
        for i in range(self.model.get_piece_size()):
            if not (self.model.is_control(i) or self.model.is_byte(i) or self.model.is_unknown(i)):
                piece = self.model.id_to_piece(i)
                joined.update(zip(piece, piece[1:], strict=False))
        #: Characters that stand next to each other within some piece.
        self.joined = frozenset(joined)

    def boundaries(self, text: str, start: int, end: int) -> list[int]:
        """Offsets in ``text`` at which tokens of its part from start to end begin."""
        part = text[start:end]
        at = [p.begin for p in self.model.encode(part, return_type="proto").pieces]
        if not part.isascii():  # the offsets are in bytes
            lead = np.frombuffer(part.encode(), np.uint8) & 0xC0 != 0x80
            at = (np.cumsum(lead) - 1)[at].tolist()
        return [start + x for x in at]

    def stable(self, text: str, at: int) -> bool:
        a, b = text[at - 1], text[at]
        return ((SPACE if a == " " else a), (SPACE if b == " " else b)) not in self.joined

    def splice(self, text: str, left: list[int], right: list[int], lo: int, hi: int) -> int | None:
        """The last proven boundary in (lo, hi) at which both encodings begin a token."""
        common = set(left) & set(right)
        return next((p for p in sorted(common, reverse=True) if lo < p < hi and self.stable(text, p)), None)

    def count_long(self, text: str) -> int:
        n, total, start = len(text), 0, 0
        end = min(n, self.chunk)
        cut = 0
        left = self.boundaries(text, start, end)
        while end < n:
            overlap = self.overlap
            while True:
                begin, until = max(cut, end - overlap), min(n, end - overlap + self.chunk if overlap < self.chunk else end + overlap)
                right = self.boundaries(text, begin, until)
                at = self.splice(text, left, right, begin, end)
                if at is not None:
                    break
                self.widened += 1
                if begin > cut:
                    overlap *= 4
                    continue
                # nothing proven back to the last cut: take more of the text into the left encoding
                end = min(n, end + 4 * (end - start))
                left = self.boundaries(text, start, end)
                if end == n:
                    break
            if at is None:
                break
            total += sum(cut <= p < at for p in left)
            left, start, cut, end = right, begin, at, until
        return total + sum(p >= cut for p in left)

    def count(self, texts: list[str]) -> list[int]:
        out = [0] * len(texts)
        short = [i for i, t in enumerate(texts) if len(t) <= self.chunk]
        for i, ids in zip(short, self.model.encode([texts[i] for i in short], num_threads=1), strict=True):
            out[i] = len(ids)
        for i, t in enumerate(texts):
            if len(t) > self.chunk:
                out[i] = self.count_long(t)
        return out


@functools.lru_cache(maxsize=2)
def counter(name: str, folder: str | None, chunk: int, overlap: int) -> Counter:
    return Counter(name, folder, chunk, overlap)


def count_tokens(df: DataFrame, id_col: str = "doc_id", text_col: str = "text", model: str = "piece_bpe_32k.model", folder: str | None = None, limit: int = 4096, chunk: int = 32_768, overlap: int = 512) -> DataFrame:
    """doc_id, n_bytes (UTF-8), n_tokens, over_limit (n_tokens > limit)."""
    id_type = df.schema[id_col].dataType.simpleString()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        use = counter(model, folder, chunk, overlap)
        for batch in batches:
            for at in range(0, batch.num_rows, 256):
                part = batch.slice(at, 256)
                texts = pc.fill_null(part.column(1), "")
                tokens = pa.array(use.count(texts.to_pylist()), pa.int64())
                size = pc.binary_length(texts).cast(pa.int64())
                yield pa.RecordBatch.from_arrays([part.column(0), size, tokens, pc.greater(tokens, limit)], names=["doc_id", "n_bytes", "n_tokens", "over_limit"])

    return df.select(F.col(id_col).alias("doc_id"), F.col(text_col).cast("string").alias("text")).mapInArrow(run, f"doc_id {id_type}, n_bytes long, n_tokens long, over_limit boolean")
