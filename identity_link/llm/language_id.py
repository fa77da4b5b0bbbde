"""Operator 10: language identification by bit-sliced n-gram filters.

Training counts character n-grams (within words, with the blanks at their ends) of labelled documents per
language. A language gets an n-gram if it is about as frequent there as anywhere. The languages' Bloom filters share
hash positions and are stored bit-sliced: slot i holds one bit per language, so the bitwise and of
the probed slots is the set of all languages that contain an n-gram. A document's n-grams are counted
per language (popcounts), each count is corrected for its filter's false positives, and the
largest corrected count decides; its share of their sum is the score.

The training sample is bounded: at most about ``sample`` documents a language, chosen by a hash of
the id, and ``size`` n-grams a language. Prediction reads every whole text and nothing else.

Null texts and texts without a letter: ``und``, score 0. With letters but no known n-gram: the commonest
training language, score 0. Without labelled rows every text is ``und``. Extra columns are not read.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from identity_link.llm.textkit import mix

SIZES = (3, 4)
HASHES = 3
_K = (np.random.Generator(np.random.PCG64(77)).integers(1, 2**63, 8, dtype=np.uint64)) | np.uint64(1)
_letters: np.ndarray | None = None


def letters() -> np.ndarray:
    """For each code point whether it is a letter."""
    global _letters
    if _letters is None:
        _letters = np.fromiter((chr(c).isalpha() for c in range(0x110000)), bool, 0x110000)
    return _letters


def batches_of(texts: list[str], limit: int = 1_000_000) -> Iterator[tuple[int, int]]:
    lo = n = 0
    for i, t in enumerate(texts):
        if n and n + len(t) > limit:
            yield lo, i
            lo, n = i, 0
        n += len(t)
    if lo < len(texts):
        yield lo, len(texts)


def grams(texts: list[str]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """n-gram fingerprints of all texts, their text's number (ascending per size), and letters per text."""
    low = [t.lower() for t in texts]
    points = np.frombuffer(" ".join(["", *low, ""]).encode("utf-32-le", "surrogatepass"), np.uint32)
    bounds = np.cumsum([1, *(len(t) + 1 for t in low)])
    letter = letters()[points]
    total = np.concatenate(([0], np.cumsum(letter)))
    per_text = total[bounds[1:] - 1] - total[bounds[:-1]]
    value = np.where(letter, points, np.uint32(32)).astype(np.uint64)
    hashes, owner = [], []
    for n in SIZES:
        m = len(value) - n + 1
        if m <= 0:
            continue
        inner = letter[1 : m + 1].copy()
        for j in range(2, n - 1):
            inner &= letter[j : m + j]
        at = np.flatnonzero(inner)
        h = np.full(len(at), np.uint64(n))
        for j in range(n):
            h += value[at + j] * _K[j]
        hashes.append(mix(h))
        owner.append(np.searchsorted(bounds, at + 1, side="right") - 1)
    return np.concatenate(hashes or [np.zeros(0, np.uint64)]), np.concatenate(owner or [np.zeros(0, np.int64)]), per_text


@dataclass
class Model:
    languages: list[str]
    fallback: str
    slots: list[np.ndarray]  # one array per 64 languages
    false_positive: np.ndarray

    @staticmethod
    def build(languages: list[str], fallback: str, members: dict[str, np.ndarray]) -> Model:
        most = max([1, *(len(m) for m in members.values())])
        m = 1 << max(12, int(16 * most - 1).bit_length())
        kind = next(t for t, w in ((np.uint8, 8), (np.uint16, 16), (np.uint32, 32), (np.uint64, 64)) if len(languages) <= w or w == 64)
        slots = [np.zeros(m, kind) for _ in range(max(1, -(-len(languages) // 64)))]
        rates = []
        for i, lang in enumerate(languages):
            bit = kind(1 << (i % 64))
            array, keys = slots[i // 64], members[lang]
            for p in range(HASHES):
                array[_position(keys, p, m)] |= bit
            rates.append(float(np.mean(array & bit != 0)) ** HASHES)
        return Model(languages, fallback, slots, np.array(rates))

    def languages_of(self, keys: np.ndarray) -> list[np.ndarray]:
        """Per 64 languages the bit mask of those that contain each n-gram."""
        out = []
        for array in self.slots:
            mask = array[_position(keys, 0, len(array))]
            for p in range(1, HASHES):
                mask = mask & array[_position(keys, p, len(array))]
            out.append(mask)
        return out

    def predict(self, texts: list[str]) -> tuple[list[str], list[float]]:
        names, scores = [], []
        for lo, hi in batches_of(texts):
            keys, owner, n_letters = grams(texts[lo:hi])
            n = hi - lo
            masks = self.languages_of(keys)
            asked = np.bincount(owner, minlength=n).astype(float)
            counts = np.zeros((n, max(1, len(self.languages))))
            for i in range(len(self.languages)):
                has = masks[i // 64] >> masks[i // 64].dtype.type(i % 64) & masks[i // 64].dtype.type(1)
                counts[:, i] = np.bincount(owner, weights=has, minlength=n)
            if len(self.languages):
                f = self.false_positive
                counts = np.maximum(0.0, (counts - f * asked[:, None]) / np.maximum(1e-9, 1 - f))
            best, total = counts.argmax(axis=1), counts.sum(axis=1)
            for i in range(n):
                if not n_letters[i] or not self.languages:
                    names.append("und"), scores.append(0.0)
                elif total[i] <= 0:
                    names.append(self.fallback), scores.append(0.0)
                else:
                    names.append(self.languages[best[i]]), scores.append(float(counts[i, best[i]] / total[i]))
        return names, scores


def _position(keys: np.ndarray, p: int, m: int) -> np.ndarray:
    return ((keys + np.uint64(p) * (keys >> np.uint64(32) | np.uint64(1))) & np.uint64(m - 1)).astype(np.int64)


def held_out(id_col: str = "doc_id") -> Column:
    return F.coalesce(F.crc32(F.col(id_col).cast("string")) % 4 == 2, F.lit(False))


def train(df: DataFrame, id_col: str = "doc_id", text_col: str = "text", lang_col: str = "lang", sample: int = 4000, size: int = 100_000, ratio: float = 0.4, least: int = 3) -> Model:
    """Fits the filters on labelled rows (non-null language) of ``df``."""
    rows = df.select(F.col(id_col).alias("id"), F.col(text_col).cast("string").alias("text"), F.col(lang_col).cast("string").alias("lang")).where(F.col("lang").isNotNull())
    have = {r["lang"]: r["n"] for r in rows.groupBy("lang").agg(F.count(F.lit(1)).alias("n")).collect()}
    if not have:
        return Model.build([], "und", {})
    chosen = F.lit(False)
    for lang, n in have.items():
        least_hash = int(min(1.0, sample / n) * 1_000_000)
        chosen = chosen | ((F.col("lang") == lang) & (F.pmod(F.xxhash64("id"), F.lit(1_000_000)) < least_hash))

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for lang in pc.unique(batch.column(1)).to_pylist():
                texts = batch.filter(pc.equal(batch.column(1), lang)).column(0).to_pylist()
                for lo, hi in batches_of([t or "" for t in texts]):
                    keys, n = np.unique(grams([t or "" for t in texts[lo:hi]])[0], return_counts=True)
                    yield pa.RecordBatch.from_arrays([pa.array([lang] * len(keys), pa.string()), pa.array(keys.view(np.int64)), pa.array(n, pa.int64())], names=["lang", "gram", "n"])

    counted = rows.where(chosen).select("text", "lang").mapInArrow(count, "lang string, gram long, n long").groupBy("lang", "gram").agg(F.sum("n").alias("n"))
    share = F.col("n") / F.sum("n").over(W.partitionBy("lang"))
    # few languages, and within each at most the sample's n-grams
    rated = counted.withColumn("share", share).withColumn("top", F.max("share").over(W.partitionBy("gram")))
    kept = rated.where((F.col("n") >= F.least(F.lit(least), F.lit(max(1, min(have.values()) // 4)))) & (F.col("share") >= ratio * F.col("top")))
    table = kept.withColumn("nth", F.row_number().over(W.partitionBy("lang").orderBy(F.desc("n"), "gram"))).where(F.col("nth") <= size).select("lang", "gram").toArrow()
    langs, keys = np.array(table["lang"].to_pylist(), object), table["gram"].to_numpy().view(np.uint64)
    names = sorted(have)
    return Model.build(names, min(names, key=lambda x: (-have[x], x)), {x: keys[langs == x] for x in names})


def predict(df: DataFrame, model: Model, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """doc_id, held_out, lang_pred, score for every row."""
    id_type = df.schema[id_col].dataType.simpleString()
    shared = df.sparkSession.sparkContext.broadcast(model)  # of bounded size: 16 slots per n-gram kept

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        use = shared.value
        for batch in batches:
            names, scores = use.predict(pc.fill_null(batch.column(1), "").to_pylist())
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(2), pa.array(names, pa.string()), pa.array(scores, pa.float64())], names=["doc_id", "held_out", "lang_pred", "score"])

    columns = df.select(F.col(id_col).alias("doc_id"), F.col(text_col).cast("string").alias("text"), held_out(id_col).alias("held_out"))
    return columns.mapInArrow(run, f"doc_id {id_type}, held_out boolean, lang_pred string, score double")
