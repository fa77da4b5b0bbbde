"""Operator 6: cross-entropy difference of matched n-gram language models.

Two bigram models of the same form share one vocabulary, the words of all documents: the target model is counted on
documents labelled as good, the background model on all documents. A document is a start mark, its words (A-Z
lower-cased), an end mark. A word's probability interpolates its bigram and its additively smoothed
unigram estimate, with the same weights in both models. A document's score is the mean over its events of
the target's loss less the background's: the lower, the more target-like.

All n-grams of all documents are counted, none are cut. Counts travel as packed block messages (see
``blocks``): each block sends its distinct n-grams with both corpora's counts and gets the totals back in the same
order, so a frequent n-gram costs one entry a block and no table of the corpus is broadcast.

Null text, or text without words: no events, score 0. Without a labelled document the target model is the
uniform one. Several labels of one document: one that says good suffices. Labels without an id are ignored. Extra columns are not read.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from identity_link.llm import blocks
from identity_link.llm.textkit import Words, chunks, mix

KEY_BITS = 56
START, END = np.uint64(0x0123456789ABCDEF), np.uint64(0xFEDCBA9876543211)
_A, _B = np.uint64(0xA24BAED4963EE407), np.uint64(0x9FB21C651E98DF25)
_CUT = np.uint64(64 - KEY_BITS)


def events(table: pa.Table) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Events end to end: history, word and document number; and the number of words of each document."""
    before, word, doc, counts = [], [], [], []
    for lo, _, raw, offs in chunks(table["text"]):
        words = Words(raw, offs, fold=True)
        n = words.counts()
        counts.append(n)
        full = np.flatnonzero(n)
        at = words.offsets[full + 1]
        # one end mark after each document that has words; what precedes a document's first word is the start mark
        w = np.insert(words.hashes, at, END)
        first = words.offsets[full] + np.arange(len(full))
        h = np.concatenate((w[:0] if not len(w) else [START], w[:-1]))
        h[first] = START
        before.append(h), word.append(w), doc.append(np.repeat(full + lo, n[full] + 1))
    join = lambda x, t: np.concatenate(x).astype(t) if x else np.zeros(0, t)
    return join(before, np.uint64), join(word, np.uint64), join(doc, np.int64), join(counts, np.int64)


def _cut(x: np.ndarray) -> np.ndarray:
    return x >> _CUT << _CUT


def _pairs(before: np.ndarray, word: np.ndarray) -> np.ndarray:
    return _cut(mix(before * _A + word * _B))


def _count(keys: np.ndarray, good: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Sorted distinct keys; their counts in all documents and in good ones."""
    own, at = np.unique(keys, return_inverse=True)
    return own, np.stack([np.bincount(at, minlength=len(own)), np.bincount(at[good], minlength=len(own))]).astype(np.uint64)


def _totals(kind: int, order: np.ndarray, starts: np.ndarray, numbers: np.ndarray) -> np.ndarray:
    return np.add.reduceat(numbers[:, order], starts, axis=1)


def _sums(kind: int, order: np.ndarray, starts: np.ndarray, numbers: np.ndarray) -> np.ndarray:
    return np.array([len(starts), *numbers.sum(axis=1)], np.uint64)


def score(df: DataFrame, labels: DataFrame, id_col: str = "doc_id", text_col: str = "text", label_id_col: str = "doc_id", good: str = "quality = 1", weight: float = 0.6, added: float = 0.1, block_bytes: int = 2 * blocks.BLOCK_BYTES) -> DataFrame:
    """doc_id, n_events, h_target, h_background, score (h_target - h_background), in nats an event."""
    spark = df.sparkSession
    n_blocks, buckets = blocks.layout(df, text_col, block_bytes)
    id_type = df.schema[id_col].dataType.simpleString()
    docs = blocks.with_block(df.select(F.col(id_col).alias("doc_id"), F.col(text_col).cast("string").alias("text")), n_blocks)
    chosen = labels.where(good).select(F.col(label_id_col).cast(id_type).alias("doc_id")).where(F.col("doc_id").isNotNull()).distinct()
    chosen = blocks.with_block(chosen, n_blocks, "doc_id", None)

    def ask(table: pa.Table, good_ids: pa.Table) -> pa.Table:
        if not table.num_rows:
            return blocks.message_table([])
        block = table["block"][0].as_py()
        before, word, doc, _ = events(table)
        wanted = set(good_ids["doc_id"].to_pylist())
        is_good = np.array([d in wanted for d in table["doc_id"].to_pylist()], bool)[doc]
        ones, n1 = _count(_cut(word), is_good)
        twos, n2 = _count(_pairs(before, word), is_good)
        return pa.concat_tables([blocks.messages(block, 0, ones, n1, buckets, KEY_BITS), blocks.messages(block, 1, twos, n2, buckets, KEY_BITS)])

    def entropy(table: pa.Table, answers: pa.Table) -> pa.Table:
        names = ["doc_id", "n_events", "h_target", "h_background", "score"]
        if not table.num_rows:
            return pa.table([table["doc_id"], *(pa.array([], t) for t in (pa.int64(), pa.float64(), pa.float64(), pa.float64()))], names=names)
        before, word, doc, counts = events(table)
        n = len(counts)
        events_of = np.where(counts > 0, counts + 1, 0)
        h = np.zeros((2, n))
        if len(word):
            told = [blocks.unpack_numbers(v) for v, k in zip(answers["numbers"].to_pylist(), answers["kind"].to_pylist(), strict=True) if k == 2]
            size, *sums = np.sum(told, axis=0).tolist()
            found = []
            for kind, keys in ((0, _cut(word)), (1, _pairs(before, word))):
                own, at = np.unique(keys, return_inverse=True)
                got = {b: v.reshape(2, -1) for b, v in blocks.read_answers(answers, kind, blocks.unpack_numbers).items()}
                found.append((np.stack([blocks.aligned(own, {b: v[c] for b, v in got.items()}, buckets, np.uint64) for c in (0, 1)]), own, at))
            (ones, one_keys, one_at), (twos, _, two_at) = found
            # a history occurs as often as its word does, the start mark as often as the end mark
            start = before == START
            hist_at = np.searchsorted(one_keys, _cut(np.where(start, END, before)))
            for out, c in ((1, 0), (0, 1)):
                single = (ones[c, one_at] + added) / (sums[c] + added * size)
                hist = ones[c, hist_at].astype(float)
                p = np.where(hist > 0, weight * twos[c, two_at] / np.maximum(hist, 1) + (1 - weight) * single, single)
                h[out] = np.bincount(doc, weights=-np.log(p), minlength=n) / np.maximum(events_of, 1)
        cols = [table["doc_id"], pa.array(events_of, pa.int64()), *(pa.array(x, pa.float64()) for x in (h[0], h[1], h[0] - h[1]))]
        return pa.table(cols, names=names)

    sent = docs.groupBy("block").cogroup(chosen.groupBy("block")).applyInArrow(ask, blocks.MESSAGE)
    answers = blocks.answered(sent, _totals, columns=2, tell=_sums)
    # a bucket's sums over words go to every block as kind 2; those over pairs are not needed
    everyone = F.sequence(F.lit(0), F.lit(n_blocks - 1))
    told = F.col("block") < 0
    answers = answers.where(~told | (F.col("kind") == 0)).select(
        "bucket", F.explode(F.when(told, everyone).otherwise(F.array("block"))).alias("block"), F.when(told, 2).otherwise(F.col("kind")).cast("int").alias("kind"), "keys", "numbers"
    )
    return docs.groupBy("block").cogroup(answers.groupBy("block")).applyInArrow(entropy, f"doc_id {id_type}, n_events long, h_target double, h_background double, score double")
