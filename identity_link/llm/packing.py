"""Operator 5: packing token sequences by minimum bin slack.

1. A scan tokenises each document (ids, then the end id 0) and cuts it at multiples of the capacity; a
   rest of over half the capacity loses that half. The lengths that are left are small enough to fill windows.
2. The pieces' lengths form a histogram of at most ``capacity`` counts, whatever the input.
   ``plan`` fills one window after another from it: a subset-sum over bitsets finds the
   reachable total with the least padding, backtracking gives the counts of each length, and the
   window is repeated as often as the counts allow.
3. Each piece gets its rank among those of its length. Ranks are counted per (length, slice of
   the ids' hashes) and carried over slices by a prefix sum, so a length that many pieces share is
   dealt over many tasks. The rank finds its window in the plan.

A window is padded to the capacity, except if its total is a power of two. Null text counts as empty
(one token, the end id). Rows that repeat an id are separate documents. Empty input gives no pieces.
"""

from __future__ import annotations

import functools
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from identity_link.llm import vocab

SLICES_A_RUN = 4096


class Ids:
    """Ids as the tokenizers library gives them; special strings in a text stay special, as there.

    Where the file's merges come in the order of their ids (as byte-level vocabularies have it), merging by
    rank gives the same ids several times faster; the library serves otherwise, and for texts that the faster way refuses.
    """

    def __init__(self, name: str, folder: str | None = None):
        import json
        import os

        os.environ.setdefault("TOKENIZERS_PARALLELISM", "false")
        from tokenizers import Tokenizer

        file = vocab.path(name, folder)
        self.tokenizer = Tokenizer.from_file(file)
        with open(file, encoding="utf-8") as f:
            spec = json.load(f)
        self.ranked = self._by_rank(spec)

    @staticmethod
    def _by_rank(spec: dict):
        import tiktoken

        from identity_link.llm.byte_bpe import ALPHABET

        model, pre = spec["model"], spec["pre_tokenizer"] or {}
        plain = model["type"] == "BPE" and not spec["normalizer"] and pre.get("type") == "ByteLevel" and pre.get("use_regex") and not pre.get("add_prefix_space") and not model.get("ignore_merges")
        added = [t for t in spec["added_tokens"] if t["lstrip"] or t["rstrip"] or t["single_word"]]
        ids = [model["vocab"].get("".join(m if isinstance(m, list) else m.split(" "))) for m in model["merges"]]
        if not plain or added or ids != list(range(256, 256 + len(ids))):
            return None
        byte_of = {c: b for b, c in enumerate(ALPHABET)}
        ranks = {bytes(map(byte_of.__getitem__, k)): v for k, v in model["vocab"].items()}
        return tiktoken.Encoding("own", pat_str=vocab.pattern(), mergeable_ranks=ranks, special_tokens={t["content"]: t["id"] for t in spec["added_tokens"]})

    def encode(self, text: str | None) -> bytes:
        if not text:
            return b""
        if self.ranked is not None:
            try:
                return self.ranked.encode_to_numpy(text, allowed_special="all").astype("<u4", copy=False).tobytes()
            except ValueError:  # its pattern engine gives up on very long runs of blanks
                pass
        return np.array(self.tokenizer.encode(text, add_special_tokens=False).ids, "<u4").tobytes()


@functools.lru_cache(maxsize=2)
def ids_of(name: str, folder: str | None = None) -> Ids:
    return Ids(name, folder)


def padding(total: int, capacity: int) -> int:
    return 0 if total & (total - 1) == 0 else capacity - total


def best_window(counts: dict[int, int], capacity: int) -> dict[int, int]:
    """Length to count of the window of least padding, then largest total, that counts allow."""
    reach, steps = 1, []
    mask = (1 << (capacity + 1)) - 1
    for length in sorted(counts, reverse=True):
        left, lot = min(counts[length], capacity // length), 1
        while left:
            lot = min(lot, left)
            after = (reach | reach << (length * lot)) & mask
            if after != reach:
                steps.append((length, lot, reach))
                reach = after
            left -= lot
            lot *= 2
        if reach >> capacity & 1:
            break
    if reach >> capacity & 1:
        total = capacity
    else:
        total = min((t for t in range(1, capacity + 1) if reach >> t & 1), key=lambda t: (padding(t, capacity), -t))
    window: dict[int, int] = {}
    for length, lot, before in reversed(steps):
        if not before >> total & 1:
            window[length] = window.get(length, 0) + lot
            total -= length * lot
    return window


def plan(histogram: dict[int, int], capacity: int) -> list[tuple[int, int, dict[int, int]]]:
    """(first window number, repetitions, length to count) until every remainder has its place."""
    counts = {k: v for k, v in histogram.items() if v > 0}
    out, at = [], 0
    while counts:
        window = best_window(counts, capacity)
        times = min(counts[k] // v for k, v in window.items())
        out.append((at, times, window))
        at += times
        for k, v in window.items():
            counts[k] -= v * times
            if not counts[k]:
                del counts[k]
    return out


def cuts(n: int, capacity: int) -> list[int]:
    """Piece lengths of n tokens: full windows, then a rest of over half a window loses that half."""
    out = [capacity] * (n // capacity)
    rest, half = n % capacity, capacity // 2
    if rest > half:
        out.append(half)
        rest -= half
    if rest:
        out.append(rest)
    return out


def pieces_of(df: DataFrame, id_col: str, text_col: str, tokenizer: str, folder: str | None, capacity: int, end_id: int) -> DataFrame:
    """doc_id, start, length, ids_crc32, doc_tokens: the pieces of every document."""
    id_type = df.schema[id_col].dataType.simpleString()
    tail = np.array([end_id], "<u4").tobytes()
    names = ["doc_id", "start", "length", "ids_crc32", "doc_tokens"]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        use = ids_of(tokenizer, folder)
        for batch in batches:
            row, start, length, crc, tokens = [], [], [], [], []
            for i, text in enumerate(batch.column(1)):
                ids = use.encode(text.as_py()) + tail
                at = 0
                for k in cuts(len(ids) // 4, capacity):
                    row.append(i), start.append(at), length.append(k), tokens.append(len(ids) // 4)
                    crc.append(zlib.crc32(ids[4 * at : 4 * (at + k)]))
                    at += k
            yield pa.RecordBatch.from_arrays([batch.column(0).take(pa.array(row, pa.int64())), *(pa.array(c, pa.int64()) for c in (start, length, crc, tokens))], names=names)

    return df.select(F.col(id_col).alias("doc_id"), F.col(text_col).cast("string").alias("text")).mapInArrow(run, f"doc_id {id_type}, start long, length long, ids_crc32 long, doc_tokens long")


def pack(df: DataFrame, id_col: str = "doc_id", text_col: str = "text", tokenizer: str = "byte_bpe_50k.json", folder: str | None = None, capacity: int = 1024, end_id: int = 0, slice_rows: int = 4096) -> DataFrame:
    """Pieces: doc_id, start, length, ids_crc32, doc_tokens, sequence_id, offset."""
    spark = df.sparkSession
    # tokenised once: a piece is a few numbers, and three uses follow
    pieces = shared_copy(pieces_of(df, id_col, text_col, tokenizer, folder, capacity, end_id))
    slices = max(1, pieces.count() // slice_rows)
    pieces = pieces.withColumn("slice", F.pmod(F.xxhash64("doc_id", "start", "ids_crc32"), F.lit(slices)).cast("int"))
    groups = pieces.groupBy("length", "slice").agg(F.count(F.lit(1)).alias("n"))
    histogram = {r["length"]: r["n"] for r in groups.groupBy("length").agg(F.sum("n").alias("n")).collect()}

    # for each length which ranks each window takes and where; bounded by the capacity
    taken = dict.fromkeys(histogram, 0)
    places: dict[int, list] = {k: [] for k in histogram}
    for number, times, window in plan(histogram, capacity):
        offset = 0
        for length in sorted(window, reverse=True):
            per = window[length]
            places[length].append((taken[length], number, per, offset))
            taken[length] += per * times
            offset += length * per
    table = spark.createDataFrame(list(places.items()), "length long, places array<struct<lo:long,number:long,per:long,offset:long>>")

    def before(keys: list[str], order: str) -> Column:
        return F.coalesce(F.sum("n").over(W.partitionBy(*keys).orderBy(order).rowsBetween(W.unboundedPreceding, -1)), F.lit(0))

    # running sums in two steps, so that no task holds all slices of a common length
    groups = groups.withColumn("run", F.floor(F.col("slice") / SLICES_A_RUN))
    runs = groups.groupBy("length", "run").agg(F.sum("n").alias("n")).select("length", "run", before(["length"], "run").alias("run_before"))
    groups = groups.withColumn("own_before", before(["length", "run"], "slice")).join(runs, ["length", "run"]).select("length", "slice", (F.col("own_before") + F.col("run_before")).alias("before"))
    nth = F.row_number().over(W.partitionBy("length", "slice").orderBy("doc_id", "start", "ids_crc32", "doc_tokens"))
    seated = pieces.withColumn("nth", nth).join(groups, ["length", "slice"]).join(F.broadcast(table), "length")
    seated = seated.withColumn("rank", F.col("before") + F.col("nth") - 1)
    seated = seated.withColumn("place", F.element_at(F.filter("places", lambda p: p["lo"] <= F.col("rank")), -1)).withColumn("seat", F.col("rank") - F.col("place.lo"))
    per = F.col("place.per")
    return seated.select(
        "doc_id",
        "start",
        "length",
        "ids_crc32",
        "doc_tokens",
        (F.col("place.number") + F.floor(F.col("seat") / per)).cast("long").alias("sequence_id"),
        (F.col("place.offset") + F.pmod(F.col("seat"), per) * F.col("length")).cast("long").alias("offset"),
    )


def shared_copy(df: DataFrame) -> DataFrame:
    """A checkpoint in the folder that the cluster names; a fallback only where none is set."""
    from identity_link.llm.blocks import ensure_checkpoint_dir

    ensure_checkpoint_dir(df.sparkSession)
    return df.checkpoint(eager=True)
