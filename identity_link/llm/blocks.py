"""Blocks of documents and packed exchanges between them.

A block is the set of documents whose id hashes to one number; it holds a few MB of text and is the
unit of Python work. Corpus-wide questions (who else has this key? how often does it occur?) are asked
by packed messages: each block sends, for each bucket of the key space, its *distinct* keys with what it
knows of them; the bucket's task combines all blocks' messages and answers each block. A key that
a third of all documents share costs one entry per block, so no key makes a hot task. All passes read
the same hash exchange of the texts, which Spark reuses within a plan.
"""

from __future__ import annotations

import math
import uuid
from collections.abc import Callable

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

BLOCK_BYTES = 2_000_000
#: Text whose keys one bucket gets; its task holds a few numbers for each key.
BUCKET_BYTES = 8_000_000
LEAST_BUCKETS = 16
STEADY, MOST_GROWTH = 5_000, 16


def ensure_checkpoint_dir(spark: SparkSession) -> None:
    """spark.checkpoint.dir names the shared folder; a folder of our own serves only where it is unset."""
    sc = spark.sparkContext
    if sc._jsc.sc().getCheckpointDir().isDefined():
        return
    folder = spark.conf.get("spark.checkpoint.dir", None)
    if not folder:
        if sc.master.startswith("local-cluster") or not sc.master.startswith("local"):
            raise RuntimeError("set spark.checkpoint.dir to a folder that all executors share")
        import tempfile

        folder = tempfile.mkdtemp(prefix="checkpoints-")
    sc.setCheckpointDir(folder)


def work_folder(spark: SparkSession, name: str) -> str:
    """A fresh folder beside the checkpoints, which all executors share; see ``remove_folder``."""
    ensure_checkpoint_dir(spark)
    return f"{spark.sparkContext._jsc.sc().getCheckpointDir().get()}/{name}-{uuid.uuid4().hex}"


def remove_folder(spark: SparkSession, folder: str) -> None:
    path = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(folder)
    path.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(path, True)


def layout(docs: DataFrame, text_col: str, block_bytes: int = BLOCK_BYTES) -> tuple[int, int]:
    """(blocks, buckets) for these texts. Both follow the input, so neither a block nor a bucket grows with it beyond ``MOST_GROWTH`` times.

    Messages number blocks x buckets (at most one for each key), so above ``STEADY`` blocks both sizes
    rise with the input until they are ``MOST_GROWTH`` times as large.
    """
    total = docs.agg(F.coalesce(F.sum(F.octet_length(text_col)), F.lit(0)) + 64 * F.count(F.lit(1))).first()[0]
    grown = min(MOST_GROWTH, max(1.0, total / block_bytes / STEADY))
    return max(1, math.ceil(total / (block_bytes * grown))), share_count(total, BUCKET_BYTES * grown)


def share_count(total: float, share: float) -> int:
    """Shares of ``share`` that ``total`` needs, some at least."""
    return max(LEAST_BUCKETS, math.ceil(total / share))


def with_block(docs: DataFrame, n: int, id_col: str = "doc_id", text_col: str | None = "text") -> DataFrame:
    """Rows without an id are dealt by their text."""
    key = F.xxhash64(id_col) if text_col is None else F.when(F.col(id_col).isNull(), F.xxhash64(text_col)).otherwise(F.xxhash64(id_col))
    return docs.withColumn("block", F.pmod(key, F.lit(n)).cast("int"))


#: The kind of a row that a block sends to itself.
NOTE = 99
MESSAGE = "bucket int, block int, kind int, keys binary, numbers binary"


def pack_numbers(a: np.ndarray) -> bytes:
    """Unsigned numbers as byte planes, as many as the largest needs; planes compress well on disk."""
    a = np.ascontiguousarray(a, np.uint64)
    width = max(1, -(-int(a.max()).bit_length() // 8)) if len(a) else 1
    return bytes([width]) + a.view(np.uint8).reshape(-1, 8).T[:width].tobytes()


def unpack_numbers(data: bytes) -> np.ndarray:
    width = data[0]
    planes = np.frombuffer(data, np.uint8, offset=1).reshape(width, -1)
    out = np.zeros((planes.shape[1], 8), np.uint8)
    out[:, :width] = planes.T
    return out.view(np.uint64).ravel()


def pack_sorted(a: np.ndarray) -> bytes:
    return pack_numbers(np.diff(a, prepend=np.uint64(0)))


def unpack_sorted(data: bytes) -> np.ndarray:
    return np.cumsum(unpack_numbers(data), dtype=np.uint64)


def bucket_bounds(keys: np.ndarray, buckets: int) -> np.ndarray:
    """Where each bucket of the (sorted, 64-bit) keys begins; buckets are ranges of the top half."""
    at = (keys >> np.uint64(32)) * np.uint64(buckets) >> np.uint64(32)
    return np.searchsorted(at, np.arange(buckets + 1, dtype=np.uint64))


def messages(block: int, kind: int, keys: np.ndarray, numbers: np.ndarray | None, buckets: int, bits: int = 64) -> pa.Table:
    """One row per bucket: the block's sorted distinct keys (their top ``bits``) and a number (or column of them) for each."""
    bounds = bucket_bounds(keys, buckets)
    rows: list[tuple] = []
    for b in np.flatnonzero(np.diff(bounds)):
        part = slice(bounds[b], bounds[b + 1])
        rows.append((int(b), block, kind, pack_sorted(keys[part] >> np.uint64(64 - bits)), pack_numbers(numbers[..., part].ravel()) if numbers is not None else None))
    return message_table(rows)


def message_table(rows: list[tuple]) -> pa.Table:
    cols = list(zip(*rows, strict=True)) if rows else [[]] * 5
    types = (pa.int32(), pa.int32(), pa.int32(), pa.binary(), pa.binary())
    return pa.table([pa.array(c, t) for c, t in zip(cols, types, strict=True)], names=["bucket", "block", "kind", "keys", "numbers"])


Combine = Callable[[int, np.ndarray, np.ndarray, np.ndarray], np.ndarray]


def answered(sent: DataFrame, combine: Combine, pack: Callable[[np.ndarray], bytes] = pack_numbers, columns: int = 1, tell: Combine | None = None, identity: bool = False) -> DataFrame:
    """Each bucket's task combines all blocks' messages of a kind; each message is answered in its own order.

    ``combine(kind, order, starts, numbers)`` gets the sorting order of all keys, where equal keys begin in it and
    the numbers sent, one row for each of ``columns``; it returns one value (or column of values) for each distinct key. An answer
    holds no keys, only packed values. ``tell`` adds a bucket's numbers for all blocks, in a row of block -1.
    With ``identity`` keys are equal only if their first numbers are, too. Rows of kind ``NOTE`` are a block's own and come back as they are.
    """

    def run(table: pa.Table) -> pa.Table:
        if table["kind"][0].as_py() == NOTE:
            return table
        sent_keys = [unpack_sorted(k.as_py()) for k in table["keys"]]
        sizes = [len(k) for k in sent_keys]
        keys = np.concatenate(sent_keys)
        numbers = np.concatenate([unpack_numbers(v.as_py()).reshape(columns, -1) for v in table["numbers"]], axis=1) if table["numbers"].null_count == 0 else np.zeros((columns, 0), np.uint64)
        order = np.lexsort((numbers[0], keys)) if identity else np.argsort(keys, kind="stable")
        keys = keys[order]
        new = np.concatenate(([True], keys[1:] != keys[:-1]))
        if identity:
            new[1:] |= numbers[0][order][1:] != numbers[0][order][:-1]
        starts = np.flatnonzero(new)
        kind, bucket = table["kind"][0].as_py(), table["bucket"][0].as_py()
        value = combine(kind, order, starts, numbers)
        back = np.empty((*value.shape[:-1], len(keys)), value.dtype)
        back[..., order] = value[..., np.cumsum(new) - 1]
        out, at = [], 0
        for blk, n in zip(table["block"].to_pylist(), sizes, strict=True):
            out.append((bucket, blk, kind, None, pack(back[..., at : at + n].ravel())))
            at += n
        if tell is not None:
            out.append((bucket, -1, kind, None, pack_numbers(tell(kind, order, starts, numbers))))
        return message_table(out)

    return sent.groupBy("bucket", "kind").applyInArrow(run, MESSAGE)


def read_answers(table: pa.Table, kind: int, unpack: Callable[[bytes], np.ndarray]) -> dict[int, np.ndarray]:
    """Answers of one kind by bucket."""
    return {b: unpack(v) for b, k, v in zip(table["bucket"].to_pylist(), table["kind"].to_pylist(), table["numbers"].to_pylist(), strict=True) if k == kind}


def aligned(keys: np.ndarray, answers: dict[int, np.ndarray], buckets: int, kind: type) -> np.ndarray:
    """The answers in the order of the block's sorted distinct keys."""
    bounds = bucket_bounds(keys, buckets)
    out = np.zeros(len(keys), kind)
    for b in np.flatnonzero(np.diff(bounds)):
        n = bounds[b + 1] - bounds[b]
        out[bounds[b] : bounds[b + 1]] = answers[int(b)][:n]
    return out
