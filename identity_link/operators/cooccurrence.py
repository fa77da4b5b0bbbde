"""Co-occurrence by blocks of entities: the disk holds mentions and never pairs.

A task packs its mentions by hash slots of entities, slots are dealt to blocks of about as many mentions, and a block is stored once, by entity and by page.
Each two blocks meet in one task, which counts their pairs over all pages, so a pair's weight is whole where it is made and nothing is shuffled after that.
"""

from __future__ import annotations

import heapq
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from identity_link.sources.tables import shared_folder, stored

#: Mentions that are packed at a time; mentions of a block, and the least for which a further block is made; blocks that keep small clusters busy.
PIECE, BLOCK, LEAST_MENTIONS, LEAST_BLOCKS = 1_000_000, 1_500_000, 20_000, 16
LEAST_SLOTS = 128
#: Pairs that are laid out at a time. Entities with a pair for so many of the other block's entities are counted in an array, others by sorting.
BATCH, DENSE = 1 << 18, 8


def edges_by_blocks(mentions: DataFrame) -> DataFrame:
    """(a, b, weight) with a < b, as ``graphs.build_cooccurrence`` has it. Mentions may repeat."""
    spark = mentions.sparkSession
    shared_folder(spark)
    kind = mentions.schema["entity_id"].dataType.simpleString()
    slots = max(LEAST_SLOTS, 8 * int(spark.conf.get("spark.sql.shuffle.partitions")))
    dealt = _numbered(mentions.where("page_id IS NOT NULL AND entity_id IS NOT NULL")).select("page", "entity_id", F.pmod(F.xxhash64("entity_id"), F.lit(slots)).cast("int").alias("slot"))
    sent = stored(dealt.mapInArrow(_pack_mentions, f"slot int, n long, entities array<{kind}>, counts binary, pages binary, at binary"))
    block_of = _deal({r["slot"]: r["n"] for r in sent.groupBy("slot").agg(F.sum("n").alias("n")).collect()})
    n = 1 + max(block_of.values(), default=0)
    own = sent.join(F.broadcast(spark.createDataFrame(list(block_of.items()), "slot int, block int")), "slot").repartitionById(n, "block")
    blocks = own.mapInArrow(_make_block, f"block int, entities array<{kind}>, pages binary, counts binary, at binary, sizes binary, terms binary").checkpoint()
    left = blocks.select(F.col("block").alias("i"), F.col("entities").alias("left"), F.col("pages").alias("left_pages"), "counts", "at")
    right = blocks.select(F.col("block").alias("j"), F.col("entities").alias("right"), F.col("pages").alias("right_pages"), "sizes", "terms")
    return left.join(right.hint("shuffle_replicate_nl"), F.col("i") <= F.col("j")).mapInArrow(_count_pairs, f"a {kind}, b {kind}, weight long")


def _numbered(mentions: DataFrame) -> DataFrame:
    """Whole numbers stand for their pages; other names of pages get numbers."""
    if isinstance(mentions.schema["page_id"].dataType, (T.ByteType, T.ShortType, T.IntegerType, T.LongType)):
        return mentions.withColumn("page", F.col("page_id").cast("long"))
    return mentions.join(stored(mentions.select("page_id").distinct().withColumn("page", F.monotonically_increasing_id())), "page_id")


def _deal(sizes: dict[int, int]) -> dict[int, int]:
    """A block for each slot, the largest slots first, each to the block with the fewest mentions."""
    total = sum(sizes.values())
    n = min(max(-(-total // BLOCK), LEAST_BLOCKS), max(1, total // LEAST_MENTIONS), max(1, len(sizes)))
    loads, block_of = [(0, b) for b in range(n)], {}
    for slot, size in sorted(sizes.items(), key=lambda x: (-x[1], x[0])):
        load, block_of[slot] = heapq.heappop(loads)
        heapq.heappush(loads, (load + size, block_of[slot]))
    return block_of


def _pack(numbers: np.ndarray) -> bytes:
    """Numbers from 0 as compressed byte planes, as many as the largest needs."""
    numbers = np.ascontiguousarray(numbers).astype(np.uint64, copy=False)
    width = max(1, -(-int(numbers.max()).bit_length() // 8)) if len(numbers) else 1
    return bytes([width]) + len(numbers).to_bytes(8, "little") + pa.compress(numbers.view(np.uint8).reshape(-1, 8).T[:width].tobytes(), "zstd", asbytes=True)


def _unpack(data: bytes) -> np.ndarray:
    width, n = data[0], int.from_bytes(data[1:9], "little")
    planes = np.frombuffer(pa.decompress(memoryview(data)[9:], n * width, "zstd"), np.uint8).reshape(width, n)
    kind = np.dtype(np.int32 if width < 4 else np.int64)
    out = np.zeros((n, kind.itemsize), np.uint8)
    for k in range(width):
        out[:, k] = planes[k]
    return out.view(kind).ravel()


def _pack_pages(pages: np.ndarray) -> bytes:
    """Sorted page numbers of either sign, by their differences."""
    return _pack(np.diff(pages.view(np.uint64), prepend=np.uint64(0)))


def _unpack_pages(data: bytes) -> np.ndarray:
    return np.cumsum(_unpack(data), dtype=np.int64)


def _ranked(values: pa.Array) -> tuple[pa.Array, np.ndarray]:
    """The values in order (text by its bytes, as Spark compares it), and each value's place in it."""
    order = pc.sort_indices(values)
    rank = np.empty(len(values), np.int64)
    rank[order.to_numpy()] = np.arange(len(values))
    return values.take(order), rank


def _pack_mentions(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    held: list[pa.RecordBatch] = []
    for batch in batches:
        held.append(batch)
        if sum(b.num_rows for b in held) >= PIECE:
            yield _messages(pa.Table.from_batches(held))
            held = []
    if any(b.num_rows for b in held):
        yield _messages(pa.Table.from_batches(held))


def _messages(table: pa.Table) -> pa.RecordBatch:
    """A row for each slot: its entities, on how many pages each one is, and which."""
    entity = table["entity_id"].combine_chunks().dictionary_encode()
    code = entity.indices.to_numpy()
    slot_of = np.empty(len(entity.dictionary), np.int32)
    slot_of[code] = table["slot"].to_numpy()
    order = np.argsort(slot_of, kind="stable")
    rank = np.empty(len(order), np.int64)
    rank[order] = np.arange(len(order))
    pages, at = np.unique(table["page"].to_numpy(), return_inverse=True)
    entity_at, at = np.divmod(np.unique(rank[code] * len(pages) + at), len(pages))
    slots, first = np.unique(slot_of[order], return_index=True)
    first = np.append(first, len(order))
    bounds = np.searchsorted(entity_at, first)
    cols: list[list] = [[], [], []]
    for k in range(len(slots)):
        part = slice(bounds[k], bounds[k + 1])
        own, own_at = np.unique(at[part], return_inverse=True)
        for col, packed in zip(cols, (_pack(np.bincount(entity_at[part] - first[k])), _pack_pages(pages[own]), _pack(own_at)), strict=True):
            col.append(packed)
    entities = pa.ListArray.from_arrays(pa.array(first, pa.int32()), entity.dictionary.take(pa.array(order)))
    return pa.RecordBatch.from_arrays([pa.array(slots, pa.int32()), pa.array(np.diff(bounds), pa.int64()), entities, *(pa.array(c, pa.binary()) for c in cols)], ["slot", "n", "entities", "counts", "pages", "at"])


def _make_block(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """A partition's messages as one block: each entity's places in the block's pages, and each page's entities."""
    held = [b for b in batches if b.num_rows]
    if not held:
        return
    table = pa.Table.from_batches(held)
    coded = table["entities"].combine_chunks().flatten().dictionary_encode()
    entities, rank = _ranked(coded.dictionary)
    counts = np.concatenate([_unpack(x.as_py()) for x in table["counts"]])
    entity = np.repeat(rank[coded.indices.to_numpy()], counts)
    pages, at = np.unique(np.concatenate([_unpack_pages(p.as_py())[_unpack(x.as_py())] for p, x in zip(table["pages"], table["at"], strict=True)]), return_inverse=True)
    entity, at = np.divmod(np.unique(entity * len(pages) + at), len(pages))
    terms = np.sort(at * len(entities) + entity) % len(entities)
    packed = (_pack_pages(pages), _pack(np.bincount(entity)), _pack(at), _pack(np.bincount(at)), _pack(terms))
    one = pa.ListArray.from_arrays(pa.array([0, len(entities)], pa.int32()), entities)
    yield pa.RecordBatch.from_arrays([pa.array([table["block"][0].as_py()], pa.int32()), one, *(pa.array([x], pa.binary()) for x in packed)], ["block", "entities", "pages", "counts", "at", "sizes", "terms"])


def _count_pairs(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        for k in range(batch.num_rows):
            row = {c: batch.column(c)[k] for c in batch.schema.names}
            left, right, same = row["left"].values, row["right"].values, row["i"] == row["j"]
            both, rank = (left, np.arange(len(left))) if same else _ranked(pa.concat_arrays([left, right]))
            shift = 0 if same else len(left)
            numbers = [f(row[c].as_py()) for f, c in ((_unpack_pages, "left_pages"), (_unpack, "counts"), (_unpack, "at"), (_unpack_pages, "right_pages"), (_unpack, "sizes"), (_unpack, "terms"))]
            for a, b, weight in _gathered(_counted(*numbers, len(right))):
                if same:
                    kept = a < b
                    a, b, weight = a[kept], b[kept], weight[kept]
                x, y = rank[a], rank[b + shift]
                ends = [both.take(pa.array(f(x, y))) for f in (np.minimum, np.maximum)]
                yield pa.RecordBatch.from_arrays([*ends, pa.array(weight, pa.int64())], ["a", "b", "weight"])


Edges = tuple[np.ndarray, np.ndarray, np.ndarray]


def _gathered(found: Iterator[Edges], least: int = BATCH // 4) -> Iterator[Edges]:
    """Small parts put together."""
    held: list[Edges] = []
    for part in found:
        held.append(part)
        if sum(len(x[0]) for x in held) >= least:
            yield tuple(np.concatenate(c) for c in zip(*held, strict=True))
            held = []
    if held:
        yield tuple(np.concatenate(c) for c in zip(*held, strict=True))


def _runs(starts: np.ndarray, widths: np.ndarray) -> np.ndarray:
    """The numbers of all runs, one after another."""
    ends = np.cumsum(widths, dtype=np.int64)
    return np.repeat(starts - (ends - widths), widths) + np.arange(ends[-1] if len(ends) else 0)


def _counted(left_pages: np.ndarray, counts: np.ndarray, at: np.ndarray, right_pages: np.ndarray, sizes: np.ndarray, terms: np.ndarray, n_right: int) -> Iterator[Edges]:
    """(left entities, right entities, common pages) for all pairs that share a page."""
    place = np.minimum(np.searchsorted(right_pages, left_pages), len(right_pages) - 1)
    met = right_pages[place] == left_pages
    # a block's numbers have 32 bits where they fit, which halves what a task holds
    starts, widths = (np.cumsum(sizes) - sizes).astype(np.int32 if len(terms) < 2**31 else np.int64)[place][at], np.where(met, sizes[place], 0)[at]
    first = np.cumsum(counts) - counts
    pairs = np.add.reduceat(widths, first, dtype=np.int64)
    for a in np.flatnonzero(pairs * DENSE >= n_right):
        weight = np.zeros(n_right, np.int64)
        own = slice(first[a], first[a] + counts[a])
        for s, w in _parts(starts[own], widths[own]):
            weight += np.bincount(terms[_runs(s, w)], minlength=n_right)
        b = np.flatnonzero(weight)
        yield np.full(len(b), a), b, weight[b]
    few = np.flatnonzero((pairs > 0) & (pairs * DENSE < n_right))
    if not len(few):
        return
    own = _runs(first[few], counts[few])
    starts, widths, ends, until = starts[own], widths[own], np.cumsum(counts[few]), np.cumsum(pairs[few])
    terms, most, t = terms.astype(np.uint32), (2**32 - 1) // n_right, 0
    while t < len(few):
        end = min(t + most, max(t + 1, int(np.searchsorted(until, (until[t - 1] if t else 0) + BATCH, side="right"))))
        part = slice(ends[t - 1] if t else 0, ends[end - 1])
        s, w = starts[part], widths[part]
        row = np.repeat(np.arange(end - t, dtype=np.uint32) * np.uint32(n_right), counts[few[t:end]])
        key = terms[_runs(s, w)]
        key += np.repeat(row, w)
        key.sort()
        new = np.flatnonzero(np.concatenate(([True], key[1:] != key[:-1])))
        a, b = np.divmod(key[new], np.uint32(n_right))
        yield few[t:end][a], b.astype(np.int64), np.diff(new, append=len(key))
        t = end


def _parts(starts: np.ndarray, widths: np.ndarray) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """Runs of an entity with very many pairs, some at a time."""
    until, lo = np.cumsum(widths, dtype=np.int64), 0
    while lo < len(widths):
        hi = max(lo + 1, int(np.searchsorted(until, (until[lo - 1] if lo else 0) + BATCH, side="right")))
        yield starts[lo:hi], widths[lo:hi]
        lo = hi
