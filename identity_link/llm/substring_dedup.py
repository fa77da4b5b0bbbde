"""Operator 2: substring deduplication by recompression.

Rounds of recompression name every document's words, and each round is a Spark round. In a round a run of one
symbol becomes one symbol, and adjacent pairs whose first falls in the left and whose second falls in the right half of the symbols (a
bit of the name) become one. The new symbols of all blocks are sent to the buckets of the name space, which give each symbol that two documents
have one global name, known to all who sent it. A symbol that one document alone has is a wall: nothing is built over it, and no window
whose settled middle touches it can repeat, so later rounds see less and less.

How a symbol is built over a word depends on a bounded number of words around it (``reach``), so equal windows have equal interior
symbols in every round, wherever they occur. After the last round that a window's length settles, its interior symbols of all rounds
make one key; blocks ask whether another document has the key (``ANCHOR_BITS`` of it, where collisions cost work only). Windows under
shared keys are then verified: two independent 64-bit fingerprints of all their words must agree, and the smallest document of
each is found.

All questions go through packed block messages (see ``blocks``), so a passage that a third of all
documents hold costs one entry a block.

A word is removed if a window of ``window`` consecutive words covers it that also starts in a document with a smaller id;
windows are judged on the input. Null text has no words. A row with a null id keeps its words and is no
source for others. Rows with the same id don't remove each other's words. Empty tables and texts shorter than the window are fine;
extra columns are not read.
"""

from __future__ import annotations

import hashlib
from itertools import compress

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from identity_link.llm import blocks
from identity_link.llm.textkit import LONGEST_GRAM, Words, chunks, gram_hashes, gram_starts, mix, range_hashes

_RUN, _A, _B, _SIDE, _SECOND = (np.uint64(x) for x in (0xD1342543DE82EF95, 0xA24BAED4963EE407, 0x9FB21C651E98DF25, 0x8CB92BA72F3D8DD7, 0xC6BC279692B5C323))
NAME_BITS = 48
ANCHOR_BITS = 40


def reach(rounds: int) -> int:
    """Words on either side of a word that settle the symbol over it: of its neighbour and of the neighbour's neighbour, which may make that a run."""
    return 2 ** (rounds + 1) - 2


def rounds_for(window: int) -> int:
    """Rounds after which a window's middle word is settled by the window alone."""
    r = 0
    while 2 * reach(r + 1) + 1 <= window:
        r += 1
    return r


class Symbols:
    """The symbols over one chunk's words, round by round."""

    def __init__(self, words: Words):
        n = len(words.hashes)
        self.name, self.over, self.begin = words.hashes, np.arange(n), np.arange(n)
        self.last, self.closed, self.wall = np.zeros(n, bool), np.zeros(n, bool), np.zeros(n, bool)
        self.last[words.offsets[1:][words.offsets[1:] > words.offsets[:-1]] - 1] = True
        self.fresh = np.zeros(0, np.int64)

    def _keep(self, kept: np.ndarray, last: np.ndarray) -> None:
        at = np.flatnonzero(kept)
        self.over = (np.cumsum(kept) - 1)[self.over]
        self.name, self.begin, self.closed, self.wall = self.name[at], self.begin[at], self.closed[at], self.wall[at]
        self.last = last[np.append(at[1:], len(kept)) - 1] if len(at) else last[:0]

    def step(self, r: int) -> None:
        """Round r (from 1): runs, then pairs. ``fresh`` numbers the new symbols. A run takes no part in later rounds."""
        n = len(self.name)
        if not n:
            return
        same = np.zeros(n, bool)
        same[:-1] = (self.name[1:] == self.name[:-1]) & ~self.last[:-1] & ~self.wall[:-1] & ~self.closed[:-1]
        kept = np.ones(n, bool)
        kept[1:] = ~same[:-1]
        run = same[kept]
        self._keep(kept, self.last)
        self.name = np.where(run, mix(self.name ^ _RUN), self.name)
        self.closed |= run
        n = len(self.name)
        left = mix(self.name + np.uint64(r * int(_SIDE) % 2**64)) >> np.uint64(63) == 0
        free = ~self.closed & ~self.wall
        pair = np.zeros(n, bool)
        pair[:-1] = left[:-1] & ~left[1:] & ~self.last[:-1] & free[:-1] & free[1:]
        kept = np.ones(n, bool)
        kept[1:] = ~pair[:-1]
        second = np.append(self.name[1:], np.uint64(0))
        self.name = np.where(pair, mix(self.name * _A + second * _B), self.name)
        new = (pair | run)[kept]
        self._keep(kept, self.last)
        self.fresh = np.flatnonzero(new)


def _distinct(keys: np.ndarray, doc: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Sorted distinct keys, and whether two documents have each."""
    if not len(keys):
        return keys, np.zeros(0, bool)
    fresh = np.ones(len(keys), bool)
    fresh[1:] = (keys[1:] != keys[:-1]) | (doc[1:] != doc[:-1])
    keys, doc = keys[fresh], doc[fresh]
    order = np.argsort(keys, kind="stable")
    keys, doc = keys[order], doc[order]
    first = np.ones(len(keys), bool)
    first[1:] = keys[1:] != keys[:-1]
    other = np.zeros(len(keys), bool)
    other[1:] = ~first[1:] & (doc[1:] != doc[:-1])
    return keys[first], np.logical_or.reduceat(other, np.flatnonzero(first))


def _cut(x: np.ndarray, bits: int) -> np.ndarray:
    return x >> np.uint64(64 - bits) << np.uint64(64 - bits)


class Block:
    """A block's documents, their symbols and windows."""

    def __init__(self, table: pa.Table, window: int, buckets: int, hashes: bool = True):
        self.window, self.rounds, self.buckets = window, rounds_for(window), buckets
        # a shuffle hands over a block's rows in any order, and starts are remembered from one pass to the next
        self.table = table = table.take(pc.sort_indices(table, sort_keys=[("doc_id", "ascending"), ("text", "ascending")]))
        ids = table["doc_id"].combine_chunks()
        self.known = ~np.asarray(ids.is_null())
        # order-preserving map of signed ids to unsigned numbers
        self.rank = ids.fill_null(0).cast(pa.int64()).to_numpy(zero_copy_only=False).view(np.uint64) ^ np.uint64(2**63)
        self.parts = [(lo, hi, raw, offs, Words(raw, offs, hashes=hashes)) for lo, hi, raw, offs in chunks(table["text"])]

    def _doc(self, part: int, at: np.ndarray) -> np.ndarray:
        lo, words = self.parts[part][0], self.parts[part][4]
        return np.searchsorted(words.offsets, at, side="right") - 1 + lo

    def climb(self, answers: pa.Table | None, upto: int) -> tuple[np.ndarray, np.ndarray]:
        """Rounds 1 to ``upto``, named by the answers to all but the last: (sorted distinct new symbols, whether two documents here have each).

        If ``upto`` is the last round, these are instead the windows' keys; ``anchor`` then has every part's window starts, documents and keys.
        """
        state = [Symbols(words) for *_, words in self.parts]
        sums = [[] for _ in self.parts]
        starts = [gram_starts(words.offsets, self.window) for *_, words in self.parts]
        doc = [self._doc(i, s) for i, s in enumerate(starts)]
        for i, d in enumerate(doc):
            starts[i], doc[i] = starts[i][self.known[d]], d[self.known[d]]
        open_ = [np.ones(len(s), bool) for s in starts]
        for r in range(1, upto + 1):
            for s in state:
                s.step(r)
            if r < self.rounds:
                new = [_cut(s.name[s.fresh], NAME_BITS) for s in state]
                owner = [self._doc(i, s.begin[s.fresh]) for i, s in enumerate(state)]
                use = [self.known[d] for d in owner]
                keys, local = _distinct(_joined([k[u] for k, u in zip(new, use, strict=True)], np.uint64), self.rank[_joined([d[u] for d, u in zip(owner, use, strict=True)], np.int64)])
                if r == upto:
                    return keys, local
                told = blocks.aligned(keys, blocks.read_answers(answers, r, blocks.unpack_numbers), self.buckets, np.uint64)
                # names that other blocks know; names that only this block's documents share; walls
                names = np.where(told > 0, mix(told + (_bucket_of(keys, self.buckets) << np.uint64(40))), keys | np.uint64(1))
                wall = (told == 0) & ~local
                for s, k, u in zip(state, new, use, strict=True):
                    at = np.searchsorted(keys, k[u])
                    s.name = s.name.copy()
                    s.name[s.fresh[u]] = names[at]
                    s.wall[s.fresh[u]] = wall[at]
                    s.wall[s.fresh[~u]] = True
            side = reach(r)
            for i, s in enumerate(state):
                if len(starts[i]):
                    a, b = s.over[starts[i] + side], s.over[starts[i] + self.window - 1 - side]
                    sums[i].append(range_hashes(s.name, a, b))
                    walls = np.concatenate(([0], np.cumsum(s.wall)))
                    open_[i] &= walls[b + 1] == walls[a]
        self.anchor = []
        for i in range(len(self.parts)):
            key = _cut(mix(sum((mix(h + np.uint64(r)) for r, h in enumerate(sums[i])), np.uint64(0))), ANCHOR_BITS) if len(starts[i]) else np.zeros(0, np.uint64)
            self.anchor.append((starts[i][open_[i]], doc[i][open_[i]], key[open_[i]]))
        return _distinct(_joined([x[2] for x in self.anchor], np.uint64), self.rank[_joined([x[1] for x in self.anchor], np.int64)])

    def shared_windows(self, answers: pa.Table) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
        """Of the windows under shared keys: sorted distinct fingerprints (two numbers each) and their smallest id here; all starts (words
        counted through the block) and the place of each one's fingerprint."""
        keys, local = self.climb(answers, self.rounds)
        shared = local | blocks.aligned(keys, blocks.read_answers(answers, self.rounds, _unpack_bits), self.buckets, bool)
        starts, docs, one, two, base = [], [], [], [], 0
        for (*_, words), (at, doc, key) in zip(self.parts, self.anchor, strict=True):
            use = shared[np.searchsorted(keys, key)] if len(key) else np.zeros(0, bool)
            own = at[use]
            starts.append(own + base), docs.append(doc[use])
            if len(own):
                one.append(gram_hashes(words.hashes, self.window)[own]), two.append(gram_hashes(mix(words.hashes ^ _SECOND), self.window)[own])
            base += len(words.starts)
        start, one, two, rank = _joined(starts, np.int64), _joined(one, np.uint64), _joined(two, np.uint64), self.rank[_joined(docs, np.int64)]
        order = np.lexsort((two, one))
        x, y = one[order], two[order]
        new = np.ones(len(x), bool)
        new[1:] = (x[1:] != x[:-1]) | (y[1:] != y[:-1])
        first = np.flatnonzero(new)
        place = np.empty(len(x), np.uint64)
        place[order] = (np.cumsum(new) - 1).astype(np.uint64)
        low = np.minimum.reduceat(rank[order], first) if len(first) else rank
        return x[first], np.stack([y[first], low]), start, place


def _joined(arrays: list[np.ndarray], kind: type) -> np.ndarray:
    return np.concatenate(arrays) if arrays else np.zeros(0, kind)


def _bucket_of(keys: np.ndarray, buckets: int) -> np.ndarray:
    return (keys >> np.uint64(32)) * np.uint64(buckets) >> np.uint64(32)


def _named(kind: int, order: np.ndarray, starts: np.ndarray, numbers: np.ndarray) -> np.ndarray:
    """The number of each symbol that two blocks have; 0 for others."""
    shared = np.diff(starts, append=len(order)) > 1
    return (np.cumsum(shared) * shared).astype(np.uint64)


def _shared(kind: int, order: np.ndarray, starts: np.ndarray, numbers: np.ndarray) -> np.ndarray:
    return np.diff(starts, append=len(order)) > 1


def _smallest(kind: int, order: np.ndarray, starts: np.ndarray, numbers: np.ndarray) -> np.ndarray:
    return np.minimum.reduceat(numbers[1, order], starts)


def _pack_bits(a: np.ndarray) -> bytes:
    return np.packbits(a).tobytes()


def _unpack_bits(data: bytes) -> np.ndarray:
    return np.unpackbits(np.frombuffer(data, np.uint8)).astype(bool)


def deduplicate(df: DataFrame, id_col: str = "doc_id", text_col: str = "text", window: int = 13, keep_text: bool = True, carry: list[str] | None = None, block_bytes: int = blocks.BLOCK_BYTES) -> DataFrame:
    """doc_id, n_words, n_removed, kept_sha256 and (``keep_text``) kept_text: kept words joined by one space.

    ``carry`` names columns of ``df`` that come along in a struct ``carried``.
    """
    rounds = rounds_for(window)
    if rounds < 1 or window > LONGEST_GRAM:
        raise ValueError(f"the window must have {2 * reach(1) + 1} to {LONGEST_GRAM} words")
    n_blocks, buckets = blocks.layout(df, text_col, block_bytes)
    extra = [F.struct(*(F.col(c) for c in carry)).alias("carried")] if carry else []
    docs = blocks.with_block(df.select(F.col(id_col).alias("doc_id"), F.col(text_col).cast("string").alias("text"), *extra), n_blocks)
    id_type = df.schema[id_col].dataType.simpleString()

    def asking(r: int):
        """Round r's new symbols or, in the last round, the windows' keys."""

        def ask(table: pa.Table, answers: pa.Table | None = None) -> pa.Table:
            if not table.num_rows:
                return blocks.message_table([])
            keys, _ = Block(table, window, buckets).climb(answers, r)
            return blocks.messages(table["block"][0].as_py(), r, keys, None, buckets, NAME_BITS if r < rounds else ANCHOR_BITS)

        return ask if r > 1 else lambda table: ask(table)

    def ask_windows(table: pa.Table, answers: pa.Table) -> pa.Table:
        if not table.num_rows:
            return blocks.message_table([])
        block = table["block"][0].as_py()
        keys, numbers, start, place = Block(table, window, buckets).shared_windows(answers)
        note = [(block % buckets, block, blocks.NOTE, blocks.pack_sorted(start.astype(np.uint64)), blocks.pack_numbers(place))] if len(start) else []
        return pa.concat_tables([blocks.messages(block, rounds + 1, keys, numbers, buckets), blocks.message_table(note)])

    names = ["doc_id", "n_words", "n_removed", "kept_sha256"] + ["kept_text"] * keep_text + ["carried"] * bool(carry)

    def remove(table: pa.Table, answers: pa.Table) -> pa.Table:
        n_words, n_removed, digests, texts = [], [], [], []
        if table.num_rows:
            block = Block(table, window, buckets, hashes=False)
            table = block.table
            note = answers.filter(pa.array(answers["kind"].to_numpy() == blocks.NOTE))
            start, low = np.zeros(0, np.int64), np.zeros(0, np.uint64)
            if note.num_rows:
                found = blocks.read_answers(answers, rounds + 1, blocks.unpack_numbers)
                least = np.concatenate([found[b] for b in sorted(found)])
                start = blocks.unpack_sorted(note["keys"][0].as_py()).astype(np.int64)
                low = least[blocks.unpack_numbers(note["numbers"][0].as_py()).astype(np.int64)]
            base = 0
            for i, (lo, hi, raw, offs, words) in enumerate(block.parts):
                n = len(words.starts)
                a, b = np.searchsorted(start, (base, base + n))
                own = start[a:b] - base
                dup = own[low[a:b] < block.rank[block._doc(i, own)]]
                base += n
                depth = np.zeros(n + 1, np.int64)
                np.add.at(depth, dup, 1)
                np.add.at(depth, dup + window, -1)
                keep = np.cumsum(depth[:-1]) == 0
                data = raw.tobytes()
                for j in range(hi - lo):
                    split = data[offs[j] : offs[j + 1]].split()
                    mask = keep[words.offsets[j] : words.offsets[j + 1]]
                    gone = len(mask) - int(mask.sum())
                    kept = b" ".join(compress(split, mask.tolist()) if gone else split)
                    n_words.append(len(split)), n_removed.append(gone), digests.append(hashlib.sha256(kept).hexdigest())
                    if keep_text:
                        texts.append(kept.decode())
        cols = [table["doc_id"], pa.array(n_words, pa.int64()), pa.array(n_removed, pa.int64()), pa.array(digests, pa.string())]
        return pa.table(cols + [pa.array(texts, pa.string())] * keep_text + ([table["carried"]] if carry else []), names=names)

    grouped = docs.groupBy("block")
    told: DataFrame | None = None
    for r in range(1, rounds + 1):
        sent = grouped.applyInArrow(asking(r), blocks.MESSAGE) if told is None else docs.groupBy("block").cogroup(told.groupBy("block")).applyInArrow(asking(r), blocks.MESSAGE)
        answers = blocks.answered(sent, _named, blocks.pack_numbers) if r < rounds else blocks.answered(sent, _shared, _pack_bits)
        told = answers if told is None else told.unionByName(answers)
    asked = docs.groupBy("block").cogroup(told.groupBy("block")).applyInArrow(ask_windows, blocks.MESSAGE)
    found = blocks.answered(asked, _smallest, columns=2, identity=True)
    schema = T.StructType.fromDDL(f"doc_id {id_type}, n_words long, n_removed long, kept_sha256 string" + ", kept_text string" * keep_text)
    if carry:
        schema.add("carried", docs.schema["carried"].dataType)
    return docs.groupBy("block").cogroup(found.groupBy("block")).applyInArrow(remove, schema)
