"""Operator 9: n-gram Jaccard self-join with token-combination prefixes.

A document's set holds the fingerprints of its distinct word shingles. Documents with the same set form a class; its
smallest id represents it. Tokens are ordered by document frequency, rare first.

Two sets of sizes m <= n reach the threshold t only if they share o = ceil((m + n) t / (1 + t)) tokens, so each misses at most its
size less o of the other's. Sizes are cut into narrow bands. For each band that a smaller partner may lie in (its own
included) a set indexes a prefix of its ordered tokens that such a loss cannot empty; entries carry the band, so only sets
meet whose sizes allow it, and the loss is computed for that band. In the prefix a rare token counts one. Tokens of
``frequent`` documents or more are dealt to classes by their fingerprint, of which the x tokens of one class count x - 1, and the prefix is
extended until the counts exceed the loss. Rare tokens are indexed singly, frequent ones as pairs within their class. The number
of classes grows with the band's sizes (``classes``), so the pairs stay linear in the set. Bands of
short sets index single tokens only.

The texts are read in one exchange. Sets without an entry can reach no other set, so they end there; the others are written once,
packed, without the tokens that no other document has, and all later steps read that table, dealt to cells by node.

Sets that share an entry are candidates. Each is first verified against the most central one of the entry (the one with fewest
tokens of its own). What that links is contracted; entries all of whose members are then in one component need nothing more. In
the others the members outside the entry's main component travel, once each, to the cells where a member of another component
is large and common enough to reach them, and are verified there. So no link between components is lost, while a group of
thousands of near copies costs a few verifications a member and no list of its pairs.

A node is a set, named by a 64-bit digest, not by a row's id: rows that repeat an id with different texts are separate and each finds
its own links. Sets whose digests agree but whose second digests differ are kept apart. Shingles are compared by 64-bit fingerprints,
of which two in a pair of sets of 1000 collide with a chance of 5e-14.

Frequencies, entries and representatives go through packed block messages (see ``blocks``). Null text, text without
words and rows with a null id link with nothing. Empty tables are fine; extra columns are not read.
"""

from __future__ import annotations

import math
from fractions import Fraction

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from identity_link.llm import blocks
from identity_link.llm.components import components
from identity_link.llm.textkit import Words, chunks, gram_hashes, mix

TOKEN_BITS = 40
CELL_BYTES = 1_500_000
ENTRIES_A_BUCKET = 250_000
FIRST_PAIRED = 48
BAND = 108
_P, _Q, _S = (np.uint64(x) for x in (0xC2B2AE3D27D4EB4F, 0x165667B19E3779F9, 0x27D4EB2F165667C5))
_SIGN = np.uint64(2**63)
NONE = np.uint64(2**64 - 1)


def shingle_sets(texts: pa.Array, k: int) -> list[np.ndarray]:
    """Sorted distinct shingle fingerprints of every text; a shorter text is one shingle."""
    out: list[np.ndarray] = []
    for lo, hi, raw, offs in chunks(texts):
        words = Words(raw, offs, fold=True)
        grams = gram_hashes(words.hashes, k)
        for i in range(hi - lo):
            a, b = int(words.offsets[i]), int(words.offsets[i + 1])
            if b - a >= k:
                out.append(np.unique(grams[a : b - k + 1]))
            else:
                out.append(gram_hashes(words.hashes[a:b], b - a) if b > a else grams[:0])
    return out


def set_digest(tokens: np.ndarray, seed: np.uint64) -> np.uint64:
    """A fingerprint of a whole set; 0 for the empty set."""
    if not len(tokens):
        return np.uint64(0)
    total = np.append(mix(tokens ^ seed), np.uint64(len(tokens) * int(_Q) % 2**64))
    return mix(total.sum(dtype=np.uint64, keepdims=True))[0]


def _bounds() -> np.ndarray:
    out = [1]
    while out[-1] < 2**40:
        out.append(max(out[-1] + 1, out[-1] * BAND // 100))
    return np.array(out)


#: Smallest size of each band; a band's sizes differ by at most 8 in 100.
BOUNDS = _bounds()


def band_of(n: int) -> int:
    return int(np.searchsorted(BOUNDS, n, side="right")) - 1


def classes(band: int) -> int:
    """Classes of frequent tokens among sets of a band; 0 where they are indexed singly, too."""
    return 8 << ((int(BOUNDS[band]) // FIRST_PAIRED).bit_length() - 1) if BOUNDS[band] >= FIRST_PAIRED else 0


def overlap(m, n, threshold: Fraction):
    """Tokens that sets of these sizes must share."""
    p, q = threshold.numerator, threshold.denominator
    return -(-p * (m + n) // (p + q))


def entries(tokens: np.ndarray, df: np.ndarray, threshold: Fraction, frequent: int) -> tuple[np.ndarray, np.ndarray]:
    """Index entries of one set, whose tokens' document frequencies are given, and whether each is of the set's own band."""
    n = len(tokens)
    order = np.lexsort((tokens, df))
    tokens, df = tokens[order], df[order]
    often = df >= frequent
    smallest = -(-threshold.numerator * n // threshold.denominator)
    out, own_band = [], []
    for band in range(band_of(smallest), band_of(n) + 1):
        need = n - overlap(n, max(int(BOUNDS[band]), smallest), threshold) + 1
        m = classes(band)
        if not m:
            found = [tokens[:need][df[:need] > 1]]
        else:
            group = np.where(often, (tokens % np.uint64(m)).astype(np.int64), -1)
            counts = np.ones(n, np.int64)
            seen, first = np.unique(group, return_index=True)
            counts[first[seen >= 0]] = 0
            end = int(np.searchsorted(np.cumsum(counts), need)) + 1
            found = [tokens[:end][~often[:end] & (df[:end] > 1)]]
            at = np.flatnonzero(often[:end])
            at = at[np.argsort(group[at], kind="stable")]
            own, g = tokens[at], group[at]
            for step in range(1, len(own)):
                both = g[step:] == g[:-step]
                if not both.any():
                    break
                found.append(mix(own[:-step][both] * _P + own[step:][both] * _Q))
        for e in found:
            if len(e):
                out.append(mix(e + np.uint64((band + 1) * int(_S) % 2**64)))
                own_band.append(np.full(len(e), band == band_of(n)))
    if not out:
        return tokens[:0], np.zeros(0, bool)
    keys, at = np.unique(np.concatenate(out), return_index=True)
    return keys, np.concatenate(own_band)[at]


def _rank(ids: pa.ChunkedArray) -> tuple[np.ndarray, np.ndarray]:
    ids = ids.combine_chunks()
    return ids.fill_null(0).cast(pa.int64()).to_numpy(zero_copy_only=False).view(np.uint64) ^ _SIGN, ~np.asarray(ids.is_null())


def _signed(a: np.ndarray, known: np.ndarray | None = None) -> pa.Array:
    return pa.array(a.view(np.int64), pa.int64(), mask=None if known is None else ~known)


def _unsigned(column: pa.ChunkedArray) -> np.ndarray:
    return column.combine_chunks().cast(pa.int64()).to_numpy(zero_copy_only=False).view(np.uint64)


def _distinct_min(keys: np.ndarray, numbers: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    if not len(keys):
        return keys, numbers
    order = np.argsort(keys, kind="stable")
    keys, numbers = keys[order], numbers[order]
    first = np.flatnonzero(np.concatenate(([True], keys[1:] != keys[:-1])))
    return keys[first], np.minimum.reduceat(numbers, first)


def _first_answers(kind: int, order: np.ndarray, starts: np.ndarray, numbers: np.ndarray) -> np.ndarray:
    """Kind 0: the smallest id of a set; kind 1: the document frequency of a token; kind 2: the smallest second digest of a set."""
    return (np.add if kind == 1 else np.minimum).reduceat(numbers[0, order], starts)


def _leader(kind: int, order: np.ndarray, starts: np.ndarray, numbers: np.ndarray) -> np.ndarray:
    """The most central member of each entry, or NONE where no member is of the entry's own band."""
    v = numbers[:, order]
    group = np.repeat(np.arange(len(starts)), np.diff(starts, append=v.shape[1]))
    best = np.lexsort((v[2], v[1], group))[starts]
    return np.where(np.minimum.reduceat(v[0], starts) == 0, v[2, best], NONE)


def _main(kind: int, order: np.ndarray, starts: np.ndarray, numbers: np.ndarray) -> np.ndarray:
    """The label that is commonest in one cell, of each entry with several labels; else NONE."""
    v = numbers[:, order]
    group = np.repeat(np.arange(len(starts)), np.diff(starts, append=v.shape[1]))
    best = np.lexsort((v[2], ~v[3], group))[starts]
    return np.where(np.minimum.reduceat(v[0], starts) != np.maximum.reduceat(v[1], starts), v[2, best], NONE)


class _Sets:
    """A block's sets: tokens of all documents end to end."""

    def __init__(self, table: pa.Table, k: int):
        self.block = table["block"][0].as_py()
        self.rank, self.known = _rank(table["doc_id"])
        self.sets = shingle_sets(table["text"], k)
        self.sizes = np.array([len(s) for s in self.sets])
        self.live = self.known & (self.sizes > 0)
        self.digest = np.array([set_digest(s, _P) for s in self.sets], np.uint64)
        self.second = np.array([set_digest(s, _S) for s in self.sets], np.uint64)

    def digests(self, numbers: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        return _distinct_min(self.digest[self.live], numbers[self.live])

    def tokens(self) -> tuple[np.ndarray, np.ndarray]:
        """Distinct truncated tokens and in how many documents each is."""
        cut = np.uint64(64 - TOKEN_BITS)
        own = [s >> cut << cut for s, ok in zip(self.sets, self.live, strict=True) if ok]
        return np.unique(np.concatenate(own), return_counts=True) if own else (np.zeros(0, np.uint64), np.zeros(0, np.int64))


def _ask(table: pa.Table, k: int, buckets: int) -> pa.Table:
    own = _Sets(table, k)
    tokens, n = own.tokens()
    return pa.concat_tables(
        [
            blocks.messages(own.block, 0, *own.digests(own.rank), buckets),
            blocks.messages(own.block, 1, tokens, n, buckets, TOKEN_BITS),
            blocks.messages(own.block, 2, *own.digests(own.second), buckets),
        ]
    )


BASE = "doc_id long, text_hash long, n long, node long, low long, kept int, n_entries int, entries binary, own_band binary, tokens binary"


def _index(table: pa.Table, answers: pa.Table, k: int, threshold: Fraction, frequent: int, buckets: int) -> pa.Table:
    """One row a document; the first row of a set's smallest id also carries the set and its entries."""
    kinds = (pa.int64(), pa.int64(), pa.int64(), pa.int64(), pa.int64(), pa.int32(), pa.int32(), pa.binary(), pa.binary(), pa.binary())
    names = [x.split()[0] for x in BASE.split(", ")]
    if not table.num_rows:
        return pa.table([pa.array([], t) for t in kinds], names=names)
    own = _Sets(table, k)
    keys, _ = own.digests(own.rank)
    got = [blocks.aligned(keys, blocks.read_answers(answers, kind, blocks.unpack_numbers), buckets, np.uint64) for kind in (0, 2)]
    tokens, _ = own.tokens()
    df_of = blocks.aligned(tokens, blocks.read_answers(answers, 1, blocks.unpack_numbers), buckets, np.uint64)
    low, node = own.rank.copy(), own.digest.copy()
    at = np.searchsorted(keys, own.digest[own.live])
    low[own.live] = got[0][at]
    odd = own.live.copy()
    odd[own.live] = got[1][at] != own.second[own.live]
    # another set has the same digest: such documents go by both digests, each for itself
    node[odd] = mix(own.digest[odd] ^ own.second[odd])
    low[odd] = own.rank[odd]
    cut = np.uint64(64 - TOKEN_BITS)
    packed: list[tuple] = []
    done: set[int] = set()
    for i, tokens_i in enumerate(own.sets):
        if not own.live[i] or low[i] != own.rank[i] or int(node[i]) in done:
            packed.append((None, None, None, None, None))
            continue
        done.add(int(node[i]))
        own_df = df_of[np.searchsorted(tokens, tokens_i >> cut << cut)]
        e, small = entries(tokens_i, own_df, threshold, frequent)
        shared = tokens_i[own_df > 1]
        packed.append((len(shared), len(e), e.tobytes(), np.packbits(small).tobytes(), blocks.pack_sorted(shared)) if len(e) else (None, None, None, None, None))
    cols = [pa.array(c, t) for c, t in zip(zip(*packed, strict=True), kinds[5:], strict=True)]
    return pa.table([table["doc_id"].combine_chunks(), table["text_hash"].combine_chunks(), pa.array(own.sizes, pa.int64()), _signed(node, own.live), _signed(low ^ _SIGN, own.live), *cols], names=names)


def link(df: DataFrame, id_col: str = "doc_id", text_col: str = "text", k: int = 5, threshold: Fraction = Fraction(3, 4), frequent: int = 32, block_bytes: int = blocks.BLOCK_BYTES, cell_bytes: int = CELL_BYTES) -> DataFrame:
    """doc_id, n_shingles, component_id (smallest id reachable over links, itself included), text_hash (of the text, to tell rows that repeat an id)."""
    spark = df.sparkSession
    folder = blocks.work_folder(spark, "links")
    n_blocks, buckets = blocks.layout(df, text_col, block_bytes)
    text = F.col(text_col).cast("string")
    docs = blocks.with_block(df.select(F.col(id_col).cast("long").alias("doc_id"), F.xxhash64(text).alias("text_hash"), text.alias("text")), n_blocks)

    sent = docs.groupBy("block").applyInArrow(lambda table: _ask(table, k, buckets), blocks.MESSAGE)
    answers = blocks.answered(sent, _first_answers)
    found = docs.groupBy("block").cogroup(answers.groupBy("block")).applyInArrow(lambda table, told: _index(table, told, k, threshold, frequent, buckets), BASE)
    found.write.parquet(f"{folder}/base")
    base = spark.read.parquet(f"{folder}/base")

    indexed = base.where(F.col("entries").isNotNull())
    n_tokens, n_entries = indexed.agg(F.coalesce(F.sum("kept"), F.lit(0)), F.coalesce(F.sum("n_entries"), F.lit(0))).first()
    cells = max(1, math.ceil(8 * (n_tokens + n_entries) / cell_bytes))
    buckets = blocks.share_count(n_entries, ENTRIES_A_BUCKET)
    cell = F.pmod(F.xxhash64("node"), F.lit(cells)).cast("int").alias("cell")
    sets = indexed.select("node", cell, "n", "kept", "entries", "own_band", "tokens")

    first = _star_pairs(sets.select("node", "cell", "n", "kept", "entries", "own_band"), buckets).checkpoint()
    links = verified(sets.select("node", "cell", "n", "kept", "tokens"), first, threshold).checkpoint()
    labels = components(links).checkpoint()
    met = first.select(F.col("a").alias("node")).union(first.select("b")).distinct()
    labelled = sets.drop("own_band").join(met, "node", "left_semi").join(labels, "node", "left").withColumn("label", F.coalesce("label", "node"))
    more = _crossing(labelled, buckets, threshold).checkpoint()
    if more.limit(1).count():
        labels = components(links.unionByName(more)).checkpoint()
    lowest = indexed.select("node", "low").join(labels, "node")
    least = lowest.groupBy("label").agg(F.min("low").alias("least"))
    out = base.select("doc_id", "text_hash", "n", "node", "low").join(labels.join(least, "label").select("node", "least"), "node", "left")
    known = F.col("doc_id").isNotNull()
    out = out.select("doc_id", F.col("n").alias("n_shingles"), F.when(known, F.coalesce("least", "low", "doc_id")).alias("component_id"), "text_hash").checkpoint()
    blocks.remove_folder(spark, folder)
    return out


def _members(table: pa.Table) -> tuple[np.ndarray, np.ndarray]:
    """All index entries of a cell's rows, and the row of each."""
    own = [np.frombuffer(e.as_py(), np.uint64) for e in table["entries"]]
    return np.concatenate(own), np.repeat(np.arange(len(own)), [len(e) for e in own])


def _star_pairs(indexed: DataFrame, buckets: int) -> DataFrame:
    """(a, b, cell of b): each indexed set with the most central one of each of its entries."""

    def reduced(table: pa.Table) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
        """Sorted distinct keys, their (foreign band?, own tokens, node) minima; all keys and their rows' nodes."""
        keys, row = _members(table)
        node = _unsigned(table["node"])
        single = (table["n"].to_numpy() - table["kept"].to_numpy()).astype(np.uint64)
        small = np.concatenate([np.unpackbits(np.frombuffer(b.as_py(), np.uint8))[: len(e.as_py()) // 8] for b, e in zip(table["own_band"], table["entries"], strict=True)])
        order = np.lexsort((node[row], single[row], keys))
        sorted_keys = keys[order]
        first = np.flatnonzero(np.concatenate(([True], sorted_keys[1:] != sorted_keys[:-1])))
        foreign = np.minimum.reduceat(1 - small[order].astype(np.uint64), first)
        best = row[order][first]
        return sorted_keys[first], np.stack([foreign, single[best], node[best]]), keys, node[row]

    def ask(table: pa.Table) -> pa.Table:
        own, numbers, *_ = reduced(table)
        return blocks.messages(table["cell"][0].as_py(), 0, own, numbers, buckets)

    def pairs(table: pa.Table, answers: pa.Table) -> pa.Table:
        names = ["a", "b", "cell"]
        if not table.num_rows:
            return pa.table([pa.array([], t) for t in (pa.int64(), pa.int64(), pa.int32())], names=names)
        own, _, keys, b = reduced(table)
        lead = blocks.aligned(own, blocks.read_answers(answers, 0, blocks.unpack_numbers), buckets, np.uint64)[np.searchsorted(own, keys)]
        use = (lead != b) & (lead != NONE)
        found = np.unique(np.stack([lead[use], b[use]]), axis=1) if use.any() else np.zeros((2, 0), np.uint64)
        return pa.table([_signed(np.ascontiguousarray(found[0])), _signed(np.ascontiguousarray(found[1])), pa.array(np.full(found.shape[1], table["cell"][0].as_py()), pa.int32())], names=names)

    lead = blocks.answered(indexed.groupBy("cell").applyInArrow(ask, blocks.MESSAGE), _leader, columns=3).withColumnRenamed("block", "cell")
    return indexed.groupBy("cell").cogroup(lead.groupBy("cell")).applyInArrow(pairs, "a long, b long, cell int")


def _feasible(n: np.ndarray, most: np.ndarray, size, most_other, threshold: Fraction) -> np.ndarray:
    """Whether sets of these sizes, of whose tokens so many occur in other documents, can reach the threshold."""
    return np.minimum(most, most_other) >= overlap(n.astype(np.int64), np.asarray(size, np.int64), threshold)


def _reaches(x: np.ndarray, y: np.ndarray, m: int, n: int, threshold: Fraction) -> bool:
    """Sets of m and n tokens, of which x and y (sorted) are the ones that other documents have."""
    if len(x) > len(y):
        x, y = y, x
    if not len(x):
        return False
    at = np.searchsorted(y, x)
    at[at == len(y)] = 0
    both = int((y[at] == x).sum())
    return threshold.denominator * both >= threshold.numerator * (m + n - both)


def fresh(df: DataFrame) -> DataFrame:
    """The same columns as new attributes, so that a plan can group them with the table they come from."""
    return df.select(*(F.col(c).alias(c) for c in df.columns))


def verified(sets: DataFrame, pairs: DataFrame, threshold: Fraction) -> DataFrame:
    """The pairs (a, b) whose sets reach the threshold. The sets of a go to the cells of b, once each."""

    def compare(table: pa.Table, mail: pa.Table) -> pa.Table:
        links: list[tuple[int, int]] = []
        if table.num_rows and mail.num_rows:
            is_set = np.asarray(mail["b"].is_null())
            posted, wanted = mail.filter(pa.array(is_set)), mail.filter(pa.array(~is_set))
            place = {d: i for i, d in enumerate(table["node"].to_pylist())}
            sent = {a: i for i, a in enumerate(posted["a"].to_pylist())}
            a, b = wanted["a"].to_numpy(), wanted["b"].to_numpy()
            at_a, at_b = np.array([sent[x] for x in a.tolist()], np.int64), np.array([place[x] for x in b.tolist()], np.int64)
            n_a, n_b = posted["n"].to_numpy()[at_a], table["n"].to_numpy()[at_b]
            can = np.flatnonzero(_feasible(n_a, posted["kept"].to_numpy()[at_a], n_b, table["kept"].to_numpy()[at_b], threshold))
            can = can[np.argsort(at_b[can], kind="stable")]
            others: dict[int, np.ndarray] = {}
            now, own = -1, np.zeros(0, np.uint64)
            for p in can.tolist():
                if at_b[p] != now:
                    now = int(at_b[p])
                    own = blocks.unpack_sorted(table["tokens"][now].as_py())
                x = int(at_a[p])
                if x not in others:
                    others[x] = blocks.unpack_sorted(posted["tokens"][x].as_py())
                if _reaches(own, others[x], int(n_b[p]), int(n_a[p]), threshold):
                    links.append((int(a[p]), int(b[p])))
        left, right = zip(*links, strict=True) if links else ((), ())
        return pa.table([pa.array(left, pa.int64()), pa.array(right, pa.int64())], names=["a", "b"])

    posted = pairs.select("a", F.col("cell").alias("to")).distinct().join(sets.withColumnRenamed("node", "a"), "a")
    mail = posted.select(F.col("to").alias("cell"), "a", F.lit(None).cast("long").alias("b"), "n", "kept", "tokens")
    mail = fresh(mail.unionByName(pairs.select("cell", "a", "b"), allowMissingColumns=True))
    return sets.groupBy("cell").cogroup(mail.groupBy("cell")).applyInArrow(compare, "a long, b long")


def _crossing(labelled: DataFrame, buckets: int, threshold: Fraction) -> DataFrame:
    """Links (a, b) between different components: at least one for any two components that have one."""

    def ask(table: pa.Table) -> pa.Table:
        keys, row = _members(table)
        label = _unsigned(table["label"])[row]
        order = np.lexsort((label, keys))
        keys, label = keys[order], label[order]
        new = np.concatenate(([True], keys[1:] != keys[:-1]))
        run = np.flatnonzero(new | np.concatenate(([True], label[1:] != label[:-1])))  # runs of one key and label
        length = np.diff(run, append=len(keys)).astype(np.uint64)
        first = np.flatnonzero(new)
        own_label, own_key = label[run], np.cumsum(new)[run] - 1
        top = np.lexsort((own_label, ~length, own_key))[np.searchsorted(own_key, np.arange(len(first)))]
        numbers = np.stack([label[first], label[np.append(first[1:], len(keys)) - 1], own_label[top], length[top]])
        return blocks.messages(table["cell"][0].as_py(), 0, keys[first], numbers, buckets)

    def travellers(table: pa.Table, answers: pa.Table) -> pa.Table:
        """Kind 0: the cell's keys of entries with several labels, with what their members can share; kind 1: its sets outside the main label of each."""
        if not table.num_rows:
            return blocks.message_table([])
        keys, row = _members(table)
        order = np.argsort(keys, kind="stable")
        keys, row = keys[order], row[order]
        first = np.flatnonzero(np.concatenate(([True], keys[1:] != keys[:-1])))
        own = keys[first]
        main = blocks.aligned(own, blocks.read_answers(answers, 0, blocks.unpack_numbers), buckets, np.uint64)
        label, node = _unsigned(table["label"])[row], _unsigned(table["node"])[row]
        n, kept = (table[c].to_numpy()[row].astype(np.uint64) for c in ("n", "kept"))
        low_label, top_label = np.minimum.reduceat(label, first), np.maximum.reduceat(label, first)
        here = np.stack([np.minimum.reduceat(n, first), np.maximum.reduceat(kept, first), np.where(low_label == top_label, low_label, NONE)])
        several = main != NONE
        m = main[np.searchsorted(own, keys)]
        away = np.flatnonzero((m != NONE) & (m != label))
        cell = table["cell"][0].as_py()
        return pa.concat_tables([blocks.messages(cell, 0, own[several], here[:, several], buckets), blocks.messages(cell, 1, keys[away], np.stack([n[away], kept[away], label[away], node[away]]), buckets)])

    def routes(table: pa.Table) -> pa.Table:
        """Which sets must visit which cell, by this bucket's entries."""
        held: list[tuple[np.ndarray, np.ndarray, int]] = []
        moving: list[tuple[np.ndarray, np.ndarray]] = []
        for kind, cell, keys, numbers in zip(*(table[c].to_pylist() for c in ("kind", "block", "keys", "numbers")), strict=True):
            if kind == 0:
                held.append((blocks.unpack_sorted(keys), blocks.unpack_numbers(numbers).reshape(3, -1), cell))
            else:
                moving.append((blocks.unpack_sorted(keys), blocks.unpack_numbers(numbers).reshape(4, -1)))
        out = []
        if moving:
            k1, x = np.concatenate([m[0] for m in moving]), np.concatenate([m[1] for m in moving], axis=1)
            order = np.argsort(k1, kind="stable")
            k1, x = k1[order], x[:, order]
            for keys, there, cell in held:  # one cell at a time bounds the memory
                lo, hi = np.searchsorted(k1, keys, side="left"), np.searchsorted(k1, keys, side="right")
                n = hi - lo
                at = np.repeat(lo - np.concatenate(([0], np.cumsum(n)[:-1])), n) + np.arange(n.sum())
                by = np.repeat(np.arange(len(keys)), n)
                can = (x[2, at] != there[2, by]) & _feasible(there[0, by], there[1, by].astype(np.int64), x[0, at], x[1, at].astype(np.int64), threshold)
                visit = np.unique(x[3, at[can]])
                if len(visit):
                    out.append((0, cell, 0, blocks.pack_sorted(visit), None))
        return blocks.message_table(out)

    def visitors(table: pa.Table) -> pa.Table:
        nodes = np.unique(np.concatenate([blocks.unpack_sorted(v.as_py()) for v in table["keys"]]))
        return pa.table([_signed(nodes), pa.array(np.full(len(nodes), table["block"][0].as_py()), pa.int32())], names=["node", "to"])

    def meet(table: pa.Table, guests: pa.Table) -> pa.Table:
        links: list[tuple[int, int]] = []
        if table.num_rows and guests.num_rows:
            keys, row = _members(table)
            order = np.argsort(keys, kind="stable")
            keys, row = keys[order], row[order]
            label, n, kept, nodes = (table[c].to_numpy() for c in ("label", "n", "kept", "node"))
            sets: dict[int, np.ndarray] = {}
            for g in range(guests.num_rows):
                e = np.frombuffer(guests["entries"][g].as_py(), np.uint64)
                lo, hi = np.searchsorted(keys, e, side="left"), np.searchsorted(keys, e, side="right")
                hit = np.unique(np.concatenate([row[a:b] for a, b in zip(lo, hi, strict=True) if b > a] or [row[:0]]))
                size = guests["n"][g].as_py()
                hit = hit[(label[hit] != guests["label"][g].as_py()) & _feasible(n[hit], kept[hit], size, guests["kept"][g].as_py(), threshold)]
                if not len(hit):
                    continue
                other, joined = blocks.unpack_sorted(guests["tokens"][g].as_py()), set()
                for i in hit.tolist():
                    if label[i] in joined:
                        continue
                    if i not in sets:
                        sets[i] = blocks.unpack_sorted(table["tokens"][i].as_py())
                    if _reaches(sets[i], other, int(n[i]), size, threshold):
                        joined.add(label[i])
                        links.append((guests["node"][g].as_py(), int(nodes[i])))
        a, b = zip(*links, strict=True) if links else ((), ())
        return pa.table([pa.array(a, pa.int64()), pa.array(b, pa.int64())], names=["a", "b"])

    main = blocks.answered(labelled.groupBy("cell").applyInArrow(ask, blocks.MESSAGE), _main, columns=4)
    sent = labelled.groupBy("cell").cogroup(main.withColumnRenamed("block", "cell").groupBy("cell")).applyInArrow(travellers, blocks.MESSAGE)
    visits = sent.groupBy("bucket").applyInArrow(routes, blocks.MESSAGE).groupBy("block").applyInArrow(visitors, "node long, to int")
    guests = labelled.drop("cell").join(visits, "node").withColumnRenamed("to", "cell")
    guests = fresh(guests)
    return labelled.groupBy("cell").cogroup(guests.groupBy("cell")).applyInArrow(meet, "a long, b long")
