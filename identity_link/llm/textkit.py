"""Vectorised text primitives: word boundaries, word and n-gram fingerprints over Arrow buffers.

Everything works on one chunk of documents at a time (``chunks``), so memory is bounded by the
chunk size and the longest single document, never by the partition.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc

CHUNK_BYTES = 2_000_000

_rng = np.random.Generator(np.random.PCG64(20240607))
_BYTE = _rng.integers(1, 2**63, 256, dtype=np.uint64) | np.uint64(1)
LONGEST_GRAM = 1024
_GRAM = _rng.integers(1, 2**63, LONGEST_GRAM, dtype=np.uint64) | np.uint64(1)
_LENGTH_OF_WORD, _LENGTH_OF_GRAM = _rng.integers(1, 2**63, 2, dtype=np.uint64) | np.uint64(1)
_BASE = np.uint64(0x9E3779B97F4A7C15)
_BACK = np.uint64(pow(int(_BASE), -1, 2**64))
_IS_SPACE = np.zeros(256, bool)
_IS_SPACE[[0x20, 0x09, 0x0A, 0x0B, 0x0C, 0x0D]] = True
_FOLD = np.arange(256, dtype=np.uint8)
_FOLD[65:91] += 32
_powers: dict[int, np.ndarray] = {}


def _power_table(n: int, base: np.uint64 = _BASE) -> np.ndarray:
    have = _powers.get(int(base))
    if have is None or len(have) < n:
        steps = np.full(max(n, 4096, 2 * (0 if have is None else len(have))), base, np.uint64)
        steps[0] = 1
        have = _powers[int(base)] = np.multiply.accumulate(steps)
    return have


def mix(x: np.ndarray) -> np.ndarray:
    """A bijective 64-bit finaliser (xor-shift-multiply), in place on a fresh array."""
    x = x.astype(np.uint64, copy=True)
    x ^= x >> np.uint64(30)
    x *= np.uint64(0xBF58476D1CE4E5B9)
    x ^= x >> np.uint64(27)
    x *= np.uint64(0x94D049BB133111EB)
    x ^= x >> np.uint64(31)
    return x


def string_buffers(texts: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """UTF-8 bytes of all rows and the n+1 offsets into them; null counts as empty."""
    if isinstance(texts, pa.ChunkedArray):
        texts = texts.combine_chunks()
    texts = pc.fill_null(texts.cast(pa.large_string()), "")
    n = len(texts)
    if n == 0:
        return np.zeros(0, np.uint8), np.zeros(1, np.int64)
    _, offs, data = texts.buffers()
    offsets = np.frombuffer(offs, np.int64)[texts.offset : texts.offset + n + 1]
    raw = np.frombuffer(data, np.uint8) if data is not None else np.zeros(0, np.uint8)
    raw = raw[offsets[0] : offsets[-1]]
    return raw, offsets - offsets[0]


def chunks(texts: pa.Array, limit: int = CHUNK_BYTES) -> Iterator[tuple[int, int, np.ndarray, np.ndarray]]:
    """(first row, end row, bytes, offsets) of runs of whole documents of about ``limit`` bytes."""
    raw, offs = string_buffers(texts)
    lo, n = 0, len(offs) - 1
    while lo < n:
        hi = max(lo + 1, int(np.searchsorted(offs, offs[lo] + limit, side="right")) - 1)
        yield lo, hi, raw[offs[lo] : offs[hi]], offs[lo : hi + 1] - offs[lo]
        lo = hi


class Words:
    """Words of a chunk: byte spans, 64-bit fingerprints and, per document, the word offsets."""

    __slots__ = ("starts", "ends", "hashes", "offsets")

    def __init__(self, raw: np.ndarray, offs: np.ndarray, fold: bool = False, hashes: bool = True):
        if not len(raw):
            self.starts = self.ends = np.zeros(0, np.int64)
            self.hashes = np.zeros(0, np.uint64)
            self.offsets = np.zeros(len(offs), np.int64)
            return
        space = _IS_SPACE[raw]
        first = ~space
        last = first.copy()
        first[1:] &= space[:-1]
        last[:-1] &= space[1:]
        full = np.flatnonzero(offs[1:] > offs[:-1])
        heads, tails = offs[full], offs[full + 1] - 1
        first[heads] = ~space[heads]
        last[tails] = ~space[tails]
        self.starts = np.flatnonzero(first)
        self.ends = np.flatnonzero(last) + 1
        self.offsets = np.searchsorted(self.starts, offs)
        if not len(self.starts) or not hashes:
            self.hashes = np.zeros(0, np.uint64)
            return
        lengths = self.ends - self.starts
        until = np.diff(self.starts, append=len(raw))
        value = _BYTE[_FOLD[raw] if fold else raw]
        value[space] = 0
        value = value[self.starts[0] :]
        at = np.arange(self.starts[0], len(raw)) - np.repeat(self.starts, until)
        powers = _power_table(int(until.max()) + 1)
        value = value * powers[at]
        h = np.add.reduceat(value, self.starts - self.starts[0])
        self.hashes = mix(h + lengths.astype(np.uint64) * _LENGTH_OF_WORD)

    def counts(self) -> np.ndarray:
        return np.diff(self.offsets)


def gram_hashes(hashes: np.ndarray, k: int) -> np.ndarray:
    """Fingerprint of every k consecutive symbols, regardless of document bounds."""
    n = len(hashes) - k + 1
    if n <= 0:
        return np.zeros(0, np.uint64)
    out = np.full(n, np.uint64(k * int(_LENGTH_OF_GRAM) % 2**64), np.uint64)
    for j in range(k):
        out += hashes[j : j + n] * _GRAM[j]
    return mix(out)


def range_hashes(names: np.ndarray, first: np.ndarray, last: np.ndarray) -> np.ndarray:
    """Fingerprint of each run of symbols from ``first`` to ``last``, both included."""
    n = len(names)
    sums = np.zeros(n + 1, np.uint64)
    np.cumsum(mix(names) * _power_table(n)[:n], out=sums[1:])
    return mix((sums[last + 1] - sums[first]) * _power_table(n, _BACK)[first] + (last - first).astype(np.uint64) * _LENGTH_OF_GRAM)


def gram_starts(offsets: np.ndarray, k: int) -> np.ndarray:
    """Global positions at which a k-gram lies within its document."""
    counts = np.maximum(np.diff(offsets) - k + 1, 0)
    total = int(counts.sum())
    if not total:
        return np.zeros(0, np.int64)
    shift = np.repeat(offsets[:-1] - np.concatenate(([0], np.cumsum(counts)[:-1])), counts)
    return np.arange(total) + shift
