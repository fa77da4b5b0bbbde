"""Where the public tokenizer files lie; the folder is a parameter and nothing is copied."""

from __future__ import annotations

import base64
import functools
import os


def path(name: str, folder: str | None = None) -> str:
    if folder:
        return os.path.join(folder, name)
    from identity_link import _tokenizer_assets

    return _tokenizer_assets.path(name)


def pattern() -> str:
    from identity_link import _tokenizer_assets

    return _tokenizer_assets.PATTERN


@functools.lru_cache(maxsize=4)
def ranks(name: str, folder: str | None = None) -> dict[bytes, int]:
    """Token bytes to rank, from a file of ``base64 rank`` lines."""
    with open(path(name, folder), "rb") as f:
        return {base64.b64decode(a): int(b) for a, b in (line.split() for line in f if line.strip())}


class PretokenCache:
    """Token ids of pre-tokens as packed little-endian unsigned 32-bit runs, within a size bound."""

    def __init__(self, encode_many, limit: int = 150_000, longest: int = 64):
        self.encode_many, self.limit, self.longest = encode_many, limit, longest
        self.known: dict[str, bytes] = {}

    def pack(self, pretokens: list[str]) -> bytes:
        known = self.known
        fresh = set(pretokens).difference(known)
        if not fresh:
            return b"".join(map(known.__getitem__, pretokens))
        if len(known) + len(fresh) > self.limit:
            known.clear()
            fresh = set(pretokens)
        order = list(fresh)
        known.update(zip(order, self.encode_many(order), strict=True))
        out = b"".join(map(known.__getitem__, pretokens))
        for k in order:
            if len(k) > self.longest:
                del known[k]
        return out
