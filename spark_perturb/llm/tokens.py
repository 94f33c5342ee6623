"""Token ids of a byte-level BPE vocabulary, with a bounded cache of space-led units."""

from __future__ import annotations

import base64
import re
from functools import lru_cache

import numpy as np
from spark_perturb import _tokenizer_assets
import tiktoken

VOCABULARY = _tokenizer_assets.path("byte_bpe_50k.tiktoken")
CACHE_UNITS = 400_000
CACHE_CHARS = 40
_SPACE_RUN = re.compile(r" (?:\s|$)")


@lru_cache(maxsize=4)
def encoding(path: str) -> tiktoken.Encoding:
    """The vocabulary file as ranks; ids equal those of the same vocabulary's JSON file in ``tokenizers``."""
    with open(path, "rb") as f:
        ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, f)}
    return tiktoken.Encoding("own", pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=ranks, special_tokens={})


class _Units(dict):
    """Unit after a space -> little-endian uint32 ids of " " + unit. Emptied when full, so memory is bounded."""

    def __init__(self, path: str) -> None:
        super().__init__()
        self.encode = encoding(path).encode_ordinary

    def __missing__(self, unit: str) -> bytes:
        ids = np.array(self.encode(" " + unit), dtype="<u4").tobytes()
        if len(unit) <= CACHE_CHARS:
            if len(self) >= CACHE_UNITS:
                self.clear()
            self[unit] = ids
        return ids


@lru_cache(maxsize=4)
def _units(path: str) -> _Units:
    return _Units(path)


def encode(text: str, path: str = VOCABULARY) -> bytes:
    """The ids of ``text`` as little-endian uint32 bytes; strings of special tokens are ordinary text.

    The pre-tokenizer always breaks before a space that a non-space follows, whatever stands before it, so the text
    is cut at single spaces and the units are encoded on their own. Texts with a space before other
    white space, or at the end, take the plain way.
    """
    if not text:
        return b""
    if _SPACE_RUN.search(text):
        return np.array(encoding(path).encode_ordinary(text), dtype="<u4").tobytes()
    first, *rest = text.split(" ")
    head = np.array(encoding(path).encode_ordinary(first), dtype="<u4").tobytes()
    return head + b"".join(map(_units(path).__getitem__, rest))


def count(text: str, path: str = VOCABULARY) -> int:
    return len(encode(text, path)) // 4
