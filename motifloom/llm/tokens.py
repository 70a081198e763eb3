"""Byte-level BPE ids of whole texts, from the public tokenizer file.

The vocabulary and the special tokens are read from the tokenizer's JSON file; the ids of a byte-level BPE whose ids follow
the order of its merges are those that merging by id gives, so the faster of the two public libraries can do it. Its
pattern matcher gives up on very long runs of white space; such a text is encoded by the other library. Tests compare both.
"""

from __future__ import annotations

import json
from functools import lru_cache

import numpy as np

#: Fixed value: the pre-tokenizer's pattern of this vocabulary.
PATTERN = r"""'s|'t|'re|'ve|'m|'ll|'d| ?\p{L}+| ?\p{N}+| ?[^\s\p{L}\p{N}]+|\s+(?!\S)|\s+"""


def default_path() -> str:
    from motifloom import _tokenizer_assets

    return _tokenizer_assets.path("byte_bpe_50k.json")


def printable_bytes() -> dict[str, int]:
    """The character that stands for each byte in the vocabulary: itself if printable, else the next free one from 256 on."""
    plain = [*range(33, 127), *range(161, 173), *range(174, 256)]
    table, spare = {chr(b): b for b in plain}, 256
    for b in range(256):
        if b not in plain:
            table[chr(spare)] = b
            spare += 1
    return table


@lru_cache(maxsize=2)
def encoding(path: str):
    import tiktoken

    with open(path, encoding="utf-8") as file:
        described = json.load(file)
    special = {t["content"]: t["id"] for t in described.get("added_tokens", []) if t.get("special")}
    table = printable_bytes()
    ranks = {bytes(table[c] for c in token): i for token, i in described["model"]["vocab"].items() if token not in special}
    return tiktoken.Encoding("file", pat_str=PATTERN, mergeable_ranks=ranks, special_tokens=special)


@lru_cache(maxsize=2)
def thorough(path: str):
    import tokenizers

    return tokenizers.Tokenizer.from_file(path)


class TextEncoder:
    """Ids as little-endian unsigned 32-bit bytes."""

    def __init__(self, path: str | None = None):
        self.path = path or default_path()
        self.model = encoding(self.path)
        self.special = self.model.special_tokens_set

    def encode(self, text: str) -> bytes:
        if not text:
            return b""
        try:
            ids = self.model.encode_to_numpy(text, allowed_special=self.special)
        except ValueError:  # the matcher's stack: every special token is allowed, so nothing else is refused
            ids = np.array(thorough(self.path).encode(text, add_special_tokens=False).ids, dtype="<u4")
        return ids.astype("<u4", copy=False).tobytes()

    def ids(self, text: str) -> np.ndarray:
        return np.frombuffer(self.encode(text), "<u4")
