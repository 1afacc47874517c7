"""Readers of public tokenizer files, kept once for each Python worker; nothing is trained."""

from __future__ import annotations

import json
import re
from array import array
from functools import lru_cache

import numpy as np

#: The split of the byte-level vocabulary (fixed value).
PATTERN = r"'s|'t|'re|'ve|'m|'ll|'d| ?\p{L}+| ?\p{N}+| ?[^\s\p{L}\p{N}]+|\s+(?!\S)|\s+"


def public_path(name: str) -> str:
    from lazydoc import _tokenizer_assets

    return _tokenizer_assets.path(name)


@lru_cache(maxsize=4)
def _byte_level(path: str):
    """The vocabulary file's tokens as bytes -> rank, for an encoder of the same merges, and its added tokens' ids by their text."""
    import tiktoken

    plain = [*range(33, 127), *range(161, 173), *range(174, 256)]
    shown = {chr(b): b for b in plain}
    shown |= {chr(256 + i): b for i, b in enumerate(b for b in range(256) if b not in set(plain))}
    with open(path, encoding="utf-8") as f:
        content = json.load(f)
    added = {t["content"]: t["id"] for t in content.get("added_tokens", [])}
    if any(t.get(flag) for t in content.get("added_tokens", []) for flag in ("single_word", "lstrip", "rstrip")):
        raise ValueError("added tokens that depend on what is around them are not built")
    of_added = set(added.values())
    tokens = {i: bytes(shown[c] for c in t) for t, i in content["model"]["vocab"].items() if i not in of_added}
    codec = tiktoken.Encoding("byte-level", pat_str=PATTERN, mergeable_ranks={t: i for i, t in tokens.items()}, special_tokens={})
    return tokens, codec, added


class ByteEncoder:
    """Encodes whole texts with a byte-level vocabulary file.

    ``encode`` reads every character as plain text. ``encode_as_library`` gives the ids of the file's library, which finds
    the added tokens within a text even if it adds none itself: the longest of those that begin first."""

    def __init__(self, path: str):
        self.tokens, self.codec, self.added = _byte_level(path)
        longest_first = sorted(self.added, key=len, reverse=True)
        self._split = re.compile(f"({'|'.join(map(re.escape, longest_first))})") if longest_first else None

    def encode(self, text: str) -> np.ndarray:
        return np.frombuffer(array("I", self.codec.encode_ordinary(text)), np.uint32)

    def encode_as_library(self, text: str) -> np.ndarray:
        parts = self._split.split(text) if self._split else [text]
        if len(parts) == 1:
            return self.encode(text)
        return np.concatenate([np.array([self.added[p]], np.uint32) if k % 2 else self.encode(p) for k, p in enumerate(parts)])

    def decode(self, ids) -> str:
        return b"".join(map(self.tokens.__getitem__, ids)).decode("utf-8", "replace")

    def sentence_ends(self, *also: int) -> np.ndarray:
        """For each id: does its token end a sentence or a line?"""
        out = np.zeros(max(*self.tokens, *self.added.values()) + 1, bool)
        for i, t in self.tokens.items():
            out[i] = t.rstrip(b"\"')").endswith((b".", b"!", b"?", b"\n"))
        out[list(also)] = False
        return out
