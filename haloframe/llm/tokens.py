"""Byte-level BPE ids of whole texts, with a bounded cache of words.

A blank between two visible characters always starts a new pre-token, so such texts are cut at blanks and each word's
ids are looked up; texts with neighbouring white space are encoded in one piece. Special tokens of the vocabulary's
``tokenizers`` file are found first, as that library does, and what lies between them is encoded by itself. Ids equal
those of the file (tests compare them). An empty text has no ids; null is the caller's to replace; a text of any length
is encoded whole, in memory of a few times its size.
"""

from __future__ import annotations

import base64
import json
import re
import sys
from array import array

VOCABULARY = "byte_bpe_50k"
#: Words kept by one worker; later ones are encoded each time.
CACHE_WORDS = 300_000

_blanks = re.compile(r"\s\s")
_encoders: dict[str, "Encoder"] = {}


class Encoder(dict):
    """word -> little-endian unsigned 32-bit ids of " word"."""

    def __init__(self, ranks_path: str, special: dict[str, int] | None = None):
        from haloframe import _tokenizer_assets
        import tiktoken

        with open(ranks_path, "rb") as f:
            ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, f)}
        self.encode = tiktoken.Encoding("ranks", pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=ranks, special_tokens={}).encode_ordinary

        self.special = {text: array("I", [i]) for text, i in (special or {}).items()}
        if sys.byteorder == "big":
            for ids in self.special.values():
                ids.byteswap()
        # the longest of those that start at one place, leftmost first
        self.marks = re.compile("(" + "|".join(map(re.escape, sorted(self.special, key=len, reverse=True))) + ")") if special else None

    def bytes_of(self, text: str) -> bytes:
        ids = array("I", self.encode(text))
        if sys.byteorder == "big":
            ids.byteswap()
        return ids.tobytes()

    def __missing__(self, word: str) -> bytes:
        ids = self.bytes_of(" " + word)
        if len(self) < CACHE_WORDS:
            self[word] = ids
        return ids

    def document(self, text: str) -> bytes:
        """Ids of a whole text, four bytes each."""
        if self.marks is None or not self.marks.search(text):
            return self.plain(text)
        return b"".join(self.special[part].tobytes() if k % 2 else self.plain(part) for k, part in enumerate(self.marks.split(text)))

    def plain(self, text: str) -> bytes:
        """Ids of a text without special tokens."""
        if _blanks.search(text):
            return self.bytes_of(text)
        head, blank, rest = text.partition(" ")
        first = self.bytes_of(head)
        return first + b"".join(map(self.__getitem__, rest.split(" "))) if blank else first


def special_tokens(path: str) -> dict[str, int]:
    """Special tokens of a ``tokenizers`` file, by their text."""
    with open(path, encoding="utf-8") as f:
        return {t["content"]: t["id"] for t in json.load(f)["added_tokens"]}


def encoder(name_or_path: str = VOCABULARY) -> Encoder:
    """One per worker process; a bare name is looked up among the public tokenizers, with its special tokens."""
    if name_or_path not in _encoders:
        from haloframe import _tokenizer_assets

        if "/" in name_or_path:
            _encoders[name_or_path] = Encoder(name_or_path)
        else:
            paths = [_tokenizer_assets.path(f"{name_or_path}.{kind}") for kind in ("tiktoken", "json")]
            _encoders[name_or_path] = Encoder(paths[0], special_tokens(paths[1]))
    return _encoders[name_or_path]
