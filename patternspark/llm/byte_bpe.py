"""Ids of the public byte-level BPE vocabulary, through a cache of space-led chunks.

The vocabulary's pre-tokeniser never lets a token cross a place where a space is
followed by a character that is not blank.  A text is cut there with ``str.split``
and the ids of each chunk, packed as little-endian 32-bit numbers, are looked up
in a bounded cache.  Texts in which a space is followed by a blank are encoded
whole.  Results equal those of ``tokenizers`` with ``add_special_tokens=False``,
the special token's string included.
"""

from __future__ import annotations

import base64
import json
import re
from array import array
from functools import lru_cache

from patternspark import _tokenizer_assets
import tiktoken
from tokenizers import Tokenizer

from .shingles import Bounded

VOCABULARY = "byte_bpe_50k"
_SPACE_BLANK = re.compile(r" \s")
_FAR = re.compile("[^\x00-ɏ]")


class ByteBpe:
    """Encoder to bytes of unsigned little-endian 32-bit ids."""

    def __init__(self, name: str = VOCABULARY):
        path = _tokenizer_assets.path(f"{name}.json")
        self._whole = Tokenizer.from_file(path)
        with open(path, encoding="utf-8") as f:
            self._special = {x["content"]: x["id"] for x in json.load(f)["added_tokens"]}
        with open(_tokenizer_assets.path(f"{name}.tiktoken"), "rb") as f:
            ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, f)}
        self._near = tiktoken.Encoding(name, pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=ranks, special_tokens={})
        self._split = re.compile("(" + "|".join(map(re.escape, self._special)) + ")") if self._special else None
        #: Chunk without its leading space -> packed ids of the chunk with it.
        self._cache = Bounded(lambda chunk: self._plain(" " + chunk))

    def _plain(self, text: str) -> bytes:
        """Ids of a text without special strings; far scripts go to the first library."""
        if _FAR.search(text):
            return array("I", self._whole.encode(text, add_special_tokens=False).ids).tobytes()
        return array("I", self._near.encode_ordinary(text)).tobytes()

    def _span(self, text: str) -> bytes:
        if _SPACE_BLANK.search(text):
            return self._plain(text)
        first, *rest = text.split(" ")
        if text.endswith(" "):
            return self._plain(text)
        return (self._plain(first) if first else b"") + b"".join(map(self._cache.__getitem__, rest))

    def encode(self, text: str) -> bytes:
        if self._split is None or not any(s in text for s in self._special):
            return self._span(text)
        return b"".join(
            self._special[x].to_bytes(4, "little") if x in self._special else self._span(x) for x in self._split.split(text) if x
        )


@lru_cache(maxsize=2)
def encoder_of(name: str = VOCABULARY) -> ByteBpe:
    """One encoder for all tasks of a Python worker, so that its cache stays warm."""
    return ByteBpe(name)
