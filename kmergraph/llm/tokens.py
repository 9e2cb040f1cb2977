"""Byte-level BPE ids from a public tokenizer file, fast on prose and exact on everything.

The vocabulary file is the ``tokenizers`` JSON; its path is a parameter and every executor reads it locally.
The split pattern's look-ahead matters only where white space runs, so texts without such runs take a pattern
without it, which the regular-expression engine runs half as long again as fast; other texts take the whole one.
"""

from __future__ import annotations

import json
import re
import sys
from array import array
from functools import lru_cache

import numpy as np

#: Fixed value: the split pattern of this family of byte-level vocabularies.
PATTERN = r"""'s|'t|'re|'ve|'m|'ll|'d| ?\p{L}+| ?\p{N}+| ?[^\s\p{L}\p{N}]+|\s+(?!\S)|\s+"""
_WIDE = re.compile(r"[\s\x1c-\x1f\x85]{2}")
PLAIN_PATTERN = PATTERN.replace(r"\s+(?!\S)|\s+", r"\s")
_LITTLE = sys.byteorder == "little" and array("I").itemsize == 4


def default_path() -> str:
    from kmergraph import _tokenizer_assets

    return _tokenizer_assets.path("byte_bpe_50k.json")


def _byte_letters() -> dict[str, int]:
    """Letters that stand for bytes in such files: printable Latin-1 as itself, the others from U+0100 on."""
    plain = [*range(0x21, 0x7F), *range(0xA1, 0xAD), *range(0xAE, 0x100)]
    letters = {chr(b): b for b in plain}
    rest = [b for b in range(256) if b not in set(plain)]
    return letters | {chr(0x100 + i): b for i, b in enumerate(rest)}


class Encoder:
    """Gives a text's ids as little-endian unsigned 32-bit bytes; special strings are ordinary text."""

    def __init__(self, path: str):
        import tiktoken

        letters = _byte_letters()
        with open(path, encoding="utf-8") as f:
            file = json.load(f)
        special = {t["content"] for t in file.get("added_tokens", [])}
        ranks = {bytes(letters[c] for c in token): i for token, i in file["model"]["vocab"].items() if token not in special}
        whole, plain = (
            tiktoken.Encoding("file", pat_str=pattern, mergeable_ranks=ranks, special_tokens={})
            for pattern in (PATTERN, PLAIN_PATTERN)
        )
        self._whole, self._plain = whole.encode_ordinary, plain.encode_ordinary

    def ids(self, text: str | None) -> bytes:
        if not text:
            return b""
        ids = (self._whole if _WIDE.search(text) else self._plain)(text)
        return array("I", ids).tobytes() if _LITTLE else np.array(ids, dtype="<u4").tobytes()


@lru_cache(maxsize=2)
def encoder(path: str) -> Encoder:
    return Encoder(path)
