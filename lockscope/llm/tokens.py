"""Token ids of whole texts by a public lower-casing word BPE, with words encoded once per worker.

The tokenizer splits a normalised text into words, never across white space, and encodes each by itself: a text's ids
are those of its blank-separated strings in a row. Texts of plain Latin characters are split here and their strings
looked up; a new string is split by the tokenizer's own word pattern and its words merged by rank. Any other text, and
any that may hold a special token, goes through the tokenizer whole. Tests hold both ways against each other.
"""

from __future__ import annotations

import json
import os
import re
import unicodedata
from array import array

os.environ.setdefault("TOKENIZERS_PARALLELISM", "false")

#: Strings kept in a worker's memory; the table starts anew when it is full. Bounds memory, not results.
CACHE_STRINGS = 300_000

# The word pattern of the vocabulary file, over the characters handled here.
_PLAIN = [*range(0x00, 0x1C), *range(0x20, 0x80), *range(0xA0, 0x130), *range(0x131, 0x180)]
_LETTERS = "".join(chr(c) for c in _PLAIN if unicodedata.category(chr(c))[0] == "L")
_NUMBERS = "".join(chr(c) for c in _PLAIN if unicodedata.category(chr(c))[0] == "N")
_WORD = re.compile(f"[{_LETTERS}]+|[{_NUMBERS}]|'s|'t|'re|'ve|'m|'ll|'d|[^{_LETTERS}{_NUMBERS}]+")
_SPECIAL = ("<|", "\x1c", "\x1d", "\x1e", "\x1f")
_OTHER = re.compile("[^\x00-\x1b\x20-\x7f\xa0-įı-ſ]|<\\|")


def byte_symbols() -> dict[str, int]:
    """The printable stand-in of each byte in byte-level vocabularies: itself where printable, else the next free."""
    printable = [*range(0x21, 0x7F), *range(0xA1, 0xAD), *range(0xAE, 0x100)]
    others = [b for b in range(256) if b not in printable]
    return {chr(b): b for b in printable} | {chr(256 + k): b for k, b in enumerate(others)}


def word_merger(path: str):
    """word bytes -> ids. The end of a word is the byte 0xFF, which no UTF-8 text holds."""
    import tiktoken

    with open(path, encoding="utf-8") as f:
        model = json.load(f)
    symbols, special = byte_symbols(), {x["content"] for x in model["added_tokens"]}
    ranks = {}
    for token, number in model["model"]["vocab"].items():
        if token not in special:
            body = token.removesuffix("</w>")
            ranks[bytes(symbols[c] for c in body) + b"\xff" * (body != token)] = number
    return tiktoken.Encoding("words", pat_str=r"\S+", mergeable_ranks=ranks, special_tokens={})._core_bpe.encode_single_piece


class _Strings(dict):
    """blank-free lower-case string -> its ids as bytes, filled as asked."""

    def __init__(self, merge):
        super().__init__()
        self.merge = merge

    def __missing__(self, s: str) -> bytes:
        if s.isalpha():
            out = array("I", self.merge(s.encode() + b"\xff")).tobytes()
        elif s[-1] in ".,;:!?" and s[:-1].isalpha():
            last = s[-1]
            out = self[s[:-1]] + (self[last] if len(s) > 1 and last in self else array("I", self.merge(last.encode() + b"\xff")).tobytes())
        else:
            out = b"".join(array("I", self.merge(w.encode() + b"\xff")).tobytes() for w in _WORD.findall(s))
        self[s] = out
        return out


class WordEncoder:
    """ids(texts): little-endian unsigned 32-bit ids of each text, as bytes."""

    def __init__(self, path: str, cache_strings: int = CACHE_STRINGS):
        from tokenizers import Tokenizer

        self.tokenizer = Tokenizer.from_file(path)
        self.strings = _Strings(word_merger(path))
        self.cache_strings = cache_strings

    def whole(self, texts: list[str]) -> list[bytes]:
        return [array("I", x.ids).tobytes() for x in self.tokenizer.encode_batch_fast(texts, add_special_tokens=False)]

    def ids(self, texts: list[str | None]) -> list[bytes]:
        out = []
        get = self.strings.__getitem__
        for text in texts:
            if not text:
                out.append(b"")
            elif any(x in text for x in _SPECIAL) if text.isascii() else _OTHER.search(text):
                out += self.whole([text])
            else:
                out.append(b"".join(map(get, text.lower().split())))
                if len(self.strings) > self.cache_strings:
                    self.strings.clear()
        return out


_encoders: dict[str, WordEncoder] = {}


def encoder(path: str) -> WordEncoder:
    """The encoder of this worker process."""
    if path not in _encoders:
        _encoders[path] = WordEncoder(path)
    return _encoders[path]
