"""Exact ids of a public word tokenizer, fast on repeated words.

The tokenizer lower-cases, drops white space and cuts text into runs of letters, single
numbers and runs of other characters, each encoded by itself.  Texts within Latin-1
are cut here by the same rules into such pieces, whose bytes go straight to the merge
model; other texts are cut at white space, which no rule crosses, and those chunks go through the
whole tokenizer.  Ids of pieces are kept, as little-endian bytes, in two bounded
generations for the life of a worker process.
"""

from __future__ import annotations

import os
import re

_CHUNK = re.compile("[^ \n\t\r]+")
#: Fixed values of the tokenizer's cut, for lower-case Latin-1: letters, numbers, white space, endings.
_LETTERS, _NUMBERS, _SPACES = "a-zªµºß-öø-ÿ", "0-9²³¹¼½¾", " \t\n\x0b\x0c\r\x85\xa0"
_PIECE = re.compile(f"'(?:s|t|re|ve|m|ll|d)|[{_LETTERS}]+|[{_NUMBERS}]|[^{_SPACES}{_LETTERS}{_NUMBERS}]+")
#: Byte-level alphabet: printable Latin-1 stands for itself, the other bytes follow from 256 on.
_PRINTED = [b for b in range(256) if 33 <= b <= 126 or 161 <= b <= 172 or b >= 174]
_SIGN = {b: chr(b) for b in _PRINTED} | {b: chr(256 + i) for i, b in enumerate(b for b in range(256) if b not in _PRINTED)}


class _Kept:
    """One tokenizer and its known pieces, in this process."""

    def __init__(self, path: str):
        # A task has one core; threads of its own would only wait for each other.
        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        from tokenizers import Tokenizer

        self.engine, self.young, self.old = Tokenizer.from_file(path), {}, {}
        self.model = self.engine.model

    def piece(self, p: str) -> bytes:
        signs = p if p.isascii() and p.isprintable() else "".join(_SIGN[b] for b in p.encode())
        return b"".join([t.id.to_bytes(4, "little") for t in self.model.tokenize(signs)])

    def chunk(self, p: str) -> bytes:
        return b"".join([i.to_bytes(4, "little") for i in self.engine.encode(p, add_special_tokens=False).ids])


_KEPT: dict[str, _Kept] = {}


def pieces(text: str) -> tuple[list[str], bool]:
    """Parts of a text whose ids, in order, are the text's ids, and whether they are final pieces."""
    if "<|" not in text:
        try:
            text.encode("latin-1")
            return _PIECE.findall(text.lower()), True
        except UnicodeEncodeError:
            pass
    return _CHUNK.findall(text), False


class WordTokenizer:
    """``ids(text)`` as bytes of unsigned 32-bit integers."""

    def __init__(self, path: str, most_pieces: int = 200_000, longest: int = 64):
        self.path, self.most_pieces, self.longest = path, most_pieces, longest

    def ids(self, text: str | None) -> bytes:
        if not text:
            return b""
        kept = _KEPT.get(self.path) or _KEPT.setdefault(self.path, _Kept(self.path))
        parts, final = pieces(text)
        # A chunk is marked by a leading space, which no piece has.
        if not final:
            parts = [" " + p for p in parts]
        young = kept.young
        try:
            return b"".join([young[p] for p in parts])
        except KeyError:
            pass
        now = {p: kept.old.get(p) for p in set(parts) if p not in young}
        for p, b in now.items():
            if b is None:
                now[p] = kept.piece(p) if final else kept.chunk(p[1:])
        out = b"".join([young[p] if p in young else now[p] for p in parts])
        if len(young) + len(now) > self.most_pieces:
            kept.old, kept.young = young, {}
            young = kept.young
        young.update((p, b) for p, b in now.items() if len(p) <= self.longest)
        return out
