"""Byte-level BPE through the tokenizers library, with the ids of each distinct piece kept per Python worker.

The vocabulary's pre-tokenizer cuts a text into pieces, and a piece's ids depend on nothing else. So the library
encodes each distinct piece once, and a text's ids are its pieces' ids joined. Pieces are found with Python's own
pattern engine for texts made of characters whose classes are the same in every Unicode version (Latin scripts); any
other text, and one that holds an added token's string, is encoded whole by the library.
"""

from __future__ import annotations

import json
import os
import re
from array import array
from functools import lru_cache
from itertools import islice

# Characters on which all engines agree: their classes (letter, number, space, other) never changed.
_LETTERS = "A-Za-zªµºÀ-ÖØ-öø-ɏ"
_NUMBERS = "0-9²³¹¼½¾"
#: The pre-tokenizer's fixed pattern over those characters.
PIECES = re.compile(rf"'(?:s|t|re|ve|m|ll|d)| ?[{_LETTERS}]+| ?[{_NUMBERS}]+| ?[^\s{_LETTERS}{_NUMBERS}]+|\s+(?!\S)|\s+")
PLAIN = re.compile(rf"[\t\n\r -~¡-©«-´¶-¹»-¿×÷–—‘’“”…€{_LETTERS}]*")
#: A place that is always between two pieces: no piece goes on from a visible character to white space.
_CUT = re.compile(r"(?<=\S)(?=\s)")
SEGMENT = 1 << 18


def segments(text: str, size: int = SEGMENT):
    """Parts of a long text, cut only where the pattern always ends a piece; a text without such places stays whole."""
    at = 0
    while len(text) - at > size:
        cut = _CUT.search(text, at + size)
        if cut is None:
            break
        yield text[at : cut.start()]
        at = cut.start()
    yield text[at:]


def byte_alphabet() -> dict[str, int]:
    """The vocabulary file's printable stand-in for each byte: itself if printable, else the next free from 256 on."""
    out, free = {}, 256
    for b in range(256):
        if 33 <= b <= 126 or 161 <= b <= 172 or 174 <= b <= 255:
            out[chr(b)] = b
        else:
            out[chr(free)] = b
            free += 1
    return out


class PieceEncoder:
    """ids of texts as little-endian unsigned 32-bit bytes.

    Pieces are kept in two generations: when the younger one is full it becomes the older, and what is met again comes
    back from there. So the frequent pieces stay, and memory is bounded.
    """

    def __init__(self, path: str, keep: int = 300_000):
        os.environ.setdefault("TOKENIZERS_PARALLELISM", "false")
        from tokenizers import Tokenizer

        self.library = Tokenizer.from_file(path)
        self.library.no_truncation()
        self.library.no_padding()
        with open(path, encoding="utf-8") as f:
            self.added = [t["content"] for t in json.load(f)["added_tokens"]]
        self.model = self.library.model
        self.letters = {b: c for c, b in byte_alphabet().items()}
        self.keep = keep
        self.known: dict[str, bytes] = {}
        self.older: dict[str, bytes] = {}

    def plain(self, text: str) -> bool:
        return PLAIN.fullmatch(text) is not None and not any(a in text for a in self.added)

    def ensure(self, lists: list[list[str]]) -> None:
        """Brings the pieces of these lists into the younger generation; the library's model encodes those not known."""
        if len(self.known) > self.keep // 2:
            self.older, self.known = self.known, {}
        known, older, letters, tokenize = self.known, self.older, self.letters, self.model.tokenize
        for piece in set().union(*lists).difference(known):
            ids = older.get(piece)
            known[piece] = array("I", [t.id for t in tokenize(piece.encode().decode("latin-1").translate(letters))]).tobytes() if ids is None else ids

    def whole(self, text: str) -> bytes:
        return array("I", self.library.encode(text, add_special_tokens=False).ids).tobytes()

    def _parts(self, parts: list[str]) -> list[bytes]:
        lists = [PIECES.findall(p) for p in parts]
        self.ensure(lists)
        get = self.known.__getitem__
        return [b"".join(map(get, pieces)) for pieces in lists]

    def encode(self, texts: list[str], group: int = 100) -> list[bytes]:
        out: list[bytes] = []
        rest = iter(texts)
        while some := list(islice(rest, group)):
            parts, owners, done = [], [], [b""] * len(some)
            for k, text in enumerate(some):
                if not self.plain(text):
                    done[k] = self.whole(text)
                elif len(text) <= SEGMENT:
                    parts.append(text)
                    owners.append(k)
                else:
                    done[k] = b"".join(self._parts([s])[0] for s in segments(text))
            for k, ids in zip(owners, self._parts(parts) if parts else (), strict=True):
                done[k] = ids
            out += done
        return out


@lru_cache(2)
def encoder(path: str) -> PieceEncoder:
    return PieceEncoder(path)


def public(name: str) -> str:
    """Where a public tokenizer's file lies."""
    from skipblocks import _tokenizer_assets

    return _tokenizer_assets.path(name)
