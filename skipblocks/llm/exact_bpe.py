"""BPE encoding by dynamic programming over prefixes, and decoding.

BPE gives each prefix of a piece exactly one encoding, so one number per prefix says all: the last token of its
encoding. An automaton over the vocabulary (Aho-Corasick: its states are prefixes of tokens, tied by suffix links) lists
the tokens that end at each place. Of these, the last
token is the one that may follow the last token of the prefix it leaves: two tokens may stand side by side if merging
their joined bytes by rank would not have built a token across their border. Back-pointers give the ids.
"""

from __future__ import annotations

import json
from array import array
from functools import lru_cache
from hashlib import sha256
from itertools import chain

import ahocorasick
import pyarrow as pa
from pyspark.sql import DataFrame

from skipblocks.llm import wordpieces
from skipblocks.llm.common import batch, documents, slices

SCHEMA = pa.schema([("doc_id", pa.int64()), ("n_tokens", pa.int64()), ("ids_sha256", pa.string()), ("decoded_sha256", pa.string())])
DDL = "doc_id long, n_tokens long, ids_sha256 string, decoded_sha256 string"


class PrefixBpe:
    def __init__(self, path: str, keep: int = 300_000):
        with open(path, encoding="utf-8") as f:
            spec = json.load(f)
        alphabet = wordpieces.byte_alphabet()
        name = lambda s: bytes(alphabet[c] for c in s)
        vocab = {name(s): i for s, i in spec["model"]["vocab"].items()}
        self.added = {t["content"]: t["id"] for t in spec["added_tokens"]}
        size = 1 + max([*vocab.values(), *self.added.values()])
        self.text: list[bytes] = [b""] * size
        for b, i in vocab.items():
            self.text[i] = b
        for s, i in self.added.items():
            self.text[i] = s.encode()
        #: rank[t]: when t's merge comes, -1 for a single byte; parts[t]: what it merges.
        self.rank = [-1] * size
        self.parts: list[tuple[int, int]] = [(-1, -1)] * size
        self.merge: dict[tuple[int, int], tuple[int, int]] = {}
        for r, m in enumerate(spec["model"]["merges"]):
            a, b = (name(s) for s in (m.split(" ") if isinstance(m, str) else m))
            pair, t = (vocab[a], vocab[b]), vocab[a + b]
            self.merge[pair] = (r, t)
            if self.rank[t] < 0:
                self.rank[t], self.parts[t] = r, pair
        self.match = ahocorasick.Automaton()
        for b, i in vocab.items():
            if len(b) == 1 or self.rank[i] >= 0:
                self.match.add_word(b.decode("latin-1"), (len(b), i))
        self.match.make_automaton()
        self.library = None
        self.path, self.keep = path, keep
        #: ids by piece in two generations, so that frequent pieces stay while memory is bounded.
        self.known: dict[str | int, bytes] = {}
        self.older: dict[str | int, bytes] = {}
        self._follows = lru_cache(1 << 18)(self._border)
        self._sound = lru_cache(None)(self._own_encoding)

    def _border(self, left: int, right: int, before: int | None = None) -> bool:
        """Whether left | right stays a border: undo merges on both sides, latest first, and at each step look for a
        merge across that would have come before the one just undone. before: the rank from which on none matters."""
        if before is None:
            before = len(self.merge)
        while True:
            across = self.merge.get((left, right))
            if across is not None and across[0] < before:
                return False
            a, b = self.rank[left], self.rank[right]
            if a < 0 and b < 0:
                return True
            # Equal pairs merge from left to right: a merge on the left goes before one across, that before one on the right.
            if a > b:
                before, left = a, self.parts[left][1]
            else:
                before, right = b + 1, self.parts[right][0]

    def _own_encoding(self, token: int) -> bool:
        """Whether a token's bytes alone are encoded as that token."""
        if self.rank[token] < 0:
            return True
        a, b = self.parts[token]
        return self._sound(a) and self._sound(b) and self._border(a, b, self.rank[token])

    def encode_piece(self, piece: bytes) -> bytes:
        """Matches come by their end, so only one place's are held; a prefix costs two numbers."""
        n = len(piece)
        last, back = array("i", [-1]) * (n + 1), array("i", [0]) * (n + 1)
        place, found = 0, []
        for end, match in chain(self.match.iter(piece.decode("latin-1")), ((n, (0, -1)),)):
            if end != place:
                self._decide(place + 1, found, last, back)
                place, found = end, []
            found.append(match)
        ids, at = array("I"), n
        while at:
            ids.append(last[at])
            at = back[at]
        ids.reverse()
        return ids.tobytes()

    def _decide(self, end: int, found: list[tuple[int, int]], last: array, back: array) -> None:
        """The last token of the prefix that ends here: the longest match that may follow what it leaves."""
        for n, token in sorted(found, reverse=True):
            begin = end - n
            if self._sound(token) and (begin == 0 or (last[begin] >= 0 and self._follows(last[begin], token))):
                last[end], back[end] = token, begin
                return

    def pieces(self, text: str) -> list[str | int]:
        """The pre-tokenizer's pieces, and ids of added tokens between them; of plain texts by pattern."""
        for added, token in self.added.items():
            if added in text:
                out: list[str | int] = []
                for part in text.split(added):
                    out += [*self.pieces(part), token]
                return out[:-1]
        if wordpieces.PLAIN.fullmatch(text):
            return [p for s in wordpieces.segments(text) for p in wordpieces.PIECES.findall(s)]
        if self.library is None:
            from tokenizers import Tokenizer

            self.library = Tokenizer.from_file(self.path)
        return [text[a:b] for _, (a, b) in self.library.pre_tokenizer.pre_tokenize_str(text)]

    def encode(self, text: str) -> bytes:
        out = []
        for p in self.pieces(text):
            ids = self.known.get(p)
            if ids is None:
                if len(self.known) >= self.keep // 2:
                    self.older, self.known = self.known, {}
                ids = self.older.get(p)
                if ids is None:
                    ids = self.encode_piece(p.encode()) if isinstance(p, str) else array("I", [p]).tobytes()
                self.known[p] = ids
            out.append(ids)
        return b"".join(out)

    def decode(self, ids: bytes) -> str:
        return b"".join(map(self.text.__getitem__, memoryview(ids).cast("I"))).decode("utf-8", "replace")


@lru_cache(2)
def codec(path: str) -> PrefixBpe:
    return PrefixBpe(path)


def encode_decode(docs: DataFrame, tokenizer: str, id_col: str = "doc_id", text_col: str = "text", with_ids: bool = False) -> DataFrame:
    """Per row: doc_id, n_tokens, ids_sha256 (of unsigned 32-bit little-endian ids), decoded_sha256 (of the decoded
    text's UTF-8), and with with_ids ids (binary) and decoded (string).

    tokenizer: path of a byte-level BPE file of the tokenizers library. A null text is empty; a null id stays null;
    repeated rows each give a row; an empty table gives none; other columns are not read.
    """
    schema = pa.schema([*SCHEMA, ("ids", pa.binary()), ("decoded", pa.string())]) if with_ids else SCHEMA

    def run(batches):
        bpe = codec(tokenizer)
        for b in slices(batches):
            rows = []
            for doc_id, text in zip(b.column(0).to_pylist(), b.column(1).cast(pa.string()).to_pylist(), strict=True):
                ids = bpe.encode(text)
                decoded = bpe.decode(ids)
                rows.append((doc_id, len(ids) // 4, sha256(ids).hexdigest(), sha256(decoded.encode()).hexdigest(), *((ids, decoded) if with_ids else ())))
            yield batch(schema, **dict(zip(schema.names, zip(*rows, strict=True), strict=True)))

    return documents(docs, id_col, text_col).mapInArrow(run, DDL + (", ids binary, decoded string" if with_ids else ""))
