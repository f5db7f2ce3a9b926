"""Token counts, with overlap resynchronisation for huge documents.

A huge document is encoded in overlapping chunks, each with the offsets at which its pieces end. A chunk that starts
in the middle of a text may cut its first pieces wrongly, and one that stops there its last ones. Where two chunks
both end a piece at one offset inside their overlap, they agree on all that follows: the pattern scans from left to
right and knows nothing but its position. That proven boundary is where they are spliced. If an overlap has none that
lies clear of the first chunk's end, the overlap is widened and encoded again.
"""

from __future__ import annotations

from bisect import bisect_right
from itertools import accumulate

import pyarrow as pa
from pyspark.sql import DataFrame

from skipblocks.llm import wordpieces
from skipblocks.llm.common import batch, documents, slices

CHUNK = 1 << 16
OVERLAP = 256
SCHEMA = pa.schema([("doc_id", pa.int64()), ("n_bytes", pa.int64()), ("n_tokens", pa.int64()), ("over_limit", pa.bool_()), ("n_chunks", pa.int64()), ("n_widened", pa.int64())])
DDL = "doc_id long, n_bytes long, n_tokens long, over_limit boolean, n_chunks long, n_widened long"


class BpeCounter:
    """Counts for a byte-level BPE file of the tokenizers library."""

    def __init__(self, path: str, chunk: int = CHUNK, overlap: int = OVERLAP):
        self.encoder, self.chunk, self.overlap = wordpieces.encoder(path), chunk, overlap

    def offsets(self, text: str) -> tuple[list[int], list[int]]:
        """Where each piece of a chunk ends, and the tokens up to there."""
        if self.encoder.plain(text):
            pieces = wordpieces.PIECES.findall(text)
            self.encoder.ensure([pieces])
            get = self.encoder.known.__getitem__
            return list(accumulate(map(len, pieces))), list(accumulate(len(get(p)) // 4 for p in pieces))
        e = self.encoder.library.encode(text, add_special_tokens=False)
        ends, tokens = [], []
        words, spans = e.word_ids, e.offsets
        for k, w in enumerate(words):
            if k + 1 == len(words) or words[k + 1] != w:
                ends.append(spans[k][1])
                tokens.append(k + 1)
        return ends, tokens

    def count(self, text: str) -> tuple[int, int, int]:
        """Tokens, chunks encoded, overlaps that had to be widened. Added tokens' strings always end a chunk."""
        total = chunks = widened = 0
        for added in self.encoder.added:
            if added in text:
                parts = text.split(added)
                sums = [self.count(p) for p in parts]
                return sum(s[0] for s in sums) + len(parts) - 1, sum(s[1] for s in sums), sum(s[2] for s in sums)
        start, done = 0, 0  # done: offset up to which total holds
        ends, tokens = self.offsets(text[: self.chunk])
        chunks = 1
        while start + self.chunk < len(text):
            stop, overlap = start + self.chunk, self.overlap
            while True:
                begin = max(done, stop - overlap)
                more_ends, more_tokens = self.offsets(text[begin : begin + self.chunk])
                chunks += 1
                # The first chunk's last piece may go on, and white space before it looks one character ahead.
                sure = set(e + start for e in ends[:-2])
                common = next((k for k, e in enumerate(more_ends[:-2]) if begin + e in sure), None)
                if common is not None or begin == done:
                    break
                overlap, widened = overlap * 4, widened + 1
            if common is None:  # no boundary in a whole chunk: go on with a longer one
                self_chunk = BpeCounter.__new__(BpeCounter)
                self_chunk.encoder, self_chunk.chunk, self_chunk.overlap = self.encoder, self.chunk * 4, self.overlap
                n, c, w = self_chunk.count(text[done:])
                return total + n, chunks + c, widened + w + 1
            at = begin + more_ends[common]
            here = bisect_right(ends, at - start) - 1
            passed = bisect_right(ends, done - start) - 1
            total += tokens[here] - (tokens[passed] if passed >= 0 else 0)
            done, start, ends, tokens = at, begin, more_ends, more_tokens
        passed = bisect_right(ends, done - start) - 1
        return total + (tokens[-1] if tokens else 0) - (tokens[passed] if passed >= 0 else 0), chunks, widened


class SentencepieceCounter:
    """Counts for a sentencepiece model; whole texts, as its normaliser may look at any of them."""

    def __init__(self, path: str):
        import sentencepiece

        self.library = sentencepiece.SentencePieceProcessor(model_file=path)

    def count(self, text: str) -> tuple[int, int, int]:
        return len(self.library.encode(text)), 1, 0


def count_tokens(docs: DataFrame, tokenizer: str, limit: int = 512, chunk: int = CHUNK, overlap: int = OVERLAP, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Per row: doc_id, n_bytes, n_tokens, over_limit (n_tokens > limit), n_chunks, n_widened.

    tokenizer: path of a tokenizers (.json) or sentencepiece (.model) file. A null text is empty and has no tokens; a
    null id stays null; repeated rows each give a row; an empty table gives none; other columns are not read.
    """

    def run(batches):
        counter = SentencepieceCounter(tokenizer) if tokenizer.endswith(".model") else BpeCounter(tokenizer, chunk, overlap)
        for b in slices(batches):
            ids, raw = b.column(0), b.column(1).to_pylist()
            texts = [t.decode() for t in raw]
            counts: list = [None] * len(texts)
            if isinstance(counter, BpeCounter):
                short = [k for k, t in enumerate(texts) if len(t) <= chunk]
                for k, own in zip(short, counter.encoder.encode([texts[k] for k in short]), strict=True):
                    counts[k] = (len(own) // 4, 1, 0)
            counts = [c or counter.count(t) for c, t in zip(counts, texts, strict=True)]
            n = [c[0] for c in counts]
            yield batch(SCHEMA, doc_id=ids, n_bytes=[len(t) for t in raw], n_tokens=n, over_limit=[x > limit for x in n], n_chunks=[c[1] for c in counts], n_widened=[c[2] for c in counts])

    return documents(docs, id_col, text_col).mapInArrow(run, DDL)
