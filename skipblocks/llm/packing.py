"""Hierarchical multi-length packing of tokenised documents into training sequences.

A document's ids, with its end id, are cut at the longest context size; what is left is routed to the shortest tier
that holds it. Each tier is packed by its own pieces, gaps of a window are filled with whole pieces of shorter tiers
and, for an exact end, with the head of one more, whose rest goes back to its tier. A task packs what it reads, in
bounded buffers, so no row is shuffled. What a task has left at its end is laid out once more as sequences whose
lengths are powers of two, which need no padding. Sequences of one tier are dealt to step groups of equal token budget;
at a task's end what its part-filled groups hold is dealt again, longest first, over groups that mix tiers, so only the
last one of a task holds less than the budget.
"""

from __future__ import annotations

import zlib
from bisect import bisect_right, insort
from collections.abc import Iterator

import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame

from skipblocks.llm import wordpieces
from skipblocks.llm.common import batch, documents, slices

TIERS = (256, 512, 1024, 2048)
#: Pieces that wait for packing in a task, at most.
BUFFER = 4096

SCHEMA = pa.schema(
    [("doc_id", pa.int64()), ("start", pa.int64()), ("length", pa.int64()), ("ids_crc32", pa.int64()), ("doc_tokens", pa.int64()), ("sequence_id", pa.int64()), ("offset", pa.int64()), ("tier", pa.int64()), ("step_group", pa.int64())]
)
DDL = ", ".join(f"{f.name} long" for f in SCHEMA)


class Piece:
    """length ids of a document from start on; ids as bytes of four each."""

    __slots__ = ("doc_id", "doc_tokens", "start", "ids")

    def __init__(self, doc_id, doc_tokens: int, start: int, ids: bytes):
        self.doc_id, self.doc_tokens, self.start, self.ids = doc_id, doc_tokens, start, ids

    def __len__(self) -> int:
        return len(self.ids) // 4

    def split(self, n: int) -> tuple[Piece, Piece]:
        return Piece(self.doc_id, self.doc_tokens, self.start, self.ids[: 4 * n]), Piece(self.doc_id, self.doc_tokens, self.start + n, self.ids[4 * n :])


class Packer:
    """Packs the pieces of one task; ``out`` gets (tier, [pieces]) for each sequence, all of them full."""

    def __init__(self, tiers: tuple[int, ...] = TIERS, buffer: int = BUFFER):
        self.tiers, self.buffer = tuple(sorted(tiers)), buffer
        self.waiting: list[Piece] = []

    def add(self, doc_id, ids: bytes) -> Iterator[tuple[int, list[Piece]]]:
        longest, n = self.tiers[-1], len(ids) // 4
        whole = n - n % longest
        for at in range(0, whole, longest):
            yield longest, [Piece(doc_id, n, at, ids[4 * at : 4 * (at + longest)])]
        if whole < n:
            self.waiting.append(Piece(doc_id, n, whole, ids[4 * whole :]))
        if len(self.waiting) >= self.buffer:
            yield from self.pack()

    def pack(self) -> Iterator[tuple[int, list[Piece]]]:
        """Full windows out of the waiting pieces, from the longest tier down; an unfilled window's pieces wait on."""
        pool = sorted(self.waiting, key=len)
        self.waiting = []
        bounds = [0, *self.tiers]
        for low, tier in reversed(list(zip(bounds, self.tiers))):
            while pool and len(pool[-1]) > low:
                window = [pool.pop()]
                gap = tier - len(window[0])
                while gap and pool:
                    at = bisect_right(pool, gap, key=len)
                    if at:
                        piece = pool.pop(at - 1)
                    else:  # every piece is longer than the gap: cut the shortest
                        piece, rest = pool.pop(0).split(gap)
                        insort(pool, rest, key=len)
                    window.append(piece)
                    gap -= len(piece)
                if gap:
                    self.waiting += window
                else:
                    yield tier, window

    def finish(self) -> Iterator[tuple[int, list[Piece]]]:
        """The last pieces, end to end, in sequences as long as powers of two."""
        yield from self.pack()
        left = sum(map(len, self.waiting))
        pieces = self.waiting[::-1]
        self.waiting = []
        while left:
            size = min(self.tiers[-1], 1 << (left.bit_length() - 1))
            window, gap = [], size
            while gap:
                piece = pieces.pop()
                if len(piece) > gap:
                    piece, rest = piece.split(gap)
                    pieces.append(rest)
                window.append(piece)
                gap -= len(piece)
            left -= size
            yield size, window


class StepGroups:
    """Deals sequences to groups of a token budget. A tier's sequences wait until a group of theirs is full; ``finish``
    deals what waits and the rest it is given, longest first, so that lengths that divide each other leave no gap."""

    def __init__(self, budget: int):
        self.budget = budget
        self.open: dict[int, tuple[int, list]] = {}

    def add(self, size: int, window: list[Piece]) -> Iterator[list[tuple[int, list[Piece]]]]:
        held, own = self.open.get(size, (0, []))
        if held and held + size > self.budget:
            yield own
            held, own = 0, []
        own.append((size, window))
        if held + size >= self.budget:
            yield own
            self.open.pop(size, None)
        else:
            self.open[size] = (held + size, own)

    def finish(self, rest: list[tuple[int, list[Piece]]]) -> Iterator[list[tuple[int, list[Piece]]]]:
        left = sorted([s for _, own in self.open.values() for s in own] + rest, key=lambda s: -s[0])
        self.open = {}
        held, own = 0, []
        for size, window in left:
            if held and held + size > self.budget:
                yield own
                held, own = 0, []
            own.append((size, window))
            held += size
        if own:
            yield own


def pack_documents(docs: DataFrame, tokenizer: str, end_id: int = 1, tiers: tuple[int, ...] = TIERS, step_tokens: int = 16_384, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """One row per piece: doc_id, start, length, ids_crc32, doc_tokens, sequence_id, offset, tier, step_group.

    tokenizer: path of a tokenizers file. A null text is empty: a document of the end id alone. A null id stays null.
    Rows that repeat an id are documents of their own. An empty table gives no rows; other columns are not read.
    sequence_id and step_group hold the task's number in the upper bits, so they are unique, but not dense. A sequence
    is as long as its tier or, at a task's end, as a smaller power of two; none needs padding. Step groups hold
    ``step_tokens`` tokens each, but for one of a task.
    """
    end = int(end_id).to_bytes(4, "little")

    def run(batches):
        encoder, packer = wordpieces.encoder(tokenizer), Packer(tiers)
        base = TaskContext.get().partitionId() << 40
        steps, made, groups = StepGroups(step_tokens), 0, 0

        def rows(group) -> list[tuple]:
            nonlocal made, groups
            out = []
            for size, window in group:
                at = 0
                for p in window:
                    out.append((p.doc_id, p.start, len(p), zlib.crc32(p.ids), p.doc_tokens, base + made, at, size, base + groups))
                    at += len(p)
                made += 1
            groups += 1
            return out

        def flush(out):
            return batch(SCHEMA, **dict(zip(SCHEMA.names, zip(*out, strict=True), strict=True)))

        for b in slices(batches):
            out: list[tuple] = []
            for doc_id, own in zip(b.column(0).to_pylist(), encoder.encode(b.column(1).cast(pa.string()).to_pylist()), strict=True):
                for size, window in packer.add(doc_id, own + end):
                    for group in steps.add(size, window):
                        out += rows(group)
            if out:
                yield flush(out)
        for group in steps.finish(list(packer.finish())):
            yield flush(rows(group))

    return documents(docs, id_col, text_col).mapInArrow(run, DDL)
