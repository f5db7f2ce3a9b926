"""Exact repeated-substring removal with a sampled suffix array.

Every string of ``length`` bytes names one of its places as its anchor: the place whose 16 bytes hash lowest, the left
one at a tie. Equal strings have equal anchors, so only suffixes at anchors need sorting, about one in eighteen.

1. Anchors whose bytes, with those on their left or those on their right, show in a second document are found from
   64-bit marks, which are packed in arrays and counted where their leading bits send them.
2. The suffixes at these anchors, with as much text to their left as a string around them can hold, are dealt to
   ranges of their 16 leading bytes by splitters taken from a sample. A task sorts its range by multikey quicksort on
   eight bytes at a time, the suffixes as well as their left sides reversed, and compares neighbours, which gives classes
   of places that agree on so many bytes to the right and to the left. Of a class, all but the places in the smallest
   document are covered. A border between ranges lies between two different anchors, and strings of one class share
   theirs, so there is nothing to compare across it.
3. Covered stretches go back to their documents.

The number of ranges follows the bytes of all texts, so what a task holds is bounded.

Marks and suffixes that one batch holds several times leave it once, with the smallest document, so a passage that
many documents share costs a task a row for each batch and not for each document.
"""

from __future__ import annotations

from hashlib import sha256

import numpy as np
import pyarrow as pa
import zstandard
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.types import StringType, StructField, StructType

from skipblocks.llm.common import discard, documents, materialize, slices, trim

GRAM = 16
SIDE = 17  # bytes beside an anchor's that a string shares on one side at least, if it is 50 long
SEGMENT = 1 << 20
#: Leading bytes, taken by hash from the sampled ones, that the splitters of each range are chosen from, at most.
SAMPLE = 200
#: Compression of texts and suffixes that are shuffled: texts of 67 MB come to 27.6 MB, at level 1 to 29.0.
LEVEL = 6
#: Bytes of texts for each range, about.
RANGE_BYTES = 32 << 20
_A, _B, _C = np.uint64(0x9E3779B97F4A7C15), np.uint64(0xC2B2AE3D27D4EB4F), np.uint64(0x165667B19E3779F9)
_PLACE = np.uint64((1 << 21) - 1)


def _mix(x: np.ndarray) -> np.ndarray:
    x = x ^ (x >> np.uint64(29))
    x = x * _C
    return x ^ (x >> np.uint64(32))


def _words(x: np.ndarray) -> np.ndarray:
    """At each place the next eight bytes, big-endian."""
    x = x.astype(np.uint64)
    two = x[:-1] << np.uint64(8) | x[1:]
    four = two[:-2] << np.uint64(16) | two[2:]
    return four[:-4] << np.uint64(32) | four[4:]


class Anchors:
    """place, and first and last start of the strings that name it; mark: 64 bits of anchor and sides; lead: its 16 bytes."""

    __slots__ = ("place", "first", "last", "mark", "lead")

    def __init__(self, place, first, last, mark, lead):
        self.place, self.first, self.last, self.mark, self.lead = place, first, last, mark, lead


def _anchors(text: bytes, length: int) -> Anchors:
    n, window, side = len(text), length - GRAM + 1, (length - GRAM + 1) // 2
    x = np.frombuffer(text, np.uint8)
    w = _words(x)
    h = _mix(w[:-8] * _A ^ _mix(w[8:] * _B))
    low = h & ~_PLACE | np.arange(len(h), dtype=np.uint64)
    reach = 1
    while 2 * reach <= window:
        low = np.minimum(low[:-reach], low[reach:])
        reach *= 2
    if reach < window:
        low = np.minimum(low[: len(low) - (window - reach)], low[window - reach :])
    at = (low & _PLACE).astype(np.int64)
    begins = np.concatenate(([0], np.flatnonzero(at[1:] != at[:-1]) + 1))
    ends = np.concatenate((begins[1:] - 1, [len(at) - 1]))
    place = at[begins]

    def beside(start):
        """8 bits of the side's bytes; 0 where the text ends before."""
        fits = (start >= 0) & (start + side <= n)
        s = np.where(fits, start, 0)
        tail = np.minimum(s + max(0, side - 8), n - 8)
        own = _mix(w[np.minimum(s, len(w) - 1)] * _B ^ _mix(w[tail] * _A ^ (w[np.minimum(s + 8, len(w) - 1)] if side >= 16 else np.uint64(0))))
        return np.where(fits, own & np.uint64(255), np.uint64(0))

    mark = h[place] & ~np.uint64(0xFFFF) | beside(place - side) << np.uint64(8) | beside(place + GRAM)
    return Anchors(place, begins, ends, mark, np.stack((w[place], w[place + 8]), 1).astype(">u8").view(f"S{GRAM}").ravel())


def anchors(text: bytes, length: int) -> Anchors | None:
    """All anchors of a text; long ones go by overlapping segments, whose strings are disjoint."""
    if len(text) < length:
        return None
    if len(text) <= SEGMENT:
        return _anchors(text, length)
    parts = []
    for at in range(0, len(text) - length + 1, SEGMENT - length + 1):
        a = _anchors(text[at : at + SEGMENT], length)
        a.place, a.first, a.last = a.place + at, a.first + at, a.last + at
        parts.append(a)
    return Anchors(*(np.concatenate([getattr(a, k) for a in parts]) for k in Anchors.__slots__))


def multikey_order(rows: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Order of byte strings (n, m), and for each but the first how many bytes it shares with the one before, by
    multikey quicksort on eight bytes at a time: only rows that tie so far are sorted by the next ones."""
    n, m = rows.shape
    wide = np.zeros((n, -(-m // 8) * 8), np.uint8)
    wide[:, :m] = rows
    keys = wide.view(">u8").astype(np.uint64)
    order = np.argsort(keys[:, 0], kind="stable")
    tie = np.concatenate(([False], keys[order[1:], 0] == keys[order[:-1], 0]))
    for d in range(1, keys.shape[1]):
        busy = np.flatnonzero(tie | np.concatenate((tie[1:], [False])))
        if not len(busy):
            break
        group = np.cumsum(~tie)[busy]
        own = order[busy]
        order[busy] = own[np.lexsort((keys[own, d], group))]
        again = np.flatnonzero(tie)
        tie[again] = keys[order[again], d] == keys[order[again - 1], d]
    shared = np.zeros(n, np.int64)
    if n > 1:
        differ = wide[order[1:]] != wide[order[:-1]]
        shared[1:] = np.where(differ.any(1), differ.argmax(1), m)
    return order, np.minimum(shared, m)


def covered(right: np.ndarray, left: np.ndarray, most: np.ndarray, least: np.ndarray, doc: np.ndarray, length: int) -> np.ndarray:
    """(n, length - 15) booleans: whether the string that begins l bytes left of place k also starts in a smaller doc.

    right: bytes from the anchor on; left: bytes before it, nearest first; least <= l <= most are the place's strings.
    """
    n, most_left = len(doc), length - GRAM
    out = np.zeros((n, most_left + 1), bool)
    if n < 2:
        return out
    order_r, shared_r = multikey_order(right)
    order_l, shared_l = multikey_order(left)
    class_r, class_l = np.empty(n, np.int64), np.empty(n, np.int64)
    for k in range(most_left + 1):
        some = np.flatnonzero((least <= k) & (k <= most))
        if len(some) < 2:
            continue
        class_r[order_r] = np.cumsum(shared_r < length - k)
        class_l[order_l] = np.cumsum(shared_l < k) if k else 0
        both = class_r[some] * (n + 1) + class_l[some]
        order = np.argsort(both, kind="stable")
        ordered = both[order]
        begins = np.flatnonzero(np.concatenate(([True], ordered[1:] != ordered[:-1])))
        low = np.minimum.reduceat(doc[some][order], begins)
        least_doc = np.repeat(low, np.diff(np.append(begins, len(some))))
        out[some[order], k] = least_doc < doc[some][order]
    return out


def merged(spans: np.ndarray) -> np.ndarray:
    """Stretches (start, end), merged where they touch."""
    spans = spans[np.argsort(spans[:, 0], kind="stable")]
    reach = np.maximum.accumulate(spans[:, 1])
    new = np.concatenate(([True], spans[1:, 0] > reach[:-1]))
    begins = np.flatnonzero(new)
    return np.stack((spans[begins, 0], np.maximum.reduceat(spans[:, 1], begins)), 1)


def _runs(ordered: np.ndarray) -> np.ndarray:
    return np.flatnonzero(np.concatenate(([True], ordered[1:] != ordered[:-1])))


# Rows between the stages: (part int, answer boolean, payload binary). An answer's payload holds values for documents
# of one part, so what is shuffled is a few rows for each pair of tasks. kid names a row's id and text together.
_SCHEMA = pa.schema([("part", pa.int32()), ("answer", pa.bool_()), ("payload", pa.binary())])
_DDL = "part int, answer boolean, payload binary"
_ANSWER = "kid long, doc_id long, payload binary"
#: Bytes of texts that are worked on together.
_GROUP = 6 << 20


def _groups(batches):
    """Rows of (kid, doc_id, text, ...) in groups of bounded size."""
    rows, held = [], 0
    for b in slices(batches, 200):
        for row in zip(*(c.to_pylist() for c in b.columns), strict=True):
            rows.append(row)
            held += len(row[2])
            if held > _GROUP:
                yield rows
                rows, held = [], 0
    if rows:
        yield rows


def _out(rows: list[tuple]) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([pa.array(c, f.type) for c, f in zip(zip(*rows, strict=True), _SCHEMA, strict=True)], schema=_SCHEMA)


def _answers(kid: np.ndarray, doc: np.ndarray, values: np.ndarray, parts: int) -> list[tuple]:
    """Rows of values (each of 8 or 16 bytes) for documents, a payload for each part of the documents."""
    part = kid % parts
    order = np.lexsort((doc, kid, part))
    kid, doc, values, part = kid[order], doc[order], values[order], part[order]
    out = []
    begins = _runs(part)
    for lo, hi in zip(begins.tolist(), [*begins[1:].tolist(), len(part)], strict=True):
        k, d = kid[lo:hi], doc[lo:hi]
        own = np.flatnonzero(np.concatenate(([True], (k[1:] != k[:-1]) | (d[1:] != d[:-1]))))
        sizes = np.diff(np.append(own, hi - lo)) * values[0].nbytes
        out.append((int(part[lo]), True, b"".join((len(own).to_bytes(8, "little"), k[own].tobytes(), d[own].tobytes(), sizes.tobytes(), values[lo:hi].tobytes()))))
    return out


def _by_document(batches):
    """Answers of a part, as a row for each document: (kid, doc_id, payload)."""
    found: dict[tuple[int, int], list[bytes]] = {}
    for b in batches:
        for payload in b.column(2).to_pylist():
            n = int.from_bytes(payload[:8], "little")
            kid, doc, size = (np.frombuffer(payload, np.int64, n, 8 + 8 * n * k).tolist() for k in range(3))
            at = 8 + 24 * n
            for k, d, z in zip(kid, doc, size, strict=True):
                found.setdefault((k, d), []).append(payload[at : at + z])
                at += z
    rows = [(k, d, b"".join(v)) for (k, d), v in found.items()]
    for k in range(0, len(rows), 2000):
        ks, ds, vs = zip(*rows[k : k + 2000], strict=True)
        yield pa.RecordBatch.from_arrays([pa.array(ks, pa.int64()), pa.array(ds, pa.int64()), pa.array(vs, pa.binary())], names=["kid", "doc_id", "payload"])


def _marks(length: int, parts: int):
    """Stage 1, per batch: marks where their bits send them, and answers for those that the batch itself shares."""

    def run(batches):
        for rows in _groups(batches):
            marks, owner = [], []
            for k, row in enumerate(rows):
                a = anchors(row[2], length)
                if a is not None:
                    own = np.unique(a.mark)
                    marks.append(own)
                    owner.append(np.full(len(own), k, np.int64))
            if not marks:
                continue
            kid, doc = np.array([r[0] for r in rows]), np.array([r[1] for r in rows])
            mark, who = np.concatenate(marks), np.concatenate(owner)
            order = np.argsort(mark, kind="stable")
            mark, who = mark[order], who[order]
            begins = _runs(mark)
            sizes = np.diff(np.append(begins, len(mark)))
            out = []
            several = np.repeat(np.maximum.reduceat(kid[who], begins) != np.minimum.reduceat(kid[who], begins), sizes)
            if several.any():
                out += _answers(kid[who[several]], doc[who[several]], mark[several], parts)
            one_mark, one_who = mark[begins], who[begins]
            part = (one_mark >> np.uint64(32)) % np.uint64(parts)
            o = np.lexsort((one_who, part))
            one_mark, one_who, part = one_mark[o], one_who[o], part[o]
            b = _runs(part)
            for lo, hi in zip(b.tolist(), np.append(b[1:], len(part)).tolist(), strict=True):
                w = one_who[lo:hi]
                wb = _runs(w)
                counts = np.diff(np.append(wb, len(w))).astype(np.uint32)
                table = np.concatenate((np.array([len(wb)], np.int64).view(np.uint8), kid[w[wb]].view(np.uint8), doc[w[wb]].view(np.uint8), counts.view(np.uint8), one_mark[lo:hi].view(np.uint8)))
                out.append((int(part[lo]), False, table.tobytes()))
            for k in range(0, len(out), 2000):
                yield _out(out[k : k + 2000])

    return run


def _shared_marks(parts: int):
    """Stage 1, per range of marks: answers for those of more than one document."""

    def run(batches):
        kids, docs, marks = [], [], []
        for b in batches:
            for answer, payload in zip(b.column(1).to_pylist(), b.column(2).to_pylist(), strict=True):
                if answer:
                    yield _out([(int.from_bytes(payload[8:16], "little", signed=True) % parts, True, payload)])
                    continue
                n = int.from_bytes(payload[:8], "little")
                k = np.frombuffer(payload, np.int64, n, 8)
                d = np.frombuffer(payload, np.int64, n, 8 + 8 * n)
                c = np.frombuffer(payload, np.uint32, n, 8 + 16 * n)
                kids.append(np.repeat(k, c))
                docs.append(np.repeat(d, c))
                marks.append(np.frombuffer(payload, np.uint64, -1, 8 + 20 * n))
        if not marks:
            return
        kid, doc, mark = np.concatenate(kids), np.concatenate(docs), np.concatenate(marks)
        shared = np.zeros(len(mark), bool)
        for view in (mark >> np.uint64(8), mark & ~np.uint64(0xFF00)):  # anchor and left side, anchor and right side
            order = np.argsort(view, kind="stable")
            begins = _runs(view[order])
            own = kid[order]
            several = np.maximum.reduceat(own, begins) != np.minimum.reduceat(own, begins)
            shared[order] |= np.repeat(several, np.diff(np.append(begins, len(own))))
        if shared.any():
            yield _out(_answers(kid[shared], doc[shared], mark[shared], parts))

    return run


def _suffixes(length: int, splitters: np.ndarray, parts: int):
    """Stage 2, per batch of (kid, doc_id, packed text, marks): suffixes at shared anchors, once for each context."""
    side = length - GRAM

    def run(batches):
        unpack = zstandard.ZstdDecompressor()
        for rows in _groups(batches):
            right, left, most, least, kids, docs, places, leads = [], [], [], [], [], [], [], []
            for kid, doc, packed, marks in rows:  # marks: 8 bytes each
                text = unpack.decompress(packed)
                a = anchors(text, length)
                if a is None:
                    continue
                own = np.flatnonzero(np.isin(a.mark, np.frombuffer(marks, np.uint64)))
                if not len(own):
                    continue
                padded = np.frombuffer(bytes(side) + text + bytes(length), np.uint8)
                place, first, last = a.place[own], a.first[own], a.last[own]
                around = np.lib.stride_tricks.sliding_window_view(padded, side + length)[place].copy()
                column = np.arange(-side, length)
                around[(column < (first - place)[:, None]) | (column >= (last + length - place)[:, None])] = 0
                left.append(around[:, :side][:, ::-1])
                right.append(around[:, side:])
                most.append(place - first)
                least.append(place - last)
                kids.append(np.full(len(own), kid))
                docs.append(np.full(len(own), doc))
                places.append(place)
                leads.append(a.lead[own])
            if not kids:
                continue
            right, left = np.concatenate(right), np.concatenate(left)
            most, least, place = (np.concatenate(x).astype(np.int64) for x in (most, least, places))
            lead = np.concatenate(leads)
            kid, doc = np.concatenate(kids), np.concatenate(docs)
            # Of equal contexts the smallest document's goes on; in the others all of it is covered.
            whole = np.concatenate((right, left, most.astype(np.uint8)[:, None], least.astype(np.uint8)[:, None]), axis=1)
            order, shared = multikey_order(whole)
            begins = np.flatnonzero(shared < whole.shape[1])
            sizes = np.diff(np.append(begins, len(order)))
            low = np.repeat(np.minimum.reduceat(doc[order], begins), sizes)
            gone = order[doc[order] > low]
            out = []
            if len(gone):
                out += _answers(kid[gone], doc[gone], np.stack((place[gone] - most[gone], place[gone] - least[gone] + length), 1), parts)
            # One place of each context and document stays.
            stay = order[doc[order] == low]
            part = np.searchsorted(splitters, lead[stay], side="right")
            o = np.argsort(part, kind="stable")
            stay, part = stay[o], part[o]
            b = _runs(part)
            for lo, hi in zip(b.tolist(), np.append(b[1:], len(part)).tolist(), strict=True):
                s = stay[lo:hi]
                payload = b"".join((len(s).to_bytes(8, "little"), kid[s].tobytes(), doc[s].tobytes(), place[s].tobytes(), most[s].astype(np.uint8).tobytes(), least[s].astype(np.uint8).tobytes(), right[s].tobytes(), left[s].tobytes()))
                out.append((int(part[lo]), False, zstandard.ZstdCompressor(level=LEVEL).compress(payload)))
            for k in range(0, len(out), 500):
                yield _out(out[k : k + 500])

    return run


def _spans(length: int, parts: int):
    """Stage 2, per range of leading bytes: answers, the stretches covered by a string of a smaller document."""
    side = length - GRAM

    def run(batches):
        unpack = zstandard.ZstdDecompressor()
        cols: list[list[np.ndarray]] = [[] for _ in range(7)]
        for b in batches:
            for answer, payload in zip(b.column(1).to_pylist(), b.column(2).to_pylist(), strict=True):
                if answer:
                    yield _out([(int.from_bytes(payload[8:16], "little", signed=True) % parts, True, payload)])
                    continue
                raw = unpack.decompress(payload)
                n = int.from_bytes(raw[:8], "little")
                at = 8
                for k, (kind, width) in enumerate(((np.int64, 1), (np.int64, 1), (np.int64, 1), (np.uint8, 1), (np.uint8, 1), (np.uint8, length), (np.uint8, side))):
                    x = np.frombuffer(raw, kind, n * width, at)
                    at += x.nbytes
                    cols[k].append(x.reshape(n, width) if width > 1 else x)
        if not cols[0]:
            return
        kid, doc, place, most, least, right, left = (np.concatenate(c) for c in cols)
        del cols
        most, least = most.astype(np.int64), least.astype(np.int64)
        hit = covered(right, left, most, least, doc, length)
        some = np.flatnonzero(hit.any(1))
        if not len(some):
            return
        # The strings of a place that are covered, as stretches: runs of neighbouring starts are one.
        edge = np.diff(np.pad(hit[some].astype(np.int8), ((0, 0), (1, 1))), axis=1)
        where, low = np.nonzero(edge == 1)
        _, high = np.nonzero(edge == -1)  # one past the farthest start to the left
        spans = np.stack((place[some][where] - (high - 1), place[some][where] - low + length), 1)
        yield _out(_answers(kid[some][where], doc[some][where], spans, parts))
        del kid, doc, place, most, least, right, left, hit
        trim()

    return run


def _packed(batches):
    squeeze = zstandard.ZstdCompressor(level=LEVEL)
    for b in slices(batches):
        texts = [squeeze.compress(t) for t in b.column(2).to_pylist()]
        yield pa.RecordBatch.from_arrays([b.column(0), b.column(1), pa.array(texts, pa.binary()), *b.columns[3:]], names=b.schema.names)


def repeated_spans(docs: DataFrame, length: int = 50, parts: int | None = None, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(kid, doc_id, spans binary): stretches, as pairs of longs, of each document that are to go."""
    if not 2 * GRAM <= length <= 255:
        raise ValueError("length is from 32 to 255")
    spark = docs.sparkSession
    parts = parts or int(spark.conf.get("spark.sql.shuffle.partitions"))
    rows = keyed(docs, id_col, text_col).where("doc_id is not null").select("kid", "doc_id", "text")

    # Whole copies: all bytes of all but the smallest document go.
    sizes = rows.select("kid", "doc_id", F.sha2("text", 256).alias("sha"), F.octet_length("text").cast("long").alias("n"))
    sizes = materialize(sizes.where(F.col("n") >= length).distinct(), "texts")
    lowest = sizes.groupBy("sha").agg(F.min("doc_id").alias("low"), F.count("*").alias("copies")).where("copies > 1").drop("copies")
    copies = materialize(sizes.join(lowest, "sha").where("doc_id > low").select("kid", "doc_id", "n"), "copies")

    def leads(batches):
        for some in _groups(batches):
            found = [x.ljust(GRAM, b"\0") for r in some if (a := anchors(r[2], length)) is not None for x in a.lead[(a.mark >> np.uint64(40)) % np.uint64(16) == 0].tolist()]
            yield pa.RecordBatch.from_arrays([pa.array(found, pa.binary())], names=["lead"])

    parts = max(parts, -(-(sizes.agg(F.sum("n")).first()[0] or 0) // RANGE_BYTES))
    sample = rows.where(F.pmod(F.xxhash64("kid"), F.lit(64)) == 0).mapInArrow(leads, "lead binary").withColumn("turn", F.xxhash64("lead", F.monotonically_increasing_id()))
    found = sorted(bytes(r.lead) for r in sample.orderBy("turn").limit(SAMPLE * parts).collect())  # bounded by the ranges
    cuts = sorted({found[k * len(found) // parts] for k in range(1, parts)}) if found else []
    splitters = np.array(cuts, f"S{GRAM}")

    marked = rows.mapInArrow(_marks(length, parts), _DDL).repartitionById(parts, "part").mapInArrow(_shared_marks(parts), _DDL)
    marks = marked.repartitionById(parts, "part").mapInArrow(_by_document, _ANSWER).join(copies.select("kid", "doc_id"), ["kid", "doc_id"], "left_anti")
    texts = rows.mapInArrow(_packed, "kid long, doc_id long, text binary")
    again = texts.join(marks, ["kid", "doc_id"]).select("kid", "doc_id", "text", "payload")
    ranges = len(splitters) + 1
    placed = again.mapInArrow(_suffixes(length, splitters, parts), _DDL)
    spans = placed.repartitionById(max(ranges, parts), "part").mapInArrow(_spans(length, parts), _DDL).repartitionById(parts, "part").mapInArrow(_by_document, _ANSWER)
    whole = copies.select("kid", "doc_id", F.unhex(F.concat(F.lit("0" * 16), _little_endian("n"))).alias("payload"))
    out = materialize(spans.union(whole).withColumnRenamed("payload", "spans"), "spans")
    discard(spark, sizes, copies)
    return out


def _little_endian(column: str):
    h = F.lpad(F.hex(column), 16, "0")
    return F.concat(*[F.substring(h, 15 - 2 * k, 2) for k in range(8)])


def keyed(docs: DataFrame, id_col: str, text_col: str, **more) -> DataFrame:
    rows = documents(docs, id_col, text_col, **more)
    return rows.withColumn("kid", F.xxhash64("doc_id", "text"))


def _cut(text: bytes, spans: bytes | None) -> tuple[bytes, np.ndarray]:
    if not spans:
        return text, np.zeros((0, 2), np.int64)
    gone = merged(np.frombuffer(spans, np.int64).reshape(-1, 2))
    at, kept = 0, []
    for lo, hi in gone.tolist():
        kept.append(text[at:lo])
        at = hi
    return b"".join([*kept, text[at:]]), gone


RESULT = pa.schema([("doc_id", pa.int64()), ("n_bytes", pa.int64()), ("n_removed", pa.int64()), ("n_spans", pa.int64()), ("kept_sha256", pa.string())])


def remove_repeats(docs: DataFrame, length: int = 50, id_col: str = "doc_id", text_col: str = "text", with_text: bool = False) -> DataFrame:
    """Per row: doc_id, n_bytes, n_removed, n_spans, kept_sha256, and with with_text kept (binary: bytes that stay).

    A byte goes if a string of ``length`` bytes over it also starts in a document with a smaller id. A null text is
    empty; a row with a null id is compared with nothing and stays whole; rows with equal ids never cut each other, and
    rows that repeat an id and its text get one result each; an empty table gives no rows; other columns are not read.
    """
    spans = repeated_spans(docs, length, None, id_col, text_col)
    schema = pa.schema([*RESULT, ("kept", pa.binary())]) if with_text else RESULT

    def run(batches):
        unpack = zstandard.ZstdDecompressor()
        for rows in _groups(batches):
            out = []
            for _, doc_id, packed, own in rows:
                text = unpack.decompress(packed)
                kept, gone = _cut(text, own)
                out.append((doc_id, len(text), len(text) - len(kept), len(gone), sha256(kept).hexdigest(), *((kept,) if with_text else ())))
            yield pa.RecordBatch.from_arrays([pa.array(c, f.type) for c, f in zip(zip(*out, strict=True), schema, strict=True)], schema=schema)

    texts = keyed(docs, id_col, text_col).select("kid", "doc_id", "text").mapInArrow(_packed, "kid long, doc_id long, text binary")
    joined = texts.join(spans, ["kid", "doc_id"], "left").select("kid", "doc_id", "text", "spans")
    return joined.mapInArrow(run, "doc_id long, n_bytes long, n_removed long, n_spans long, kept_sha256 string" + (", kept binary" if with_text else ""))


def cut_documents(docs: DataFrame, length: int = 50, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """docs, all rows and columns, with repeated bytes cut out of the text. Bytes left of a character that a cut went
    through are dropped. A null text stays null; a row with a null id stays whole; rows with equal ids never cut each
    other; an empty table gives none; columns may have any names."""
    columns = docs.columns
    numbered = [f"c{k}" for k in range(len(columns))]
    own_id, own_text = (numbered[columns.index(c)] for c in (id_col, text_col))
    at = columns.index(text_col)
    schema = StructType([StructField(n, StringType() if n == own_text else f.dataType, f.nullable) for n, f in zip(numbered, docs.schema, strict=True)])

    def run(batches):
        for b in slices(batches):
            texts = b.column(at).to_pylist()
            for k, own in enumerate(b.column(len(columns)).to_pylist()):
                if own:
                    texts[k] = _cut(texts[k].encode(), own)[0].decode("utf-8", "ignore")
            rest = [b.column(k) for k in range(len(columns))]
            rest[at] = pa.array(texts, pa.string())
            yield pa.RecordBatch.from_arrays(rest, names=numbered)

    # Columns go by number, so that no name can clash or be read as a path.
    rows = docs.toDF(*numbered).withColumn(own_text, F.col(own_text).cast("string"))
    key = F.xxhash64(F.col(own_id).cast("long"), F.coalesce(F.col(own_text).cast("binary"), F.lit(b"")))
    spans = repeated_spans(docs, length, None, id_col, text_col).select("kid", F.col("doc_id").alias("own"), "spans")
    joined = rows.join(spans, (key == F.col("kid")) & (F.col(own_id).cast("long") == F.col("own")), "left")
    return joined.select(*numbered, "spans").mapInArrow(run, schema).toDF(*columns)
