"""Subword lattice likelihood: the marginal probability of a text over all its segmentations.

The pieces are those of an existing vocabulary, whose scores follow from their ranks. A piece that opens a word starts
with a blank, and a stop closes a word, so a sequence of pieces spells one word, and the probabilities of all words add
up to one at most. One round of expectation over the distinct training words fits the scores to them. A word's
probability is summed over its segmentations by a forward recursion in logarithms. Words seen in training, and the end
of a text, have an arc of their own across the lattice, weighted by their share of the training tokens; what Good and
Turing's estimate leaves for unseen words, the share of tokens that occur once, goes to the pieces. A text's probability
is the product over its words and the end. Beside it stands the lattice alone: the marginal probability by the
vocabulary's own scores, without anything learned from the texts.

Each distinct word of the corpus is worked out once. The frequent words, those with at least one in 65,536 of all
tokens and so at most 65,536 of them, are resolved where a text is read; only the others are shuffled.
"""

from __future__ import annotations

import json
import math
from collections import Counter
from dataclasses import dataclass

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from skipblocks.llm.common import documents, materialize, slices
from skipblocks.llm.wordpieces import byte_alphabet

FREQUENT = 1 << 16
#: Stands for the end in word tables; no word holds it.
END = b"\n"
LOG10 = math.log(10)


def unigram_scores(path: str) -> dict[bytes, float]:
    """Natural logarithms by piece, from a byte-level vocabulary file: Zipf's law over its ranks. Capitals never occur."""
    with open(path, encoding="utf-8") as f:
        vocab = json.load(f)["model"]["vocab"]
    alphabet = byte_alphabet()
    pieces = [(i, b) for s, i in vocab.items() if (b := bytes(alphabet[c] for c in s)) == b.lower() and b" " not in b[1:] and not any(c in b for c in b"\t\n\v\f\r")]
    weight = [1 / (rank + 2.7) for rank in range(len(pieces))]
    whole = math.log(sum(weight))
    return {b: math.log(w) - whole for (_, b), w in zip(sorted(pieces), weight, strict=True)}


def with_prefixes(scores: dict[bytes, float]) -> dict[bytes, float | None]:
    """Also each piece's prefixes, with None where they are no piece: a search stops at the first string not in it."""
    out: dict[bytes, float | None] = dict(scores)
    for b in scores:
        for k in range(1, len(b)):
            out.setdefault(b[:k], None)
    return out


def forward(word: bytes, table: dict[bytes, float | None]) -> float:
    """Natural logarithm of a word's probability."""
    s = b" " + word
    n, get = len(s), table.get
    a = [-math.inf] * (n + 1)
    a[0] = 0.0
    log1p, exp = math.log1p, math.exp
    for i in range(n):
        here = a[i]
        if here == -math.inf:
            continue
        for j in range(i + 1, n + 1):
            p = get(s[i:j], 0.0)
            if p is None:
                continue
            if p == 0.0:
                break
            c, old = here + p, a[j]
            if old == -math.inf:
                a[j] = c
            elif c > old:
                a[j] = c + log1p(exp(old - c))
            else:
                a[j] = old + log1p(exp(c - old))
    return a[n]


def both_forward(word: bytes, table: dict[bytes, tuple[float, float] | None]) -> tuple[float, float]:
    """The same by two scores of each piece at once."""
    s = b" " + word
    n, get = len(s), table.get
    a, c = [-math.inf] * (n + 1), [-math.inf] * (n + 1)
    a[0] = c[0] = 0.0
    log1p, exp = math.log1p, math.exp
    for i in range(n):
        one, two = a[i], c[i]
        if one == -math.inf:
            continue
        for j in range(i + 1, n + 1):
            p = get(s[i:j], 0)
            if p is None:
                continue
            if p == 0:
                break
            x, y, old = one + p[0], two + p[1], a[j]
            if old == -math.inf:
                a[j], c[j] = x, y
            else:
                a[j] = x + log1p(exp(old - x)) if x > old else old + log1p(exp(x - old))
                old = c[j]
                c[j] = y + log1p(exp(old - y)) if y > old else old + log1p(exp(y - old))
    return a[n], c[n]


def expected(word: bytes, times: int, table: dict[bytes, float | None], into: dict[bytes, float]) -> None:
    """Adds how often each piece is expected in the word's segmentations, times over."""
    s = b" " + word
    n, get = len(s), table.get
    edges: list[tuple[int, int, bytes, float]] = []
    a = [-math.inf] * (n + 1)
    a[0] = 0.0
    log1p, exp = math.log1p, math.exp
    for i in range(n):
        here = a[i]
        if here == -math.inf:
            continue
        for j in range(i + 1, n + 1):
            piece = s[i:j]
            p = get(piece, 0.0)
            if p is None:
                continue
            if p == 0.0:
                break
            edges.append((i, j, piece, p))
            c, old = here + p, a[j]
            a[j] = c if old == -math.inf else c + log1p(exp(old - c)) if c > old else old + log1p(exp(c - old))
    whole = a[n]
    if whole == -math.inf:
        return
    share = [0.0] * (n + 1)  # of all segmentations' weight, what passes a place
    share[n] = 1.0
    for i, j, piece, p in reversed(edges):
        if share[j]:
            part = share[j] * exp(a[i] + p - a[j])
            share[i] += part
            into[piece] = into.get(piece, 0.0) + times * part


@dataclass(frozen=True)
class LatticeModel:
    """table: pieces and their prefixes, with fitted and own scores; stop: natural logarithm of a word's stop; unseen:
    weight of the pieces."""

    table: dict[bytes, tuple[float, float] | None]
    stop: float
    unseen: float
    train: int

    def word(self, word: bytes, c: int) -> tuple[float, float]:
        """Natural logarithms of the probability of a word, or of END, that training holds c times, and of the word by
        the lattice and the vocabulary's scores alone (1 for END)."""
        own = math.log(c / self.train * (1 - self.unseen)) if c else -math.inf
        if word == END:
            return own, 0.0
        pieces, plain = both_forward(word, self.table)
        pieces += self.stop + math.log(self.unseen)
        return (max(own, pieces) + math.log1p(math.exp(-abs(own - pieces))) if c else pieces), plain


def _counted(batches):
    """(word, in training, in all), summed over as many rows as fit."""

    def flush(train, rest):
        words = list(train.keys() | rest.keys())
        for k in range(0, len(words), 50_000):
            some = words[k : k + 50_000]
            yield pa.RecordBatch.from_arrays([pa.array(some, pa.binary()), pa.array([train[w] for w in some], pa.int64()), pa.array([train[w] + rest[w] for w in some], pa.int64())], names=["word", "c", "c_all"])

    train, rest = Counter(), Counter()
    for b in slices(batches):
        for text, trains in zip(b.column(1).to_pylist(), b.column(2).to_pylist(), strict=True):
            own = train if trains else rest
            own.update(text.lower().split())
            own[END] += 1
            if len(train) + len(rest) > 400_000:
                yield from flush(train, rest)
                train, rest = Counter(), Counter()
    yield from flush(train, rest)


def fit(words: DataFrame, path: str, train: int, once: int, smoothing: float = 0.01) -> LatticeModel:
    """words: (word, c, c_all); train: all training tokens; once: how many words they hold once. One round of expectation
    from the vocabulary's scores; ``smoothing`` occurrences are shared out over all pieces by those scores for each one
    counted, so no piece gets zero."""
    scores = unigram_scores(path)
    table = with_prefixes(scores)
    shared = words.sparkSession.sparkContext.broadcast(table)  # the vocabulary's size, whatever the corpus

    def run(batches):
        into: dict[bytes, float] = {}
        stops = 0
        for b in batches:
            for w in b.column(0).to_pylist():
                if w != END:
                    expected(w, 1, shared.value, into)
                    stops += 1
        into[END] = float(stops)
        yield pa.RecordBatch.from_arrays([pa.array(list(into), pa.binary()), pa.array(list(into.values()), pa.float64())], names=["piece", "n"])

    rows = words.where("c > 0").select("word").mapInArrow(run, "piece binary, n double").groupBy("piece").agg(F.sum("n").alias("n")).collect()  # a row for each piece
    found = {bytes(r.piece): r.n for r in rows}
    stops = found.pop(END, 0.0) + 0.5
    total = math.fsum(found.values())
    extra = smoothing * max(total, 1.0)
    whole = math.log(total + extra + stops)
    model = {b: math.log(found.get(b, 0.0) + extra * math.exp(p)) - whole for b, p in scores.items()}
    shared.unpersist()
    unseen = (once + 0.5) / (train + 1)
    both = {b: None if p is None else (p, scores[b]) for b, p in with_prefixes(model).items()}
    return LatticeModel(both, math.log(stops) - whole, unseen, max(train, 1))


DDL = "rid long, doc_id long, held_out boolean, n_tokens long, n_known long, base double, lattice double, plain double, word binary, n long"


def score_documents(docs: DataFrame, path: str, held_out=None, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Per row: doc_id, held_out, n_tokens, n_known, train_tokens, base_score, score, lattice_score (all three in log10;
    the last by the vocabulary's scores alone), n_frequent (tokens resolved without a shuffle).

    path: a byte-level vocabulary file. held_out: a column; by default crc32 of the id's digits mod 5 is 1. A null text
    is empty: the end alone. A row with a null id counts as training. Rows that repeat an id each count and each get a
    result. An empty table gives no rows; other columns are not read. Without training tokens, known counts are zero
    and probabilities come from the smoothing alone.
    """
    spark = docs.sparkSession
    if held_out is None:
        held_out = F.crc32(F.col(id_col).cast("long").cast("string").cast("binary")) % 5 == 1
    rows = documents(docs, id_col, text_col, held=F.coalesce(held_out, F.lit(False)))
    counts = rows.select("doc_id", "text", (~F.col("held")).alias("trains")).mapInArrow(_counted, "word binary, c long, c_all long")
    words = materialize(counts.groupBy("word").agg(F.sum("c").alias("c"), F.sum("c_all").alias("c_all")), "words")
    n, v, n_all, once = words.agg(F.coalesce(F.sum("c"), F.lit(0)), F.count_if(F.col("c") > 0), F.coalesce(F.sum("c_all"), F.lit(0)), F.count_if(F.col("c") == 1)).first()
    model = fit(words, path, n, once)
    shared = spark.sparkContext.broadcast(model)
    floor = math.log10(n + 0.5 * (v + 1))

    def scored(batches):
        for b in batches:
            lp = list(map(shared.value.word, b.column(0).to_pylist(), b.column(1).to_pylist()))
            yield pa.RecordBatch.from_arrays([b.column(0), b.column(1), *[pa.array([x[k] for x in lp], pa.float64()) for k in range(2)]], names=["word", "c", "lp", "plain"])

    often = F.col("c_all") * FREQUENT >= n_all
    scores = "word binary, c long, lp double, plain double"
    frequent = words.where(often | (F.col("word") == F.lit(END))).select("word", "c").mapInArrow(scored, scores).collect()  # at most FREQUENT + 1
    known = spark.sparkContext.broadcast({bytes(r.word): (r.c > 0, math.log10(r.c + 0.5) - floor, r.lp / LOG10, r.plain / LOG10) for r in frequent})

    def local(batches):
        """A row for each text, and one for each rare word of it. The former's word is none, so it joins with nothing
        and, being its own, goes to any task."""
        get = known.value.get
        for b in slices(batches, 200):
            out: list[tuple] = []
            for rid, doc_id, text, held in zip(*(c.to_pylist() for c in b.columns), strict=True):
                own = text.lower().split()
                seen = Counter(own)
                seen[END] = 1
                hits, base, lattice, plain = 0, 0.0, 0.0, 0.0
                for w, k in seen.items():
                    f = get(w)
                    if f is None:
                        out.append((rid, None, None, 0, 0, 0.0, 0.0, 0.0, w, k))
                    else:
                        hits += k * f[0]
                        base += k * f[1]
                        lattice += k * f[2]
                        plain += k * f[3]
                out.append((rid, doc_id, held, len(own) + 1, hits, base, lattice, plain, END + rid.to_bytes(8, "little", signed=True), 0))
            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*out, strict=True), kinds, strict=True)], names=names)

    names = [f.split()[0] for f in DDL.split(", ")]
    kinds = [pa.int64(), pa.int64(), pa.bool_(), pa.int64(), pa.int64(), pa.float64(), pa.float64(), pa.float64(), pa.binary(), pa.int64()]
    parts = rows.withColumn("rid", F.monotonically_increasing_id()).select("rid", "doc_id", "text", "held").mapInArrow(local, DDL).withColumnRenamed("plain", "plain_sum")
    rare = words.where(~often).select("word", "c").mapInArrow(scored, scores)
    joined = parts.join(rare, "word", "left")
    rare_base = F.when(F.col("lp").isNotNull(), F.col("n") * (F.log10(F.col("c") + 0.5) - floor)).otherwise(0.0)
    sums = joined.groupBy("rid").agg(
        F.max("doc_id").alias("doc_id"),
        F.bool_or("held_out").alias("held_out"),
        F.sum("n_tokens").alias("n_tokens"),
        F.sum(F.col("n_known") + F.when(F.col("c") > 0, F.col("n")).otherwise(0)).alias("n_known"),
        F.sum(F.col("base") + rare_base).alias("base_score"),
        F.sum(F.col("lattice") + F.coalesce(F.col("n") * F.col("lp") / LOG10, F.lit(0.0))).alias("score"),
        F.sum(F.col("plain_sum") + F.coalesce(F.col("n") * F.col("plain") / LOG10, F.lit(0.0))).alias("lattice_score"),
        F.sum("n").alias("n_rare"),
    )
    return sums.select("doc_id", "held_out", "n_tokens", "n_known", F.lit(int(n)).cast("long").alias("train_tokens"), "base_score", "score", "lattice_score", (F.col("n_tokens") - F.col("n_rare")).alias("n_frequent"))
