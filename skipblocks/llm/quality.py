"""Quality rules by line sequence labelling.

A linear-chain conditional random field labels each line of a text content or boilerplate; Viterbi decoding finds the
best labelling, and the share of words on content lines decides whether the document stays. The field is fitted on a
bounded sample of labelled documents. Labels are of documents, so lines get theirs first: a model of single lines learns
how lines of good and of bad documents differ, and a line takes the label that its own looks give it, as long as a good
document stays mostly content and a bad one mostly boilerplate. So bad documents train the field with their clean lines
as well, and good ones with their repeated lines. Base counts and a base rule are worked out in the same pass.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.types import StructField, StructType

from skipblocks.llm.common import batch, documents, slices

SYMBOLS = b"#*$%&|<>"
SPACES = b" \t\n\v\f\r"
_NO_SYMBOLS = SYMBOLS
_NOT_CHARS = SPACES + bytes(range(0x80, 0xC0))  # white space, and bytes that continue a code point
WINDOW = 8
#: Labelled documents the field is fitted on, at most. Longer ones than so many lines train it by a sample of all lines.
SAMPLE, SAMPLE_LINES = 2000, 64
CONTENT_SHARE = 0.5

N_FEATURES = 16
SCHEMA = pa.schema(
    [("doc_id", pa.int64()), ("n_words", pa.int64()), ("word_chars", pa.int64()), ("n_symbols", pa.int64()), ("n_dup_lines", pa.int64()), ("n_repeat_words", pa.int64()), ("base_failed", pa.bool_()), ("kept", pa.bool_()), ("content_share", pa.float64())]
)
DDL = "doc_id long, n_words long, word_chars long, n_symbols long, n_dup_lines long, n_repeat_words long, base_failed boolean, kept boolean, content_share double"


def repeated_words(words: list[bytes]) -> int:
    """Words that lie in a window of eight words found twice or more."""
    n = len(words) - WINDOW + 1
    if n < 2:
        return 0
    h = np.fromiter(map(hash, words), np.int64, len(words)).view(np.uint64)
    mix = np.zeros(n, np.uint64)
    for k in range(WINDOW):
        mix = mix * np.uint64(0x9E3779B97F4A7C15) + (h[k : k + n] ^ (h[k : k + n] >> np.uint64(29)))
    ordered = np.sort(mix)
    if not (ordered[1:] == ordered[:-1]).any():
        return 0
    twice = np.isin(mix, ordered[1:][ordered[1:] == ordered[:-1]])
    seen: dict[tuple, int] = {}
    for k in np.flatnonzero(twice).tolist():  # equal hashes are not enough
        own = tuple(words[k : k + WINDOW])
        seen[own] = seen.get(own, 0) + 1
    cover = np.zeros(len(words) + 1, np.int64)
    for k in np.flatnonzero(twice).tolist():
        if seen[tuple(words[k : k + WINDOW])] > 1:
            cover[k] += 1
            cover[k + WINDOW] -= 1
    return int((np.cumsum(cover) > 0).sum())


def base_counts(text: bytes, words: list[bytes]) -> tuple[int, int, int, int]:
    chars = len(text.translate(None, _NOT_CHARS))
    symbols = len(text) - len(text.translate(None, _NO_SYMBOLS))
    lines = [line for line in text.split(b"\n") if line.strip(SPACES)]
    return chars, symbols, len(lines) - len(set(lines)), repeated_words(words)


def line_features(text: bytes) -> tuple[np.ndarray, np.ndarray]:
    """(lines with words, features) of 0 and 1, and the words of each such line."""
    rows, sizes, seen = [], [], set()
    for line in text.split(b"\n"):
        words = line.split()
        n = len(words)
        if not n:
            continue
        symbols = len(line) - len(line.translate(None, _NO_SYMBOLS))
        caps = sum(map(bytes.isupper, words))
        distinct = len(set(words))
        digits = len(line) - len(line.translate(None, b"0123456789"))
        loud = line.count(b"!")
        short = sum(len(w) <= 3 for w in words)
        letters = len(line) - line.count(b" ")
        rows.append(
            (1, symbols > 0.1 * n, symbols > 0.4 * n, caps > 0.3 * n, caps > 0.7 * n, n >= 8 and distinct < 0.6 * n, n >= 8 and distinct < 0.3 * n, line.count(b"|") > 0.25 * n,
             loud > 0.3 * n, words[-1][-1:] in b".!?", short > 0.15 * n, n < 4, digits > 0.1 * letters, line in seen, letters > 11 * n, n >= 60)
        )
        seen.add(line)
        sizes.append(n)
    return np.array(rows, np.float64).reshape(-1, N_FEATURES), np.array(sizes, np.int64)


def sampled_lines(features: np.ndarray, lines: int) -> np.ndarray:
    """At most so many lines' features, in order: the whole text's, or those whose numbers hash lowest."""
    if len(features) <= lines:
        return features
    h = np.arange(1, len(features) + 1, dtype=np.uint64) * np.uint64(0x9E3779B97F4A7C15)
    h = (h ^ (h >> np.uint64(29))) * np.uint64(0xBF58476D1CE4E5B9)
    return features[np.sort(np.argsort(h ^ (h >> np.uint64(32)), kind="stable")[:lines])]


@dataclass(frozen=True)
class LineField:
    """weights: features by label (0 boilerplate, 1 content); steps: from label to label."""

    weights: np.ndarray
    steps: np.ndarray

    def viterbi(self, features: np.ndarray) -> np.ndarray:
        """The best labels of a sequence; at a tie content."""
        scores = features @ self.weights
        n = len(scores)
        best, back = scores[0] if n else None, np.zeros((n, 2), np.int64)
        for k in range(1, n):
            through = best[:, None] + self.steps
            back[k] = np.where(through[1] >= through[0], 1, 0)
            best = through.max(axis=0) + scores[k]
        labels = np.zeros(n, np.int64)
        if n:
            labels[-1] = int(best[1] >= best[0])
            for k in range(n - 1, 0, -1):
                labels[k - 1] = back[k, labels[k]]
        return labels

    def content_share(self, text: bytes) -> float:
        features, sizes = line_features(text)
        return float((sizes * self.viterbi(features)).sum() / sizes.sum()) if len(sizes) else 0.0


def line_model(features: list[np.ndarray], labels: np.ndarray, rounds: int = 200, rate: float = 0.5, shrink: float = 1e-4) -> np.ndarray:
    """Weights of a logistic model of single lines, each with its document's label; documents of a class weigh alike."""
    x = np.concatenate(features)
    sizes = np.array([len(f) for f in features])
    owner = np.repeat(np.arange(len(features)), sizes)
    truth = labels[owner]
    share = np.bincount(labels, minlength=2) / len(labels)
    weight = ((0.5 / share)[labels] / sizes)[owner] / len(labels)
    w, g = np.zeros(x.shape[1]), np.full(x.shape[1], 1e-8)
    for _ in range(rounds):
        step = x.T @ ((truth - 1 / (1 + np.exp(-x @ w))) * weight) - shrink * w
        g += step**2
        w += rate * step / np.sqrt(g)
    return w


def line_labels(scores: np.ndarray, label: int) -> np.ndarray:
    """Labels of a document's lines by their scores (positive: content). Half of a good document's lines at least are
    content, of a bad one's boilerplate: those that look it most."""
    own = (scores >= 0).astype(np.int64)
    half = -(-len(scores) // 2)
    if (own == label).sum() < half:
        order = np.argsort(-scores if label else scores, kind="stable")
        own[order[:half]] = label
    return own


def label_lines(sequences: list[tuple[np.ndarray, int]]) -> list[tuple[np.ndarray, np.ndarray]]:
    """From documents' lines and labels to lines with labels of their own. Of one class only: none."""
    sequences = [s for s in sequences if len(s[0])]
    if len({y for _, y in sequences}) < 2:
        return []
    w = line_model([x for x, _ in sequences], np.array([y for _, y in sequences]))
    return [(x, line_labels(x @ w, y)) for x, y in sequences]


def fit(sequences: list[tuple[np.ndarray, np.ndarray]], rounds: int = 60, rate: float = 0.5, shrink: float = 1e-3) -> LineField:
    """Maximum conditional likelihood of lines' labels by gradient steps over padded sequences; classes of lines weigh
    alike. No sequences, or labels of one class only: a field that calls every line content."""
    sequences = [s for s in sequences if len(s[0])]
    if len({int(y) for _, own in sequences for y in own}) < 2:
        w = np.zeros((N_FEATURES, 2))
        w[0] = (-1.0, 1.0)
        return LineField(w, np.zeros((2, 2)))
    n, longest = len(sequences), max(len(x) for x, _ in sequences)
    x, on, y = np.zeros((n, longest, N_FEATURES)), np.zeros((n, longest), bool), np.zeros((n, longest), np.int64)
    for k, (f, own) in enumerate(sequences):
        x[k, : len(f)], on[k, : len(f)], y[k, : len(f)] = f, True, own
    # A document weighs alike however long it is, and more the rarer the labels of its lines.
    share = np.array([((y == label) & on).sum() / on.sum() for label in (0, 1)])
    weight = ((0.5 / share)[y] * on).sum(1) / np.maximum(on.sum(1), 1) ** 2
    truth = np.eye(2)[y] * on[..., None]
    w, s = np.zeros((N_FEATURES, 2)), np.zeros((2, 2))
    gw, gs = np.full_like(w, 1e-8), np.full_like(s, 1e-8)
    add = lambda a, axis: np.logaddexp.reduce(a, axis=axis)
    for _ in range(rounds):
        e = (x @ w) * on[..., None]
        ahead, behind = np.zeros((n, longest, 2)), np.zeros((n, longest, 2))
        ahead[:, 0] = e[:, 0]
        for t in range(1, longest):
            step = add(ahead[:, t - 1, :, None] + s, 1) + e[:, t]
            ahead[:, t] = np.where(on[:, t, None], step, ahead[:, t - 1])
        for t in range(longest - 2, -1, -1):
            step = add(s + (e[:, t + 1] + behind[:, t + 1])[:, None, :], 2)
            behind[:, t] = np.where(on[:, t + 1, None], step, 0.0)
        total = add(ahead[:, -1], 1)
        at = np.exp(ahead + behind - total[:, None, None]) * on[..., None]
        pair = np.exp(ahead[:, :-1, :, None] + s + (e + behind)[:, 1:, None, :] - total[:, None, None, None]) * on[:, 1:, None, None]
        dw = np.einsum("ntf,ntl,n->fl", x, truth - at, weight) / n - shrink * w
        same = truth[:, :-1, :, None] * truth[:, 1:, None, :] - pair
        ds = np.einsum("ntab,n->ab", same, weight) / n - shrink * s
        gw, gs = gw + dw**2, gs + ds**2
        w, s = w + rate * dw / np.sqrt(gw), s + rate * ds / np.sqrt(gs)
    return LineField(w, s)


def fit_on_labels(docs: DataFrame, labels: DataFrame, sample: int = SAMPLE, lines: int = SAMPLE_LINES, id_col: str = "doc_id", text_col: str = "text", label_col: str = "quality") -> LineField:
    """Fits the field on labelled documents, those with the smallest hashes of their ids, at most ``sample`` ids and, where
    ids repeat, twice as many rows, those with the smallest hashes of id and features. Of each at most ``lines`` lines,
    taken by hash from the whole text. Labels that are null or neither 0 nor 1, and rows without an id, train nothing; an
    id that is labelled both ways is good; without labels of both kinds every line counts as content."""
    marked = labels.select(F.col("doc_id").cast("long").alias("doc_id"), F.col(label_col).cast("int").alias("y")).where("doc_id is not null and y in (0, 1)")
    some = marked.groupBy("doc_id").agg(F.max("y").alias("y")).orderBy(F.xxhash64("doc_id"), "doc_id").limit(sample)

    def features(batches):
        for b in slices(batches):
            x = [sampled_lines(line_features(t)[0], lines) for t in b.column(1).to_pylist()]
            yield pa.RecordBatch.from_arrays([b.column(0), b.column(2), pa.array([f.astype(np.uint8).tobytes() for f in x], pa.binary())], names=["doc_id", "y", "x"])

    joined = documents(docs, id_col, text_col).join(F.broadcast(some), "doc_id").select("doc_id", "text", "y")
    found = joined.mapInArrow(features, "doc_id long, y int, x binary")
    rows = found.orderBy(F.xxhash64("doc_id", "x"), "doc_id", "x").limit(2 * sample).collect()  # bounded: sample x lines x features bytes
    return fit(label_lines([(np.frombuffer(r.x, np.uint8).reshape(-1, N_FEATURES).astype(np.float64), r.y) for r in sorted(rows, key=lambda r: (r.doc_id, r.x))]))


def score_quality(docs: DataFrame, field: LineField, share: float = CONTENT_SHARE, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Per row: doc_id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, base_failed, kept, content_share.

    A null text has no words and fails the base rule; a null id stays null; repeated rows each give a row; an empty
    table gives none; other columns are not read. A document stays if it passes the base rule and at least ``share`` of
    its words are on content lines; at a tie it stays.
    """

    def run(batches):
        for b in slices(batches):
            rows = []
            for doc_id, text in zip(b.column(0).to_pylist(), b.column(1).to_pylist(), strict=True):
                words = text.split()
                chars, symbols, dup, repeat = base_counts(text, words)
                failed = len(words) < 20 or 100 * repeat > 30 * len(words)
                own = field.content_share(text)
                rows.append((doc_id, len(words), chars, symbols, dup, repeat, failed, not failed and own >= share, own))
            if rows:
                yield batch(SCHEMA, **dict(zip(SCHEMA.names, zip(*rows, strict=True), strict=True)))

    return documents(docs, id_col, text_col).mapInArrow(run, DDL)


def keep_documents(docs: DataFrame, field: LineField, share: float = CONTENT_SHARE, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """The rows of docs, all columns, that score_quality keeps; decided row by row, so no join is needed. A null text goes,
    rows with a null id and repeated rows are judged like any others, an empty table gives none, columns may have any
    names."""
    columns = docs.columns
    numbered = [f"c{k}" for k in range(len(columns))]

    def run(batches):
        for b in slices(batches):
            texts = b.column(b.num_columns - 1).to_pylist()
            keep = []
            for text in texts:
                words = text.split()
                repeat = repeated_words(words)
                failed = len(words) < 20 or 100 * repeat > 30 * len(words)
                keep.append(not failed and field.content_share(text) >= share)
            yield pa.RecordBatch.from_arrays([b.column(k).filter(pa.array(keep, pa.bool_())) for k in range(len(columns))], names=numbered)

    # Columns go by number, so that no name can clash or be read as a path; the text's bytes go last.
    schema = StructType([StructField(n, f.dataType, f.nullable) for n, f in zip(numbered, docs.schema, strict=True)])
    text = F.col(numbered[columns.index(text_col)]).cast("string").cast("binary")
    rows = docs.toDF(*numbered).withColumn("bytes", F.coalesce(text, F.lit(b"")))
    return rows.mapInArrow(run, schema).toDF(*columns)
