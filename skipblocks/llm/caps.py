"""Embedding near-duplicates by spherical-cap filters over structured random product codes.

A filter is a direction, put together from one random unit vector for each block of a randomly turned space; a vector
lies in the filters whose direction it exceeds a threshold on. They are found by list decoding: partial sums over the
blocks are followed only while the best completion still reaches the threshold. Near vectors share a filter almost
surely, others seldom. Vectors that share label and filter are compared in full, in double precision.

The code grows with the table: so many directions a block that filters keep pace with vectors and chance meetings in
them stay in proportion to the vectors. Its threshold follows from the distribution of the sums, found by convolution.

Equal vectors are folded into one with a count before anything else. Only filters with two vectors or more carry
vectors on. A filter with many is cut into tiles, and pairs of tiles are compared by tasks of their own; a pair that
shares several filters counts in the smallest one.
"""

from __future__ import annotations

from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from skipblocks.llm.common import materialize
from skipblocks.llm.graph import Forest, components

THRESHOLD = 0.98
#: Filters of a vector, on average over random directions, and at least.
EXPECTED, LEAST = 40, 12
#: Blocks of the code, and directions in each, at least; past the other number a block is added.
BLOCKS, DIRECTIONS, MOST_DIRECTIONS = 3, 64, 256
#: Bins of a block's scores for the threshold.
BINS = 4096
TILE = 512
SEED = 7


class ProductCode:
    def __init__(self, dims: int, blocks: int = BLOCKS, directions: int = DIRECTIONS, expected: int = EXPECTED, least: int = LEAST, seed: int = SEED):
        draw = np.random.default_rng([seed, dims])
        self.blocks, self.directions, self.least = min(blocks, dims), directions, least
        self.turn = np.linalg.qr(draw.standard_normal((dims, dims)))[0]
        self.cuts = np.linspace(0, dims, self.blocks + 1).astype(int)
        self.books = []
        for lo, hi in zip(self.cuts, self.cuts[1:]):
            c = draw.standard_normal((directions, hi - lo))
            self.books.append(c / np.linalg.norm(c, axis=1, keepdims=True))
        self.threshold = self._threshold(draw, dims, expected)

    def _threshold(self, draw, dims: int, expected: int, vectors: int = 100) -> float:
        """What so many of all filters exceed, on average over random vectors: counts of the blocks' scores in bins are
        convolved, which stands for the sums over all combinations."""
        x = draw.standard_normal((vectors, dims))
        scores = self._scores(x / np.linalg.norm(x, axis=1, keepdims=True))
        width = max(float(np.abs(s).max()) for s in scores) * 2 / BINS or 1.0
        total = np.zeros(0)
        for k in range(vectors):
            sums = np.ones(1)
            for s in scores:
                counts = np.bincount((np.floor(s[k] / width) + BINS // 2).astype(int).clip(0, BINS - 1), minlength=BINS).astype(float)
                size = len(sums) + BINS - 1
                sums = np.fft.irfft(np.fft.rfft(sums, size) * np.fft.rfft(counts, size), size)
            total = sums if not len(total) else total + sums
        above = np.cumsum(total[::-1])[::-1] / vectors
        at = int(np.flatnonzero(above >= min(expected, above[0] * (1 - 1e-9)))[-1])
        return (at + 0.5 * self.blocks - self.blocks * (BINS // 2)) * width

    def _scores(self, x: np.ndarray) -> list[np.ndarray]:
        y = x @ self.turn
        return [y[:, lo:hi] @ book.T for (lo, hi), book in zip(zip(self.cuts, self.cuts[1:]), self.books)]

    def decode(self, x: np.ndarray) -> list[np.ndarray]:
        """For each row, a unit vector, the numbers of all filters it exceeds the threshold on; where these are fewer
        than the least, the threshold is lowered for that row until they are not."""
        scores = self._scores(x)
        out = []
        for k in range(len(x)):
            own = [s[k] for s in scores]
            best_rest = np.cumsum([0.0] + [s.max() for s in own[::-1]])[::-1]
            t = self.threshold
            while True:
                sums, codes = np.zeros(1), np.zeros(1, np.int64)
                for b, s in enumerate(own):
                    total = sums[:, None] + s[None, :]
                    i, j = np.nonzero(total + best_rest[b + 1] >= t)
                    sums, codes = total[i, j], codes[i] * self.directions + j
                if len(codes) >= min(self.least, self.directions**self.blocks):
                    break
                t -= 0.02
            out.append(np.sort(codes))
        return out


def code_size(vectors: int, expected: int = EXPECTED, blocks: int = BLOCKS, directions: int = DIRECTIONS) -> tuple[int, int]:
    """Blocks, and directions in each, for so many vectors: half a filter at least for each of their places in filters."""
    wanted = expected * vectors / 2
    while directions**blocks < wanted and (grown := int(np.ceil(wanted ** (1 / blocks)))) > MOST_DIRECTIONS:
        blocks += 1
    return blocks, directions if directions**blocks >= wanted else grown


@lru_cache(8)
def code_for(dims: int, blocks: int, directions: int, expected: int, least: int) -> ProductCode:
    return ProductCode(dims, blocks, directions, expected, least)


def _pairs(threshold: float):
    """Rows of a tile pair come together: side 0 and, unless the tile meets itself, side 1. Gives for each vector how
    many vectors are linked to it here, and links (rep, other) that span what is linked."""

    def run(batches):
        key, held = None, []
        forest, counts = Forest(), {}

        def close():
            if len(held) < 2:
                return
            sides = [[r for r in held if r[4] == s] for s in (0, 1)]
            one = sides[0]
            two = sides[1] or one
            if not one or not two:
                return
            raw1, raw2 = (np.frombuffer(b"".join(r[6] for r in s), np.float64).reshape(len(s), -1) for s in (one, two))
            norm1, norm2 = np.sqrt((raw1 * raw1).sum(1)), np.sqrt((raw2 * raw2).sum(1))
            cos = (raw1 @ raw2.T) / (norm1[:, None] * norm2[None, :])
            f = held[0][1]
            for i, j in zip(*(x.tolist() for x in np.nonzero(cos >= threshold))):
                a, b = one[i], two[j]
                if two is one and i >= j:
                    continue
                shared = np.intersect1d(np.frombuffer(a[7], np.int64), np.frombuffer(b[7], np.int64), assume_unique=True)
                if shared[0] != f:
                    continue
                counts[a[5]] = counts.get(a[5], 0) + b[8]
                counts[b[5]] = counts.get(b[5], 0) + a[8]
                forest.union(a[5], b[5])

        for batch in batches:
            for row in zip(*(c.to_pylist() for c in batch.columns), strict=True):
                if row[:4] != key:
                    close()
                    key, held = row[:4], []
                held.append(row)
            if len(counts) > 200_000:
                yield _found(forest, counts)
                forest, counts = Forest(), {}
        close()
        if counts:
            yield _found(forest, counts)

    return run


def _found(forest: Forest, counts: dict) -> pa.RecordBatch:
    reps = list(counts)
    return pa.RecordBatch.from_arrays([pa.array(reps, pa.int64()), pa.array([counts[r] for r in reps], pa.int64()), pa.array([forest.root(r) for r in reps], pa.int64())], names=["rep", "linked", "root"])


def near_vectors(vectors: DataFrame, threshold: float = THRESHOLD, id_col: str = "vec_id", vector_col: str = "embedding", label_col: str = "label", blocks: int | None = None, directions: int | None = None, expected: int = EXPECTED, least: int = LEAST, tile: int = TILE) -> DataFrame:
    """Per row: vec_id, n_links (other rows linked directly), component_id (smallest id reachable), kept.

    Rows with equal labels, not null, link at a cosine of ``threshold`` or more. A vector that is null, empty, zero or
    holds a null or a number that is not finite links with nothing, nor do vectors of different lengths. A row with a
    null id takes part and counts as a link; its own component is the smallest id that is not null. Repeated rows are
    rows of their own; an empty table gives none; other columns are not read. blocks, directions: the code's, else by the
    number of distinct vectors.
    """
    rows = vectors.select(F.col(id_col).cast("long").alias("vec_id"), F.col(label_col).cast("string").alias("label"), F.col(vector_col).cast("array<double>").alias("x"))
    finite = F.forall("x", lambda v: v.isNotNull() & ~F.isnan(v) & (F.abs(v) < float("inf"))) & F.exists("x", lambda v: v != 0)
    usable = F.col("label").isNotNull() & F.col("x").isNotNull() & F.coalesce(finite, F.lit(False))
    rows = rows.withColumn("x", F.when(usable, F.transform("x", lambda v: v + F.lit(0.0))))
    groups = materialize(rows.where("x is not null").groupBy("label", "x").agg(F.min("vec_id").alias("first_id"), F.count("*").alias("n")).withColumn("rep", F.monotonically_increasing_id()), "vectors")

    if blocks is None or directions is None:
        blocks, directions = code_size(groups.count(), expected)

    def codes(batches):
        for b in batches:
            rep, xs = b.column(0).to_pylist(), b.column(1).to_pylist()
            for dims in sorted({len(x) for x in xs}):
                own = [k for k, x in enumerate(xs) if len(x) == dims]
                code = code_for(dims, blocks, directions, expected, least)
                for lo in range(0, len(own), 1000):
                    some = own[lo : lo + 1000]
                    x = np.array([xs[k] for k in some], np.float64)
                    with np.errstate(over="ignore"):
                        x = x / np.abs(x).max(axis=1, keepdims=True)
                    found = code.decode(x / np.linalg.norm(x, axis=1, keepdims=True))
                    yield pa.RecordBatch.from_arrays([pa.array([rep[k] for k in some], pa.int64()), pa.array([dims] * len(some), pa.int32()), pa.array([f.tolist() for f in found], pa.list_(pa.int64()))], names=["rep", "dims", "filters"])

    decoded = groups.select("rep", "x").mapInArrow(codes, "rep long, dims int, filters array<long>")
    entries = materialize(decoded.join(groups.select("rep", "label"), "rep").select("rep", "label", "dims", F.explode("filters").alias("f")), "filters")
    shared = entries.groupBy("label", "dims", "f").agg(F.count("*").alias("size")).where("size > 1")
    live = entries.join(shared, ["label", "dims", "f"])
    lists = live.groupBy("rep").agg(F.sort_array(F.collect_list(F.struct("f", "size"))).alias("live"))  # bounded by a vector's filters

    def pack(batches):
        for b in batches:
            live = b.column(3).to_pylist()
            yield pa.RecordBatch.from_arrays(
                [b.column(0), b.column(1), b.column(4), pa.array([np.array(x, np.float64).tobytes() for x in b.column(2).to_pylist()], pa.binary()), pa.array([np.array([e["f"] for e in own], np.int64).tobytes() for own in live], pa.binary()), b.column(3)],
                names=["rep", "label", "n", "x", "filters", "live"],
            )

    carried = lists.join(groups, "rep").select("rep", "label", "x", "live", "n").mapInArrow(pack, "rep long, label string, n long, x binary, filters binary, live array<struct<f:long,size:long>>")
    # Vector of tile t meets those of every tile: as side 0 with t and later ones, as side 1 with earlier ones.
    tiles = F.ceil(F.col("e.size") / tile).cast("int")
    dealt = carried.select("rep", "label", "n", "x", "filters", F.explode("live").alias("e")).withColumn("tiles", tiles).withColumn("own", F.pmod(F.xxhash64("rep"), F.col("tiles")).cast("int"))
    dealt = dealt.select("*", F.explode(F.sequence(F.lit(0), F.col("tiles") - 1)).alias("other"))
    keyed = dealt.select(
        F.concat_ws(":", F.octet_length("x"), "label").alias("label"), F.col("e.f").alias("f"), F.least("own", "other").alias("t0"), F.greatest("own", "other").alias("t1"), F.when(F.col("own") > F.col("other"), 1).otherwise(0).alias("side"), "rep", "x", "filters", "n"
    )
    sorted_ = keyed.repartition("label", "f", "t0", "t1").sortWithinPartitions("label", "f", "t0", "t1")
    found = materialize(sorted_.mapInArrow(_pairs(threshold), "rep long, linked long, root long"), "links")
    linked = found.groupBy("rep").agg(F.sum("linked").alias("linked"))
    joined = components(found.select("rep", "root"))
    members = groups.join(linked, "rep", "left").join(joined, groups["rep"] == joined["node"], "left").select("label", "x", "first_id", "n", "linked", F.coalesce("root", "rep").alias("root"))
    lowest = members.groupBy("root").agg(F.min("first_id").alias("component_id"))
    named = members.join(lowest, "root").select(F.col("label").alias("g_label"), F.col("x").alias("g_x"), (F.col("n") - 1 + F.coalesce("linked", F.lit(0))).alias("n_links"), "component_id")
    out = rows.join(named, (rows["label"] == named["g_label"]) & (rows["x"] == named["g_x"]), "left")
    component = F.when(F.col("n_links").isNull(), F.col("vec_id")).otherwise(F.col("component_id"))
    return out.select("vec_id", F.coalesce("n_links", F.lit(0)).cast("long").alias("n_links"), component.alias("component_id"), F.coalesce(F.col("vec_id") == component, F.lit(False)).alias("kept"))
