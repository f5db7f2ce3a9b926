"""Bottom-up clustering of distinct vectors into blocks of balanced size.

Start from a cluster for each vector; again and again join the two open clusters whose union loses least skippable
weight. A cluster with ``min_rows`` rows is closed. Ties: fewer rows together, then the smallest vectors held.
Both engines make exactly these choices: ``heap`` keeps every pair; ``nearest`` keeps each cluster's best partner, in
memory linear in the number of vectors. Work depends on distinct vectors alone, never on rows.
"""

from __future__ import annotations

import heapq
from collections.abc import Sequence
from dataclasses import dataclass

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from skipblocks.features import to_int, to_words
from skipblocks.objective import merge_delta
from skipblocks.reduction import joined_vectors, mask_to_limit


#: Vectors that a partition is clustered from, at most; the published bound on what to expect.
MOST_VECTORS = 10_000


@dataclass
class Cluster:
    members: list[int]  # places of vectors
    union: int
    rows: int
    name: int  # smallest vector held


def heap_blocks(vectors: Sequence[int], counts: Sequence[int], weights: Sequence[int], min_rows: int, blocks: int | None = None) -> list[Cluster]:
    """Every pair in a heap, those of joined clusters dropped when met. blocks: stop at so many, without a size."""
    live = {k: Cluster([k], v, n, v) for k, (v, n) in enumerate(zip(vectors, counts, strict=True))}
    done = [live.pop(k) for k in list(live) if blocks is None and live[k].rows >= min_rows]

    def entry(i: int, j: int):
        a, b = live[i], live[j]
        return (-merge_delta((a.union, a.rows), (b.union, b.rows), weights), a.rows + b.rows, min(a.name, b.name), max(a.name, b.name), i, j)

    heap = [entry(i, j) for i in live for j in live if i < j]
    heapq.heapify(heap)
    fresh = len(vectors)
    while len(live) > (blocks or 1):
        *_, i, j = heapq.heappop(heap)
        if i not in live or j not in live:
            continue
        a, b = live.pop(i), live.pop(j)
        c = Cluster(a.members + b.members, a.union | b.union, a.rows + b.rows, min(a.name, b.name))
        if blocks is None and c.rows >= min_rows:
            done.append(c)
            continue
        live[fresh] = c
        for k in live:
            if k != fresh:
                heapq.heappush(heap, entry(k, fresh))
        fresh += 1
    return done + list(live.values())


def _first(keys: Sequence[np.ndarray], places: np.ndarray) -> int:
    """Of some places, the one with the smallest keys in turn."""
    for key in keys:
        if len(places) == 1:
            break
        own = key[places]
        places = places[own == own.min()]
    return int(places[0])


def nearest_blocks(vectors: Sequence[int], counts: Sequence[int], weights: Sequence[int], min_rows: int, blocks: int | None = None) -> list[Cluster]:
    """Each open cluster knows its best partner. Once that is gone, what it cost stays as a bound from below, and the
    cluster looks again only if no other cluster has a better partner or bound. The weight that two vectors share is a
    product of matrices; open clusters stand in the first ``live`` places, without gaps."""
    n = len(vectors)
    if not n:
        return []
    w = np.array(list(weights) or [0], np.float64)
    bytes_each = -(-max(len(w), max(vectors).bit_length()) // 8)
    packed = np.frombuffer(b"".join(v.to_bytes(bytes_each, "little") for v in vectors), np.uint8).reshape(n, -1)
    kind = np.float32 if w.sum() < 1 << 24 else np.float64  # both hold the summed weights exactly
    has = np.unpackbits(packed, axis=1, bitorder="little")[:, : len(w)].astype(kind)
    heavy = has * w.astype(kind)
    weight = has @ w
    rows = np.array(counts, np.float64)
    order = sorted(range(n), key=lambda k: vectors[k])
    name = np.empty(n, np.int64)  # rank of the smallest vector held
    name[order] = np.arange(n)
    ident, place = np.arange(n), np.arange(n)  # whose place it is, and where each one stands
    cost, total, low, high, mate, stale = np.full(n, np.inf), np.full(n, np.inf), np.zeros(n, np.int64), np.zeros(n, np.int64), np.full(n, -1), np.zeros(n, bool)
    columns = (has, heavy, weight, rows, name, ident, cost, total, low, high, mate, stale)
    members = [[k] for k in range(n)]
    done: list[int] = []
    live = n

    def against(i: int) -> np.ndarray:
        shared = heavy[:live] @ has[i]
        c = rows[i] * (weight[:live] - shared) + rows[:live] * (weight[i] - shared)
        c[i] = np.inf
        return c

    def look(i: int, c: np.ndarray) -> None:
        j = _first((rows, name), np.flatnonzero(c == c.min()))
        cost[i], total[i], low[i], high[i] = c[j], rows[i] + rows[j], min(name[i], name[j]), max(name[i], name[j])
        mate[i], stale[i] = ident[j], False

    def leave(k: int) -> None:
        nonlocal live
        live -= 1
        if k != live:
            for column in columns:
                column[k] = column[live]
            place[ident[k]] = k

    if blocks is None:
        done = np.flatnonzero(rows >= min_rows).tolist()
        for k in done:
            leave(int(place[k]))
    if live > (blocks or 1):
        for i in range(live):
            look(i, against(i))
    while live > (blocks or 1):
        i = _first((total, low, high), np.flatnonzero(cost[:live] == cost[:live].min()))
        if stale[i]:
            look(i, against(i))
            continue
        i, j = sorted((i, int(place[mate[i]])), key=lambda k: ident[k])
        kept, gone = int(ident[i]), int(ident[j])
        np.maximum(has[i], has[j], out=has[i])
        heavy[i] = has[i] * w
        weight[i] = has[i] @ w
        rows[i] += rows[j]
        name[i] = min(name[i], name[j])
        members[kept] += members[gone]
        leave(j)
        i = int(place[kept])
        if blocks is None and rows[i] >= min_rows:
            done.append(kept)
            leave(i)
            stale[:live] |= (mate[:live] == kept) | (mate[:live] == gone)
        elif live > 1:
            stale[:live] |= (mate[:live] == kept) | (mate[:live] == gone)
            c = against(i)
            even = np.flatnonzero(c == cost[:live])
            even = even[even != i]
            sums, lows, highs = rows[i] + rows[even], np.minimum(name[i], name[even]), np.maximum(name[i], name[even])
            closer = (sums < total[even]) | ((sums == total[even]) & ((lows < low[even]) | ((lows == low[even]) & (highs < high[even]))))
            take = np.flatnonzero(c < cost[:live])
            take = np.concatenate([take[take != i], even[closer]])
            cost[take], total[take], low[take], high[take] = c[take], rows[i] + rows[take], np.minimum(name[i], name[take]), np.maximum(name[i], name[take])
            mate[take], stale[take] = kept, False
            look(i, c)
    out = []
    for k in done + sorted(ident[:live].tolist()):
        own = [vectors[v] for v in members[k]]
        u = 0
        for v in own:
            u |= v
        out.append(Cluster(members[k], u, sum(counts[v] for v in members[k]), min(own)))
    return out


ENGINES = {"nearest": nearest_blocks, "heap": heap_blocks}


def _assign(pdf: pd.DataFrame, clusters: list[Cluster], words: bool, n_features: int) -> pd.DataFrame:
    rows = []
    for no, c in enumerate(sorted(clusters, key=lambda c: c.name)):
        union = to_words(c.union, n_features) if words else c.union
        rows += [(pdf["part_key"].iloc[0], pdf["fv"].iloc[k], no, union, c.rows) for k in c.members]
    return pd.DataFrame(rows, columns=["part_key", "fv", "block_no", "union_vec", "block_rows"])


def _schema(words: bool) -> str:
    kind = "array<long>" if words else "long"
    return f"part_key string, fv {kind}, block_no int, union_vec {kind}, block_rows long"


def _grouped(counts: DataFrame, make, n_features: int) -> DataFrame:
    """A coarse partition's distinct vectors are one group: their number is bounded by features, not by rows."""
    words = dict(counts.dtypes)["fv"] != "bigint"

    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        pdf = pdf.assign(_v=[to_int(list(v) if words else int(v)) for v in pdf["fv"]]).sort_values("_v").reset_index(drop=True)
        return _assign(pdf, make([int(v) for v in pdf["_v"]], [int(n) for n in pdf["n"]]), words, n_features)

    return counts.groupBy("part_key").applyInPandas(run, _schema(words))


def _fold(clusters: list[Cluster], weights: Sequence[int], min_rows: int) -> list[Cluster]:
    small = [c for c in clusters if c.rows < min_rows]
    full = [c for c in clusters if c.rows >= min_rows]
    if not full:
        return clusters
    for c in small:
        to = min(full, key=lambda b: (-merge_delta((c.union, c.rows), (b.union, b.rows), weights), b.rows, b.name))
        to.members, to.union, to.rows, to.name = to.members + c.members, to.union | c.union, to.rows + c.rows, min(to.name, c.name)
    return full


def bottom_up(counts: DataFrame, weights: Sequence[int], min_rows: int, engine: str = "nearest", fold_leftover: bool = False, most_vectors: int | None = MOST_VECTORS) -> DataFrame:
    """counts: (part_key, fv, n). Gives (part_key, fv, block_no, union_vec, block_rows); partitions go in parallel. Where a
    partition has more vectors than ``most_vectors``, those that differ only in the lightest features start as one."""
    weights = tuple(weights)

    def make(vectors, n):
        found = ENGINES[engine](vectors, n, weights, min_rows)
        return _fold(found, weights, min_rows) if fold_leftover else found

    most = counts.groupBy("part_key").agg(F.count("*").alias("n")).agg(F.max("n")).first()[0] or 0
    if most_vectors is None or most <= most_vectors:
        return _grouped(counts, make, len(weights))
    started = mask_to_limit(counts, weights, most_vectors)
    starts = started.groupBy("part_key", "start").agg(joined_vectors(started, "fv").alias("fv"), F.sum("n").cast("long").alias("n"))
    # Two starts may have one union; they are clustered as one vector.
    made = _grouped(starts.groupBy("part_key", "fv").agg(F.sum("n").cast("long").alias("n")), make, len(weights))
    named = starts.select("part_key", "start", F.col("fv").alias("union")).join(made.withColumnRenamed("fv", "union"), ["part_key", "union"])
    return started.select("part_key", "start", "fv").join(named.drop("union"), ["part_key", "start"]).select("part_key", "fv", "block_no", "union_vec", "block_rows")


def k_way(counts: DataFrame, weights: Sequence[int], k: int, engine: str = "nearest") -> DataFrame:
    """The same without balance: joins until k blocks of a partition are left."""
    weights = tuple(weights)
    return _grouped(counts, lambda vectors, n: ENGINES[engine](vectors, n, weights, 0, blocks=k), len(weights))


def random_blocks(counts: DataFrame, min_rows: int, seed: int = 42) -> DataFrame:
    """Vectors in random order, cut into blocks that reach the size."""

    def make(vectors, n):
        order = np.random.default_rng(seed).permutation(len(vectors)).tolist()
        return _cut(vectors, n, order, min_rows)

    return _grouped(counts, make, 63)


def _cut(vectors, n, order, min_rows) -> list[Cluster]:
    out, own = [], Cluster([], 0, 0, 0)
    for k in order:
        own = Cluster([*own.members, k], own.union | vectors[k], own.rows + n[k], min(own.name, vectors[k]) if own.members else vectors[k])
        if own.rows >= min_rows:
            out.append(own)
            own = Cluster([], 0, 0, 0)
    return out + [own] * bool(own.members)


def kmeans_blocks(counts: DataFrame, n_features: int, min_rows: int, seed: int = 42, rounds: int = 10) -> DataFrame:
    """Distance-based clustering on the bits, weighted by rows; as many centres as blocks of the size fit."""

    def make(vectors, n):
        x = np.array([[v >> k & 1 for k in range(n_features)] for v in vectors], float)
        w = np.array(n, float)
        k = max(1, min(len(vectors), int(w.sum() // max(min_rows, 1))))
        draw = np.random.default_rng(seed)
        centres = x[draw.choice(len(x), k, replace=False)]
        for _ in range(rounds):
            near = ((x[:, None, :] - centres[None]) ** 2).sum(2).argmin(1)
            for c in range(k):
                if (near == c).any():
                    centres[c] = np.average(x[near == c], axis=0, weights=w[near == c])
        out = []
        for c in range(k):
            own = np.flatnonzero(near == c).tolist()
            if own:
                u = 0
                for i in own:
                    u |= vectors[i]
                out.append(Cluster(own, u, sum(n[i] for i in own), min(vectors[i] for i in own)))
        return out

    return _grouped(counts, make, n_features)


def blocks_of(assignment: DataFrame) -> DataFrame:
    """(part_key, block_no, union_vec, n_rows, n_vectors, first_vec) of an assignment."""
    return assignment.groupBy("part_key", "block_no").agg(F.first("union_vec").alias("union_vec"), F.first("block_rows").alias("n_rows"), F.count("*").alias("n_vectors"), F.min("fv").alias("first_vec"))
