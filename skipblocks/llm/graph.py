"""Connected components of an edge table, by alternating large-star and small-star rounds.

Edges are first thinned where they lie: each task keeps a spanning forest of what it reads. Then every node's larger
neighbours are tied to its smallest one, and its smaller ones too, until nothing moves. Minima are aggregated before
they are shuffled and the join on a hub's key can be split, so a hub costs no single task its whole neighbourhood.
Edges that are no more than one task keeps when it thins are joined by one task, which ends the rounds.
"""

from __future__ import annotations

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from skipblocks.llm.common import materialize


class Forest:
    """Union-find with the smallest member as root."""

    def __init__(self):
        self.up: dict = {}

    def root(self, x):
        up, top = self.up, x
        while (y := up.get(top, top)) != top:
            top = y
        while x != top:
            up[x], x = top, up.get(x, x)
        return top

    def union(self, a, b) -> None:
        a, b = self.root(a), self.root(b)
        if a != b:
            self.up[max(a, b)] = min(a, b)
            self.up.setdefault(min(a, b), min(a, b))


def _thin(limit: int):
    def run(batches):
        forest = Forest()
        for b in batches:
            for x, y in zip(b.column(0).to_pylist(), b.column(1).to_pylist(), strict=True):
                forest.union(x, y)
            if len(forest.up) > limit:
                yield _stars(forest)
                forest = Forest()
        if forest.up:
            yield _stars(forest)

    return run


def _stars(forest: Forest) -> pa.RecordBatch:
    nodes = [x for x in forest.up if forest.root(x) != x]
    return pa.RecordBatch.from_arrays([pa.array(nodes, pa.int64()), pa.array([forest.root(x) for x in nodes], pa.int64())], names=["u", "v"])


def components(edges: DataFrame, most_rounds: int = 60, thin_nodes: int = 500_000) -> DataFrame:
    """(node, root) for each node that an edge touches; root is the component's smallest node. edges: two columns of
    longs; loops, repeats and both directions are fine; edges with a null are left out. No edges: no rows.

    thin_nodes bounds what a task holds: the nodes of a forest while thinning, and the edges, counted first, of the last task."""
    a, b = edges.columns
    kept = edges.select(F.col(a).cast("long").alias("u"), F.col(b).cast("long").alias("v")).where("u is not null and v is not null and u <> v")
    now = materialize(kept.mapInArrow(_thin(thin_nodes), "u long, v long"), "edges")  # u > v
    seen, left = None, now.count()
    for _ in range(most_rounds):
        if left <= thin_nodes:
            now = materialize(now.coalesce(1).mapInArrow(_thin(2 * thin_nodes), "u long, v long"), "edges")
            break
        both = now.union(now.select("v", "u"))
        low = both.groupBy("u").agg(F.least(F.min("v"), F.first("u")).alias("m"))
        large = both.join(low, "u").where("v > u").select(F.col("v").alias("u"), F.col("m").alias("v")).where("u <> v").distinct()
        down = large.groupBy("u").agg(F.min("v").alias("m"))
        small = large.join(down, "u").select(F.explode(F.array(F.struct(F.col("v").alias("a"), "m"), F.struct(F.col("u").alias("a"), "m"))).alias("e")).select(F.col("e.a").alias("u"), F.col("e.m").alias("v")).where("u <> v").distinct()
        now = materialize(small, "edges")
        mark = now.agg(F.count("*"), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)"))).first()
        if mark == seen:
            break
        seen, left = mark, mark[0]
    else:
        raise RuntimeError("components did not settle")
    return now.groupBy(F.col("u").alias("node")).agg(F.min("v").alias("root")).union(now.select("v", "v").distinct())
