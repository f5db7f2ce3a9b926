"""From a query log to features: augmentation, frequent predicate sets, redundancy, selection."""

from __future__ import annotations

from collections.abc import Sequence
from dataclasses import dataclass

from pyspark.ml.fpm import FPGrowth
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from skipblocks import implication
from skipblocks.features import Feature, FeatureSet
from skipblocks.predicates import Conjunction, Predicate
from skipblocks.storage import written
from skipblocks.workload import Query


@dataclass(frozen=True)
class Candidate:
    gain: int
    items: tuple[int, ...]
    queries: int  # bitmap over the log


class Workload:
    """A log with its vocabulary of predicates in order of text, and the implications between these. Queries with equal
    filters are worked on once and counted as often as they occur."""

    def __init__(self, log: Sequence[Query], exclude_columns: Sequence[str] = ()):
        kept = [(q.query_id, [p for p in q.filter.predicates if not set(p.columns) & set(exclude_columns)]) for q in log]
        self.vocabulary: list[Predicate] = sorted({p for _, ps in kept for p in ps}, key=lambda p: p.text)
        self.number = {p: k for k, p in enumerate(self.vocabulary)}
        self.query_ids = [i for i, _ in kept]
        self.raw = [tuple(sorted(self.number[p] for p in ps)) for _, ps in kept]
        by_column: dict[str, list[int]] = {}
        for k, p in enumerate(self.vocabulary):
            for c in p.columns:
                by_column.setdefault(c, []).append(k)
        self.general = {k: {k} for k in range(len(self.vocabulary))}
        for own in by_column.values():
            for a in own:
                for b in own:
                    if a != b and implication.implies(self.vocabulary[a], self.vocabulary[b]):
                        self.general[a].add(b)

    def augmented(self) -> list[tuple[int, ...]]:
        """Each query with every predicate of the vocabulary that it implies."""
        return [tuple(sorted(set().union(*[self.general[k] for k in items]))) if items else () for items in self.raw]

    def conjunction(self, items: Sequence[int]) -> Conjunction:
        return Conjunction(tuple(self.vocabulary[k] for k in items))

    def text(self, items: Sequence[int]) -> str:
        return " AND ".join(f"({self.vocabulary[k].text})" for k in items)

    def reduced(self, items: Sequence[int]) -> bool:
        """No item is implied by another one; of equivalent items only the first may stand."""
        return not any(a != b and b in self.general[a] and (a not in self.general[b] or a < b) for a in items for b in items)

    def stricter(self, a: Sequence[int], b: Sequence[int]) -> bool:
        return all(any(y in self.general[x] for x in a) for y in b)


def transactions(spark: SparkSession, w: Workload, raw: bool = False) -> DataFrame:
    rows = list(zip(w.query_ids, map(list, w.raw if raw else w.augmented()), strict=True))
    return spark.createDataFrame(rows, "query_id long, items array<int>")


def augment(tx: DataFrame, implies: DataFrame) -> DataFrame:
    """The same by a join: tx (query_id, items), implies (specific_id, general_id)."""
    each = tx.select("query_id", F.explode("items").alias("specific_id"))
    return each.join(implies, "specific_id").groupBy("query_id").agg(F.sort_array(F.collect_set("general_id")).alias("items"))


def mine(w: Workload, min_queries: int, max_len: int | None = None, reduced: bool = True, raw: bool = False) -> dict[tuple[int, ...], int]:
    """Predicate sets that cover ``min_queries`` queries or more, each with the bitmap of these queries; depth first
    over bitmaps, a log being small beside its table. reduced: leave out sets with an item that another implies."""
    bitmap: dict[int, int] = {}
    for q, items in enumerate(w.raw if raw else w.augmented()):
        for k in items:
            bitmap[k] = bitmap.get(k, 0) | 1 << q
    often = sorted(k for k, b in bitmap.items() if b.bit_count() >= min_queries)
    out: dict[tuple[int, ...], int] = {}

    def grow(items: tuple[int, ...], own: int, rest: list[int]) -> None:
        for at, k in enumerate(rest):
            both = own & bitmap[k]
            wider = (*items, k)
            if both.bit_count() < min_queries or (reduced and not w.reduced(wider)):
                continue
            out[wider] = both
            if max_len is None or len(wider) < max_len:
                grow(wider, both, rest[at + 1 :])

    grow((), (1 << len(w.raw)) - 1, often)
    return out


def mine_fpgrowth(tx: DataFrame, min_queries: int) -> DataFrame:
    """(items, freq) by pattern growth, for logs that are large."""
    n = tx.count()
    model = FPGrowth(itemsCol="items", minSupport=(min_queries - 0.5) / max(n, 1), minConfidence=1.0).fit(tx.where(F.size("items") > 0).select("items"))
    return model.freqItemsets.select(F.sort_array("items").alias("items"), F.col("freq").cast("long").alias("freq")).where(F.col("freq") >= min_queries)


def mine_levelwise(tx: DataFrame, min_queries: int, max_len: int | None = None) -> DataFrame:
    """(items, freq) level by level, until no set of a level is frequent: sets of a query are joined with its later items,
    then counted."""
    each = tx.select("query_id", F.explode("items").alias("item"))
    level, out, length = each.select("query_id", F.array("item").alias("items")), None, 0
    while max_len is None or length < max_len:
        counts = written(level.groupBy("items").agg(F.count("*").alias("freq")).where(F.col("freq") >= min_queries), "level")
        out, length = counts if out is None else out.union(counts), length + 1
        if counts.isEmpty():
            break
        if length == 1:
            each = each.join(counts.select(F.col("items")[0].alias("item")), "item").select("query_id", "item")
        kept = level.join(counts.select("items"), "items").join(each, "query_id").where(F.col("item") > F.element_at("items", -1))
        level = written(kept.select("query_id", F.concat("items", F.array("item")).alias("items")), "level")
    return out


def drop_redundant(w: Workload, sets: dict[tuple[int, ...], int], min_queries: int) -> list[Candidate]:
    """Strictest first, a set stays if it covers ``min_queries`` queries or more that no set kept before covers. The
    order is a linear extension of strictness: by support, then by how many frequent sets are stricter, then by text."""
    stricter = {s: sum(1 for o in sets if o != s and w.stricter(o, s)) for s in sets}
    order = sorted(sets, key=lambda s: (sets[s].bit_count(), stricter[s], w.text(s)))
    covered, kept = 0, []
    for s in order:
        gain = (sets[s] & ~covered).bit_count()
        if gain >= min_queries:
            kept.append(Candidate(gain, s, sets[s]))
            covered |= sets[s]
    return kept


def select_features(w: Workload, kept: list[Candidate], max_features: int, version: int = 1, query_cost: Sequence[float] | None = None) -> FeatureSet:
    """The sets of largest gain; each weighs as many queries as it covers, or the cost of these."""
    best = sorted(kept, key=lambda c: (-c.gain, -c.queries.bit_count(), w.text(c.items)))[:max_features]

    def weight(c: Candidate) -> int:
        if query_cost is None:
            return c.queries.bit_count()
        return round(sum(query_cost[q] for q in range(len(w.raw)) if c.queries >> q & 1))

    return FeatureSet(tuple(Feature(w.conjunction(c.items), weight(c), c.gain) for c in best), version)


def analyze(log: Sequence[Query], max_features: int, min_queries: int, exclude_columns: Sequence[str] = (), max_len: int | None = None) -> FeatureSet:
    """The whole analysis. exclude_columns: those the coarse partitions serve. max_len: none, sets of any size are mined."""
    w = Workload(log, exclude_columns)
    return select_features(w, drop_redundant(w, mine(w, min_queries, max_len), min_queries), max_features)


def closed(sets: dict[tuple[int, ...], int]) -> list[tuple[int, ...]]:
    """Sets without a superset of equal support."""
    return sorted(s for s, b in sets.items() if not any(len(o) > len(s) and set(s) < set(o) and sets[o].bit_count() == b.bit_count() for o in sets))


def maximal(sets: dict[tuple[int, ...], int]) -> list[tuple[int, ...]]:
    """Sets without a frequent superset."""
    return sorted(s for s in sets if not any(len(o) > len(s) and set(s) < set(o) for o in sets))


def as_features(w: Workload, sets: dict[tuple[int, ...], int], chosen: Sequence[tuple[int, ...]], max_features: int) -> FeatureSet:
    """Any sets as features, those of largest support first: for comparison with the method's choice."""
    best = sorted(chosen, key=lambda s: (-sets[s].bit_count(), w.text(s)))[:max_features]
    return FeatureSet(tuple(Feature(w.conjunction(s), sets[s].bit_count(), sets[s].bit_count()) for s in best))


def features_frame(spark: SparkSession, fs: FeatureSet) -> DataFrame:
    return spark.createDataFrame([(k, f.filter.text, f.weight, f.gain) for k, f in enumerate(fs.features)], "bit int, text string, weight long, gain long")
