"""How common and how stable the filters of a log are."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F


def predicate_counts(log: DataFrame) -> DataFrame:
    """(pred, n_queries) of a log with predicates."""
    return log.select("query_id", F.explode("predicates").alias("pred")).distinct().groupBy("pred").agg(F.count("*").alias("n_queries"))


def commonality(log: DataFrame, match: str = "any") -> DataFrame:
    """(rank, filter_share, query_share): the most frequent predicates up to a rank are used by that share of the
    queries that have any. match: a query counts once one (``any``) or all (``all``) of its predicates are among them.

    The ranking is over distinct predicates, whose number follows the vocabulary and not the log.
    """
    each = log.select("query_id", F.explode("predicates").alias("pred")).distinct()
    ranked = predicate_counts(log).withColumn("rank", F.row_number().over(W.orderBy(F.desc("n_queries"), "pred")))
    first = each.join(ranked, "pred").groupBy("query_id").agg((F.min if match == "any" else F.max)("rank").alias("rank"))
    at = first.groupBy("rank").agg(F.count("*").alias("n"))
    total, filters = first.agg(F.count("*").alias("total")), ranked.agg(F.count("*").alias("filters"))
    curve = ranked.select("rank").join(at, "rank", "left").withColumn("seen", F.sum(F.coalesce("n", F.lit(0))).over(W.orderBy("rank").rowsBetween(W.unboundedPreceding, 0)))
    return curve.crossJoin(F.broadcast(total)).crossJoin(F.broadcast(filters)).select(F.col("rank").cast("long").alias("rank"), (F.col("rank") / F.col("filters")).alias("filter_share"), (F.col("seen") / F.col("total")).alias("query_share"))


def stability(log: DataFrame, windows: int = 5, match: str = "any", steps: int = 20) -> DataFrame:
    """(step, prefix_share, query_share): after that share of a window's queries, so many of its queries use predicates
    already seen; the mean over windows. Queries of the prefix count themselves."""
    own = log.where(F.size("predicates") > 0).withColumn("win", F.ntile(windows).over(W.orderBy("arrival", "query_id")))
    placed = own.withColumn("pos", F.row_number().over(W.partitionBy("win").orderBy("arrival", "query_id"))).withColumn("size", F.count("*").over(W.partitionBy("win")))
    each = placed.select("win", "query_id", "pos", "size", F.explode("predicates").alias("pred"))
    first = each.groupBy("win", "pred").agg(F.min("pos").alias("first"))
    # A query is served from the place on where its first (or last) predicate has been seen.
    served = each.join(first, ["win", "pred"]).groupBy("win", "query_id", "size").agg((F.min if match == "any" else F.max)("first").alias("since"))
    grid = F.explode(F.sequence(F.lit(1), F.lit(steps))).alias("step")
    curve = served.select("win", "size", "since", grid).groupBy("win", "step").agg(F.avg((F.col("since") <= F.ceil(F.col("size") * F.col("step") / steps)).cast("double")).alias("share"))
    return curve.groupBy("step").agg(F.avg("share").alias("query_share")).select("step", (F.col("step") / steps).alias("prefix_share"), "query_share")
