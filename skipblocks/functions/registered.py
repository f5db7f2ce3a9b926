"""Functions for SQL and DataFrames that go with blocked tables, and queries that use them."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import functions as F
from pyspark.sql.functions import pandas_udf, udtf
from pyspark.sql.types import BooleanType, IntegerType, StructType

from skipblocks import objective
from skipblocks.plans.blocking import _FIXED, _TOTAL, SIX, _w, assignment, fixed_blocks
from skipblocks.plans.registry import query
from skipblocks.tables import load


@pandas_udf(BooleanType())
def even_bits(values: pd.Series) -> pd.Series:
    """Whether a number has an even count of set bits: a boolean function used as a filter literal."""
    return values.map(lambda v: bin(int(v)).count("1") % 2 == 0)


@query("udf_literal", "SELECT o_orderkey FROM orders WHERE bit_count(o_custkey) % 2 = 0")
def udf_literal(spark, sf_dir):
    return load(spark, sf_dir, "orders").where(even_bits("o_custkey")).select("o_orderkey")


@query("op_filter_udf", "SELECT vec_id FROM embeddings WHERE embedding[1]::DOUBLE + embedding[2]::DOUBLE > 0.1")
def filter_udf(spark, sf_dir):
    from skipblocks.plans.answers import leans_up

    return load(spark, sf_dir, "embeddings").where(leans_up("embedding")).select("vec_id")


def layout_value_udaf(weights):
    """The layout's value as a grouped aggregate over (union, rows)."""

    @pandas_udf("long")
    def value(union: pd.Series, rows: pd.Series) -> int:
        return int(objective.layout_value(zip(map(int, union), map(int, rows), strict=True), weights))

    return value


@query("udaf_layout_value", f"WITH {_FIXED} SELECT part_key, sum(n_rows * ({_TOTAL} - {_w('union_vec')}))::BIGINT AS value FROM blk GROUP BY part_key")
def udaf_layout_value(spark, sf_dir):
    return fixed_blocks(spark, sf_dir).groupBy("part_key").agg(layout_value_udaf(SIX.weights)("union_vec", "n_rows").alias("value"))


@udtf(returnType=StructType().add("feature", IntegerType()).add("skips", BooleanType()))
class ExplainSkip:
    """A row for each feature of a block: whether it lets a query skip the block."""

    def eval(self, union_vec: int, query_vector: int, features: int):
        for k in range(features):
            yield k, not (union_vec | query_vector) >> k & 1


@query("udtf_explain_skip", f"WITH {_FIXED} SELECT part_key, block_no, k::INT AS feature, ((union_vec | 54) >> k) & 1 = 0 AS skips FROM blk, range(6) AS g(k)")
def udtf_explain_skip(spark, sf_dir):
    spark.udtf.register("explain_skip", ExplainSkip)
    return spark.sql("SELECT part_key, block_no, e.feature, e.skips FROM {blocks}, LATERAL explain_skip(union_vec, 54, 6) e", blocks=fixed_blocks(spark, sf_dir))


@query("udf_block_skips", f"WITH {_FIXED} SELECT part_key, block_no, (union_vec | 54) & 63 <> 63 AS skips FROM blk")
def udf_block_skips(spark, sf_dir):
    """The skip test registered for SQL; a JVM expression, so no Python runs."""
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION block_skips(u BIGINT, q BIGINT, n INT) RETURNS BOOLEAN RETURN ((u | q) & (shiftleft(1L, n) - 1)) <> shiftleft(1L, n) - 1")
    return spark.sql("SELECT part_key, block_no, block_skips(union_vec, 54L, 6) AS skips FROM {blocks}", blocks=fixed_blocks(spark, sf_dir))


@query("grouped_map_bottom_up")
def grouped_map(spark, sf_dir):
    return assignment(spark, sf_dir).select("fv", "block", F.col("block_rows").alias("n_rows"))
