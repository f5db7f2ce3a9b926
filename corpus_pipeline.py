"""A corpus pipeline: quality rules, near-duplicates, repeated passages, packing.

Each stage takes (spark, docs, sf_dir) and works on all rows its predecessor kept; ``run`` writes a stage's result to
the shared folder and reads it again for the next one.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from skipblocks.llm import packing, quality, simhash, suffixes
from skipblocks.llm.common import materialize, table
from skipblocks.llm.wordpieces import public


def quality_rules(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the base rule or the line field rejects go. The field is fitted on labelled source documents."""
    field = quality.fit_on_labels(table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels"))
    return quality.keep_documents(docs, field)


def near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group of near copies stays, the one with the smallest id."""
    return simhash.keep_one_of_each(docs, size=5, similarity=0.8)


def repeated_passages(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Strings of 50 bytes that also start in a document with a smaller id are cut out."""
    cut = suffixes.cut_documents(docs, 50)
    return cut.withColumn("n_chars", F.char_length("text").cast(docs.schema["n_chars"].dataType))


def pack(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return packing.pack_documents(docs, public("byte_bpe_50k.json"), end_id=1)


STAGES = [("quality_rules", quality_rules), ("simhash_near_dedup", near_duplicates), ("suffix_dedup", repeated_passages), ("packing", pack)]

#: No SQL states the fitted line field; the stages are tested against brute-force versions.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    for k, (name, stage) in enumerate(STAGES):
        out = stage(spark, docs, sf_dir)
        docs = materialize(out, name) if k + 1 < len(STAGES) else out
    return docs
