"""The queries of this subpackage: each applies an operator with production parameters to its whole table."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from skipblocks.llm import caps, counting, exact_bpe, lattice, licenses, packing, quality, simhash, sstable, suffixes
from skipblocks.llm.common import table
from skipblocks.llm.wordpieces import public

BPE = "byte_bpe_50k.json"


def op1_lattice_score(spark: SparkSession, sf_dir: str) -> DataFrame:
    return lattice.score_documents(table(spark, sf_dir, "documents"), public(BPE))


def op2_simhash_bktree(spark: SparkSession, sf_dir: str) -> DataFrame:
    return simhash.near_duplicates(table(spark, sf_dir, "documents"))


def op3_cap_filters(spark: SparkSession, sf_dir: str) -> DataFrame:
    return caps.near_vectors(table(spark, sf_dir, "embeddings"))


def op4_sstable_ids(spark: SparkSession, sf_dir: str) -> DataFrame:
    return sstable.write_and_read(table(spark, sf_dir, "documents"), public(BPE), end_id=0)


def op5_suffix_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return suffixes.remove_repeats(table(spark, sf_dir, "documents"), 50)


def op6_prefix_bpe(spark: SparkSession, sf_dir: str) -> DataFrame:
    return exact_bpe.encode_decode(table(spark, sf_dir, "documents"), public(BPE))


def op7_tier_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return packing.pack_documents(table(spark, sf_dir, "documents"), public(BPE), end_id=1)


def op8_license_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    return licenses.scan_licenses(table(spark, sf_dir, "documents"))


def op9_token_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    return counting.count_tokens(table(spark, sf_dir, "documents"), public(BPE), limit=512)


def op10_line_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    return quality.score_quality(docs, quality.fit_on_labels(docs, table(spark, sf_dir, "labels")))


def queries() -> dict:
    every = (op1_lattice_score, op2_simhash_bktree, op3_cap_filters, op4_sstable_ids, op5_suffix_dedup, op6_prefix_bpe, op7_tier_packing, op8_license_scan, op9_token_counts, op10_line_quality)
    return {f.__name__: f for f in every}


#: Every pair of vectors of a label, and what their links reach.
OP3_SQL = """
WITH RECURSIVE v AS (
  SELECT vec_id, label, list_transform(embedding, lambda x: x::DOUBLE) AS x FROM embeddings
), usable AS (
  SELECT * FROM v WHERE label IS NOT NULL AND len(list_filter(x, lambda e: e IS NULL OR isnan(e) OR isinf(e))) = 0
    AND len(list_filter(x, lambda e: e <> 0)) > 0
), link AS (
  SELECT a.vec_id AS a, b.vec_id AS b FROM usable a JOIN usable b ON a.label = b.label AND a.vec_id <> b.vec_id
  WHERE len(a.x) = len(b.x) AND list_cosine_similarity(a.x, b.x) >= 0.98
), reach AS (
  SELECT vec_id AS v, vec_id AS c FROM v
  UNION
  SELECT reach.v, link.b FROM reach JOIN link ON reach.c = link.a
)
SELECT v.vec_id, (SELECT count(*) FROM link WHERE a = v.vec_id) AS n_links, min(reach.c) AS component_id,
  min(reach.c) = v.vec_id AS kept
FROM v JOIN reach ON reach.v = v.vec_id GROUP BY v.vec_id
"""


def oracle_sql() -> dict[str, str]:
    return {"op3_cap_filters": OP3_SQL}
