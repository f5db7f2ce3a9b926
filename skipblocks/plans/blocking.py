"""Queries on vectors, layouts and skipping."""

from __future__ import annotations

from datetime import datetime

from pyspark.sql import functions as F

from skipblocks import blockmap, catalog, clustering, experiments, layouts, metrics, objective, skipping, workload
from skipblocks import predicates as P
from skipblocks.features import Feature, FeatureSet, featurize
from skipblocks.plans.registry import query
from skipblocks.reduction import count_vectors, year_key
from skipblocks.tables import WIDE_SQL, wide

#: Six features, so that SQL can follow the clustering.
SIX = FeatureSet(
    (
        Feature(P.conjunction(P.eq("l_returnflag", "R")), 100),
        Feature(P.conjunction(P.eq("r_name", "ASIA")), 40),
        Feature(P.conjunction(P.cmp("l_quantity", "<", 24.0)), 60),
        Feature(P.conjunction(P.eq("c_mktsegment", "BUILDING")), 30),
        Feature(P.conjunction(P.eq("l_linestatus", "F"), P.isin("o_orderpriority", ("1-URGENT", "2-HIGH"))), 25),
        Feature(P.conjunction(P.colcmp("c_nationkey", "=", "s_nationkey")), 70),
    )
)
MIN_ROWS = 100
_FV = SIX.sql("duck")
_VEC = f"wide AS ({WIDE_SQL}), vec AS (SELECT *, ({_FV})::BIGINT AS fv, strftime(o_orderdate, '%Y') AS part_key FROM wide)"
_CNT = f"{_VEC}, cnt AS (SELECT part_key, fv, count(*) AS n FROM vec GROUP BY ALL), allcnt AS (SELECT fv, sum(n)::BIGINT AS n FROM cnt GROUP BY fv)"


def _w(v: str) -> str:
    return "(" + " + ".join(f"(({v} >> {k}) & 1) * {w}" for k, w in enumerate(SIX.weights)) + ")"


_TOTAL = sum(SIX.weights)


def counts(spark, sf_dir, part=True):
    rows = featurize(wide(spark, sf_dir), SIX)
    return count_vectors(rows, year_key("o_orderdate") if part else None)


@query("fb_vectors", f"WITH {_VEC} SELECT l_orderkey, l_partkey, l_linenumber, l_extendedprice, fv FROM vec")
def vectors(spark, sf_dir):
    return featurize(wide(spark, sf_dir), SIX).select("l_orderkey", "l_partkey", "l_linenumber", "l_extendedprice", "fv")


@query("fb_vector_counts", f"WITH {_CNT} SELECT part_key, fv, n FROM cnt")
def vector_counts(spark, sf_dir):
    return counts(spark, sf_dir)


@query("fb_vector_growth", f"WITH {_VEC} SELECT m, n FROM (" + " UNION ALL ".join(f"SELECT {m} AS m, count(DISTINCT fv & {(1 << m) - 1}) AS n FROM vec" for m in (1, 2, 4, 6)) + ")")
def vector_growth(spark, sf_dir):
    return spark.createDataFrame([(m, n) for m, n, _ in metrics.vector_growth(wide(spark, sf_dir), SIX, (1, 2, 4, 6))], "m int, n long")


@query("fb_selectivity", f"WITH {_CNT} SELECT k::INT AS bit, sum(n * ((fv >> k) & 1))::BIGINT AS n_rows FROM allcnt, range({len(SIX)}) AS g(k) GROUP BY k")
def selectivity(spark, sf_dir):
    return blockmap.selectivity(counts(spark, sf_dir, False), SIX.weights)


@query("fb_merge_deltas", f"WITH {_CNT} SELECT a.fv AS a, b.fv AS b, -(a.n * {_w('(b.fv & ~a.fv)')} + b.n * {_w('(a.fv & ~b.fv)')})::BIGINT AS delta FROM allcnt a JOIN allcnt b ON a.fv < b.fv")
def merge_deltas(spark, sf_dir):
    rows = [(r.fv, r.n) for r in counts(spark, sf_dir, False).collect()]  # at most 64 vectors
    return spark.createDataFrame([(a[0], b[0], objective.merge_delta(a, b, SIX.weights)) for a in rows for b in rows if a[0] < b[0]], "a long, b long, delta long")


_FIXED = f"{_CNT}, blk AS (SELECT part_key, (fv % 7)::INT AS block_no, bit_or(fv) AS union_vec, sum(n)::BIGINT AS n_rows FROM cnt GROUP BY ALL)"


def fixed_blocks(spark, sf_dir):
    return counts(spark, sf_dir).groupBy("part_key", (F.col("fv") % 7).cast("int").alias("block_no")).agg(F.bit_or("fv").alias("union_vec"), F.sum("n").alias("n_rows"))


@query("fb_union_vectors", f"WITH {_FIXED} SELECT * FROM blk")
def union_vectors(spark, sf_dir):
    return fixed_blocks(spark, sf_dir)


@query("fb_layout_value", f"WITH {_FIXED} SELECT part_key, sum(n_rows * ({_TOTAL} - {_w('union_vec')}))::BIGINT AS value FROM blk GROUP BY part_key")
def layout_value(spark, sf_dir):
    return objective.block_values(fixed_blocks(spark, sf_dir), SIX.weights).groupBy("part_key").agg(F.sum("value").cast("long").alias("value"))


def _greedy(limit: str) -> str:
    """The bottom-up choice in SQL: a row for each cluster and round, the best open pair becoming one."""
    return f"""WITH RECURSIVE {_CNT}, c AS (
      SELECT 0 AS it, fv AS name, fv AS uv, n, {'n < ' + limit if not limit.startswith('k') else 'true'} AS open, [fv] AS vecs FROM allcnt
      UNION ALL
      SELECT * FROM (
        WITH best AS (
          SELECT a.it, a.name AS an, b.name AS bn, a.uv | b.uv AS uv, a.n + b.n AS n, list_concat(a.vecs, b.vecs) AS vecs
          FROM c a JOIN c b ON a.open AND b.open AND a.name < b.name {'WHERE (SELECT count(*) FROM c) > ' + limit[1:] if limit.startswith('k') else ''}
          ORDER BY a.n * {_w('(b.uv & ~a.uv)')} + b.n * {_w('(a.uv & ~b.uv)')}, a.n + b.n, a.name, b.name LIMIT 1)
        SELECT c.it + 1, c.name, c.uv, c.n, c.open, c.vecs FROM c, best WHERE c.name <> best.an AND c.name <> best.bn
        UNION ALL
        SELECT it + 1, an, uv, n, {'n < ' + limit if not limit.startswith('k') else 'true'}, vecs FROM best)
    ), fin AS (SELECT * FROM c WHERE it = (SELECT max(it) FROM c))"""


LIMIT = 2000
_BLOCKS = _greedy(str(LIMIT))


def assignment(spark, sf_dir, engine="nearest"):
    made = clustering.bottom_up(counts(spark, sf_dir, False), SIX.weights, LIMIT, engine)
    named = made.groupBy("part_key", "block_no").agg(F.min("fv").alias("block"))
    return made.join(named, ["part_key", "block_no"])


@query("fb_bottom_up", f"{_BLOCKS} SELECT unnest(vecs) AS fv, name AS block, uv AS union_vec, n AS n_rows FROM fin")
def bottom_up(spark, sf_dir):
    return assignment(spark, sf_dir).select("fv", "block", "union_vec", F.col("block_rows").alias("n_rows"))


@query("fb_bottom_up_heap", f"{_BLOCKS} SELECT unnest(vecs) AS fv, name AS block, uv AS union_vec, n AS n_rows FROM fin")
def bottom_up_heap(spark, sf_dir):
    return assignment(spark, sf_dir, "heap").select("fv", "block", "union_vec", F.col("block_rows").alias("n_rows"))


@query("fb_k_way", f"{_greedy('k8')} SELECT unnest(vecs) AS fv, name AS block, uv AS union_vec, n AS n_rows FROM fin")
def k_way(spark, sf_dir):
    made = clustering.k_way(counts(spark, sf_dir, False), SIX.weights, 8)
    named = made.groupBy("block_no").agg(F.min("fv").alias("block"))
    return made.join(named, "block_no").select("fv", "block", "union_vec", F.col("block_rows").alias("n_rows"))


@query("fb_block_map", f"{_BLOCKS}, m AS (SELECT unnest(vecs) AS fv, name AS block FROM fin) SELECT block, count(*) AS n, count(DISTINCT l_orderkey) AS n_orders FROM vec JOIN m USING (fv) GROUP BY block")
def block_map(spark, sf_dir):
    made = assignment(spark, sf_dir)
    routed = blockmap.route(featurize(wide(spark, sf_dir), SIX), blockmap.build(made), F.lit("all"))
    named = made.select("block_no", "block").distinct()
    return routed.join(F.broadcast(named), "block_no").groupBy("block").agg(F.count("*").alias("n"), F.countDistinct("l_orderkey").alias("n_orders"))


@query("fb_balance", f"{_BLOCKS} SELECT count(*) AS blocks, min(n) AS least, max(n) AS most, count(*) FILTER (n >= {2 * LIMIT}) AS oversized FROM fin")
def balance(spark, sf_dir):
    blocks = clustering.blocks_of(assignment(spark, sf_dir))
    return blocks.agg(F.count("*").alias("blocks"), F.min("n_rows").alias("least"), F.max("n_rows").alias("most"), F.count_if(F.col("n_rows") >= 2 * LIMIT).alias("oversized"))


@query("fb_catalog_ranges", f"WITH {_VEC} SELECT part_key, (fv % 7)::INT AS block_no, count(*) AS n_rows, min(l_shipdate) AS lo, max(l_shipdate) AS hi, min(c_mktsegment) AS lo_seg, max(c_mktsegment) AS hi_seg FROM vec GROUP BY ALL")
def catalog_ranges(spark, sf_dir):
    rows = featurize(wide(spark, sf_dir), SIX).withColumn("part_key", year_key("o_orderdate"))
    return rows.groupBy("part_key", (F.col("fv") % 7).cast("int").alias("block_no")).agg(F.count("*").alias("n_rows"), F.min("l_shipdate").alias("lo"), F.max("l_shipdate").alias("hi"), F.min("c_mktsegment").alias("lo_seg"), F.max("c_mktsegment").alias("hi_seg"))


TESTS = workload.generate(2, 9)


@query("sk_query_vectors", "SELECT * FROM (VALUES (0, 'l_returnflag', 62), (1, 'both', 54), (2, 'none', 63), (3, 'quantity', 59)) AS q(query_id, name, vector)")
def query_vectors(spark, sf_dir):
    own = [("l_returnflag", P.conjunction(P.eq("l_returnflag", "R"), P.cmp("o_orderdate", ">", datetime(1996, 1, 1)))), ("both", P.conjunction(P.eq("r_name", "AFRICA"), P.eq("l_returnflag", "R"), P.eq("c_mktsegment", "BUILDING"))), ("none", P.conjunction(P.cmp("l_quantity", "<", 30.0))), ("quantity", P.conjunction(P.between("l_quantity", 3.0, 23.0)))]
    return spark.createDataFrame([(k, n, skipping.query_vector(c, SIX)) for k, (n, c) in enumerate(own)], "query_id int, name string, vector int")


@query("sk_survivors", f"WITH {_FIXED} SELECT part_key, block_no, n_rows FROM blk WHERE (union_vec | 54) & 63 = 63")
def survivors(spark, sf_dir):
    return skipping.surviving_frame(fixed_blocks(spark, sf_dir), 54, 6).select("part_key", "block_no", "n_rows")


_W10 = P.conjunction(P.eq("l_returnflag", "R"), P.between("o_orderdate", datetime(1997, 4, 1), datetime(1997, 7, 1), True))


def _zone(keys: str) -> str:
    return f"WITH wide AS ({WIDE_SQL}), b AS (SELECT count(*) AS n, min(o_orderdate) AS lo, max(o_orderdate) AS hi, min(l_returnflag) AS flo, max(l_returnflag) AS fhi FROM wide GROUP BY {keys}) SELECT sum(n) FILTER (lo < TIMESTAMP '1997-07-01' AND hi >= TIMESTAMP '1997-04-01' AND flo <= 'R' AND fhi >= 'R')::BIGINT AS rows_scanned, sum(n)::BIGINT AS rows_total FROM b"


def _scanned(spark, cat):
    p = skipping.plan_scan(cat, _W10)
    return spark.createDataFrame([(p.rows, p.total_rows)], "rows_scanned long, rows_total long")


@query("sk_scan_pct_daily", _zone("strftime(o_orderdate, '%Y-%m-%d')"))
def scan_daily(spark, sf_dir):
    return _scanned(spark, experiments.range_catalog(wide(spark, sf_dir), layouts.daily_key("o_orderdate"), ("o_orderdate", "l_returnflag")))


@query("sk_scan_pct_composite", _zone("strftime(o_orderdate, '%Y-%m'), r_name, c_mktsegment, least(5, floor((l_quantity - 1) * 5 / 50) + 1)"))
def scan_composite(spark, sf_dir):
    return _scanned(spark, experiments.range_catalog(wide(spark, sf_dir), layouts.composite_key(), ("o_orderdate", "l_returnflag")))


@query("sk_scan_pct_full", "SELECT count(*) AS rows_scanned, count(*) AS rows_total FROM lineitem")
def scan_full(spark, sf_dir):
    cat = experiments.range_catalog(wide(spark, sf_dir), layouts.daily_key("o_orderdate"), ("o_orderdate",))
    p = skipping.plan_scan(cat, _W10, None, ())
    return spark.createDataFrame([(p.rows, p.total_rows)], "rows_scanned long, rows_total long")


@query("sk_scan_pct_blocks", f"{_BLOCKS} SELECT sum(n) FILTER ((uv | 62) & 63 = 63)::BIGINT AS rows_scanned, sum(n)::BIGINT AS rows_total FROM fin")
def scan_blocks(spark, sf_dir):
    blocks = clustering.blocks_of(assignment(spark, sf_dir))
    kept = (F.col("union_vec").bitwiseOR(F.lit(62)).bitwiseAND(F.lit(63)) == 63)
    return blocks.agg(F.sum(F.when(kept, F.col("n_rows"))).alias("rows_scanned"), F.sum("n_rows").alias("rows_total"))


@query("sk_needed", f"WITH wide AS ({WIDE_SQL}) " + " UNION ALL ".join(f"SELECT {q.query_id}::BIGINT AS query_id, count(*) AS n FROM wide WHERE {q.filter.sql('duck')}" for q in TESTS))
def needed(spark, sf_dir):
    return spark.createDataFrame(sorted(metrics.needed_rows(wide(spark, sf_dir), TESTS).items()), "query_id long, n long")


@query("sk_true_vs_objective", f"{_BLOCKS} SELECT sum(n * ({_TOTAL} - {_w('uv')}))::BIGINT AS objective, sum(n) FILTER ((uv | 62) & 63 <> 63)::BIGINT AS skipped FROM fin")
def true_vs_objective(spark, sf_dir):
    blocks = objective.block_values(clustering.blocks_of(assignment(spark, sf_dir)), SIX.weights)
    kept = (F.col("union_vec").bitwiseOR(F.lit(62)).bitwiseAND(F.lit(63)) == 63)
    return blocks.agg(F.sum("value").cast("long").alias("objective"), F.sum(F.when(~kept, F.col("n_rows"))).alias("skipped"))


@query("sk_catalog_size", "SELECT 819200::BIGINT AS blocks, 13107200::BIGINT AS bytes")
def catalog_size(spark, sf_dir):
    return spark.createDataFrame([catalog.size_estimate(100 << 40, 128 << 20, 128)], "blocks long, bytes long")
