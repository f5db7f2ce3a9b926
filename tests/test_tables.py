import pytest

from skipblocks import layouts, maintenance, workload
from skipblocks import predicates as P
from skipblocks.catalog import BlockCatalog
from skipblocks.features import Feature, FeatureSet, featurize
from skipblocks.parsing import parse_filter
from skipblocks.plans.blocking import SIX
from skipblocks.reduction import count_vectors, year_key
from skipblocks.tables import wide

RANGES = ("o_orderdate", "l_quantity")


@pytest.fixture(scope="module")
def rows(spark, sf):
    return wide(spark, sf).cache()


@pytest.fixture(scope="module")
def table(rows):
    return layouts.feature_blocks(rows, SIX, 100, "o_orderdate", year_key("o_orderdate"), RANGES)


def same(a, b):
    a = a.select(*b.columns)
    return a.exceptAll(b).isEmpty() and b.exceptAll(a).isEmpty()


def test_layout_is_lossless(rows, table):
    assert same(table.all_rows(), rows)
    assert sum(b.n_rows for b in table.catalog.blocks) == rows.count()


def test_skipping_is_sound(rows, table):
    for q in workload.generate(2, 8):
        for tiers in (("partition", "range", "feature"), ("feature",), ("range",), ()):
            assert table.scan(q.filter, tiers).count() == rows.where(q.filter.to_column()).count()
    both = table.plan(q.filter).rows
    assert both <= min(table.plan(q.filter, ("feature",)).rows, table.plan(q.filter, ("partition", "range")).rows)


def test_sql_over_blocks(rows, table):
    text = "SELECT count(*) AS n FROM blocked WHERE l_returnflag = 'R' AND r_name = 'ASIA'"
    assert table.sql(text).first().n == rows.where("l_returnflag = 'R' AND r_name = 'ASIA'").count()


def test_catalog_round_trip(spark, table, tmp_path):
    table.catalog.save(spark, str(tmp_path / "cat"))
    again = BlockCatalog.load(spark, str(tmp_path / "cat"), table.catalog.features)
    assert sorted(again.blocks, key=lambda b: b.path) == sorted(table.catalog.blocks, key=lambda b: b.path)


def test_upkeep(spark, rows, table):
    gone = P.conjunction(P.eq("l_returnflag", "R"), P.cmp("l_quantity", "<", 20.0))
    left = rows.where(~gone.to_column())
    t = maintenance.delete(table, gone)
    assert same(t.all_rows(), left)
    more = maintenance.insert(t, rows.limit(200))
    assert more.all_rows().count() == left.count() + 200 and maintenance.tail_blocks(more)
    packed = maintenance.compact_if(more, 1)
    assert not maintenance.tail_blocks(packed) and packed.all_rows().count() == left.count() + 200
    assert maintenance.compact_if(more, 10_000) is more


def test_heavy_vector_is_split(spark):
    df = spark.range(1000).selectExpr("id", "id % 2 AS a")
    t = layouts.feature_blocks(df, FeatureSet((Feature(P.conjunction(P.eq("a", 7)), 1),)), 100)
    assert len(t.catalog.blocks) > 5 and max(b.n_rows for b in t.catalog.blocks) < 300


def test_many_features_and_nulls(spark):
    fs = FeatureSet(tuple(Feature(P.conjunction(P.eq("a", k)), 1) for k in range(70)))
    df = spark.createDataFrame([(None,), (3,), (69,), (3,)], "a int")
    t = layouts.feature_blocks(df, fs, 1)
    assert t.scan(P.conjunction(P.eq("a", 69))).count() == 1 and t.plan(P.conjunction(P.eq("a", 69))).rows == 1
    assert count_vectors(featurize(df, fs)).count() == 3


def test_empty_table(spark):
    df = spark.createDataFrame([], "a int")
    t = layouts.feature_blocks(df, FeatureSet((Feature(P.conjunction(P.eq("a", 1)), 1),)), 10)
    assert t.scan(P.conjunction(P.eq("a", 1))).count() == 0
    assert t.scan(P.conjunction(P.eq("a", 1), P.eq("a", 2))).count() == 0


def test_bloom_filters_in_block_files(rows):
    """Parquet leaves the filter out where a dictionary holds every value, so a column of distinct values is taken."""
    sizes, q = {}, P.conjunction(P.eq("l_extendedprice", rows.agg({"l_extendedprice": "max"}).first()[0]))
    for on in ((), ("l_extendedprice",)):
        t = layouts.feature_blocks(rows, SIX, 400, "o_orderdate", year_key("o_orderdate"), RANGES, bloom_on=on)
        sizes[on] = sum(b.n_bytes for b in t.catalog.blocks)
        assert t.scan(q).count() == rows.where(q.to_column()).count() > 0
    assert sizes[("l_extendedprice",)] > sizes[()]


def test_plan_counts_each_block_once(table):
    for q in workload.generate(2, 9):
        p = table.plan(q.filter)
        assert len(p.blocks) + sum(p.skipped.values()) == p.total_blocks == len(table.catalog.blocks)
        assert p.total_rows == sum(b.n_rows for b in table.catalog.blocks)


def test_sql_prunes_each_scan_by_its_own_filter(spark):
    df = spark.createDataFrame([(k, "abc"[k % 3], k % 5) for k in range(300)], "id long, k string, v int")
    fs = FeatureSet((Feature(P.conjunction(P.eq("k", "a")), 1), Feature(P.conjunction(P.eq("k", "b")), 1)))
    t = layouts.feature_blocks(df, fs, 50, ranges_on=("k", "v"))
    assert [r.n for r in t.sql("SELECT count(*) AS n FROM blocked WHERE k='a' UNION ALL SELECT count(*) FROM blocked WHERE k='b'").collect()] == [100, 100]
    assert t.sql("SELECT count(*) AS n FROM (SELECT * FROM blocked WHERE k='a') x FULL JOIN (SELECT * FROM blocked WHERE k='b') y ON x.id = y.id").first().n == 200
    assert t.sql("SELECT count(*) AS n FROM (SELECT v AS k, k AS v FROM blocked) r WHERE v = 'c'").first().n == 100
    few = t.sql("SELECT id FROM blocked WHERE k = 'a' AND v IN (0, 1)")
    assert few.count() == 40 and len(few.inputFiles()) < len(t.catalog.blocks)


def test_catalog_without_a_pass_over_rows(spark, rows, table):
    """Vectors from the clustering and ranges from footers are what a scan of the rows would find."""
    seen = {b.path.split("/part_key", 1)[1]: b for b in layouts.describe(spark, table.root, None, table.schema, SIX, list(table.ranges_on))}
    assert len(seen) == len(table.catalog.blocks)
    for b in table.catalog.blocks:
        other = seen[b.path.split("/part_key", 1)[1]]
        assert (b.n_rows, b.n_bytes, b.ranges, b.part_key, b.block_no) == (other.n_rows, other.n_bytes, other.ranges, other.part_key, other.block_no)
        assert other.union & ~b.union == 0  # a split block's file may lack a bit of its block


def test_reopened_table_answers_and_goes_on(spark, rows, table, tmp_path):
    path = str(tmp_path / "kept")
    table.save(path)
    more = maintenance.insert(table, rows.limit(50))
    more.save(path, 7)
    again = layouts.BlockedTable.open(spark, path, year_key("o_orderdate"))
    assert again.catalog.more["done"] == 7 and again.catalog.features == table.catalog.features
    q = P.conjunction(P.eq("l_returnflag", "R"), P.cmp("l_quantity", "<", 20.0))
    assert again.plan(q).rows == more.plan(q).rows and again.scan(q).count() == more.scan(q).count()
    assert maintenance.compact_if(again, 1).all_rows().count() == rows.count() + 50


def test_sink_goes_on_after_a_restart(spark, tmp_path):
    from skipblocks.streaming.streams import TailSink

    df = spark.range(100).selectExpr("id", "id % 2 AS a")
    base = layouts.feature_blocks(df, FeatureSet((Feature(P.conjunction(P.eq("a", 1)), 1),)), 40)
    path = str(tmp_path / "sink")
    first = TailSink(base, path=path)
    first(df.where("id < 10"), 0)
    first(df.where("id < 20"), 1)
    second = TailSink(base, path=path)
    second(df.where("id < 20"), 1)
    assert second.table.all_rows().count() == 130
    second(df.where("id < 5"), 2)
    assert second.table.all_rows().count() == 135 and TailSink(base, path=path).done == 2


def test_invalidated_updates_are_sound(rows, table):
    gone = P.conjunction(P.eq("c_mktsegment", "BUILDING"), P.cmp("l_quantity", "<", 10.0))
    from pyspark.sql import functions as F

    changed = maintenance.update(table, gone, {"l_returnflag": F.lit("R")}, "invalidate")
    want = rows.withColumn("l_returnflag", F.when(gone.to_column(), "R").otherwise(F.col("l_returnflag"))).where("l_returnflag = 'R' AND l_quantity < 20").count()
    assert changed.scan("l_returnflag = 'R' AND l_quantity < 20").count() == want
    assert sum(b.state == "invalid" for b in changed.catalog.blocks) == len(table.plan(gone).blocks)


def test_compaction_waits_for_fifty_blocks(spark):
    df = spark.range(490).selectExpr("id", "id % 2 AS a")
    t = layouts.feature_blocks(df, FeatureSet((Feature(P.conjunction(P.eq("a", 1)), 1),)), 100)
    more = maintenance.insert(t, df, tail_rows=10)
    assert len(maintenance.tail_blocks(more)) >= 49
    few = maintenance.insert(t, df.limit(100), tail_rows=50)
    assert maintenance.compact_if(few) is few
    many = maintenance.insert(more, df.limit(40), tail_rows=10)
    packed = maintenance.compact_if(many)
    assert not maintenance.tail_blocks(packed) and packed.all_rows().count() == 1020
    assert maintenance.decay(t) == pytest.approx(1) and maintenance.decay(more) <= 1.01


def test_cached_scan_is_the_scan(spark, table):
    """Rows from memory are those from files, with any number of ranges of places, and from none."""
    before = spark.conf.get("spark.sql.inMemoryColumnarStorage.batchSize")
    with layouts.batches_of(spark, 50):
        kept = table.keyed().cache()
        for text in ("l_returnflag = 'R' AND l_quantity < 10", "r_name = 'ASIA'", "l_quantity < 0"):
            want = sorted(map(str, table.scan(text).select("l_orderkey", "l_linenumber").collect()))
            for runs in (1, 2, 16, 1000):
                got = table.scan_cached(kept, parse_filter(spark, text), most_runs=runs)
                assert got.columns == table.schema.names
                assert sorted(map(str, got.select("l_orderkey", "l_linenumber").collect())) == want
        kept.unpersist()
    assert spark.conf.get("spark.sql.inMemoryColumnarStorage.batchSize") == before


def test_rebuild_waits_for_decay(table):
    assert maintenance.rebuild_if(table, 0.9) is table
    built = maintenance.rebuild_if(table, 1.1)
    assert built is not table and built.catalog.n_rows == table.catalog.n_rows
