"""Answers after inserts, deletes, updates, compaction and new partitions."""

from __future__ import annotations

from datetime import datetime

from pyspark.sql import functions as F

from skipblocks import layouts, maintenance
from skipblocks import predicates as P
from skipblocks.plans.blocking import SIX
from skipblocks.layouts import BlockedTable
from skipblocks.plans.registry import query
from skipblocks.reduction import year_key
from skipblocks.storage import fresh
from skipblocks.tables import WIDE_SQL, wide

RANGES = ("o_orderdate", "l_quantity", "l_returnflag")
_Q = P.conjunction(P.eq("l_returnflag", "R"), P.cmp("l_quantity", "<", 20.0))
_OLD = P.conjunction(P.cmp("o_orderdate", "<", datetime(1998, 1, 1)))
_NEW = P.conjunction(P.cmp("o_orderdate", ">=", datetime(1998, 1, 1)))
_GONE = P.conjunction(P.eq("c_mktsegment", "BUILDING"), P.cmp("l_quantity", "<", 10.0))
_SUM = "count(*) AS n, CAST(SUM(CAST(l_extendedprice AS DECIMAL(18,2))) AS DOUBLE) AS total, count(DISTINCT l_orderkey) AS n_orders"
_WIDE = f"WITH wide AS ({WIDE_SQL})"


def _base(spark, sf_dir, rows):
    return layouts.feature_blocks(rows, SIX, 1000, "o_orderdate", year_key("o_orderdate"), RANGES)


def _answer(table):
    return table.spark.sql(f"SELECT {_SUM} FROM {{t}}", t=table.scan(_Q))


def _parts(spark, sf_dir):
    rows = wide(spark, sf_dir)
    return rows.where(_OLD.to_column()), rows.where(_NEW.to_column())


_WHOLE = f"{_WIDE} SELECT {_SUM} FROM wide WHERE {_Q.sql('duck')}"


@query("mt_insert", _WHOLE)
def insert(spark, sf_dir):
    old, new = _parts(spark, sf_dir)
    return _answer(maintenance.insert(_base(spark, sf_dir, old), new))


@query("mt_compact", _WHOLE)
def compact(spark, sf_dir):
    old, new = _parts(spark, sf_dir)
    return _answer(maintenance.compact_if(maintenance.insert(_base(spark, sf_dir, old), new), 1))


@query("mt_new_partition", _WHOLE)
def new_partition(spark, sf_dir):
    old, new = _parts(spark, sf_dir)
    return _answer(maintenance.add_partition(_base(spark, sf_dir, old), new))


@query("mt_rebuild", _WHOLE)
def rebuild(spark, sf_dir):
    return _answer(maintenance.rebuild(_base(spark, sf_dir, wide(spark, sf_dir))))


@query("mt_delete", f"{_WIDE} SELECT {_SUM} FROM wide WHERE {_Q.sql('duck')} AND NOT ({_GONE.sql('duck')})")
def delete(spark, sf_dir):
    return _answer(maintenance.delete(_base(spark, sf_dir, wide(spark, sf_dir)), _GONE))


_UPDATED = f"{_WIDE}, u AS (SELECT * REPLACE (CASE WHEN {_GONE.sql('duck')} THEN 'R' ELSE l_returnflag END AS l_returnflag) FROM wide) SELECT {_SUM} FROM u WHERE {_Q.sql('duck')}"


@query("mt_update_check", _UPDATED)
def update_check(spark, sf_dir):
    return _answer(maintenance.update(_base(spark, sf_dir, wide(spark, sf_dir)), _GONE, {"l_returnflag": F.lit("R")}))


@query("mt_update_invalidate", _UPDATED)
def update_invalidate(spark, sf_dir):
    return _answer(maintenance.update(_base(spark, sf_dir, wide(spark, sf_dir)), _GONE, {"l_returnflag": F.lit("R")}, "invalidate"))


@query("mt_reopen", _WHOLE)
def reopen(spark, sf_dir):
    """A table from what is stored alone: features, vectors, ranges and versions, after an insert."""
    old, new = _parts(spark, sf_dir)
    path = fresh(spark, "catalog")
    maintenance.insert(_base(spark, sf_dir, old), new).save(path)
    return _answer(BlockedTable.open(spark, path))


@query("mt_deferred", _WHOLE)
def deferred(spark, sf_dir):
    """A partition that waits as tail blocks answers queries like any other."""
    old, new = _parts(spark, sf_dir)
    return _answer(maintenance.add_partition(_base(spark, sf_dir, old), new, defer=True))


def _sql(spark, sf_dir, text):
    return _base(spark, sf_dir, wide(spark, sf_dir)).sql(text)


def _with_sql(name: str, text: str) -> None:
    """SQL over the blocked table against the same SQL over the plain one."""

    @query(name, f"WITH blocked AS ({WIDE_SQL}) {text}")
    def run(spark, sf_dir):
        return _sql(spark, sf_dir, text)


_with_sql("sk_sql_union", "SELECT 'R' AS side, count(*) AS n FROM blocked WHERE l_returnflag = 'R' AND l_quantity < 10 UNION ALL SELECT 'ASIA' AS side, count(*) AS n FROM blocked WHERE r_name = 'ASIA'")
_with_sql("sk_sql_full_join", "SELECT count(*) AS n, count(a.k) AS n_left, count(b.k) AS n_right FROM (SELECT l_orderkey AS k FROM blocked WHERE l_returnflag = 'R' AND r_name = 'ASIA') a FULL JOIN (SELECT l_orderkey AS k FROM blocked WHERE c_mktsegment = 'BUILDING' AND l_quantity < 5) b ON a.k = b.k")
_with_sql("sk_sql_aggregate", "SELECT l_returnflag, n FROM (SELECT l_returnflag, count(*) AS n FROM blocked WHERE l_quantity < 24 GROUP BY l_returnflag) g WHERE n > 5 AND l_returnflag <> 'N'")
_with_sql("sk_sql_renamed", "SELECT count(*) AS n FROM (SELECT l_linestatus AS l_returnflag, r_name AS c_mktsegment FROM blocked) r WHERE l_returnflag = 'F' AND c_mktsegment = 'ASIA'")
_with_sql("sk_sql_subquery", "SELECT count(*) AS n FROM blocked WHERE r_name = 'ASIA' AND l_orderkey IN (SELECT l_orderkey FROM blocked WHERE l_returnflag = 'R') AND l_quantity < (SELECT max(l_quantity) FROM blocked WHERE l_linestatus = 'O')")
