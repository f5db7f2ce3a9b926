"""Queries on logs: predicate counts, curves, augmentation, frequent sets, features."""

from __future__ import annotations

from skipblocks import analyzer, loganalysis, workload
from skipblocks import implication
from skipblocks import predicates as P
from skipblocks.plans.registry import query

EVENTS = workload.event_log(400)
EVENTS_SQL = workload.values_sql(EVENTS)
WIDE = workload.generate(25, 1)
MINE = analyzer.Workload(WIDE, ("o_orderdate", "l_shipdate"))
MIN = 6


def _tx_sql(w: analyzer.Workload, items) -> str:
    rows = [f"({q}, {k})" for q, own in zip(w.query_ids, items, strict=True) for k in own]
    return f"(VALUES {', '.join(rows)}) AS tx(query_id, item)"


@query("wl_predicate_counts", f"SELECT pred, count(DISTINCT query_id) AS n_queries FROM {EVENTS_SQL} GROUP BY pred")
def predicate_counts(spark, sf_dir):
    return loganalysis.predicate_counts(workload.frame(spark, EVENTS))


@query(
    "wl_commonality",
    f"""WITH log AS (SELECT DISTINCT query_id, pred FROM {EVENTS_SQL}), n AS (SELECT pred, count(*) AS c FROM log GROUP BY pred),
    ranked AS (SELECT pred, row_number() OVER (ORDER BY c DESC, pred) AS rank FROM n),
    first AS (SELECT query_id, min(rank) AS rank FROM log JOIN ranked USING (pred) GROUP BY query_id)
    SELECT rank, rank / (SELECT count(*) FROM ranked) AS filter_share, (SELECT count(*) FROM first WHERE first.rank <= ranked.rank) / (SELECT count(*) FROM first) AS query_share FROM ranked""",
)
def commonality(spark, sf_dir):
    return loganalysis.commonality(workload.frame(spark, EVENTS))


@query(
    "wl_stability",
    f"""WITH log AS (SELECT DISTINCT query_id, arrival, pred FROM {EVENTS_SQL}), q AS (SELECT DISTINCT query_id, arrival FROM log),
    w AS (SELECT *, ntile(5) OVER (ORDER BY arrival, query_id) AS win FROM q),
    p AS (SELECT *, row_number() OVER (PARTITION BY win ORDER BY arrival, query_id) AS pos, count(*) OVER (PARTITION BY win) AS size FROM w),
    e AS (SELECT p.*, pred FROM p JOIN log USING (query_id)), f AS (SELECT win, pred, min(pos) AS first FROM e GROUP BY ALL),
    s AS (SELECT e.win, query_id, size, min(first) AS since FROM e JOIN f ON e.win = f.win AND e.pred = f.pred GROUP BY ALL),
    c AS (SELECT win, step, avg((since <= ceil(size * step / 20))::INT) AS share FROM s, range(1, 21) AS g(step) GROUP BY ALL)
    SELECT step::INT AS step, step / 20 AS prefix_share, round(avg(share), 9) AS query_share FROM c GROUP BY step""",
)
def stability(spark, sf_dir):
    from pyspark.sql import functions as F

    return loganalysis.stability(workload.frame(spark, EVENTS)).withColumn("query_share", F.round("query_share", 9))


def _literals_sql(w: analyzer.Workload) -> str:
    """The vocabulary's literals as rows: kind, column, values or interval, text."""
    num = lambda v: "NULL" if v is None else repr(float(v))
    rows = []
    for k, p in enumerate(w.vocabulary):
        for x in p.literals:
            values = "[" + ", ".join(P.sql_value(str(v), "duck") for v in (x.values if isinstance(x, P.In) else ())) + "]"
            interval = f"{num(x.low)}, {num(x.high)}, {x.low_open}, {x.high_open}" if isinstance(x, P.Range) else "NULL, NULL, false, false"
            column = x.column if isinstance(x, P.In | P.Range) else x.sql()
            rows.append(f"({k}, '{type(x).__name__}', {P.sql_value(column, 'duck')}, {values}::VARCHAR[], {interval}, {P.sql_value(x.sql(), 'duck')})")
    return f"(VALUES {', '.join(rows)}) AS lit(pred, kind, col, vals, lo, hi, lo_open, hi_open, txt)"


def _rules_sql(w: analyzer.Workload) -> str:
    """Edges by the rules themselves: a predicate is stricter if each of its literals lies within one of the other's."""
    return f"""lit AS (SELECT * FROM {_literals_sql(w)}), within AS (
      SELECT a.pred AS a, a.txt, b.pred AS b FROM lit a JOIN lit b ON a.txt = b.txt OR (a.col = b.col AND a.kind = b.kind AND (
        (a.kind = 'In' AND list_has_all(b.vals, a.vals))
        OR (a.kind = 'Range' AND (b.lo IS NULL OR a.lo > b.lo OR (a.lo = b.lo AND (a.lo_open OR NOT b.lo_open))) AND (b.hi IS NULL OR a.hi < b.hi OR (a.hi = b.hi AND (a.hi_open OR NOT b.hi_open)))))))
    , edge AS (SELECT a AS specific_id, b AS general_id FROM (SELECT a, b, count(DISTINCT txt) AS n FROM within GROUP BY a, b) JOIN (SELECT pred, count(*) AS m FROM lit GROUP BY pred) ON pred = a WHERE n = m)"""


@query("wl_implication_edges", f"WITH {_rules_sql(MINE)} SELECT specific_id::INT AS specific_id, general_id::INT AS general_id FROM edge")
def implication_edges(spark, sf_dir):
    return implication.edges(spark, MINE.vocabulary)


@query("wl_augmented", f"WITH {_rules_sql(MINE)} SELECT query_id::BIGINT AS query_id, list(DISTINCT general_id ORDER BY general_id)::VARCHAR AS items FROM {_tx_sql(MINE, MINE.raw)} JOIN edge ON item = specific_id GROUP BY query_id")
def augmented(spark, sf_dir):
    from pyspark.sql import functions as F

    tx = analyzer.transactions(spark, MINE, raw=True)
    out = analyzer.augment(tx, implication.edges(spark, MINE.vocabulary))
    return out.select("query_id", F.concat(F.lit("["), F.concat_ws(", ", F.transform("items", lambda x: x.cast("string"))), F.lit("]")).alias("items"))


#: Frequent sets of every size: each is a frequent one and a later item.
_SETS = """tx AS (SELECT DISTINCT * FROM {tx}), one AS (SELECT item, list(query_id) AS qs FROM tx GROUP BY item HAVING count(*) >= {n}),
sets AS (SELECT [item] AS s, item AS last, qs FROM one
  UNION ALL SELECT list_append(s, item), item, list_intersect(sets.qs, one.qs) FROM sets JOIN one ON item > last AND len(list_intersect(sets.qs, one.qs)) >= {n})"""
_SETS_SQL = "WITH RECURSIVE " + _SETS + " SELECT array_to_string(s, ',') AS items, len(qs)::BIGINT AS freq FROM sets"


@query("wl_frequent_sets", _SETS_SQL.format(tx=_tx_sql(MINE, MINE.augmented()), n=MIN))
def frequent_sets(spark, sf_dir):
    found = analyzer.mine(MINE, MIN, reduced=False)
    return spark.createDataFrame([(",".join(map(str, s)), b.bit_count()) for s, b in found.items()], "items string, freq long")


@query("wl_frequent_sets_levelwise", _SETS_SQL.format(tx=_tx_sql(MINE, MINE.augmented()), n=MIN))
def frequent_levelwise(spark, sf_dir):
    from pyspark.sql import functions as F

    return analyzer.mine_levelwise(analyzer.transactions(spark, MINE), MIN).select(F.concat_ws(",", F.transform("items", lambda x: x.cast("string"))).alias("items"), "freq")


@query("wl_frequent_sets_fpgrowth", _SETS_SQL.format(tx=_tx_sql(MINE, MINE.augmented()), n=MIN))
def frequent_fpgrowth(spark, sf_dir):
    from pyspark.sql import functions as F

    return analyzer.mine_fpgrowth(analyzer.transactions(spark, MINE), MIN).select(F.concat_ws(",", F.transform("items", lambda x: x.cast("string"))).alias("items"), "freq")


@query("wl_no_augment", _SETS_SQL.format(tx=_tx_sql(MINE, MINE.raw), n=MIN))
def no_augment(spark, sf_dir):
    found = analyzer.mine(MINE, MIN, reduced=False, raw=True)
    return spark.createDataFrame([(",".join(map(str, s)), b.bit_count()) for s, b in found.items()], "items string, freq long")


TOY = [
    workload.Query(1, "q", P.conjunction(P.eq("product", "shoes"))),
    workload.Query(2, "q", P.conjunction(P.isin("product", ("shoes", "shirts")), P.cmp("revenue", ">", 32))),
    workload.Query(3, "q", P.conjunction(P.eq("product", "shirts"), P.cmp("revenue", ">", 21))),
]


@query("wl_features_toy", "SELECT * FROM (VALUES (2, '(product IN (''shirts'', ''shoes'')) AND (revenue > 21)', 2::BIGINT, 2::BIGINT), (3, 'product IN (''shirts'', ''shoes'')', 3::BIGINT, 3::BIGINT)) AS f(min_queries, filter, weight, gain)")
def features_toy(spark, sf_dir):
    rows = []
    for n in (2, 3):
        for f in analyzer.analyze(TOY, 10, n).features:
            text = f.filter.text
            rows.append((n, text if len(f.filter.predicates) > 1 else text[1:-1], f.weight, f.gain))
    return spark.createDataFrame(rows, "min_queries int, filter string, weight long, gain long")


FULL = analyzer.Workload(workload.generate(100, 1), ("o_orderdate", "l_shipdate"))


def _features_sql(w: analyzer.Workload, n: int, most: int) -> str:
    """From the raw log to features: rules, augmentation, reduced frequent sets, elimination in order, selection."""
    names = ", ".join(f"({k}, {P.sql_value(p.text, 'duck')})" for k, p in enumerate(w.vocabulary))
    sets = _SETS.replace("tx AS (SELECT DISTINCT * FROM {tx})", "tx AS (SELECT DISTINCT query_id, general_id AS item FROM raw JOIN edge ON item = specific_id)").format(n=n)
    return f"""WITH RECURSIVE raw AS (SELECT * FROM {_tx_sql(w, w.raw)}), {_rules_sql(w)}, {sets},
    member AS (SELECT s, unnest(s) AS x FROM sets), names AS (SELECT * FROM (VALUES {names}) AS v(x, txt)),
    reduced AS (SELECT s, qs FROM sets WHERE NOT EXISTS (SELECT 1 FROM edge WHERE specific_id <> general_id AND list_contains(s, specific_id) AND list_contains(s, general_id)
      AND (specific_id < general_id OR NOT EXISTS (SELECT 1 FROM edge back WHERE back.specific_id = edge.general_id AND back.general_id = edge.specific_id)))),
    general AS (SELECT m.s, list(DISTINCT general_id) AS g FROM member m JOIN edge ON specific_id = x GROUP BY m.s),
    texts AS (SELECT s, string_agg('(' || txt || ')', ' AND ' ORDER BY x) AS txt FROM member JOIN names USING (x) GROUP BY s),
    ranked AS (SELECT r.s, r.qs, txt, row_number() OVER (ORDER BY len(r.qs), (SELECT count(*) FROM reduced o JOIN general g ON g.s = o.s WHERE o.s <> r.s AND list_has_all(g.g, r.s)), txt) AS pos FROM reduced r JOIN texts t ON t.s = r.s),
    step AS (SELECT 0::BIGINT AS pos, []::INTEGER[] AS covered, 0::BIGINT AS gain
      UNION ALL SELECT pos, CASE WHEN len(new) >= {n} THEN list_concat(covered, new) ELSE covered END, len(new)::BIGINT
      FROM (SELECT r.pos, covered, list_filter(r.qs, lambda q: NOT list_contains(covered, q)) AS new FROM step JOIN ranked r ON r.pos = step.pos + 1)),
    best AS (SELECT r.txt, len(r.qs)::BIGINT AS weight, gain, row_number() OVER (ORDER BY gain DESC, len(r.qs) DESC, r.txt) AS bit FROM step JOIN ranked r USING (pos) WHERE gain >= {n})
    SELECT (bit - 1)::INT AS bit, txt AS text, weight, gain FROM best WHERE bit <= {most}"""


@query("wl_features", _features_sql(FULL, 8, 15))
def features(spark, sf_dir):
    return analyzer.features_frame(spark, analyzer.analyze(workload.generate(100, 1), 15, 8, ("o_orderdate", "l_shipdate")))


def _chosen():
    return analyzer.drop_redundant(MINE, analyzer.mine(MINE, MIN), MIN)


_CHOSEN = _chosen()


@query(
    "wl_weights",
    f"""WITH tx AS (SELECT * FROM {_tx_sql(MINE, MINE.augmented())}), f AS (SELECT * FROM (VALUES {', '.join(f'({n}, {k})' for n, c in enumerate(_CHOSEN) for k in c.items)}) AS f(feature, item))
    SELECT feature, count(*) AS weight FROM (SELECT feature, query_id FROM f JOIN tx USING (item) GROUP BY feature, query_id HAVING count(*) = (SELECT count(*) FROM f g WHERE g.feature = f.feature)) GROUP BY feature""",
)
def weights(spark, sf_dir):
    return spark.createDataFrame([(n, c.queries.bit_count()) for n, c in enumerate(_CHOSEN)], "feature int, weight long")


def _no_superset(more: str) -> str:
    return "WITH RECURSIVE " + _SETS.format(tx=_tx_sql(MINE, MINE.augmented()), n=MIN) + f" SELECT array_to_string(s, ',') AS items FROM sets x WHERE NOT EXISTS (SELECT 1 FROM sets y WHERE len(y.s) > len(x.s) AND list_has_all(y.s, x.s){more})"


@query("wl_closed_sets", _no_superset(" AND len(y.qs) = len(x.qs)"))
def closed_sets(spark, sf_dir):
    return spark.createDataFrame([(",".join(map(str, s)),) for s in analyzer.closed(analyzer.mine(MINE, MIN, reduced=False))], "items string")


@query("wl_maximal_sets", _no_superset(""))
def maximal_sets(spark, sf_dir):
    return spark.createDataFrame([(",".join(map(str, s)),) for s in analyzer.maximal(analyzer.mine(MINE, MIN, reduced=False))], "items string")
