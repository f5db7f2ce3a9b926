import random
from datetime import datetime

import duckdb
import pytest

from skipblocks import implication as I
from skipblocks import predicates as P
from skipblocks.parsing import parse_filter


def test_normal_form():
    c = P.conjunction(P.cmp("a", ">", 3), P.cmp("a", "<=", 9), P.isin("b", (2, 1)), P.eq("b", 2))
    assert c.text == "(a > 3 AND a <= 9) AND (b = 2)"
    assert P.conjunction(P.cmp("a", ">", 3), P.cmp("a", "<", 3)).unsatisfiable
    assert P.conjunction(P.eq("a", 1), P.cmp("a", ">", 5)).unsatisfiable
    assert P.fuse(P.any_of(P.between("a", 1, 5), P.between("a", 4, 9))) == P.between("a", 1, 9)


def test_rules():
    assert I.implies(P.eq("a", 1), P.isin("a", (1, 2)))
    assert I.implies(P.cmp("a", ">", 32), P.cmp("a", ">", 21)) and not I.implies(P.cmp("a", ">", 21), P.cmp("a", ">", 32))
    assert I.implies(P.cmp("a", ">", 5), P.cmp("a", ">=", 5)) and not I.implies(P.cmp("a", ">=", 5), P.cmp("a", ">", 5))
    assert I.implies(P.eq("a", "abc"), P.like("a", "ab%")) and I.implies(P.like("a", "abc%"), P.like("a", "ab%")) and I.implies(P.like("a", "x%"), P.like("a", "%x%"))
    assert not I.implies(P.like("a", "ab%"), P.like("a", "%abc%"))
    assert I.implies(P.colcmp("a", "<", "b"), P.colcmp("b", ">=", "a")) and I.implies(P.colcmp("a", "=", "b"), P.colcmp("a", "<=", "b"))
    assert I.implies(P.eq("a", 1), P.one_of(P.NotNull("a"))) and I.implies(P.isin("a", (1, 2)), P.cmp("a", "<>", 3))
    assert I.implies(P.any_of(P.eq("a", 1), P.eq("b", 2)), P.any_of(P.eq("a", 1), P.eq("b", 2), P.eq("c", 3)))
    assert not I.implies(P.udf("f", "x"), P.udf("g", "x"))
    assert I.set_implies(P.conjunction(P.eq("a", 1), P.eq("b", 2)), P.conjunction(P.isin("a", (1, 5))))


def _random_predicate(rng):
    kind = rng.randrange(6)
    c = rng.choice("ab")
    if kind == 0:
        return P.isin(c, rng.sample(range(6), rng.randint(1, 3)))
    if kind == 1:
        return P.cmp(c, rng.choice(("<", "<=", ">", ">=", "<>")), rng.randrange(6))
    if kind == 2:
        return P.between(c, *sorted(rng.sample(range(6), 2)), rng.random() < 0.5)
    if kind == 3:
        return P.colcmp("a", rng.choice(("<", "<=", "=", ">", ">=", "<>")), "b")
    if kind == 4:
        return P.one_of(P.NotNull(c))
    return P.any_of(_random_predicate(rng), _random_predicate(rng))


def test_rules_are_sound():
    """No row of a small grid, with nulls, satisfies a predicate but not one that it is said to imply."""
    rng, db = random.Random(4), duckdb.connect()
    values = [None, 0, 1, 2, 3, 4, 5]
    db.execute("CREATE TABLE t AS SELECT * FROM (VALUES " + ",".join(f"({'NULL' if a is None else a}, {'NULL' if b is None else b})" for a in values for b in values) + ") AS t(a, b)")
    hits = 0
    for _ in range(3000):
        a, b = _random_predicate(rng), _random_predicate(rng)
        if I.implies(a, b):
            hits += 1
            assert db.execute(f"SELECT count(*) FROM t WHERE ({a.sql('duck')}) AND NOT coalesce(({b.sql('duck')}), false)").fetchall()[0][0] == 0, (a.text, b.text)
    assert hits > 100


@pytest.mark.parametrize("text", ["a = 'x' AND b > 3 AND b <= 7", "a IN ('x', 'y') AND ts >= TIMESTAMP_NTZ '2024-01-01 00:00:00'", "c LIKE 'ab%' AND a <> 'z'", "x < y", "a BETWEEN 1 AND 5"])
def test_parsing_round_trip(spark, text):
    c = parse_filter(spark, text)
    assert parse_filter(spark, c.text).text == c.text and c.predicates


def test_disjunctive_filter_is_relaxed(spark):
    c = parse_filter(spark, "(a = 1 AND b < 5) OR (a = 2 AND b < 9)")
    assert P.isin("a", (1, 2)) in c.predicates and P.cmp("b", "<", 9) in c.predicates


def test_values_as_sql():
    assert P.eq("a", "it's").sql("duck") == "a = 'it''s'" and P.cmp("t", ">", datetime(2024, 1, 2)).sql("duck") == "t > TIMESTAMP '2024-01-02 00:00:00'"
