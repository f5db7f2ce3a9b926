"""Query templates over the wide view, and seeded query logs."""

from __future__ import annotations

import math
import random
from collections.abc import Callable, Sequence
from dataclasses import dataclass
from datetime import datetime, timedelta

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from skipblocks import predicates as P
from skipblocks.predicates import Conjunction

SEGMENTS = ("AUTOMOBILE", "BUILDING", "FURNITURE", "HOUSEHOLD", "MACHINERY")
REGIONS = ("AFRICA", "AMERICA", "ASIA", "EUROPE", "MIDDLE EAST")
TYPES = ("ECONOMY", "LARGE", "MEDIUM", "PROMO", "SMALL", "STANDARD")
PRIORITIES = ("1-URGENT", "2-HIGH", "3-MEDIUM", "4-NOT SPECIFIED", "5-LOW")
BRANDS = tuple(f"Brand#{k}" for k in range(1, 26))
#: Discount intervals as literals, so that every engine reads the same numbers.
DISCOUNTS = ((0.01, 0.03), (0.02, 0.04), (0.03, 0.05), (0.04, 0.06), (0.05, 0.07), (0.06, 0.08), (0.07, 0.09))


@dataclass(frozen=True)
class Query:
    query_id: int
    template: str
    filter: Conjunction
    arrival: datetime | None = None
    params: tuple = ()


def zipf_share(rank: int, n: int, factor: float) -> float:
    """Probability of the value of a rank out of n."""
    return rank**-factor / sum(k**-factor for k in range(1, n + 1))


def draw(rng: random.Random, values: Sequence, skew: float):
    return rng.choices(values, [zipf_share(k, len(values), skew) for k in range(1, len(values) + 1)])[0]


def month_start(k: int, year: int = 1995) -> datetime:
    return datetime(year + k // 12, k % 12 + 1, 1)


def add_months(d: datetime, n: int) -> datetime:
    return month_start((d.year - 1995) * 12 + d.month - 1 + n)


def _date(rng: random.Random, months: int = 72) -> datetime:
    return month_start(rng.randrange(months))


def w3(rng: random.Random, skew: float) -> Conjunction:
    d = datetime(1995, 1, 1) + timedelta(days=rng.randrange(60, 2200))
    return P.conjunction(P.eq("c_mktsegment", draw(rng, SEGMENTS, skew)), P.cmp("o_orderdate", "<", d), P.cmp("l_shipdate", ">", d))


def w5(rng: random.Random, skew: float) -> Conjunction:
    d = datetime(1995 + rng.randrange(6), 1, 1)
    return P.conjunction(P.eq("r_name", draw(rng, REGIONS, skew)), P.colcmp("c_nationkey", "=", "s_nationkey"), P.between("o_orderdate", d, add_months(d, 12), True))


def w6(rng: random.Random, skew: float) -> Conjunction:
    d = datetime(1995 + rng.randrange(6), 1, 1)
    return P.conjunction(P.between("l_shipdate", d, add_months(d, 12), True), P.between("l_discount", *draw(rng, DISCOUNTS, skew)), P.cmp("l_quantity", "<", draw(rng, (24, 25), skew)))


def w8(rng: random.Random, skew: float) -> Conjunction:
    return P.conjunction(P.eq("r_name", draw(rng, REGIONS, skew)), P.between("o_orderdate", datetime(1995, 1, 1), datetime(1996, 12, 31)), P.eq("p_type", draw(rng, TYPES, skew)))


def w10(rng: random.Random, skew: float) -> Conjunction:
    d = _date(rng)
    return P.conjunction(P.eq("l_returnflag", "R"), P.between("o_orderdate", d, add_months(d, 3), True))


def w12(rng: random.Random, skew: float) -> Conjunction:
    first = draw(rng, PRIORITIES, skew)
    other = draw(rng, tuple(p for p in PRIORITIES if p != first), skew)
    d = datetime(1995 + rng.randrange(6), 1, 1)
    return P.conjunction(P.isin("o_orderpriority", (first, other)), P.eq("l_linestatus", "F"), P.colcmp("l_shipdate", ">", "o_orderdate"), P.between("l_shipdate", d, add_months(d, 12), True))


def w14(rng: random.Random, skew: float) -> Conjunction:
    d = _date(rng)
    return P.conjunction(P.between("l_shipdate", d, add_months(d, 1), True))


def w19(rng: random.Random, skew: float) -> Conjunction:
    branches = []
    for low, size in ((1, 5), (10, 10), (20, 15)):
        brand, q = draw(rng, BRANDS, skew), low + rng.randrange(10)
        branches.append([P.eq("p_brand", brand), P.between("l_quantity", q, q + 10), P.between("p_size", 1, size)])
    text = " OR ".join("(" + " AND ".join(p.text for p in b) + ")" for b in branches)
    opaque, *implied = relaxed(branches, text)
    return P.conjunction(P.eq("l_linestatus", "O"), opaque, *implied)


def relaxed(branches, text):
    from skipblocks.parsing import relax_dnf

    return relax_dnf(branches, text)


TEMPLATES: dict[str, Callable[[random.Random, float], Conjunction]] = {f.__name__: f for f in (w3, w5, w6, w8, w10, w12, w14, w19)}


def generate(per_template: int, seed: int = 42, skew: float = 0.0, templates: Sequence[str] = tuple(TEMPLATES)) -> list[Query]:
    """Queries of every template in mixed order, a minute apart. skew: Zipf's factor over parameters but dates."""
    rng = random.Random(seed)
    made = [(t, TEMPLATES[t](rng, skew)) for t in templates for _ in range(per_template)]
    rng.shuffle(made)
    return [Query(k, t, c, datetime(2024, 1, 1) + timedelta(minutes=k)) for k, (t, c) in enumerate(made)]


def split(log: list[Query], at: int) -> tuple[list[Query], list[Query]]:
    """The first ``at`` queries by arrival, and the others."""
    ordered = sorted(log, key=lambda q: (q.arrival, q.query_id))
    return ordered[:at], ordered[at:]


EVENT_TYPES = ("click", "view", "purchase", "signup", "error")


def event_log(n: int, seed: int = 42, days: Sequence[int] = tuple(range(24, 31)), users: int = 150, fresh_share: float = 0.1) -> list[Query]:
    """A log over the event table: recurring filters drawn by Zipf's law, and a share of constants never seen before.
    Each query has a day range, which coarse partitions serve."""
    rng = random.Random(seed)
    known = [
        lambda: [P.eq("event_type", "error")],
        lambda: [P.isin("event_type", ("purchase", "signup")), P.cmp("value", ">", draw(rng, (50, 100, 200), 1))],
        lambda: [P.eq("event_type", "purchase"), P.cmp("value", ">", 100)],
        lambda: [P.eq("user_id", draw(rng, range(users), 1.2))],
        lambda: [P.between("value", *draw(rng, ((10, 20), (100, 150), (200, 400)), 1))],
        lambda: [P.eq("get_json_object(props, '$.k')", str(draw(rng, range(100), 1.2)))],
        lambda: [P.eq("event_type", "click"), P.between("hour(ts)", 9, 17)],
        lambda: [P.like("props", '%"k": 1%')],
        lambda: [],
    ]
    out = []
    for k in range(n):
        own = draw(rng, known, 0.7)()
        if rng.random() < fresh_share:
            own = [P.cmp("value", ">", round(rng.uniform(0, 400), 2)), P.eq("event_type", draw(rng, EVENT_TYPES, 1))]
        first = rng.choice(days)
        last = min(max(days), first + rng.randrange(3))
        day = P.between("ts", datetime(2024, 1, first), datetime(2024, 1, 1) + timedelta(days=last), True)
        out.append(Query(k, f"g{own and own[0].text}", P.conjunction(day, *own), datetime(2024, 1, 1) + timedelta(minutes=7 * k)))
    return out


def text_log(table: str, n: int, seed: int, phrases: Sequence[str] = ()) -> list[Query]:
    """A log of string and function filters over a text, page, conversation or vector table; constants by Zipf's law.
    phrases: what documents are searched for."""
    rng = random.Random(seed)
    languages, sources = ("en", "de", "fr", "es", "zh"), tuple(f"src{k}" for k in range(10))
    known = {
        "documents": [
            lambda: [P.eq("lang", draw(rng, languages, 1))],
            lambda: [P.isin("source", (draw(rng, sources, 1), draw(rng, sources, 1))), P.cmp("n_chars", ">", draw(rng, (1000, 2000), 1))],
            lambda: [P.like("text", "%License%")],
            *([lambda: [P.like("text", f"%{draw(rng, phrases, 1.5)}%")]] if phrases else []),
        ],
        "pages": [lambda: [P.like("url", "https://%"), P.like("url", f"%/{draw(rng, languages, 1)}/%")], lambda: [P.like("url", f"%/{draw(rng, languages, 1)}/%")]],
        "conversations": [lambda: [P.eq("role", draw(rng, ("assistant", "user", "system"), 1)), P.cmp("length(text)", ">", draw(rng, (200, 400), 1))]],
        "embeddings": [lambda: [P.eq("label", draw(rng, range(10), 1)), P.udf("leans_up", "embedding")], lambda: [P.udf("leans_up", "embedding")]],
    }[table]
    return [Query(k, table, P.conjunction(*draw(rng, known, 0.5)()), datetime(2024, 1, 1) + timedelta(minutes=k)) for k in range(n)]


def frame(spark: SparkSession, log: list[Query]) -> DataFrame:
    """(query_id, template, arrival, predicates array of text)."""
    return spark.createDataFrame([(q.query_id, q.template, q.arrival, [p.text for p in q.filter.predicates]) for q in log], "query_id long, template string, arrival timestamp_ntz, predicates array<string>")


def values_sql(log: list[Query]) -> str:
    """(query_id, arrival, pred) of a log, as SQL rows, for checks."""
    rows = [f"({q.query_id}, TIMESTAMP '{q.arrival}', {P.sql_value(p.text, 'duck')})" for q in log for p in q.filter.predicates]
    return f"(VALUES {', '.join(rows)}) AS log(query_id, arrival, pred)"


def with_filter(df: DataFrame, c: Conjunction) -> DataFrame:
    return df.where(c.to_column())


def log2(n: int) -> float:
    return math.log2(n) if n else 0.0


def count_rows(df: DataFrame, c: Conjunction) -> int:
    return df.where(c.to_column()).agg(F.count("*")).first()[0]
