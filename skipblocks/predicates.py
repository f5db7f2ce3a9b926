"""Filter literals, predicates (OR of literals) and conjunctions (AND of predicates), with their normal form.

A literal's column is the text of an SQL expression, so JSON fields and calls are columns too. A predicate that is NULL
for a row is not satisfied.
"""

from __future__ import annotations

import re
from dataclasses import dataclass
from datetime import date, datetime
from functools import reduce

from pyspark.sql import Column
from pyspark.sql import functions as F

Value = int | float | str | bool | datetime


def sql_value(v: Value, dialect: str = "spark") -> str:
    if isinstance(v, bool):
        return "true" if v else "false"
    if isinstance(v, datetime):
        return f"{'TIMESTAMP_NTZ' if dialect == 'spark' else 'TIMESTAMP'} '{v:%Y-%m-%d %H:%M:%S}'"
    if isinstance(v, date):
        return f"DATE '{v}'"
    if isinstance(v, str):
        return "'" + (v.replace("\\", "\\\\").replace("'", "\\'") if dialect == "spark" else v.replace("'", "''")) + "'"
    if isinstance(v, float):
        return f"{v!r}D" if dialect == "spark" else f"{v!r}::DOUBLE"
    return repr(v)


def order_key(v: Value) -> tuple:
    return (isinstance(v, str), str(type(v)) if not isinstance(v, int | float) else "", v)


@dataclass(frozen=True)
class In:
    """Equality with one value or any of several."""

    column: str
    values: tuple[Value, ...]

    def sql(self, dialect: str = "spark") -> str:
        if len(self.values) == 1:
            return f"{self.column} = {sql_value(self.values[0], dialect)}"
        return f"{self.column} IN ({', '.join(sql_value(v, dialect) for v in self.values)})"


@dataclass(frozen=True)
class Range:
    column: str
    low: Value | None = None
    high: Value | None = None
    low_open: bool = False
    high_open: bool = False

    def sql(self, dialect: str = "spark") -> str:
        parts = []
        if self.low is not None:
            parts.append(f"{self.column} {'>' if self.low_open else '>='} {sql_value(self.low, dialect)}")
        if self.high is not None:
            parts.append(f"{self.column} {'<' if self.high_open else '<='} {sql_value(self.high, dialect)}")
        return " AND ".join(parts) or f"{self.column} IS NOT NULL"

    def holds(self, v: Value) -> bool:
        return (self.low is None or (v > self.low if self.low_open else v >= self.low)) and (self.high is None or (v < self.high if self.high_open else v <= self.high))

    def empty(self) -> bool:
        if self.low is None or self.high is None:
            return False
        return self.low > self.high or (self.low == self.high and (self.low_open or self.high_open))


@dataclass(frozen=True)
class Like:
    column: str
    pattern: str

    def sql(self, dialect: str = "spark") -> str:
        return f"{self.column} LIKE {sql_value(self.pattern, dialect)}"

    def regex(self) -> re.Pattern:
        return re.compile("".join(".*" if c == "%" else "." if c == "_" else re.escape(c) for c in self.pattern), re.DOTALL)


@dataclass(frozen=True)
class NotNull:
    column: str

    def sql(self, dialect: str = "spark") -> str:
        return f"{self.column} IS NOT NULL"


@dataclass(frozen=True)
class NotEqual:
    column: str
    value: Value

    def sql(self, dialect: str = "spark") -> str:
        return f"{self.column} <> {sql_value(self.value, dialect)}"


@dataclass(frozen=True)
class Compare:
    """Two columns: =, <, <=, >, >= or <>. ``compare`` writes the greater one right."""

    column: str
    op: str
    other: str

    def sql(self, dialect: str = "spark") -> str:
        return f"{self.column} {self.op} {self.other}"


@dataclass(frozen=True)
class Call:
    """A boolean function that the session knows; deterministic. duck: what it is in the checking SQL."""

    name: str
    arguments: tuple[str, ...]
    duck: str = ""

    @property
    def column(self) -> str:
        return self.sql()

    def sql(self, dialect: str = "spark") -> str:
        return self.duck if dialect != "spark" and self.duck else f"{self.name}({', '.join(self.arguments)})"


@dataclass(frozen=True)
class Opaque:
    """Any other boolean expression, by its text. ``implied`` are predicates that it implies."""

    text: str

    @property
    def column(self) -> str:
        return self.text

    def sql(self, dialect: str = "spark") -> str:
        return f"({self.text})"


Literal = In | Range | Like | NotNull | NotEqual | Compare | Call | Opaque


@dataclass(frozen=True)
class Predicate:
    literals: tuple[Literal, ...]

    def sql(self, dialect: str = "spark") -> str:
        texts = sorted(x.sql(dialect) for x in self.literals)
        return texts[0] if len(texts) == 1 else "(" + " OR ".join(f"({t})" for t in texts) + ")"

    @property
    def text(self) -> str:
        return self.sql()

    @property
    def columns(self) -> tuple[str, ...]:
        return tuple(sorted({x.column for x in self.literals} | {x.other for x in self.literals if isinstance(x, Compare)}))


@dataclass(frozen=True)
class Conjunction:
    predicates: tuple[Predicate, ...]
    unsatisfiable: bool = False

    def sql(self, dialect: str = "spark") -> str:
        if self.unsatisfiable:
            return "false"
        return " AND ".join(f"({p.sql(dialect)})" for p in self.predicates) or "true"

    @property
    def text(self) -> str:
        return self.sql()

    def to_column(self) -> Column:
        return F.coalesce(F.expr(self.sql()), F.lit(False))


def one_of(*literals: Literal) -> Predicate:
    return Predicate(tuple(sorted(set(literals), key=lambda x: x.sql())))


def eq(column: str, value: Value) -> Predicate:
    return one_of(In(column, (value,)))


def isin(column: str, values) -> Predicate:
    return one_of(In(column, tuple(sorted(set(values), key=order_key))))


def between(column: str, low: Value, high: Value, high_open: bool = False) -> Predicate:
    return one_of(Range(column, low, high, False, high_open))


def cmp(column: str, op: str, value: Value) -> Predicate:
    if op in ("=", "=="):
        return eq(column, value)
    if op in ("<>", "!="):
        return one_of(NotEqual(column, value))
    return one_of({"<": Range(column, None, value, False, True), "<=": Range(column, None, value), ">": Range(column, value, None, True), ">=": Range(column, value)}[op])


def like(column: str, pattern: str) -> Predicate:
    return one_of(Like(column, pattern))


def colcmp(column: str, op: str, other: str) -> Predicate:
    flip = {">": "<", ">=": "<="}
    if op in flip:
        column, op, other = other, flip[op], column
    elif op in ("=", "<>") and other < column:
        column, other = other, column
    return one_of(Compare(column, op, other))


def udf(name: str, *arguments: str, duck: str = "") -> Predicate:
    return one_of(Call(name, arguments, duck))


def any_of(*predicates: Predicate) -> Predicate:
    return one_of(*[x for p in predicates for x in p.literals])


def conjunction(*predicates: Predicate) -> Conjunction:
    return normalize(Conjunction(tuple(predicates)))


def intersect(a: Range, b: Range) -> Range:
    low, low_open = max(((r.low, r.low_open) for r in (a, b) if r.low is not None), default=(None, False))
    highs = [(r.high, r.high_open) for r in (a, b) if r.high is not None]
    high = min((h for h, _ in highs), default=None)
    return Range(a.column, low, high, low_open, any(o for h, o in highs if h == high))


def normalize(c: Conjunction) -> Conjunction:
    """One interval or value list for each column, values sorted, no repeats, in order of text; a conjunction that no
    row can satisfy is marked."""
    ranges: dict[str, Range] = {}
    lists: dict[str, set] = {}
    rest: set[Predicate] = set()
    for p in c.predicates:
        x = p.literals[0]
        if len(p.literals) > 1:
            rest.add(fuse(p))
        elif isinstance(x, Range):
            ranges[x.column] = intersect(ranges[x.column], x) if x.column in ranges else x
        elif isinstance(x, In):
            lists[x.column] = lists[x.column] & set(x.values) if x.column in lists else set(x.values)
        else:
            rest.add(p)
    bad = c.unsatisfiable
    for column, values in lists.items():
        if (r := ranges.pop(column, None)) is not None:
            values = {v for v in values if r.holds(v)}
        bad |= not values
        if values:
            rest.add(isin(column, values))
    for r in ranges.values():
        bad |= r.empty()
        rest.add(one_of(r))
    return Conjunction(tuple(sorted(rest, key=lambda p: p.text)), bad)


def fuse(p: Predicate) -> Predicate:
    """Value lists of one column joined, and intervals of one column that overlap."""
    lists: dict[str, set] = {}
    ranges: dict[str, list[Range]] = {}
    rest: list[Literal] = []
    for x in p.literals:
        if isinstance(x, In):
            lists.setdefault(x.column, set()).update(x.values)
        elif isinstance(x, Range):
            ranges.setdefault(x.column, []).append(x)
        else:
            rest.append(x)
    for column, own in ranges.items():
        closed = [r for r in own if r.low is not None]
        joined = [r for r in own if r.low is None]
        if joined:
            joined = [max(joined, key=lambda r: (r.high is None, r.high or 0, not r.high_open) if not isinstance(r.high, str | datetime) else (False, r.high, not r.high_open))]
        for r in sorted(closed, key=lambda r: (r.low, r.low_open)):
            last = joined[-1] if joined else None
            if last is not None and (last.high is None or r.low < last.high or (r.low == last.high and not (r.low_open and last.high_open))):
                if last.high is not None and (r.high is None or (r.high, not r.high_open) > (last.high, not last.high_open)):
                    joined[-1] = Range(column, last.low, r.high, last.low_open, r.high_open)
            else:
                joined.append(r)
        rest += joined
    rest += [In(c, tuple(sorted(v, key=order_key))) for c, v in lists.items()]
    return one_of(*rest)


def all_true(columns: list[Column]) -> Column:
    return reduce(lambda a, b: a & b, columns, F.lit(True))


_KINDS = {k.__name__: k for k in (In, Range, Like, NotNull, NotEqual, Compare, Call, Opaque)}


def _value_out(v):
    if isinstance(v, tuple):
        return [_value_out(x) for x in v]
    return {"time": v.isoformat(), "date": not isinstance(v, datetime)} if isinstance(v, date) else v


def _value_in(v):
    if isinstance(v, list):
        return tuple(map(_value_in, v))
    if isinstance(v, dict):
        return date.fromisoformat(v["time"]) if v["date"] else datetime.fromisoformat(v["time"])
    return v


def to_plain(c: Conjunction) -> dict:
    """A conjunction as lists, numbers and strings, for storing."""
    literal = lambda x: {"kind": type(x).__name__} | {k: _value_out(v) for k, v in vars(x).items()}
    return {"predicates": [[literal(x) for x in p.literals] for p in c.predicates], "unsatisfiable": c.unsatisfiable}


def from_plain(plain: dict) -> Conjunction:
    literal = lambda x: _KINDS[x["kind"]](**{k: _value_in(v) for k, v in x.items() if k != "kind"})
    return Conjunction(tuple(Predicate(tuple(literal(x) for x in p)) for p in plain["predicates"]), plain["unsatisfiable"])
