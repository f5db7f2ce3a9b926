"""Features, and the bit vector that says which of them a row satisfies."""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from skipblocks.predicates import Conjunction

#: Bits in a word of a vector; the sign bit stays clear.
WORD = 63


@dataclass(frozen=True)
class Feature:
    filter: Conjunction
    weight: int = 1
    gain: int = 0


@dataclass(frozen=True)
class FeatureSet:
    features: tuple[Feature, ...]
    version: int = 1
    weights: tuple[int, ...] = field(init=False)

    def __post_init__(self):
        object.__setattr__(self, "weights", tuple(f.weight for f in self.features))

    def __len__(self) -> int:
        return len(self.features)

    @property
    def full(self) -> int:
        return (1 << len(self.features)) - 1

    def sql(self, dialect: str = "spark") -> str:
        """The vector as an SQL expression, for up to 63 features."""
        if not self.features:
            return "CAST(0 AS BIGINT)"
        return " + ".join(f"(CASE WHEN {f.filter.sql(dialect)} THEN CAST({1 << k} AS BIGINT) ELSE 0 END)" for k, f in enumerate(self.features))


def bits(features: list[Feature]) -> Column:
    """One projected expression inside generated code: no function call a row, no Python."""
    out = F.lit(0).cast("long")
    for k, f in enumerate(features):
        out = out.bitwiseOR(F.shiftleft(f.filter.to_column().cast("long"), k))
    return out


def featurize(df: DataFrame, fs: FeatureSet, name: str = "fv") -> DataFrame:
    """df with its vector: a long for up to 63 features, else an array of longs. Map-only."""
    if len(fs) <= WORD:
        return df.withColumn(name, bits(list(fs.features)))
    return df.withColumn(name, F.array(*[bits(list(fs.features[k : k + WORD])) for k in range(0, len(fs), WORD)]))


def to_int(vector: int | list[int]) -> int:
    """A stored vector as one Python number."""
    if isinstance(vector, int):
        return vector
    return sum(int(w) << (WORD * k) for k, w in enumerate(vector))


def to_words(value: int, n_features: int) -> list[int]:
    return [value >> (WORD * k) & ((1 << WORD) - 1) for k in range(max(1, -(-n_features // WORD)))]
