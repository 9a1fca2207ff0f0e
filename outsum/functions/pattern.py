"""Patterns: a constant or a wildcard for each dimension."""

from __future__ import annotations

from dataclasses import dataclass
from functools import reduce

from pyspark.sql import Column
from pyspark.sql import functions as F

from ..spec import SummarySpec


@dataclass(frozen=True)
class Pattern:
    """wild has a bit for each wildcard (first dimension highest); values hold None under wildcards.

    A None where the bit is 0 is the data value NULL, which is not a wildcard.
    """

    wild: int
    values: tuple

    @classmethod
    def of(cls, spec: SummarySpec, **constants) -> "Pattern":
        unknown = set(constants) - set(spec.dims)
        if unknown:
            raise ValueError(f"no dimension {sorted(unknown)}")
        wild = sum(spec.bit(j) for j, d in enumerate(spec.dims) if d not in constants)
        return cls(wild, tuple(constants.get(d) for d in spec.dims))

    @classmethod
    def root(cls, spec: SummarySpec) -> "Pattern":
        return cls(spec.full, (None,) * len(spec.dims))

    def is_wild(self, j: int) -> bool:
        return bool(self.wild >> (len(self.values) - 1 - j) & 1)

    @property
    def constants(self) -> int:
        return len(self.values) - self.wild.bit_count()

    def holds(self, row) -> bool:
        return all(self.is_wild(j) or row[j] == v for j, v in enumerate(self.values))

    def render(self) -> tuple[str, ...]:
        return tuple("*" if self.is_wild(j) else "NULL" if v is None else str(v) for j, v in enumerate(self.values))

    def __str__(self) -> str:
        return f"({', '.join(self.render())})"


def matches(spec: SummarySpec, p: Pattern) -> Column:
    """Whether a row matches the pattern, in native expressions."""
    tests = [F.col(d).isNull() if v is None else F.col(d).eqNullSafe(F.lit(v)) for j, (d, v) in enumerate(zip(spec.dims, p.values)) if not p.is_wild(j)]
    return reduce(lambda a, b: a & b, tests) if tests else F.lit(True)


def meet_wild(spec: SummarySpec, other: str = "s_") -> Column:
    """Wildcard mask of the meet of a row with another whose columns carry the prefix ``other``."""
    return reduce(lambda a, b: a + b, [F.when(F.col(d).eqNullSafe(F.col(other + d)), F.lit(0)).otherwise(F.lit(spec.bit(j))) for j, d in enumerate(spec.dims)]).cast("long")


def masked(spec: SummarySpec, wild: str = "wild") -> list[Column]:
    """The dimensions with wildcards nulled out."""
    return [F.when(F.col(wild).bitwiseAND(F.lit(spec.bit(j)).cast("long")) == 0, F.col(d)).alias(d) for j, d in enumerate(spec.dims)]


def ancestors(wild: Column, spec: SummarySpec) -> Column:
    """All masks that contain a wildcard mask: the pattern itself and every widening of it."""
    every = F.sequence(F.lit(0).cast("long"), F.lit(spec.full).cast("long"))
    return F.filter(every, lambda m: m.bitwiseAND(wild) == wild)


def relation(p: Pattern, q: Pattern) -> str:
    """equal, contains (p holds q), inside, disjoint (a shared constant differs) or overlap."""
    if p == q:
        return "equal"
    shared = [j for j in range(len(p.values)) if not p.is_wild(j) and not q.is_wild(j)]
    if any(p.values[j] != q.values[j] for j in shared):
        return "disjoint"
    if p.wild & q.wild == q.wild:
        return "contains"
    if p.wild & q.wild == p.wild:
        return "inside"
    return "overlap"


def match_any(spec: SummarySpec, pats: list[Pattern]) -> Column:
    return reduce(lambda a, b: a | b, [matches(spec, p) for p in pats]) if pats else F.lit(False)


def joined_match(spec: SummarySpec, prefix: str = "p_") -> Column:
    """Join condition: the row matches the pattern in the prefixed columns."""
    wild = F.col(prefix + "wild")
    return reduce(lambda a, b: a & b, [(wild.bitwiseAND(F.lit(spec.bit(j)).cast("long")) != 0) | F.col(d).eqNullSafe(F.col(prefix + d)) for j, d in enumerate(spec.dims)])


def joined_relation(spec: SummarySpec, p: str = "p_", q: str = "q_") -> Column:
    """relation() of two patterns in prefixed columns."""
    wild, other = F.col(p + "wild"), F.col(q + "wild")
    apart = F.lit(False)
    for j, d in enumerate(spec.dims):
        apart = apart | ((wild.bitwiseOR(other).bitwiseAND(F.lit(spec.bit(j)).cast("long")) == 0) & ~F.col(p + d).eqNullSafe(F.col(q + d)))
    both = wild.bitwiseAND(other)
    return F.when(apart, "disjoint").when(wild == other, "equal").when(both == other, "contains").when(both == wild, "inside").otherwise("overlap")
