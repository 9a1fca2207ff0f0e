"""What a summary is about: dimensions, 0/1 outcome, row id; and when a search stops."""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T


@dataclass(frozen=True)
class SummarySpec:
    """Dimensions (categorical, compared by equality), outcome and the columns that identify a row."""

    dims: tuple[str, ...]
    outcome: str = "v"
    id_cols: tuple[str, ...] = ("id",)

    def __post_init__(self) -> None:
        object.__setattr__(self, "dims", tuple(self.dims))
        object.__setattr__(self, "id_cols", tuple(self.id_cols))
        if not self.dims or len(self.dims) > 60:
            raise ValueError("between 1 and 60 dimensions are needed")
        if len(set(self.dims)) != len(self.dims) or self.outcome in self.dims:
            raise ValueError("dimension names must differ from each other and from the outcome")

    @property
    def full(self) -> int:
        """The wildcard mask of the root pattern."""
        return (1 << len(self.dims)) - 1

    def bit(self, j: int) -> int:
        """Mask bit of dimension j: the first dimension has the highest bit, as in grouping_id()."""
        return 1 << (len(self.dims) - 1 - j)

    def bind(self, df: DataFrame) -> DataFrame:
        """(dims, outcome as int, id as string) with rows of null outcome left out; checks types."""
        kinds = {f.name: f.dataType for f in df.schema.fields}
        for c in (*self.dims, self.outcome):
            if c not in kinds:
                raise ValueError(f"no column {c}")
        for c in self.dims:
            if isinstance(kinds[c], (T.ArrayType, T.MapType, T.StructType, T.VariantType)):
                raise TypeError(f"dimension {c} is {kinds[c].simpleString()}; extract a scalar first")
            if isinstance(kinds[c], (T.DayTimeIntervalType, T.YearMonthIntervalType, T.CalendarIntervalType)):
                raise TypeError(f"dimension {c} is an interval; band it first")
        v = F.col(self.outcome).cast("int")
        ids = [i for i in self.id_cols if i in kinds]
        key = [F.concat_ws("-", *[F.col(i).cast("string") for i in ids]).alias("id")] if ids else []
        return df.filter(v.isNotNull()).select(*self.dims, v.alias("v"), *key)


@dataclass(frozen=True)
class Stop:
    """When a search ends; the root counts as a pattern."""

    max_patterns: int | None = None
    kl_at_most: float | None = None
    min_gain: float = 0.0
    seconds: float | None = None
    patience: int = 0


@dataclass(frozen=True)
class Sampler:
    """A uniform sample of ``size`` rows, drawn anew each round unless ``redraw`` is off.

    kind: 'fresh' takes the least hashes under a salt of the round, so samples of different rounds are
    independent; 'blocks' cuts disjoint samples of up to ``rounds`` rounds out of one longer draw, and goes on
    with fresh ones when the table has no further block.  Either way one pass serves several rounds.
    """

    size: int
    seed: int = 0
    redraw: bool = True
    kind: str = "fresh"
    rounds: int = 50


@dataclass
class FitOptions:
    tol: float = 1e-6
    relative: bool = True
    max_sweeps: int = 500
    update: str = "logit"
    max_signatures: int = 1_000_000
    fit_on: str = "sample"
    extra: dict = field(default_factory=dict)


def unit(salted: Column) -> Column:
    """Uniform number in [0, 1) from the md5 of a string column: the same in every engine."""
    return F.conv(F.substring(F.md5(salted.cast("binary")), 1, 8), 16, 10).cast("double") / F.lit(4294967296.0)
