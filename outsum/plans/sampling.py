"""Uniform samples of an exact size, the same in every engine, and nested fractions."""

from __future__ import annotations

from hashlib import md5
from heapq import nsmallest

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.pandas.types import to_arrow_type

from ..spec import Sampler, SummarySpec, unit
from . import digest


def draw_key(seed: int, round_: int | str):
    return F.md5(F.concat_ws(":", F.col("id"), F.lit(str(seed)), F.lit(str(round_))).cast("binary"))


def bottom_k(bound: DataFrame, spec: SummarySpec, size: int, seed: int = 0, round_: int | str = 0) -> DataFrame:
    """The rows with the least hash of id, seed and round: a top-k, so each task sends at most ``size`` rows."""
    if "id" not in bound.columns:
        raise ValueError("sampling needs id columns")
    return bound.select(*spec.dims, "v", "id").orderBy(draw_key(seed, round_), "id").limit(size)


#: Rows that one pass brings to the driver at most (a larger sample comes alone), and rounds that it serves.
BLOCK_ROWS = 100_000
PASS_ROUNDS = 16


def blocks(bound: DataFrame, spec: SummarySpec, sampler: Sampler) -> list[list]:
    """Disjoint samples for many rounds from one pass; a table too small for them gives fewer."""
    rounds = max(1, min(sampler.rounds, BLOCK_ROWS // max(sampler.size, 1)))
    rows = bottom_k(bound, spec, sampler.size * rounds, sampler.seed, "blocks").collect()
    return [rows[i : i + sampler.size] for i in range(0, len(rows) - sampler.size + 1, sampler.size)]


def several(bound: DataFrame, spec: SummarySpec, size: int, seed: int, rounds: range, total: int) -> dict[int, list]:
    """bottom_k of several rounds from one pass."""
    return {r: rows for (_, r), rows in of_draws(bound, spec, size, [(seed, r) for r in rounds], total).items()}


def of_draws(bound: DataFrame, spec: SummarySpec, size: int, draws: list[tuple[int, int]], total: int) -> dict[tuple[int, int], list]:
    """bottom_k of several seeds and rounds from one pass.

    A row goes on for the rounds under whose salt its hash is below a bound that about ``size`` rows of the table stay
    under; of those few, the least are ranked in each round.  A round that got too few is drawn alone.  Tasks hash in arrays, all
    rows of a batch at once.
    """
    alone = lambda k: bottom_k(bound, spec, size, *draws[k]).collect()
    share = (size + 8 * size**0.5 + 16) / max(total, 1)
    if share > 0.25:
        return {draw: alone(k) for k, draw in enumerate(draws)}
    cut = int(share * 16**8)
    tails = [f":{seed}:{r}".encode() for seed, r in draws]

    def emit(batches):
        for b in batches:
            ids = b.column("id")
            at, of = [np.zeros(0, np.int64)], [np.zeros(0, np.int64)]
            for k, rows, head in digest.heads(ids, tails):
                at.append(rows[head < cut])
                of.append(np.full(len(at[-1]), k))
            for k, tail in enumerate(tails):
                at.append(digest.longer(ids, tail))
                of.append(np.full(len(at[-1]), k))
            at, of = np.concatenate(at), np.concatenate(of)
            out = b.take(pa.array(at))
            keys = [md5(i.encode() + tails[k]).hexdigest() for i, k in zip(out.column("id").to_pylist(), of.tolist())]
            out = pa.record_batch([*out.columns, pa.array(of, pa.int32()), pa.array(keys, pa.string())], names=[*out.schema.names, "draw_", "key_"])
            yield out.filter(pc.less(out.column("key_"), f"{cut:08x}"))

    own = bound.select(*spec.dims, "v", "id")
    fields = T.StructType([*own.schema.fields, T.StructField("draw_", T.IntegerType()), T.StructField("key_", T.StringType())])
    low = own.mapInArrow(emit, fields)
    place = F.row_number().over(Window.partitionBy("draw_").orderBy("key_", "id"))
    out: list[list] = [[] for _ in draws]
    for row in low.withColumn("place_", place).filter(F.col("place_") <= size).orderBy("draw_", "place_").collect():
        out[row["draw_"]].append(row)
    return {draw: rows if len(rows) == size else alone(k) for k, (draw, rows) in enumerate(zip(draws, out))}


#: Rows up to which a table is hashed on the driver, as a broadcast would send it: rounds then cost no pass.
DRIVER_ROWS = 1 << 17


class Draws:
    """The sample of each round, as driver rows (their number is the sample size).

    total: rows of the table, if known; expected: rounds that the search will ask for, if known.  Searches over one table may share
    ``pool`` (seed to draws): a fresh sample is the head of a larger one of the same seed and round, so one pass serves all sizes.
    """

    def __init__(self, bound: DataFrame, spec: SummarySpec, sampler: Sampler, total: int | None = None, expected: int | None = None) -> None:
        self.bound, self.spec, self.sampler, self.total, self.expected = bound, spec, sampler, total, expected
        self.kept: dict[int, list] = {}
        self.cut: list[list] | None = None
        self.all: list | None = None
        self.pool: Pool | None = None

    def rows(self, round_: int) -> list:
        s = self.sampler
        if not s.redraw:
            round_ = 0
        elif s.kind == "blocks":
            if self.cut is None:
                self.cut = blocks(self.bound, self.spec, s)
            if round_ < len(self.cut):
                return self.cut[round_]
        if self.pool is not None and s.redraw and s.kind == "fresh":
            return self.pool.rows(s.seed, round_, s.size)
        if round_ not in self.kept:
            n = max(1, min(PASS_ROUNDS, BLOCK_ROWS // max(s.size, 1), (self.expected or PASS_ROUNDS) - round_)) if s.redraw else 1
            if self.total is None:
                self.total = self.bound.count()
            if self.total <= DRIVER_ROWS:
                return self._hashed(round_)
            self.kept = several(self.bound, self.spec, s.size, s.seed, range(round_, round_ + n), self.total)
        return self.kept[round_]

    def _hashed(self, round_: int) -> list:
        """bottom_k of a table that is on the driver."""
        if self.all is None:
            self.all = self.bound.select(*self.spec.dims, "v", "id").collect()
            self.ids = [r["id"] for r in self.all]
        tail = f":{self.sampler.seed}:{round_}"
        keys = [(md5((i + tail).encode()).hexdigest(), i, k) for k, i in enumerate(self.ids)]
        self.kept = {round_: [self.all[k] for _, _, k in nsmallest(self.sampler.size, keys)]}
        return self.kept[round_]


class Pool:
    """Fresh samples of one table for many searches: of each seed the rounds that were drawn, at the greatest size that was asked for."""

    def __init__(self, bound: DataFrame, spec: SummarySpec, size: int, rounds: int, total: int) -> None:
        self.bound, self.spec, self.size, self.rounds, self.total = bound, spec, size, max(1, rounds), total
        self.draws: dict[int, Draws] = {}

    def ahead(self, seeds) -> None:
        """All rounds of these seeds, as many seeds a pass as BLOCK_ROWS lets; a table that is hashed on the driver needs no pass."""
        many = BLOCK_ROWS // max(self.size * self.rounds, 1)
        if self.total <= DRIVER_ROWS or not many:
            return
        for lo in range(0, len(seeds), many):
            some = list(seeds[lo : lo + many])
            got = of_draws(self.bound, self.spec, self.size, [(s, r) for s in some for r in range(self.rounds)], self.total)
            for s in some:
                self.draws[s] = _Keeping(self.bound, self.spec, Sampler(self.size, s), self.total, self.rounds)
                self.draws[s].held = {r: got[s, r] for r in range(self.rounds)}

    def rows(self, seed: int, round_: int, size: int) -> list:
        if size > self.size:
            self.size, self.draws = size, {}
        if seed not in self.draws:
            self.draws[seed] = _Keeping(self.bound, self.spec, Sampler(self.size, seed), self.total, self.rounds)
        return self.draws[seed].rows(round_)[:size]


class _Keeping(Draws):
    """Draws that keep the rounds that were drawn before."""

    def rows(self, round_: int) -> list:
        held = self.__dict__.setdefault("held", {})
        if round_ not in held:
            super().rows(round_)
            held.update(self.kept)
        return held[round_]


def frame(spark, spec: SummarySpec, rows: list, schema) -> DataFrame:
    """Sample rows as a table (i, dims, v)."""
    fields = [T.StructField("i", T.IntegerType()), *[T.StructField(d, schema[d].dataType) for d in spec.dims], T.StructField("v", T.IntegerType())]
    schema = T.StructType(fields)
    columns = [range(len(rows)), *[[r[d] for r in rows] for d in spec.dims], [int(r["v"]) for r in rows]]
    # an Arrow table becomes a local relation, so broadcasting it takes no job
    return spark.createDataFrame(pa.table([pa.array(list(c), to_arrow_type(f.dataType)) for c, f in zip(columns, fields)], names=schema.names), schema)


def nested_fraction(df: DataFrame, fraction: float, id_col: str = "id") -> DataFrame:
    """Rows whose salted hash falls under the fraction: larger fractions hold smaller ones."""
    return df if fraction >= 1 else df.filter(unit(F.concat(F.col(id_col), F.lit(":n"))) < fraction)
