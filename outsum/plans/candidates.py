"""Candidate spaces: the data cube of a table or a sample, and meets, each with counts and beliefs.

A provider gives (wild, dims, n, ones, sum_u): support, ones and summed belief of each candidate.
``u`` is the belief of a row as a column expression over the dimensions.
"""

from __future__ import annotations

from functools import reduce

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..functions.pattern import ancestors, joined_match, masked, meet_wild
from ..spec import SummarySpec
from . import store
from .sampling import frame


_EXACT = (T.StringType, T.IntegerType, T.LongType, T.ShortType, T.ByteType, T.BooleanType)


def _sums() -> list[Column]:
    return [F.sum("n").alias("n"), F.sum("n1").alias("ones"), F.sum("nu").alias("sum_u")]


def with_belief(cells: DataFrame, u: Column) -> DataFrame:
    return cells.withColumn("nu", F.col("n").cast("double") * u)


def full_cube(cells: DataFrame, spec: SummarySpec, u: Column, max_constants: int | None = None, values: list[list] | None = None) -> DataFrame:
    """Every pattern with non-empty support; max_constants keeps the grouping sets of few constants.  values: those of the dimensions,
    from values_of(), by which the whole cube is grouped as numbers."""
    whole = max_constants is None or max_constants >= len(spec.dims)
    if whole and values is not None:
        d, _, names = keyed_cube(cells, spec, u, values)
        return d.select(*names, "n", "ones", "sum_u")
    d = with_belief(cells, u)
    if whole:
        g = d.cube(*spec.dims)
    else:
        sets = [[x for j, x in enumerate(spec.dims) if not m & spec.bit(j)] for m in range(spec.full + 1) if len(spec.dims) - m.bit_count() <= max_constants]
        g = d.groupingSets([[F.col(x) for x in s] for s in sets], *[F.col(x) for x in spec.dims])
    return g.agg(F.grouping_id().alias("wild"), *_sums()).select("wild", *spec.dims, "n", "ones", "sum_u")


#: Values of a dimension up to which it is numbered in an array that goes to all tasks.
CODED = 1 << 12


def values_of(cells: DataFrame, spec: SummarySpec) -> list[list] | None:
    """The values of each dimension without null, if they are few enough for keyed_cube(); cells that many searches share are read once."""
    kept = getattr(cells, "_values_of", None)
    if kept is not None and kept[0] == tuple(spec.dims):
        return kept[1]
    out = None
    if all(isinstance(cells.schema[x].dataType, _EXACT) for x in spec.dims):
        number = cells.agg(*[F.approx_count_distinct(x).alias(f"k{j}") for j, x in enumerate(spec.dims)]).first()
        if max((k or 0 for k in number), default=0) <= CODED:
            found = cells.agg(*[F.collect_set(x).alias(f"v{j}") for j, x in enumerate(spec.dims)]).first()
            out = [sorted(got, key=str) for got in found]
            if any(reduce(lambda a, j: a * (len(out[j]) + 2), part, 1) >= 1 << 62 for part in _halves(out)):
                out = None
    cells._values_of = (tuple(spec.dims), out)
    return out


def _halves(values: list[list]) -> tuple[list[int], list[int]]:
    """The dimensions of many values, and those of few."""
    order = sorted(range(len(values)), key=lambda j: -len(values[j]))
    return order[: (len(order) + 1) // 2], order[(len(order) + 1) // 2 :]


def keyed_cube(cells: DataFrame, spec: SummarySpec, u: Column, values: list[list] | None) -> tuple[DataFrame, list[str], list[Column]]:
    """full_cube() under keys (keys, n, ones, sum_u), its keys, and the columns that name a pattern (wild, dims) by them.

    With values, a pattern is two numbers with a digit for each dimension (0: wildcard, behind the last: null).  The dimensions of many
    values give way to wildcards first, and those of few within each number of the others, where their groups are together already.
    """
    if values is None:
        return full_cube(cells, spec, u), ["wild", *spec.dims], [F.col(x) for x in ("wild", *spec.dims)]
    sums = lambda d: d.groupBy("high", "low").agg(*[F.sum(x).alias(x) for x in ("n", "ones", "sum_u")])
    listed = lambda j: F.lit(values[j]).cast(f"array<{cells.schema[spec.dims[j]].dataType.simpleString()}>")
    total = lambda parts: reduce(lambda a, b: a + b, parts, F.lit(0).cast("long"))
    own, digit = {}, {}
    halves = _halves(values)
    for name, part in zip(("high", "low"), halves):
        radix = 1
        for j in part:
            place = F.array_position(listed(j), F.col(spec.dims[j])) if values[j] else F.lit(None).cast("long")
            own[j] = F.coalesce(place, F.lit(len(values[j]) + 1).cast("long")) * F.lit(radix).cast("long")
            digit[j] = F.expr(f"({name} div {radix}L) % {len(values[j]) + 2}L"), radix
            radix *= len(values[j]) + 2
    some = lambda part: [[j for i, j in enumerate(part) if m >> i & 1] for m in range(1 << len(part))]
    d = with_belief(cells, u).select(*[own[j].alias(f"d{j}") for j in own], "n", F.col("n1").alias("ones"), F.col("nu").alias("sum_u"))
    high = F.explode(F.array(*[total([F.col(f"d{j}") for j in kept]) for kept in some(halves[0])]))
    d = sums(d.select(high.alias("high"), total([F.col(f"d{j}") for j in halves[1]]).alias("low"), "n", "ones", "sum_u")).repartition("high")
    low = F.explode(F.array(*[F.col("low") - total([digit[j][0] * F.lit(digit[j][1]).cast("long") for j in gone]) for gone in some(halves[1])]))
    d = sums(d.select("high", low.alias("low"), "n", "ones", "sum_u"))
    wild = total([F.when(digit[j][0] == 0, F.lit(spec.bit(j)).cast("long")).otherwise(F.lit(0).cast("long")) for j in own])
    named = [F.when(digit[j][0].between(1, len(values[j])), F.element_at(listed(j), digit[j][0].cast("int"))).alias(x) if values[j] else F.lit(None).cast(cells.schema[x].dataType).alias(x) for j, x in enumerate(spec.dims)]
    return d, ["high", "low"], [wild.alias("wild"), *named]


def cube_parts(cells: DataFrame, spec: SummarySpec, u: Column) -> tuple[list[DataFrame], list[str]]:
    """full_cube() without its values as disjoint tables (wild, n, ones, sum_u), and their paths to drop.

    One dimension after the other, those of many values first, gives way to a wildcard.  A step sums what the steps before gave, so each
    pattern is summed from patterns with one more constant and not from all cells: the work goes with the size of the cube, not with cells times
    grouping sets.  Where the dimensions have few values, a pattern is one number, with a digit for each dimension (0: wildcard).
    """
    sums = lambda d, *keys: d.groupBy(*keys).agg(*[F.sum(x).alias(x) for x in ("n", "ones", "sum_u")])
    number = cells.agg(*[(F.approx_count_distinct(x) + F.max(F.col(x).isNull().cast("long"))).alias(f"k{j}") for j, x in enumerate(spec.dims)]).first()
    number = [k or 0 for k in number]
    d = with_belief(cells, u).select(*spec.dims, "n", F.col("n1").alias("ones"), F.col("nu").alias("sum_u"))
    order = sorted(range(len(number)), key=lambda j: -number[j])
    if max(number) <= CODED:
        found = cells.agg(*[F.collect_set(F.struct(x)).alias(f"v{j}") for j, x in enumerate(spec.dims)]).first()
        values = [sorted((r[0] for r in got if r[0] is not None), key=str) for got in found]  # null has the digit behind the last
        radix = [1]
        for got in values:
            radix.append(radix[-1] * (len(got) + 2))
        coded = radix[-1] < 1 << 62
    else:
        coded = False
    if coded:
        code = [F.coalesce(F.array_position(F.lit(got).cast(f"array<{cells.schema[x].dataType.simpleString()}>"), F.col(x)) if got else F.lit(None).cast("long"), F.lit(len(got) + 1).cast("long")) for x, got in zip(spec.dims, values)]
        d = sums(d.select(reduce(lambda a, b: a + b, [c * F.lit(r) for c, r in zip(code, radix)]).cast("long").alias("key"), "n", "ones", "sum_u"), "key")
    else:
        d = sums(d.withColumn("wild", F.lit(0).cast("long")), "wild", *spec.dims)
    parts, paths = [], []
    for j in [None, *order]:
        if j is not None:
            d = reduce(lambda a, b: a.unionByName(b), parts)
            if coded:
                d = sums(d.withColumn("key", F.col("key") - F.expr(f"(key div {radix[j]}L) % {len(values[j]) + 2}L * {radix[j]}L")), "key")
            else:
                x = spec.dims[j]
                d = sums(d, "wild", *[c for c in spec.dims if c != x]).withColumn("wild", F.col("wild") + F.lit(spec.bit(j)).cast("long")).withColumn(x, F.lit(None).cast(cells.schema[x].dataType))
        part, path = store.stored(d, "cube")
        parts.append(part)
        paths.append(path)
    if coded:
        wild = reduce(lambda a, b: a + b, [F.when(F.expr(f"(key div {radix[j]}L) % {len(got) + 2}L = 0"), F.lit(spec.bit(j))).otherwise(F.lit(0)) for j, got in enumerate(values)]).cast("long")
        parts = [x.select(wild.alias("wild"), "n", "ones", "sum_u") for x in parts]
    return [x.select("wild", "n", "ones", "sum_u") for x in parts], paths


def cube_patterns(sample: DataFrame, spec: SummarySpec) -> DataFrame:
    """(wild, dims, freq): patterns of the cube of a sample, with their frequency in it."""
    return sample.cube(*spec.dims).agg(F.grouping_id().alias("wild"), F.count(F.lit(1)).alias("freq")).select("wild", *spec.dims, "freq")


def count_in(pats: DataFrame, cells: DataFrame, spec: SummarySpec, u: Column, plan: str = "loop") -> DataFrame:
    """Counts of given patterns (wild, dims, ...) over cells.

    loop: a broadcast nested-loop join on the match predicate.  by_mask: rows are widened by the
    masks that occur and meet the patterns by a hash join on mask and values.
    """
    d = with_belief(cells, u)
    p = pats.select(F.col("wild").alias("p_wild"), *[F.col(x).alias("p_" + x) for x in spec.dims])
    if plan == "loop":
        j = d.join(F.broadcast(p), joined_match(spec), "inner")
    elif plan == "by_mask":
        masks = [r[0] for r in p.select("p_wild").distinct().collect()]  # at most 2**d numbers
        wide = d.select("*", F.explode(F.array(*[F.lit(m).cast("long") for m in masks]) if masks else F.expr("array_repeat(0L, 0)")).alias("wild"))
        wide = wide.select("wild", *masked(spec), "n", "n1", "nu").groupBy("wild", *spec.dims).agg(*[F.sum(x).alias(x) for x in ("n", "n1", "nu")])
        same = reduce(lambda a, b: a & b, [F.col(x).eqNullSafe(F.col("p_" + x)) for x in spec.dims], F.col("wild") == F.col("p_wild"))
        j = wide.join(F.broadcast(p), same, "inner").drop("wild")
    else:
        raise ValueError(plan)
    keys = ["p_wild", *["p_" + x for x in spec.dims]]
    out = j.groupBy(*keys).agg(*_sums())
    return out.select(F.col("p_wild").alias("wild"), *[F.col("p_" + x).alias(x) for x in spec.dims], "n", "ones", "sum_u")


def meets(cells: DataFrame, sample: DataFrame, spec: SummarySpec, u: Column) -> DataFrame:
    """(wild, dims, n, ones, sum_u) of the meets of a sample with all rows, as a bag by pattern."""
    s = sample.select(*[F.col(x).alias("s_" + x) for x in spec.dims])
    j = with_belief(cells, u).crossJoin(F.broadcast(s)).withColumn("wild", meet_wild(spec))
    return j.select("wild", *masked(spec), "n", "n1", "nu").groupBy("wild", *spec.dims).agg(*_sums())


def expand(met: DataFrame, spec: SummarySpec) -> DataFrame:
    """Every widening of the meets, regrouped: counts still hold a row once for each sample row that agrees."""
    wide = met.withColumnRenamed("wild", "low").select("*", F.explode(ancestors(F.col("low"), spec)).alias("wild"))
    return wide.select("wild", *masked(spec), "n", "ones", "sum_u").groupBy("wild", *spec.dims).agg(*[F.sum(x).alias(x) for x in ("n", "ones", "sum_u")])


def corrected(wide: DataFrame, sample: DataFrame, spec: SummarySpec) -> DataFrame:
    """Counts divided by the number of sample rows that match the pattern (duplicates count)."""
    f = cube_patterns(sample, spec).select(F.col("wild").alias("f_wild"), *[F.col(x).alias("f_" + x) for x in spec.dims], "freq")
    same = reduce(lambda a, b: a & b, [F.col(x).eqNullSafe(F.col("f_" + x)) for x in spec.dims], F.col("wild") == F.col("f_wild"))
    j = wide.join(F.broadcast(f), same)
    return j.select("wild", *spec.dims, (F.col("n") / F.col("freq")).cast("long").alias("n"), (F.col("ones") / F.col("freq")).cast("long").alias("ones"), (F.col("sum_u") / F.col("freq")).alias("sum_u"), "freq")


def agreement_counts(cells: DataFrame, rows: list, spec: SummarySpec, u: Column) -> DataFrame:
    """(i, agree, n, ones, sum_u): for each sample row the rows by the set of dimensions they share with it.

    The sample is broadcast (its size is the sampler's), one mask expression is compiled whatever
    that size, and at most |sample| * 2**d groups leave a task, however large the table is.
    """
    s = frame(cells.sparkSession, spec, [{**{x: r[x] for x in spec.dims}, "v": 0} for r in rows], cells.schema)
    s = s.select("i", *[F.col(x).alias("s_" + x) for x in spec.dims])
    agree = (F.lit(spec.full).cast("long") - meet_wild(spec)).alias("agree")
    return with_belief(cells, u).crossJoin(F.broadcast(s)).select("i", agree, "n", "n1", "nu").groupBy("i", "agree").agg(*_sums())


def signature_counts(cells: DataFrame, rows: list, spec: SummarySpec, masks: list[Column]) -> DataFrame:
    """(i, agree, m0, m1, ..., n, n1): agreement_counts split by the signature of the rows.

    Beliefs are constant over a signature, so this one scan gives the counts and summed beliefs of all candidates, and
    also the signatures after any of them is chosen.  masks: m0, m1, ... as in signature_table.
    """
    s = frame(cells.sparkSession, spec, [{**{x: r[x] for x in spec.dims}, "v": 0} for r in rows], cells.schema)
    s = s.select("i", *[F.col(x).alias("s_" + x) for x in spec.dims])
    names = [f"m{i}" for i in range(len(masks))]
    agree = (F.lit(spec.full).cast("long") - meet_wild(spec)).alias("agree")
    d = cells.select(*spec.dims, *masks, "n", "n1").crossJoin(F.broadcast(s))
    return d.select("i", agree, *names, "n", "n1").groupBy("i", "agree", *names).agg(F.sum("n").alias("n"), F.sum("n1").alias("n1"))


def lattice_sum(counts: pd.DataFrame, rows: list, spec: SummarySpec) -> pd.DataFrame:
    """Sums over supersets of agreement: a row matches the sample row restricted to mask m iff it agrees on all of m."""
    size = 1 << len(spec.dims)
    sums = np.zeros((3, len(rows), size))
    i, a = counts["i"].to_numpy(np.int64), counts["agree"].to_numpy(np.int64)
    for t, c in enumerate(("n", "ones", "sum_u")):
        np.add.at(sums[t], (i, a), counts[c].to_numpy(float))
    return lattice(sums, rows, spec)


def lattice(sums: np.ndarray, rows: list, spec: SummarySpec) -> pd.DataFrame:
    """The same from an array of (n, ones, sum_u) by sample row and agreement mask; each pattern once."""
    d, size = len(spec.dims), 1 << len(spec.dims)
    for j in range(d):
        view = sums.reshape(3, len(rows), size >> (j + 1), 2, 1 << j)
        view[:, :, :, 0, :] += view[:, :, :, 1, :]
    masks = np.arange(size)
    wild = spec.full ^ masks
    out = pd.DataFrame({"i": np.repeat(np.arange(len(rows)), size), "wild": np.tile(wild, len(rows)), "n": sums[0].ravel().round().astype(np.int64), "ones": sums[1].ravel().round().astype(np.int64), "sum_u": sums[2].ravel()})
    name = np.zeros(len(out), np.int64)  # a number for each pattern, dimension by dimension
    for j, x in enumerate(spec.dims):
        code, _ = pd.factorize(pd.Series([r[x] for r in rows], dtype=object), use_na_sentinel=False)
        own = np.where(out["wild"].to_numpy() & spec.bit(j), -1, code[out["i"].to_numpy()])
        name = np.unique(name * (len(rows) + 2) + own + 1, return_inverse=True)[1]
    keep = np.sort(np.unique(name, return_index=True)[1])
    return out.iloc[keep].reset_index(drop=True)


def lattice_frame(spark, local: pd.DataFrame, rows: list, spec: SummarySpec, schema) -> DataFrame:
    """The candidates of lattice_sum as a table (wild, dims, n, ones, sum_u)."""
    from pyspark.sql import types as T

    fields = [T.StructField("wild", T.LongType()), *[T.StructField(x, schema[x].dataType) for x in spec.dims], T.StructField("n", T.LongType()), T.StructField("ones", T.LongType()), T.StructField("sum_u", T.DoubleType())]
    data = [(int(w), *[None if w & spec.bit(j) else rows[i][x] for j, x in enumerate(spec.dims)], int(n), int(o), float(su)) for i, w, n, o, su in local[["i", "wild", "n", "ones", "sum_u"]].itertuples(index=False)]
    return spark.createDataFrame(data, T.StructType(fields))


def self_meets(sample: DataFrame, spec: SummarySpec) -> DataFrame:
    """Distinct meets of a sample with itself (wild, dims)."""
    s = sample.select(*[F.col(x).alias("s_" + x) for x in spec.dims])
    return sample.select(*spec.dims).crossJoin(F.broadcast(s)).withColumn("wild", meet_wild(spec)).select("wild", *masked(spec)).distinct()


def unique_supports(sample: DataFrame, spec: SummarySpec) -> DataFrame:
    """Distinct support sets in the sample, with the patterns that share each."""
    d = sample.select(*spec.dims, "i").cube(*spec.dims).agg(F.grouping_id().alias("wild"), F.sort_array(F.collect_list("i")).alias("rows"))
    return d.groupBy("rows").agg(F.count(F.lit(1)).alias("patterns"), F.max(F.bit_count("wild")).alias("widest"))
