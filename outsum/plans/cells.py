"""Cells: the rows grouped by all dimensions, with counts of rows and of ones.

Supports, rates, beliefs and gains depend on a row only through its dimensions and outcome, so a table
and its cells give equal results; cells merge by adding, which is what streams use.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..spec import SummarySpec


def build(df: DataFrame, spec: SummarySpec, compress: bool | str = True) -> DataFrame:
    """(dims, n, n1).  compress: True, False, or 'auto' (by the estimated ratio of cells to rows)."""
    d = spec.bind(df)
    if compress == "auto":
        compress = estimate_ratio(d, spec) < 0.7
    if not compress:
        return d.select(*spec.dims, F.lit(1).cast("long").alias("n"), F.col("v").cast("long").alias("n1"))
    return d.groupBy(*spec.dims).agg(F.count(F.lit(1)).alias("n"), F.sum(F.col("v").cast("long")).alias("n1"))


def estimate_ratio(df: DataFrame, spec: SummarySpec) -> float:
    r = df.agg(F.approx_count_distinct(F.struct(*[F.coalesce(F.col(d).cast("string"), F.lit("\0")).alias(d) for d in spec.dims])).alias("c"), F.count(F.lit(1)).alias("n")).first()
    return (r["c"] or 0) / max(r["n"], 1)


def merge(a: DataFrame, b: DataFrame, spec: SummarySpec) -> DataFrame:
    return a.unionByName(b).groupBy(*spec.dims).agg(F.sum("n").alias("n"), F.sum("n1").alias("n1"))
