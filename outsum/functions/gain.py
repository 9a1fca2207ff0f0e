"""Estimated gain of a candidate, its total order, and SQL names for both."""

from __future__ import annotations

import numpy as np
from pyspark.sql import Column, SparkSession
from pyspark.sql import functions as F

from ..spec import SummarySpec

EPS = 1e-12


def _c(x) -> Column:
    return F.col(x) if isinstance(x, str) else x


def estimated(n="n", ones="ones", sum_u="sum_u") -> Column:
    """Support times the KL divergence of the true rate from the expected one; 0 log 0 counts as 0."""
    n, ones, su = _c(n).cast("double"), _c(ones).cast("double"), _c(sum_u)
    g = F.least(F.greatest(su / n, F.lit(EPS)), F.lit(1 - EPS))
    f = ones / n
    up = F.when(ones > 0, ones * F.log(f / g)).otherwise(F.lit(0.0))
    down = F.when(ones < n, (n - ones) * F.log((1 - f) / (1 - g))).otherwise(F.lit(0.0))
    return F.when(n > 0, up + down).otherwise(F.lit(0.0))


def estimated_np(n, ones, sum_u):
    n, ones = np.asarray(n, float), np.asarray(ones, float)
    g = np.clip(np.asarray(sum_u, float) / np.maximum(n, 1), EPS, 1 - EPS)
    f = ones / np.maximum(n, 1)
    with np.errstate(divide="ignore", invalid="ignore"):
        up = np.where(ones > 0, ones * np.log(f / g), 0.0)
        down = np.where(ones < n, (n - ones) * np.log((1 - f) / (1 - g)), 0.0)
    return up + down


def order_by(spec: SummarySpec) -> list[Column]:
    """Best first; ties by support, fewer constants, mask and values (null first), so that every engine picks the same."""
    values = [F.col(d).cast("string").asc_nulls_first() for d in spec.dims]
    return [F.round("gain", 9).desc(), F.col("n").desc(), F.bit_count("wild").desc(), F.col("wild").asc(), *values]


def value_order(p) -> tuple:
    """Sort key of a pattern's values in the same order (text by its UTF-8 bytes)."""
    return tuple((0, b"") if v is None else (1, str(v).encode()) for v in p.values)


def register_sql(spark: SparkSession) -> None:
    """SQL functions outsum_gain(n, ones, sum_u) and outsum_kl(v, u)."""
    spark.sql(
        "CREATE OR REPLACE TEMPORARY FUNCTION outsum_gain(n DOUBLE, ones DOUBLE, sum_u DOUBLE) RETURNS DOUBLE RETURN "
        f"CASE WHEN n > 0 THEN CASE WHEN ones > 0 THEN ones * ln((ones / n) / least(greatest(sum_u / n, {EPS}D), 1 - {EPS}D)) ELSE 0D END "
        f"+ CASE WHEN ones < n THEN (n - ones) * ln((1 - ones / n) / (1 - least(greatest(sum_u / n, {EPS}D), 1 - {EPS}D))) ELSE 0D END ELSE 0D END"
    )
    spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION outsum_kl(v DOUBLE, u DOUBLE) RETURNS DOUBLE RETURN CASE WHEN v > 0.5 THEN -ln(greatest(u, {EPS}D)) ELSE -ln(greatest(1 - u, {EPS}D)) END")


def register_udtf(spark: SparkSession) -> None:
    """Table function outsum_ancestors(wild, d): every widening of a wildcard mask."""
    from pyspark.sql.functions import udtf

    @udtf(returnType="mask bigint")
    class Widenings:
        def eval(self, wild: int, d: int):
            for m in range(1 << d):
                if m & wild == wild:
                    yield (m,)

    spark.udtf.register("outsum_ancestors", Widenings)
