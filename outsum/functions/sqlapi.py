"""Summaries from SQL text, and the SQL functions."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from ..spec import Sampler, Stop, SummarySpec
from . import gain


def register(spark: SparkSession) -> None:
    """outsum_gain(n, ones, sum_u), outsum_kl(v, u) and the table function outsum_ancestors(wild, d)."""
    gain.register_sql(spark)
    gain.register_udtf(spark)


def summarize_sql(spark: SparkSession, query: str, dims, outcome: str, id_cols=("id",), max_patterns: int = 10, method: str = "meet_global", sample: int = 16, seed: int = 0) -> DataFrame:
    """Summary of the rows of a query, as a table; the outcome may be any boolean SQL expression over them."""
    from pyspark.sql import functions as F

    from ..operators import methods

    df = spark.sql(query).withColumn("_outcome", F.expr(outcome).cast("int"))
    spec = SummarySpec(tuple(dims), "_outcome", tuple(id_cols))
    return methods.run(method, df, spec, Stop(max_patterns=max_patterns), Sampler(sample, seed)).to_df(spark)
