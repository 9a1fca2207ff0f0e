"""Readers and writers: any Spark table as the input of a summary, summaries out to files and views."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..spec import SummarySpec


def read_rows(spark: SparkSession, path_or_table: str, format: str | None = None, schema=None, **options) -> DataFrame:
    """A table name, or files of a format (parquet, orc, json, csv with header)."""
    if format is None:
        return spark.table(path_or_table)
    reader = spark.read.format(format).options(**({"header": "true", "inferSchema": "true"} if format == "csv" and schema is None else {}) | options)
    return (reader.schema(schema) if schema is not None else reader).load(path_or_table)


def bucketed(df: DataFrame, name: str, key: str, buckets: int) -> DataFrame:
    """Saves rows bucketed by a join key, so that later joins of fact tables on it need no shuffle."""
    df.write.bucketBy(buckets, key).sortBy(key).mode("overwrite").saveAsTable(name)
    return df.sparkSession.table(name)


def with_outcome(df: DataFrame, dims, condition: str, id_cols=("id",)) -> tuple[DataFrame, SummarySpec]:
    """Rows with the outcome of a SQL condition, and their spec."""
    return df.withColumn("v", F.expr(condition).cast("int")), SummarySpec(tuple(dims), "v", tuple(id_cols))


def banded(df: DataFrame, column: str, edges: list[float], name: str | None = None) -> DataFrame:
    """A numeric column as the number of edges at or below it: numeric columns become dimensions this way."""
    band = sum(((F.col(column) >= F.lit(e)).cast("int") for e in edges[1:]), (F.col(column) >= F.lit(edges[0])).cast("int"))
    return df.withColumn(name or f"{column}_band", band)


def equi_depth_edges(df: DataFrame, column: str, bands: int, accuracy: int = 10_000) -> list[float]:
    """Inner edges of bands of about equal size, from one approximate pass."""
    shares = [i / bands for i in range(1, bands)]
    got = df.agg(F.percentile_approx(column, shares, accuracy)).first()[0] or []
    return sorted(set(float(x) for x in got))


def rank_bands(df: DataFrame, column: str, bands: int, within: list[str], ties: list[str]) -> DataFrame:
    """Bands of equal numbers of rows inside each group (``<column>_band``, from 1) and the share of rows below (``<column>_rank``).

    Groups are ranked each in one task, so ``within`` should cut the table; for bands over a whole table use equi_depth_edges and banded.
    """
    w = Window.partitionBy(*within).orderBy(column, *ties)
    return df.withColumns({f"{column}_band": F.ntile(bands).over(w), f"{column}_rank": F.percent_rank().over(w)})


def as_of(left: DataFrame, right: DataFrame, on: str, by: list[str], value: str, ties: list[str]) -> DataFrame:
    """``left`` with ``value`` of the latest row of ``right`` of the same ``by`` at or before ``on`` (null where there is none).

    Both sides meet in one sorted pass a key, with no join of all pairs; among right rows of one time the last by ``ties`` counts.
    """
    own = [c for c in left.columns if c not in by and c != on]
    a = left.select(*by, on, F.lit(1).alias("side_"), *[F.lit(None).cast(right.schema[t].dataType).alias(f"tie_{t}") for t in ties], F.lit(None).cast(right.schema[value].dataType).alias("from_"), F.struct(*own).alias("own_"))
    b = right.select(*by, on, F.lit(0).alias("side_"), *[F.col(t).alias(f"tie_{t}") for t in ties], F.col(value).alias("from_"), F.lit(None).cast(a.schema["own_"].dataType).alias("own_"))
    w = Window.partitionBy(*by).orderBy(on, "side_", *[f"tie_{t}" for t in ties]).rowsBetween(Window.unboundedPreceding, 0)
    rows = a.unionByName(b).withColumn("found_", F.last("from_", ignorenulls=True).over(w)).filter("side_ = 1")
    return rows.select(*by, on, "own_.*", F.col("found_").alias(f"last_{value}"))


def in_bands(df: DataFrame, column: str, bands: DataFrame, low: str, high: str) -> DataFrame:
    """Inner join of rows with the bands [low, high) that hold their value: a band join against a broadcast table of bands."""
    return df.join(F.broadcast(bands), (F.col(column) >= F.col(low)) & (F.col(column) < F.col(high)))
