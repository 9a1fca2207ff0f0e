"""Cells, samples, summaries and scores over streams of rows."""

from __future__ import annotations

import uuid
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators import methods
from ..operators.summary import Summary
from ..plans import sampling, store
from ..spec import FitOptions, Stop, SummarySpec

#: Fixed schema of the event files.
EVENTS = "event_id bigint, ts timestamp_ntz, user_id bigint, event_type string, value double, props string"


def event_stream(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The event file of a directory as a stream of rows (ts as timestamp, for watermarks refuse other kinds)."""
    e = spark.readStream.schema(EVENTS).option("pathGlobFilter", "events.parquet").parquet(sf_dir)
    return e.withColumn("ts", F.col("ts").cast("timestamp")).withColumn("v", (F.col("value") > 50).cast("int"))


def stream_cells(rows: DataFrame, dims: list[str], kind: str = "tumbling", late: str = "1 hour", size: str = "1 day", slide: str = "6 hours", gap: str = "30 minutes") -> DataFrame:
    """Counts by window and dimensions; session windows are by user."""
    w = {"tumbling": lambda: F.window("ts", size), "sliding": lambda: F.window("ts", size, slide), "session": lambda: F.session_window("ts", gap)}[kind]()
    keys = [w.alias("w"), *[F.col(d) for d in dims], *([F.col("user_id")] if kind == "session" else [])]
    return rows.withWatermark("ts", late).groupBy(*keys).agg(F.count(F.lit(1)).alias("n"), F.sum("v").alias("n1"))


def run_to_memory(query: DataFrame, name: str, mode: str = "complete") -> DataFrame:
    """Runs a stream over all that is there now; the result as a table."""
    spark = query.sparkSession
    started = query.writeStream.format("memory").queryName(name).outputMode(mode).trigger(availableNow=True).start()
    started.awaitTermination()
    return spark.table(name)


#: State of a stream outside the heap: it grows with the keys, and complete mode keeps all of them.
STATE = {"spark.sql.streaming.stateStore.providerClass": "org.apache.spark.sql.execution.streaming.state.RocksDBStateStoreProvider"}


def run_to_folder(query: DataFrame, label: str = "stream") -> DataFrame:
    """Runs a stream in complete mode over all that is there now; the result as a table of the shared folder.

    The tasks write it, so no row passes the driver; each batch is whole, the last one counts.
    """
    spark = query.sparkSession
    base = f"{store.folder(spark)}/{label}-{uuid.uuid4().hex}"
    done: list[int] = []

    def sink(batch: DataFrame, number: int) -> None:
        batch.write.mode("overwrite").parquet(f"{base}/batch={number}")
        if done and done[-1] != number:
            store.drop(spark, f"{base}/batch={done[-1]}")
        done.append(number)

    before = {k: spark.conf.get(k, None) for k in STATE}
    try:
        for k, v in STATE.items():
            spark.conf.set(k, v)
        started = query.writeStream.foreachBatch(sink).option("checkpointLocation", f"{base}-checkpoint").outputMode("complete").trigger(availableNow=True).start()
    finally:
        for k, v in before.items():
            spark.conf.unset(k) if v is None else spark.conf.set(k, v)
    started.awaitTermination()
    store.drop(spark, f"{base}-checkpoint")
    return spark.read.schema(query.schema).parquet(f"{base}/batch={done[-1]}") if done else spark.createDataFrame([], query.schema)


def merge_cells(store: str, dims: list[str]) -> Callable[[DataFrame, int], None]:
    """foreachBatch sink that keeps running cells in a folder: one sub-folder a batch, so a replayed batch replaces itself."""

    def sink(batch: DataFrame, number: int) -> None:
        batch.groupBy(*dims).agg(F.count(F.lit(1)).alias("n"), F.sum("v").alias("n1")).write.mode("overwrite").parquet(f"{store}/batch={number}")

    return sink


def stored_cells(spark: SparkSession, store: str, dims: list[str]) -> DataFrame:
    return spark.read.parquet(store).groupBy(*dims).agg(F.sum("n").alias("n"), F.sum("n1").alias("n1"))


def windowed_summaries(spec: SummarySpec, out: list, search: Callable[[DataFrame], Summary] | None = None, patterns_of: Callable[[DataFrame], list] | None = None, fit: FitOptions | None = None, k: int = 4):
    """foreachBatch sink: a summary for each closed window of an append-mode cell stream, as (window start, summary).

    search(cells of the window) makes it; without one the cube of the window's cells is searched for ``k`` patterns, or given patterns
    (patterns_of) are scored.  Windows of one batch are few; the cells of each stay distributed.
    """

    def whole(cells: DataFrame) -> Summary:
        if patterns_of is not None:
            return Summary.of(cells, spec, patterns_of(cells), fit)
        return methods.cube_global(cells.withColumn("v", F.lit(None).cast("int")), spec, Stop(max_patterns=k), fit, cells=cells)

    def sink(batch: DataFrame, number: int) -> None:
        batch.persist()
        for r in batch.select("w").distinct().orderBy("w.start").collect():
            cells = batch.filter(F.col("w.start") == r["w"]["start"]).select(*spec.dims, "n", F.col("n1").cast("long").alias("n1"))
            out.append((r["w"]["start"], (search or whole)(cells)))
        batch.unpersist()

    return sink


def late_rows(query) -> int:
    """Rows that a running or ended streaming query dropped because their window was closed."""
    return sum(op["numRowsDroppedByWatermark"] for p in query.recentProgress for op in p["stateOperators"])


def rescore(rows: DataFrame, summary: Summary, size: str = "1 day") -> DataFrame:
    """Divergence of a fixed summary by window: its rise shows drift."""
    d = summary.predict(rows)
    c = F.least(F.greatest(F.col("u"), F.lit(1e-12)), F.lit(1 - 1e-12))
    loss = F.when(F.col("v") == 1, -F.log(c)).otherwise(-F.log(1 - c))
    return d.groupBy(F.window("ts", size).alias("w")).agg(F.count(F.lit(1)).alias("n"), F.sum(loss).alias("kl"))


def reservoir(spec: SummarySpec, size: int, store: str, seed: int = 0) -> Callable[[DataFrame, int], None]:
    """foreachBatch sink that keeps the bottom-k sample of all rows so far: samples of batches merge by taking k again."""

    def sink(batch: DataFrame, number: int) -> None:
        spark = batch.sparkSession
        own = sampling.bottom_k(batch, spec, size, seed, "stream")
        if number:
            own = sampling.bottom_k(own.unionByName(spark.read.parquet(f"{store}/{number - 1}")), spec, size, seed, "stream")
        own.write.mode("overwrite").parquet(f"{store}/{number}")

    return sink


def distinct_rows(rows: DataFrame, key: str = "event_id", late: str = "1 hour") -> DataFrame:
    """Rows of an at-least-once source once each."""
    return rows.withWatermark("ts", late).dropDuplicatesWithinWatermark([key])
