import datetime as dt

from pyspark.sql import functions as F

from outsum import queries
from outsum.functions import sqlapi
from outsum.functions.pattern import Pattern
from outsum.operators.summary import Summary
from outsum.plans import cells as cell_plans
from outsum.plans import sampling
from outsum.sources import workloads
from outsum.spec import SummarySpec
from outsum.streaming import cells as streams

SF = "/root/testdata/sf0.001"


def test_tumbling_equals_batch(spark):
    got = streams.run_to_memory(streams.stream_cells(streams.event_stream(spark, SF), ["event_type"]), "t_tumbling")
    e = spark.read.parquet(f"{SF}/events.parquet").withColumn("ts", F.col("ts").cast("timestamp"))
    want = e.groupBy(F.window("ts", "1 day").alias("w"), "event_type").agg(F.count(F.lit(1)).alias("n"), F.sum((F.col("value") > 50).cast("int")).alias("n1"))
    assert got.exceptAll(want).count() == 0 == want.exceptAll(got).count()


def test_stream_queries_write_in_tasks(spark):
    """The result is a table of files, equal to that of a sink on the driver."""
    for kind in ("session", "sliding"):
        got = queries.queries()[f"stream_cells_{kind}"](spark, SF)
        assert got.inputFiles()
        keys = ["user_id"] if kind == "session" else []
        d = streams.run_to_memory(streams.stream_cells(streams.event_stream(spark, SF), ["event_type"], kind), f"t_{kind}")
        want = d.select(F.col("w.start").cast("timestamp_ntz").alias("w_start"), F.col("w.end").cast("timestamp_ntz").alias("w_end"), "event_type", *keys, "n", "n1")
        assert got.count() > 0 and got.exceptAll(want).count() == 0 == want.exceptAll(got).count()


def test_cells_merge_over_batches(spark, tmp_path):
    store = str(tmp_path / "cells")
    e = streams.event_stream(spark, SF)
    q = e.writeStream.foreachBatch(streams.merge_cells(store, ["event_type"])).option("checkpointLocation", str(tmp_path / "c")).trigger(availableNow=True).start()
    q.awaitTermination()
    got = {r["event_type"]: (r["n"], r["n1"]) for r in streams.stored_cells(spark, store, ["event_type"]).collect()}
    d = spark.read.parquet(f"{SF}/events.parquet")
    want = {r["event_type"]: (r["n"], r["n1"]) for r in d.groupBy("event_type").agg(F.count(F.lit(1)).alias("n"), F.sum((F.col("value") > 50).cast("int")).alias("n1")).collect()}
    assert got == want


def test_append_mode_closes_windows(spark):
    out = []
    spec = SummarySpec(("event_type",))
    sink = streams.windowed_summaries(spec, out, patterns_of=lambda c: [Pattern.root(spec)])
    q = streams.stream_cells(streams.event_stream(spark, SF), ["event_type"]).writeStream.outputMode("append").foreachBatch(sink).trigger(availableNow=True).start()
    q.awaitTermination()
    assert len(out) > 10 and all(s.size == 1 for _, s in out)


def test_every_closed_window_is_searched(spark):
    out = []
    spec = SummarySpec(("event_type", "user_bucket"))
    rows = streams.event_stream(spark, SF).withColumn("user_bucket", (F.col("user_id") % 3).cast("int"))
    q = streams.stream_cells(rows, list(spec.dims), size="7 days").writeStream.outputMode("append").foreachBatch(streams.windowed_summaries(spec, out, k=3)).trigger(availableNow=True).start()
    q.awaitTermination()
    assert len(out) > 2 and all(s.kl[-1] <= s.kl[0] for _, s in out) and any(s.size == 3 for _, s in out)
    start, first = out[0]
    e = spark.read.parquet(f"{SF}/events.parquet").filter(F.col("ts").cast("timestamp").between(start, start + dt.timedelta(days=7, microseconds=-1)))
    assert first.support[0] == e.count()


def test_late_rows_are_counted(spark, tmp_path):
    day = lambda d, h=0: dt.datetime(2024, 1, d, h)
    for k, stamps in enumerate([[day(1), day(1, 5)], [day(9)], [day(9, 1)], [day(1, 6), day(9, 2)]]):
        spark.createDataFrame([(t, 1, "x") for t in stamps], "ts timestamp, v int, kind string").coalesce(1).write.parquet(str(tmp_path / "in" / str(k)))
    rows = spark.readStream.schema("ts timestamp, v int, kind string").option("maxFilesPerTrigger", 1).option("recursiveFileLookup", "true").parquet(str(tmp_path / "in"))
    q = streams.stream_cells(rows, ["kind"]).writeStream.format("memory").queryName("late_cells").outputMode("append").trigger(availableNow=True).start()
    q.awaitTermination()
    assert streams.late_rows(q) == 1


def test_rescore_and_reservoir(spark, tmp_path):
    df, spec = workloads.event_log(spark, SF)
    s = Summary.of(cell_plans.build(df, spec), spec, [Pattern.root(spec)])
    rows = spark.read.parquet(f"{SF}/events.parquet").select("ts").withColumn("id", F.monotonically_increasing_id())
    d = df.withColumn("ts", F.lit(dt.datetime(2024, 1, 1)))
    assert streams.rescore(d, s).count() == 1 and rows.count() > 0
    bound = spec.bind(df)
    sink = streams.reservoir(spec, 5, str(tmp_path))
    sink(bound.filter("user_bucket < 5"), 0)
    sink(bound.filter("user_bucket >= 5"), 1)
    got = sorted(r["id"] for r in spark.read.parquet(str(tmp_path / "1")).collect())
    assert got == sorted(r["id"] for r in sampling.bottom_k(bound, spec, 5, 0, "stream").collect())


def test_sql_surface(spark):
    sqlapi.register(spark)
    assert abs(spark.sql("select outsum_gain(5D, 0D, 2.5D)").first()[0] - 3.465736) < 1e-6
    assert spark.sql("select * from outsum_ancestors(3, 3)").count() == 2
    df, _ = workloads.exercise_log(spark)
    df.createOrReplaceTempView("exercise")
    got = sqlapi.summarize_sql(spark, "select * from exercise", ["day", "time", "meal"], "v = 1", ("id",), 2, sample=14)
    assert got.filter("rank = 2").first()["day"] == "Sat"
