"""The experiment workloads on the given tables; every function gives a table of measurements.

Natural outcomes of the tables are noise, so planted outcomes are used.  The defaults are the published grids: sizes, numbers of
patterns, five samples, all logs.  Times stand in columns of their own (``seconds``), which ``without_times`` drops: the rest is
the same in every run.
"""

from __future__ import annotations

import time
from concurrent.futures import ThreadPoolExecutor

import pyarrow as pa
from pyspark import inheritable_thread_target
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.pandas.types import to_arrow_schema

from .operators import baselines, measures, methods
from .operators.summary import Summary
from .plans import candidates as cand
from .plans import cells as cell_plans
from .plans import local, sampling, store
from .sources import workloads
from .spec import FitOptions, Sampler, Stop, SummarySpec

#: Samples that a sampled method is averaged over.
SEEDS = tuple(range(5))
#: Patterns by log.
PATTERNS = {"order": 50, "line": 50, "star": 20, "event": 50}
POWERS = tuple(1 << i for i in range(1, 14))
CONFIDENCES, MIN_LEAVES = (0.01, 0.05, 0.1, 0.15, 0.2, 0.25, 0.3, 0.35, 0.4, 0.45, 0.5, 0.55, 0.59), (2, 8, 32, 128)
COVER = (0.4, 0.5, 0.6, 0.7, 0.8, 0.9, 0.95, 0.99)
EPS = (0.02, 0.08, 0.1, 0.2)
#: Rows of a task in the passes over a prepared log.
TASK_ROWS = 50_000
#: Residual at which scaling stops (the published one).
FIT = FitOptions(tol=0.01)


def timed(fn):
    began = time.monotonic()
    out = fn()
    return out, time.monotonic() - began


def guarded(fn):
    """(result, seconds, status): a method that runs out of memory or refuses its input counts as N/A."""
    try:
        return (*timed(fn), "ok")
    except Exception as e:  # Spark reports an executor's lack of memory as one of many errors
        return None, 0.0, f"N/A: {type(e).__name__}"


def repeat(fn, seeds=SEEDS) -> list:
    """fn(seed) for each seed: sampled methods are judged by their mean."""
    return [fn(s) for s in seeds]


def mean(values) -> float:
    values = list(values)
    return sum(values) / len(values) if values else 0.0


class Prepared:
    """A planted log with its rows kept in memory and its cells stored, so that methods are timed on equal terms and their plans hold no more than
    a scan of the cells.

    Samples are drawn when a search first asks for them; those of ``seeds`` are drawn while the cells are made, and every search by
    such a sample counts its seed's share of that time as its own.
    """

    def __init__(self, spark: SparkSession, sf_dir: str, name: str, dims: int | None = None, fraction: float = 1.0, fit: FitOptions = FIT, pool: tuple[int, int] = (256, 64), seeds=()) -> None:
        self.fit, self.drawn, self.spark = fit, {}, spark
        df, spec = workloads.planted_log(spark, sf_dir, name, spread=True)
        df = sampling.nested_fraction(df, fraction)
        if dims:
            spec = SummarySpec(spec.dims[:dims])
        self.kept, self.spec = df.select("id", *spec.dims, "v").persist(), spec
        self.rows = self.kept.count()
        tasks = max(2 * spark.sparkContext.defaultParallelism, self.rows // TASK_ROWS)
        self.df = self.kept.coalesce(tasks)  # a small log has few tasks a pass
        self._samples(*pool)
        with ThreadPoolExecutor(1) as beside:
            ahead = beside.submit(inheritable_thread_target(spark)(lambda: timed(lambda: self.pool.ahead(seeds)))) if seeds else None
            self.cells, self.path = store.stored(cell_plans.build(self.df, spec).coalesce(tasks), "cells")
            local.keep(self.cells, spec, methods.DRIVER_CELLS)
        if ahead:
            self.drawn = dict.fromkeys(seeds, ahead.result()[1] / len(seeds))

    def _samples(self, size: int, rounds: int) -> None:
        """One pass a seed draws the samples of all sizes and methods (size: the greatest one of a grid)."""
        self.pool = sampling.Pool(self.spec.bind(self.df), self.spec, min(size, self.rows), rounds, self.rows)

    def narrowed(self, dims: int) -> "Prepared":
        """The same rows with the first dimensions alone; the cells are those of the wider log, summed."""
        out = object.__new__(Prepared)
        out.fit, out.drawn, out.spec, out.rows, out.df = self.fit, self.drawn, SummarySpec(self.spec.dims[:dims]), self.rows, self.df
        out.cells = self.cells.groupBy(*out.spec.dims).agg(F.sum("n").alias("n"), F.sum("n1").alias("n1")).persist()
        out.cells.count()
        out.pool = self.pool
        return out

    def run(self, method: str, k: int, size: int = 16, seed: int = 0, **more) -> tuple[Summary, float]:
        more |= {} if method == "cube_global" else {"pool": self.pool}
        out, sec = timed(lambda: methods.run(method, self.df, self.spec, Stop(max_patterns=k), Sampler(min(size, self.rows), seed), fit=self.fit, cells=self.cells, **more))
        return out, sec + (self.drawn.get(seed, 0.0) if "pool" in more else 0.0)

    def average(self, method: str, k: int, size: int, seeds=SEEDS, **more) -> tuple[float, float]:
        """Mean information gain and mean seconds over samples."""
        runs = repeat(lambda s: self.run(method, k, size, s, **more), seeds)
        return mean(r.information_gain for r, _ in runs), mean(t for _, t in runs)

    def close(self) -> None:
        store.drop(self.spark, self.path)
        self.kept.unpersist()


def prepared(spark: SparkSession, sf_dir: str, logs, **more) -> dict[str, Prepared]:
    """The logs, prepared beside each other: the jobs of one fill the cores that those of another leave idle."""
    with ThreadPoolExecutor(max(len(logs), 1)) as pool:
        todo = {log: pool.submit(inheritable_thread_target(spark)(lambda log=log: Prepared(spark, sf_dir, log, **{k: v[log] if isinstance(v, dict) else v for k, v in more.items()}))) for log in logs}
    try:
        return {log: job.result() for log, job in todo.items()}
    except BaseException:
        for job in todo.values():
            if not job.exception():
                job.result().close()
        raise


def _frame(spark, rows: list, schema: str) -> DataFrame:
    """Rows as a table; from Arrow they are a local relation, which no Python worker reads."""
    kind = T.StructType.fromDDL(schema)
    return spark.createDataFrame(pa.Table.from_arrays([pa.array(list(c), f.type) for c, f in zip(list(zip(*rows)) or [[]] * len(kind), to_arrow_schema(kind))], schema=to_arrow_schema(kind)), kind)


def without_times(df: DataFrame, digits: int = 3) -> DataFrame:
    """The columns that do not depend on the clock, rounded."""
    kept = [f for f in df.schema.fields if "seconds" not in f.name]
    return df.select(*[F.round(f.name, digits).alias(f.name) if f.dataType.typeName() == "double" else F.col(f.name) for f in kept])


def sample_size_curve(spark, sf_dir, sizes=(128, 256, 512, 1024, 2048, 4096, None), seeds=SEEDS, k: int = 50, log: str = "order") -> DataFrame:
    """Gain and time of the local cube method by sample size (None: all rows), beside the cube of the table."""
    p = Prepared(spark, sf_dir, log)
    full, full_s = p.run("cube_global", k)
    rows = []
    for size in sizes:
        gain, sec = p.average("sample_cube_local", k, size or p.rows, seeds if size else seeds[:1])
        rows.append((size or p.rows, gain, gain / full.information_gain, sec, full.information_gain, full_s))
    p.close()
    return _frame(spark, rows, "size int, gain double, retained double, seconds double, full_gain double, full_seconds double")


def gain_source_ablation(spark, sf_dir, sizes=POWERS[:10], seeds=SEEDS, k: int = 50, log: str = "order") -> DataFrame:
    """The same samples and candidates, with the gain over the sample or over the table."""
    p = Prepared(spark, sf_dir, log)
    rows = [(size, p.average("sample_cube_local", k, size, seeds)[0], p.average("meet_global", k, size, seeds)[0]) for size in sizes]
    p.close()
    return _frame(spark, rows, "size int, local_gain double, global_gain double")


def redundancy_curve(spark, sf_dir, sizes=POWERS[:12], log: str = "order") -> DataFrame:
    """Patterns of the sample's cube, distinct supports among them, and meets of the sample with itself."""
    df, spec = workloads.planted_log(spark, sf_dir, log)
    bound = spec.bind(df).persist()
    out = []
    for size in sizes:
        s = sampling.frame(spark, spec, sampling.bottom_k(bound, spec, size, 0, 0).collect(), bound.schema)
        out.append((size, cand.cube_patterns(s, spec).count(), cand.unique_supports(s, spec).count(), cand.self_meets(s, spec).count()))
    bound.unpersist()
    return _frame(spark, out, "size int, patterns long, supports long, meets long")


def method_comparison(spark, sf_dir, logs=("order", "line"), k: int | None = None, seeds=SEEDS, confidences=CONFIDENCES, min_leaves=MIN_LEAVES, covers=COVER, eps=EPS, floor: bool = True) -> DataFrame:
    """Gain by number of patterns, and time, for every method; sampled ones are means over samples, the others pay for their whole grid.

    floor: with random patterns, which every method should beat.
    """
    rows, made = [], prepared(spark, sf_dir, logs, pool={log: (256, (k or PATTERNS[log]) - 1) for log in logs}, seeds=tuple(seeds))
    for log in logs:
        top = k or PATTERNS[log]
        p = made.pop(log)
        for method, size in (("cube_global", 0), ("meet_global", 16), ("sample_cube_local", 256), ("meet_local", 256)):
            runs = [guarded(lambda s=s: p.run(method, top, size or 16, s)) for s in (seeds if size else seeds[:1])]
            good = [r[0][0] for r in runs if r[0]]
            if not good:
                rows.append((log, method, 0, None, None, runs[0][2]))
            sec = mean(r[1] for r in runs)
            for i in range(min((s.size for s in good), default=0)):
                rows.append((log, method, i + 1, mean(s.kl[0] - s.kl[i] for s in good), sec, "ok"))
        grids = {
            "nested_gain": lambda: [baselines.nested_gain(p.df, p.spec, Stop(max_patterns=top), e, p.cells) for e in eps],
            "cover": lambda: [s for _, s in baselines.cover_grid(p.df, p.spec, Stop(max_patterns=top), covers, p.cells)],
        }
        for name, fn in grids.items():
            found, sec, status = guarded(fn)
            if not found:
                rows.append((log, name, 0, None, None, status))
                continue
            best = max(found, key=lambda s: s.information_gain)
            rows += [(log, name, i + 1, best.kl[0] - x, sec, "ok") for i, x in enumerate(best.kl)]
        for split in ("multiway", "binary"):
            got, sec, status = guarded(lambda split=split: baselines.tree_grid(p.df, p.spec, split, confidences, min_leaves, cells=p.cells)[0])
            rows += [(log, f"tree_{split}", leaves, gain, sec, "ok") for leaves, gain in sorted({(n, g) for _, _, n, g in got})] if got else [(log, f"tree_{split}", 0, None, None, status)]
        if floor:
            s = baselines.random_patterns(p.df, p.spec, top, 0, p.cells, FIT, p.pool)
            rows += [(log, "random", i + 1, s.kl[0] - x, 0.0, "ok") for i, x in enumerate(s.kl)]
        p.close()
    return _frame(spark, rows, "log string, method string, patterns int, gain double, seconds double, status string")


def running_times(spark, sf_dir, logs=("order", "line", "star"), k: int | None = None, seeds=SEEDS, **grids) -> DataFrame:
    """One row a log and method: time to the full number of patterns (or of the whole grid), the patterns and their gain."""
    d = method_comparison(spark, sf_dir, logs, k, seeds, floor=False, **grids)
    return d.groupBy("log", "method").agg(F.max("seconds").alias("seconds"), F.max("patterns").alias("patterns"), F.max("gain").alias("gain"), F.max("status").alias("status"))


def plan_race(spark, sf_dir, sizes=POWERS, k: int | None = None, logs=("order", "line", "star"), seeds=SEEDS, plans=("meet_global/bitmask", "meet_global/pattern", "sample_cube_global/by_mask", "sample_cube_global/loop"), fit: FitOptions = FIT) -> DataFrame:
    """Time of the meets against the two join plans and the cube of the table, by sample size."""
    rows = []
    for log in logs:
        p = Prepared(spark, sf_dir, log, fit=fit)
        top = k or PATTERNS[log]
        full, full_s, status = guarded(lambda: p.run("cube_global", top, plan="cube"))
        rows.append((log, 0, "cube_global", full_s, full[0].information_gain if full else None, status))
        for size in sizes:
            for name in plans:
                method, plan = name.split("/")
                got, _, status = guarded(lambda: p.average(method, top, size, seeds, plan=plan))
                rows.append((log, size, name, got[1] if got else None, got[0] if got else None, status))
        p.close()
    return _frame(spark, rows, "log string, size int, plan string, seconds double, gain double, status string")


def local_race(spark, sf_dir, sizes=(64, 128, 256, 512, 1000), k: int = 50, log: str = "order", seeds=SEEDS) -> DataFrame:
    """Time and operations of the two local methods."""
    p = Prepared(spark, sf_dir, log)
    rows = []
    for size in sizes:
        s = sampling.frame(spark, p.spec, sampling.bottom_k(p.spec.bind(p.df), p.spec, size, 0, 0).collect(), p.df.schema)
        ops = measures.op_counts(cand.cube_patterns(s, p.spec).count(), size, cand.self_meets(s, p.spec).count(), p.cells.count())
        for method in ("meet_local", "sample_cube_local"):
            gain, sec = p.average(method, k, size, seeds)
            rows.append((size, method, sec, gain, float(ops[method])))
    p.close()
    return _frame(spark, rows, "size int, method string, seconds double, gain double, operations double")


def budget_frontier(spark, sf_dir, sizes=POWERS, k: int | None = None, logs=("order", "line", "star"), seeds=SEEDS) -> DataFrame:
    """Gain of every method, sample size and number of patterns, and the best gain reached by each time (a running maximum)."""
    rows = []
    for log in logs:
        top = k or PATTERNS[log]
        p = Prepared(spark, sf_dir, log, pool=(max(sizes), top - 1))
        for method in ("meet_global", "meet_local", "sample_cube_local"):
            for size in sizes:
                runs = repeat(lambda s: p.run(method, top, size, s)[0], seeds)
                for i in range(min(s.size for s in runs)):
                    rows.append((log, method, size, i + 1, mean(s.seconds[i] for s in runs), mean(s.kl[0] - s.kl[i] for s in runs)))
        p.close()
    d = _frame(spark, rows, "log string, method string, size int, patterns int, seconds double, gain double")
    return d.withColumn("best_by_seconds", F.max("gain").over(Window.partitionBy("log").orderBy("seconds", "method", "size", "patterns").rowsBetween(Window.unboundedPreceding, 0)))


def scale_rows(spark, sf_dir, percents=tuple(range(10, 101, 10)), k: int = 20, log: str = "star", sizes=(16, 512), seeds=SEEDS, fit: FitOptions = FIT) -> DataFrame:
    """Time by number of rows, over nested fractions of one log."""
    rows = []
    for pc in percents:
        p = Prepared(spark, sf_dir, log, fraction=pc / 100, fit=fit)
        for method, size in zip(("meet_global", "meet_local"), sizes):
            gain, sec = p.average(method, k, size, seeds)
            rows.append((pc, p.rows, method, sec, gain))
        p.close()
    return _frame(spark, rows, "percent int, n long, method string, seconds double, gain double")


def scale_dims(spark, sf_dir, dims=tuple(range(9, 1, -1)), k: int = 20, log: str = "star", sizes=(16, 512), seeds=SEEDS, fit: FitOptions = FIT) -> DataFrame:
    """Time by number of dimensions, dropping the last one after the other, and the size of the cube that is left."""
    rows, whole = [], Prepared(spark, sf_dir, log, dims=max(dims), fit=fit, pool=(max(sizes), k - 1))
    masks = measures.cube_masks(whole.cells, whole.spec)
    for d in dims:
        p = whole.narrowed(d)
        dropped = (1 << (len(whole.spec.dims) - d)) - 1  # the last dimensions have the lowest bits
        patterns = sum(n for wild, n in masks.items() if wild & dropped == dropped)
        for method, size in zip(("meet_global", "meet_local"), sizes):
            gain, sec = p.average(method, k, size, seeds)
            rows.append((d, patterns, method, sec, gain))
        p.cells.unpersist()
    whole.close()
    return _frame(spark, rows, "dims int, patterns long, method string, seconds double, gain double")


def full_cube_round(spark, sf_dir, log: str = "star") -> DataFrame:
    """One round of the full-cube candidate query: number of candidates, the best gain and time."""
    p = Prepared(spark, sf_dir, log)
    f = p.cells.agg(F.sum("n1") / F.sum("n")).first()[0]
    from .functions import gain as gains

    def scored():
        parts, paths = cand.cube_parts(p.cells, p.spec, F.lit(float(f)))
        got = [d.select(gains.estimated().alias("gain")).agg(F.count(F.lit(1)), F.max("gain")).first() for d in parts]
        for path in paths:
            store.drop(spark, path)
        return sum(r[0] for r in got), max(r[1] for r in got if r[0])

    (n, best), sec = timed(scored)
    p.close()
    return _frame(spark, [(log, n, float(best), sec)], "log string, patterns long, gain double, seconds double")


def report(df: DataFrame) -> str:
    """A measurement table as Markdown."""
    rows = [df.columns, ["---"] * len(df.columns)] + [[f"{x:.4g}" if isinstance(x, float) else str(x) for x in r] for r in df.collect()]
    return "\n".join("| " + " | ".join(r) + " |" for r in rows)
