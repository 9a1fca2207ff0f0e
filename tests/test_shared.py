"""What the experiments share between searches: samples hashed in arrays, cells collected once, and splits of a whole level."""

from __future__ import annotations

import math
from hashlib import md5

import numpy as np
import pyarrow as pa
from pyspark.sql import functions as F

from outsum import experiments
from outsum.operators import baselines, methods
from outsum.operators.summary import entropy
from outsum.plans import candidates, cells, digest, local, sampling
from outsum.sources import workloads
from outsum.spec import Sampler, Stop, SummarySpec

SF = "/root/testdata/sf0.001"


def test_heads_are_those_of_md5():
    ids = ["skipped", "", "7", "1234567", "ä€-3", *[f"{i}-{i * i}" for i in range(300)], "x" * 49, "x" * 50, "x" * 80]
    col, tails = pa.array(ids).slice(1), [b":0:1", b":12:345"]
    seen = {(int(r), k): int(h) for k, rows, heads in digest.heads(col, tails) for r, h in zip(rows, heads)}
    for k, tail in enumerate(tails):
        long = set(digest.longer(col, tail).tolist())
        assert long == {r for r, i in enumerate(ids[1:]) if len(i.encode()) + len(tail) > 55}
        for r, i in enumerate(ids[1:]):
            assert (r, k) not in seen if r in long else seen[r, k] == int(md5(i.encode() + tail).hexdigest()[:8], 16)


def test_samples_of_many_rounds_are_those_of_single_rounds(spark):
    rows = [(str(i) if i % 3 else "a long id " * 6 + str(i), i % 5 if i % 7 else None, i % 2) for i in range(4000)]
    spec = SummarySpec(("a",))
    bound = spec.bind(spark.createDataFrame(rows, "id string, a int, v int"))
    got = sampling.several(bound, spec, 20, 3, range(9, 12), len(rows))
    for r in range(9, 12):
        assert got[r] and [tuple(x)[:3] for x in got[r]] == [tuple(x) for x in sampling.bottom_k(bound, spec, 20, 3, r).collect()]


def test_searches_of_a_prepared_log_collect_its_cells_once(spark, monkeypatch):
    p = experiments.Prepared(spark, SF, "order", pool=(16, 3))
    alone = methods.meet_global(p.df, p.spec, Stop(max_patterns=4), Sampler(16, 0))
    made = []
    first = local.Rows.__init__
    monkeypatch.setattr(local.Rows, "__init__", lambda self, spec, columns, n, n1: (made.append(len(n)), first(self, spec, columns, n, n1))[1])
    for _ in range(2):
        shared, _ = p.run("meet_global", 4, 16)
        assert shared.patterns == alone.patterns and shared.support == alone.support
    for split in ("multiway", "binary"):
        assert baselines.tree_grid(p.df, p.spec, split, (0.25,), (8,), cells=p.cells)[0]
    assert made == []
    p.close()


def test_one_pass_draws_for_all_seeds_while_a_log_is_prepared(spark, monkeypatch):
    monkeypatch.setattr(sampling, "DRIVER_ROWS", 0)
    passes = []
    of_draws = sampling.of_draws
    monkeypatch.setattr(sampling, "of_draws", lambda *a: (passes.append(a[3]), of_draws(*a))[1])
    p = experiments.Prepared(spark, SF, "order", pool=(16, 3), seeds=(0, 5))
    bound = p.spec.bind(p.df)
    for seed in (5, 0):
        alone = methods.meet_local(p.df, p.spec, Stop(max_patterns=4), Sampler(16, seed), cells=p.cells)
        passes.clear()
        shared, sec = p.run("meet_local", 4, 16, seed)
        assert shared.patterns == alone.patterns and sec > p.drawn[seed] > 0 and not passes
        for r in range(3):
            assert [x["id"] for x in p.pool.rows(seed, r, 16)] == [x["id"] for x in sampling.bottom_k(bound, p.spec, 16, seed, r).collect()]
    assert not passes
    p.close()


def test_running_times_leave_out_the_floor_alone(spark, monkeypatch):
    grid = {"confidences": (0.25,), "min_leaves": (8,), "covers": (0.6,), "eps": (0.1,)}
    all_ = experiments.method_comparison(spark, SF, ("event", "order"), 3, (0, 1), **grid).collect()
    want = {}
    for r in all_:
        if r["method"] != "random":
            n, gain = want.get((r["log"], r["method"]), (0, 0.0))
            want[r["log"], r["method"]] = max(n, r["patterns"]), max(gain, r["gain"])
    assert {r["log"] for r in all_ if r["method"] == "random"} == {"event", "order"} and len(want) == 16
    monkeypatch.setattr(baselines, "random_patterns", None)
    got = experiments.running_times(spark, SF, ("event", "order"), 3, (0, 1), **grid)
    assert "ExistingRDD" not in got._jdf.queryExecution().executedPlan().toString()
    assert {(r["log"], r["method"]): (r["patterns"], r["gain"]) for r in got.collect()} == want


def test_logs_of_one_row_group_are_dealt_to_all_cores(spark, monkeypatch):
    for log in ("event", "order"):
        plain, spec = workloads.planted_log(spark, SF, log, spread=True)  # too small to deal
        assert "REPARTITION_BY_NUM" not in plain._jdf.queryExecution().executedPlan().toString()
        monkeypatch.setattr(workloads, "SPREAD_BYTES", 0)
        dealt, _ = workloads.planted_log(spark, SF, log, spread=True)
        monkeypatch.undo()
        assert dealt.rdd.getNumPartitions() == 2 * spark.sparkContext.defaultParallelism
        columns = ["id", *spec.dims, "v"]
        assert plain.count() == dealt.count() and plain.select(columns).exceptAll(dealt.select(columns)).count() == 0


def test_splits_of_a_level_are_those_of_its_nodes():
    rng = np.random.default_rng(5)
    spec = SummarySpec(("a", "b", "c"))
    n = rng.integers(1, 6, 900).astype(float)
    values = [[None, *range(3)], list(range(5)), ["x", "y"]]
    columns = {d: [values[j][i] for i in rng.integers(0, len(values[j]), 900)] for j, d in enumerate(spec.dims)}
    for split in ("multiway", "binary"):
        rows = local.Rows(spec, columns, n, np.minimum(n, rng.integers(0, 6, 900)))
        levels = baselines._RowLevels(rows, spec)
        levels.node = rng.integers(-1, 20, 900)
        open_ = [baselines.Leaf((), rows.n[levels.node == k].sum(), rows.n1[levels.node == k].sum()) for k in range(20)]
        got = baselines._best_splits(levels.counts(20), open_, spec, split, 3)
        for k, node in enumerate(open_):
            info = lambda n, o: float(entropy(n, o)) / math.log(2)
            options = []
            for j, d in enumerate(spec.dims):
                here = [(v, rows.n[m].sum(), rows.n1[m].sum()) for v in values[j] if (m := (levels.node == k) & np.array([x == v for x in columns[d]])).any()]
                if split == "multiway" and len(here) > 1 and sum(n >= 3 for _, n, _ in here) >= 2:
                    options.append((info(node.n, node.ones) - sum(info(n, o) for _, n, o in here), -sum(n / node.n * math.log2(n / node.n) for _, n, _ in here), -j, "", here))
                for v, n, o in here if split == "binary" and len(here) > 1 else []:
                    if n >= 3 and node.n - n >= 3:
                        p = n / node.n
                        options.append((info(node.n, node.ones) - info(n, o) - info(node.n - n, node.ones - o), -p * math.log2(p) - (1 - p) * math.log2(1 - p), -j, str(v), [(v, n, o)]))
            options = [x for x in options if x[0] > 1e-9]
            average = sum(x[0] for x in options) / max(len(options), 1)
            best = max((x for x in options if x[0] >= average - 1e-9), key=lambda x: (round(x[0] / max(x[1], 1e-9), 12), *x[2:4]), default=None)
            assert got.get(k) == (None if best is None else (spec.dims[-best[2]], best[4]))


def test_run_sums_and_rows_put_are_those_of_plain_loops():
    from outsum.llm import maxent

    rng = np.random.default_rng(2)
    g = rng.standard_normal((500, maxent.WAYS)).astype(np.float32)
    n = np.array([1, 1, 2, maxent.SHORT, maxent.SHORT + 1, 3, 200, 1, 40])
    head, owner = np.cumsum(n) - n, rng.integers(0, 500, n.sum())
    want = np.stack([g[owner[a : a + k]].astype(float).sum(0) for a, k in zip(head, n)])
    got = maxent._run_sums(g, owner, head, n)
    assert got.dtype == np.float32 and np.allclose(got, want, atol=1e-4)
    table = np.zeros((50, maxent.WAYS), np.float32)
    at = np.array([3, 7, 49, 0, 11, 12, 13, 20, 21])
    maxent._put(table, at, got)
    assert (table[at] == got).all() and np.count_nonzero(table.any(1)) == len(at)


def test_groups_by_a_table_are_those_by_a_sort(monkeypatch):
    rng = np.random.default_rng(9)
    spec = SummarySpec(("a", "b", "c"))
    for n in (0, 1, 700):
        columns = {d: [[None, "x", "y", "z", "w"][i] for i in rng.integers(0, 5, n)] for d in spec.dims}
        rows = local.Rows(spec, columns, np.ones(n), np.zeros(n))
        for wild in range(8):
            monkeypatch.setattr(local, "DENSE", 1 << 20)
            with monkeypatch.context() as m:
                m.setattr(np, "unique", None)  # no sort, but for an empty table
                got = rows._groups(wild) if n else ([], [])
            monkeypatch.setattr(local, "DENSE", 0)
            _, first, name = np.unique(rows._names(wild, np.arange(n)), return_index=True, return_inverse=True)
            for found in (got, rows._groups(wild)):
                assert list(found[0]) == list(name) and list(found[1]) == list(first)


def test_a_cube_by_numbers_is_that_by_values(spark):
    rows = [(str(i), ["x", None, "", "ü"][i % 4], i % 3 if i % 5 else None, i % 7 == 0 if i % 2 else None, None, i % 2) for i in range(400)]
    for some in (rows, rows[:1], []):
        spec = SummarySpec(("a", "b", "c", "d"))
        made = cells.build(spark.createDataFrame(some, "id string, a string, b int, c boolean, d long, v int"), spec)
        u = F.when(F.col("b") == 1, F.lit(0.25)).otherwise(F.lit(0.5))
        plain, coded = candidates.full_cube(made, spec, u), candidates.full_cube(made, spec, u, values=candidates.values_of(made, spec))
        assert plain.dtypes == coded.dtypes
        key = lambda d: sorted(map(repr, map(tuple, d.collect())))
        assert some == [] or key(plain) == key(coded)
    assert candidates.values_of(made.withColumn("a", F.lit(1.5)), spec) is None
    assert key(coded) in ([], key(plain))


def test_plans_over_the_cells_of_a_prepared_log_are_scans(spark, monkeypatch):
    monkeypatch.setattr(methods, "DRIVER_CELLS", 100)
    p = experiments.Prepared(spark, SF, "order", pool=(16, 2))
    plan = p.cells._jdf.queryExecution().executedPlan().toString()
    assert "parquet" in plan and "Join" not in plan and "InMemoryRelation" not in plan
    counted = []
    monkeypatch.setattr(type(p.cells), "count", lambda self: counted.append(self))
    assert local.of_cells(p.cells, p.spec, 100) is None and not counted
    p.close()
