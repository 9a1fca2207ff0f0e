"""Shapes that the experiments must show, at a small scale."""

import pytest
from pyspark.sql import functions as F

from outsum import experiments
from outsum.operators import measures
from outsum.plans import candidates as cand
from outsum.plans import cells as cell_plans
from outsum.plans import sampling
from outsum.sources import workloads
from outsum.spec import SummarySpec

SF = "/root/testdata/sf0.001"


def test_gain_over_the_table_beats_gain_over_the_sample(spark):
    got = {r["size"]: r for r in experiments.gain_source_ablation(spark, SF, sizes=(16,), seeds=(0, 1), k=4).collect()}
    assert got[16]["global_gain"] > 1.5 * got[16]["local_gain"]


def test_redundancy(spark):
    rows = experiments.redundancy_curve(spark, SF, sizes=(4, 32)).orderBy("size").collect()
    for r in rows:
        assert r["meets"] <= r["supports"] < r["patterns"]
    assert rows[1]["patterns"] > rows[0]["patterns"]


def test_operation_counts():
    ops = measures.op_counts(cube_s=7229, s=64, meets=330, rows=5795)
    assert ops["meet_global"] < ops["sample_cube_global"] / 40 and ops["meet_local"] < ops["sample_cube_local"] / 10


def test_failures_are_reported():
    def fails():
        raise MemoryError("cube")

    out, seconds, status = experiments.guarded(fails)
    assert out is None and status.startswith("N/A")
    assert experiments.guarded(lambda: 3)[::2] == (3, "ok")


def test_agreement_plan(spark):
    """One scan with a broadcast sample, partial sums before the only shuffle, no Python."""
    df, spec = workloads.planted_log(spark, SF, "event")
    cells = cell_plans.build(df, spec, compress=False)
    rows = sampling.bottom_k(spec.bind(df), spec, 16).collect()
    plan = cand.agreement_counts(cells, rows, spec, F.lit(0.5))._jdf.queryExecution().executedPlan().toString()
    assert plan.count("Exchange hashpartitioning") == 1 and "BroadcastNestedLoopJoin" in plan and "Python" not in plan
    assert "partial_sum" in plan


def test_nested_fractions(spark):
    df, spec = workloads.planted_log(spark, SF, "order")
    b = spec.bind(df)
    half, most = sampling.nested_fraction(b, 0.5).select("id"), sampling.nested_fraction(b, 0.8).select("id")
    assert half.exceptAll(most).count() == 0 and 0 < half.count() < most.count() < b.count()


@pytest.mark.parametrize("coded", [1 << 12, 0])
def test_cube_by_steps(spark, monkeypatch, coded):
    """The stored steps give the patterns of the cube, nulls among the values included; as numbers or as columns."""
    monkeypatch.setattr(cand, "CODED", coded)
    rows = [("a", None, 1, 1), ("a", "x", 1, 0), ("b", "x", None, 1), (None, None, None, 0), ("a", None, 1, 0)]
    df, spec = spark.createDataFrame(rows, "p string, q string, r int, v int"), SummarySpec(("p", "q", "r"))
    cells = cell_plans.build(df, spec)
    parts, _ = cand.cube_parts(cells, spec, F.lit(0.25))
    got = parts[0]
    for d in parts[1:]:
        got = got.unionByName(d)
    want = cand.full_cube(cells, spec, F.lit(0.25)).drop(*spec.dims)
    assert got.count() == want.count() and got.exceptAll(want).count() == 0
    masks = measures.cube_masks(cells, spec)
    for k in (3, 2, 1):
        few = (1 << (3 - k)) - 1
        assert sum(n for m, n in masks.items() if m & few == few) == measures.cube_size(cells.select(*spec.dims[:k], "n", "n1"), SummarySpec(spec.dims[:k])).first()[0]


def test_samples_of_one_pass_serve_all_sizes(spark):
    """A pool gives every size the rows that it draws alone."""
    df, spec = workloads.planted_log(spark, SF, "order")
    bound = spec.bind(df)
    pool = sampling.Pool(bound, spec, 32, 3, 10**9)
    for size, round_ in ((32, 0), (4, 2), (16, 4), (64, 1)):
        assert [r["id"] for r in pool.rows(7, round_, size)] == [r["id"] for r in sampling.bottom_k(bound, spec, size, 7, round_).collect()]
