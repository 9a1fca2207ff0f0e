"""Worked examples, invariants and plan equivalences of the summary methods."""

import itertools
import math
from collections import Counter

import numpy as np
import pytest
from pyspark.sql import functions as F

from outsum.functions import gain as gains
from outsum.functions.pattern import Pattern, ancestors, matches, relation
from outsum.operators import measures, methods
from outsum.operators.greedy import pick
from outsum.operators.summary import Summary, drill
from outsum.plans import candidates as cand
from outsum.plans import cells as cell_plans
from outsum.plans import sampling, scaling
from outsum.plans.local import Rows
from outsum.sources import io, workloads
from outsum.spec import FitOptions, Sampler, Stop, SummarySpec

TIGHT = FitOptions(tol=1e-12, max_sweeps=3000)
SF = "/root/testdata/sf0.001"


@pytest.fixture(scope="module")
def log(spark):
    df, spec = workloads.exercise_log(spark)
    return df, spec, cell_plans.build(df, spec).persist()


@pytest.fixture(scope="module")
def sample(spark, log):
    df, spec, _ = log
    rows = df.filter("id in (4, 9, 11)").orderBy("id").collect()
    return rows, sampling.frame(spark, spec, rows, df.schema)


def as_dict(df, spec, *cols):
    return {Pattern(r["wild"], tuple(r[d] for d in spec.dims)): tuple(r[c] for c in cols) for r in df.collect()}


def test_root_and_cube(log):
    _, spec, cells = log
    r = measures.root(cells).first()
    assert (r["n"], r["ones"]) == (14, 7) and r["kl"] == pytest.approx(9.70406, abs=1e-5)
    assert measures.cube_size(cells, spec).first()[0] == 74
    assert measures.cube_size(cells, spec, exact=False).first()[0] == pytest.approx(74, rel=0.1)


def test_cube_against_brute_force(log):
    df, spec, cells = log
    want = Counter()
    ones = Counter()
    for r in df.collect():
        for m in range(8):
            p = Pattern(m, tuple(None if m & spec.bit(j) else r[d] for j, d in enumerate(spec.dims)))
            want[p] += 1
            ones[p] += r["v"]
    got = as_dict(cand.full_cube(cells, spec, F.lit(0.5)), spec, "n", "ones", "sum_u")
    assert got == {p: (want[p], ones[p], want[p] / 2) for p in want}


def test_meets_of_the_sample(log, sample):
    _, spec, cells = log
    _, s = sample
    met = cand.meets(cells, s, spec, F.lit(0.5))
    assert met.count() == 13 and met.agg(F.sum("n")).first()[0] == 42
    got = as_dict(met, spec, "n", "ones")
    assert got[Pattern.of(spec, time="Dawn", meal="Fruit")] == (1, 1)
    wide = as_dict(cand.corrected(cand.expand(met, spec), s, spec), spec, "n", "ones")
    cube = as_dict(cand.count_in(cand.cube_patterns(s, spec), cells, spec, F.lit(0.5)), spec, "n", "ones")
    assert len(wide) == 20 and wide == cube


def test_first_pick(log, sample):
    _, spec, cells = log
    rows, s = sample
    for d in (cand.full_cube(cells, spec, F.lit(0.5)), cand.corrected(cand.expand(cand.meets(cells, s, spec, F.lit(0.5)), spec), s, spec)):
        best = pick(d, spec, [Pattern.root(spec)])[0]
        assert best["day"] == "Sat" and best["gain"] == pytest.approx(5 * math.log(2))


def test_local_meets(log, sample):
    _, spec, _ = log
    rows, s = sample
    one = s.select(*spec.dims, F.lit(1).cast("long").alias("n"), F.col("v").cast("long").alias("n1"))
    met = cand.self_meets(s, spec)
    assert met.count() == 6 == cand.unique_supports(s, spec).count()
    d = cand.count_in(met, one, spec, F.lit(2 / 3)).withColumn("gain", gains.estimated())
    got = {k: v[0] for k, v in as_dict(d, spec, "gain").items()}
    assert got[Pattern.of(spec, day="Sat", time="Dawn", meal="Fruit")] == pytest.approx(math.log(3))
    assert got[Pattern.of(spec, meal="Fruit")] == pytest.approx(0.117783, abs=1e-6)
    assert sorted(round(x, 6) for x in got.values())[0] == 0


def test_fixed_summaries(log):
    df, spec, cells = log
    sat, fruit, oat = (Pattern.of(spec, **x) for x in ({"day": "Sat"}, {"meal": "Fruit"}, {"meal": "Oatmeal"}))
    s = Summary.of(cells, spec, [Pattern.root(spec), sat, fruit, oat], TIGHT)
    assert [round(x, 4) for x in s.kl] == [9.7041, 4.7674, 3.8191, 1.9095]
    assert s.information_gain == pytest.approx(7.794516, abs=1e-4)
    two = Summary.of(cells, spec, [Pattern.root(spec), sat], TIGHT)
    u = {r["day"]: r["u"] for r in two.predict(df).collect()}
    assert u["Sat"] == 0 and u["Mon"] == pytest.approx(7 / 9)
    u = {(r["day"], r["meal"]): r["u"] for r in s.predict(df).collect()}
    assert u["Sun", "Fruit"] == 1 and u["Wed", "Burgers"] == pytest.approx(1 / 3) and u["Sat", "Fruit"] == 0
    assert "| Sat | * | * | 0 | 5 |" in s.render()
    assert {r["i"]: r["n"] for r in s.overlap(cells).collect() if r["j"] == 3 and r["i"] == 2} == {2: 1}
    c = s.coverage(cells).first()
    assert (c["n"], c["covered"]) == (14, 11)
    assert s.uncovered(df).count() == 3


def test_greedy_trace(log):
    df, spec, _ = log
    s = methods.cube_global(df, spec, Stop(max_patterns=4))
    assert s.patterns[1] == Pattern.of(spec, day="Sat")
    assert [round(x, 4) for x in s.gain[1:]] == [3.4657, 1.5041, 2.0794] and s.kl[-1] < 1e-6
    assert methods.cube_global(df, spec, Stop(kl_at_most=5.0)).size == 2
    exact = methods.cube_exact(df, spec, Stop(max_patterns=2))
    assert exact.patterns[1] == Pattern.of(spec, day="Sat") and exact.gain[1] == pytest.approx(4.9367, abs=1e-3)


def test_plans_agree_and_sample_of_everything(spark):
    df, spec = workloads.planted_log(spark, SF, "order")
    s = Sampler(6, seed=1)
    runs = [methods.meet_global(df, spec, Stop(max_patterns=3), s, plan=p) for p in ("bitmask", "pattern")] + [methods.sample_cube_global(df, spec, Stop(max_patterns=3), s, plan=p) for p in ("loop", "by_mask")]
    for r in runs[1:]:
        assert r.patterns == runs[0].patterns and r.kl == pytest.approx(runs[0].kl)
    small, sp = workloads.exercise_log(spark)
    whole = methods.cube_global(small, sp, Stop(max_patterns=3)).patterns
    assert methods.sample_cube_local(small, sp, Stop(max_patterns=3), Sampler(14)).patterns == whole
    assert methods.meet_global(small, sp, Stop(max_patterns=3), Sampler(14)).patterns == whole


def test_planted_recovery(spark):
    df, spec = workloads.planted_log(spark, "/root/testdata/sf0.01", "order")
    assert df.agg(F.sum("v")).first()[0] == 6778
    s = methods.meet_global(df, spec, Stop(max_patterns=5), Sampler(16, seed=1))
    found = measures.recovery(s, workloads.PLANTED["order"])
    assert found["recall"] >= 0.75 and found["lambda_error"] < 0.2
    local = methods.sample_cube_local(df, spec, Stop(max_patterns=5), Sampler(16, seed=1))
    assert s.information_gain > 2 * local.information_gain
    assert s.kl == sorted(s.kl, reverse=True)


def test_candidate_spaces_nest(spark):
    df, spec = workloads.planted_log(spark, SF, "event")
    bound = spec.bind(df)
    s = sampling.frame(spark, spec, sampling.bottom_k(bound, spec, 12).collect(), bound.schema)
    keys = ["wild", *spec.dims]
    meets, cube = cand.self_meets(s, spec).select(*keys), cand.cube_patterns(s, spec).select(*keys)
    assert meets.exceptAll(cube).count() == 0
    assert cube.exceptAll(cand.full_cube(cell_plans.build(df, spec), spec, F.lit(0.5)).select(*keys)).count() == 0
    assert meets.count() <= cand.unique_supports(s, spec).count()


def test_null_is_not_a_wildcard(spark):
    df = spark.createDataFrame([("x", 1, 1), (None, 1, 0), (None, 2, 0), ("x", 2, 1)], "a string, b int, v int").withColumn("id", F.monotonically_increasing_id())
    spec = SummarySpec(("a", "b"))
    cells = cell_plans.build(df, spec)
    got = as_dict(cand.full_cube(cells, spec, F.lit(0.5)), spec, "n", "ones")
    assert got[Pattern(1, (None, None))] == (2, 0) and got[Pattern(3, (None, None))] == (4, 2)
    s = methods.cube_global(df, spec, Stop(max_patterns=2))
    assert s.kl[-1] < 1e-6
    assert methods.meet_global(df, spec, Stop(max_patterns=2), Sampler(4)).patterns == s.patterns
    assert df.filter(matches(spec, Pattern(1, (None, None)))).count() == 2


def test_gain_can_rise_again(spark):
    rows = [("a", "x", 1), ("a", "x", 0), ("a", "y", 1), ("a", "y", 1), ("b", "z", 0), ("b", "z", 0)]
    df = spark.createDataFrame([(str(i), *r) for i, r in enumerate(rows * 2)], "id string, p string, q string, v int")
    spec = SummarySpec(("p", "q"))
    cells = cell_plans.build(df, spec)
    x = Pattern.of(spec, q="x")

    def gain_after(pats):
        s = scaling.signatures(cells, spec, pats)
        u = scaling.belief(spec, pats, scaling.fit(s, TIGHT).lam, scaling.fit(s, TIGHT).pinned)
        return as_dict(cand.full_cube(cells, spec, u).withColumn("gain", gains.estimated()), spec, "gain")[x][0]

    before = gain_after([Pattern.root(spec)])
    assert before == pytest.approx(0, abs=1e-9)
    assert gain_after([Pattern.root(spec), Pattern.of(spec, p="b")]) > 0.1


def test_scaling_meets_constraints():
    rng = np.random.default_rng(2)
    member = rng.random((40, 6)) < 0.5
    member[:, 0] = True
    n = rng.integers(5, 60, 40).astype(float)
    n1 = np.floor(n * rng.random(40))
    s = scaling.Signatures(member, n, n1)
    for update in ("logit", "newton"):
        r = scaling.fit(s, FitOptions(tol=1e-9, max_sweeps=5000, update=update))
        assert r.residual <= 1e-9
        assert np.allclose(member.T @ (n * r.u), s.ones, atol=1e-5)


def test_distributed_fit(spark, log):
    df, spec = workloads.planted_log(spark, SF, "event")
    cells = cell_plans.build(df, spec)
    pats = [Pattern.root(spec), Pattern.of(spec, weekday=6), Pattern.of(spec, event_type="click", day_part=2)]
    near = scaling.signatures(cells, spec, pats)
    want = scaling.fit(near, TIGHT).lam
    got, gap, _ = scaling.fit_distributed(scaling.signature_table(cells, spec, pats), 3, near.ones, near.support, tol=1e-7)
    assert np.allclose(got, want, atol=1e-3) and gap <= 1e-7
    few = FitOptions(tol=1e-7, max_signatures=2)  # more signatures than the driver may hold
    one, two = Summary.of(cells, spec, pats, few), Summary.of(cells, spec, pats, TIGHT)
    assert one.kl == pytest.approx(two.kl, abs=1e-2) and (one.support, one.ones) == (two.support, two.ones)
    a, b = (methods.meet_global(df, spec, Stop(max_patterns=3), Sampler(8, 1), f, plan="bitmask") for f in (few, TIGHT))
    assert a.patterns == b.patterns and a.kl == pytest.approx(b.kl, abs=1e-2)


@pytest.mark.parametrize("driver", [0, 1 << 17])
def test_samples_are_fresh_each_round(spark, monkeypatch, driver):
    monkeypatch.setattr(sampling, "DRIVER_ROWS", driver)
    df, spec = workloads.planted_log(spark, SF, "order")
    b = spec.bind(df).persist()
    for size in (16, 256):
        draws = sampling.Draws(b, spec, Sampler(size, 5))
        rounds = [draws.rows(r) for r in range(12)]
        assert [[x["id"] for x in r] for r in rounds] == [[x["id"] for x in sampling.bottom_k(b, spec, size, 5, r).collect()] for r in range(12)]
        ids = [frozenset(x["id"] for x in r) for r in rounds]
        assert len(set(ids)) == 12 and all(len(x) == size for x in ids)
    held = Counter(i for r in rounds for i in {x["id"] for x in r})
    assert len(held) > 1200  # 12 independent draws of 256 of 1500 rows
    cut = sampling.Draws(b, spec, Sampler(600, 5, kind="blocks"))
    ids = [frozenset(x["id"] for x in cut.rows(r)) for r in range(4)]
    assert not ids[0] & ids[1] and len(set(ids)) == 4  # two blocks, then fresh samples
    still = sampling.Draws(b, spec, Sampler(16, 5, redraw=False))
    assert still.rows(0) == still.rows(9)
    assert len(sampling.Draws(b, spec, Sampler(5000, 1)).rows(3)) == 1500
    b.unpersist()


def test_driver_rows_equal_the_plans(spark):
    for name, k in (("event", 5), ("order", 4)):
        df, spec = workloads.planted_log(spark, SF, name)
        stop, sampler = Stop(max_patterns=k), Sampler(24, 2)
        a, b, c = (methods.meet_global(df, spec, stop, sampler, TIGHT, plan=p) for p in ("driver", "bitmask", "pattern"))
        assert a.method.endswith("driver") and a.patterns == b.patterns == c.patterns and a.support == b.support == c.support
        assert a.kl == pytest.approx(b.kl, abs=1e-6) and a.gain == pytest.approx(c.gain, abs=1e-6)
        a, b = (methods.cube_global(df, spec, Stop(max_patterns=3), TIGHT, plan=p) for p in ("driver", "cube"))
        assert a.patterns == b.patterns and a.gain == pytest.approx(b.gain, abs=1e-6)


def test_local_methods_equal_the_plans(spark):
    df, spec = workloads.planted_log(spark, SF, "event")
    bound = spec.bind(df)
    drawn = sampling.bottom_k(bound, spec, 60, 4, 0).collect()
    s = sampling.frame(spark, spec, drawn, bound.schema)
    one = s.select(*spec.dims, F.lit(1).cast("long").alias("n"), F.col("v").cast("long").alias("n1"))
    rows = Rows.of_sample(spec, drawn)
    rows.signatures([Pattern.root(spec)])
    for got, plan in ((rows.cube(np.array([0.4])), cand.full_cube(one, spec, F.lit(0.4))), (rows.counted(*rows.meets(), np.array([0.4])), cand.count_in(cand.self_meets(s, spec), one, spec, F.lit(0.4)))):
        names = rows.patterns(got["wild"].to_numpy(), got["row"].to_numpy())
        mine = {p: (n, o, round(u, 6)) for p, n, o, u in zip(names, got["n"], got["ones"], got["sum_u"])}
        assert len(mine) == len(got) and mine == {p: (n, o, round(u, 6)) for p, (n, o, u) in as_dict(plan, spec, "n", "ones", "sum_u").items()}


def test_pins_survive_files(spark, log, tmp_path):
    df, spec, cells = log
    s = methods.cube_global(df, spec, Stop(max_patterns=4))
    assert s.pinned
    for kind in ("parquet", "json"):
        s.write(spark, str(tmp_path / kind), kind)
        back = Summary.read(spark, str(tmp_path / kind), kind)
        assert (back.patterns, back.pinned, back.support, back.method) == (s.patterns, s.pinned, s.support, s.method)
        both = [{r["id"]: r["u"] for r in x.predict(df).collect()} for x in (s, back)]
        assert both[0] == pytest.approx(both[1])


def test_vertex_cover_gadget(spark):
    for edges, cover in ([("a", "b")], 1), ([("a", "b"), ("b", "c"), ("a", "c")], 2), ([("a", "b"), ("b", "c")], 1):
        df, spec = workloads.gadget(spark, edges)
        rows = df.collect()
        assert len(rows) == 2 * len(edges) and sum(r["v"] for r in rows) == len(edges)
        space = {Pattern(m, tuple(None if m & spec.bit(j) else r[d] for j, d in enumerate(spec.dims))) for r in rows for m in range(7)}
        found = None
        for k in range(1, 4):
            for pats in itertools.combinations(sorted(space, key=str), k):
                s = scaling.from_rows(spec, [Pattern.root(spec), *pats], rows)
                if scaling.kl(s, scaling.fit(s).u) < 1e-6:
                    found = k
                    break
            if found:
                break
        assert found == cover


def test_patterns(spark):
    spec = SummarySpec(("a", "b", "c"))
    p, q = Pattern.of(spec, a=1), Pattern.of(spec, a=1, b=2)
    assert relation(p, q) == "contains" and relation(q, p) == "inside" and relation(p, Pattern.of(spec, a=2)) == "disjoint"
    assert relation(p, Pattern.of(spec, b=2)) == "overlap" and p.constants == 1
    got = spark.range(1).select(ancestors(F.lit(0b011).cast("long"), spec).alias("m")).first()["m"]
    assert sorted(got) == [0b011, 0b111]
    with pytest.raises(ValueError):
        Pattern.of(spec, z=1)


def test_bad_inputs(spark):
    df = spark.createDataFrame([(1, [1], 1)], "a int, b array<int>, v int")
    with pytest.raises(TypeError):
        SummarySpec(("b",)).bind(df)
    with pytest.raises(ValueError):
        SummarySpec(("nope",)).bind(df)
    with pytest.raises(ValueError):
        methods.cube_global(df.filter("a > 5"), SummarySpec(("a",)), Stop(max_patterns=2))
    for v in (0, 1):  # constant outcomes need the root alone
        one = spark.createDataFrame([(x, v) for x in range(4)], "a int, v int")
        assert methods.cube_global(one, SummarySpec(("a",)), Stop(max_patterns=5)).size == 1


def test_summary_files_and_rows(spark, log, tmp_path):
    df, spec, cells = log
    s = methods.cube_global(df, spec, Stop(max_patterns=3))
    for kind in ("parquet", "json"):
        s.write(spark, str(tmp_path / kind), kind)
        back = Summary.read(spark, str(tmp_path / kind), kind) if kind == "parquet" else None
        if back:
            assert back.patterns == s.patterns and back.compare(s)["both"] == 3
    assert s.explain_row(df).filter("id = 10").first()["ranks"] == [1, 2]
    assert drill(cells, spec, Pattern.of(spec, day="Sat"), ["time"]).count() == 5
    s.to_view(spark, "one_summary")
    assert spark.sql("select count(*) from one_summary").first()[0] == 3


def test_bands_and_outcomes(spark):
    d = spark.range(100).withColumn("x", F.col("id").cast("double"))
    edges = io.equi_depth_edges(d, "x", 4)
    assert [r["count"] for r in io.banded(d, "x", edges).groupBy("x_band").count().collect()] == pytest.approx([25] * 4, abs=2)
    rows, spec = io.with_outcome(d, ["id"], "x > 50")
    assert spec.bind(rows).agg(F.sum("v")).first()[0] == 49


def test_plan_reads_only_what_it_needs(spark):
    df, spec = workloads.event_log(spark, SF)
    text = cell_plans.build(df.select("event_type", "v", "id"), SummarySpec(("event_type",)))._jdf.queryExecution().executedPlan().toString()
    assert "ReadSchema: struct<event_id" in text or "event_type:string,value:double" in text
    assert "props" not in text
