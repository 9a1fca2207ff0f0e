import pytest
from pyspark.sql import functions as F

from outsum.functions.pattern import relation
from outsum.operators import baselines, methods
from outsum.operators.summary import entropy
from outsum.plans import cells as cell_plans
from outsum.sources import workloads
from outsum.spec import Sampler, Stop

SF = "/root/testdata/sf0.001"


def test_trees(spark):
    df, spec = workloads.planted_log(spark, SF, "event")
    cells = cell_plans.build(df, spec)
    for split in ("multiway", "binary"):
        t = baselines.tree(df, spec, split, 0.25, 8, 4)
        assert 1 <= t.size and t.information_gain >= 0
        leaves = t.root.leaves()
        assert sum(x.n for x in leaves) == df.count()
        for x in leaves[:5]:
            got = cells.filter(x.condition()).agg(F.sum("n"), F.sum("n1")).first()
            assert (got[0], got[1]) == (x.n, x.ones)
        assert all(len(x.kids) in (0, 2) for x in [t.root] + t.root.kids) or split == "multiway"
    points, _ = baselines.tree_grid(df, spec, "multiway", (0.01, 0.5), (4, 32), 3)
    assert len(points) == 4


def test_tree_finds_the_splitting_dimension(spark):
    rows = [(str(i), i % 2, i % 3, int(i % 3 == 1)) for i in range(60)]
    df = spark.createDataFrame(rows, "id string, a int, b int, v int")
    from outsum.spec import SummarySpec

    t = baselines.tree(df, SummarySpec(("a", "b")), "multiway", 0.25, 2, 3)
    assert [x.tests[0][0] for x in t.root.kids] == ["b"] * 3 and t.kl == pytest.approx(0, abs=1e-6)
    assert len(t.patterns()) == 3
    assert t.predict(df).filter("abs(u - v) > 0.001").count() == 0


def test_nested_patterns(spark):
    df, spec = workloads.planted_log(spark, SF, "event")
    s = baselines.nested_gain(df, spec, Stop(max_patterns=5))
    assert all(relation(p, q) != "overlap" for i, p in enumerate(s.patterns) for q in s.patterns[:i])
    assert s.kl == sorted(s.kl, reverse=True)
    for k in range(1, s.size):
        assert s.kl[k - 1] - s.kl[k] == pytest.approx(s.gain[k], abs=1e-6)
    assert baselines.nested_gain(df, spec, Stop(max_patterns=5), eps=5.0).size <= s.size


def test_nested_plans_agree(spark):
    df, spec = workloads.planted_log(spark, SF, "event")
    for eps in (0.0, 0.2):
        a, b = (baselines.nested_gain(df, spec, Stop(max_patterns=6), eps, plan=p) for p in ("driver", "cube"))
        assert a.patterns == b.patterns and a.gain == pytest.approx(b.gain, abs=1e-6) and a.kl == pytest.approx(b.kl)


def test_nested_on_the_worked_log(spark):
    df, spec = workloads.exercise_log(spark)
    s = baselines.nested_gain(df, spec, Stop(max_patterns=2))
    assert s.gain[1] == pytest.approx(float(entropy(14, 7)) - float(entropy(9, 7)))


def test_cover(spark):
    df, spec = workloads.exercise_log(spark)
    s = baselines.cover(df, spec, Stop(), confidence=1.0)
    assert all(r == 1 for r in s.rates()[1:]) and s.kl[-1] < s.kl[0]
    got = df
    for p in s.patterns[1:]:
        from outsum.functions.pattern import matches

        got = got.filter(~matches(spec, p))
    assert got.filter("v = 1").count() == 0
    best = baselines.cover_grid(df, spec, Stop(max_patterns=4), (0.5, 1.0))
    assert best[0][1].information_gain >= best[1][1].information_gain


def test_cover_plans_agree(spark):
    df, spec = workloads.planted_log(spark, SF, "event")
    a, b = (baselines.cover(df, spec, Stop(max_patterns=6), 0.6, plan=p) for p in ("driver", "cube"))
    assert a.patterns == b.patterns and a.size == 6 and a.kl == pytest.approx(b.kl)


def test_trees_grow_without_limits_and_tell_those_they_met(spark):
    df, spec = workloads.planted_log(spark, SF, "event")
    cells = cell_plans.build(df, spec)
    whole, cut = (baselines.grow(cells, spec, "binary", 2, max_depth=m, rows=baselines.small_rows(cells, spec)) for m in (None, 3))
    for split, m in (("binary", 32), ("multiway", 8)):  # the same tree over the table and over arrays
        one, two = (baselines.grow(cells, spec, split, m, max_depth=4, rows=r) for r in (None, baselines.small_rows(cells, spec)))
        assert [(x.tests, x.n, x.ones) for x in one.leaves()] == [(x.tests, x.n, x.ones) for x in two.leaves()]
    assert not whole.cut and cut.cut and len(whole.leaves()) > 4 * len(cut.leaves())
    assert max(len(x.tests) for x in whole.leaves()) > 12
    for x in whole.leaves()[::25]:
        got = cells.filter(x.condition()).agg(F.sum("n"), F.sum("n1")).first()
        assert (got[0], got[1]) == (x.n, x.ones)


def test_random_is_the_floor(spark):
    df, spec = workloads.planted_log(spark, SF, "order")
    floor = baselines.random_patterns(df, spec, 4, 1)
    assert floor.size == 4
    assert methods.meet_global(df, spec, Stop(max_patterns=4), Sampler(16)).information_gain > floor.information_gain


def test_eps_helpers(spark):
    df, spec = workloads.exercise_log(spark)
    eps, s = baselines.eps_comparable(df, spec, Stop(max_patterns=3), 1e9, (0.05, 0.5))
    assert eps == 0.05 and s.size >= 1
    assert baselines.eps_best(df, spec, Stop(max_patterns=3), (0.05, 2.0))[1].information_gain >= s.information_gain - 1e-9


def test_cover_over_tables_keeps_its_plans_short(spark, monkeypatch):
    df, spec = workloads.planted_log(spark, SF, "event")
    cells = cell_plans.build(df, spec).persist()
    collect, sizes = type(df).collect, []
    monkeypatch.setattr(type(df), "collect", lambda self: (sizes.append(self._jdf.queryExecution().toString()), collect(self))[1])
    s = baselines.cover(df, spec, Stop(max_patterns=9), 0.6, cells=cells, plan="cube")
    rounds = [len(x) for x in sizes if "TakeOrdered" in x]
    assert s.size == 9 and len(rounds) == 8 and rounds[-1] < 1.5 * rounds[0]
    cells.unpersist()


@pytest.mark.parametrize("split", ("multiway", "binary"))
def test_trees_over_tables_bring_the_driver_no_counts(spark, monkeypatch, split):
    df, spec = workloads.planted_log(spark, SF, "event")
    cells = cell_plans.build(df, spec).persist()
    want = baselines.grow(cells, spec, split, 2, rows=baselines.small_rows(cells, spec))
    kind, got = type(df), []
    collect, arrow = kind.collect, kind.toArrow
    monkeypatch.setattr(kind, "collect", lambda self: (out := collect(self), got.append(len(out)))[0])
    monkeypatch.setattr(kind, "toArrow", lambda self: (out := arrow(self), got.append(len(out)))[0])

    def nodes(x):
        return 1 + sum(map(nodes, x.kids))

    for bound in (1 << 16, 150):
        monkeypatch.setattr(baselines, "TREE_CELLS", bound, raising=False)
        got.clear()
        tree = baselines.grow(cells, spec, split, 2)
        assert [(x.tests, x.n, x.ones) for x in tree.leaves()] == [(x.tests, x.n, x.ones) for x in want.leaves()]
        assert not tree.cut and sum(got) <= 2 * nodes(want)
    cells.unpersist()


def test_trees_over_tables_tell_the_limits_they_met(spark, monkeypatch):
    df, spec = workloads.planted_log(spark, SF, "event")
    cells = cell_plans.build(df, spec).persist()
    rows = baselines.small_rows(cells, spec)
    for bound in (1 << 16, 300, 0):
        monkeypatch.setattr(baselines, "TREE_CELLS", bound)
        for limit in ({"max_depth": 0}, {"max_depth": 3}, {"max_nodes": 9}):
            a, b = (baselines.grow(cells, spec, "binary", 8, rows=r, **limit) for r in (None, rows))
            assert a.cut and b.cut and [(x.tests, x.n, x.ones) for x in a.leaves()] == [(x.tests, x.n, x.ones) for x in b.leaves()]
    cells.unpersist()
