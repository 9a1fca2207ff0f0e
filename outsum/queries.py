"""The registered queries of the library, and their SQL twins."""

from __future__ import annotations

import uuid
from functools import partial, reduce

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from . import oracles as sql
from .functions import gain as gains
from .functions.pattern import Pattern, joined_match, joined_relation
from .operators import baselines, measures, methods
from .operators.summary import Summary, drill
from .plans import candidates as cand
from .plans import cells as cell_plans
from .plans import sampling, scaling
from .sources import io
from .sources import workloads as w
from .spec import FitOptions, Sampler, Stop, SummarySpec
from .streaming import cells as streams

SIZE, SEED = 16, 3
FIT = FitOptions(tol=1e-12, max_sweeps=400)
RULES = {"order_planted": [{}, {"priority": "1-URGENT"}, {"status": "F"}, {"order_year": 1997}, {"region": "ASIA"}], "event_planted": [{}, {"weekday": 6}, {"event_type": "click", "day_part": 2}]}


def log(spark, sf_dir, name: str):
    if name.endswith("_planted"):
        return w.planted_log(spark, sf_dir, name.removesuffix("_planted"))
    return w.LOGS[name](spark, sf_dir)


def cells_of(spark, sf_dir, name: str) -> tuple[DataFrame, SummarySpec]:
    df, spec = log(spark, sf_dir, name)
    return cell_plans.build(df, spec), spec


def shown(df: DataFrame, spec: SummarySpec, *more) -> DataFrame:
    """Patterns with * for wildcards."""
    text = [F.when(F.col("wild").bitwiseAND(F.lit(spec.bit(j)).cast("long")) != 0, F.lit("*")).otherwise(F.coalesce(F.col(d).cast("string"), F.lit("NULL"))).alias(d) for j, d in enumerate(spec.dims)]
    return df.select("wild", *text, *more)


def rate_of(cells: DataFrame) -> float:
    r = cells.agg(F.sum("n"), F.sum("n1")).first()
    return (r[1] or 0) / max(r[0] or 0, 1)


# --- definitions ---


def q_cells(spark, sf_dir, name):
    return cells_of(spark, sf_dir, name)[0]


def q_root(spark, sf_dir, name):
    return measures.root(cells_of(spark, sf_dir, name)[0]).select("n", "ones", F.round("rate", 6).alias("rate"), F.round("kl", 6).alias("kl"))


def q_cube(spark, sf_dir, name):
    c, spec = cells_of(spark, sf_dir, name)
    return shown(cand.full_cube(c, spec, F.lit(0.0)), spec, "n", "ones")


def q_cube_size(spark, sf_dir, name):
    c, spec = cells_of(spark, sf_dir, name)
    return measures.cube_size(c, spec)


def q_gain_round1(spark, sf_dir, name):
    c, spec = cells_of(spark, sf_dir, name)
    d = cand.full_cube(c, spec, F.lit(rate_of(c))).withColumn("gain", gains.estimated())
    return shown(d.orderBy(*gains.order_by(spec)).limit(20), spec, "n", "ones", F.round("gain", 6).alias("gain"))


def _sampled(spark, sf_dir, name, size=SIZE):
    df, spec = log(spark, sf_dir, name)
    bound = spec.bind(df)
    rows = sampling.bottom_k(bound, spec, size, SEED, 0).collect()
    return cell_plans.build(df, spec), spec, sampling.frame(spark, spec, rows, bound.schema), rows, bound


def q_sample(spark, sf_dir, name):
    df, spec = log(spark, sf_dir, name)
    return sampling.bottom_k(spec.bind(df), spec, SIZE, SEED, 0).select("id", *spec.dims, "v")


def _scored(d, spec):
    return shown(d.withColumn("gain", gains.estimated()), spec, "n", "ones", F.round("gain", 6).alias("gain"))


def q_sample_cube_local(spark, sf_dir, name):
    _, spec, s, rows, _ = _sampled(spark, sf_dir, name)
    g = sum(r["v"] for r in rows) / len(rows)
    one = s.select(*spec.dims, F.lit(1).cast("long").alias("n"), F.col("v").cast("long").alias("n1"))
    return _scored(cand.full_cube(one, spec, F.lit(g)), spec)


def q_sample_cube_global(spark, sf_dir, name, plan):
    c, spec, s, _, _ = _sampled(spark, sf_dir, name)
    return _scored(cand.count_in(cand.cube_patterns(s, spec), c, spec, F.lit(rate_of(c)), plan), spec)


def q_meet_counts(spark, sf_dir, name):
    c, spec, s, _, _ = _sampled(spark, sf_dir, name)
    return shown(cand.meets(c, s, spec, F.lit(0.0)), spec, "n", "ones")


def q_meet_expand(spark, sf_dir, name):
    c, spec, s, _, _ = _sampled(spark, sf_dir, name)
    return shown(cand.expand(cand.meets(c, s, spec, F.lit(0.0)), spec), spec, "n", "ones")


def q_meet_corrected(spark, sf_dir, name):
    c, spec, s, _, _ = _sampled(spark, sf_dir, name)
    u = F.lit(rate_of(c))
    return _scored(cand.corrected(cand.expand(cand.meets(c, s, spec, u), spec), s, spec).drop("freq"), spec)


def q_meet_bitmask(spark, sf_dir, name):
    c, spec, _, rows, bound = _sampled(spark, sf_dir, name)
    local = cand.lattice_sum(cand.agreement_counts(c, rows, spec, F.lit(rate_of(c))).toPandas(), rows, spec)
    return _scored(cand.lattice_frame(spark, local, rows, spec, bound.schema), spec)


def q_meet_pick(spark, sf_dir, name):
    c, spec, _, rows, bound = _sampled(spark, sf_dir, name)
    local = cand.lattice_sum(cand.agreement_counts(c, rows, spec, F.lit(rate_of(c))).toPandas(), rows, spec)
    d = cand.lattice_frame(spark, local, rows, spec, bound.schema).withColumn("gain", gains.estimated())
    return shown(d.orderBy(*gains.order_by(spec)).limit(1), spec, "n", "ones", F.round("gain", 6).alias("gain"))


def q_meet_local(spark, sf_dir, name):
    _, spec, s, rows, _ = _sampled(spark, sf_dir, name)
    g = sum(r["v"] for r in rows) / len(rows)
    one = s.select(*spec.dims, F.lit(1).cast("long").alias("n"), F.col("v").cast("long").alias("n1"))
    return _scored(cand.count_in(cand.self_meets(s, spec), one, spec, F.lit(g)), spec)


def q_meet_ss_count(spark, sf_dir, name):
    _, spec, s, _, _ = _sampled(spark, sf_dir, name, 64)
    return measures.meet_count(s, spec)


def q_unique_supports(spark, sf_dir, name):
    _, spec, s, _, _ = _sampled(spark, sf_dir, name, 64)
    return cand.unique_supports(s, spec).agg(F.count(F.lit(1)).alias("supports"), F.sum("patterns").alias("patterns"))


# --- belief and scores on fixed patterns ---


def _fixed(spark, sf_dir, name) -> tuple[DataFrame, SummarySpec, Summary]:
    c, spec = cells_of(spark, sf_dir, name)
    return c, spec, Summary.of(c, spec, [Pattern.of(spec, **r) for r in RULES[name]], FIT)


def q_rates(spark, sf_dir, name):
    c, spec = cells_of(spark, sf_dir, name)
    return measures.rates(c, spec, [Pattern.of(spec, **r) for r in RULES[name]]).select("rank", "support", "ones", F.round("rate", 6).alias("rate"))


def q_fit(spark, sf_dir, name):
    _, _, s = _fixed(spark, sf_dir, name)
    return s.to_df(spark).select("rank", F.round("lam", 4).alias("lam"))


def q_belief(spark, sf_dir, name):
    c, spec, s = _fixed(spark, sf_dir, name)
    return s.predict(c).select(*spec.dims, "n", F.round("u", 4).alias("u"))


def q_kl(spark, sf_dir, name):
    c, _, s = _fixed(spark, sf_dir, name)
    return measures.kl_cells(c, scaling.belief(s.spec, s.patterns, s.lam, s.pinned)).select(F.round("kl", 3).alias("kl"))


def q_info_gain(spark, sf_dir, name):
    _, _, s = _fixed(spark, sf_dir, name)
    return spark.createDataFrame([(round(s.information_gain, 3),)], "gain double")


def q_marginal_gain(spark, sf_dir, name):
    """What each further pattern takes off the divergence."""
    _, _, s = _fixed(spark, sf_dir, name)
    one = Window.orderBy("rank")
    d = s.to_df(spark).select("rank", "kl", (F.lag("kl").over(one) - F.col("kl")).alias("drop"), F.sum(F.lit(1)).over(one.rowsBetween(Window.unboundedPreceding, 0)).alias("size"))
    return d.select("rank", F.col("size").cast("long").alias("size"), F.round("kl", 3).alias("kl"), F.round("drop", 3).alias("drop"))


def q_coverage(spark, sf_dir, name):
    c, _, s = _fixed(spark, sf_dir, name)
    return s.coverage(c)


def q_uncovered(spark, sf_dir, name):
    c, spec, s = _fixed(spark, sf_dir, name)
    return s.uncovered(c).select(*spec.dims, "n", "n1")


def q_overlap(spark, sf_dir, name):
    c, _, s = _fixed(spark, sf_dir, name)
    return s.overlap(c)


def q_explain_row(spark, sf_dir, name):
    df, spec = log(spark, sf_dir, name)
    _, _, s = _fixed(spark, sf_dir, name)
    return s.explain_row(spec.bind(df)).select("id", F.array_join(F.transform("ranks", lambda r: r.cast("string")), ",").alias("ranks"))


def q_reconstruction(spark, sf_dir, name):
    df, spec = log(spark, sf_dir, name)
    _, _, s = _fixed(spark, sf_dir, name)
    return measures.reconstruction(s.predict(spec.bind(df))).select(*[F.round(c, 4).alias(c) for c in ("log_loss", "brier", "auc")])


# --- relational forms ---


def q_drill(spark, sf_dir):
    c, spec = cells_of(spark, sf_dir, "order_planted")
    d = drill(c, spec, Pattern.of(spec, status="F"), ["region", "nation"])
    return d.select("level", F.coalesce("region", F.lit("*")).alias("region"), F.coalesce("nation", F.lit("*")).alias("nation"), "n", "ones")


def q_grouping_sets(spark, sf_dir):
    c, spec = cells_of(spark, sf_dir, "line_planted")
    return shown(cand.full_cube(c, spec, F.lit(0.0), max_constants=2), spec, "n", "ones")


def q_rank_per_mask(spark, sf_dir):
    c, spec = cells_of(spark, sf_dir, "event_planted")
    d = cand.full_cube(c, spec, F.lit(rate_of(c))).withColumn("gain", gains.estimated())
    d = d.withColumn("place", F.row_number().over(Window.partitionBy("wild").orderBy(*gains.order_by(spec)))).filter("place <= 3")
    return shown(d, spec, "n", "ones", F.round("gain", 6).alias("gain"), "place")


def q_running_best(spark, sf_dir):
    """Best gain among the masks of at most so many constants."""
    c, spec = cells_of(spark, sf_dir, "event_planted")
    d = cand.full_cube(c, spec, F.lit(rate_of(c))).withColumn("gain", gains.estimated())
    d = d.groupBy((F.lit(len(spec.dims)) - F.bit_count("wild")).alias("constants")).agg(F.max("gain").alias("best"))
    run = F.max("best").over(Window.orderBy("constants").rowsBetween(Window.unboundedPreceding, 0))
    return d.select("constants", F.round("best", 6).alias("best"), F.round(run, 6).alias("running"))


def q_space_containment(spark, sf_dir):
    """Patterns of one candidate space that another lacks (none), and the sizes of the spaces."""
    c, spec, s, _, _ = _sampled(spark, sf_dir, "event_planted")
    keys = ["wild", *spec.dims]
    cube_d = cand.full_cube(c, spec, F.lit(0.0)).select(*keys)
    cube_s, meets = cand.cube_patterns(s, spec).select(*keys), cand.self_meets(s, spec).select(*keys)
    count = lambda d, n: d.agg(F.count(F.lit(1)).alias(n))
    sizes = [count(d, n) for d, n in ((meets, "meets"), (cube_s, "sample_cube"), (cube_d, "cube"))]
    return reduce(lambda a, b: a.crossJoin(b), [count(meets.exceptAll(cube_s), "meets_outside_sample_cube"), count(cube_s.exceptAll(cube_d), "sample_cube_outside_cube"), *sizes])


def q_scale_rows(spark, sf_dir):
    df, spec = log(spark, sf_dir, "star_planted")
    b = spec.bind(df)
    parts = [sampling.nested_fraction(b, f / 10).agg(F.lit(f * 10).alias("percent"), F.count(F.lit(1)).alias("n"), F.sum("v").cast("long").alias("ones")) for f in range(1, 11)]
    out = parts[0]
    for p in parts[1:]:
        out = out.unionByName(p)
    return out


def q_dims_dropped(spark, sf_dir):
    c, spec = cells_of(spark, sf_dir, "event_planted")
    out = None
    for d in range(len(spec.dims), 1, -1):
        part = measures.cube_size(c.groupBy(*spec.dims[:d]).agg(F.sum("n").alias("n"), F.sum("n1").alias("n1")), SummarySpec(spec.dims[:d])).select(F.lit(d).alias("dims"), "patterns")
        out = part if out is None else out.unionByName(part)
    return out


def q_pivot(spark, sf_dir):
    """Rate of the outcome by turn and first class, as a pivot."""
    c, _ = cells_of(spark, sf_dir, "turn")
    return c.groupBy("turn").pivot("first_class", ["letter", "other"]).agg(F.sum("n")).fillna(0)


def q_sql_gain(spark, sf_dir):
    """The SQL functions on the root's children."""
    gains.register_sql(spark)
    c, _ = cells_of(spark, sf_dir, "turn")
    name = f"turn_cells_{uuid.uuid4().hex[:8]}"
    c.createOrReplaceTempView(name)
    by_turn = f"(SELECT turn, sum(n) AS n, sum(n1) AS ones FROM {name} GROUP BY turn)"
    d = spark.sql(f"SELECT turn, n, outsum_gain(n, ones, n * g) AS gain FROM {by_turn} CROSS JOIN (SELECT sum(n1) / sum(n) AS g FROM {name})")
    return d.withColumn("gain", F.round("gain", 6))


def q_rank_bands(spark, sf_dir):
    """Orders of a nation in ten bands of equal numbers by price."""
    o = spark.read.parquet(f"{sf_dir}/orders.parquet").select("o_orderkey", "o_custkey", "o_totalprice")
    c = spark.read.parquet(f"{sf_dir}/customer.parquet").select(F.col("c_custkey").alias("o_custkey"), "c_nationkey")
    d = io.rank_bands(o.join(c, "o_custkey"), "o_totalprice", 10, ["c_nationkey"], ["o_orderkey"])
    out = d.groupBy("c_nationkey", F.col("o_totalprice_band").cast("int").alias("band")).agg(F.count(F.lit(1)).alias("n"), F.min("o_totalprice").alias("low"), F.max("o_totalprice").alias("high"), F.round(F.max("o_totalprice_rank"), 6).alias("top_rank"))
    return out


def q_as_of(spark, sf_dir):
    """Each purchase with the latest click of the same user bucket at or before it."""
    e = spark.read.parquet(f"{sf_dir}/events.parquet").select("event_id", "ts", "event_type", (F.col("user_id") % 50).cast("int").alias("bucket"))
    buy, click = e.filter("event_type = 'purchase'").select("event_id", "ts", "bucket"), e.filter("event_type = 'click'").select(F.col("event_id").alias("click_id"), "ts", "bucket")
    return io.as_of(buy, click, "ts", ["bucket"], "click_id", ["click_id"]).select("event_id", "bucket", F.coalesce("last_click_id", F.lit(-1)).alias("last_click_id"))


def q_band_join(spark, sf_dir):
    """Order prices in bands of a table: a join on a range."""
    o = spark.read.parquet(f"{sf_dir}/orders.parquet").select("o_totalprice", "o_orderstatus")
    bands = spark.createDataFrame([(i, 50000.0 * i, 50000.0 * (i + 1)) for i in range(12)], "band int, low double, high double")
    return io.in_bands(o, "o_totalprice", bands, "low", "high").groupBy("band", "o_orderstatus").agg(F.count(F.lit(1)).alias("n"))


def q_left_outer(spark, sf_dir):
    """Documents with their labels where they have any."""
    d, lab = spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "lang", "source"), spark.read.parquet(f"{sf_dir}/labels.parquet")
    j = d.join(lab, "doc_id", "left").groupBy("lang").agg(F.count(F.lit(1)).alias("n"), F.count("quality").alias("labelled"), F.coalesce(F.sum("quality"), F.lit(0)).cast("long").alias("good"))
    return j


def _pattern_rows(spark, spec, name):
    pats = [Pattern.of(spec, **r) for r in RULES[name]][1:]
    return pats, spark.createDataFrame([(p.wild, *[None if v is None else v for v in p.values]) for p in pats], "p_wild long, " + ", ".join(f"`p_{d}` {'string' if any(isinstance(r.get(d), str) for r in RULES[name]) else 'int'}" for d in spec.dims))


def q_semi_anti(spark, sf_dir, name):
    """Cells that some pattern matches and cells that none does, by semi and anti joins with the table of patterns."""
    c, spec = cells_of(spark, sf_dir, name)
    _, p = _pattern_rows(spark, spec, name)
    total = lambda how: c.join(F.broadcast(p), joined_match(spec), how).agg(F.lit(how).alias("kind"), F.count(F.lit(1)).alias("cells"), F.sum("n").alias("n"), F.sum("n1").alias("ones"))
    return total("left_semi").unionByName(total("left_anti"))


def q_relations(spark, sf_dir):
    """How every two patterns of at most two constants that occur in the table lie to each other, by their masks."""
    c, spec = cells_of(spark, sf_dir, "event_planted")
    found = cand.full_cube(c, spec, F.lit(0.0), max_constants=2).select("wild", *spec.dims).persist()
    found.count()
    one = lambda x: found.select(*[F.col(d).alias(x + d) for d in found.columns])
    pairs = one("p_").crossJoin(one("q_")).select("p_wild", "q_wild", joined_relation(spec).alias("relation"))
    return pairs.groupBy("p_wild", "q_wild", "relation").agg(F.count(F.lit(1)).alias("pairs"))


def q_grouped_kl(spark, sf_dir, native: bool):
    """Divergence of the planted patterns' summary by region, by a native sum or a pandas aggregate."""
    df, spec = log(spark, sf_dir, "order_planted")
    _, _, s = _fixed(spark, sf_dir, "order_planted")
    d = s.predict(spec.bind(df))
    if native:
        gains.register_sql(spark)
        d = d.groupBy("region").agg(F.sum(F.call_function("outsum_kl", F.col("v").cast("double"), "u")).alias("kl"))
    else:
        d = measures.kl_grouped(d, ["region"])
    return d.select("region", F.round("kl", 3).alias("kl"))


def q_ancestors(spark, sf_dir):
    """The table function on the masks of the meets of a sample with the table: pairs of rows that agree as a widened mask asks."""
    gains.register_udtf(spark)
    c, spec, s, _, _ = _sampled(spark, sf_dir, "event_planted")
    name = f"meet_masks_{uuid.uuid4().hex[:8]}"
    cand.meets(c, s, spec, F.lit(0.0)).groupBy("wild").agg(F.sum("n").alias("n")).createOrReplaceTempView(name)
    return spark.sql(f"SELECT a.mask, sum(w.n) AS n FROM {name} w, LATERAL outsum_ancestors(CAST(w.wild AS INT), {len(spec.dims)}) a GROUP BY a.mask")


def q_compare(spark, sf_dir):
    """Patterns that the sampled search and the full one share."""
    df, spec = log(spark, sf_dir, "event_planted")
    a, b = methods.meet_global(df, spec, Stop(max_patterns=4), Sampler(SIZE, SEED), FIT), methods.cube_global(df, spec, Stop(max_patterns=4), FIT)
    got = a.compare(b)
    return spark.createDataFrame([(got["both"], got["only_this"], got["only_other"], round(got["gain_difference"], 3))], "both int, only_this int, only_other int, gain_difference double")


def q_kl_floor(spark, sf_dir, name):
    """Divergence that no summary gets below, beside that of the root."""
    c, _ = cells_of(spark, sf_dir, name)
    return spark.createDataFrame([(round(measures.kl_floor(c), 3), round(measures.root(c).first()["kl"], 3))], "floor double, root double")


def q_op_counts(spark, sf_dir):
    """Operations of a round of each sampled method by the cost model, and those observed."""
    c, spec, s, rows, _ = _sampled(spark, sf_dir, "event_planted")
    cube_s, meets = cand.cube_patterns(s, spec).count(), cand.self_meets(s, spec).count()
    told = {**measures.op_counts(cube_s, SIZE, meets, c.count()), **measures.observed_counts(c, spec, rows)}
    return spark.createDataFrame([(k, int(v)) for k, v in told.items()], "operation string, times long")


# --- baselines, first steps ---


def q_cover_r1(spark, sf_dir, name):
    c, spec = cells_of(spark, sf_dir, name)
    d = cand.full_cube(c, spec, F.lit(0.0)).filter(F.col("ones") >= F.lit(0.6) * F.col("n")).withColumn("gain", F.col("ones").cast("double"))
    return shown(d.orderBy(*gains.order_by(spec)).limit(1), spec, "n", "ones")


def q_nested_r1(spark, sf_dir, name):
    df, spec = log(spark, sf_dir, name)
    s = baselines.nested_gain(df, spec, Stop(max_patterns=2))
    return shown(s.to_df(spark).filter("rank = 2"), spec, F.col("support").alias("n"), "ones", F.round("gain", 6).alias("gain"))


def q_tree_root(spark, sf_dir, name):
    """Information of the outcome after a split by each dimension, in bits."""
    c, spec = cells_of(spark, sf_dir, name)
    pairs = F.explode(F.array(*[F.struct(F.lit(d).alias("dim"), F.col(d).cast("string").alias("value")) for d in spec.dims]))
    g = c.select(pairs.alias("p"), "n", "n1").groupBy("p.dim", "p.value").agg(F.sum("n").alias("n"), F.sum("n1").alias("o"))
    f = F.col("o") / F.col("n")
    h = F.when((F.col("o") > 0) & (F.col("o") < F.col("n")), -F.col("o") * F.log2(f) - (F.col("n") - F.col("o")) * F.log2(1 - f)).otherwise(0.0)
    return g.groupBy("dim").agg(F.round(F.sum(h), 4).alias("left_bits"), F.count(F.lit(1)).alias("children"))


# --- whole searches ---


def told(summary: Summary, spark, *columns):
    """Rows of a summary, numbers to the digits that two engines share."""
    digits = {"rate": 6, "lam": 4, "kl": 3, "gain": 4}
    return shown(summary.to_df(spark), summary.spec, "rank", "support", "ones", *[F.round(c, digits[c]).alias(c) for c in columns])


def q_greedy(spark, sf_dir, name, method, k=4, size=SIZE, columns=("rate", "lam", "kl", "gain"), **more):
    df, spec = log(spark, sf_dir, name)
    return told(methods.run(method, df, spec, Stop(max_patterns=k), Sampler(size, SEED), fit=FIT, **more), spark, *columns)


def q_greedy_k2(spark, sf_dir, name, method, **more):
    df, spec = log(spark, sf_dir, name)
    s = methods.run(method, df, spec, Stop(max_patterns=2), Sampler(SIZE, SEED), **more)
    return shown(s.to_df(spark).filter("rank = 2"), spec, F.col("support").alias("n"), "ones", F.round("gain", 6).alias("gain"))


def q_exact(spark, sf_dir, name="doc", k=3):
    df, spec = log(spark, sf_dir, name)
    return told(methods.cube_exact(df, spec, Stop(max_patterns=k), FIT), spark, "rate", "kl")


def q_root_only(spark, sf_dir, name):
    df, spec = log(spark, sf_dir, name)
    return methods.root_only(df, spec).to_df(spark).select("rank", "support", "ones", F.round("rate", 6).alias("rate"), F.round("kl", 6).alias("kl"))


def q_tree(spark, sf_dir, name, split):
    """Every point of a grid: the whole tree, pruned at each confidence."""
    df, spec = log(spark, sf_dir, name)
    rows, _ = baselines.tree_grid(df, spec, split, (0.01, 0.05, 0.1, 0.25, 0.4, 0.59), (8, 32, 128))
    return spark.createDataFrame([(float(c), int(m), int(n), round(g, 4)) for c, m, n, g in rows], "confidence double, min_leaf int, leaves int, gain double")


def q_tree_levels(spark, sf_dir, name, split):
    """The first two levels of an unpruned tree: the tests to each node and its counts."""
    c, spec = cells_of(spark, sf_dir, name)
    root = baselines.grow(c, spec, split, 2, max_depth=2)
    rows, todo = [], [root]
    while todo:
        x = todo.pop()
        rows.append((" and ".join(f"{d}{'=' if eq else '<>'}{v}" for d, v, eq in x.tests), len(x.tests), int(x.n), int(x.ones)))
        todo += x.kids
    return spark.createDataFrame(rows, "node string, level int, n long, ones long")


def q_nested(spark, sf_dir, name, k=5, eps=0.1):
    df, spec = log(spark, sf_dir, name)
    return told(baselines.nested_gain(df, spec, Stop(max_patterns=k), eps), spark, "gain", "kl")


def q_nested_k3(spark, sf_dir, name):
    df, spec = log(spark, sf_dir, name)
    return told(baselines.nested_gain(df, spec, Stop(max_patterns=3)), spark, "gain", "kl").filter("rank > 1")


def q_cover(spark, sf_dir, name, k=5, confidence=0.6):
    df, spec = log(spark, sf_dir, name)
    return told(baselines.cover(df, spec, Stop(max_patterns=k), confidence, fit=FIT), spark, "rate", "lam", "kl")


def q_random(spark, sf_dir, name):
    df, spec = log(spark, sf_dir, name)
    return told(baselines.random_patterns(df, spec, 5, SEED, fit=FIT), spark, "rate", "lam", "kl")


def q_exercise(spark, sf_dir, k=4, columns=("rate", "gain")):
    df, spec = w.visit_log(spark, sf_dir)
    return told(methods.cube_global(df, spec, Stop(max_patterns=k), FIT), spark, *columns)


#: Grids of the registered experiment queries: those of experiments.py are the published ones, which run for hours over all logs.
GRIDS = {
    "x1_sample_size": ("sample_size_curve", {"sizes": (128, 1024, 4096), "k": 8}),
    "x2_gain_source": ("gain_source_ablation", {"sizes": (2, 16, 128), "k": 8}),
    "x3_redundancy": ("redundancy_curve", {"sizes": tuple(1 << i for i in range(1, 11))}),
    "x4_methods": ("method_comparison", {"logs": ("order",), "k": 12, "confidences": (0.01, 0.25, 0.59), "min_leaves": (8, 64), "covers": (0.6, 0.95), "eps": (0.1,)}),
    "x5_times": ("running_times", {"logs": ("event", "order"), "k": 8, "seeds": (0, 1), "confidences": (0.05, 0.59), "min_leaves": (32,), "covers": (0.6,), "eps": (0.1,)}),
    "x6_plans": ("plan_race", {"logs": ("event", "order"), "sizes": (4, 16), "k": 3, "seeds": (0,), "fit": FIT}),
    "x7_local": ("local_race", {"sizes": (64, 256), "k": 8, "seeds": (0, 1, 2)}),
    "x8_budget": ("budget_frontier", {"logs": ("order",), "sizes": (4, 16, 256), "k": 8, "seeds": (0, 1)}),
    "x9_rows": ("scale_rows", {"percents": (10, 40, 70, 100), "k": 4, "seeds": (0,), "fit": FIT}),
    "x10_dims": ("scale_dims", {"k": 3, "seeds": (0,), "fit": FIT}),
    "x11_full_cube": ("full_cube_round", {}),
}


def q_experiment(spark, sf_dir, name):
    """The columns of an experiment that do not depend on the clock."""
    from . import experiments

    fn, grid = GRIDS[name]
    out = experiments.without_times(getattr(experiments, fn)(spark, sf_dir, **grid))
    return out


# --- streams ---


def q_stream(spark, sf_dir, kind):
    e = streams.event_stream(spark, sf_dir)
    d = streams.run_to_folder(streams.stream_cells(e, ["event_type"], kind), f"cells-{kind}")
    keys = ["user_id"] if kind == "session" else []
    return d.select(F.col("w.start").cast("timestamp_ntz").alias("w_start"), F.col("w.end").cast("timestamp_ntz").alias("w_end"), "event_type", *keys, "n", F.col("n1").cast("long").alias("n1"))


def queries() -> dict:
    q = {}
    for name in sql.LOGS:
        q[f"cells_{name}"] = partial(q_cells, name=name)
        q[f"root_{name}"] = partial(q_root, name=name)
    for name in ("order", "event", "doc", "turn", "page", "vec"):
        q[f"cube_{name}"] = partial(q_cube, name=name)
        q[f"cube_size_{name}"] = partial(q_cube_size, name=name)
    for name in ("order_planted", "event_planted", "turn"):
        q[f"gain_round1_{name}"] = partial(q_gain_round1, name=name)
    n = "order_planted"
    q |= {
        "cells_order_planted": partial(q_cells, name=n), "cells_line_planted": partial(q_cells, name="line_planted"), "cells_star_planted": partial(q_cells, name="star_planted"),
        "sample_order": partial(q_sample, name=n), "sample_cube_local_r1": partial(q_sample_cube_local, name=n),
        "sample_cube_global_loop_r1": partial(q_sample_cube_global, name=n, plan="loop"), "sample_cube_global_by_mask_r1": partial(q_sample_cube_global, name=n, plan="by_mask"),
        "meet_counts_r1": partial(q_meet_counts, name=n), "meet_expand_r1": partial(q_meet_expand, name=n), "meet_corrected_r1": partial(q_meet_corrected, name=n),
        "meet_bitmask_r1": partial(q_meet_bitmask, name=n), "meet_pick_r1": partial(q_meet_pick, name=n), "meet_local_r1": partial(q_meet_local, name=n),
        "meet_ss_count": partial(q_meet_ss_count, name=n), "unique_supports": partial(q_unique_supports, name=n),
    }
    for name in RULES:
        for fn in ("rates", "fit", "belief", "kl", "info_gain", "marginal_gain", "coverage", "uncovered", "overlap", "explain_row", "reconstruction"):
            q[f"{fn}_{name}"] = partial(globals()[f"q_{fn}"], name=name)
    q |= {"drill_rollup": q_drill, "grouping_sets_max2": q_grouping_sets, "rank_per_mask": q_rank_per_mask, "running_best": q_running_best, "space_containment": q_space_containment, "scale_rows_counts": q_scale_rows, "dims_dropped_counts": q_dims_dropped, "turn_pivot": q_pivot, "sql_gain": q_sql_gain}
    q |= {
        "rank_bands": q_rank_bands, "as_of_join": q_as_of, "band_join": q_band_join, "left_outer_join": q_left_outer, "relations": q_relations, "kl_by_region_native": partial(q_grouped_kl, native=True), "kl_by_region_pandas": partial(q_grouped_kl, native=False),
        "sql_ancestors": q_ancestors, "compare": q_compare, "op_counts": q_op_counts, "kl_floor_event_planted": partial(q_kl_floor, name="event_planted"), "kl_floor_doc": partial(q_kl_floor, name="doc"),
        "semi_anti_order_planted": partial(q_semi_anti, name="order_planted"), "semi_anti_event_planted": partial(q_semi_anti, name="event_planted"),
    }
    for name in ("order_planted", "event_planted"):
        q |= {f"cover_r1_{name}": partial(q_cover_r1, name=name), f"nested_r1_{name}": partial(q_nested_r1, name=name), f"tree_root_{name}": partial(q_tree_root, name=name), f"root_only_{name}": partial(q_root_only, name=name)}
        q[f"greedy_cube_global_{name}_k2"] = partial(q_greedy_k2, name=name, method="cube_global")
        q[f"greedy_meet_global_{name}_k2"] = partial(q_greedy_k2, name=name, method="meet_global")
        q[f"greedy_sample_cube_global_{name}_k2"] = partial(q_greedy_k2, name=name, method="sample_cube_global")
    q |= {
        "greedy_cube_global": partial(q_greedy, name="order_planted", method="cube_global"), "greedy_meet_global": partial(q_greedy, name="star_planted", method="meet_global", k=6),
        "greedy_meet_global_pattern": partial(q_greedy, name="event_planted", method="meet_global", plan="pattern"), "greedy_meet_global_bitmask": partial(q_greedy, name="event_planted", method="meet_global", plan="bitmask"), "greedy_sample_cube_global_loop": partial(q_greedy, name="event_planted", method="sample_cube_global", k=3, plan="loop"), "greedy_sample_cube_global": partial(q_greedy, name="order_planted", method="sample_cube_global"),
        "greedy_sample_cube_local": partial(q_greedy, name="order_planted", method="sample_cube_local", size=256), "greedy_meet_local": partial(q_greedy, name="order_planted", method="meet_local", size=256),
        "greedy_cube_exact": q_exact, "exercise_summary": q_exercise, "exercise_summary_k3": partial(q_exercise, k=3, columns=("rate", "gain", "kl")), "tree_multiway": partial(q_tree, name="event_planted", split="multiway"), "tree_binary": partial(q_tree, name="event_planted", split="binary"),
        "greedy_cube_exact_k2": partial(q_exact, name="doc", k=2), "tree_levels_multiway": partial(q_tree_levels, name="order_planted", split="multiway"), "tree_levels_binary": partial(q_tree_levels, name="event_planted", split="binary"),
        "nested_gain_k3": partial(q_nested_k3, name="event_planted"), "nested_gain_k3_order": partial(q_nested_k3, name="order_planted"), "cover_order": partial(q_cover, name="order_planted", k=4, confidence=0.7), "nested_gain": partial(q_nested, name="event_planted"), "cover": partial(q_cover, name="event_planted"), "random_patterns": partial(q_random, name="event_planted"),
    }
    for name in ("doc", "doc_toxic", "event_purchase", "turn", "page", "vec"):  # which factors drive an outcome
        q[f"factors_{name}"] = partial(q_greedy, name=name, method="meet_global", k=4, columns=("rate", "kl"))
        q[f"gain_round1_{name}"] = partial(q_gain_round1, name=name)
    for kind in ("tumbling", "sliding", "session"):
        q[f"stream_cells_{kind}"] = partial(q_stream, kind=kind)
    for name in GRIDS:
        q[name] = partial(q_experiment, name=name)
    return q


def oracle_sql() -> dict[str, str]:
    o = {}
    for name in sql.LOGS:
        o[f"cells_{name}"], o[f"root_{name}"] = sql.cells(name), sql.root(name)
    for name in ("order", "event", "doc", "turn", "page", "vec"):
        o[f"cube_{name}"], o[f"cube_size_{name}"] = sql.cube(name), sql.cube_size(name)
    for name in ("order_planted", "event_planted", "turn"):
        o[f"gain_round1_{name}"] = sql.gain_round1(name)
    for name in ("doc", "doc_toxic", "event_purchase", "page", "vec"):
        o[f"gain_round1_{name}"] = sql.gain_round1(name)
    n, a = "order_planted", (SIZE, SEED)
    glob = sql.sample_cube_global(n, *a)
    o |= {
        "cells_order_planted": sql.cells(n), "cells_line_planted": sql.cells("line_planted"), "cells_star_planted": sql.cells("star_planted"), "sample_order": sql.sample(n, *a), "sample_cube_local_r1": sql.sample_cube_local(n, *a),
        "sample_cube_global_loop_r1": glob, "sample_cube_global_by_mask_r1": glob, "meet_counts_r1": sql.meet_counts(n, *a), "meet_expand_r1": sql.meet_expand(n, *a), "meet_corrected_r1": glob, "meet_bitmask_r1": glob,
        "meet_pick_r1": sql.sample_cube_global_pick(n, *a), "meet_local_r1": sql.meet_local(n, *a), "meet_ss_count": sql.meet_ss_count(n, 64, SEED), "unique_supports": sql.unique_supports(n, 64, SEED),
    }
    for name, rules in RULES.items():
        d, k = ", ".join(sql.dims_of(name)), len(rules)
        some = " OR ".join(f"({sql.condition(r)})" for r in rules[1:])
        u = sql.belief(rules)
        loss = f"sum(-n1 * ln({u}) - (n - n1) * ln(1 - {u}))"
        flat = "-sum(n1) * ln(sum(n1) / sum(n)::DOUBLE) - (sum(n) - sum(n1)) * ln(1 - sum(n1) / sum(n)::DOUBLE)"
        o[f"rates_{name}"] = sql.rates(name, rules)
        o[f"fit_{name}"] = sql.fit(name, rules, f"SELECT r AS rank, round(lam[r], 4) AS lam FROM f, (SELECT unnest(range(1, {k + 1}))::INT AS r)")
        o[f"belief_{name}"] = sql.fit(name, rules, f"SELECT {d}, n, round({u}, 4) AS u FROM cells, f")
        o[f"kl_{name}"] = sql.fit(name, rules, f"SELECT round({loss}, 3) AS kl FROM cells, f")
        o[f"info_gain_{name}"] = sql.fit(name, rules, f"SELECT round((SELECT {flat} FROM cells) - {loss}, 3) AS gain FROM cells, f")
        prefix = " UNION ALL ".join(
            f"SELECT {i} AS rank, kl FROM ({sql.fit(name, rules[:i], f'SELECT sum(-n1 * ln({sql.belief(rules[:i])}) - (n - n1) * ln(1 - {sql.belief(rules[:i])})) AS kl FROM cells, f')})" for i in range(1, k + 1)
        )
        o[f"marginal_gain_{name}"] = f"SELECT rank, count(*) OVER (ORDER BY rank)::BIGINT AS size, round(kl, 3) AS kl, round(lag(kl) OVER (ORDER BY rank) - kl, 3) AS drop FROM ({prefix})"
        o[f"coverage_{name}"] = f"WITH {sql.with_cells(name)} SELECT sum(n)::BIGINT AS n, sum(CASE WHEN {some} THEN n ELSE 0 END)::BIGINT AS covered, sum(CASE WHEN {some} THEN n1 ELSE 0 END)::BIGINT AS covered_ones FROM cells"
        o[f"uncovered_{name}"] = f"WITH {sql.with_cells(name)} SELECT * FROM cells WHERE NOT ({some})"
        pairs = " UNION ALL ".join(f"SELECT {i + 1} AS i, {j + 1} AS j, coalesce(sum(n), 0)::BIGINT AS n FROM cells WHERE ({sql.condition(rules[i])}) AND ({sql.condition(rules[j])})" for i in range(k) for j in range(i + 1, k))
        o[f"overlap_{name}"] = f"WITH {sql.with_cells(name)} {pairs}"
        ranks = ", ".join(f"CASE WHEN {sql.condition(r)} THEN '{i + 1}' END" for i, r in enumerate(rules))
        o[f"explain_row_{name}"] = f"WITH {sql.with_cells(name)} SELECT id, concat_ws(',', {ranks}) AS ranks FROM d"
        o[f"reconstruction_{name}"] = sql.fit(name, rules, f""", p AS (SELECT v, {u} AS u FROM d, f), b AS (SELECT round(u, 9) AS u, sum(v)::DOUBLE AS o, sum(1 - v)::DOUBLE AS z FROM p GROUP BY 1),
            e AS (SELECT *, coalesce(sum(z) OVER (ORDER BY u ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS below FROM b)
            SELECT round((SELECT avg(CASE WHEN v = 1 THEN -ln(u) ELSE -ln(1 - u) END) FROM p), 4) AS log_loss, round((SELECT avg((v - u) * (v - u)) FROM p), 4) AS brier,
              round(sum(o * (below + z / 2)) / (sum(o) * sum(z)), 4) AS auc FROM e""")
    w_ = sql.with_cells("order_planted")
    o["drill_rollup"] = f"WITH {w_} SELECT GROUPING(region, nation)::BIGINT AS level, coalesce(region, '*') AS region, coalesce(nation, '*') AS nation, sum(n)::BIGINT AS n, sum(n1)::BIGINT AS ones FROM cells WHERE status = 'F' GROUP BY ROLLUP (region, nation)"
    few = f"SELECT * FROM ({sql.cube('line_planted')}) WHERE bit_count(wild) >= {len(sql.DIMS['line']) - 2}"
    o["grouping_sets_max2"] = few
    ev = sql.with_cells("event_planted")
    scored = f"r AS (SELECT sum(n1) / sum(n)::DOUBLE AS g FROM cells), c AS ({sql._cube('event_planted')}), s AS (SELECT c.*, {sql.GAIN} AS gain FROM c, r)"
    o["rank_per_mask"] = f"WITH {ev}, {scored}, q AS (SELECT *, row_number() OVER (PARTITION BY wild ORDER BY {sql.order('event_planted')})::INT AS place FROM s) SELECT wild, {sql.text_dims('event_planted')}, n, ones, round(gain, 6) AS gain, place FROM q WHERE place <= 3"
    o["running_best"] = f"WITH {ev}, {scored}, q AS (SELECT (5 - bit_count(wild))::INT AS constants, max(gain) AS best FROM s GROUP BY 1) SELECT constants, round(best, 6) AS best, round(max(best) OVER (ORDER BY constants), 6) AS running FROM q"
    o["space_containment"] = sql.space_containment("event_planted", *a)
    o |= {
        "greedy_cube_global": sql.search(n, "cube", 4), "greedy_meet_global": sql.search("star_planted", "lattice", 6, *a), "greedy_meet_global_pattern": sql.search("event_planted", "sample", 4, *a),
        "greedy_meet_global_bitmask": sql.search("event_planted", "sample", 4, *a), "greedy_sample_cube_global": sql.search(n, "sample", 4, *a), "greedy_sample_cube_global_loop": sql.search("event_planted", "sample", 3, *a),
        "greedy_sample_cube_local": sql.search(n, "sample", 4, 256, SEED, local=True), "greedy_meet_local": sql.search(n, "meets", 4, 256, SEED, local=True),
        "cover": sql.cover("event_planted", 5, 0.6), "cover_order": sql.cover(n, 4, 0.7), "nested_gain_k3": sql.nested("event_planted"), "nested_gain_k3_order": sql.nested(n), "random_patterns": sql.random_patterns("event_planted", 5, 16, SEED),
        "greedy_cube_exact_k2": sql.exact("doc"), "exercise_summary_k3": sql.search("visit", "cube", 3, with_lam=False), "exercise_summary": f"SELECT * EXCLUDE (kl) FROM ({sql.search('visit', 'cube', 4, with_lam=False)})", "tree_levels_multiway": sql.tree_levels(n, "multiway"), "tree_levels_binary": sql.tree_levels("event_planted", "binary"),
    }
    grid = {name: g for name, (_, g) in GRIDS.items()}
    o |= {"x6_plans": sql.plan_race(grid["x6_plans"]["logs"], grid["x6_plans"]["sizes"], grid["x6_plans"]["k"]), "x9_rows": sql.scale_rows("star", grid["x9_rows"]["percents"], grid["x9_rows"]["k"]), "x10_dims": sql.scale_dims("star", range(9, 1, -1), grid["x10_dims"]["k"])}
    o |= {"x3_redundancy": sql.redundancy("order_planted", GRIDS["x3_redundancy"][1]["sizes"], 0), "x11_full_cube": sql.full_cube("star_planted")}
    o |= sql.relational(RULES, *a)
    for name in ("doc", "doc_toxic", "event_purchase", "turn", "page", "vec"):
        o[f"factors_{name}"] = sql.search(name, "sample", 4, *a, with_lam=False, with_gain=False)
    unit = "('0x' || substr(md5(id || ':n'), 1, 8))::BIGINT / 4294967296.0::DOUBLE"
    o["scale_rows_counts"] = f"WITH {sql.with_cells('star_planted')}, f AS (SELECT unnest(range(1, 11))::INT AS k) SELECT (k * 10)::INT AS percent, count(*)::BIGINT AS n, sum(v)::BIGINT AS ones FROM d, f WHERE k = 10 OR {unit} < k / 10.0::DOUBLE GROUP BY k"
    dims = sql.DIMS["event"]
    o["dims_dropped_counts"] = f"WITH {ev} " + " UNION ALL ".join(f"SELECT {d} AS dims, count(*)::BIGINT AS patterns FROM (SELECT {', '.join(dims[:d])}, GROUPING({', '.join(dims[:d])}) FROM cells GROUP BY CUBE ({', '.join(dims[:d])}))" for d in range(len(dims), 1, -1))
    o["turn_pivot"] = f"WITH {sql.with_cells('turn')} SELECT turn, coalesce(sum(n) FILTER (first_class = 'letter'), 0)::BIGINT AS letter, coalesce(sum(n) FILTER (first_class = 'other'), 0)::BIGINT AS other FROM cells GROUP BY turn"
    o["sql_gain"] = f"WITH {sql.with_cells('turn')}, r AS (SELECT sum(n1) / sum(n)::DOUBLE AS g FROM cells), c AS (SELECT turn, sum(n)::BIGINT AS n, sum(n1)::BIGINT AS ones FROM cells GROUP BY turn) SELECT turn, n, round({sql.GAIN}, 6) AS gain FROM c, r"
    for name in ("order_planted", "event_planted"):
        c, d = sql.with_cells(name), sql.dims_of(name)
        o[f"cover_r1_{name}"] = f"WITH {c}, c AS ({sql._cube(name)}), q AS (SELECT *, ones::DOUBLE AS gain FROM c WHERE ones >= 0.6::DOUBLE * n) SELECT wild, {sql.text_dims(name)}, n, ones FROM (SELECT * FROM q ORDER BY {sql.order(name)} LIMIT 1)"
        h = lambda n, k: f"(CASE WHEN {k} > 0 AND {k} < {n} THEN -({k}) * ln(({k}) / ({n})::DOUBLE) - ({n} - ({k})) * ln(1 - ({k}) / ({n})::DOUBLE) ELSE 0 END)"
        exact = f"{h('tn', 't1')} - {h('n', 'ones')} - {h('(tn - n)', '(t1 - ones)')}"
        o[f"nested_r1_{name}"] = f"WITH {c}, t AS (SELECT sum(n) AS tn, sum(n1) AS t1 FROM cells), c AS ({sql._cube(name)}), q AS (SELECT c.*, {exact} AS gain FROM c, t WHERE wild <> {(1 << len(d)) - 1}) SELECT wild, {sql.text_dims(name)}, n, ones, round(gain, 6) AS gain FROM (SELECT * FROM q ORDER BY {sql.order(name)} LIMIT 1)"
        parts = " UNION ALL ".join(f"SELECT '{x}' AS dim, {x}::VARCHAR AS value, sum(n) AS n, sum(n1) AS o FROM cells GROUP BY {x}" for x in d)
        o[f"tree_root_{name}"] = f"WITH {c}, g AS ({parts}) SELECT dim, round(sum(CASE WHEN o > 0 AND o < n THEN -o * log2(o / n::DOUBLE) - (n - o) * log2(1 - o / n::DOUBLE) ELSE 0 END), 4) AS left_bits, count(*)::BIGINT AS children FROM g GROUP BY dim"
        o[f"root_only_{name}"] = f"SELECT 1 AS rank, n AS support, ones, rate, kl FROM ({sql.root(name)})"
        first = f"SELECT * FROM (WITH {c}, r AS (SELECT sum(n1) / sum(n)::DOUBLE AS g FROM cells), c AS ({sql._cube(name)}), s AS (SELECT c.*, {sql.GAIN} AS gain FROM c, r WHERE wild <> {(1 << len(d)) - 1}) SELECT wild, {sql.text_dims(name)}, n, ones, round(gain, 6) AS gain FROM s ORDER BY {sql.order(name)} LIMIT 1)"
        o[f"greedy_cube_global_{name}_k2"] = first
        o[f"greedy_meet_global_{name}_k2"] = o[f"greedy_sample_cube_global_{name}_k2"] = sql.sample_cube_global_pick(name, *a)
    for kind, size, slide in (("tumbling", "1 day", "1 day"), ("sliding", "1 day", "6 hours")):
        o[f"stream_cells_{kind}"] = f"""WITH e AS (SELECT *, (value > 50)::INT AS v, time_bucket(INTERVAL '{slide}', ts, TIMESTAMP '1970-01-01') AS b FROM events),
            x AS (SELECT e.*, b - k * INTERVAL '{slide}' AS w FROM e, (SELECT unnest(range(0, {4 if kind == 'sliding' else 1})) AS k))
            SELECT w::TIMESTAMP AS w_start, (w + INTERVAL '{size}')::TIMESTAMP AS w_end, event_type, count(*)::BIGINT AS n, sum(v)::BIGINT AS n1 FROM x GROUP BY w, event_type"""
    o["stream_cells_session"] = """WITH e AS (SELECT *, (value > 50)::INT AS v, CASE WHEN ts - lag(ts) OVER q <= INTERVAL '30 minutes' AND ts <> lag(ts) OVER q + INTERVAL '30 minutes' THEN 0 ELSE 1 END AS fresh FROM events WINDOW q AS (PARTITION BY user_id, event_type ORDER BY ts)),
        s AS (SELECT *, sum(fresh) OVER (PARTITION BY user_id, event_type ORDER BY ts, event_id ROWS UNBOUNDED PRECEDING) AS k FROM e)
        SELECT min(ts)::TIMESTAMP AS w_start, (max(ts) + INTERVAL '30 minutes')::TIMESTAMP AS w_end, event_type, user_id, count(*)::BIGINT AS n, sum(v)::BIGINT AS n1 FROM s GROUP BY user_id, event_type, k"""
    return o


