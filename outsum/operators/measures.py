"""Accuracy and cost measures."""

from __future__ import annotations

from functools import reduce

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame, Observation
from pyspark.sql import functions as F

from ..functions.pattern import Pattern, matches
from ..plans import candidates as cand
from ..plans import scaling, store
from ..plans.local import Rows
from ..spec import SummarySpec
from .summary import Summary, entropy


def root(cells: DataFrame) -> DataFrame:
    """(n, ones, rate, kl): the root pattern and the divergence of its belief."""
    d = cells.agg(F.coalesce(F.sum("n"), F.lit(0)).alias("n"), F.coalesce(F.sum("n1"), F.lit(0)).alias("ones"))
    f = F.col("ones") / F.col("n")
    loss = F.when((F.col("ones") > 0) & (F.col("ones") < F.col("n")), -F.col("ones") * F.log(f) - (F.col("n") - F.col("ones")) * F.log(1 - f)).otherwise(F.lit(0.0))
    return d.select("n", "ones", f.alias("rate"), loss.alias("kl"))


def rates(cells: DataFrame, spec: SummarySpec, pats: list[Pattern]) -> DataFrame:
    """(rank, support, ones, rate) of given patterns in one pass."""
    rows = F.array(*[F.struct(F.lit(i + 1).alias("rank"), F.coalesce(F.sum(F.when(matches(spec, p), F.col("n"))), F.lit(0)).alias("support"), F.coalesce(F.sum(F.when(matches(spec, p), F.col("n1"))), F.lit(0)).alias("ones")) for i, p in enumerate(pats)])
    return cells.agg(rows.alias("a")).select(F.explode("a").alias("r")).select("r.*").withColumn("rate", F.when(F.col("support") > 0, F.col("ones") / F.col("support")))


def kl_rows(df: DataFrame, v: str = "v", u: str = "u", unit: str = "nats") -> DataFrame:
    """(kl): divergence over rows with outcome and belief; 0 log 0 counts as 0."""
    c = F.least(F.greatest(F.col(u), F.lit(1e-12)), F.lit(1 - 1e-12))
    loss = F.when(F.col(v) == 1, -F.log(c)).otherwise(-F.log(1 - c))
    return df.agg((F.sum(loss) / (F.log(F.lit(2.0)) if unit == "bits" else F.lit(1.0))).alias("kl"))


def kl_cells(cells: DataFrame, u: Column) -> DataFrame:
    c = F.least(F.greatest(u, F.lit(1e-12)), F.lit(1 - 1e-12))
    return cells.agg(F.sum(-F.col("n1") * F.log(c) - (F.col("n") - F.col("n1")) * F.log(1 - c)).alias("kl"))


def kl_floor(cells: DataFrame) -> float:
    """Divergence that no summary gets below: cells that hold both outcomes keep their entropy."""
    f = F.col("n1") / F.col("n")
    h = F.when((F.col("n1") > 0) & (F.col("n1") < F.col("n")), -F.col("n1") * F.log(f) - (F.col("n") - F.col("n1")) * F.log(1 - f)).otherwise(F.lit(0.0))
    return float(cells.agg(F.sum(h)).first()[0] or 0.0)


def information_gain(cells: DataFrame, summary: Summary) -> float:
    """Divergence of the root less that of the summary, over the whole table."""
    r = cells.agg(F.sum("n"), F.sum("n1")).first()
    s = scaling.signatures(cells, summary.spec, summary.patterns)
    return float(entropy(r[0], r[1])) - scaling.kl(s, scaling.fit(s, None, summary.lam).u)


def gain_ratio(summary: Summary, reference: Summary) -> float:
    """Share of a reference's information gain that a summary keeps."""
    return summary.information_gain / reference.information_gain if reference.information_gain else 0.0


def cube_size(cells: DataFrame, spec: SummarySpec, exact: bool = True) -> DataFrame:
    """(patterns): patterns of non-empty support; otherwise a sum of approximate distinct counts, one pass."""
    if exact:
        return cells.cube(*spec.dims).agg(F.grouping_id().alias("wild")).agg(F.count(F.lit(1)).alias("patterns"))
    parts = []
    for m in range(spec.full + 1):
        kept = [F.coalesce(F.col(d).cast("string"), F.lit("\0")).alias(d) for j, d in enumerate(spec.dims) if not m & spec.bit(j)]
        parts.append(F.approx_count_distinct(F.struct(*kept)) if kept else F.lit(1).cast("long"))
    return cells.agg(reduce(lambda a, b: a + b, parts).alias("patterns"))


def cube_masks(cells: DataFrame, spec: SummarySpec) -> dict[int, int]:
    """Number of patterns of non-empty support under each wildcard mask, which gives the sizes of the cubes of all sets of dimensions."""
    parts, paths = cand.cube_parts(cells, spec, F.lit(0.0))
    rows = reduce(lambda a, b: a.unionByName(b), parts).groupBy("wild").agg(F.count(F.lit(1)).alias("k")).collect()
    for path in paths:
        store.drop(cells.sparkSession, path)
    return {r["wild"]: r["k"] for r in rows}


def meet_count(sample: DataFrame, spec: SummarySpec) -> DataFrame:
    return cand.self_meets(sample, spec).agg(F.count(F.lit(1)).alias("meets"))


def op_counts(cube_s: int, s: int, meets: int, rows: int) -> dict[str, int]:
    """Operations of a round of each sampled method, as the published cost model counts them."""
    return {"sample_cube_global": cube_s * rows, "meet_global": s * rows + cube_s * s, "sample_cube_local": cube_s * s, "meet_local": s * s + meets * s}


def reconstruction(df: DataFrame, v: str = "v", u: str = "u") -> DataFrame:
    """(log_loss, brier, auc): how well the belief rebuilds outcomes; ties count a half in the last."""
    by = df.groupBy(F.round(u, 9).alias("u")).agg(F.sum(F.col(v).cast("double")).alias("o"), F.sum(1.0 - F.col(v)).alias("z"))
    from pyspark.sql import Window

    w = Window.orderBy("u").rowsBetween(Window.unboundedPreceding, -1)
    by = by.withColumn("below", F.coalesce(F.sum("z").over(w), F.lit(0.0)))
    auc = by.agg(F.sum(F.col("o") * (F.col("below") + F.col("z") / 2)).alias("a"), F.sum("o").alias("o"), F.sum("z").alias("z")).select((F.col("a") / (F.col("o") * F.col("z"))).alias("auc"))
    n = df.agg(F.count(F.lit(1)).alias("n"), F.avg((F.col(v) - F.col(u)) ** 2).alias("brier"))
    return kl_rows(df, v, u).crossJoin(n).select((F.col("kl") / F.col("n")).alias("log_loss"), "brier").crossJoin(auc)


def recovery(summary: Summary, planted: list[tuple[dict, float]]) -> dict[str, float]:
    """Precision and recall of planted patterns, and the greatest error of their multipliers."""
    want = {Pattern.of(summary.spec, **rule): lam for rule, lam in planted}
    got = {p: x for p, x in zip(summary.patterns[1:], summary.lam[1:])}
    hit = set(want) & set(got)
    return {"precision": len(hit) / max(len(got), 1), "recall": len(hit) / max(len(want), 1), "lambda_error": max((abs(want[p] - got[p]) for p in hit), default=0.0)}


def kl_grouped(df: DataFrame, keys: list[str], v: str = "v", u: str = "u") -> DataFrame:
    """(keys, kl): kl_rows for each group, by a grouped pandas aggregate; a cross-check of the native form."""

    @F.pandas_udf("double")
    def loss(outcome: pd.Series, belief: pd.Series) -> float:
        c = np.clip(belief.to_numpy(float), 1e-12, 1 - 1e-12)
        return float(np.where(outcome.to_numpy() == 1, -np.log(c), -np.log1p(-c)).sum())

    return df.groupBy(*keys).agg(loss(F.col(v), F.col(u)).alias("kl"))


def observed_counts(cells: DataFrame, spec: SummarySpec, rows: list) -> dict[str, int]:
    """Operations of a round that were counted while they ran, beside those of op_counts: rows met by the sample, groups that left the
    scan, candidates of the lattice, meets of the sample and rows they were matched with."""
    seen = Observation("meet_round")
    met = cand.agreement_counts(cells.observe(seen, F.count(F.lit(1)).alias("rows")), rows, spec, F.lit(0.5)).toPandas()
    n = int(seen.get["rows"])
    local = Rows.of_sample(spec, rows)
    wild, _ = local.meets()
    return {"rows_scanned": n, "pairs_met": n * len(rows), "groups": len(met), "candidates": len(cand.lattice_sum(met, rows, spec)), "meets": len(wild), "meet_matches": len(wild) * len(local)}
