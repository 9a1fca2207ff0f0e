"""The methods: where candidates come from, and over which data their gain is taken."""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions import gain as gains
from ..functions.pattern import Pattern, masked
from ..plans import candidates as cand
from ..plans import cells as cell_plans
from ..plans import sampling, scaling
from ..plans.local import Rows
from ..spec import FitOptions, Sampler, Stop, SummarySpec
from . import measures
from .greedy import Search, as_found, pick, pick_local
from .summary import Summary

#: Patterns of a cube beyond which cube_global asks to be forced.
MAX_CUBE_ROWS = 200_000_000
MAX_LATTICE = 1 << 22
#: Cells up to which a search keeps the table in arrays of the driver (plan 'auto'), as a broadcast join would, and cells times
#: grouping sets up to which it does so for a cube.
DRIVER_CELLS, DRIVER_CUBE = 1 << 17, 1 << 25


def root_only(df: DataFrame, spec: SummarySpec) -> Summary:
    return Summary.of(cell_plans.build(df, spec), spec, [Pattern.root(spec)], method="root_only")


def cube_global(df: DataFrame, spec: SummarySpec, stop: Stop, fit: FitOptions | None = None, max_constants: int | None = None, force: bool = False, plan: str = "auto", cells: DataFrame | None = None) -> Summary:
    """Candidates: the data cube of the table; gain over the table.  plan: 'cube' (Spark), 'driver', or 'auto' by the checked size."""
    s = Search(df, spec, stop, None, fit, cells=cells)
    try:
        small = min(DRIVER_CELLS, DRIVER_CUBE >> len(spec.dims)) if max_constants is None else 0
        rows = s.local_rows({"auto": small, "cube": 0, "driver": 1 << 31}[plan])
        if rows is not None:
            return s.over_table(lambda r, u, chosen, sigs, report: _of_rows(rows, rows.cube(report.u), chosen), "cube_global", rows.signatures)
        bound = s.cells.count() * 2 ** len(spec.dims)
        if bound > MAX_CUBE_ROWS and max_constants is None and not force:
            size = measures.cube_size(s.cells, spec, exact=False).first()[0]
            if size > MAX_CUBE_ROWS:
                raise ValueError(f"the cube has about {size} rows; set max_constants or force")
        values = cand.values_of(s.cells, spec) if max_constants is None else None
        return s.over_table(lambda r, u, chosen, sigs, report: as_found(pick(cand.full_cube(s.cells, spec, u(), max_constants, values), spec, chosen), spec), "cube_global")
    finally:
        s.close()


def _of_rows(rows: Rows, cands, chosen):
    """Best candidate of driver rows."""
    best = pick_local(cands, lambda r: rows.patterns(cands["wild"].to_numpy()[r : r + 1], cands["row"].to_numpy()[r : r + 1])[0], chosen)
    return best and best[:2]


def cube_exact(df: DataFrame, spec: SummarySpec, stop: Stop, fit: FitOptions | None = None, max_candidates: int = 20_000, cells: DataFrame | None = None) -> Summary:
    """Candidates: the data cube; each scored by the true divergence after a refit.  For small tables."""
    s = Search(df, spec, stop, None, fit, cells=cells)

    def best(r, u, chosen, sigs, base):
        before = scaling.kl(sigs, base.u)
        masks = scaling.mask_columns(spec, chosen)
        d = s.cells.select(*spec.dims, "n", "n1", F.concat_ws("-", *[m.cast("string") for m in masks]).alias("sig"))
        sets = d.groupBy(*spec.dims, "sig").agg(F.sum("n").alias("n"), F.sum("n1").alias("n1"))
        wide = sets.select("*", F.explode(F.sequence(F.lit(0).cast("long"), F.lit(spec.full).cast("long"))).alias("wild"))
        c = wide.select("wild", *masked(spec), "sig", "n", "n1").groupBy("wild", *spec.dims, "sig").agg(F.sum("n").alias("n"), F.sum("n1").alias("n1"))
        c = c.groupBy("wild", *spec.dims).agg(F.collect_list(F.struct("sig", "n", "n1")).alias("parts"), F.sum("n").alias("n"), F.sum("n1").alias("ones"))
        if c.limit(max_candidates + 1).count() > max_candidates:
            raise ValueError(f"over {max_candidates} candidates for exact scoring")
        names = {"-".join(str(sum(1 << (i % 62) for i in np.flatnonzero(sigs.member[k]) if i // 62 == q)) for q in range(len(masks))): k for k in range(len(sigs.n))}
        member, n, n1, opts, lam = sigs.member, sigs.n, sigs.n1, s.fit, base.lam

        def score(batches):
            for pdf in batches:
                out = []
                for parts in pdf["parts"]:
                    inside_n, inside_1 = np.zeros(len(n)), np.zeros(len(n))
                    for p in parts:
                        inside_n[names[p["sig"]]] += p["n"]
                        inside_1[names[p["sig"]]] += p["n1"]
                    m = np.vstack([np.hstack([member, np.ones((len(n), 1), bool)]), np.hstack([member, np.zeros((len(n), 1), bool)])])
                    q = scaling.Signatures(m, np.concatenate([inside_n, n - inside_n]), np.concatenate([inside_1, n1 - inside_1]))
                    keep = q.n > 0
                    q = scaling.Signatures(q.member[keep], q.n[keep], q.n1[keep])
                    out.append(before - scaling.kl(q, scaling.fit(q, opts, lam).u))
                yield pdf.drop(columns=["parts"]).assign(gain=out)

        fields = ", ".join(["wild long", *[f"`{x}` {s.cells.schema[x].dataType.simpleString()}" for x in spec.dims], "n long", "ones long", "gain double"])
        scored = c.select("wild", *spec.dims, "n", "ones", "parts").mapInPandas(score, fields)
        for row in scored.orderBy(*gains.order_by(spec)).limit(len(chosen) + 1).collect():
            p = Pattern(row["wild"], tuple(row[x] for x in spec.dims))
            if p not in chosen:
                return p, float(row["gain"])
        return None

    try:
        return s.over_table(best, "cube_exact")
    finally:
        s.close()


def sample_cube_local(df: DataFrame, spec: SummarySpec, stop: Stop, sampler: Sampler, fit: FitOptions | None = None, cells: DataFrame | None = None, pool: sampling.Pool | None = None) -> Summary:
    """Candidates: the cube of a sample; gain over the sample."""
    s = Search(df, spec, stop, sampler, fit, cells=cells, pool=pool)
    try:
        return s.over_sample(lambda rows, u: rows.cube(u), "sample_cube_local", DRIVER_CELLS)
    finally:
        s.close()


def sample_cube_global(df: DataFrame, spec: SummarySpec, stop: Stop, sampler: Sampler, fit: FitOptions | None = None, plan: str = "by_mask", cells: DataFrame | None = None, pool: sampling.Pool | None = None) -> Summary:
    """Candidates: the cube of a sample; gain over the table by a join (plan 'loop' or 'by_mask')."""
    s = Search(df, spec, stop, sampler, fit, cells=cells, pool=pool)

    def best(r, u, chosen, sigs, report):
        sample = sampling.frame(s.spark, spec, s.draws.rows(r), s.bound.schema)
        return as_found(pick(cand.count_in(cand.cube_patterns(sample, spec), s.cells, spec, u(), plan), spec, chosen), spec)

    try:
        return s.over_table(best, f"sample_cube_global_{plan}")
    finally:
        s.close()


def meet_global(df: DataFrame, spec: SummarySpec, stop: Stop, sampler: Sampler, fit: FitOptions | None = None, plan: str = "auto", cells: DataFrame | None = None, pool: sampling.Pool | None = None) -> Summary:
    """The candidates and gains of sample_cube_global from meets of the sample with the table.

    plan 'pattern' groups meets, widens them, regroups and divides by the sample frequency; plan 'bitmask'
    counts rows by sample row, agreement mask and signature in one scan a round, and sums over the lattice of masks; plan
    'driver' does the same in arrays.  'auto' is 'driver' for at most DRIVER_CELLS cells and 'bitmask' beyond.  A lattice
    beyond MAX_LATTICE falls back to 'pattern'.
    """
    s = Search(df, spec, stop, sampler, fit, cells=cells, pool=pool)
    if plan != "pattern" and sampler.size << len(spec.dims) > MAX_LATTICE:
        plan = "pattern"
    local = s.local_rows({"auto": DRIVER_CELLS, "driver": 1 << 31}.get(plan, 0))
    plan = "bitmask" if plan == "auto" and local is None else "driver" if local is not None else plan

    def named(rows, cands):
        return lambda r: _pattern(spec, rows[int(cands["i"].iat[r])], int(cands["wild"].iat[r]))

    def in_arrays(r, u, chosen, sigs, report):
        rows = s.draws.rows(r)
        cands = cand.lattice(local.agreement(rows, report.u), rows, spec)
        best = pick_local(cands, named(rows, cands), chosen)
        return best and best[:2]

    def in_one_scan(r, u, chosen, sigs, report):
        rows = s.draws.rows(r)
        if sigs is None or len(sigs.n) * len(rows) << len(spec.dims) > MAX_LATTICE:  # too many groups to split by signature
            cands = cand.lattice_sum(cand.agreement_counts(s.cells, rows, spec, u()).toPandas(), rows, spec)
            best = pick_local(cands, named(rows, cands), chosen)
            return best and best[:2]
        got = cand.signature_counts(s.cells, rows, spec, scaling.mask_columns(spec, chosen)).toPandas()
        sig = scaling.signature_of(sigs, got)
        n, n1 = got["n"].to_numpy(float), got["n1"].to_numpy(float)
        cands = cand.lattice_sum(got.assign(ones=n1, sum_u=n * report.u[sig]), rows, spec)
        best = pick_local(cands, named(rows, cands), chosen)
        if best is None:
            return None
        i, constants = int(cands["i"].iat[best[2]]), spec.full ^ int(cands["wild"].iat[best[2]])
        here = (got["i"].to_numpy() == i) & ((got["agree"].to_numpy(np.int64) & constants) == constants)
        inside = [np.bincount(sig[here], weights=w[here], minlength=len(sigs.n)) for w in (n, n1)]
        return best[0], best[1], scaling.after(sigs, *inside)

    def by_patterns(r, u, chosen, sigs, report):
        rows = s.draws.rows(r)
        sample = sampling.frame(s.spark, spec, rows, s.bound.schema)
        wide = cand.expand(cand.meets(s.cells, sample, spec, u()), spec)
        return as_found(pick(cand.corrected(wide, sample, spec).drop("freq"), spec, chosen), spec)

    try:
        best = {"driver": in_arrays, "bitmask": in_one_scan, "pattern": by_patterns}[plan]
        return s.over_table(best, f"meet_global_{plan}", local.signatures if local is not None else None)
    finally:
        s.close()


def _pattern(spec: SummarySpec, row, wild: int) -> Pattern:
    return Pattern(wild, tuple(None if wild & spec.bit(j) else row[x] for j, x in enumerate(spec.dims)))


def meet_local(df: DataFrame, spec: SummarySpec, stop: Stop, sampler: Sampler, fit: FitOptions | None = None, cells: DataFrame | None = None, pool: sampling.Pool | None = None) -> Summary:
    """Candidates: meets of the sample with itself; gain over the sample."""
    s = Search(df, spec, stop, sampler, fit, cells=cells, pool=pool)
    try:
        return s.over_sample(lambda rows, u: rows.counted(*rows.meets(), u), "meet_local", DRIVER_CELLS)
    finally:
        s.close()


METHODS = {"cube_global": cube_global, "sample_cube_local": sample_cube_local, "sample_cube_global": sample_cube_global, "meet_global": meet_global, "meet_local": meet_local}


def run(name: str, df: DataFrame, spec: SummarySpec, stop: Stop, sampler: Sampler | None = None, **more) -> Summary:
    return METHODS[name](df, spec, stop, **more) if name == "cube_global" else METHODS[name](df, spec, stop, sampler, **more)
