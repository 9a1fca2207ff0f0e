"""One greedy search for all methods: they differ in the candidates and in the data the gain is taken over."""

from __future__ import annotations

import time

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions import gain as gains
from ..functions.pattern import Pattern
from ..plans import cells as cell_plans
from ..plans import sampling, scaling
from ..plans.local import Rows, of_cells
from ..spec import FitOptions, Sampler, Stop, SummarySpec
from .summary import Summary


def pick(cands: DataFrame, spec: SummarySpec, chosen: list[Pattern], top: int = 1) -> list:
    """Best candidates by estimated gain, without those already chosen: a distributed top-k.

    As many more are asked for as are chosen, and those go here: as filters they would be pushed down to rows that are not summed yet.
    """
    rows = cands.withColumn("gain", gains.estimated()).orderBy(*gains.order_by(spec)).limit(top + len(chosen)).collect()
    named = lambda r: Pattern(r["wild"], tuple(None if r["wild"] & spec.bit(j) else r[x] for j, x in enumerate(spec.dims)))
    return [r for r in rows if named(r) not in chosen][:top]


def pick_local(local: pd.DataFrame, pattern_of, chosen: list[Pattern], gain: np.ndarray | None = None) -> tuple[Pattern, float, int] | None:
    """pick() for candidates (n, ones, sum_u, wild, ...) that are on the driver: (pattern, gain, row).  pattern_of(row) names one."""
    g = np.round(gains.estimated_np(local["n"], local["ones"], local["sum_u"]) if gain is None else gain, 9)
    n, wild = local["n"].to_numpy(), local["wild"].to_numpy()
    for top in _falling(g):
        tied = np.flatnonzero(g == top)
        few = -np.bitwise_count(wild[tied].astype(np.uint64)).astype(np.int64)
        tied = tied[np.lexsort((wild[tied], few, -n[tied]))]
        at = 0
        while at < len(tied):
            end = at + 1
            while end < len(tied) and (n[tied[end]], wild[tied[end]]) == (n[tied[at]], wild[tied[at]]):
                end += 1
            found = [(gains.value_order(p), p, int(r)) for r in tied[at:end] if (p := pattern_of(int(r))) not in chosen]
            if found:
                _, p, r = min(found, key=lambda x: x[0])
                return p, float(g[r]), r
            at = end
    return None


def _falling(g: np.ndarray):
    """The different values from the greatest down; few are asked for, so nothing is sorted."""
    top = np.inf
    while len(rest := g[g < top]):
        top = rest.max()
        yield top


class Search:
    """State of one search over one table."""

    def __init__(self, df: DataFrame, spec: SummarySpec, stop: Stop, sampler: Sampler | None = None, fit: FitOptions | None = None, compress: bool | str = True, cells: DataFrame | None = None, pool: sampling.Pool | None = None) -> None:
        self.spec, self.stop, self.fit = spec, stop, fit or FitOptions()
        self.spark = df.sparkSession
        self.bound = spec.bind(df)
        self.own_cells = cells is None
        self.cells = cell_plans.build(df, spec, compress).persist() if cells is None else cells
        self.draws = sampling.Draws(self.bound, spec, sampler, expected=stop.max_patterns - 1 if stop.max_patterns and stop.max_patterns > 1 and not stop.patience else None) if sampler else None
        if self.draws:
            self.draws.pool = pool

    def close(self) -> None:
        if self.own_cells:
            self.cells.unpersist()

    def local_rows(self, limit: int) -> Rows | None:
        """The cells as arrays of the driver, if they are at most ``limit``."""
        return of_cells(self.cells, self.spec, limit)

    def over_table(self, candidates_of, method: str, signatures=None) -> Summary:
        """Search whose gains are taken over the whole table.

        candidates_of(round, u, chosen, signatures, report) gives (pattern, gain), (pattern, gain, signatures with the pattern) or None;
        u() is the belief as a column.  signatures(patterns) may stand for the pass over the cells.
        """
        spec, began = self.spec, time.monotonic()
        signatures = signatures or (lambda pats: scaling.signatures(self.cells, spec, pats, self.fit.max_signatures))
        pats, gain, divergence, seconds = [Pattern.root(spec)], [0.0], [], []
        report, idle, round_, sigs = None, 0, 0, None
        while True:
            warm = None if report is None else report.lam
            try:
                sigs = signatures(pats) if sigs is None else sigs
                if not sigs.n.sum():
                    raise ValueError("the table has no rows with an outcome")
                if self.draws and self.draws.total is None:
                    self.draws.total = int(sigs.n.sum())
                report = scaling.fit(sigs, self.fit, warm)
                support, ones = sigs.support, sigs.ones
                divergence.append(scaling.kl(sigs, report.u))
            except scaling.TooManySignatures:  # the table of signatures stays distributed
                report, support, ones, left = scaling.fit_table(self.cells, spec, pats, self.fit, warm)
                divergence.append(left)
            seconds.append(time.monotonic() - began)
            if self._over(len(pats), divergence[-1], began):
                break
            found = None
            while found is None and idle <= self.stop.patience:
                found = candidates_of(round_, lambda: scaling.belief(spec, pats, report.lam, report.pinned), pats, sigs, report)
                round_ += 1
                if found is not None and found[1] <= max(self.stop.min_gain, 1e-9):
                    found = None
                idle += found is None
            if found is None:
                break
            pats.append(found[0])
            gain.append(found[1])
            sigs = found[2] if len(found) > 2 else None
        return Summary(
            spec, pats, [int(x) for x in support], [int(x) for x in ones], report.lam.tolist(), divergence, gain, method, seconds,
            report.pinned, report.residual, self.cells.schema,
        )

    def _over(self, size: int, divergence: float, began: float) -> bool:
        s = self.stop
        return (s.max_patterns is not None and size >= s.max_patterns) or (s.kl_at_most is not None and divergence <= s.kl_at_most) or (s.seconds is not None and time.monotonic() - began >= s.seconds)

    def over_sample(self, candidates_of, method: str, driver_cells: int = 0) -> Summary:
        """Search whose gains and fits use only the sample of the round; final rates and multipliers are those of the table.

        The sample sits on the driver, where all of a round is done in arrays; Spark draws the samples and scores the end.
        A pattern without rows in a later sample keeps multiplier 0 for that round.
        candidates_of(rows of the sample, u by signature) gives candidates (wild, row, n, ones, sum_u).
        """
        spec, began = self.spec, time.monotonic()
        pats, gain, seconds, idle, round_ = [Pattern.root(spec)], [0.0], [0.0], 0, 0
        while not self._over(len(pats), np.inf, began):
            drawn = self.draws.rows(round_)
            if not drawn:
                raise ValueError("the table has no rows with an outcome")
            rows = Rows.of_sample(spec, drawn)
            sigs = rows.signatures(pats)
            if self.fit.fit_on == "data":
                report = scaling.fit(scaling.signatures(self.cells, spec, pats, self.fit.max_signatures), self.fit)
                u = scaling.beliefs(sigs.member, report.lam, report.pinned)
            else:
                u = scaling.fit(sigs, self.fit).u
            cands = candidates_of(rows, u)
            best = pick_local(cands, lambda r: rows.patterns(cands["wild"].to_numpy()[r : r + 1], cands["row"].to_numpy()[r : r + 1])[0], pats)
            round_ += 1
            if best is None or best[1] <= max(self.stop.min_gain, 1e-9):
                idle += 1
                if idle > self.stop.patience or not self.draws.sampler.redraw:
                    break
                continue
            pats.append(best[0])
            gain.append(best[1])
            seconds.append(time.monotonic() - began)
            if self.stop.kl_at_most is not None and Summary.of(self.cells, spec, pats, self.fit).kl[-1] <= self.stop.kl_at_most:
                break
        local = self.local_rows(driver_cells)
        out = Summary.of(self.cells, spec, pats, self.fit, local.signatures(pats) if local is not None else None, method=method)
        out.gain, out.seconds = gain, seconds
        return out


def as_found(rows: list, spec: SummarySpec):
    return (Pattern(rows[0]["wild"], tuple(rows[0][x] for x in spec.dims)), float(rows[0]["gain"])) if rows else None
