"""Maximum-entropy belief: signatures, pinning and iterative scaling.

The belief of a row is the logistic of the summed multipliers of the patterns it matches, so it is
constant over rows with the same signature (set of matching patterns).  Signatures with their counts
are all that fitting and scoring need; they are few, and sit on the driver up to a stated number.
"""

from __future__ import annotations

from dataclasses import dataclass
from functools import reduce

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.pattern import Pattern, matches
from ..spec import FitOptions, SummarySpec

#: Multiplier that stands for infinity when a rate is 0 or 1.
LAMBDA_CAP = 30.0
_CHUNK = 62


def mask_columns(spec: SummarySpec, pats: list[Pattern]) -> list[Column]:
    out = []
    for c in range(0, max(len(pats), 1), _CHUNK):
        bits = [F.when(matches(spec, p), F.lit(1 << i)).otherwise(F.lit(0)).cast("long") for i, p in enumerate(pats[c : c + _CHUNK])]
        out.append((reduce(lambda a, b: a + b, bits) if bits else F.lit(0).cast("long")).alias(f"m{c // _CHUNK}"))
    return out


def signature_table(cells: DataFrame, spec: SummarySpec, pats: list[Pattern]) -> DataFrame:
    """(m0, m1, ..., n, n1): counts by the set of matching patterns."""
    masks = mask_columns(spec, pats)
    names = [f"m{i}" for i in range(len(masks))]
    return cells.select(*masks, "n", "n1").groupBy(*names).agg(F.sum("n").alias("n"), F.sum("n1").alias("n1"))


@dataclass
class Signatures:
    member: np.ndarray  # signature by pattern
    n: np.ndarray
    n1: np.ndarray

    @property
    def support(self) -> np.ndarray:
        return self.member.T @ self.n

    @property
    def ones(self) -> np.ndarray:
        return self.member.T @ self.n1


def signature_of(s: Signatures, rows) -> np.ndarray:
    """Which signature each row of a table with m0, m1, ... has."""
    names = [c for c in rows.columns if c.startswith("m") and c[1:].isdigit()]
    own = np.zeros((len(s.n), len(names)), np.int64)
    for j in range(s.member.shape[1]):
        own[:, j // _CHUNK] |= s.member[:, j].astype(np.int64) << (j % _CHUNK)
    at = {tuple(x): k for k, x in enumerate(own.tolist())}
    return np.array([at[x] for x in zip(*[rows[c].tolist() for c in names])], np.int64)


class TooManySignatures(RuntimeError):
    pass


def signatures(cells: DataFrame, spec: SummarySpec, pats: list[Pattern], limit: int = 1_000_000) -> Signatures:
    rows = signature_table(cells, spec, pats).limit(limit + 1).toPandas()
    if len(rows) > limit:
        raise TooManySignatures(f"over {limit} signatures; fit_table takes such a table")
    rows = rows.sort_values([c for c in rows.columns if c.startswith("m")])
    member = np.zeros((len(rows), len(pats)), bool)
    for i in range(len(pats)):
        member[:, i] = (rows[f"m{i // _CHUNK}"].to_numpy(np.int64) >> (i % _CHUNK)) & 1
    return Signatures(member, rows["n"].to_numpy(float), rows["n1"].to_numpy(float))


def from_rows(spec: SummarySpec, pats: list[Pattern], rows: list) -> Signatures:
    """Signatures of driver rows (a sample)."""
    member = np.array([[p.holds([r[d] for d in spec.dims]) for p in pats] for r in rows], bool).reshape(len(rows), len(pats))
    keys, at = np.unique(member, axis=0, return_inverse=True) if len(rows) else (member, np.zeros(0, int))
    v = np.array([int(r["v"]) for r in rows], float)
    return Signatures(keys, np.bincount(at.ravel(), minlength=len(keys)).astype(float), np.bincount(at.ravel(), weights=v, minlength=len(keys)))


def sigmoid(z):
    return 1 / (1 + np.exp(-np.clip(z, -700, 700)))


def logit(p):
    return np.log(p) - np.log1p(-p)


def pin(s: Signatures) -> tuple[np.ndarray, list[tuple[int, float]]]:
    """Belief of signatures that rates of 0 or 1 fix exactly (NaN elsewhere), and what fixed them.

    The second part lists (pattern, value) in order: a row's belief is that of the first listed pattern
    it matches.  Repeats until nothing follows any more.
    """
    u, events = np.full(len(s.n), np.nan), []
    while True:
        before = len(events)
        for j in range(s.member.shape[1]):
            rows = s.member[:, j] & np.isnan(u)
            left = s.n[rows].sum()
            if left:
                target = s.n1[s.member[:, j]].sum() - (s.n * np.nan_to_num(u))[s.member[:, j]].sum()
                if target <= 1e-9 or target >= left - 1e-9:
                    events.append((j, 0.0 if target <= 1e-9 else 1.0))
                    u[rows] = events[-1][1]
        if len(events) == before:
            return u, events


@dataclass
class FitReport:
    lam: np.ndarray
    u: np.ndarray
    pinned: list[tuple[int, float]]
    sweeps: int
    residual: float


def fit(s: Signatures, options: FitOptions | None = None, warm=None) -> FitReport:
    """Multipliers under which every pattern's expected ones meet its true ones."""
    o = options or FitOptions()
    k = s.member.shape[1]
    lam = np.zeros(k)
    if warm is not None:
        lam[: len(warm)] = np.clip(warm, -LAMBDA_CAP, LAMBDA_CAP)
    fixed, events = pin(s)
    free = np.isnan(fixed)
    member, n = s.member[free], s.n[free]
    held = (s.n * np.nan_to_num(fixed))[~free]
    target = s.ones - s.member[~free].T @ held
    room = member.T @ n
    live = np.flatnonzero(room > 0)
    for j in range(k):  # a pattern without free rows says its limit, or nothing if it matches no row
        if room[j] <= 0:
            lam[j] = 0.0 if not s.support[j] else LAMBDA_CAP * np.sign(s.ones[j] / s.support[j] - 0.5)
    z = member[:, live] @ lam[live] if len(live) else np.zeros(len(n))
    sweeps, residual = 0, 0.0

    def gap() -> float:
        e = member[:, live].T @ (n * sigmoid(z))
        scale = np.maximum(room[live], 1) if o.relative else 1.0
        return float(np.max(np.abs(e - target[live]) / scale)) if len(live) else 0.0

    residual = gap()
    while residual > o.tol and sweeps < o.max_sweeps:
        for j in live:
            rows = member[:, j]
            if o.update == "newton":
                step = _solve(z[rows], n[rows], target[j])
            else:
                e = float((n[rows] * sigmoid(z[rows])).sum())
                step = logit(np.clip(target[j] / room[j], 1e-12, 1 - 1e-12)) - logit(np.clip(e / room[j], 1e-12, 1 - 1e-12))
            lam[j] += step
            z[rows] += step
        sweeps += 1
        residual = gap()
    u = fixed.copy()
    u[free] = sigmoid(z)
    return FitReport(np.clip(lam, -LAMBDA_CAP, LAMBDA_CAP), u, events, sweeps, residual)


def _solve(z: np.ndarray, n: np.ndarray, target: float) -> float:
    """Shift that makes the expected ones equal the target, by guarded Newton steps."""
    lo, hi, x = -60.0, 60.0, 0.0
    for _ in range(60):
        p = sigmoid(z + x)
        e = float((n * p).sum()) - target
        if abs(e) < 1e-12 * max(1.0, n.sum()):
            break
        lo, hi = (x, hi) if e < 0 else (lo, x)
        slope = float((n * p * (1 - p)).sum())
        step = x - e / slope if slope > 0 else (lo + hi) / 2
        x = step if lo < step < hi else (lo + hi) / 2
    return x


def _bit(j: int) -> Column:
    return F.shiftright(F.col(f"m{j // _CHUNK}"), j % _CHUNK).bitwiseAND(F.lit(1).cast("long"))


def fit_distributed(sigs: DataFrame, k: int, ones, support, steps: int = 200, tol: float = 1e-4, warm=None) -> tuple[np.ndarray, float, int]:
    """(multipliers, residual, steps) from a signature table that stays distributed: one small aggregation a step.

    All multipliers move at once, so steps are divided by the greatest number of patterns over a row.
    """
    ones, support = np.asarray(ones, float), np.asarray(support, float)
    overlap = max(1, int(sigs.agg(F.max(reduce(lambda a, b: a + b, [F.bit_count(f"m{i}") for i in range(-(-k // _CHUNK))]))).first()[0] or 1))
    lam = np.zeros(k)
    if warm is not None:
        lam[: len(warm)] = warm
    rate = np.clip(ones / np.maximum(support, 1), 1e-9, 1 - 1e-9)
    gap, step = 0.0, 0
    for step in range(steps):
        z = reduce(lambda a, b: a + b, [_bit(j).cast("double") * F.lit(float(lam[j])) for j in range(k)])
        u = F.col("n") / (1 + F.exp(-z))
        row = sigs.agg(*[F.sum(F.when(_bit(j) == 1, u)).alias(f"e{j}") for j in range(k)]).first()
        e = np.array([row[f"e{j}"] or 0.0 for j in range(k)])
        gap = float(np.max(np.abs(e - ones) / np.maximum(support, 1)))
        if gap <= tol:
            break
        lam = np.clip(lam + np.where(support > 0, logit(rate) - logit(np.clip(e / np.maximum(support, 1), 1e-9, 1 - 1e-9)), 0.0) / overlap, -LAMBDA_CAP, LAMBDA_CAP)
    return lam, gap, step


def fit_table(cells: DataFrame, spec: SummarySpec, pats: list[Pattern], options: FitOptions | None = None, warm=None) -> tuple[FitReport, np.ndarray, np.ndarray, float]:
    """(report, support, ones, divergence) where signatures are too many for the driver: they stay a table, kept for the steps.

    Rates of 0 and 1 have multipliers at the cap in place of pinned beliefs.
    """
    o = options or FitOptions()
    sigs = signature_table(cells, spec, pats).persist()
    bit = lambda j: _bit(j) == 1
    sums = sigs.agg(*[F.sum(F.when(bit(j), F.col(c))).alias(f"{c}_{j}") for j in range(len(pats)) for c in ("n", "n1")]).first()
    support, ones = (np.array([sums[f"{c}_{j}"] or 0 for j in range(len(pats))], float) for c in ("n", "n1"))
    lam, residual, steps = fit_distributed(sigs, len(pats), ones, support, o.max_sweeps, max(o.tol, 1e-4), warm)
    z = reduce(lambda a, b: a + b, [F.when(bit(j), F.lit(float(x))).otherwise(F.lit(0.0)) for j, x in enumerate(lam)])
    c = F.least(F.greatest(1 / (1 + F.exp(-z)), F.lit(1e-12)), F.lit(1 - 1e-12))
    loss = sigs.agg(F.sum(-F.col("n1") * F.log(c) - (F.col("n") - F.col("n1")) * F.log(1 - c))).first()[0]
    sigs.unpersist()
    return FitReport(lam, np.zeros(0), [], steps, residual), support, ones, float(loss or 0.0)


def beliefs(member: np.ndarray, lam, pinned=()) -> np.ndarray:
    """Belief of signatures that another table was fitted on, as belief() gives it."""
    u = sigmoid(member @ np.asarray(lam, float))
    for j, value in reversed(list(pinned)):
        u[member[:, j]] = value
    return u


def after(s: Signatures, inside_n: np.ndarray, inside_1: np.ndarray) -> Signatures:
    """Signatures once a further pattern is chosen that matches so many rows, and ones, of each."""
    yes, no = np.ones((len(s.n), 1), bool), np.zeros((len(s.n), 1), bool)
    member = np.vstack([np.hstack([s.member, yes]), np.hstack([s.member, no])])
    n, n1 = np.concatenate([inside_n, s.n - inside_n]), np.concatenate([inside_1, s.n1 - inside_1])
    return Signatures(member[n > 0], n[n > 0], n1[n > 0])


def kl(s: Signatures, u: np.ndarray) -> float:
    """KL divergence of beliefs from outcomes, in nats, over all rows; 0 log 0 counts as 0."""
    c = np.clip(u, 1e-12, 1 - 1e-12)
    return float(np.where(s.n1 > 0, s.n1 * -np.log(c), 0).sum() + np.where(s.n1 < s.n, (s.n - s.n1) * -np.log1p(-c), 0).sum())


def belief(spec: SummarySpec, pats: list[Pattern], lam, pinned=()) -> Column:
    """Belief of a row as a native expression; pinned is that of the fit report (exact beliefs where rates are 0 or 1)."""
    z = reduce(lambda a, b: a + b, [F.when(matches(spec, p), F.lit(float(x))).otherwise(F.lit(0.0)) for p, x in zip(pats, lam)], F.lit(0.0))
    u = F.lit(1.0) / (F.lit(1.0) + F.exp(-z))
    for j, value in reversed(list(pinned)):
        u = F.when(matches(spec, pats[j]), F.lit(float(value))).otherwise(u)
    return u
