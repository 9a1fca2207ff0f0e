"""Rounds over a table or sample that is small enough for arrays of the driver: the same candidates, gains and order."""

from __future__ import annotations

import copy

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import types as T

from ..functions.pattern import Pattern
from ..spec import SummarySpec
from .scaling import Signatures


#: Matches of values that are kept between rounds, and possible names a row up to which groups are numbered by a table.
KEPT_BITS, DENSE = 128, 16
_EXACT = (T.StringType, T.IntegerType, T.LongType, T.ShortType, T.ByteType, T.BooleanType)


def of_cells(cells: DataFrame, spec: SummarySpec, limit: int) -> "Rows | None":
    """Cells as arrays of the driver, if they are at most ``limit``; cells of keep() are collected once."""
    if limit <= 0:
        return None
    kept = getattr(cells, "_kept_rows", None)
    if kept is not None and tuple(kept.spec.dims) == tuple(spec.dims):
        return kept.again() if len(kept) <= limit else None
    if limit <= getattr(cells, "_more_than", 0) or cells.count() > limit:
        return None
    if all(isinstance(cells.schema[x].dataType, _EXACT) for x in spec.dims):
        got = cells.select(*spec.dims, "n", "n1").toArrow().combine_chunks()
        column = lambda x: got.column(x).combine_chunks() if got.num_rows else pa.array([], got.schema.field(x).type)
        return Rows(spec, {x: column(x) for x in spec.dims}, column("n").to_numpy(), column("n1").to_numpy())
    got = cells.toPandas()
    return Rows(spec, {d: got[d] for d in spec.dims}, got["n"], got["n1"])


def keep(cells: DataFrame, spec: SummarySpec, limit: int) -> None:
    """Lets all later searches over this DataFrame share its rows, if they are at most ``limit``, or know that they are more; the cells must not change meanwhile."""
    rows = of_cells(cells, spec, limit)
    if rows is not None:
        cells._kept_rows = rows
    else:
        cells._more_than = limit


class Rows:
    """Rows (dims, n, n1) as arrays: codes of the values by dimension, counts, and the matches of the chosen patterns."""

    def __init__(self, spec: SummarySpec, columns: dict, n, n1) -> None:
        self.spec = spec
        self.n, self.n1 = np.asarray(n, float), np.asarray(n1, float)
        self.codes, self.values, self.code = [], [], []
        for x in spec.dims:
            if isinstance(columns[x], pa.Array):
                coded = columns[x].dictionary_encode(null_encoding="encode")
                code, values = coded.indices.to_numpy(), coded.dictionary.to_pylist()
            else:
                code, values = pd.factorize(pd.Series(list(columns[x]), dtype=object), use_na_sentinel=False)
            self.codes.append(code.astype(np.int64))
            self.values.append([None if v is None or v != v else v for v in values])
            self.code.append({v: i for i, v in enumerate(self.values[-1])})
        self.member = np.zeros((len(self.n), 0), bool)
        self.sig = np.zeros(len(self.n), np.int64)
        self.groups: list[tuple] = []
        self.bits: dict[tuple[int, int], np.ndarray] = {}

    def again(self) -> "Rows":
        """The same rows for another search: without signatures, and with the same codes, groups of the cube and matches of values."""
        out = copy.copy(self)
        out.member, out.sig = np.zeros((len(self.n), 0), bool), np.zeros(len(self.n), np.int64)
        return out

    @classmethod
    def of_sample(cls, spec: SummarySpec, rows: list) -> "Rows":
        """Equal rows of a sample as one, with their number."""
        out = cls(spec, {d: [r[d] for r in rows] for d in spec.dims}, np.ones(len(rows)), [int(r["v"]) for r in rows])
        name = np.zeros(len(rows), np.int64)
        for c in out.codes:
            name = np.unique(name * (c.max(initial=0) + 1) + c, return_inverse=True)[1]
        _, first, at = np.unique(name, return_index=True, return_inverse=True)
        out.n, out.n1 = np.bincount(at, weights=out.n), np.bincount(at, weights=out.n1)
        out.codes = [c[first] for c in out.codes]
        out.member, out.sig = out.member[first], out.sig[first]
        return out

    def __len__(self) -> int:
        return len(self.n)

    def matches(self, p: Pattern) -> np.ndarray:
        out = np.ones(len(self), bool)
        for j, v in enumerate(p.values):
            if not p.is_wild(j):
                out &= self.codes[j] == self.code[j].get(v, -1)
        return out

    def signatures(self, pats: list[Pattern]) -> Signatures:
        """Signatures of the rows by the patterns; those met before are kept."""
        for p in pats[self.member.shape[1] :]:
            hit = self.matches(p)
            self.member = np.column_stack([self.member, hit])
            self.sig = np.unique(self.sig * 2 + hit, return_inverse=True)[1]
        _, first = np.unique(self.sig, return_index=True)
        size = len(first)
        return Signatures(self.member[first], np.bincount(self.sig, weights=self.n, minlength=size), np.bincount(self.sig, weights=self.n1, minlength=size))

    def code_of(self, row) -> list[int]:
        return [self.code[j].get(row[x], -1) for j, x in enumerate(self.spec.dims)]

    def agreement(self, rows: list, u: np.ndarray) -> np.ndarray:
        """(n, ones, sum_u) by sample row and agreement mask; u by signature."""
        size = 1 << len(self.spec.dims)
        weights = (self.n, self.n1, self.n * u[self.sig])
        out = np.empty((3, len(rows), size))
        for i, r in enumerate(rows):
            mask = np.zeros(len(self), np.int32)
            for j, code in enumerate(self.code_of(r)):
                mask |= self._bit(j, code)
            mask = mask.astype(np.int64)
            for t, w in enumerate(weights):
                out[t, i] = np.bincount(mask, weights=w, minlength=size)
        return out

    def _bit(self, j: int, code: int) -> np.ndarray:
        """The bit of a dimension where the rows have the value; those of few values are kept, for samples repeat them."""
        got = self.bits.get((j, code))
        if got is None:
            got = (self.codes[j] == code).astype(np.int32) << (len(self.spec.dims) - 1 - j)
            if len(self.bits) < KEPT_BITS:
                self.bits[j, code] = got
        return got

    def patterns(self, wild: np.ndarray, row: np.ndarray) -> list[Pattern]:
        values = [[self.values[j][c] for c in self.codes[j][row]] for j in range(len(self.codes))]
        return [Pattern(int(w), tuple(None if w & self.spec.bit(j) else values[j][k] for j in range(len(values)))) for k, w in enumerate(wild.tolist())]

    def _names(self, wild, row: np.ndarray) -> np.ndarray:
        """A number for each pattern (row under a wildcard mask), by mixed radix where that fits."""
        name, width = np.zeros(len(row), np.int64), 1
        for j, c in enumerate(self.codes):
            size = len(self.values[j]) + 1
            if width * size >= 1 << 62:
                name = np.unique(name, return_inverse=True)[1]
                width = len(name) + 1
            name = name * size + np.where(wild & self.spec.bit(j), 0, c[row] + 1)
            width *= size
        return name

    def _groups(self, wild: int) -> tuple[np.ndarray, np.ndarray]:
        """Group number of every row under a mask, and the first row of each group.

        Names of few possible values are numbered by a table of them, without a sort.
        """
        name, width = np.zeros(len(self), np.int64), 1
        for j, c in enumerate(self.codes):
            if not wild & self.spec.bit(j):
                size = len(self.values[j])
                if width * size >= 1 << 62:
                    name, width = np.unique(name, return_inverse=True)[1], len(self)
                name = name * size + c
                width *= size
        if not len(self) or width > DENSE * len(self):
            _, first, name = np.unique(name, return_index=True, return_inverse=True)
            return name, first
        seen = np.zeros(width, bool)
        seen[name] = True
        name = (np.cumsum(seen) - 1)[name]
        first = np.empty(np.count_nonzero(seen), np.int64)
        first[name[::-1]] = np.arange(len(self))[::-1]
        return name, first

    def cube(self, u: np.ndarray) -> pd.DataFrame:
        """(wild, row, n, ones, sum_u): every pattern of the rows' cube once, named by a row under a mask.

        Only the summed beliefs change from round to round; the groups are kept.
        """
        if not self.groups:
            for wild in range(self.spec.full + 1):
                name, first = self._groups(wild)
                self.groups.append((name.astype(np.int32), np.full(len(first), wild), first, np.bincount(name, weights=self.n), np.bincount(name, weights=self.n1)))
        nu = self.n * u[self.sig]
        wild, row, n, ones = (np.concatenate(x) for x in list(zip(*self.groups))[1:])
        sum_u = np.concatenate([np.bincount(g[0], weights=nu, minlength=len(g[1])) for g in self.groups])
        return pd.DataFrame({"wild": wild, "row": row, "n": n.round().astype(np.int64), "ones": ones.round().astype(np.int64), "sum_u": sum_u})

    def meets(self) -> tuple[np.ndarray, np.ndarray]:
        """(wild, row) of the distinct meets of the rows with each other; a few rows at a time against all."""
        step = max(1, (1 << 22) // max(len(self), 1))
        wilds, rows = [np.zeros(0, np.int64)], [np.zeros(0, np.int64)]
        for lo in range(0, len(self), step):
            own = np.arange(lo, min(lo + step, len(self)))
            wild = np.zeros((len(own), len(self)), np.int64)
            for j, c in enumerate(self.codes):
                wild |= (c[own][:, None] != c[None]).astype(np.int64) * self.spec.bit(j)
            pair = np.unique(wild + (own << (len(self.codes) + 1))[:, None])  # a row under one mask is one pattern
            wilds.append(pair & ((1 << (len(self.codes) + 1)) - 1))
            rows.append(pair >> (len(self.codes) + 1))
        wild, row = np.concatenate(wilds), np.concatenate(rows)
        first = np.sort(np.unique(self._names(wild, row), return_index=True)[1])
        return wild[first], row[first]

    def counted(self, wild: np.ndarray, row: np.ndarray, u: np.ndarray) -> pd.DataFrame:
        """(wild, row, n, ones, sum_u) of given patterns over the rows: one grouped sum for each mask that occurs."""
        out = np.zeros((3, len(wild)))
        for w in np.unique(wild):
            here = np.flatnonzero(wild == w)
            name, _ = self._groups(int(w))
            for t, x in enumerate((self.n, self.n1, self.n * u[self.sig])):
                out[t, here] = np.bincount(name, weights=x)[name[row[here]]]
        return pd.DataFrame({"wild": wild, "row": row, "n": out[0].round().astype(np.int64), "ones": out[1].round().astype(np.int64), "sum_u": out[2]})
