"""Methods to compare with: decision trees, nested patterns by exact gain, covering patterns, random ones."""

from __future__ import annotations

import math
import time
from dataclasses import dataclass, field
from functools import lru_cache, reduce
from statistics import NormalDist

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions import gain as gains
from ..functions.pattern import Pattern, matches
from ..plans import candidates as cand
from ..plans import cells as cell_plans
from ..plans import sampling, store
from ..spec import FitOptions, Sampler, Stop, SummarySpec
from ..plans.local import Rows, of_cells
from . import methods
from .greedy import Search, pick_local
from .summary import Summary, entropy

# --- decision trees -------------------------------------------------------------------------------


@dataclass(slots=True)
class Leaf:
    """A node: tests are (dimension, value, equal); a binary split's other side is 'not equal'."""

    tests: tuple
    n: float
    ones: float
    kids: list = field(default_factory=list)
    cut: bool = False

    def condition(self) -> Column:
        parts = [F.col(d).eqNullSafe(F.lit(v)) == F.lit(eq) if v is not None else F.col(d).isNull() == F.lit(eq) for d, v, eq in self.tests]
        return reduce(lambda a, b: a & b, parts) if parts else F.lit(True)

    def leaves(self) -> list["Leaf"]:
        out, todo = [], [self]
        while todo:
            x = todo.pop()
            todo += reversed(x.kids)
            if not x.kids:
                out.append(x)
        return out

    def copy(self) -> "Leaf":
        return Leaf(self.tests, self.n, self.ones, [k.copy() for k in self.kids], self.cut)


@dataclass
class Tree:
    root: Leaf
    spec: SummarySpec
    seconds: float = 0.0

    @property
    def size(self) -> int:
        return len(self.root.leaves())

    @property
    def kl(self) -> float:
        leaves = self.root.leaves()
        return float(entropy([x.n for x in leaves], [x.ones for x in leaves]).sum())

    @property
    def information_gain(self) -> float:
        return float(entropy(self.root.n, self.root.ones)) - self.kl

    def predict(self, df: DataFrame, name: str = "u") -> DataFrame:
        u = F.lit(None).cast("double")
        for x in self.root.leaves():
            u = F.when(x.condition(), F.lit(x.ones / x.n if x.n else 0.0)).otherwise(u)
        return df.withColumn(name, u)

    def patterns(self) -> list[Pattern]:
        """Leaves of a multiway tree as patterns."""
        return [Pattern.of(self.spec, **{d: v for d, v, eq in x.tests if eq}) for x in self.root.leaves()]


def _info(n, ones):
    return float(entropy(n, ones)) / math.log(2)


@dataclass
class _Level:
    """Counts of the open nodes by dimension and value, in this order: number of the node, of the dimension and of the value, rows and ones."""

    node: np.ndarray
    dim: np.ndarray
    value: np.ndarray
    n: np.ndarray
    ones: np.ndarray
    values: list  # of each dimension


def _info(n, ones) -> np.ndarray:
    return entropy(n, ones) / math.log(2)


def _best_splits(level: _Level, open_: list[Leaf], spec: SummarySpec, split: str, min_leaf: int) -> dict[int, tuple]:
    """node -> best (dimension, [(value, n, ones)]) by gain ratio among its splits of at least average gain; all nodes of a level at once."""
    size, ones = (np.array([getattr(x, c) for x in open_]) for c in ("n", "ones"))
    base = _info(size, ones)
    head = np.flatnonzero(np.append(True, (np.diff(level.node) != 0) | (np.diff(level.dim) != 0)))[: len(level.node)]
    wide = np.diff(np.append(head, len(level.node)))  # values of each node and dimension
    group = np.repeat(np.arange(len(head)), wide)
    part = level.n / size[level.node]
    with np.errstate(all="ignore"):
        if split == "multiway":
            sums = lambda x: np.bincount(group, weights=x, minlength=len(head))
            at = np.flatnonzero((wide > 1) & (sums(level.n >= min_leaf) >= 2))
            gain = (base[level.node[head]] - sums(_info(level.n, level.ones)))[at]
            width = -sums(part * np.log2(part))[at]
            at = head[at]
        else:
            at = np.flatnonzero((wide[group] > 1) & (level.n >= min_leaf) & (size[level.node] - level.n >= min_leaf))
            k, n, o, p = level.node[at], level.n[at], level.ones[at], part[at]
            gain = base[k] - _info(n, o) - _info(size[k] - n, ones[k] - o)
            width = -p * np.log2(p) - (1 - p) * np.log2(1 - p)
        good = gain > 1e-9
        at, gain, width = at[good], gain[good], width[good]
        k = level.node[at]
        average = np.bincount(k, weights=gain, minlength=len(open_)) / np.bincount(k, minlength=len(open_))
        good = gain >= average[k] - 1e-9
        at, ratio = at[good], np.round(gain[good] / np.maximum(width[good], 1e-9), 12)
    text = [np.unique([str(v) for v in got], return_inverse=True)[1] if len(got) else np.zeros(0, np.int64) for got in level.values]
    late = np.zeros(len(at), np.int64)  # of equal ratios the first dimension wins, and in it the last value by its text
    for j in range(len(spec.dims)):
        here = level.dim[at] == j
        late[here] = text[j][level.value[at[here]]]
    order = np.lexsort((-late, level.dim[at], -ratio, level.node[at]))
    at = at[order]
    at = at[np.append(True, np.diff(level.node[at]) != 0)[: len(at)]]
    end = at + 1 if split == "binary" else (head + wide)[group[at]]
    out = {}
    for k, j, a, b in zip(level.node[at].tolist(), level.dim[at].tolist(), at.tolist(), end.tolist()):
        out[k] = spec.dims[j], list(zip([level.values[j][i] for i in level.value[a:b].tolist()], level.n[a:b].tolist(), level.ones[a:b].tolist()))
    return out


#: Cells of a node up to which a task grows its whole subtree in arrays.
TREE_CELLS = 1 << 16
_TOTALS = "n double, ones double, cells long"


class _CellNodes:
    """Open nodes of a tree over the cells table.  Tasks choose the splits of large nodes and grow the whole subtrees of small ones, so the
    driver gets what becomes part of the tree and no counts.  Each cell carries the number of its node; a level's moves are a small
    table that is broadcast against the cells, which are stored anew, so plans stay short."""

    def __init__(self, cells: DataFrame, spec: SummarySpec) -> None:
        self.spec, self.spark, self.path = spec, cells.sparkSession, None
        kinds = {d: cells.schema[d].dataType.typeName() for d in spec.dims}
        self.typed = [(lambda v: v if v is None else int(v)) if kinds[d] in ("integer", "long", "short", "byte") else (lambda v: v) for d in spec.dims]
        self.texts = [f"t{j}" for j in range(len(spec.dims))]
        self.at = cells.select(F.lit(0).cast("long").alias("node"), *[F.col(d).cast("string").alias(t) for d, t in zip(spec.dims, self.texts)], "n", "n1")
        self.tasks = 4 * self.spark.sparkContext.defaultParallelism

    def splits(self, number: int, split: str, min_leaf: int) -> dict[int, tuple]:
        """node -> (dimension, [(value, n, ones, cells)]) of the best split of each node below ``number``."""
        spec = self.spec

        def chosen(table: pa.Table) -> pa.Table:
            table = table.sort_by([("dim", "ascending")]).combine_chunks()
            dim = table.column("dim").to_numpy()
            text = table.column("value").to_pylist()
            order = sorted(range(len(dim)), key=lambda i: (dim[i], text[i] is not None, text[i] or ""))
            dim, text = dim[order], [text[i] for i in order]
            n, ones, cells = (table.column(c).to_numpy().astype(kind)[order] for c, kind in (("n", float), ("ones", float), ("cells", np.int64)))
            first = np.searchsorted(dim, np.arange(len(spec.dims)))
            values = [text[a:b] for a, b in zip(first, [*first[1:], len(dim)])]
            code = np.arange(len(dim)) - first[dim]
            whole = Leaf((), n[dim == 0].sum(), ones[dim == 0].sum())
            best = _best_splits(_Level(np.zeros(len(dim), np.int64), dim.astype(np.int64), code, n, ones, values), [whole], spec, split, min_leaf)
            rows = []
            for name, found in best.values():
                j = spec.dims.index(name)
                size = dict(zip(values[j], cells[dim == j].tolist()))
                rows = [(j, v, m, o, size[v]) for v, m, o in found]
            columns = list(zip(*rows)) or [()] * 5
            kinds = (pa.int32(), pa.string(), pa.float64(), pa.float64(), pa.int64())
            return pa.table([pa.array([table.column("node")[0].as_py()] * len(rows), pa.int64()), *[pa.array(list(c), k) for c, k in zip(columns, kinds)]], names=["node", "dim", "value", "n", "ones", "cells"])

        pairs = F.explode(F.array(*[F.struct(F.lit(j).alias("dim"), F.col(t).alias("value")) for j, t in enumerate(self.texts)]))
        sums = [F.sum("n").cast("double").alias("n"), F.sum("n1").cast("double").alias("ones"), F.count(F.lit(1)).alias("cells")]
        counts = self.at.filter(F.col("node") < number).select("node", pairs.alias("p"), "n", "n1").groupBy("node", F.col("p.dim").alias("dim"), F.col("p.value").alias("value")).agg(*sums)
        got = counts.repartition(self.tasks, "node").groupBy("node").applyInArrow(chosen, f"node long, dim int, value string, {_TOTALS}").toArrow()
        out: dict[int, tuple] = {}
        for node, j, v, n, ones, cells in zip(*[got.column(c).to_pylist() for c in got.column_names]):
            out.setdefault(node, (self.spec.dims[j], []))[1].append((self.typed[j](v), n, ones, cells))
        return out

    def subtrees(self, nodes: dict[int, Leaf], split: str, min_leaf: int, max_depth: int | None) -> bool:
        """Grows these nodes, each whole in a task; whether a limit was met."""
        spec, texts = self.spec, self.texts

        def grown(table: pa.Table) -> pa.Table:
            table = table.combine_chunks()
            column = lambda c: table.column(c).combine_chunks()
            rows = Rows(spec, {d: pa.array(column(t), pa.string()) for d, t in zip(spec.dims, texts)}, table.column("n").to_numpy(), table.column("n1").to_numpy())
            top = grow(None, spec, split, min_leaf, max_depth, rows=rows)
            out, todo = [(-1, None, None, None, top.n, top.ones)], [(0, top)]
            for at, x in todo:  # the list grows meanwhile: a level after the other
                for k in x.kids:
                    d, v, equal = k.tests[-1]
                    todo.append((len(out), k))
                    out.append((at, spec.dims.index(d), v, equal, k.n, k.ones))
            kinds = (pa.int32(), pa.int32(), pa.string(), pa.bool_(), pa.float64(), pa.float64())
            fixed = [pa.array([table.column("node")[0].as_py()] * len(out), pa.int64()), pa.array(range(len(out)), pa.int32())]
            return pa.table([*fixed, *[pa.array(list(c), k) for c, k in zip(zip(*out), kinds)], pa.array([top.cut] * len(out))], names=["node", "place", "parent", "dim", "value", "equal", "n", "ones", "cut"])

        own = self.at.filter(F.col("node") >= min(nodes)).repartition(self.tasks, "node")
        got = own.groupBy("node").applyInArrow(grown, "node long, place int, parent int, dim int, value string, equal boolean, n double, ones double, cut boolean").toArrow()
        got, made, last, cut = got.sort_by([("node", "ascending"), ("place", "ascending")]), [], None, False
        for batch in got.to_batches(max_chunksize=1 << 14):
            for node, _, parent, j, v, equal, n, ones, met in zip(*[c.to_pylist() for c in batch.columns]):
                cut |= met
                if node != last:
                    last, made = node, [nodes[node]]
                    continue
                up = made[parent]
                made.append(Leaf((*up.tests, (self.spec.dims[j], self.typed[j](v), equal)), n, ones))
                up.kids.append(made[-1])
        return cut

    def move(self, moves: list[tuple]) -> None:
        """moves: (node, dimension number, value, whether it must be equal, new node); other cells are done."""
        columns = list(zip(*[(k, j, None if v is None else str(v), equal, to) for k, j, v, equal, to in moves]))
        kinds = (pa.int64(), pa.int32(), pa.string(), pa.bool_(), pa.int64())
        rows = pa.table([pa.array(list(c), k) for c, k in zip(columns, kinds)], names=["m_node", "m_dim", "m_value", "m_equal", "m_to"])
        move = F.broadcast(self.spark.createDataFrame(rows, "m_node long, m_dim int, m_value string, m_equal boolean, m_to long"))
        own = F.coalesce(*[F.when(F.col("m_dim") == j, F.struct(F.col(t).alias("v"))) for j, t in enumerate(self.texts)])["v"]
        moved = self.at.join(move, (F.col("node") == F.col("m_node")) & (own.eqNullSafe(F.col("m_value")) == F.col("m_equal")))
        old = self.path
        self.at, self.path = store.stored(moved.select(F.col("m_to").alias("node"), *self.texts, "n", "n1"), "tree")
        store.drop(self.spark, old)

    def close(self) -> None:
        store.drop(self.spark, self.path)


def _is_open(x: Leaf, min_leaf: int) -> bool:
    return 0 < x.ones < x.n and x.n >= 2 * min_leaf


def _grow_table(cells: DataFrame, spec: SummarySpec, split: str, min_leaf: int, max_depth: int | None, max_nodes: int | None) -> Leaf:
    """grow() over the cells table: a level at a time while nodes are large, and the rest of the tree in tasks.

    With max_nodes, which counts the nodes of whole levels, all goes by levels.
    """
    n, ones, size = cells.agg(F.sum("n"), F.sum("n1"), F.count(F.lit(1))).first()
    root, nodes, depth, sizes = Leaf((), float(n or 0), float(ones or 0)), 1, 0, [size]
    levels, whole = _CellNodes(cells, spec), TREE_CELLS if max_nodes is None else 0
    try:
        large, small = ([], [root]) if size <= whole else ([root], [])
        large, small = ([x for x in some if _is_open(x, min_leaf)] for some in (large, small))
        while large or small:
            left = None if max_depth is None else max_depth - depth
            if small:  # their numbers follow those of the large nodes
                root.cut |= levels.subtrees({len(large) + k: x for k, x in enumerate(small)}, split, min_leaf, left)
            if not large:
                break
            if left is not None and left <= 0 or max_nodes is not None and nodes >= max_nodes:
                root.cut = True
                break
            depth += 1
            kids: list[tuple] = []  # (number of the parent, kid, cells)
            for k, (d, values) in levels.splits(len(large), split, min_leaf).items():
                x = large[k]
                found = [(Leaf((*x.tests, (d, v, True)), m, o), c) for v, m, o, c in values]
                if split == "binary":
                    v, m, o, c = values[0]
                    found.append((Leaf((*x.tests, (d, v, False)), x.n - m, x.ones - o), sizes[k] - c))
                x.kids = [kid for kid, _ in found]
                nodes += len(found)
                kids += [(k, kid, c) for kid, c in found if _is_open(kid, min_leaf)]
            kids.sort(key=lambda x: x[2] <= whole)
            large, small = [kid for _, kid, c in kids if c > whole], [kid for _, kid, c in kids if c <= whole]
            sizes = [c for _, _, c in kids]
            if kids:
                levels.move([(k, spec.dims.index(kid.tests[-1][0]), *kid.tests[-1][1:], to) for to, (k, kid, _) in enumerate(kids)])
        return root
    finally:
        levels.close()


class _RowLevels:
    """Counts by open node over a table in arrays."""

    def __init__(self, rows: Rows, spec: SummarySpec) -> None:
        self.rows, self.spec, self.node = rows, spec, np.zeros(len(rows), np.int64)
        order = [sorted(range(len(v)), key=lambda i: (v[i] is not None, str(v[i]))) for v in rows.values]
        self.values = [[v[i] for i in o] for v, o in zip(rows.values, order)]
        self.place = [{v: i for i, v in enumerate(x)} for x in self.values]
        self.codes = [np.argsort(o)[c] for o, c in zip(order, rows.codes)]  # by the order of the texts, null first

    def counts(self, number: int) -> _Level:
        live = np.flatnonzero(self.node >= 0)
        parts = []
        for j in range(len(self.spec.dims)):
            size = len(self.values[j])
            key = self.node[live] * size + self.codes[j][live]
            found, at = np.unique(key, return_inverse=True) if number * size > 1 << 22 else (np.arange(number * size), key)
            n, ones = (np.bincount(at, weights=w[live], minlength=len(found)) for w in (self.rows.n, self.rows.n1))
            some = n > 0
            parts.append((found[some] // max(size, 1), np.full(some.sum(), j), found[some] % max(size, 1), n[some], ones[some]))
        columns = [np.concatenate(x) for x in zip(*parts)]
        order = np.argsort(columns[0], kind="stable")
        return _Level(*[x[order] for x in columns], self.values)

    def move(self, moves: list[tuple]) -> None:
        k, j, to = (np.array([m[i] for m in moves], np.int64) for i in (0, 1, 4))
        code, equal = np.array([self.place[m[1]][m[2]] for m in moves], np.int64), np.array([m[3] for m in moves], bool)
        number = int(self.node.max(initial=0)) + 1
        dim, but, rest = np.full(number, -1), np.full(number, -1), np.full(number, -1)
        dim[k] = j
        but[k[~equal]], rest[k[~equal]] = code[~equal], to[~equal]
        width = max(len(v) for v in self.values)
        key = k[equal] * width + code[equal]
        order = np.argsort(key)
        key, target = key[order], to[equal][order]
        new = np.full(len(self.node), -1)
        split = np.where(self.node >= 0, dim[self.node], -1)
        for d in range(len(self.values)):
            here = np.flatnonzero(split == d)
            node, own = self.node[here], self.codes[d][here]
            new[here] = np.where(own != but[node], rest[node], -1)
            if len(key):
                at = np.minimum(np.searchsorted(key, node * width + own), len(key) - 1)
                hit = key[at] == node * width + own
                new[here[hit]] = target[at[hit]]
        self.node = new


def grow(cells: DataFrame | None, spec: SummarySpec, split: str = "multiway", min_leaf: int = 2, max_depth: int | None = None, max_nodes: int | None = None, rows: Rows | None = None) -> Leaf:
    """A tree grown level by level: one grouped count of (node, dimension, value) a level, over the cells or over ``rows`` in arrays.

    Nothing limits the growth unless asked to; a limit that was met shows in ``Leaf.cut`` of the root.
    """
    if rows is None:
        return _grow_table(cells, spec, split, min_leaf, max_depth, max_nodes)
    levels = _RowLevels(rows, spec)
    root = Leaf((), float(rows.n.sum()), float(rows.n1.sum()))
    is_open = lambda x: _is_open(x, min_leaf)
    open_, nodes, depth = [root] if is_open(root) else [], 1, 0
    while open_:
        if max_depth is not None and depth >= max_depth or max_nodes is not None and nodes >= max_nodes:
            root.cut = True
            break
        depth += 1
        moves, level = [], []
        for k, (d, values) in _best_splits(levels.counts(len(open_)), open_, spec, split, min_leaf).items():
            x = open_[k]
            x.kids = [Leaf((*x.tests, (d, v, True)), n, o) for v, n, o in values]
            if split == "binary":
                v, n, o = values[0]
                x.kids.append(Leaf((*x.tests, (d, v, False)), x.n - n, x.ones - o))
            nodes += len(x.kids)
            for kid in filter(is_open, x.kids):
                moves.append((k, spec.dims.index(d), *kid.tests[-1][1:], len(level)))
                level.append(kid)
        if level:
            levels.move(moves)
        open_ = level
    return root


def small_rows(cells: DataFrame, spec: SummarySpec) -> Rows | None:
    """The cells in arrays of the driver, if they are few."""
    return of_cells(cells, spec, methods.DRIVER_CELLS)


@lru_cache(maxsize=64)
def _quantile(p: float) -> float:
    return NormalDist().inv_cdf(p)


def _pessimistic(n: float, wrong: float, confidence: float) -> float:
    """Upper confidence limit of the errors at a leaf."""
    if n <= 0:
        return 0.0
    z = _quantile(1 - confidence)
    f = wrong / n
    return n * (f + z * z / (2 * n) + z * math.sqrt(max(f / n - f * f / n + z * z / (4 * n * n), 0.0))) / (1 + z * z / n)


def prune(node: Leaf, confidence: float) -> Leaf:
    """Copy of a tree in which subtrees give way to leaves that promise no more errors."""
    out = node.copy()

    def errors(x: Leaf) -> float:
        own = _pessimistic(x.n, min(x.ones, x.n - x.ones), confidence)
        if not x.kids:
            return own
        below = sum(errors(k) for k in x.kids)
        if own <= below + 0.1:
            x.kids = []
            return own
        return below

    errors(out)
    return out


def tree(df: DataFrame, spec: SummarySpec, split: str = "multiway", confidence: float = 0.25, min_leaf: int = 2, max_depth: int | None = None, cells: DataFrame | None = None) -> Tree:
    began = time.monotonic()
    c = cell_plans.build(df, spec) if cells is None else cells
    return Tree(prune(grow(c, spec, split, min_leaf, max_depth, rows=small_rows(c, spec)), confidence), spec, time.monotonic() - began)


def tree_grid(df: DataFrame, spec: SummarySpec, split: str, confidences, min_leaves, max_depth: int | None = None, cells: DataFrame | None = None) -> tuple[list[tuple], float]:
    """Every (confidence, min_leaf, leaves, gain), and the time of the whole grid; trees are grown once a min_leaf."""
    began = time.monotonic()
    c = cell_plans.build(df, spec).persist() if cells is None else cells
    out = []
    rows = small_rows(c, spec)
    for m in min_leaves:
        root = grow(c, spec, split, m, max_depth, rows=rows)
        for q in confidences:
            t = Tree(prune(root, q), spec)
            out.append((q, m, t.size, t.information_gain))
    if cells is None:
        c.unpersist()
    return out, time.monotonic() - began


# --- nested patterns ------------------------------------------------------------------------------


def _h(n: Column, ones: Column, eps: float) -> Column:
    """n times cross entropy of the rate and the rate on a grid of step eps in log odds."""
    f = F.least(F.greatest(ones / n, F.lit(1e-12)), F.lit(1 - 1e-12))
    z = F.log(f / (1 - f))
    q = 1 / (1 + F.exp(-F.round(z / F.lit(eps)) * F.lit(eps))) if eps > 0 else f
    q = F.least(F.greatest(q, F.lit(1e-12)), F.lit(1 - 1e-12))
    return F.when(n > 0, -ones * F.log(q) - (n - ones) * F.log(1 - q)).otherwise(F.lit(0.0))


class _Nested:
    """Candidates of a table in arrays, and their relations to the chosen patterns, which only grow."""

    def __init__(self, rows: Rows, spec: SummarySpec) -> None:
        self.rows = rows
        self.cube = rows.cube(np.zeros(1))
        wild, row = self.cube["wild"].to_numpy(), self.cube["row"].to_numpy()
        self.codes = [np.where(wild & spec.bit(j), -1, c[row]).astype(np.int32) for j, c in enumerate(rows.codes)]
        self.n, self.ones = self.cube["n"].to_numpy(float), self.cube["ones"].to_numpy(float)
        self.allowed = np.ones(len(self.cube), bool)
        self.inside: list[np.ndarray] = []
        self.holds: list[np.ndarray] = []

    def add(self, p: Pattern) -> None:
        inside, holds, apart = np.ones(len(self.n), bool), np.ones(len(self.n), bool), np.zeros(len(self.n), bool)
        for j, c in enumerate(self.codes):
            if p.is_wild(j):
                holds &= c == -1
                continue
            own = self.rows.code[j].get(p.values[j], -2)
            same = c == own
            wider = same | (c == -1)
            inside &= same
            holds &= wider
            if own >= 0:
                apart |= ~wider
        self.allowed &= (inside | holds | apart) & ~(inside & holds)
        self.inside.append(inside)
        self.holds.append(holds)

    def best(self, chosen: list, eps: float):
        below = _outermost(chosen)
        n, ones = self.n.copy(), self.ones.copy()
        for k, (p, m, o) in enumerate(chosen):
            top = self.holds[k].copy()
            for i, (q, _, _) in enumerate(chosen):
                if _is_inside(p, q):
                    top &= ~self.holds[i]
            n -= top * m
            ones -= top * o
        par_n, par_o = np.zeros(len(n)), np.zeros(len(n))
        for k in sorted(range(len(chosen)), key=lambda k: -chosen[k][0].wild.bit_count()):
            p, m, o = chosen[k]
            par_n[self.inside[k]] = m - sum(x for _, x, _ in below(p))
            par_o[self.inside[k]] = o - sum(x for _, _, x in below(p))
        h = lambda n, o, e: _h_np(n, o, e)
        with np.errstate(all="ignore"):
            gain = np.where(self.allowed & (n > 0), h(par_n, par_o, 0.0) - h(n, ones, eps) - h(par_n - n, par_o - ones, eps), -np.inf)
        wild, row = self.cube["wild"].to_numpy(), self.cube["row"].to_numpy()
        found = pick_local(self.cube, lambda r: self.rows.patterns(wild[r : r + 1], row[r : r + 1])[0], [p for p, _, _ in chosen], gain)
        return None if found is None or not np.isfinite(found[1]) else (found[0], float(self.n[found[2]]), float(self.ones[found[2]]), found[1])


def _h_np(n: np.ndarray, ones: np.ndarray, eps: float) -> np.ndarray:
    f = np.clip(ones / n, 1e-12, 1 - 1e-12)
    q = np.clip(1 / (1 + np.exp(-np.round(np.log(f / (1 - f)) / eps) * eps)), 1e-12, 1 - 1e-12) if eps > 0 else f
    return np.where(n > 0, -ones * np.log(q) - (n - ones) * np.log(1 - q), 0.0)


def nested_gain(df: DataFrame, spec: SummarySpec, stop: Stop, eps: float = 0.0, cells: DataFrame | None = None, plan: str = "auto") -> Summary:
    """Greedy patterns that nest or are disjoint, by exact gain; beliefs are the rates of the regions.

    eps is our reading of an accuracy threshold: rates are compared on a grid of step eps in log odds, and
    the search ends when the best gain is not over eps.  plan: 'cube' scores a table of candidates each round, 'driver' arrays of them, 'auto'
    by the checked size.
    """
    s = Search(df, spec, stop, None, None, cells=cells)
    rows = s.local_rows({"auto": min(methods.DRIVER_CELLS, methods.DRIVER_CUBE >> len(spec.dims)), "cube": 0, "driver": 1 << 31}[plan])
    if rows is not None:
        began, space = time.monotonic(), _Nested(rows, spec)
        chosen = [(Pattern.root(spec), float(rows.n.sum()), float(rows.n1.sum()))]
        space.add(chosen[0][0])
        divergence, gain, seconds = [float(entropy(chosen[0][1], chosen[0][2]))], [0.0], [0.0]
        while not s._over(len(chosen), divergence[-1], began):
            best = space.best(chosen, eps)
            if best is None or best[3] <= max(eps, stop.min_gain, 1e-9):
                break
            chosen.append(best[:3])
            space.add(best[0])
            gain.append(best[3])
            below = _outermost(chosen)
            divergence.append(float(sum(entropy(n - sum(m for _, m, _ in below(p)), o - sum(k for _, _, k in below(p))) for p, n, o in chosen)))
            seconds.append(time.monotonic() - began)
        pats = [p for p, _, _ in chosen]
        out = Summary(spec, pats, [int(n) for _, n, _ in chosen], [int(o) for _, _, o in chosen], [0.0] * len(pats), divergence, gain, "nested_gain", seconds, schema=s.cells.schema)
        s.close()
        return out
    s.close()
    c = cell_plans.build(df, spec).persist() if cells is None else cells
    began = time.monotonic()
    cube, path = store.stored(cand.full_cube(c, spec, F.lit(0.0), values=cand.values_of(c, spec)).select("wild", *spec.dims, "n", "ones"), "nested")
    total = c.agg(F.sum("n").alias("n"), F.sum("n1").alias("o")).first()
    chosen: list[tuple[Pattern, float, float]] = [(Pattern.root(spec), float(total["n"]), float(total["o"]))]
    divergence, gain, seconds = [float(entropy(total["n"], total["o"]))], [0.0], [0.0]
    inside = lambda p: (F.col("wild").bitwiseAND(F.lit(p.wild).cast("long")) == F.col("wild")) & _shared_equal(spec, p, True)
    while not (stop.max_patterns and len(chosen) >= stop.max_patterns) and not (stop.kl_at_most is not None and divergence[-1] <= stop.kl_at_most):
        if stop.seconds is not None and time.monotonic() - began > stop.seconds:
            break
        d = cube
        for p, _, _ in chosen:
            same = (F.col("wild") == p.wild) & _shared_equal(spec, p, True)
            d = d.filter(~same & (inside(p) | _holds(spec, p) | _disjoint(spec, p)))
        # the region of a candidate: its rows without the chosen ones below it; the parent is the narrowest chosen above
        own_n, own_o = F.col("n").cast("double"), F.col("ones").cast("double")
        roots = _outermost(chosen)
        for p, n, o in chosen:
            under = _holds(spec, p)
            top = reduce(lambda a, b: a & b, [~(_holds(spec, q) & F.lit(_is_inside(p, q))) for q, _, _ in chosen if q != p], F.lit(True))
            own_n = own_n - F.when(under & top, F.lit(n)).otherwise(F.lit(0.0))
            own_o = own_o - F.when(under & top, F.lit(o)).otherwise(F.lit(0.0))
        par_n, par_o = F.lit(0.0), F.lit(0.0)
        for p, n, o in sorted(chosen, key=lambda x: -x[0].wild.bit_count()):
            rest_n = n - sum(m for q, m, _ in roots(p))
            rest_o = o - sum(k for q, _, k in roots(p))
            par_n = F.when(inside(p), F.lit(rest_n)).otherwise(par_n)
            par_o = F.when(inside(p), F.lit(rest_o)).otherwise(par_o)
        d = d.withColumns({"own_n": own_n, "own_o": own_o, "par_n": par_n, "par_o": par_o}).filter("own_n > 0")
        # chosen ones below the candidate leave neither region, so the parent's own region holds the candidate's
        g = _h(F.col("par_n"), F.col("par_o"), 0.0) - _h(F.col("own_n"), F.col("own_o"), eps) - _h(F.col("par_n") - F.col("own_n"), F.col("par_o") - F.col("own_o"), eps)
        best = d.withColumn("gain", g).orderBy(*gains.order_by(spec)).limit(1).collect()
        if not best or best[0]["gain"] <= max(eps, stop.min_gain, 1e-9):
            break
        r = best[0]
        chosen.append((Pattern(r["wild"], tuple(r[x] for x in spec.dims)), float(r["n"]), float(r["ones"])))
        gain.append(float(r["gain"]))
        divergence.append(float(sum(entropy(n - sum(m for _, m, _ in _outermost(chosen)(p)), o - sum(k for _, _, k in _outermost(chosen)(p))) for p, n, o in chosen)))
        seconds.append(time.monotonic() - began)
    store.drop(c.sparkSession, path)
    pats = [p for p, _, _ in chosen]
    lam = [0.0] * len(pats)
    out = Summary(spec, pats, [int(n) for _, n, _ in chosen], [int(o) for _, _, o in chosen], lam, divergence, gain, "nested_gain", seconds, schema=c.schema)
    if cells is None:
        c.unpersist()
    return out


def _shared_equal(spec: SummarySpec, p: Pattern, null_safe: bool) -> Column:
    tests = [F.col(x).isNull() if p.values[j] is None else F.col(x).eqNullSafe(F.lit(p.values[j])) for j, x in enumerate(spec.dims) if not p.is_wild(j)]
    return reduce(lambda a, b: a & b, tests, F.lit(True))


def _holds(spec: SummarySpec, p: Pattern) -> Column:
    """Whether the candidate row is wider than p or p itself."""
    tests = [F.col("wild").bitwiseAND(F.lit(p.wild).cast("long")) == F.lit(p.wild).cast("long")]
    for j, x in enumerate(spec.dims):
        if not p.is_wild(j):
            same = F.col(x).isNull() if p.values[j] is None else F.col(x).eqNullSafe(F.lit(p.values[j]))
            tests.append((F.col("wild").bitwiseAND(F.lit(spec.bit(j)).cast("long")) != 0) | same)
    return reduce(lambda a, b: a & b, tests)


def _disjoint(spec: SummarySpec, p: Pattern) -> Column:
    tests = [F.lit(False)]
    for j, x in enumerate(spec.dims):
        if not p.is_wild(j):
            same = F.col(x).isNull() if p.values[j] is None else F.col(x).eqNullSafe(F.lit(p.values[j]))
            tests.append((F.col("wild").bitwiseAND(F.lit(spec.bit(j)).cast("long")) == 0) & ~same)
    return reduce(lambda a, b: a | b, tests)


def _is_inside(p: Pattern, q: Pattern) -> bool:
    """Whether p lies inside q."""
    return p != q and p.wild & q.wild == p.wild and all(q.is_wild(j) or p.values[j] == q.values[j] for j in range(len(p.values)))


def _outermost(chosen):
    """p -> chosen patterns directly below p."""
    def below(p):
        inner = [(q, n, o) for q, n, o in chosen if _is_inside(q, p)]
        return [(q, n, o) for q, n, o in inner if not any(_is_inside(q, r) for r, _, _ in inner)]

    return below


def eps_comparable(df, spec, stop: Stop, seconds: float, ladder=(0.02, 0.05, 0.08, 0.1, 0.2, 0.5, 1.0), cells=None) -> tuple[float, Summary]:
    """The finest accuracy threshold whose search takes no longer than a given time."""
    out = None
    for eps in sorted(ladder, reverse=True):
        s = nested_gain(df, spec, stop, eps, cells)
        if out is None or s.seconds[-1] <= seconds:
            out = (eps, s)
        else:
            break
    return out


def eps_best(df, spec, stop: Stop, ladder=(0.02, 0.05, 0.08, 0.1, 0.2, 0.5, 1.0), cells=None) -> tuple[float, Summary]:
    """The accuracy threshold of the greatest gain."""
    return max(((e, nested_gain(df, spec, stop, e, cells)) for e in ladder), key=lambda x: x[1].information_gain)


# --- covering patterns ----------------------------------------------------------------------------


def cover(df: DataFrame, spec: SummarySpec, stop: Stop, confidence: float = 0.9, coverage: float = 1.0, include_root: bool = True, fit: FitOptions | None = None, cells: DataFrame | None = None, plan: str = "auto") -> Summary:
    """Fewest patterns of a rate of at least ``confidence`` that cover the ones, greedily; then the max-entropy belief.

    The cube is made once.  Plan 'cube' keeps the uncovered ones of each eligible pattern as a table and takes off, each round, the cube of the
    cells that the last pattern covers anew; plan 'driver' does so in arrays, for tables that 'auto' finds small enough.
    """
    s = Search(df, spec, stop, None, fit, cells=cells)
    c, began = s.cells, time.monotonic()
    limit = (stop.max_patterns or 10**9) - int(include_root)
    rows = s.local_rows({"auto": min(methods.DRIVER_CELLS, methods.DRIVER_CUBE >> len(spec.dims)), "cube": 0, "driver": 1 << 31}[plan])
    total = int(rows.n1.sum() if rows is not None else c.agg(F.sum("n1")).first()[0] or 0)
    pats: list[Pattern] = []
    covered, seconds = 0, [0.0]
    best_of = _cover_rows(rows, confidence) if rows is not None else _cover_cube(c, spec, confidence)
    best = next(best_of)
    while best is not None and covered < coverage * total and len(pats) < limit:
        p, fresh = best
        pats.append(p)
        covered += fresh
        seconds.append(time.monotonic() - began)
        if stop.seconds is not None and seconds[-1] > stop.seconds:
            break
        best = best_of.send(p) if covered < coverage * total and len(pats) < limit else None
    best_of.close()
    every = ([Pattern.root(spec)] if include_root else []) + pats
    out = Summary.of(c, spec, every, fit, rows.signatures(every) if rows is not None else None, method="cover")
    out.seconds = seconds
    s.close()
    return out


def _cover_rows(rows: Rows, confidence: float):
    """Gives (pattern, uncovered ones) of the best pattern, and after each that is sent back the next; None at the end."""
    cube = rows.cube(np.zeros(1))
    able = np.flatnonzero(cube["ones"].to_numpy() >= confidence * cube["n"].to_numpy())
    few = cube.iloc[able].reset_index(drop=True)
    live = np.ones(len(rows), bool)
    name = lambda r: rows.patterns(few["wild"].to_numpy()[r : r + 1], few["row"].to_numpy()[r : r + 1])[0]
    while True:
        ones = rows.n1 * live
        fresh = np.concatenate([np.bincount(g[0], weights=ones, minlength=len(g[1])) for g in rows.groups])[able]
        best = pick_local(few, name, [], fresh) if len(few) else None
        last = yield (best[0], int(round(best[1]))) if best is not None and best[1] > 0 else None
        live &= ~rows.matches(last)


def _cover_cube(c: DataFrame, spec: SummarySpec, confidence: float):
    """The same over tables.  What is left after a round is stored: a plan that held those of the rounds before would double with each."""
    values = cand.values_of(c, spec)
    cube, keys, names = cand.keyed_cube(c, spec, F.lit(0.0), values)
    cube = cube.filter((F.col("ones") >= F.lit(confidence) * F.col("n")) & (F.col("ones") > 0))
    state, path = store.stored(cube.select(*keys, "n", F.col("ones").alias("fresh")), "cover")
    left = c.filter("n1 > 0")
    try:
        while True:
            best = state.select(*names, "n", F.col("fresh"), F.col("fresh").cast("double").alias("gain")).orderBy(*gains.order_by(spec)).limit(1).collect()
            last = yield (Pattern(best[0]["wild"], tuple(best[0][x] for x in spec.dims)), best[0]["fresh"]) if best else None
            here = cand.keyed_cube(left.filter(matches(spec, last)), spec, F.lit(0.0), values)[0].select(*[F.col(x).alias("c_" + x) for x in keys], F.col("ones").alias("lost"))
            same = reduce(lambda a, b: a & b, [F.col(x).eqNullSafe(F.col("c_" + x)) for x in keys])
            rest = state.join(here, same, "left").select(*keys, "n", (F.col("fresh") - F.coalesce("lost", F.lit(0))).alias("fresh")).filter("fresh > 0")
            old, (state, path) = path, store.stored(rest, "cover")
            store.drop(c.sparkSession, old)
            left = left.filter(~matches(spec, last))
    finally:
        store.drop(c.sparkSession, path)


def cover_grid(df, spec, stop: Stop, confidences=(0.4, 0.5, 0.6, 0.7, 0.8, 0.9, 0.95, 0.99), cells=None) -> list[tuple[float, Summary]]:
    """Every confidence with its summary, best gain first."""
    return sorted(((q, cover(df, spec, stop, q, cells=cells)) for q in confidences), key=lambda x: -x[1].information_gain)


def random_patterns(df: DataFrame, spec: SummarySpec, k: int, seed: int = 0, cells: DataFrame | None = None, fit: FitOptions | None = None, pool: sampling.Pool | None = None) -> Summary:
    """Root and k - 1 patterns drawn from the cube of a small sample: the floor for every method."""
    s = Search(df, spec, Stop(max_patterns=k), Sampler(16, seed), cells=cells, pool=pool)
    s.draws.expected = 1
    rows = s.draws.rows(0)
    sample = sampling.frame(s.spark, spec, rows, s.bound.schema)
    text = F.concat_ws("|", F.lit(str(seed)), F.col("wild").cast("string"), *[F.coalesce(F.col(x).cast("string"), F.lit("")) for x in spec.dims])
    drawn = cand.cube_patterns(sample, spec).filter(F.col("wild") != spec.full).orderBy(F.md5(text.cast("binary"))).limit(k - 1).collect()
    out = Summary.of(s.cells, spec, [Pattern.root(spec)] + [Pattern(r["wild"], tuple(r[x] for x in spec.dims)) for r in drawn], fit, method="random")
    s.close()
    return out


