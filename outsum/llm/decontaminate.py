"""Benchmark decontamination: SimHash of item-sized windows, multi-index Hamming blocks, rare shingles, exact check.

Words are lower-cased and stripped of outer punctuation; shingles are ``SHINGLE`` words.  Each item
belongs to a size class (its shingle count, rounded down to a geometric ladder), and the
fingerprints of its first and its last stretch of that size are indexed: 64 bits in four blocks, each with a table of
all block values within ``BLOCK_RADIUS`` bits of an indexed one.  Two fingerprints within
``RADIUS`` bits agree that well in some block, so no such pair is missed.
Every window of every document is fingerprinted for each class from running bit sums (a few
nanoseconds a window) and looked up; those found that hold a shingle of some item are compared in
full, and a window within ``RADIUS`` bits is lined up
with the whole item, and the pair counts if the weighted Jaccard similarity of their shingle
multisets is ``THRESHOLD`` or more.  A shingle weighs less the more items share it.

Fingerprints of similar texts may lie further apart than ``RADIUS``, so a second path finds every pair: a window
that reaches ``THRESHOLD`` shares that part of the item's weight at least, hence one of the item's rarest shingles
that together weigh more than the rest.  Around each of those in a document the similarity of every window of the
item's size, cut at the ends of the document, comes from running sums.

Items are a query set against all documents: they are shared with the tasks in blocks of at most
``ITEMS``, one pass over the documents a block.

Edge cases: null or empty documents match nothing; items under five words have no shingle and match
nothing; equal items each match; a similarity of exactly ``THRESHOLD`` counts, and of windows equally similar the first
found is told; repeated rows match alike; columns of any name pass through ``clean``, which adds none; empty
tables give no matches; texts and items of any length are handled whole, in stretches that overlap.
"""

from __future__ import annotations

import math

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import wordhash as wh
from .common import bounded_batches, table

#: Words of a shingle, and similarity that counts.
SHINGLE, THRESHOLD = 5, 0.8
BLOCK_RADIUS = 2
#: The radius within which no fingerprint is missed.
RADIUS = 4 * (BLOCK_RADIUS + 1) - 1
LADDER = 1.2
ITEMS = 10_000
STRETCH = 40_000
MARK_BITS = 20
_PUNCT = np.zeros(256, bool)
_PUNCT[list(b".,;:!?\"'()[]{}<>*_#%&$|")] = True


def plain_words(text: pa.Array) -> wh.Words:
    """Words in lower case (ASCII and Latin-1) without outer punctuation (a word of punctuation alone stays as it is)."""
    data, off = wh.buffers(text)
    data = wh.LOWER[data]
    accented = np.flatnonzero((data[1:] >= 0x80) & (data[1:] <= 0x9E) & (data[1:] != 0x97) & (data[:-1] == 0xC3)) + 1
    data[accented] += 0x20  # capitals of Latin-1
    s, e = wh.word_spans(data, off)
    s0, e0 = s.copy(), e.copy()
    for _ in range(4):
        at = s < e
        s = s + (at & _PUNCT[data[np.minimum(s, len(data) - 1)]]) if len(data) else s
        at = s < e
        e = e - (at & _PUNCT[data[np.maximum(e - 1, 0)]]) if len(data) else e
    gone = s >= e
    s, e = np.where(gone, s0, s), np.where(gone, e0, e)
    return wh.Words(wh.span_hash(data, s, e), s, e, np.searchsorted(s0, off).astype(np.int64), data, off)


def shingles(w: wh.Words) -> np.ndarray:
    """Shingle at every word position (those that run over the end of a text are not used)."""
    n = len(w.h) - SHINGLE + 1
    return wh.gram_hash(w.h, np.arange(n), SHINGLE) if n > 0 else np.zeros(0, np.uint64)


def bit_sums(g: np.ndarray, longest: int = 0) -> np.ndarray:
    """Running sums of the 64 bits, modulo 2**16 where windows of up to ``longest`` shingles allow it."""
    kind = np.uint16 if longest < 1 << 16 else np.uint32
    bits = np.unpackbits(g.view(np.uint8)).reshape(len(g), 64)
    out = np.zeros((len(g) + 1, 64), kind)
    np.cumsum(bits, axis=0, dtype=kind, out=out[1:])
    return out


def fingerprints(sums: np.ndarray, m: int) -> np.ndarray:
    """SimHash of each m consecutive shingles."""
    d = sums[m:] - sums[:-m]  # unsigned, so it wraps back
    return np.packbits((d > m // 2).ravel()).view(np.uint64)


def size_class(m: int) -> int:
    return m if m < 8 else int(8 * LADDER ** math.floor(math.log(m / 8) / math.log(LADDER) + 1e-9))


def _near(radius: int) -> np.ndarray:
    x = np.arange(1 << 16, dtype=np.uint32)
    return x[np.bitwise_count(x) <= radius].astype(np.uint16)


class Index:
    """Items of one block, by size class."""

    def __init__(self, ids: list, texts: list[str]) -> None:
        self.ids = ids
        w = plain_words(pa.array(texts, pa.string()))
        g = shingles(w)
        self.items = [g[a : max(a, b - SHINGLE + 1)] for a, b in zip(w.bounds[:-1], w.bounds[1:])]
        held, df = np.unique(np.concatenate([np.unique(x) for x in self.items] or [np.zeros(0, np.uint64)]), return_counts=True)
        self.held, self.weight = held, np.log1p(len(ids) / np.maximum(df, 1)) / math.log1p(max(len(ids), 1))
        by_class: dict[int, list] = {}
        for k, x in enumerate(self.items):
            if len(x):
                m = size_class(len(x))
                ends = np.unique([0, len(x) - m])
                by_class.setdefault(m, []).append((fingerprints(bit_sums(x, m), m)[ends], np.full(len(ends), k), ends))
        self.marks = np.zeros(1 << MARK_BITS, bool)
        self.marks[(held >> np.uint64(64 - MARK_BITS)).astype(np.int64)] = True
        self._post()
        near = _near(BLOCK_RADIUS)
        self.classes = {}
        for m, rows in sorted(by_class.items()):
            fp, item, off = (np.concatenate(x) for x in zip(*rows))
            blocks = np.zeros((4, 1 << 16), bool)
            for b, values in enumerate(fp.view(np.uint16).reshape(-1, 4).T):
                for v in np.unique(values):
                    blocks[b, near ^ v] = True
            self.classes[m] = (fp, item, off, blocks)

    def _post(self) -> None:
        """Shingles, counts, weights and whole weight of each item, and the items of each rare shingle."""
        self.parts, keys, owners = [], [np.zeros(0, np.int64)], [np.zeros(0, np.int64)]
        for k, x in enumerate(self.items):
            u, n = np.unique(x, return_counts=True)
            at = np.searchsorted(self.held, u)
            weight = self.weight[at]
            total = float((weight * n).sum())
            self.parts.append((at, n, weight, total))
            order = np.argsort(-weight, kind="stable")
            spent = np.cumsum((weight * n)[order])
            rare = at[order[: int(np.searchsorted(spent, (1 - THRESHOLD) * total + 1e-9, "right")) + 1]]
            keys.append(rare)
            owners.append(np.full(len(rare), k))
        key = np.concatenate(keys)
        order = np.argsort(key, kind="stable")
        self.owner = np.concatenate(owners)[order]
        self.post = np.searchsorted(key[order], np.arange(len(self.held) + 1))

    def windows(self, g: np.ndarray, bounds: np.ndarray, last: np.ndarray):
        """(text number, item number, first shingle, end) of the best window around each run of rare shingles, if similar."""
        at = np.flatnonzero(self.marks[(g >> np.uint64(64 - MARK_BITS)).astype(np.int64)])
        if not len(at) or not len(self.held):
            return
        held = np.minimum(np.searchsorted(self.held, g[at]), len(self.held) - 1)
        doc = np.searchsorted(bounds, at, "right") - 1
        ok = (self.held[held] == g[at]) & (at < last[doc])
        at, held, doc = at[ok], held[ok], doc[ok]
        times = self.post[held + 1] - self.post[held]
        hit = np.repeat(np.arange(len(at)), times)
        item = self.owner[np.arange(len(hit)) - np.repeat(np.cumsum(times) - times, times) + np.repeat(self.post[held], times)]
        order = np.lexsort((hit, item, doc[hit]))
        hit, item = hit[order], item[order]
        p, d = at[hit], doc[hit]
        size = np.array([len(x) for x in self.items])[item]
        head = np.flatnonzero(np.concatenate([[True], (d[1:] != d[:-1]) | (item[1:] != item[:-1]) | (p[1:] - p[:-1] >= size[1:])])) if len(p) else np.zeros(0, np.int64)
        for i, j in zip(head.tolist(), np.append(head[1:], len(p)).tolist()):
            k, n, s0, s1 = int(item[i]), int(size[i]), int(p[i] - size[i] + 1), int(p[j - 1])
            lo, hi = max(int(bounds[d[i]]), s0), min(int(last[d[i]]), s1 + n)
            a, b = np.searchsorted(at, [lo, hi])
            own, counts, weight, total = self.parts[k]
            v = np.minimum(np.searchsorted(own, held[a:b]), len(own) - 1)
            mine = own[v] == held[a:b]
            q, v = at[a:b][mine], v[mine]
            if weight[v].sum() < THRESHOLD * total - 1e-9:
                continue
            # a shingle counts in a window unless the window holds as many earlier ones as the item has
            by = np.argsort(v, kind="stable")
            before = np.full(len(q), s0 - 1)
            back = np.arange(len(q)) - counts[v[by]]
            full = back >= np.searchsorted(v[by], v[by])
            before[by[full]] = q[by[back[full]]]
            left, right = np.maximum(np.maximum(before, q - n) + 1, s0) - s0, np.minimum(q, s1) - s0 + 1
            some = left < right
            m = s1 - s0 + 1
            gain = np.bincount(left[some], weight[v[some]], m + 1) - np.bincount(right[some], weight[v[some]], m + 1)
            common = np.cumsum(gain)[:m]
            each = np.ones(hi - lo)
            each[at[a:b] - lo] = self.weight[held[a:b]]
            sums = np.concatenate([[0.0], np.cumsum(each)])
            start = np.arange(s0, s1 + 1)
            first, end = np.maximum(start, lo), np.minimum(start + n, hi)
            similar = common / (total + sums[end - lo] - sums[first - lo] - common)
            top = int(similar.argmax())
            if similar[top] >= THRESHOLD - 1e-9:
                yield int(d[i]), k, int(first[top]), int(end[top])

    def weigh(self, x: np.ndarray) -> np.ndarray:
        if not len(self.held):
            return np.ones(len(x))
        at = np.minimum(np.searchsorted(self.held, x), len(self.held) - 1)
        return np.where(self.held[at] == x, self.weight[at], 1.0)

    def similarity(self, item: int, window: np.ndarray) -> float:
        """Weighted Jaccard similarity of two shingle multisets."""
        a, na = np.unique(self.items[item], return_counts=True)
        b, nb = np.unique(window, return_counts=True)
        both, ia, ib = np.intersect1d(a, b, assume_unique=True, return_indices=True)
        common = float((self.weigh(both) * np.minimum(na[ia], nb[ib])).sum())
        total = float((self.weigh(a) * na).sum() + (self.weigh(b) * nb).sum()) - common
        return common / total if total else 0.0

    def matches(self, text: pa.Array) -> list[tuple[int, int, int, int, float]]:
        """(text number, item number, first word, words, similarity), the best of each pair."""
        w = plain_words(text)
        g = shingles(w)
        last = w.bounds[1:] - SHINGLE + 1  # shingles of text d lie before last[d]
        best: dict[tuple[int, int], tuple[float, int, int]] = {}
        longest = max(self.classes, default=0)
        seen: set[tuple[int, int]] = set()
        for lo in range(0, len(g), STRETCH):
            part = g[lo : lo + STRETCH + longest]
            shared = np.concatenate([[0], np.cumsum(self.marks[(part >> np.uint64(64 - MARK_BITS)).astype(np.int64)])])
            sums = bit_sums(part, longest)
            for m, (fp, item, off, blocks) in self.classes.items():
                if len(part) < m:
                    continue
                own = fingerprints(sums, m)[:STRETCH]
                v = own.view(np.uint16).reshape(-1, 4)
                hit = np.flatnonzero(blocks[0][v[:, 0]] | blocks[1][v[:, 1]] | blocks[2][v[:, 2]] | blocks[3][v[:, 3]])
                hit = hit[shared[hit + m] > shared[hit]]  # a window without a shingle of any item is similar to none
                if not len(hit):
                    continue
                doc = np.searchsorted(w.bounds, hit + lo, "right") - 1
                hit = hit[hit + lo + m <= last[doc]]
                for i in range(0, len(hit), 4096):
                    some = hit[i : i + 4096]
                    r, c = np.nonzero(np.bitwise_count(own[some][:, None] ^ fp[None]) <= RADIUS)
                    for p, k, o in zip((some[r] + lo).tolist(), item[c].tolist(), off[c].tolist()):
                        d = int(np.searchsorted(w.bounds, p, "right")) - 1
                        first = max(int(w.bounds[d]), p - o)
                        if (first, k) in seen:
                            continue
                        seen.add((first, k))
                        end = min(int(last[d]), first + len(self.items[k]))
                        s = self.similarity(k, g[first:end])
                        if s >= THRESHOLD and s > best.get((d, k), (0.0, 0, 0))[0]:
                            best[d, k] = (s, first - int(w.bounds[d]), end - first + SHINGLE - 1)
        for d, k, first, end in self.windows(g, w.bounds, last):
            s = self.similarity(k, g[first:end])
            if s >= THRESHOLD and s > best.get((d, k), (0.0, 0, 0))[0]:
                best[d, k] = (s, first - int(w.bounds[d]), end - first + SHINGLE - 1)
        return [(d, k, a, n, s) for (d, k), (s, a, n) in sorted(best.items())]


def contaminated(docs: DataFrame, benchmark: DataFrame, items: int = ITEMS) -> DataFrame:
    """(doc_id, rk, item_id, start, n_words, similarity) of every document and item that match.  docs: doc_id, rk, text."""
    spark = docs.sparkSession
    b = benchmark.filter("text is not null and item_id is not null").select("item_id", "text")
    blocks = max(1, -(-b.count() // items))
    schema = "doc_id long, rk long, item_id long, start long, n_words long, similarity double"
    out = None
    for i in range(blocks):
        rows = b.filter(F.pmod(F.xxhash64("item_id", "text"), F.lit(blocks)) == i).orderBy("item_id", "text").collect()
        shared = spark.sparkContext.broadcast(Index([r["item_id"] for r in rows], [r["text"] for r in rows]))

        def emit(batches, shared=shared):
            index = shared.value
            for x in batches:
                text = x.column("text")
                for lo, hi in wh.slices(text, 1 << 20):
                    found = index.matches(text.slice(lo, hi - lo))
                    if found:
                        d, k, a, n, s = zip(*found)
                        at = pa.array([lo + y for y in d])
                        yield pa.record_batch([x.column("doc_id").take(at), x.column("rk").take(at), pa.array([index.ids[y] for y in k], pa.int64()), pa.array(a, pa.int64()), pa.array(n, pa.int64()), pa.array(s, pa.float64())], names=["doc_id", "rk", "item_id", "start", "n_words", "similarity"])

        part = bounded_batches(docs).select(F.col("doc_id").cast("long").alias("doc_id"), "rk", "text").mapInArrow(emit, schema)
        out = part if out is None else out.unionByName(part)
    return out


def clean(docs: DataFrame, benchmark: DataFrame) -> DataFrame:
    """``docs`` without the documents that hold a benchmark item.  The match flag travels with the row, so nothing is joined."""
    spark = docs.sparkSession
    b = benchmark.filter("text is not null and item_id is not null").select("item_id", "text")
    blocks = max(1, -(-b.count() // ITEMS))
    for i in range(blocks):
        rows = b.filter(F.pmod(F.xxhash64("item_id", "text"), F.lit(blocks)) == i).orderBy("item_id", "text").collect()
        shared = spark.sparkContext.broadcast(Index([r["item_id"] for r in rows], [r["text"] for r in rows]))

        def emit(batches, shared=shared):
            for x in batches:
                text, keep = x.column("text"), np.ones(x.num_rows, bool)
                for lo, hi in wh.slices(text, 1 << 20):
                    keep[[lo + m[0] for m in shared.value.matches(text.slice(lo, hi - lo))]] = False
                yield x.filter(pa.array(keep))

        docs = bounded_batches(docs).mapInArrow(emit, docs.schema)
    return docs


def op5_decontaminate(spark, sf_dir) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "text", F.lit(0).cast("long").alias("rk"))
    return contaminated(docs, table(spark, sf_dir, "benchmark")).drop("rk")
