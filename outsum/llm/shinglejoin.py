"""Jaccard self-join on word shingles: size-banded tiles, hashed bitmaps, exact intersection.

Every text becomes the sorted set of its 64-bit shingle hashes.  Equal sets fold into one node
first.  In a fixed order of shingles (rare before frequent, then by hash) two sets of similarity t
or more share c of the first ``n - ceil(t n) + c`` members, so nodes meet in tiles named by such a
member; only tiles of two nodes or more are kept, nodes that share too few members with any other
leave, and only sizes within the ratio t are compared.

Links are needed up to connectivity, so the join runs in three rounds, each on pairs that are still
in different components.  First every node goes once, with its whole set, to the largest tile it
is in; there (in blocks of ``BLOCK_MEMBERS``) bitmaps and exact intersections grow components.  Then
all pairs of a tile in different components are compared by hashed parity bitmaps (the bits in which
two bitmaps differ are at most the members in which the sets differ): of the pairs that the count
leaves possible, the closest of each two components is intersected exactly.  Last, in the tiles
that had possible pairs, all those still in different components are intersected exactly.  No pair
is dropped for any other reason.  A tile over
``BLOCK`` nodes is dealt out as pairs of blocks.

Edge cases: null or empty texts have empty sets and link with nothing; texts shorter than a shingle
have their whole word sequence as one shingle; repeated rows and exact copies fall into one node; a
null id takes part like any other and loses to every other id; ties of similarity at the limit link; texts of any
length are handled whole, with bitmaps that grow with the set; extra columns pass through whatever their names, but for
sj_n_shingles and sj_component_id, which are replaced; an empty table gives no rows.
"""

from __future__ import annotations

import math

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from . import wordhash as wh
from .common import bounded_batches, discard, frequent, fresh, row_key, table, without, written
from .components import components

#: Fixed values of the contract query: words of a shingle, and similarity in hundredths.
SHINGLE = 4
PERCENT = 85
#: Least words of a parity bitmap (64 bits each); large sets have a bit a member.
BITMAP = 16
BLOCK = 4000
#: Hundredths of a set by which prefixes are longer, so that linked sets share as many prefix members and more.
PREFIX_EXTRA = 3
#: Bits of the filter that spares sets nobody asks for.
FILTER_BITS = 1 << 26
#: Members of a block of whole sets.
BLOCK_MEMBERS = 2_000_000
#: Members of a cell of pairs, about.
CELL_MEMBERS = 4_000_000
#: At most so many frequent shingles are ordered last; a shingle counts from this share of a batch's texts.
FREQUENT = 1 << 16
FREQUENT_SHARE = 0.002
_EMPTY = np.zeros(0, np.uint64)


def shingle_sets(text: pa.Array, k: int) -> tuple[np.ndarray, np.ndarray]:
    """Shingle hashes of all texts, sorted and distinct inside each text, and their bounds."""
    w = wh.words(text, lower=True)
    at, n = wh.starts(w.bounds, k)
    h = wh.gram_hash(w.h, at, k)
    doc = np.repeat(np.arange(len(n)), n)
    short = np.flatnonzero((w.counts > 0) & (w.counts < k))
    if len(short):
        h = np.concatenate([h, wh.gram_hash(w.h, w.bounds[short], w.counts[short])])
        doc = np.concatenate([doc, short])
    order = np.lexsort((h, doc))
    h, doc = h[order], doc[order]
    keep = np.ones(len(h), bool)
    keep[1:] = (h[1:] != h[:-1]) | (doc[1:] != doc[:-1])
    h, doc = h[keep], doc[keep]
    return h, np.searchsorted(doc, np.arange(len(n) + 1))


def _sets(b: pa.RecordBatch, k: int):
    text = b.column("text")
    for i, j in wh.slices(text):
        yield i, *shingle_sets(text.slice(i, j - i), k)


def frequent_shingles(docs: DataFrame, k: int) -> np.ndarray:
    """Hashes that many texts hold, rarest first (at most FREQUENT: a fixed size).  They only set the order."""

    def emit(batches):
        for b in batches:
            parts = [h for _, h, _ in _sets(b, k)]
            v, n = np.unique(np.concatenate(parts), return_counts=True) if parts else (_EMPTY, np.zeros(0, np.int64))
            keep = n >= max(4, FREQUENT_SHARE * b.num_rows)
            yield pa.record_batch([v[keep].view(np.int64), n[keep]], names=["h", "n"])

    counts = written(docs.select("text").mapInArrow(emit, "h long, n long").groupBy("h").agg(F.sum("n").alias("n")), "shingle-counts")
    top = counts.filter(frequent(counts, "h", "n", FREQUENT)).toPandas().sort_values(["n", "h"], ascending=[True, False])
    discard(counts)
    return top["h"].to_numpy(np.int64).view(np.uint64).copy()


def _least_common(n: int, percent: int) -> int:
    return (percent * n + 99) // 100


def common_needed(n):
    """Members that a set of n shares, at least, with the prefix of any set of its size or more that it links with."""
    return 1 + n * PREFIX_EXTRA // 100


def prefix_size(n: int, percent: int) -> int:
    """The first c common members of two linked sets stand among the first n - ceil(t n) + c of each."""
    return min(n, n - _least_common(n, percent) + common_needed(n))


def _digests(docs: DataFrame, k: int, percent: int, frequent: np.ndarray) -> DataFrame:
    """(doc_id, rk, n, node, prefix): set size, 128-bit name of the set, and its prefix."""
    rank = np.arange(len(frequent), dtype=np.uint64)
    order = np.argsort(frequent)
    shared = docs.sparkSession.sparkContext.broadcast((frequent[order], rank[order]))

    def emit(batches):
        known, ranks = shared.value
        for b in batches:
            ids, rk = b.column("doc_id"), b.column("rk")
            size, names, prefixes = [], [], []
            for _, h, at in _sets(b, k):
                place = np.minimum(np.searchsorted(known, h), max(len(known) - 1, 0))
                often = known[place] == h if len(known) else np.zeros(len(h), bool)
                weight = np.where(often, ranks[place] + np.uint64(1), np.uint64(0)) if len(known) else np.zeros(len(h), np.uint64)
                mixed = wh.mix(h ^ np.uint64(0x5851F42D4C957F2D))
                sums = np.concatenate([[np.uint64(0)], np.cumsum(mixed)]), np.concatenate([[np.uint64(0)], np.cumsum(wh.mix(mixed ^ h))])
                digest = np.stack([x[at[1:]] - x[at[:-1]] for x in sums], axis=1)
                for i, (lo, hi) in enumerate(zip(at[:-1].tolist(), at[1:].tolist())):
                    n = hi - lo
                    size.append(n)
                    names.append(digest[i].tobytes() + n.to_bytes(4, "little") if n else None)
                    if n:
                        own, p = h[lo:hi], prefix_size(n, percent)
                        rare = np.flatnonzero(weight[lo:hi] == 0)[:p]
                        if len(rare) < p:
                            rest = np.flatnonzero(weight[lo:hi])
                            rare = np.concatenate([rare, rest[np.argsort(weight[lo:hi][rest], kind="stable")][: p - len(rare)]])
                        prefixes.append(own[rare].tobytes())
                    else:
                        prefixes.append(None)
            yield pa.record_batch([ids, rk, pa.array(size, pa.int32()), pa.array(names, pa.binary()), pa.array(prefixes, pa.binary())], names=["doc_id", "rk", "n", "node", "prefix"])

    return docs.select("doc_id", "rk", "text").mapInArrow(emit, "doc_id long, rk long, n int, node binary, prefix binary")


def _prefix_rows(nodes: DataFrame) -> DataFrame:
    def emit(batches):
        for b in batches:
            p = b.column("prefix")
            data, off = wh.buffers(p)
            count = np.diff(off) // 8
            take = pa.array(np.repeat(np.arange(len(count)), count))
            yield pa.record_batch([np.frombuffer(data.tobytes(), np.int64), b.column("nid").take(take), b.column("n").take(take)], names=["tok", "nid", "n"])

    return nodes.select("nid", "n", "prefix").mapInArrow(emit, "tok long, nid long, n int")


def width_of(n: int) -> int:
    """Words of the bitmap of a set of n: a power of two, so that a wider one folds onto a narrower."""
    return max(BITMAP, 1 << max(0, (n - 1) // 64).bit_length())


def bitmap(sets: np.ndarray, at: np.ndarray, width: int) -> np.ndarray:
    """Parity bitmaps, one row of ``width`` 64-bit words a set."""
    bits = width * 64
    rows = np.repeat(np.arange(len(at) - 1), np.diff(at))
    odd = np.bincount(rows * bits + (sets % np.uint64(bits)).astype(np.int64), minlength=(len(at) - 1) * bits) & 1
    return np.packbits(odd.astype(np.uint8).reshape(-1, bits), axis=1, bitorder="little").view(np.uint64)


def fold(bits: np.ndarray, width: int) -> np.ndarray:
    while bits.shape[-1] > width:
        half = bits.shape[-1] // 2
        bits = bits[..., :half] ^ bits[..., half:]
    return bits


def differing(one: np.ndarray, many: np.ndarray) -> np.ndarray:
    """Bits in which a bitmap differs from each of others, at the narrower width."""
    w = min(one.shape[-1], many.shape[-1])
    return np.bitwise_count(fold(many, w) ^ fold(one, w)).sum(-1).astype(np.int64)


def filter_bits(nodes: DataFrame) -> np.ndarray:
    """A filter of fixed size over the row keys of nodes: it never misses one, and lets a few others through."""
    words, bits = FILTER_BITS // 64, FILTER_BITS - 1
    places = F.explode(F.array(F.col("rk").bitwiseAND(bits), F.shiftrightunsigned("rk", 32).bitwiseAND(bits))).alias("at")
    rows = nodes.select(places).groupBy((F.shiftright("at", 6)).alias("w")).agg(F.bit_or(F.expr("shiftleft(1L, cast(at & 63 as int))")).alias("b")).toPandas()
    out = np.zeros(words, np.uint64)
    out[rows["w"].to_numpy(np.int64)] = rows["b"].to_numpy(np.int64).view(np.uint64)
    return out


def let_through(rk: np.ndarray, wanted: np.ndarray) -> np.ndarray:
    """Whether row keys may be among those of a filter."""
    rk, mask = rk.view(np.uint64), np.uint64(FILTER_BITS - 1)
    ok = np.ones(len(rk), bool)
    for at in (rk & mask, (rk >> np.uint64(32)) & mask):
        ok &= (wanted[(at >> np.uint64(6)).astype(np.int64)] >> (at & np.uint64(63))) & np.uint64(1) == 1
    return ok


def _with_sets(nodes: DataFrame, docs: DataFrame, k: int) -> DataFrame:
    """(nid, n, home, sub, members, bits) of nodes, from the text of a row that stands for each."""
    shared = docs.sparkSession.sparkContext.broadcast(filter_bits(nodes))

    def emit(batches):
        for b in batches:
            b = b.filter(pa.array(let_through(b.column("rk").to_numpy(), shared.value)))
            ids, rk = b.column("doc_id"), b.column("rk")
            for i, h, at in _sets(b, k):
                m = len(at) - 1
                marks = [bitmap(h[x:y], np.array([0, y - x]), width_of(y - x)) for x, y in zip(at[:-1].tolist(), at[1:].tolist())]
                yield pa.record_batch([ids.slice(i, m), rk.slice(i, m), pa.array([h[x:y].tobytes() for x, y in zip(at[:-1], at[1:])], pa.binary()), pa.array([r.tobytes() for r in marks], pa.binary())], names=["doc_id", "rk", "members", "bits"])

    rows = docs.select("doc_id", "rk", "text").mapInArrow(emit, "doc_id long, rk long, members binary, bits binary")
    own = nodes.select(F.col("doc_id").alias("own_id"), F.col("rk").alias("own_rk"), "nid", "n", "home", "sub")
    rows = rows.join(own, F.col("doc_id").eqNullSafe(F.col("own_id")) & (F.col("rk") == F.col("own_rk"))).select("nid", "n", "home", "sub", "members", "bits")

    def once(batches):
        seen: set[int] = set()  # repeated rows of a node meet in one partition
        for b in batches:
            yield b.filter(pa.array([x not in seen and not seen.add(x) for x in b.column("nid").to_pylist()], pa.bool_()))

    return rows.mapInArrow(once, rows.schema)


def possible(n_a, n_b, differing, percent: int):
    """Whether sets of these sizes that differ in at least so many members can still be similar enough."""
    both = (n_a + n_b - differing) // 2
    return 100 * both >= percent * (n_a + n_b - both)


def similar(x: np.ndarray, y: np.ndarray, percent: int) -> bool:
    both = len(np.intersect1d(x, y, assume_unique=True))
    return 100 * both >= percent * (len(x) + len(y) - both)


def _linked(pairs: DataFrame, sets: DataFrame, percent: int) -> DataFrame:
    """The pairs (a, b) whose sets are similar enough, by exact intersection.

    Pairs fall into cells by the hashes of both ends, and a set goes once to each cell that asks for it, however many
    pairs it has there; cells are so many that one holds about ``CELL_MEMBERS`` members.  pairs: written.
    """
    spark = pairs.sparkSession
    ends = pairs.select(F.col("a").alias("nid")).unionByName(pairs.select(F.col("b").alias("nid"))).distinct()
    asked = ends.join(sets.select("nid", "n"), "nid").agg(F.sum("n")).first()[0] or 0
    side = max(math.ceil(math.sqrt(int(spark.conf.get("spark.sql.shuffle.partitions")))), math.ceil(2 * asked / CELL_MEMBERS))
    own = lambda c: F.pmod(F.xxhash64(c), F.lit(side))
    p = pairs.select((own("a") * side + own("b")).alias("cell"), "a", "b")
    want = p.select("cell", F.col("a").alias("nid")).unionByName(p.select("cell", F.col("b").alias("nid"))).distinct()
    got = want.join(sets.select("nid", "members"), "nid").select("cell", F.lit(0).alias("kind"), F.col("nid").alias("a"), F.lit(None).cast("long").alias("b"), "members")
    rows = got.unionByName(p.select("cell", F.lit(1).alias("kind"), "a", "b", F.lit(None).cast("binary").alias("members")))

    def verify(batches):
        cell, held = None, {}
        for x in batches:
            a, b = [], []
            for c, kind, i, j, m in zip(x.column("cell").to_pylist(), x.column("kind").to_pylist(), x.column("a").to_pylist(), x.column("b").to_pylist(), x.column("members")):
                if c != cell:
                    cell, held = c, {}
                if not kind:
                    held[i] = np.frombuffer(m.as_py(), np.uint64)
                elif similar(held[i], held[j], percent):
                    a.append(i)
                    b.append(j)
            yield pa.record_batch([pa.array(a, pa.int64()), pa.array(b, pa.int64())], names=["a", "b"])

    return rows.repartition("cell").sortWithinPartitions("cell", "kind").mapInArrow(verify, "a long, b long")


def grow(nid: np.ndarray, members: list[np.ndarray], percent: int) -> list[tuple[int, int]]:
    """Links that span the components of a block, sets sorted by size."""
    n = np.array([len(x) for x in members])
    at = np.concatenate([[0], np.cumsum(n)])
    width = 1 << max(2, int(np.ceil(np.log2(max(1, 8 * int(np.median(n)) / 64)))))
    bits = bitmap(np.concatenate(members), at, min(width, 1024))
    label = np.arange(len(n))
    out = []
    last = np.searchsorted(n, n * 100 // percent, "right")
    for i in range(len(n) - 1):
        j = np.arange(i + 1, last[i])
        j = j[label[j] != label[i]]
        if len(j):
            j = j[possible(n[j], n[i], differing(bits[i], bits[j]), percent)]
        while len(j):
            if similar(members[i], members[j[0]], percent):
                out.append((int(nid[i]), int(nid[j[0]])))
                label[label == label[j[0]]] = label[i]
                j = j[label[j] != label[i]]
            else:
                j = j[1:]
    return out


def _home_links(sets: DataFrame, percent: int) -> DataFrame:
    """Spanning links inside the blocks of the tile each node calls home."""

    def emit(batches):
        key, nid, members = None, [], []

        def done():
            links = grow(np.array(nid), members, percent) if len(nid) > 1 else []
            return pa.record_batch([pa.array([min(x) for x in links], pa.int64()), pa.array([max(x) for x in links], pa.int64())], names=["a", "b"])

        for b in batches:
            for home, sub, i, m in zip(b.column("home").to_pylist(), b.column("sub").to_pylist(), b.column("nid").to_pylist(), b.column("members")):
                if (home, sub) != key:
                    if nid:
                        yield done()
                    key, nid, members = (home, sub), [], []
                nid.append(i)
                members.append(np.frombuffer(m.as_py(), np.uint64))
        if nid:
            yield done()

    return sets.select("home", "sub", "n", "nid", "members").repartition("home", "sub").sortWithinPartitions("home", "sub", "n").mapInArrow(emit, "a long, b long")


def _tile_pairs(rows: DataFrame, percent: int, closest: bool) -> DataFrame:
    """(tok, a, b) of pairs of a tile in different components that sizes and bitmaps leave possible.

    rows: tok, blk, side, nid, n, label, bits.  closest: only the pair of each two components with the fewest differing bits.
    """

    def judge(t: pa.Table):
        tile = np.stack([t.column(c).to_numpy() for c in ("tok", "blk")])
        edge = np.flatnonzero(np.append(True, (tile[:, 1:] != tile[:, :-1]).any(0)))
        n, nid, label, side = (t.column(c).to_numpy() for c in ("n", "nid", "label", "side"))
        data, off = wh.buffers(t.column("bits"))
        data, off = data.view(np.uint64), off // 8
        width = np.diff(off)

        def apart(i: int, lo: int, hi: int) -> np.ndarray:
            """Differing bits of row i and rows lo..hi-1, whose widths rise."""
            out, one = np.empty(hi - lo, np.int64), data[off[i] : off[i + 1]]
            x = lo
            while x < hi:
                y = x + int(np.searchsorted(width[x:hi], width[x], "right"))
                out[x - lo : y - lo] = differing(one, data[off[x] : off[y]].reshape(y - x, -1))
                x = y
            return out

        for lo, hi in zip(edge, np.append(edge[1:], t.num_rows)):
            nearest: dict[tuple[int, int], tuple[int, int, int]] = {}
            crossing = side[lo] != side[hi - 1]  # two different blocks: only pairs across
            for i in range(lo, hi):  # sorted by n inside a tile and side
                first = int(np.searchsorted(side[lo:hi], 1)) + lo if crossing else i + 1
                if crossing and side[i]:
                    break
                if crossing:
                    first += int(np.searchsorted(n[first:hi], -(-percent * n[i] // 100)))
                last = first + int(np.searchsorted(n[first:hi], n[i] * 100 // percent, "right"))
                if first >= last:
                    continue
                crossed = label[first:last] != label[i]
                if crossed.any():
                    gap = apart(i, first, last)
                    at = np.flatnonzero(crossed & possible(n[first:last], n[i], gap, percent))
                    if not closest and len(at):
                        other = nid[first + at]
                        yield pa.record_batch([np.full(len(at), tile[0, lo]), np.minimum(other, nid[i]), np.maximum(other, nid[i])], names=["tok", "a", "b"])
                    for k in at.tolist() if closest else ():
                        two = (min(label[i], label[first + k]), max(label[i], label[first + k]))
                        pair = (int(gap[k]), int(min(nid[i], nid[first + k])), int(max(nid[i], nid[first + k])))
                        if two not in nearest or pair < nearest[two]:
                            nearest[two] = pair
            if nearest:
                _, a, b = zip(*nearest.values())
                yield pa.record_batch([np.full(len(a), tile[0, lo]), np.array(a), np.array(b)], names=["tok", "a", "b"])

    def emit(batches):
        held: list[pa.RecordBatch] = []
        for b in batches:
            if not b.num_rows:
                continue
            held.append(b)
            tok, blk = b.column("tok").to_numpy(), b.column("blk").to_numpy()
            cut = int(np.argmax((tok == tok[-1]) & (blk == blk[-1])))  # the last tile may go on
            last = held[-2] if len(held) > 1 else None
            ended = last is not None and (last.column("tok")[-1].as_py(), last.column("blk")[-1].as_py()) != (tok[-1], blk[-1])
            if cut or ended:
                yield from judge(pa.Table.from_batches([*held[:-1], b.slice(0, cut)]).combine_chunks())
                held = [b.slice(cut)]
        if held:
            yield from judge(pa.Table.from_batches(held).combine_chunks())

    return rows.repartition("tok", "blk").sortWithinPartitions("tok", "blk", "side", "n").mapInArrow(emit, "tok long, a long, b long")


def node_components(docs: DataFrame, k: int = SHINGLE, percent: int = PERCENT) -> tuple[DataFrame, DataFrame]:
    """(doc_id, rk, n, node) of every row, and (node, nid, label) of every different set."""
    frequent = frequent_shingles(bounded_batches(docs), k)
    rows = written(_digests(docs, k, percent, frequent), "shingle-sets")
    rep = F.min(F.struct(F.col("doc_id").isNull().alias("no_id"), "doc_id", "rk", "n", "prefix")).alias("rep")
    nodes = written(rows.filter("node is not null").groupBy("node").agg(rep).select("node", "rep.doc_id", "rep.rk", "rep.n", "rep.prefix", F.monotonically_increasing_id().alias("nid")), "shingle-nodes")
    band = F.least(F.floor(F.log(F.col("n").cast("double")) / F.lit(-math.log(percent / 100))), F.lit(63)).cast("int")

    def meeting(t: DataFrame) -> DataFrame:
        """Rows of tiles where a node finds another in its size band or the next."""
        met = t.groupBy("tok").agg(F.count(F.lit(1)).cast("int").alias("size"), F.bit_or(F.call_function("shiftleft", F.lit(1).cast("long"), band)).alias("bands"))
        twice, nearby = F.col("size") > F.bit_count("bands"), F.expr("bands & shiftleft(bands, 1)") != 0
        beside = F.expr("bands & (shiftleft(1L, least(band + 1, 63)) | shiftright(shiftleft(1L, band), 1))") != 0
        return t.join(met.filter(twice | nearby), "tok").withColumn("band", band).filter(twice | beside).select("tok", "nid", "n")

    tiles = written(meeting(_prefix_rows(nodes)), "shingle-tiles")
    needed = 1 + F.floor(F.floor((F.col("n") * percent + 99) / 100) * PREFIX_EXTRA / 100)
    able = tiles.groupBy("nid").agg(F.count(F.lit(1)).alias("met"), F.first("n").alias("n")).filter(F.col("met") >= needed).select("nid")
    wider, tiles = tiles, written(meeting(tiles.join(able, "nid")), "shingle-tiles")
    discard(wider)
    whole = tiles.groupBy("tok").agg(F.count(F.lit(1)).alias("size"), F.sum("n").alias("members"))
    home = tiles.select("tok", "nid").join(whole, "tok").groupBy("nid").agg(F.max(F.struct("size", "tok", "members")).alias("h"))
    blocks = F.ceil(F.col("h.members") / BLOCK_MEMBERS)
    home = home.select("nid", F.col("h.tok").alias("home"), F.pmod(F.xxhash64("nid"), blocks).cast("int").alias("sub"))
    sets = written(_with_sets(nodes.join(home, "nid"), docs, k), "shingle-members")
    links = written(_home_links(sets, percent), "shingle-links")
    label = components(links)

    def labelled(t: DataFrame) -> DataFrame:
        return t.join(label.withColumnRenamed("id", "nid"), "nid", "left").withColumn("label", F.coalesce("label", "nid"))

    def compared(t: DataFrame, closest: bool) -> DataFrame:
        t = labelled(t)
        mixed = t.groupBy("tok").agg(F.min("label").alias("lo"), F.max("label").alias("hi"), F.count(F.lit(1)).alias("size")).filter("lo < hi").select("tok", F.ceil(F.col("size") / BLOCK).cast("int").alias("blocks"))
        t = t.join(mixed, "tok").join(sets.select("nid", "bits"), "nid")
        own = F.when(F.col("blocks") > 1, F.pmod(F.xxhash64("nid"), F.col("blocks"))).otherwise(F.lit(0)).cast("int")
        cell = F.transform(F.sequence(F.lit(0), F.col("blocks") - 1), lambda o: F.struct((F.least(o, F.col("own")) * F.col("blocks") + F.greatest(o, F.col("own"))).alias("blk"), (F.col("own") > o).cast("int").alias("side")))
        t = t.withColumn("own", own).select("tok", "nid", "n", "label", "bits", F.explode(cell).alias("cell")).select("tok", "nid", "n", "label", "bits", "cell.blk", "cell.side")
        return _tile_pairs(t, percent, closest)

    near = written(compared(tiles.select("tok", "nid", "n"), True), "shingle-pairs")
    nearest = written(near.select("a", "b").distinct(), "shingle-pairs")
    links = links.unionByName(written(_linked(nearest, sets, percent), "shingle-links"))
    label = components(links)
    rest = written(compared(tiles.select("tok", "nid", "n").join(near.select("tok").distinct(), "tok"), False).select("a", "b").distinct(), "shingle-pairs")
    more = written(_linked(rest, sets, percent), "shingle-links")
    label = components(links.unionByName(more))
    discard(near, nearest, rest, tiles, sets)
    least = nodes.select("node", "nid", "doc_id").join(label.withColumnRenamed("id", "nid"), "nid", "left").withColumn("label", F.coalesce("label", "nid"))
    name = least.groupBy("label").agg(F.min("doc_id").alias("component_id"))
    return rows, least.join(name, "label").select("node", "nid", "component_id")


def shingle_join(docs: DataFrame, k: int = SHINGLE, percent: int = PERCENT) -> DataFrame:
    """``docs`` (doc_id, text and any others) with sj_n_shingles and sj_component_id."""
    docs = without(docs, "sj_n_shingles", "sj_component_id")
    key, id_, rk_ = fresh(docs, "rk", "told_id", "told_rk")
    d = docs.withColumn(key, row_key())
    rows, nodes = node_components(d.select("doc_id", F.col(key).alias("rk"), "text"), k, percent)
    told = rows.join(nodes, "node", "left").select(F.col("doc_id").alias(id_), F.col("rk").alias(rk_), F.col("n").alias("sj_n_shingles"), F.coalesce("component_id", "doc_id").alias("sj_component_id")).dropDuplicates([id_, rk_])
    out = d.join(told, F.col("doc_id").eqNullSafe(F.col(id_)) & (F.col(key) == F.col(rk_)), "left")
    return out.select(*[F.col(f"`{c}`") for c in docs.columns], "sj_n_shingles", "sj_component_id")


def one_of_each(docs: DataFrame, k: int = SHINGLE, percent: int = PERCENT) -> DataFrame:
    """The rows of ``docs`` with the least doc_id of each component; rows without shingles stay, full repeats leave.

    Only rows that a fixed-size filter cannot clear are joined with the verdicts, so most texts are not shuffled.
    """
    spark = docs.sparkSession
    key, place, id_, rk_, stays = fresh(docs, "rk", "place", "told_id", "told_rk", "stays")
    rows, nodes = node_components(docs.select("doc_id", row_key().alias("rk"), "text"), k, percent)
    owned = rows.filter("node is not null").join(nodes.select("node", "component_id"), "node").select("doc_id", "rk", "component_id")
    first = owned.groupBy("component_id").agg(F.min(F.struct(F.col("doc_id").isNull(), "doc_id", "rk")).alias("k"))
    stay = first.select(F.col("k.doc_id").alias("s_id"), F.col("k.rk").alias("s_rk"), F.lit(True).alias("stays"))
    keys = owned.groupBy("doc_id", "rk").agg(F.count(F.lit(1)).alias("times"))
    keys = keys.join(stay, keys["doc_id"].eqNullSafe(stay["s_id"]) & (keys["rk"] == stay["s_rk"]), "left")
    keys = written(keys.filter("stays is null or times > 1").select(F.col("doc_id").alias(id_), F.col("rk").alias(rk_), F.coalesce("stays", F.lit(False)).alias(stays)), "leaving")
    shared = spark.sparkContext.broadcast(filter_bits(keys.select(F.col(rk_).alias("rk"))))
    names, schema = docs.columns, docs.schema

    def part(wanted: bool):
        def emit(batches):
            for b in batches:
                ok = let_through(b.column(key).to_numpy(), shared.value)
                yield b.filter(pa.array(ok == wanted)).select(names)

        return bounded_batches(docs).withColumn(key, row_key()).mapInArrow(emit, schema)

    j = part(True).withColumn(key, row_key())
    j = j.join(keys, F.col("doc_id").eqNullSafe(F.col(id_)) & (F.col(key) == F.col(rk_)), "left")
    once = F.row_number().over(Window.partitionBy(key, "doc_id").orderBy(rk_))
    j = j.withColumn(place, once).filter(F.col(rk_).isNull() | (F.col(stays) & (F.col(place) == 1)))
    return part(False).unionByName(j.select(*[F.col(f"`{c}`") for c in names]))


def op8_shingle_join(spark, sf_dir) -> DataFrame:
    d = table(spark, sf_dir, "documents").select("doc_id", "text").withColumn("rk", row_key())
    rows, nodes = node_components(d)
    out = rows.join(nodes, "node", "left")
    return out.select("doc_id", F.col("n").alias("n_shingles"), F.coalesce("component_id", "doc_id").alias("component_id"))
