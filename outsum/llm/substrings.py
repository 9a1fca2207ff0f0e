"""Removal of word windows that an earlier document already holds, by super-k-mer partitioning.

A window is ``WINDOW`` consecutive words.  Its minimiser is the least hash of its ``MINIMISER``-word
grams, so equal windows have equal minimisers; consecutive windows that share one form a span, and a
span travels as one packed string to the bucket of its minimiser, where its windows are sorted and
those that a smaller doc_id also holds are marked.

Most spans have a minimiser that occurs in one document only.  So a first pass ships three numbers a
span; only spans whose minimiser occurs in two documents or more go on, and equal spans (by minimiser, hash of
all words and length) go once, with the least doc_id that holds them.  In a bucket windows are compared exactly: words
of equal bytes get equal numbers, and runs of words numbers made of pairs of shorter ones, up to the window.
A minimiser whose different spans hold more than ``HOT_WINDOWS`` windows is not given to one bucket: its
windows are dealt out by two independent 64-bit hashes of their bytes, pre-aggregated to the least doc_id, and joined back.

Edge cases: null or empty texts have no words, texts under 50 words no windows; rows with a null
doc_id keep all their words and claim none; rows with equal doc_id never remove from each other;
texts of any length are handled whole; other columns pass through whatever their names, but for sd_n_words,
sd_n_removed and sd_text, which are replaced; an empty table gives no rows.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from . import wordhash as wh
from .common import bounded_batches, fresh, row_key, table, without, written

#: Fixed value: words of a window.
WINDOW = 50
MINIMISER = 8
#: Windows under one minimiser beyond which they are dealt out by window.
HOT_WINDOWS = 200_000


def sliding_min(x: np.ndarray, width: int) -> np.ndarray:
    """Minimum of each ``width`` consecutive values."""
    out, have = x, 1
    while 2 * have <= width:
        out = np.minimum(out[:-have], out[have:])
        have *= 2
    rest = width - have
    return np.minimum(out[: len(out) - rest], out[rest:]) if rest else out


def spans_of(w: wh.Words, window: int = WINDOW, m: int = MINIMISER):
    """Word positions, window numbers and minimisers of the spans of consecutive texts."""
    at, _ = wh.starts(w.bounds, window)
    if not len(at):
        z = np.zeros(0, np.int64)
        return z, z, np.zeros(0, np.uint64)
    grams = wh.gram_hash(w.h, np.arange(len(w.h) - m + 1), m)
    least = sliding_min(grams, window - m + 1)[at]
    new = np.ones(len(at), bool)
    new[1:] = (np.diff(at) != 1) | (least[1:] != least[:-1])
    first = np.flatnonzero(new)
    return at[first], np.diff(np.append(first, len(at))), least[first]


def _batches(batch: pa.RecordBatch, text_col: str):
    text = batch.column(text_col)
    for i, j in wh.slices(text):
        yield i, wh.words(text.slice(i, j - i))


def span_table(docs: DataFrame, window: int, m: int) -> DataFrame:
    """(mini, pk, nwin, doc_id, rk, start) of every span; pk is the hash of its words."""

    def emit(batches):
        for b in batches:
            ids, keys = b.column("doc_id").to_numpy(zero_copy_only=False), b.column("rk").to_numpy(zero_copy_only=False)
            for i, w in _batches(b, "text"):
                at, n, least = spans_of(w, window, m)
                if len(at):
                    d = np.searchsorted(w.bounds, at, "right") - 1
                    pk = wh.gram_hash(w.h, at, n + window - 1)
                    yield pa.record_batch([least.view(np.int64), pk.view(np.int64), n.astype(np.int32), ids[i + d], keys[i + d], (at - w.bounds[d]).astype(np.int32)], names=["mini", "pk", "nwin", "doc_id", "rk", "start"])

    return docs.filter("doc_id is not null").mapInArrow(emit, "mini long, pk long, nwin int, doc_id long, rk long, start int")


def _pack(reps: DataFrame, window: int) -> DataFrame:
    """One packed string for each span: its words joined by spaces (empty for a hot minimiser, whose windows travel as hashes)."""

    def batch(out):
        return pa.record_batch([pa.array(out["mini"], pa.int64()), pa.array(out["pk"], pa.int64()), pa.array(out["nwin"], pa.int32()), pa.array(out["d0"], pa.int64()), pa.array(out["packed"], pa.binary())], names=list(out))

    def emit(batches):
        out, held = {k: [] for k in ("mini", "pk", "nwin", "d0", "packed")}, 0
        for b in batches:
            text, spans, ids = b.column("text"), b.column("spans").to_pylist(), b.column("doc_id").to_pylist()
            for row, (d, own) in enumerate(zip(ids, spans)):
                w = wh.words(text.slice(row, 1))
                raw = w.data.tobytes()
                for s in own:
                    lo, hi = s["start"], s["start"] + s["nwin"] + window - 2
                    for k in ("mini", "pk", "nwin"):
                        out[k].append(s[k])
                    out["d0"].append(d)
                    out["packed"].append(b" ".join(raw[w.start[lo] : w.end[hi]].split()))
                    held += len(out["packed"][-1])
                if held > 4 << 20:
                    yield batch(out)
                    out, held = {k: [] for k in out}, 0
        yield batch(out)

    return reps.mapInArrow(emit, "mini long, pk long, nwin int, d0 long, packed binary")


def _window_hashes(w: wh.Words, window: int):
    at, n = wh.starts(w.bounds, window)
    return at, n, wh.gram_hash(w.h, at, window), wh.gram_hash(wh.span_hash(w.data, w.start, w.end, second=True), at, window)


def _sorted_buckets(packs: DataFrame, window: int) -> DataFrame:
    """For each packed span the windows that a smaller doc_id holds too, as (off, len) stretches."""

    def judge(rows: pa.Table):
        w = wh.words(rows.column("packed"))
        at, n = wh.starts(w.bounds, window)
        span = np.repeat(np.arange(len(n)), n)
        d0 = rows.column("d0").to_numpy()[span]
        same = wh.run_numbers(wh.word_numbers(w), window)[at] if len(at) else np.zeros(0, np.uint64)
        order = np.lexsort((d0, same))
        same, ds = same[order], d0[order]
        head = np.ones(len(same), bool)
        head[1:] = same[1:] != same[:-1]
        least = ds[np.flatnonzero(head)][np.cumsum(head) - 1]
        gone = np.empty(len(same), bool)
        gone[order] = least < ds
        off = at - w.bounds[span]
        edge = np.flatnonzero(gone)
        if not len(edge):
            return None
        new = np.ones(len(edge), bool)
        new[1:] = (np.diff(edge) != 1) | (span[edge][1:] != span[edge][:-1])
        first = np.flatnonzero(new)
        size = np.diff(np.append(first, len(edge)))
        e = edge[first]
        own = rows.select(["mini", "pk", "nwin"]).take(pa.array(span[e]))
        return own.append_column("off", pa.array(off[e].astype(np.int32))).append_column("len", pa.array(size.astype(np.int32)))

    def emit(batches):
        held: list[pa.RecordBatch] = []
        for b in batches:
            if not b.num_rows:
                continue
            held.append(b)
            t = pa.Table.from_batches(held)
            if t.nbytes < 8 << 20:
                continue
            minis = t.column("mini").to_numpy()
            cut = int(np.searchsorted(minis, minis[-1]))  # rows come sorted: the last minimiser may go on
            if cut:
                if (out := judge(t.slice(0, cut).combine_chunks())) is not None:
                    yield from out.to_batches()
                held = t.slice(cut).to_batches()
        if held and (out := judge(pa.Table.from_batches(held).combine_chunks())) is not None:
            yield from out.to_batches()

    return packs.repartition("mini").sortWithinPartitions("mini").mapInArrow(emit, "mini long, pk long, nwin int, off int, len int")


def _dealt_windows(packs: DataFrame, window: int) -> DataFrame:
    """The same as _sorted_buckets for hot minimisers: least doc_id of each window by a grouped minimum, joined back.

    Equal windows in a row, as in a text of one word, go as one.
    """

    def emit(batches):
        for b in batches:
            w = wh.words(b.column("packed"))
            at, n, x, y = _window_hashes(w, window)
            if not len(at):
                continue
            span = np.repeat(np.arange(len(n)), n)
            new = np.append(True, (span[1:] != span[:-1]) | (x[1:] != x[:-1]) | (y[1:] != y[:-1]))
            first = np.flatnonzero(new)
            own = pa.Table.from_batches([b]).select(["mini", "pk", "nwin", "d0"]).take(pa.array(span[first]))
            own = own.append_column("off", pa.array((at - w.bounds[span])[first].astype(np.int32))).append_column("len", pa.array(np.diff(np.append(first, len(at))).astype(np.int32)))
            yield from own.append_column("w1", pa.array(x[first].view(np.int64))).append_column("w2", pa.array(y[first].view(np.int64))).to_batches()

    rows = packs.mapInArrow(emit, "mini long, pk long, nwin int, d0 long, off int, len int, w1 long, w2 long")
    least = rows.groupBy("w1", "w2").agg(F.min("d0").alias("least"))
    return rows.join(least, ["w1", "w2"]).filter("least < d0").select("mini", "pk", "nwin", "off", "len")


def repeated_stretches(docs: DataFrame, window: int = WINDOW, m: int = MINIMISER, hot_windows: int = HOT_WINDOWS) -> DataFrame:
    """(doc_id, rk, gone) of the documents that lose words: gone lists (start, n) stretches of removed windows."""
    spans = written(span_table(docs.select("doc_id", "rk", "text"), window, m), "spans")
    kinds = spans.groupBy("mini", "pk", "nwin").agg(F.min(F.struct("doc_id", "rk", "start")).alias("rep"), F.max("doc_id").alias("last"))
    minis = kinds.groupBy("mini").agg(F.min("rep.doc_id").alias("lo"), F.max("last").alias("hi"), F.count(F.lit(1)).alias("kinds"), F.sum("nwin").alias("windows")).filter("lo < hi").select("mini", "kinds", "windows")
    shared = written(kinds.join(minis, "mini"), "shared-spans")
    reps = (
        shared.filter("kinds > 1")
        .select("mini", "pk", "nwin", "rep.*", ((F.col("kinds") > 1) & (F.col("windows") > hot_windows)).alias("hot"))
        .groupBy("doc_id", "rk")
        .agg(F.collect_list(F.struct("mini", "pk", "nwin", "start", "hot")).alias("spans"))
    )
    owners = docs.select("doc_id", "rk", "text").join(reps, ["doc_id", "rk"])
    cold = _pack(owners.withColumn("spans", F.filter("spans", lambda s: ~s["hot"])).filter(F.size("spans") > 0), window)
    parts = _sorted_buckets(cold, window)
    if shared.filter((F.col("kinds") > 1) & (F.col("windows") > hot_windows)).limit(1).count():
        hot = _pack(owners.withColumn("spans", F.filter("spans", lambda s: s["hot"])).filter(F.size("spans") > 0), window)
        parts = parts.unionByName(_dealt_windows(hot, window))
    first = parts.groupBy("mini", "pk", "nwin").agg(F.collect_list(F.struct("off", "len")).alias("parts"))
    told = shared.select("mini", "pk", "nwin", F.col("rep.doc_id").alias("d0"), "last").join(first, ["mini", "pk", "nwin"], "left").filter("d0 < last or parts is not null")
    whole = F.array(F.struct(F.lit(0).alias("off"), F.col("nwin").alias("len")))
    hits = spans.join(told, ["mini", "pk", "nwin"]).withColumn("parts", F.when(F.col("doc_id") > F.col("d0"), whole).otherwise(F.col("parts")))
    hits = hits.filter("parts is not null").withColumn("parts", F.transform("parts", lambda p: F.struct((F.col("start") + p["off"]).alias("start"), p["len"].alias("n"))))
    return hits.groupBy("doc_id", "rk").agg(F.flatten(F.collect_set("parts")).alias("gone"))


def remove_repeats(docs: DataFrame, window: int = WINDOW, m: int = MINIMISER, hot_windows: int = HOT_WINDOWS) -> DataFrame:
    """``docs`` (doc_id, text and any others) with sd_n_words, sd_n_removed and sd_text, the kept words joined by one space."""
    docs = without(docs, "sd_n_words", "sd_n_removed", "sd_text")
    key, id_, rk_, gone_ = fresh(docs, "rk", "told_id", "told_rk", "gone")
    d = bounded_batches(docs).withColumn(key, row_key())
    gone = repeated_stretches(d.select("doc_id", F.col(key).alias("rk"), "text"), window, m, hot_windows)
    gone = gone.select(F.col("doc_id").alias(id_), F.col("rk").alias(rk_), F.col("gone").alias(gone_))
    d = d.join(gone, (F.col("doc_id") == F.col(id_)) & (F.col(key) == F.col(rk_)), "left")
    schema = T.StructType(docs.schema.fields + [T.StructField("sd_n_words", T.LongType()), T.StructField("sd_n_removed", T.LongType()), T.StructField("sd_text", T.StringType())])
    names = docs.columns

    def emit(batches):
        for b in batches:
            texts = b.column("text")
            n, lost, kept = [], [], []
            for text, spans in zip(texts, b.column(gone_).to_pylist()):
                words = (text.as_py() or "").encode().split()
                n.append(len(words))
                if spans:
                    mark = np.zeros(len(words) + 1, np.int32)
                    at = np.array([(s["start"], s["start"] + s["n"] + window - 1) for s in spans])
                    np.add.at(mark, at[:, 0], 1)
                    np.add.at(mark, at[:, 1], -1)
                    stay = np.cumsum(mark[:-1]) == 0
                    words = [w for w, k in zip(words, stay.tolist()) if k]
                lost.append(n[-1] - len(words))
                kept.append(b" ".join(words).decode())
            yield pa.record_batch([*[b.column(c) for c in names], pa.array(n, pa.int64()), pa.array(lost, pa.int64()), pa.array(kept, pa.string())], names=[f.name for f in schema])

    return d.select(*[F.col(f"`{c}`") for c in names], gone_).mapInArrow(emit, schema)


def op4_substring_dedup(spark, sf_dir) -> DataFrame:
    out = remove_repeats(table(spark, sf_dir, "documents").select("doc_id", "text"))
    return out.select("doc_id", F.col("sd_n_words").alias("n_words"), F.col("sd_n_removed").alias("n_removed"), F.sha2(F.col("sd_text").cast("binary"), 256).alias("kept_sha256"))
