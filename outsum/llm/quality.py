"""Quality rules by distribution divergence, beside simple counting rules.

A document's histogram of character classes and its histogram of common words are compared with
references by the Jensen-Shannon distance (base 2, so from 0 to 1).  References are made of all
documents: one for each language label, character classes summed, and words summed in ``SLOTS``
hashed slots of which the ``COMMON`` fullest of a language are its common words and the rest one
further class (slots are so many that a common word shares its slot with rare ones only).  A document is held against the
nearest language, so it needs no label itself.  Documents with fewer letters or words than the guards are not judged on
that histogram, for short histograms are noise: with n words the distance of a clean document from its own language falls
like a constant plus one over n, which the bound of words follows.

Every label has a reference.  References are built, sent and held ``BLOCK`` at a time, so neither the driver nor a task ever holds
those of all labels; a task goes through the blocks and keeps the nearest so far.  Where a caller sets ``LANGUAGES``, only so many labels, the
most frequent, have references; a document of another label then has none to be held against, so it is not judged by divergence and
passes if it passes the counting rules.

Edge cases: a null or empty text has no words, fails the base rule and is not kept; without any
labelled document all documents form one reference; of languages equally near the first by name counts, and distances of exactly
the bounds are kept; texts of any length are handled whole; an empty table gives no rows; repeated rows are
judged alike; other columns pass through, but for qr_ columns of the same names, which are replaced.
"""

from __future__ import annotations

from collections.abc import Iterable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

from . import wordhash as wh
from .common import bounded_batches, discard, table, without, written

#: Fixed values of the base rules.
SYMBOLS = b"#*$%&|<>"
MIN_WORDS, MAX_REPEAT_PERCENT = 50, 50
#: Hashed word slots, and common words of a language.
SLOTS, COMMON = 1 << 16, 100
#: Guards: letters and words below which a histogram is not judged.
MIN_CHARS, MIN_COMMON_WORDS = 200, 50
#: Largest distances kept; short texts have noisier word histograms, so that bound eases by WORD_EASE / words.
MAX_CHAR_DISTANCE, MAX_WORD_DISTANCE, WORD_EASE = 0.29, 0.41, 4.5
#: Languages with references (the most frequent labels), or None for all; documents of other labels are not judged by divergence.
LANGUAGES = None
#: References that the driver or a task holds at once, and labels whose sums a task holds before it passes them on.
BLOCK, HELD = 1024, 64

CLASSES = 12
_CLASS = np.full(256, 11, np.int8)  # continuation bytes count nowhere
_CLASS[97:123] = 0
_CLASS[65:91] = 1
_CLASS[48:58] = 2
_CLASS[[0x20, 0x09, 0x0D, 0x0B, 0x0C]] = 3
_CLASS[0x0A] = 4
_CLASS[list(b".,;:!?'\"()-")] = 5
_CLASS[list(SYMBOLS)] = 6
_CLASS[list(b"+/=@[\\]^_`{}~")] = 7
_CLASS[:9] = _CLASS[14:32] = 8
_CLASS[127] = 8
_CLASS[0xC2:0xE0] = 9  # two-byte letters
_CLASS[0xE0:0xF8] = 10  # longer ones


def _sums(flags: np.ndarray, offsets: np.ndarray) -> np.ndarray:
    total = np.concatenate([[0], np.cumsum(flags, dtype=np.int64)])
    return total[offsets[1:]] - total[offsets[:-1]]


def char_classes(w: wh.Words) -> np.ndarray:
    """Characters of each class for each text (the class of continuation bytes is left out)."""
    kinds = _CLASS[w.data]
    doc = np.repeat(np.arange(len(w.offsets) - 1, dtype=np.int64), np.diff(w.offsets))
    return np.bincount(doc * CLASSES + kinds, minlength=(len(w.offsets) - 1) * CLASSES).reshape(-1, CLASSES)[:, : CLASSES - 1]


def repeat_words(w: wh.Words, k: int = 3) -> np.ndarray:
    """Words of each text that lie in k-word windows found twice or more in it."""
    at, n = wh.starts(w.bounds, k)
    out = np.zeros(len(w.h) + k, np.int32)
    if len(at):
        doc = np.repeat(np.arange(len(n), dtype=np.uint64), n)
        g = wh.mix(wh.gram_hash(w.h, at, k) + doc * np.uint64(0x9E3779B97F4A7C15))
        order = np.argsort(g, kind="stable")
        s = g[order]
        same = np.zeros(len(s), bool)
        same[1:] = s[1:] == s[:-1]
        same[:-1] |= same[1:]
        hit = at[order[same]]
        for i in range(k):
            out[hit + i] = 1
    return _sums(out[: len(w.h)], w.bounds)


def duplicate_lines(text: str) -> int:
    """Lines with a word that equal an earlier line."""
    lines = [x for x in text.split("\n") if x.strip(" \t\n\v\f\r")]
    return len(lines) - len(set(lines))


def base_counts(text: pa.Array, w: wh.Words) -> dict[str, np.ndarray]:
    solid = ~wh.SPACE[w.data] & wh.code_points(w.data)
    return {
        "n_words": w.counts,
        "word_chars": _sums(solid, w.offsets),
        "n_symbols": _sums(_CLASS[w.data] == 6, w.offsets),
        "n_dup_lines": np.array([duplicate_lines(t) if t else 0 for t in text.to_pylist()], np.int64),
        "n_repeat_words": repeat_words(w),
    }


def js_distance(p: np.ndarray, q: np.ndarray) -> np.ndarray:
    """Jensen-Shannon distance of each row of p to the row q (counts or shares), base 2."""
    p = p / np.maximum(p.sum(-1, keepdims=True), 1e-12)
    q = q / np.maximum(q.sum(-1, keepdims=True), 1e-12)
    m = (p + q) / 2
    with np.errstate(divide="ignore", invalid="ignore"):
        a = np.where(p > 0, p * np.log2(p / m), 0).sum(-1)
        b = np.where(q > 0, q * np.log2(q / m), 0).sum(-1)
    return np.sqrt(np.clip((a + b) / 2, 0, 1))


def references(docs: DataFrame, lang_col: str = "lang") -> Iterator[dict]:
    """Character and common-word histograms of the languages, in blocks of about BLOCK at most, each sorted by name.

    A task passes on the sums of HELD labels at a time; equal labels are summed again beyond it.
    """

    def sums_of(held):
        for name, row in held.items():
            k = np.flatnonzero(row)
            yield pa.record_batch([pa.array([name] * len(k), pa.string()), k.astype(np.int32), row[k]], names=["lang", "k", "n"])
        held.clear()

    def count(batches):
        held: dict[str, np.ndarray] = {}
        for b in batches:
            text, langs = b.column("text"), b.column("lang")
            codes = langs.dictionary_encode()
            which = codes.indices.fill_null(-1).to_numpy(zero_copy_only=False)
            for i, j in wh.slices(text):
                w = wh.words(text.slice(i, j - i), lower=True)
                chars, own = char_classes(wh.Words(w.h, w.start, w.end, w.bounds, wh.buffers(text.slice(i, j - i))[0], w.offsets)), which[i:j]
                slot, doc = (w.h % np.uint64(SLOTS)).astype(np.int64), w.doc()
                for c in np.unique(own):
                    name = codes.dictionary[int(c)].as_py() if c >= 0 else None
                    if name not in held and len(held) >= HELD:
                        yield from sums_of(held)
                    row = held.setdefault(name, np.zeros(SLOTS + CLASSES, np.int64))
                    row[:SLOTS] += np.bincount(slot[own[doc] == c], minlength=SLOTS)
                    row[SLOTS : SLOTS + CLASSES - 1] += chars[own == c].sum(0)
                    row[-1] += int((own == c).sum())
        yield from sums_of(held)

    parts = bounded_batches(docs).select("text", F.col(lang_col).cast("string").alias("lang")).mapInArrow(count, "lang string, k int, n long")
    sums = written(parts.groupBy("lang", "k").agg(F.sum("n").alias("n")), "reference-sums")
    labels = sums.filter(F.col("k") == SLOTS + CLASSES - 1).drop("k")
    number = labels.filter(F.col("lang").isNotNull()).count()
    mine = sums.filter(F.col("lang").isNotNull()) if number else sums
    if number and LANGUAGES is not None and number > LANGUAGES:
        number = LANGUAGES
        top = labels.filter(F.col("lang").isNotNull()).orderBy(F.desc("n"), "lang").limit(LANGUAGES)
        mine = mine.join(F.broadcast(top.select("lang")), "lang", "left_semi")
    slots = mine.filter(F.col("k") < SLOTS)
    common = slots.withColumn("place", F.row_number().over(Window.partitionBy("lang").orderBy(F.desc("n"), "k"))).filter(F.col("place") <= COMMON).drop("place")
    whole = slots.groupBy("lang").agg(F.lit(-1).alias("k"), F.sum("n").alias("n"))
    rows = mine.filter(F.col("k") >= SLOTS).unionByName(common).unionByName(whole)
    if number <= BLOCK:
        yield _block(rows)
    else:
        blocks = -(-number // max(1, BLOCK // 2))  # by hash: a block of twice its mean is out of reach
        rows = written(rows.withColumn("block", F.pmod(F.xxhash64("lang"), F.lit(blocks)).cast("int")).repartition("block").sortWithinPartitions("block"), "references")
        for b in range(blocks):
            yield _block(rows.filter(F.col("block") == b).drop("block"))
        discard(rows)
    discard(sums)


def _block(rows: DataFrame) -> dict:
    """References on the driver, from their sums (lang, k, n)."""
    got = rows.toPandas()
    out = {"lang": [], "chars": [], "slots": [], "words": []}
    for name, rows in got.groupby("lang", dropna=False):
        n = dict(zip(rows["k"].tolist(), rows["n"].tolist()))
        if not n.get(-1):
            continue
        slots = sorted(k for k in n if 0 <= k < SLOTS)
        out["lang"].append(name if isinstance(name, str) else None)
        out["chars"].append(np.array([n.get(SLOTS + c, 0) for c in range(CLASSES - 1)], float))
        out["slots"].append(np.array(slots, np.int64))
        out["words"].append(np.array([*(n[k] for k in slots), n[-1] - sum(n[k] for k in slots)], float))
    return out


def distances(w_lower: wh.Words, chars: np.ndarray, refs: Iterable[dict]) -> tuple[np.ndarray, np.ndarray]:
    """Distances of each text to its nearest language (by the sum of both, then by name) over all blocks: characters, words."""
    n = len(w_lower.bounds) - 1
    slot = (w_lower.h % np.uint64(SLOTS)).astype(np.int64)
    doc = w_lower.doc()
    out, names = np.full((2, n), np.inf), np.full(n, None, object)
    for ref in refs:
        for name, c, slots, words in zip(ref["lang"], ref["chars"], ref["slots"], ref["words"]):
            place = np.full(SLOTS, COMMON, np.int64)
            place[slots] = np.arange(len(slots))
            hist = np.bincount(doc * (COMMON + 1) + place[slot], minlength=n * (COMMON + 1)).reshape(n, COMMON + 1).astype(float)
            full = np.zeros(COMMON + 1)
            full[: len(slots)], full[COMMON] = words[:-1], words[-1]
            d = np.stack([js_distance(chars.astype(float), c), js_distance(hist, full)])
            new, old = d.sum(0), out.sum(0)
            near = new < old
            for k in np.flatnonzero(new == old):
                near[k] = (name or "") < (names[k] or "")
            out[:, near], names[near] = d[:, near], name
    return tuple(np.where(np.isfinite(out), out, 0.0))


def _each(shared: list) -> Iterator[dict]:
    """The blocks of references that were broadcast, one at a time: a task lets go of each before the next."""
    for s in shared:
        yield s.value
        if len(shared) > 1:
            s.__dict__.pop("_value", None)  # read again from this machine's file when next asked for


def quality_rules(docs: DataFrame, ref: dict | Iterable[dict] | None = None, lang_col: str = "lang") -> DataFrame:
    """``docs`` (text, language and any others; ``ref``: references, or blocks of them) with qr_n_words, the base counts, both distances, qr_base_failed and qr_kept."""
    docs = without(docs, *("qr_" + c for c in ("n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "char_distance", "word_distance", "base_failed", "kept")))
    sc = docs.sparkSession.sparkContext
    shared = [sc.broadcast(r) for r in (references(docs, lang_col) if ref is None else [ref] if isinstance(ref, dict) else ref)]
    cut = LANGUAGES is not None or ref is not None  # only then may a label lack a reference
    counts = ["n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words"]
    extra = [T.StructField("qr_" + c, T.LongType()) for c in counts] + [T.StructField("qr_char_distance", T.DoubleType()), T.StructField("qr_word_distance", T.DoubleType()), T.StructField("qr_base_failed", T.BooleanType()), T.StructField("qr_kept", T.BooleanType())]
    schema = T.StructType(docs.schema.fields + extra)
    names = docs.columns

    def emit(batches):
        langs = {x for r in _each(shared) for x in r["lang"]} if cut else set()
        everyone = langs <= {None}
        for b in batches:
            text = b.column("text")
            known = np.array([everyone or x is None or x in langs for x in b.column(lang_col).cast(pa.string()).to_pylist()], bool)
            for i, j in wh.slices(text):
                part = text.slice(i, j - i)
                w, low = wh.words(part), wh.words(part, lower=True)
                c = base_counts(part, w)
                chars = char_classes(w)
                dc, dw = distances(low, chars, _each(shared))
                dc = np.where(chars.sum(1) < MIN_CHARS, 0.0, dc)
                dw = np.where(c["n_words"] < MIN_COMMON_WORDS, 0.0, dw)
                failed = (c["n_words"] < MIN_WORDS) | (100 * c["n_repeat_words"] > MAX_REPEAT_PERCENT * c["n_words"])
                near = (dc <= MAX_CHAR_DISTANCE) & (dw <= MAX_WORD_DISTANCE + WORD_EASE / np.maximum(c["n_words"], 1))
                kept = ~failed & (near | ~known[i:j])
                yield pa.record_batch([*[b.column(x).slice(i, j - i) for x in names], *[pa.array(c[x], pa.int64()) for x in counts], dc, dw, failed, kept], names=[f.name for f in schema])

    return bounded_batches(docs).mapInArrow(emit, schema)


def op6_quality_rules(spark, sf_dir) -> DataFrame:
    out = quality_rules(table(spark, sf_dir, "documents").select("doc_id", "text", "lang"))
    return out.drop("text", "lang").select("doc_id", *[F.col("qr_" + c).alias(c) for c in ("n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", "kept", "char_distance", "word_distance")])
