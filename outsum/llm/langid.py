"""Language identification of whole texts and of spans inside them.

Every word gets a log score for each learned language from hashed features: the word itself and its
byte trigrams with word edges.  Script ranges narrow the candidates first: a language takes part for a
word only if its training text uses the word's script.  Viterbi over the words of a text then
labels each word, at a fixed price for switching language, so a text in several languages falls into
spans; the text's language is the one with most letters.

Training counts features on a bounded sample of the labelled texts by hash (about ``SAMPLE`` of them); the
model is one table of ``BUCKETS`` log probabilities a language, or of fewer where labels are so many that the table
would pass ``CELLS`` numbers: no label is left out, but features share buckets then.

Edge cases: null text or text without a letter gives ``und`` and score 0; a text whose scripts no
language uses, and ties, go to the first language by training letters and then name; without any
labelled text every prediction is ``und``; rows are independent, so repeated rows and null ids do not matter; other columns
pass through, but for li_lang, li_score and li_spans, which are replaced; long texts are handled whole.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from . import wordhash as wh
from .common import bounded_batches, crc_mod, table, without

BUCKETS = 1 << 15
SAMPLE = 20_000
#: Numbers in the model at most (down to 64 buckets a label).
CELLS = 1 << 23
#: Bytes of text whose features are held at a time.
PIECE = 1 << 19
#: Price of a switch of language between two words, in nats.
SWITCH = 6.0
SMOOTH = 0.5
#: A language uses a script from this share of its letters.
SCRIPT_SHARE = 0.02
#: Most that one word can weigh, in nats a language pair.
WORD_LIMIT = 8.0
#: Scripts by UTF-8 lead byte (fixed values; a lead byte stands for the main script of its block).
SCRIPTS = ("latin", "greek", "cyrillic", "hebrew", "arabic", "indic", "kana", "han", "hangul", "other")
_SCRIPT = np.full(256, -1, np.int8)
_SCRIPT[65:91] = _SCRIPT[97:123] = 0
_SCRIPT[0xC3:0xCA] = 0
_SCRIPT[0xCD:0xD0] = 1
_SCRIPT[0xD0:0xD4] = 2
_SCRIPT[0xD6:0xD8] = 3
_SCRIPT[0xD8:0xDC] = 4
_SCRIPT[0xE0] = 5
_SCRIPT[0xE3] = 6
_SCRIPT[0xE4:0xEA] = 7
_SCRIPT[0xEA:0xEE] = 8
_SCRIPT[0xE1] = _SCRIPT[0xF0] = _SCRIPT[0xDC:0xE0] = 9


def _features(w: wh.Words, buckets: int) -> tuple[np.ndarray, np.ndarray]:
    """(word number, bucket) of each feature: the word, and trigrams of its bytes with edges."""
    length = w.end - w.start
    owner = np.repeat(np.arange(len(length)), length)
    at = _inside(w)
    x = w.data.astype(np.uint32)
    left = np.where(at > w.start[owner], x[np.maximum(at - 1, 0)], 1)
    right = np.where(at + 1 < w.end[owner], x[np.minimum(at + 1, len(x) - 1)], 1)
    tri = (left * np.uint32(0x01000193) ^ x[at]) * np.uint32(0x01000193) ^ right
    tri = (tri * np.uint32(2654435761)) >> np.uint32(17)  # 15 bits
    return np.concatenate([owner, np.arange(len(length))]), np.concatenate([tri.astype(np.int64) % buckets, (w.h % np.uint64(buckets)).astype(np.int64)])


def _letters(w: wh.Words) -> tuple[np.ndarray, np.ndarray]:
    """Letters of each word (by script lead bytes), and its main script (-1 if none)."""
    s = _SCRIPT[w.data]
    owner = np.repeat(np.arange(len(w.h)), w.end - w.start)
    own = s[_inside(w)]
    keep = own >= 0
    hist = np.bincount(owner[keep] * len(SCRIPTS) + own[keep], minlength=len(w.h) * len(SCRIPTS)).reshape(-1, len(SCRIPTS))
    n = hist.sum(1)
    return n, np.where(n > 0, hist.argmax(1), -1)


def _inside(w: wh.Words) -> np.ndarray:
    length = w.end - w.start
    return np.arange(int(length.sum())) - np.repeat(np.cumsum(length) - length, length) + np.repeat(w.start, length)


def train(docs: DataFrame, sample: int = SAMPLE, lang_col: str = "lang") -> dict:
    """Feature log probabilities, scripts and prior order of each label; columns text and lang."""
    d = docs.filter(F.col("text").isNotNull() & F.col(lang_col).isNotNull()).select("text", F.col(lang_col).cast("string").alias("lang"))
    total = d.count()
    if total > sample:
        share = int(sample / total * 2**31)
        d = d.filter(F.pmod(F.xxhash64("text"), F.lit(2**31)) < share)
    labels, buckets = d.select("lang").distinct().count(), BUCKETS
    while labels * buckets > CELLS and buckets > 64:
        buckets //= 2

    def count(batches):
        held: dict[str, np.ndarray] = {}
        for b in batches:
            text, codes = b.column("text"), b.column("lang").dictionary_encode()
            which = codes.indices.to_numpy()
            for i, j in wh.slices(text, PIECE):
                w = wh.words(text.slice(i, j - i), lower=True)
                if not len(w.h):
                    continue
                own = which[i:j][w.doc()]
                word, bucket = _features(w, buckets)
                n, script = _letters(w)
                for c in np.unique(own):
                    row = held.setdefault(codes.dictionary[int(c)].as_py(), np.zeros(buckets + len(SCRIPTS), np.int64))
                    row[:buckets] += np.bincount(bucket[own[word] == c], minlength=buckets)
                    mine = (own == c) & (script >= 0)
                    row[buckets:] += np.bincount(script[mine], weights=n[mine], minlength=len(SCRIPTS)).astype(np.int64)
        for name, row in held.items():
            k = np.flatnonzero(row)
            yield pa.record_batch([pa.array([name] * len(k), pa.string()), k.astype(np.int32), row[k]], names=["lang", "k", "n"])

    sums = bounded_batches(d).mapInArrow(count, "lang string, k int, n long").groupBy("lang", "k").agg(F.sum("n").alias("n")).toPandas()
    table_: dict[str, np.ndarray] = {}
    for name, rows in sums.groupby("lang"):
        row = np.zeros(buckets + len(SCRIPTS))
        row[rows["k"]] = rows["n"]
        table_[name] = row
    langs = sorted((x for x in table_ if table_[x][buckets:].sum() > 0), key=lambda x: (-table_[x][buckets:].sum(), x))
    if not langs:
        return {"langs": [], "logp": np.zeros((buckets, 0), np.float32), "uses": np.zeros((0, len(SCRIPTS)), bool)}
    counts = np.array([table_[x][:buckets] for x in langs]) + SMOOTH
    scripts = np.array([table_[x][buckets:] for x in langs])
    logp = np.log(counts / counts.sum(1, keepdims=True))
    return {"langs": langs, "logp": (logp - logp.mean(0)).T.astype(np.float32).copy(), "uses": scripts >= SCRIPT_SHARE * scripts.sum(1, keepdims=True)}


def word_scores(w: wh.Words, model: dict) -> tuple[np.ndarray, np.ndarray]:
    """Score of each word in each language, and its letters."""
    word, bucket = _features(w, len(model["logp"]))
    k = len(model["langs"])
    scores = np.stack([np.bincount(word, weights=model["logp"][bucket, i], minlength=len(w.h)) for i in range(k)], axis=1)
    scores -= scores.max(1, keepdims=True)
    scores = np.maximum(scores, -WORD_LIMIT)
    n, script = _letters(w)
    scores[n == 0] = 0
    some = script >= 0
    fits = model["uses"][:, script[some]].T
    fits |= ~fits.any(1, keepdims=True)
    scores[some] = np.where(fits, scores[some], -2 * WORD_LIMIT)
    return scores, n


def viterbi(scores: np.ndarray, bounds: np.ndarray, switch: float = SWITCH) -> np.ndarray:
    """Best language of each word; all texts step together, longest first."""
    n = np.diff(bounds)
    order = np.argsort(-n, kind="stable")
    first, length = bounds[:-1][order], n[order]
    label = np.zeros(len(scores), np.int16)
    if not len(scores):
        return label
    # jumped: the best path into (word, language) came from another language, that of source
    jumped = np.zeros(scores.shape, bool)
    source = np.zeros(len(scores), np.int16)
    alive = int((length > 0).sum())
    best = scores[first[:alive]].copy()
    ended = {}
    at = np.searchsorted(-length, -np.arange(int(length[0]) + 1), "left")  # texts longer than t
    for t in range(1, int(length[0])):
        now = int(at[t])
        if now < alive:
            best = best[:now]
            alive = now
        pos = first[:alive] + t
        top = best.argmax(1)
        peak = best[np.arange(alive), top] - switch
        jump = best < peak[:, None]
        jumped[pos] = jump
        source[pos] = top
        best = np.where(jump, peak[:, None], best) + scores[pos]
        best -= best.max(1, keepdims=True)
        if int(at[t + 1]) < alive if t + 1 < len(at) else True:
            for i in range(int(at[t + 1]) if t + 1 < len(at) else 0, alive):
                ended[i] = int(best[i].argmax())
    one = np.flatnonzero(length == 1)
    state = np.zeros(len(length), np.int64)
    state[one] = scores[first[one]].argmax(1)
    for i, s in ended.items():
        state[i] = s
    for t in range(int(length[0]) - 1, -1, -1):
        now = int(at[t])
        pos = first[:now] + t
        label[pos] = state[:now]
        if t:
            j = jumped[pos, state[:now]]
            state[:now] = np.where(j, source[pos], state[:now])
    return label


def _has_letter(text: str | None) -> bool:
    return bool(text) and any(c.isalpha() for c in text)


def label_texts(text: pa.Array, model: dict) -> tuple[list[str], np.ndarray, np.ndarray, np.ndarray]:
    """Language and score of each text, bounds of its words and their labels.

    Words are scored in pieces of PIECE bytes, so that only a few numbers a word are held at a time.
    """
    n_texts, k = len(text), len(model["langs"])
    scores, letters, counts, plain = [], [], [], []
    for i, j in wh.slices(text, PIECE):
        w = wh.words(text.slice(i, j - i), lower=True)
        counts.append(w.counts)
        ascii_letters = np.concatenate([[0], np.cumsum(_SCRIPT[:128][np.minimum(w.data, 127)] == 0)])
        plain.append(ascii_letters[w.offsets[1:]] > ascii_letters[w.offsets[:-1]])
        if k:
            s, n = word_scores(w, model)
            scores.append(s.astype(np.float32))
            letters.append(n)
    bounds = np.concatenate([[0], np.cumsum(np.concatenate(counts))]) if counts else np.zeros(1, np.int64)
    if not k:
        return ["und"] * n_texts, np.zeros(n_texts), bounds, np.zeros(int(bounds[-1]), np.int16)
    label = viterbi(np.concatenate(scores), bounds)
    doc = np.repeat(np.arange(n_texts), np.diff(bounds))
    mass = np.bincount(doc * k + label, weights=np.concatenate(letters), minlength=n_texts * k).reshape(n_texts, k)
    pred = [model["langs"][i] for i in mass.argmax(1)]
    score = mass.max(1) / np.maximum(mass.sum(1), 1)
    for i in np.flatnonzero(~np.concatenate(plain)):
        if not _has_letter(text[int(i)].as_py()):
            pred[i], score[i] = "und", 0.0
    return pred, score, bounds, label


def identify(docs: DataFrame, model: dict) -> DataFrame:
    """``docs`` with li_lang, li_score and li_spans (language, first and last word; one for each stretch)."""
    docs = without(docs, "li_lang", "li_score", "li_spans")
    shared = docs.sparkSession.sparkContext.broadcast(model)
    span = T.ArrayType(T.StructType([T.StructField("lang", T.StringType()), T.StructField("first", T.LongType()), T.StructField("last", T.LongType())]))
    schema = T.StructType(docs.schema.fields + [T.StructField("li_lang", T.StringType()), T.StructField("li_score", T.DoubleType()), T.StructField("li_spans", span)])
    names = docs.columns
    kind = pa.list_(pa.struct([("lang", pa.string()), ("first", pa.int64()), ("last", pa.int64())]))

    def emit(batches):
        for b in batches:
            text = b.column("text")
            for i, j in wh.slices(text, 4 << 20):  # texts step through Viterbi together
                part = text.slice(i, j - i)
                pred, score, bounds, label = label_texts(part, shared.value)
                if len(label) and shared.value["langs"]:
                    doc = np.repeat(np.arange(len(part)), np.diff(bounds))
                    new = np.flatnonzero(np.append(True, (label[1:] != label[:-1]) | (doc[1:] != doc[:-1])))
                    last = np.append(new[1:], len(label)) - 1
                    base = bounds[doc[new]]
                    flat = pa.StructArray.from_arrays([pa.array(np.array(shared.value["langs"], object)[label[new]], pa.string()), pa.array(new - base), pa.array(last - base)], ["lang", "first", "last"])
                    spans = pa.ListArray.from_arrays(pa.array(np.searchsorted(doc[new], np.arange(len(part) + 1)).astype(np.int32)), flat)
                else:
                    spans = pa.array([[]] * len(part), kind)
                yield pa.record_batch([*[b.column(c).slice(i, j - i) for c in names], pa.array(pred, pa.string()), score, spans.cast(kind)], names=[f.name for f in schema])

    return bounded_batches(docs).mapInArrow(emit, schema)


def op1_langid(spark, sf_dir) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "text", "lang")
    held_out = crc_mod(F.col("doc_id"), 4) == 2
    model = train(docs.filter(~held_out))
    out = identify(docs.select("doc_id", "text"), model)
    return out.select("doc_id", held_out.alias("held_out"), F.col("li_lang").alias("lang_pred"), F.col("li_score").alias("score"), F.size("li_spans").alias("n_spans"))
