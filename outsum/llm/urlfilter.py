"""URL filtering: rules first, then host word segmentation and multinomial naive Bayes.

Host labels are split at non-letters, and each concatenated piece is split into words by Viterbi
over a unigram model: a lexicon word costs ``-log p``, a stretch outside the lexicon costs a fixed
price a letter.  The lexicon holds the words that stand alone in the URLs themselves, path words and the pieces of hyphenated host
labels, with their counts over all pages (``LEXICON`` words at most, the most frequent of ``MIN_COUNT`` and more), and on top the fixed
everyday and unwanted words with pseudo-counts, for a small table has few words.  Segmented host words and path words are the
tokens of a multinomial naive Bayes with two classes.  No page carries a label, so it learns from weak ones: a URL counts as unwanted
when its segmented host holds a word of the fixed list ``UNWANTED``; from those the model picks up
the words and paths that go with them.  Verdicts of the rules are not labels, for they name sites and paths and not words: as labels they
would spread a block from one path of a domain to every site with a like path.  Token counts come from all pages by a grouped sum over
``BUCKETS`` hashed tokens, so the model has a fixed size.

Edge cases: a null URL or one without ``://`` has an empty host and path and is judged by the prior
alone; of splits of equal cost the one with the unknown stretch, and then the longer last word counts; a probability of exactly the
threshold allows; an empty table trains on nothing and returns no rows; repeated rows are judged alike; long URLs are handled whole, in
time linear in their length; other columns pass through, but for uf_host, uf_path, uf_rule, uf_p_unwanted and uf_verdict, which are replaced.
"""

from __future__ import annotations

import math
import re
from functools import lru_cache

import numpy as np
import pandas as pd
import xxhash
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import frequent, table, without

#: Fixed values: (rule, host, path, verdict).
RULES = (
    ("com/en/", "com", "/en/", "block"),
    ("example.com/en/7", "example.com", "/en/7", "allow"),
    ("net/de/", "net", "/de/", "allow"),
    ("example.net/de/8", "example.net", "/de/8", "block"),
    ("org/es/", "org", "/es/", "block"),
)
#: Words whose presence in a host marks a weakly labelled unwanted URL.
UNWANTED = frozenset("adult porn sex xxx casino poker bet betting slots jackpot gamble pills pharmacy viagra cialis spam farm escort dating warez crack torrent loan payday malware phish".split())
#: Everyday words of host names, so that concatenations can be split.
EVERYDAY = frozenset("cheap free best online win club shop store buy news blog mail home web site live game games play top new my the and for world info data cloud tech media travel food health sport sports music video photo book books school science market bank money card cards credit insurance hotel house car cars auto review reviews forum wiki help support mobile app apps city local daily today weather art design job jobs work love life kids fashion beauty garden pet pets movie movies film radio tv press post times report guide learn code dev open source project group team company global net page link".split())
BUCKETS = 1 << 16
#: Price of a letter outside the lexicon, and of a word that the lexicon lacks (natural logs).
LETTER_COST, WORD_COST = 3.2, 6.0
MAX_WORD = 24
#: Counted words of the lexicon, at most, the count they need, and pseudo-counts of fixed words of five letters.
LEXICON, MIN_COUNT, SEED_COUNT = 1 << 16, 3, 100.0
THRESHOLD = 0.5


def host_path(url: Column) -> tuple[Column, Column]:
    host = F.regexp_extract(url, r"^(?s:.*?)://([^/?#]*)", 1)
    host = F.translate(host, "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")
    path = F.regexp_extract(url, r"^(?s:.*?)://[^/?#]*([^?#]*)", 1)
    return F.coalesce(host, F.lit("")), F.coalesce(path, F.lit(""))


def rule_of(host: Column, path: Column) -> tuple[Column, Column]:
    """The longest rule that fits, and its verdict; null where none fits."""
    rule = verdict = F.lit(None).cast("string")
    for r, h, p, v in sorted(RULES, key=lambda x: (len(x[0]), x[0])):
        fits = ((host == h) | host.endswith("." + h)) & path.startswith(p)
        rule, verdict = F.when(fits, r).otherwise(rule), F.when(fits, v).otherwise(verdict)
    return rule, verdict


def word_counts(urls: DataFrame, limit: int | None = None) -> dict[str, int]:
    """Counts of the words that stand alone in (host, path): at most ``limit`` of them."""
    path = F.regexp_extract_all(F.lower("path"), F.lit(r"\p{L}{2,24}"), F.lit(0))
    labels = F.filter(F.split("host", r"\."), lambda x: x.contains("-"))
    host = F.regexp_extract_all(F.array_join(labels, "."), F.lit(r"\p{L}{2,24}"), F.lit(0))
    words = urls.select(F.explode(F.concat(path, host)).alias("w")).groupBy("w").agg(F.count(F.lit(1)).alias("n")).filter(F.col("n") >= MIN_COUNT)
    return {r["w"]: r["n"] for r in words.filter(frequent(words, "w", "n", LEXICON if limit is None else limit)).collect()}


def lexicon(counts: dict[str, int] | None = None) -> dict[str, float]:
    """Unigram costs of counted words, and of the fixed ones with pseudo-counts by length."""
    weight = {w: float(n) for w, n in (counts or {}).items()}
    for w in EVERYDAY | UNWANTED:
        weight[w] = weight.get(w, 0.0) + SEED_COUNT / (1 + abs(len(w) - 5))
    total = sum(weight.values())
    return {w: -math.log(x / total) for w, x in weight.items()}


def segment(piece: str, words: dict[str, float]) -> list[str]:
    """Cheapest split of a run of letters into lexicon words and unknown stretches."""
    n = len(piece)
    best, back = [0.0] + [math.inf] * n, [0] * (n + 1)
    # an unknown stretch pays WORD_COST once and LETTER_COST for each letter, so track its open cost
    stretch, opened = [math.inf] * (n + 1), [0] * (n + 1)
    for i in range(1, n + 1):
        fresh, grown = best[i - 1] + WORD_COST, stretch[i - 1]
        stretch[i], opened[i] = (fresh + LETTER_COST, i - 1) if fresh <= grown else (grown + LETTER_COST, opened[i - 1])
        best[i], back[i] = stretch[i], opened[i]
        for j in range(max(0, i - MAX_WORD), i):
            cost = words.get(piece[j:i])
            if cost is not None and best[j] + cost < best[i]:
                best[i], back[i] = best[j] + cost, j
    out, i = [], n
    while i:
        out.append(piece[back[i] : i])
        i = back[i]
    return out[::-1]


_LETTERS = re.compile(r"[^\W\d_]+|\d+")


class Segmenter:
    """Host words by a lexicon, kept for hosts that come again."""

    def __init__(self, words: dict[str, float]) -> None:
        self.words = words
        self.host_words = lru_cache(100_000)(self._host_words)

    def __reduce__(self):
        return Segmenter, (self.words,)

    def _host_words(self, host: str) -> tuple[str, ...]:
        return tuple(w for piece in _LETTERS.findall(host) for w in (segment(piece, self.words) if not piece.isdigit() else ["0"]))

    def tokens(self, host: str, path: str) -> list[str]:
        return ["h:" + w for w in self.host_words(host)] + ["p:" + ("0" * len(w) if w.isdigit() else w.lower()) for w in _LETTERS.findall(path)]

    def weak_label(self, host: str) -> int:
        return int(any(w in UNWANTED for w in self.host_words(host)))


@lru_cache(200_000)
def bucket(token: str) -> int:
    return xxhash.xxh32_intdigest(token) % BUCKETS


def train(urls: DataFrame) -> dict:
    """Segmenter, class sizes and per-bucket log odds from all rows of (host, path); at most 2 * BUCKETS sums."""
    splitter = Segmenter(lexicon(word_counts(urls)))
    shared = urls.sparkSession.sparkContext.broadcast(splitter)

    def count(batches):
        own = shared.value
        tokens, rows = np.zeros((2, BUCKETS), np.int64), np.zeros(2, np.int64)
        for b in batches:
            for h, p in zip(b["host"], b["path"]):
                y = own.weak_label(h)
                rows[y] += 1
                for t in own.tokens(h, p):
                    tokens[y, bucket(t)] += 1
        y, k = np.nonzero(tokens)
        yield pd.DataFrame({"y": np.concatenate([y, [0, 1]]), "k": np.concatenate([k, [-1, -1]]), "n": np.concatenate([tokens[y, k], rows])})

    sums = urls.select("host", "path").mapInPandas(count, "y int, k int, n long").groupBy("y", "k").agg(F.sum("n").alias("n")).toPandas()
    rows, tokens = np.zeros(2), np.zeros((2, BUCKETS))
    for y, k, n in zip(sums["y"], sums["k"], sums["n"]):
        if k < 0:
            rows[y] += n
        else:
            tokens[y, k] = n
    seen = max(1, int((tokens.sum(0) > 0).sum()))
    like = np.log(tokens + 0.5) - np.log(tokens.sum(1, keepdims=True) + 0.5 * seen)
    return {"splitter": splitter, "prior": float(np.log(rows[1] + 1) - np.log(rows[0] + 1)), "odds": (like[1] - like[0]).astype(np.float32)}


def judge(host: str, path: str, model: dict) -> float:
    """Probability that the URL is unwanted."""
    z = model["prior"] + float(sum(model["odds"][bucket(t)] for t in model["splitter"].tokens(host, path)))
    return 1 / (1 + math.exp(-max(-60.0, min(60.0, z))))


def filter_urls(pages: DataFrame, url_col: str = "url", threshold: float = THRESHOLD) -> DataFrame:
    """``pages`` with uf_host, uf_path, uf_rule, uf_p_unwanted and uf_verdict."""
    pages = without(pages, "uf_host", "uf_path", "uf_rule", "uf_p_unwanted", "uf_verdict")
    host, path = host_path(F.col(url_col))
    parsed = pages.withColumns({"uf_host": host, "uf_path": path})
    model = train(parsed.select(F.col("uf_host").alias("host"), F.col("uf_path").alias("path")))
    shared = pages.sparkSession.sparkContext.broadcast(model)  # two floats a bucket at most

    @F.pandas_udf("double")
    def unwanted(h: pd.Series, p: pd.Series) -> pd.Series:
        return pd.Series([judge(x, y, shared.value) for x, y in zip(h, p)], dtype="float64")

    rule, verdict = rule_of(F.col("uf_host"), F.col("uf_path"))
    out = parsed.withColumns({"uf_rule": rule, "uf_p_unwanted": unwanted("uf_host", "uf_path")})
    return out.withColumn("uf_verdict", F.coalesce(verdict, F.when(F.col("uf_p_unwanted") > threshold, "block").otherwise("allow")))


def op10_url_filter(spark, sf_dir) -> DataFrame:
    out = filter_urls(table(spark, sf_dir, "pages").select("page_id", "url"))
    return out.select("page_id", F.col("uf_host").alias("host"), F.col("uf_path").alias("path"), F.col("uf_rule").alias("rule"), F.col("uf_verdict").alias("verdict"), F.col("uf_p_unwanted").alias("p_unwanted"))
