"""Language-model scoring: hashed maximum-entropy model with a class-factored softmax down to the word.

Tokens are lower-cased words and one end for each text.  Words fall into nested classes of ``WAYS``: a tree with
a leaf for the end, for each of at most ``LOOKUP`` frequent words of ``OWN_COUNT`` occurrences or more, and for ``RARE``
groups of all rarer words.  Words are grouped by their last letters and length first, and inside a group the rarest
classes join first, so the tree grows with the corpus and frequent words have short paths.  A word's probability is the
product of the softmaxes on its path, ``P(class | history) P(class | class, history) ... P(word | class, history)``; each
adds to the log shares of the classes in the corpus the weights of hashed features of the history taken together with the
node: the word before, and at the first ``TOP`` nodes also the pair before and the word two back (skipping one).
A rare word has its smoothed share of its group as a last factor.

Corpus counts cover all training texts and stay distributed.  The weights have a row for every ``PER_ROW`` training
tokens, between ``MIN_ROWS`` and ``MAX_ROWS``.  They are trained by distributed gradient updates: in each of
``ROUNDS`` rounds every task runs mini-batches over its share of the texts from the common weights and tells its changes of
the rows it touched; a row moves by their mean, weighted by how often each task touched it.  A task is given ``REPLICA``
training tokens or more, so what all tell stays a fixed part of the input.  Rounds take
different texts, and together all of them.  Changes are summed by blocks of rows in streams, so no task and not
the driver holds more than one table of weights.  Weights depend on how texts are dealt to tasks, in the last digits of
a score.  Texts are scored in numpy batches; words without a leaf come from a join with the counts.

Edge cases: null text counts as empty and has the end alone; without training texts every count is 0 and a score
is that of the smoothed shares; ids may repeat or be null, for rows are told apart by a key of their own, and repeated rows score
alike; of words with equal counts at the limit those of lower hash have leaves; texts of any length are handled whole;
columns of any name pass through, but for those this operator makes itself; an empty table gives no rows.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from . import wordhash as wh
from .common import bounded_batches, crc_mod, frequent, fresh, table, without, written

#: Classes of a node.
WAYS = 16
#: Leaves that rare words share.
RARE = 192
#: Words with a leaf of their own, at most, and the count they need.
LOOKUP, OWN_COUNT = 1 << 16, 8
#: Training tokens for each row of weights, and bounds of the number of rows (powers of two).
PER_ROW, MIN_ROWS, MAX_ROWS = 32, 1 << 12, 1 << 18
#: Rows that travel together.
BLOCK = 64
ROUNDS = 2
#: Training tokens of a replica: smaller partitions are read by one task, for a replica tells its changes once.
REPLICA = 1 << 22
BATCH = 8192
#: Nodes from the root at which all features take part, and features at the nodes below.
TOP, BELOW = 2, 1
RATE = 0.2
END = np.uint64(0x51ED270B7A3C1F95)
_START = np.uint64(0x2545F4914F6CDD1D)


def _context(h: np.ndarray, first: np.ndarray) -> np.ndarray:
    """Feature hashes of each token's history, one column a token; ``first`` marks the first token of a text."""

    def before(x):
        out = np.concatenate([[_START], x[:-1]])
        out[first] = _START
        return out

    one = before(h)
    two = before(one)
    return np.stack([wh.mix(one), wh.mix(one * np.uint64(0x9E3779B97F4A7C15) + two), wh.mix(two ^ np.uint64(0xC2B2AE3D27D4EB4F))])


def _tokens(text: pa.Array) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Hashes and shapes of all tokens with the ends put in, text number of each, and where texts start."""
    w = wh.words(text, lower=True)
    n = len(w.bounds) - 1
    at = np.arange(len(w.h)) + w.doc()
    h = np.full(len(w.h) + n, END)
    shape = np.zeros(len(w.h) + n, np.int16)
    h[at] = w.h
    if len(w.h):
        tail = w.data[w.end - 1].astype(np.uint32) * 31 + w.data[np.maximum(w.end - 2, w.start)]
        shape[at] = (tail * np.uint32(2654435761) >> np.uint32(16)) % (RARE // 3) + (RARE // 3) * np.minimum((w.end - w.start) // 4, 2)
    counts = w.counts + 1
    first = np.zeros(len(h), bool)
    first[(np.cumsum(counts) - counts)] = True
    return h, shape, np.repeat(np.arange(n), counts), first


def vocabulary(train: DataFrame) -> DataFrame:
    """(w, shape, c): every training word by its hash, with its count."""

    def emit(batches):
        held: list[tuple[np.ndarray, np.ndarray, np.ndarray]] = []

        def merged():
            w, s, c = (np.concatenate(x) for x in zip(*held))
            u, at, inv = np.unique(w, return_index=True, return_inverse=True)
            return u, s[at], np.bincount(inv, weights=c, minlength=len(u)).astype(np.int64)

        for b in batches:
            text = b.column("text")
            for i, j in wh.slices(text):
                h, shape, _, _ = _tokens(text.slice(i, j - i))
                u, at, c = np.unique(h, return_index=True, return_counts=True)
                keep = u != END
                held.append((u[keep], shape[at][keep], c[keep]))
            if sum(len(x[0]) for x in held) > 1_500_000:
                held = [merged()]
                if len(held[0][0]) > 1_000_000:
                    yield batch(*held.pop())
        if held:
            yield batch(*merged())

    def batch(w, s, c):
        return pa.record_batch([w.view(np.int64), s.astype(np.int16), c.astype(np.int64)], names=["w", "shape", "c"])

    rows = bounded_batches(train).select("text").mapInArrow(emit, "w long, shape short, c long")
    return rows.groupBy("w", "shape").agg(F.sum("c").alias("c"))


def class_tree(weight: np.ndarray, group: np.ndarray, ways: int = WAYS) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Nested classes over leaves: (log shares of each node's classes; and for each leaf, from offsets, the nodes and classes of its path).

    Among the leaves of a group, and then among the groups, the ``ways`` lightest become one class until a single one
    is left; places without a class have no share.
    """
    n = len(weight)
    share: list[list[float]] = []
    parents, places = np.full(n, -1, np.int64).tolist(), [0] * n  # items: leaves, then nodes from n on

    def join(mass: list[float], item: list[int]) -> tuple[float, int]:
        """Mass and number of the class over items, given by rising mass."""
        light = [(0.0, -1)] * (-(len(item) - 1) % (ways - 1)) + list(zip(mass, item))
        made: list[tuple[float, int]] = []
        i = j = 0
        while len(light) - i + len(made) - j > 1:
            node, row = n + len(share), []
            for k in range(ways):
                if i < len(light) and (j >= len(made) or light[i][0] <= made[j][0]):
                    m, x = light[i]
                    i += 1
                else:
                    m, x = made[j]
                    j += 1
                if x >= 0:
                    parents[x], places[x] = node, k
                row.append(m)
            share.append(row)
            parents.append(-1)
            places.append(0)
            made.append((sum(row), node))
        return made[j] if j < len(made) else light[i]

    order = np.lexsort((weight, group))
    cuts = np.flatnonzero(np.append(True, np.diff(group[order]) != 0)).tolist() + [n]
    tops = sorted(join(weight[order[a:b]].tolist(), order[a:b].tolist()) for a, b in zip(cuts[:-1], cuts[1:]))
    join([m for m, _ in tops], [x for _, x in tops])
    rows = np.array(share)
    with np.errstate(divide="ignore"):
        bias = np.where(rows > 0, np.log(rows / rows.sum(1, keepdims=True)), -40.0).astype(np.float32)
    up, at_place = np.array(parents), np.array(places, np.int8)
    steps, live, now = [], np.arange(n), np.arange(n)
    while len(live):
        keep = up[now] >= 0
        live, now = live[keep], now[keep]
        steps.append((live, up[now] - n, at_place[now]))
        now = up[now]
    leaf, node, place = (np.concatenate(x) for x in zip(*steps))
    order = np.argsort(leaf, kind="stable")
    return bias, np.searchsorted(leaf[order], np.arange(n + 1)).astype(np.int64), node[order].astype(np.int32), place[order]


class Lexicon:
    """Counts of the frequent words, the leaves and paths of all tokens, and the room of each rare group."""

    def __init__(self, words, counts, shapes, n_texts: int, total: int, distinct: int, rare: np.ndarray) -> None:
        order = np.argsort(words)
        self.words, self.counts = words[order], counts[order]
        self.n_texts, self.tokens, self.types = n_texts, total + n_texts, distinct + (n_texts > 0)
        weight = np.concatenate([[n_texts], rare[0], self.counts]) + 0.5
        self.bias, self.off, self.node, self.place = class_tree(weight, np.concatenate([[0], 1 + np.arange(RARE), 1 + shapes[order]]))
        self.salt = wh.mix(np.arange(1, len(self.bias) + 1, dtype=np.uint64) * np.uint64(0x9E3779B97F4A7C15))
        self.room = np.log10(rare[0] + 0.5 * (rare[1] + 1))
        self.log_room = np.log10(self.tokens + 0.5 * (self.types + 1))
        self.rows = MIN_ROWS
        while self.rows < MAX_ROWS and self.rows * PER_ROW < self.tokens:
            self.rows *= 2

    def find(self, h: np.ndarray, shape: np.ndarray):
        """Leaf and count of each token (count -1 where only the join knows).  Leaves: the end, rare groups, words."""
        leaf = 1 + shape.astype(np.int64)
        count = np.full(len(h), -1, np.int64)
        if len(self.words):
            at = np.minimum(np.searchsorted(self.words, h), len(self.words) - 1)
            hit = self.words[at] == h
            leaf[hit], count[hit] = 1 + RARE + at[hit], self.counts[at[hit]]
        end = h == END
        leaf[end], count[end] = 0, self.n_texts
        return leaf, count

    def steps(self, leaf: np.ndarray, context: np.ndarray):
        """The softmaxes on the paths of some tokens, those of the first TOP nodes and the others: token number, node, place and weight rows."""
        n = self.off[leaf + 1] - self.off[leaf]
        owner = np.repeat(np.arange(len(leaf)), n)
        left = np.repeat(np.cumsum(n), n) - np.arange(len(owner))  # nodes from here to the root, itself included
        at = np.repeat(self.off[leaf + 1], n) - left
        for part, features in ((left <= TOP, len(context)), (left > TOP, BELOW)):
            own, node = owner[part], self.node[at[part]]
            rows = (context[:features].take(own, axis=1) ^ self.salt.take(node)) * np.uint64(0xD1342543DE82EF95) >> np.uint64(64 - self.rows.bit_length() + 1)
            yield own, node, self.place[at[part]], rows.astype(np.int32)


def lexicon(counts: DataFrame, n_texts: int, lookup: int = LOOKUP) -> tuple[Lexicon, DataFrame]:
    """The lexicon, and the counts of the words without a leaf.  counts: (w, shape, c), written."""
    often = (F.col("c") >= OWN_COUNT) & frequent(counts.filter(F.col("c") >= OWN_COUNT), "w", "c", lookup)
    top = counts.filter(often).toPandas()
    rest = counts.filter(~often)
    rare = np.zeros((2, RARE))
    for r in rest.groupBy("shape").agg(F.sum("c").alias("t"), F.count(F.lit(1)).alias("k")).collect():
        rare[:, r["shape"]] = r["t"], r["k"]
    words, n = top["w"].to_numpy(np.int64).view(np.uint64), top["c"].to_numpy(np.int64)
    return Lexicon(words, n, top["shape"].to_numpy(np.int64), n_texts, int(n.sum() + rare[0].sum()), int(len(n) + rare[1].sum()), rare), rest.select("w", "c")


_ONES = np.ones(WAYS, np.float32)


def _softmax(lex: Lexicon, weights: np.ndarray, node: np.ndarray, rows: np.ndarray) -> np.ndarray:
    z = lex.bias.take(node, axis=0)
    more = np.empty_like(z)
    for at in rows:
        z += weights.take(at, axis=0, out=more, mode="clip")
    np.exp(z, out=z)  # shares are at most 1 and steps of the weights bounded, so nothing overflows
    z *= np.reciprocal(z @ _ONES)[:, None]
    return z


def _put(table: np.ndarray, at: np.ndarray, rows: np.ndarray) -> None:
    """table[at] = rows, each row as one item, which numpy copies several times faster than its numbers."""
    whole = f"V{rows.itemsize * rows.shape[1]}"
    table.view(whole)[at, 0] = rows.view(whole)[:, 0]


#: Members of a run that _run_sums adds one after the other; the sums of longer runs are taken by runs.
SHORT = 6


def _run_sums(g: np.ndarray, owner: np.ndarray, head: np.ndarray, n: np.ndarray) -> np.ndarray:
    """Sums of the rows of g that ``owner`` names, by runs that start at ``head`` and have ``n`` members."""
    sums = g.take(owner.take(head), axis=0)
    long = n > SHORT
    some = np.flatnonzero((n > 1) & ~long)
    for k in range(1, SHORT):
        some = some[n[some] > k]
        if not len(some):
            break
        sums[some] += g.take(owner.take(head[some] + k), axis=0)
    some = np.flatnonzero(long)
    if len(some):
        start = np.cumsum(n[some]) - n[some]
        member = np.arange(start[-1] + n[some[-1]]) + np.repeat(head[some] - start, n[some])
        sums[some] = np.add.reduceat(g.take(owner.take(member), axis=0), start, axis=0)
    return sums


def _step(lex: Lexicon, weights, squares, seen, node, place, rows) -> None:
    """One mini-batch of gradient ascent with per-weight rates, in place."""
    if not len(node):
        return
    g = _softmax(lex, weights, node, rows)
    np.negative(g, out=g)
    g.reshape(-1)[np.arange(0, g.size, WAYS) + place] += 1
    flat = rows.ravel()
    order = np.argsort(flat.astype(np.uint16), kind="stable")  # two passes of 16 bits sort by radix
    order = order[np.argsort((flat >> 16).astype(np.int16).take(order), kind="stable")]
    keys = flat.take(order)
    head = np.flatnonzero(np.append(True, keys[1:] != keys[:-1]))
    n, at = np.diff(np.append(head, len(keys))), keys.take(head).astype(np.int64)
    owner = order if len(rows) == 1 else np.tile(np.arange(len(node)), len(rows)).take(order)
    sums = _run_sums(g, owner, head, n)
    sums *= (1 / np.sqrt(n)).astype(np.float32)[:, None]
    norm = squares.take(at, axis=0)
    norm += sums * sums
    _put(squares, at, norm)
    norm += 1
    sums *= RATE
    sums /= np.sqrt(norm, out=norm)
    sums += weights.take(at, axis=0)
    _put(weights, at, sums)
    seen[at] += n


def learn(lex: Lexicon, weights, squares, seen, h, shape, first) -> None:
    """Mini-batches over consecutive tokens, in place."""
    leaf, _ = lex.find(h, shape)
    context = _context(h, first)
    for k in range(0, len(h), BATCH):
        for _, node, place, rows in lex.steps(leaf[k : k + BATCH], context[:, k : k + BATCH]):
            _step(lex, weights, squares, seen, node, place, rows)


def log_probability(lex: Lexicon, weights, h, first, leaf) -> np.ndarray:
    """log10 of the model's probability of each token's leaf."""
    context = _context(h, first)
    out = np.empty(len(h))
    for k in range(0, len(h), BATCH):
        own = leaf[k : k + BATCH]
        total = np.zeros(len(own))
        for owner, node, place, rows in lex.steps(own, context[:, k : k + BATCH]):
            p = _softmax(lex, weights, node, rows)[np.arange(len(node)), place]
            total += np.bincount(owner, weights=np.log10(np.maximum(p, 1e-30)), minlength=len(own))
        out[k : k + BATCH] = total
    return out


def train_round(docs: DataFrame, lex_shared, weights: np.ndarray) -> np.ndarray:
    """Weights after one round: each row moves by the mean of the tasks' changes, weighted by their touches."""
    size = len(weights)
    shared = docs.sparkSession.sparkContext.broadcast(weights)

    def emit(batches):
        lex, own = lex_shared.value, shared.value.copy()
        squares, seen = np.zeros_like(own), np.zeros(size, np.float32)
        for batch in batches:
            text = batch.column("text")
            for i, j in wh.slices(text, 1 << 20):
                h, shape, _, first = _tokens(text.slice(i, j - i))
                learn(lex, own, squares, seen, h, shape, first)
        change = (own - shared.value).astype(np.float16).reshape(-1, BLOCK, WAYS)
        times = seen.reshape(-1, BLOCK)
        some = np.flatnonzero(times.any(1))
        for at in range(0, len(some), 256):
            k = some[at : at + 256]
            yield pa.record_batch([pa.array(k.astype(np.int32)), pa.array([x.tobytes() for x in change[k]], pa.binary()), pa.array([x.tobytes() for x in times[k]], pa.binary())], names=["block", "change", "times"])

    def merge(batches):
        sums: dict[int, list] = {}
        for b in batches:
            for k, c, t in zip(b.column("block").to_pylist(), b.column("change"), b.column("times")):
                n = np.frombuffer(t.as_buffer(), np.float32)[:, None]
                moved = np.frombuffer(c.as_buffer(), np.float16).reshape(BLOCK, WAYS) * n
                if k in sums:
                    sums[k][0] += moved
                    sums[k][1] += n
                else:
                    sums[k] = [moved.astype(np.float64), n.astype(np.float64)]
        mean = [(s / np.maximum(n, 1)).astype(np.float32).tobytes() for s, n in sums.values()]
        yield pa.record_batch([pa.array(list(sums), pa.int32()), pa.array(mean, pa.binary())], names=["block", "mean"])

    replicas = max(1, -(-lex_shared.value.tokens // REPLICA))
    parts = bounded_batches(docs).select("text").coalesce(replicas).mapInArrow(emit, "block int, change binary, times binary")
    out = weights.copy()
    for r in parts.repartition("block").mapInArrow(merge, "block int, mean binary").toLocalIterator():
        out[r["block"] * BLOCK : (r["block"] + 1) * BLOCK] += np.frombuffer(r["mean"], np.float32).reshape(BLOCK, WAYS)
    return out


def train(docs: DataFrame, lex_shared, rounds: int = ROUNDS) -> np.ndarray:
    """Weights after gradient rounds over all texts, from none."""
    weights = np.zeros((lex_shared.value.rows, WAYS), np.float32)
    for r in range(rounds):
        weights = train_round(docs.filter(F.pmod(F.xxhash64("text"), F.lit(rounds)) == r), lex_shared, weights)
    return weights


def _pairs(d: np.ndarray, w: np.ndarray):
    """Distinct (text, word) pairs in order, and how often each occurs."""
    order = np.lexsort((w, d))
    d, w = d[order], w[order]
    head = np.flatnonzero(np.append(True, (d[1:] != d[:-1]) | (w[1:] != w[:-1]))) if len(d) else np.zeros(0, np.int64)
    return (d[head], w[head]), np.diff(np.append(head, len(d)))


OUTPUTS = ("lm_n_tokens", "lm_n_known", "lm_train_tokens", "lm_base", "lm_score")


def score(docs: DataFrame, train_docs: DataFrame, lookup: int = LOOKUP) -> DataFrame:
    """``docs`` (text and any others) with lm_n_tokens, lm_n_known, lm_train_tokens, lm_base and lm_score (log10)."""
    sc = docs.sparkSession.sparkContext
    counts = written(vocabulary(train_docs), "words")
    lex, rest_counts = lexicon(counts, train_docs.count(), lookup)
    lex_shared = sc.broadcast(lex)
    model = sc.broadcast(train(train_docs, lex_shared))
    docs = without(docs, *OUTPUTS)
    names = [c for c in docs.columns if c != "text"]
    own = [f for f in docs.schema.fields if f.name != "text"]
    tokens_, known_, base_, score_, rare_, row_, r_, w_, more_, mk_ = fresh(docs, "n_tokens", "n_known", "base", "score", "rare", "row", "r", "w", "more", "more_known")

    def emit(batches):
        lx, weights = lex_shared.value, model.value
        for b in batches:
            text = b.column("text")
            for i, j in wh.slices(text, 2 << 20):
                h, shape, doc, first = _tokens(text.slice(i, j - i))
                n = j - i
                leaf, count = lx.find(h, shape)
                logp = log_probability(lx, weights, h, first, leaf)
                sure = count >= 0
                logp[~sure] -= lx.room[leaf[~sure] - 1]
                value = np.where(sure, np.log10(np.maximum(count, 0) + 0.5), 0.0)
                sums = lambda x: np.bincount(doc, weights=x, minlength=n)
                tokens = np.bincount(doc, minlength=n)
                rest = np.flatnonzero(~sure)
                key, tf = _pairs(doc[rest], h[rest])
                at = np.searchsorted(key[0], np.arange(n + 1)).astype(np.int32)
                rare = pa.ListArray.from_arrays(pa.array(at), pa.StructArray.from_arrays([pa.array(key[1].view(np.int64)), pa.array(tf.astype(np.int32))], ["w", "tf"]))
                yield pa.record_batch([*[b.column(c).slice(i, n) for c in names], pa.array(tokens, pa.int64()), pa.array(sums(sure & (count > 0)).astype(np.int64)), sums(value) - tokens * lx.log_room, sums(logp), rare], names=[*names, tokens_, known_, base_, score_, rare_])

    schema = T.StructType([*own, *[T.StructField(c, k) for c, k in ((tokens_, T.LongType()), (known_, T.LongType()), (base_, T.DoubleType()), (score_, T.DoubleType()))], T.StructField(rare_, T.ArrayType(T.StructType([T.StructField("w", T.LongType()), T.StructField("tf", T.IntegerType())])))])
    scored = bounded_batches(docs).select(*[F.col(f"`{c}`") for c in names], "text").mapInArrow(emit, schema)
    scored = written(scored.withColumn(row_, F.monotonically_increasing_id()), "scored")
    rare = scored.select(F.col(row_).alias("row"), F.explode(rare_).alias("r")).select("row", "r.w", "r.tf")
    rare = rare.join(rest_counts, "w", "left").groupBy("row").agg(F.sum(F.col("tf") * F.log10(F.coalesce("c", F.lit(0)) + 0.5)).alias(more_), F.sum(F.when(F.col("c") > 0, F.col("tf")).otherwise(0)).alias(mk_))
    rare = rare.withColumnRenamed("row", r_)
    out = scored.join(rare, F.col(row_) == F.col(r_), "left").withColumn(more_, F.coalesce(more_, F.lit(0.0)))
    return out.select(
        *[F.col(f"`{c}`") for c in names], F.col(tokens_).alias("lm_n_tokens"), (F.col(known_) + F.coalesce(mk_, F.lit(0))).alias("lm_n_known"), F.lit(int(lex.tokens)).cast("long").alias("lm_train_tokens"),
        (F.col(base_) + F.col(more_)).alias("lm_base"), (F.col(score_) + F.col(more_)).alias("lm_score"),
    )


def op7_lm_score(spark, sf_dir) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    held_out = crc_mod(F.col("doc_id"), 5) == 1
    out = score(docs.withColumn("held_out", held_out), docs.filter(~held_out))
    return out.select("doc_id", "held_out", F.col("lm_n_tokens").alias("n_tokens"), F.col("lm_n_known").alias("n_known"), F.col("lm_train_tokens").alias("train_tokens"), F.col("lm_base").alias("base_score"), F.col("lm_score").alias("score"))
