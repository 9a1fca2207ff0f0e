"""Personal data: exact base patterns, and a semi-Markov conditional random field that adds spans.

Base spans (email, ip, card, phone) come from linear-time scanners that find what the contract's
patterns find.  Around digits, ``@``, ``=`` and their neighbours the text is cut into islands of
tokens; base spans split islands.  In an island the semi-Markov model scores whole candidate spans
of up to ``MAX_TOKENS`` tokens by features of the whole span (digit count, separators, shape, mixed
case, repeated symbols, the words before it), and a dynamic programme over segment ends chooses
boundaries and types together.  Added spans never touch base ones.

The weights are trained here by gradient steps on the conditional likelihood (forward-backward over
segments): on islands of a bounded, hash-ordered sample of the corpus (``SAMPLE`` documents), labelled
by the base scanners and a few secret formats, and on generated rewritings of the same formats and
generated harmless numbers (``_generated``), with a fixed seed.

Edge cases: null text counts as empty; no digits, ``@`` or ``=`` means no spans; texts of any length are
scanned once, islands have any length and are scored ``ISLAND`` tokens at a time; a token over ``LONG`` characters, or one with
quoted names and values, is cut into the pieces between its delimiters, none of which is shortened; of segmentations of equal score the
one that leaves more outside and then the first kind counts; rows are independent, so ids and repeated rows do not matter; other
columns pass through, but for pi_base and pi_spans, which are replaced; an empty corpus trains on the generated examples alone.
"""

from __future__ import annotations

import random
import re
from bisect import bisect_left

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import bounded_batches, fresh, table, without

#: Kinds in order.
KINDS = ("email", "ip", "card", "phone", "secret")
MAX_TOKENS = 5
ISLAND = 60
LONG = 400
SAMPLE = 2000
#: Margin by which an added span must beat leaving its tokens alone, in log odds.
MARGIN = 1.0

_DOMAIN = re.compile(r"[A-Za-z0-9-]+(?:\.[A-Za-z0-9-]+)+")
_LOCAL = frozenset("ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789._%+-")
_DOTTED = re.compile(r"[0-9]+(?:\.[0-9]+)+")
_CARD = re.compile(r"[0-9](?:[\x20-]?[0-9])+")
_PHONE = re.compile(r"\+[0-9][\x20().0-9-]+[0-9]")
_ANY = re.compile(r"[0-9@=]")


def emails(text: str) -> list[tuple[int, int]]:
    out, end, at = [], 0, text.find("@")
    while at >= 0:
        lo = at
        while lo > end and text[lo - 1] in _LOCAL:
            lo -= 1
        if lo < at and (m := _DOMAIN.match(text, at + 1)):
            out.append((lo, m.end()))
            end = m.end()
        at = text.find("@", max(at + 1, end))
    return out


def ips(text: str) -> list[tuple[int, int]]:
    out = []
    for m in _DOTTED.finditer(text):
        parts, at = m.group().split("."), m.start()
        for i in range(0, len(parts) - 3, 4):
            lo = at + sum(len(p) + 1 for p in parts[:i]) if i else at
            four = parts[i : i + 4]
            if all(len(p.lstrip("0")) <= 3 and int(p.lstrip("0") or 0) <= 255 for p in four):
                out.append((lo, lo + sum(map(len, four)) + 3))
    return out


def luhn(digits: str) -> bool:
    total = 0
    for i, c in enumerate(reversed(digits)):
        d = ord(c) - 48
        total += d if i % 2 == 0 else (2 * d if d < 5 else 2 * d - 9)
    return total % 10 == 0


def cards(text: str) -> list[tuple[int, int]]:
    out = []
    for m in _CARD.finditer(text):
        if m.end() - m.start() >= 12:
            digits = m.group().replace(" ", "").replace("-", "")
            if 12 <= len(digits) <= 19 and luhn(digits):
                out.append(m.span())
    return out


def phones(text: str) -> list[tuple[int, int]]:
    if "+" not in text:
        return []
    return [m.span() for m in _PHONE.finditer(text) if 9 <= sum(map(str.isdigit, m.group())) <= 15]


def base_spans(text: str) -> list[tuple[int, int, int]]:
    """(start, kind number, end), by start and then kind."""
    found = [(s, 0, e) for s, e in emails(text)] if "@" in text else []
    found += [(s, 1, e) for s, e in ips(text)] + [(s, 2, e) for s, e in cards(text)] + [(s, 3, e) for s, e in phones(text)]
    return sorted(found)


# --- the semi-Markov model -----------------------------------------------------------------------

_TOKEN = re.compile(r"[^\x20\x09-\x0D]+")
_SPACE = " \t\n\v\f\r"
#: Pieces of a token that is long or holds quoted names or values: between the delimiters of JSON and markup, in one with URLs between those of URLs too.
_PIECE, _URL_PIECE = re.compile(r"[^\"'`,;:{}\[\]()<>|\\]+"), re.compile(r"[^\"'`,;:{}\[\]()<>|\\/?&#]+")
#: Words that announce a kind.
CUES = {
    "email": "mail email e-mail contact write".split(),
    "ip": "ip host server address from".split(),
    "card": "card visa credit debit payment mastercard".split(),
    "phone": "phone tel call fax mobile cell telephone".split(),
    "secret": "password passwd pwd token secret key apikey api_key credential auth bearer access".split(),
}
_CUE = {w: k for k, words in CUES.items() for w in words}
_SECRET = re.compile(r"\bAKIA[0-9A-Z]{16}\b|(?<=password=)[0-9A-Za-z]{8,}|(?<=token = \")[0-9a-f]{32,}(?=\")")
_TRIM = " \t\n\v\f\r.,;:!?\"'()[]<>{}#*%&$|"


def trimmed(text: str, lo: int, hi: int) -> tuple[int, int]:
    """Span without outer punctuation and, before a secret, without its ``name=``."""
    eq = text.find("=", lo, hi)
    if 0 <= eq < hi - 1 and text[lo:eq].strip(_TRIM).lower() in _CUE:
        lo = eq + 1
    while lo < hi and text[lo] in _TRIM and not (text[lo] == "(" and ")" in text[lo:hi]):
        lo += 1
    while hi > lo and text[hi - 1] in _TRIM:
        hi -= 1
    return lo, hi


def span_features(text: str, lo: int, hi: int, n_tokens: int, before: tuple[str, ...]) -> list[str]:
    a, b = trimmed(text, lo, hi)
    s = text[a:b]
    if not s:
        return ["empty"]
    digits, upper, lower = sum(c.isdigit() for c in s), sum("A" <= c <= "Z" for c in s), sum("a" <= c <= "z" for c in s)
    f = [f"tokens{n_tokens}", f"digits{min(digits, 20)}", f"length{min(len(s).bit_length(), 7)}"]
    other = {c for c in s if not c.isalnum()}
    f.append("seps" + "".join(sorted(other & set("@.-()+ /:_="))))
    if other - set("@.-()+ /:_=%"):
        f.append("odd")
    alnum = s.isalnum() and s.isascii()
    if alnum and digits:
        kind = "digits" if digits == len(s) else "hex" if all(c in "0123456789abcdef" for c in s) else "upper" if not lower else "lower" if not upper else "mixed"
        f += [f"solid-{kind}", f"solid-{kind}-{min(len(s) // 4, 10)}"]
        swaps = sum(x.isdigit() != y.isdigit() for x, y in zip(s, s[1:]))
        f.append(f"swaps{min(swaps, 6)}")
    if not upper and not lower and digits:
        groups = re.split(r"[^0-9]+", s.strip("()+ "))
        shape = "-".join(str(min(len(g), 5)) for g in groups)
        f += [f"groups{min(len(groups), 6)}", f"shape{shape}" if len(groups) < 6 else "shape-many"]
        if digits >= 12:
            f.append("luhn" if luhn("".join(c for c in s if c.isdigit() and c.isascii()) or "1") else "no-luhn")
    if "@" in s or re.search(r"[\[(]at[\])]| at ", s):
        f.append("at-sign" if "@" in s else "at-word")
        f.append("dotted-end" if re.search(r"(?:\.| dot |\[dot\])[A-Za-z]{2,6}$", s) else "bare-end")
    if s[0] == "+":
        f.append("plus")
    if a > lo and text[lo:a].rstrip("=").strip(_TRIM).lower() in _CUE:
        f.append("cue-" + _CUE[text[lo:a].rstrip("=").strip(_TRIM).lower()])
    for w in before:
        if w in _CUE:
            f.append("cue-" + _CUE[w])
    if not digits and "@" not in s:
        f.append("no-digit")
    first = text[lo:hi].split()
    if first and (not any(c.isdigit() or c in "@+([" for c in first[0])) and n_tokens > 1:
        f.append("wordy-start")
    if first and not any(c.isdigit() or c in "@" for c in first[-1]) and n_tokens > 1:
        f.append("wordy-end")
    return f


#: A token like ``{"name":"value"``: quotes next to a delimiter inside it.
_QUOTED = re.compile(r"""[A-Za-z0-9]["'][:,=}]|[:,={]["'][A-Za-z0-9]""")


def pieces(text: str, lo: int, hi: int) -> list[tuple[int, int]]:
    """The token itself, or the pieces of a long or quoted one."""
    if hi - lo <= LONG and not _QUOTED.search(text, lo, hi):
        return [(lo, hi)]
    return [m.span() for m in (_URL_PIECE if text.find("://", lo, hi) >= 0 else _PIECE).finditer(text, lo, hi)]


def islands(text: str, spans: list[tuple[int, int, int]]):
    """Token lists around digits, ``@`` and ``=``; base spans split them."""
    busy: list[list[int]] = []
    for s, e in sorted((s, e) for s, _, e in spans):
        if busy and s <= busy[-1][1]:
            busy[-1][1] = max(busy[-1][1], e)
        else:
            busy.append([s, e])
    starts = [s for s, _ in busy]
    out, last = [], -1
    for m in _ANY.finditer(text):
        if m.start() < last:
            continue
        lo = m.start()
        for _ in range(3):  # the tokens before
            near = max(lo - 80, 0)
            lo = max(text.rfind(" ", near, max(lo - 1, 0)), text.rfind("\n", near, max(lo - 1, 0)), near)
        lo = max(lo, last, 0)
        while lo > max(last, 0) and text[lo] not in _SPACE and text[lo - 1] not in _SPACE:
            lo -= 1
        tokens, empty = [], 0
        for t in _TOKEN.finditer(text, lo):
            if empty >= 3:
                break
            hot = bool(_ANY.search(text, t.start(), t.end()))
            empty = 0 if hot else empty + (t.start() > m.start())
            tokens += pieces(text, t.start(), t.end())
            last = t.end()
        last = max(last, m.end())
        part = []
        for a, b in tokens:
            i = bisect_left(starts, b) - 1
            if i >= 0 and a < busy[i][1]:
                if part:
                    out.append(part)
                part = []
            else:
                part.append((a, b))
        if part:
            out.append(part)
    return [p for p in out if any(_ANY.search(text, a, b) for a, b in p)]


def candidates(text: str, tokens: list[tuple[int, int]], lo: int = 0, hi: int | None = None):
    """(i, j, features) of segments of tokens i..j-1 that begin and end with a digit, ``@`` or ``=`` in the token, or spell out an ``at``; i from lo to hi - 1."""
    hi = len(tokens) if hi is None else min(hi, len(tokens))
    off = max(0, lo - 2)
    near = tokens[off : hi + MAX_TOKENS]
    words = [text[a:b].strip(_TRIM + "=").lower() for a, b in near]
    hot = [bool(_ANY.search(text, a, b)) for a, b in near]
    out = []
    for i in range(lo - off, hi - off):
        for j in range(i + 1, min(i + MAX_TOKENS, len(near)) + 1):
            if "\n" in text[near[i][0] : near[j - 1][1]]:
                break
            edges = hot[i] and hot[j - 1] or j - i > 2 and "at" in words[i + 1 : j - 1]
            if edges:
                out.append((i + off, j + off, span_features(text, near[i][0], near[j - 1][1], j - i, tuple(words[max(0, i - 2) : i]))))
    return out


def _scores(cands, weights: dict) -> np.ndarray:
    """Candidate by kind scores over leaving every token of it outside."""
    out = np.empty((len(cands), len(KINDS)))
    zero = np.zeros(len(KINDS))
    for r, (_, _, feats) in enumerate(cands):
        out[r] = sum((weights.get(f, zero) for f in feats), weights.get("bias", zero))
    return out


def decode(n: int, cands, scores: np.ndarray, margin: float = MARGIN) -> list[tuple[int, int, int]]:
    """Best segmentation of n tokens: (i, j, kind) of its entities."""
    ends: list[list[int]] = [[] for _ in range(n + 1)]
    for r, (_, j, _) in enumerate(cands):
        ends[j].append(r)
    best, back = [0.0] * (n + 1), [None] * (n + 1)
    for j in range(1, n + 1):
        best[j] = best[j - 1]
        for r in ends[j]:
            k = int(scores[r].argmax())
            v = best[cands[r][0]] + scores[r, k] - margin
            if v > best[j]:
                best[j], back[j] = v, (cands[r][0], j, k)
    out, j = [], n
    while j:
        if back[j]:
            out.append(back[j])
            j = back[j][0]
        else:
            j -= 1
    return out[::-1]


def _marginals(n: int, cands, scores: np.ndarray) -> np.ndarray:
    """Posterior of each (candidate, kind) by forward and backward sums over segment ends."""
    a, b = np.full(n + 1, -np.inf), np.full(n + 1, -np.inf)
    a[0] = b[n] = 0.0
    mass = np.logaddexp.reduce(scores, axis=1) if len(cands) else np.zeros(0)
    ends, begins = [[] for _ in range(n + 1)], [[] for _ in range(n + 1)]
    for r, (i, j, _) in enumerate(cands):
        ends[j].append(r)
        begins[i].append(r)
    for j in range(1, n + 1):
        a[j] = np.logaddexp.reduce([a[j - 1]] + [a[cands[r][0]] + mass[r] for r in ends[j]])
    for i in range(n - 1, -1, -1):
        b[i] = np.logaddexp.reduce([b[i + 1]] + [b[cands[r][1]] + mass[r] for r in begins[i]])
    return np.exp(np.array([a[i] + b[j] for i, j, _ in cands])[:, None] + scores - a[n]) if len(cands) else np.zeros((0, len(KINDS)))


def _generated(seed: int = 5) -> list[tuple[str, list[tuple[int, int, int]]]]:
    """Texts with known spans: formats of each kind in other dress, and numbers that are harmless."""
    rnd = random.Random(seed)
    d = lambda n: "".join(rnd.choice("0123456789") for _ in range(n))
    w = lambda: "".join(rnd.choice(["th", "er", "on", "an", "re", "ion", "de", "la", "sch", "en"]) for _ in range(rnd.randint(1, 4)))
    key = lambda n, alphabet: "".join(rnd.choice(alphabet) for _ in range(n))
    big, small, mixed = "ABCDEFGHIJKLMNOPQRSTUVWXYZ234567", "0123456789abcdef", "ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789"
    out = []

    def put(before: str, span: str, kind: int, after: str = "") -> None:
        head = " ".join([w(), w(), before]) if before else f"{w()} {w()}"
        out.append((f"{head} {span}{after} {w()} {w()}.", [(len(head) + 1, kind, len(head) + 1 + len(span))]))

    for _ in range(60):
        put(rnd.choice(["", "mail", "contact:"]), f"{w()}.{d(2)} [at] {w()} [dot] com", 0)
        put("", f"{w()}@{w()}", 0) if rnd.random() < 0.1 else None
        put(rnd.choice(["", "call", "tel:"]), f"({d(3)}) {d(3)}-{d(4)}", 3)
        put(rnd.choice(["", "phone"]), f"{d(3)}-{d(3)}-{d(4)}", 3)
        put("tel", f"00{d(2)} {d(3)} {d(7)}", 3)
        put(rnd.choice(["", "key"]), "AKIA" + key(16, big), 4)
        put(rnd.choice(["token =", "secret:", "api_key =", "auth"]), f'"{key(40, small)}"'[1:-1], 4)
        put(rnd.choice(["password", "token", "key"]), key(rnd.randint(12, 24), mixed), 4)
        put(rnd.choice(["", "Bearer"]), "sk" + key(30, mixed), 4)
        for none in (f"version {rnd.randint(1, 9)}.{rnd.randint(0, 9)}.", f"in 20{d(2)}", f"20{d(2)}-{rnd.randint(10, 12)}-{rnd.randint(10, 28)}", f"{rnd.randint(1, 12)}:{d(2)} pm", f"${d(2)}.{d(2)}", f"{d(3)},{d(3)}", f"chapter {d(1)}", f"x = {d(2)}", f"{d(5)} {w()}", f"page {d(3)} of {d(3)}", f"{w()}{d(1)}", f"a = b + {d(1)}", f"ISBN 978-{d(1)}-{d(4)}-{d(4)}-{d(1)}", f"{d(1)}.{d(1)}.{d(1)}", f"no. {d(8)}", f"id {d(10)}", f"{d(2)} %", f"{w()} at {w()}"):
            out.append((f"{w()} {w()} {none} {w()} {w()}", []))
    return out


def _weak(text: str) -> list[tuple[int, int, int]]:
    spans = base_spans(text)
    return spans + [(m.start(), 4, m.end()) for m in _SECRET.finditer(text) if not any(s < m.end() and m.start() < e for s, _, e in spans)]


def train(texts: list[str], epochs: int = 6, rate: float = 0.3, decay: float = 1e-4, seed: int = 3) -> dict[str, np.ndarray]:
    """Weights by stochastic gradient steps on the conditional log likelihood of segmentations."""
    data = []
    for text, gold in [(t, _weak(t)) for t in texts] + _generated():
        for part in islands(text, []):
            cands = candidates(text, part)
            truth = set()
            for r, (i, j, _) in enumerate(cands):
                a, b = trimmed(text, part[i][0], part[j - 1][1])
                for s, k, e in gold:
                    if (a, b) == (s, e) or (k in (3, 0) and abs(a - s) <= 1 and abs(b - e) <= 1 and (text[a:b] in text[s:e] or text[s:e] in text[a:b])):
                        truth.add((r, k))
            if cands:
                data.append((len(part), cands, truth))
    weights: dict[str, np.ndarray] = {}
    rnd = random.Random(seed)
    for epoch in range(epochs):
        rnd.shuffle(data)
        step = rate / (1 + 0.5 * epoch)
        for n, cands, truth in data:
            grad = -_marginals(n, cands, _scores(cands, weights))
            for r, k in truth:
                grad[r, k] += 1
            for (_, _, feats), g in zip(cands, grad):
                if np.abs(g).max() > 1e-3:
                    for f in [*feats, "bias"]:
                        weights[f] = weights.get(f, 0.0) * (1 - decay) + step * g
    return weights


def added_spans(text: str, base: list[tuple[int, int, int]], weights: dict) -> list[tuple[int, int, int]]:
    out = []
    for part in islands(text, base):
        cands, scores = [], []
        for lo in range(0, len(part), ISLAND):
            some = candidates(text, part, lo, lo + ISLAND)
            for c, row in zip(some, _scores(some, weights)):
                if row.max() > MARGIN:  # others are in no best segmentation
                    cands.append((c[0], c[1], ()))
                    scores.append(row)
        if cands:
            for i, j, k in decode(len(part), cands, np.array(scores)):
                a, b = trimmed(text, part[i][0], part[j - 1][1])
                if b > a:
                    out.append((a, k, b))
    return out


def find(text: str | None, weights: dict) -> tuple[list, list]:
    """Base spans and all spans of a text."""
    if not text or not _ANY.search(text):
        return [], []
    base = base_spans(text)
    return base, sorted(set(base) | set(added_spans(text, base, weights)))


def sample_texts(docs: DataFrame, limit: int = SAMPLE) -> list[str]:
    """Surroundings of digits, ``@`` and ``=`` in a sample of about ``limit`` documents by hash, of each text once.

    Rows outside the share of hashes are dropped before anything is cut out of them, so what goes on does not grow with the table.
    """
    total = docs.count()
    near = F.regexp_extract_all(F.col("text"), F.lit(r"[^\n]{0,60}[0-9@=][^\n]{0,80}"), F.lit(0))
    d = docs.select("text", F.xxhash64("text").alias("h"))
    if total > limit:
        d = d.filter(F.pmod("h", F.lit(1 << 31)) < int(limit / total * (1 << 31)))
    d = d.filter(F.col("text").rlike("[0-9@=]")).groupBy("h").agg(F.min(F.slice(near, 1, 4)).alias("near")).orderBy("h").limit(limit)
    return sorted(x for r in d.collect() for x in r["near"])


def find_pii(docs: DataFrame, weights: dict | None = None) -> DataFrame:
    """``docs`` with pi_base and pi_spans: arrays of (kind, start, end), code points, end exclusive."""
    docs = without(docs, "pi_base", "pi_spans")
    (own,) = fresh(docs, "pii")
    weights = train(sample_texts(docs)) if weights is None else weights
    shared = docs.sparkSession.sparkContext.broadcast(weights)

    @F.pandas_udf("struct<base:array<struct<kind:string,start:long,end:long>>,spans:array<struct<kind:string,start:long,end:long>>>")
    def spans(texts: pd.Series) -> pd.DataFrame:
        told = lambda found: [{"kind": KINDS[k], "start": s, "end": e} for s, k, e in found]
        rows = [find(t, shared.value) for t in texts]
        return pd.DataFrame({"base": [told(b) for b, _ in rows], "spans": [told(a) for _, a in rows]})

    d = bounded_batches(docs).withColumn(own, spans("text"))
    return d.select(*[F.col(f"`{c}`") for c in docs.columns], F.col(f"{own}.base").alias("pi_base"), F.col(f"{own}.spans").alias("pi_spans"))


def mask(docs: DataFrame, weights: dict | None = None) -> DataFrame:
    """``docs`` with every span of the text replaced by its kind in brackets; overlaps take the first."""
    weights = train(sample_texts(docs)) if weights is None else weights
    shared = docs.sparkSession.sparkContext.broadcast(weights)

    @F.pandas_udf("string")
    def masked(texts: pd.Series) -> pd.Series:
        def one(text):
            out, at = [], 0
            for s, k, e in find(text, shared.value)[1]:
                if e <= at:
                    continue
                if s >= at:
                    out += [text[at:s], f"[{KINDS[k].upper()}]"]
                at = e
            return "".join(out) + text[at:] if at else text

        return pd.Series([one(t) if t is not None else None for t in texts], dtype=object)

    return bounded_batches(docs).withColumn("text", masked("text"))


def op2_pii(spark, sf_dir) -> DataFrame:
    out = find_pii(table(spark, sf_dir, "documents").select("doc_id", "text"))
    joined = lambda c: F.array_join(F.transform(c, lambda s: F.concat_ws(":", s["kind"], s["start"].cast("string"), s["end"].cast("string"))), ",")
    count = lambda k: F.size(F.filter("pi_base", lambda s: s["kind"] == k)).cast("long").alias("n_" + k)
    return out.select("doc_id", *[count(k) for k in KINDS[:4]], F.sha2(joined("pi_base").cast("binary"), 256).alias("base_sha256"), joined("pi_spans").alias("spans"))
