"""Main text of web pages through wrappers inferred from the pages of a host.

A page becomes a tree of its tags (missing end tags are supplied).  A wrapper is a union-free
expression over such trees: a sequence of children at each node, each plain, optional or repeated, and a
text slot that is either one constant or variable.  Inference aligns one page after another with
the wrapper of its host: equal neighbours fold into a repeated group, a child on one side only
turns optional, differing texts turn a slot variable.  Alignment of two wrappers is the same step, so
pages fold into partial wrappers where they are read, and partial wrappers merge by (host, salt) in levels and then
by host; no page is left out and no host is gathered page by page.

A wrapper stays bounded: where a node would have over ``MAX_KIDS`` children, their symbols keep the tag and the known name
parts only, and the sequence turns into one repeated group of optional children.  That is more general than the pages, never
less, and paths through it fit any node of that tag and those parts.  Below ``DEPTH`` levels a subtree is one text slot.

From its wrapper a host gets the paths of its main regions: article, else main, else a node named
as content, else the deepest node that holds most of the variable text outside boilerplate roles.
Extraction reads every page, keeps the text under main regions, and leaves out boilerplate roles (menus,
headers, footers, sidebars, notices, adverts, forms, scripts, styles, reader comments) by tag, role
and name, and slots that are constant over the host outside an article: the same whole text, by a digest where it is long, on
``CONSTANT_PAGES`` pages of different words.  Where nothing else is left of a page, its constant slots stay.
A container is not judged by its name (nor a form by its tag) if it holds an article or main region or most of the page's text, and
inside an article only by a whole class, never by a part of a name.  Name parts after ``has``, ``with``, ``no`` and the like
say what a container goes with, not what it is, and do not count.

Edge cases: null or empty html gives an empty text; a null url belongs to the host of the empty name;
a page that lacks its host's main region is judged by its own wrapper; a page of plain text is kept
whole; unclosed comments, scripts and tags end with the page; nodes nest to any depth and pages have any length; of regions of like
share the deepest and then the first counts; repeated rows pass through; other columns too, but for hx_text, which is replaced; an
empty table gives no rows.
"""

from __future__ import annotations

import hashlib
import html as html_lib
import json
import re

import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .common import bounded_batches, fresh, table, without, written
from .urlfilter import host_path

#: Fixed values of HTML.
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
RAW = frozenset("script style noscript template iframe textarea title svg".split())
BLOCK = frozenset("address article aside blockquote body center dd details dialog div dl dt fieldset figcaption figure footer form h1 h2 h3 h4 h5 h6 head header hgroup hr html li main menu nav ol option p pre section summary table tbody td tfoot th thead tr ul".split())
CLOSES = {"p": {"p"}, "li": {"li"}, "dt": {"dt", "dd"}, "dd": {"dt", "dd"}, "tr": {"tr", "td", "th"}, "td": {"td", "th"}, "th": {"td", "th"}, "option": {"option"}, "tbody": {"thead", "tbody", "tr", "td", "th"}}
#: Open elements that a start tag does not close through.
SCOPE = frozenset("article aside body div fieldset footer form header html main nav ol section table ul dl blockquote".split())
#: Tags and name parts of boilerplate roles.
DROP_TAGS = frozenset("nav aside footer form script style noscript template iframe button select textarea input svg canvas object audio video head title menu dialog".split())
DROP_ROLES = frozenset("navigation banner contentinfo complementary search form dialog alert menu menubar".split())
DROP_NAMES = frozenset("ad ads adv advert adverts advertisement advertising banner sponsor sponsored promo nav navbar navigation menu menubar breadcrumb breadcrumbs sidebar aside widget footer header masthead cookie cookies consent gdpr notice notices alert popup modal overlay newsletter subscribe signup login share sharing social related recommended comment comments disqus respond replies reply pagination pager toolbar skip".split())
MAIN_NAMES = frozenset("content article post entry main story body text".split())
_TOKEN = re.compile(r"<(/?)([A-Za-z][A-Za-z0-9:-]*)((?:[^<>\"']|\"[^\"]*\"|'[^']*')*)>?")
_ATTR = re.compile(r"(class|id|role)\s*=\s*(?:\"([^\"]*)\"|'([^']*)'|([^\s>\"']+))", re.I)
_PART = re.compile(r"[A-Za-z]+")
#: Words after which a name part does not tell a role.
_WITH = frozenset("has with without no not hide show after before".split())
#: Whole classes, and ids, of boilerplate inside an article.
INSIDE_CLASSES = frozenset("ad ads advert adverts advertisement sponsored promo nav navigation menu breadcrumb breadcrumbs sidebar cookie cookies newsletter subscribe signup share sharing social related recommended comment comments disqus respond replies pagination notice notices".split())
INSIDE_IDS = frozenset("comments disqus_thread respond sidebar".split())
KNOWN_TAGS = BLOCK | VOID | RAW | DROP_TAGS | frozenset("# a abbr acronym b bdi bdo big cite code data del dfn em font i ins kbd label mark q rp rt ruby s samp small span strike strong sub sup time tt u var".split())
#: Levels of a wrapper; a deeper subtree is one slot.
DEPTH = 80
MAX_KIDS = 48
CONSTANT_PAGES = 3


class Node:
    __slots__ = ("tag", "name", "role", "inner", "kids")

    def __init__(self, tag: str, name: str = "", role: str = "", inner: bool = False) -> None:
        self.tag, self.name, self.role, self.inner, self.kids = tag, name, role, inner, []

    @property
    def symbol(self) -> str:
        return f"{self.tag}.{self.name}" if self.name else self.tag


def _names(attrs: str) -> tuple[str, str, bool]:
    """Name parts that may tell a role, the role, and whether whole classes or the id are those of boilerplate inside an article."""
    if "=" not in attrs:
        return "", "", False
    found = {m[1].lower(): (m[2] or m[3] or m[4] or "") for m in _ATTR.finditer(attrs)}
    if not found:
        return "", "", False
    parts = set()
    for name in f"{found.get('class', '')} {found.get('id', '')}".split():
        own = [p.lower() for p in _PART.findall(name)]
        parts.update(p for p, before in zip(own, ["", *own]) if before not in _WITH)
    inner = not INSIDE_CLASSES.isdisjoint(found.get("class", "").lower().split()) or found.get("id", "").lower() in INSIDE_IDS
    return " ".join(sorted(parts)), found.get("role", "").lower(), inner


def general(symbol: str) -> str:
    """The symbol with its tag (if known) and first known name parts only; it fits every symbol that it comes from."""
    tag, _, name = symbol.partition(".")
    if name.startswith("*"):
        return symbol
    parts = name.split()
    known = [p for p in parts if p in MAIN_NAMES][:1] + [p for p in parts if p in DROP_NAMES][:1]
    return f"{tag if tag in KNOWN_TAGS else 'other'}.*{' '.join(known)}"


def parse(page: str) -> Node:
    """Tag tree of a page; text and child nodes stand in page order in ``kids`` (text as str)."""
    root = Node("#")
    stack, at, n = [root], 0, len(page)
    while at < n:
        lt = page.find("<", at)
        if lt < 0:
            lt = n
        if lt > at:
            stack[-1].kids.append(page[at:lt])
        if lt == n:
            break
        if page.startswith("<!--", lt):
            end = page.find("-->", lt + 4)
            at = n if end < 0 else end + 3
            continue
        if page.startswith(("<!", "<?"), lt):
            end = page.find(">", lt)
            at = n if end < 0 else end + 1
            continue
        m = _TOKEN.match(page, lt)
        if not m:
            stack[-1].kids.append("<")
            at = lt + 1
            continue
        at, tag = m.end(), m[2].lower()
        if m[1]:
            for i in range(len(stack) - 1, 0, -1):
                if stack[i].tag == tag:
                    del stack[i:]
                    break
            continue
        if shut := CLOSES.get(tag):
            for i in range(len(stack) - 1, 0, -1):
                if stack[i].tag in shut:
                    del stack[i:]
                    break
                if stack[i].tag in SCOPE:
                    break
        elif tag in BLOCK:
            for i in range(len(stack) - 1, 0, -1):
                if stack[i].tag == "p":
                    del stack[i:]
                    break
                if stack[i].tag in SCOPE:
                    break
        node = Node(tag, *_names(m[3]))
        stack[-1].kids.append(node)
        if tag in RAW:
            end = re.compile(rf"</{tag}\b[^>]*>?", re.I).search(page, at)
            at = end.end() if end else n
        elif tag not in VOID and not m[3].endswith("/"):
            stack.append(node)
    return root


def boilerplate(tag: str, name: str, role: str) -> str:
    """How a node outside an article shows a boilerplate role: by 'tag' or role, by 'name', or not at all ('')."""
    if tag in DROP_TAGS or tag == "header" or role in DROP_ROLES:
        return "name" if tag == "form" and role not in DROP_ROLES else "tag"
    return "name" if name and tag not in ("html", "body", "article", "main") and not DROP_NAMES.isdisjoint(name.split()) else ""


def inner_boilerplate(node: Node) -> bool:
    """The same inside an article, where a header holds its title."""
    return node.tag in DROP_TAGS or node.role in DROP_ROLES or node.inner and node.tag not in ("article", "main")


# --- wrappers: [symbol, role, optional, repeated, up to CONSTANT_PAGES different pages, constant or None, variable letters, link letters, children] ---

SYM, ROLE, OPT, REP, PAGES, CONST, CHARS, LINKS, KIDS = range(9)


def _digest(text: str) -> str:
    return hashlib.blake2b(text.encode("utf-8", "surrogatepass"), digest_size=12).hexdigest()


def _all_text(node: Node) -> str:
    """The words of a page: pages that differ in tags and attributes alone count as copies."""
    out, todo = [], [node]
    while todo:
        k = todo.pop()
        if isinstance(k, str):
            out.append(k)
        else:
            todo += reversed(k.kids)
    return " ".join(" ".join(out).split())


def wrapper(node: Node, depth: int = 0, link: bool = False, page: str = "") -> list:
    """The wrapper of one page: equal neighbours fold into one repeated child."""
    page = page or _digest(_all_text(node))
    text = " ".join(" ".join(k for k in node.kids if isinstance(k, str)).split()) if depth < DEPTH else _all_text(node)
    link = link or node.tag == "a"
    kids: list[list] = []
    if depth < DEPTH:
        for k in node.kids:
            if isinstance(k, Node):
                w = wrapper(k, depth + 1, link, page)
                if kids and kids[-1][SYM] == w[SYM]:
                    kids[-1] = align(kids[-1], w, repeated=True)
                else:
                    kids.append(w)
        if len(kids) > MAX_KIDS:
            kids = _group(kids)
    return [node.symbol, node.role, False, False, [page], text if len(text) <= 60 else f"{text[:30]} {_digest(text)}", len(text), len(text) if link else 0, kids]


def _group(kids: list) -> list:
    """Children as one repeated group of optional ones, one for each general symbol, in the order in which they first come."""
    out: dict[str, list] = {}
    for k in kids:
        sym = general(k[SYM])
        k = [sym, k[ROLE], True, True, *k[PAGES:]]
        out[sym] = align(out[sym], k, repeated=True) if sym in out else k
    return list(out.values())


def align(a: list, b: list, repeated: bool = False) -> list:
    """Least general union-free wrapper of two with the same symbol."""
    return [
        a[SYM], a[ROLE] or b[ROLE], a[OPT] or b[OPT], a[REP] or b[REP] or repeated, a[PAGES] if repeated or a[PAGES] == b[PAGES] else sorted({*a[PAGES], *b[PAGES]})[:CONSTANT_PAGES],
        a[CONST] if a[CONST] == b[CONST] else None, a[CHARS] + b[CHARS], a[LINKS] + b[LINKS], _sequence(a[KIDS], b[KIDS]),
    ]


def _optional(w: list) -> list:
    return w if w[OPT] else [*w[:OPT], True, *w[REP:]]


def _sequence(a: list, b: list) -> list:
    """Children of both in order: common symbols align, the rest turn optional, equal neighbours repeat."""
    if [x[SYM] for x in a] == [x[SYM] for x in b]:
        return [align(x, y) for x, y in zip(a, b)]
    if any(".*" in x[SYM] for x in a) or any(".*" in x[SYM] for x in b):
        return _group(a + b)
    n, m = len(a), len(b)
    best = [[0] * (m + 1) for _ in range(n + 1)]
    for i in range(n - 1, -1, -1):
        for j in range(m - 1, -1, -1):
            best[i][j] = best[i + 1][j + 1] + 1 if a[i][SYM] == b[j][SYM] else max(best[i + 1][j], best[i][j + 1])
    out: list[list] = []

    def put(w):
        if out and out[-1][SYM] == w[SYM]:
            out[-1] = align(out[-1], w, repeated=True)
        else:
            out.append(w)

    i = j = 0
    while i < n or j < m:
        if i < n and j < m and a[i][SYM] == b[j][SYM]:
            put(align(a[i], b[j]))
            i, j = i + 1, j + 1
        elif j == m or i < n and best[i + 1][j] >= best[i][j + 1]:
            put(_optional(a[i]))
            i += 1
        else:
            put(_optional(b[j]))
            j += 1
    out = _cycles(out)
    return out if len(out) <= MAX_KIDS else _group(out)


def _cycles(kids: list, longest: int = 4) -> list:
    """Folds runs like x y x y into one repeated x y, so a wrapper stays as short as its pattern."""
    for size in range(2, longest + 1):
        i = 0
        while i + 2 * size <= len(kids):
            if all(kids[i + k][SYM] == kids[i + size + k][SYM] for k in range(size)):
                kids[i : i + 2 * size] = [align(kids[i + k], kids[i + size + k], repeated=True) for k in range(size)]
            else:
                i += 1
    return kids


def expression(w: list) -> str:
    """The wrapper as a union-free regular expression, for reading."""
    slot = "" if w[CONST] == "" else "#PCDATA" if w[CONST] is None else repr(w[CONST][:30])
    body = f"<{w[SYM]}>{slot}{''.join(map(expression, w[KIDS]))}</{w[SYM].split('.')[0]}>"
    return f"({body})" + ("*" if w[REP] and w[OPT] else "+" if w[REP] else "?") if w[REP] or w[OPT] else body


def regions(w: list) -> dict:
    """Main paths of a host, whether they are explicit, and constant slots outside them."""
    found: dict[str, list] = {"article": [], "main": [], "named": []}
    mass: list[tuple[tuple, int, int]] = []
    constant: list[str] = []
    split = lambda node: (node[SYM].partition(".")[0], node[SYM].partition(".")[2].lstrip("*"))

    def free(node) -> int:
        return 0 if node[CONST] and len(node[PAGES]) >= CONSTANT_PAGES else max(0, node[CHARS] - node[LINKS])

    def weigh(node) -> tuple[int, bool]:
        """Variable letters that no tag gives a boilerplate role, and whether an article or main region is among them."""
        tag, _ = split(node)
        if boilerplate(tag, "", node[ROLE]) == "tag":
            own = 0, False
        else:
            below = [weigh(k) for k in node[KIDS]]
            own = free(node) + sum(x for x, _ in below), tag in ("article", "main") or node[ROLE] in ("article", "main") or any(x for _, x in below)
        weight[id(node)] = own
        return own

    weight: dict[int, tuple[int, bool]] = {}
    whole = weigh(w)[0]

    def walk(node, path):
        tag, name = split(node)
        here = (*path, node[SYM])
        how, (letters, holds) = boilerplate(tag, name, node[ROLE]), weight[id(node)]
        if how == "tag" or how and not holds and 2 * letters <= whole:
            return 0
        if tag == "article" or node[ROLE] == "article":
            found["article"].append(here)
        elif tag == "main" or node[ROLE] == "main":
            found["main"].append(here)
        elif name and not MAIN_NAMES.isdisjoint(name.split()) and tag in ("div", "section", "td"):
            found["named"].append(here)
        if node[CONST] and len(node[PAGES]) >= CONSTANT_PAGES and not node[REP]:
            constant.append("/".join(here))
        total = free(node) + sum(walk(k, here) for k in node[KIDS])
        mass.append((here, total, len(here)))
        return total

    total = walk(w, ())
    for kind in ("article", "main", "named"):
        outer = [p for p in found[kind] if not any(q != p and p[: len(q)] == q for q in found[kind])]
        if outer:
            return {"paths": sorted({"/".join(p) for p in outer}), "explicit": kind != "named", "constant": [] if kind != "named" else constant}
    solid = lambda x: x[0][-1].partition(".")[0] in BLOCK | {"#", "other"} and x[0][-1].partition(".")[0] not in ("p", "li")
    deep = [x for x in mass if total and x[1] >= 0.7 * total and solid(x)]
    path = max(deep, key=lambda x: x[2])[0] if deep else ("#",)
    return {"paths": ["/".join(path)], "explicit": False, "constant": constant}


class Paths:
    """Paths of symbols as a tree; general symbols fit all that they come from."""

    END = ""

    def __init__(self, paths) -> None:
        self.root: dict = {}
        for p in paths:
            at = self.root
            for symbol in p.split("/"):
                at = at.setdefault(symbol, {})
            at[self.END] = True
        self.loose = any(".*" in p for p in paths)

    def start(self) -> list[dict]:
        return [self.root]

    def step(self, states: list[dict], symbol: str) -> list[dict]:
        """Where the paths are after one more symbol; none: no path goes this way."""
        if not states:
            return states
        out = [t[symbol] for t in states if symbol in t]
        if self.loose:
            wide = general(symbol)
            out += [t[wide] for t in states if wide in t and wide != symbol]
        return out

    def ends(self, states: list[dict]) -> bool:
        return any(self.END in t for t in states)


def extract(page: str | None, model: dict | None) -> str:
    """Main text of a page: blocks in order, joined by line feeds."""
    if not page:
        return ""
    root = parse(page)
    own = None
    if model is None or not _holds(root, Paths(model["paths"])):
        own = model = regions(wrapper(root))
    paths, constant = Paths(model["paths"]), Paths(model["constant"] if own is None else [])
    return _main_text(root, paths, constant, model["explicit"]) or (_main_text(root, paths, Paths([]), model["explicit"]) if constant.root else "")


def _main_text(root: Node, paths: Paths, constant: Paths, explicit: bool) -> str:
    """Blocks under ``paths`` outside boilerplate and constant slots."""
    blocks: list[str] = []
    line: list[str] = []

    def flush():
        if line:
            text = " ".join(html_lib.unescape("".join(line)).split())
            if text:
                blocks.append(text)
            line.clear()

    # what is to do, last first: a text to keep, a node with its states, or None where a block ends
    todo: list = [(root, paths.step(paths.start(), root.symbol), constant.step(constant.start(), root.symbol), False, False)]
    while todo:
        job = todo.pop()
        if job is None:
            flush()
            continue
        if isinstance(job, str):
            line.append(job)
            continue
        node, state, still, inside, article = job
        article = article or node.tag == "article" or node.role == "article"
        at_home = inside and explicit
        on_path = bool(state) and not inside
        if node.tag == "#" or at_home and node.tag == "header" and not node.role:
            how = ""
        elif at_home and article:
            how = "tag" if inner_boilerplate(node) else ""
        else:
            how = boilerplate(node.tag, node.name, node.role)
        solid = node.tag in BLOCK
        if how == "tag" or how and not on_path:
            if solid:
                flush()
            continue
        inside = inside or paths.ends(state)
        if solid:
            flush()
            todo.append(None)
        if node.tag == "br":
            line.append(" ")
        texts = inside and not constant.ends(still)
        for k in reversed(node.kids):
            if isinstance(k, Node):
                todo.append((k, paths.step(state, k.symbol), constant.step(still, k.symbol), inside, article))
            elif texts:
                todo.append(k)
    flush()
    return "\n".join(blocks)


def _holds(root: Node, paths: Paths) -> bool:
    todo = [(root, paths.step(paths.start(), root.symbol))]
    while todo:
        node, state = todo.pop()
        if paths.ends(state):
            return True
        for k in node.kids:
            if isinstance(k, Node) and (further := paths.step(state, k.symbol)):
                todo.append((k, further))
    return False


# --- on tables ------------------------------------------------------------------------------------


def infer(pages: DataFrame, host_col: str = "host", html_col: str = "html", fan_in: int = 64) -> DataFrame:
    """(host, model): the wrapper of every host, as the JSON of its regions.

    Partial wrappers of a host merge about ``fan_in`` at a time, in as many levels as the host with most of them needs.
    """

    def fold(batches):
        held: dict[str, list] = {}
        for b in batches:
            for host, page in zip(b.column("host").to_pylist(), b.column("html").to_pylist()):
                if page:
                    w = wrapper(parse(page))
                    held[host] = align(held[host], w) if host in held else w
            if len(held) > 20_000:  # many hosts: what is folded so far goes on
                yield pa.record_batch([pa.array(list(held), pa.string()), pa.array([json.dumps(x) for x in held.values()], pa.string())], names=["host", "w"])
                held = {}
        yield pa.record_batch([pa.array(list(held), pa.string()), pa.array([json.dumps(x) for x in held.values()], pa.string())], names=["host", "w"])

    def merge(rows: pd.DataFrame) -> list:
        out = None
        for x in sorted(rows["w"]):
            w = json.loads(x)
            out = w if out is None else align(out, w)
        return out

    def some(rows: pd.DataFrame) -> pd.DataFrame:
        return pd.DataFrame({"host": [rows["host"].iloc[0]], "w": [json.dumps(merge(rows))]})

    def last(rows: pd.DataFrame) -> pd.DataFrame:
        return pd.DataFrame({"host": [rows["host"].iloc[0]], "model": [json.dumps(regions(merge(rows)))]})

    parts = bounded_batches(pages).select(F.col(host_col).alias("host"), F.col(html_col).alias("html")).mapInArrow(fold, "host string, w string")
    parts = written(parts, "partial-wrappers")
    n = parts.groupBy("host").agg(F.count(F.lit(1)).alias("n")).agg(F.max("n")).first()[0] or 0
    while n > fan_in:
        n = -(-n // fan_in)
        parts = parts.groupBy("host", F.pmod(F.xxhash64("w"), F.lit(n)).alias("salt")).applyInPandas(some, "host string, w string")
    return parts.groupBy("host").applyInPandas(last, "host string, model string")


#: Bytes of host models that are broadcast; beyond that pages are joined with them by host.
BROADCAST_BYTES = 8 << 20


def extract_main(pages: DataFrame, url_col: str = "url", html_col: str = "html") -> DataFrame:
    """``pages`` with hx_text, the main text."""
    pages = without(pages, "hx_text")
    names = pages.columns
    host_, model_, key_ = fresh(pages, "host", "model", "model_host")
    d = pages.withColumn(host_, host_path(F.col(url_col))[0])
    models = written(infer(d, host_, html_col), "wrappers")
    size = models.agg(F.coalesce(F.sum(F.length("host") + F.length("model")), F.lit(0))).first()[0]
    schema = T.StructType(pages.schema.fields + [T.StructField("hx_text", T.StringType())])
    shared = None
    if size <= BROADCAST_BYTES:
        shared = d.sparkSession.sparkContext.broadcast({r["host"]: json.loads(r["model"]) for r in models.collect()})
        d = d.withColumn(model_, F.lit(None).cast("string"))
    else:
        d = d.join(models.select(F.col("host").alias(key_), F.col("model").alias(model_)), F.col(host_) == F.col(key_), "left")

    def emit(batches):
        for b in batches:
            out = []
            for host, model, page in zip(b.column(host_).to_pylist(), b.column(model_).to_pylist(), b.column(html_col).to_pylist()):
                out.append(extract(page, shared.value.get(host) if shared else json.loads(model) if model else None))
            yield pa.record_batch([*[b.column(c) for c in names], pa.array(out, pa.string())], names=[f.name for f in schema])

    return bounded_batches(d).select(*[F.col(f"`{c}`") for c in names], host_, model_).mapInArrow(emit, schema)


def op3_html(spark, sf_dir) -> DataFrame:
    out = extract_main(table(spark, sf_dir, "pages").select("page_id", "url", "html"))
    return out.select("page_id", "url", F.col("hx_text").alias("text"), F.length("hx_text").cast("long").alias("n_chars"))
