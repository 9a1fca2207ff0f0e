"""DuckDB SQL for the checked queries, written from the definitions and not from the Spark plans."""

from __future__ import annotations

from .sources.workloads import PLANTED

ID_LINE = "l_orderkey || '-' || l_linenumber || '-' || l_partkey || '-' || l_suppkey || '-' || round(l_extendedprice * 100)::BIGINT"
DIMS = {
    "order": ("priority", "status", "order_year", "order_month", "segment", "nation", "region"),
    "line": ("returnflag", "linestatus", "linenumber", "ship_year", "qty_band", "disc_pct", "brand", "type"),
    "star": ("returnflag", "linestatus", "ship_year", "qty_band", "brand", "type", "priority", "segment", "region"),
    "event": ("event_type", "day_part", "weekday", "user_bucket", "k_band"),
    "doc": ("lang", "source", "len_decade"),
    "turn": ("turn", "len_band", "first_class"),
    "page": ("scheme", "host_prefix", "tld", "lang_segment", "has_fragment"),
    "vec": ("s1", "s2", "s3", "s4", "s5", "s6"),
}
ROWS = {
    "order": """SELECT o_orderkey::VARCHAR AS id, o_orderpriority AS priority, o_orderstatus AS status, year(o_orderdate)::INT AS order_year, month(o_orderdate)::INT AS order_month,
        c_mktsegment AS segment, n_name AS nation, r_name AS region, (o_totalprice > 250000)::INT AS v
        FROM orders JOIN customer ON o_custkey = c_custkey JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey""",
    "line": f"""SELECT {ID_LINE} AS id, l_returnflag AS returnflag, l_linestatus AS linestatus, l_linenumber AS linenumber, year(l_shipdate)::INT AS ship_year, floor((l_quantity - 1) / 10)::INT AS qty_band,
        round(l_discount * 100)::INT AS disc_pct, p_brand AS brand, p_type AS type, (l_extendedprice > 50000)::INT AS v FROM lineitem JOIN part ON l_partkey = p_partkey""",
    "star": f"""SELECT {ID_LINE} AS id, l_returnflag AS returnflag, l_linestatus AS linestatus, year(l_shipdate)::INT AS ship_year, floor((l_quantity - 1) / 10)::INT AS qty_band, p_brand AS brand, p_type AS type,
        o_orderpriority AS priority, c_mktsegment AS segment, r_name AS region, (l_extendedprice > 50000)::INT AS v
        FROM lineitem JOIN part ON l_partkey = p_partkey JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey""",
    "event": """SELECT event_id::VARCHAR AS id, event_type, floor(hour(ts) / 6)::INT AS day_part, (isodow(ts) - 1)::INT AS weekday, (user_id % 10)::INT AS user_bucket,
        floor((props::JSON->>'k')::INT / 10)::INT AS k_band, (value > 50)::INT AS v FROM events""",
    "doc": """SELECT d.doc_id::VARCHAR AS id, lang, source, floor(log10(greatest(n_chars, 1)))::INT AS len_decade, quality::INT AS v FROM documents d JOIN labels l ON d.doc_id = l.doc_id""",
    "turn": """SELECT conv_id || '-' || turn AS id, turn::INT AS turn, floor(length(text) / 100)::INT AS len_band,
        CASE WHEN regexp_matches(text[1], '^[0-9]$') THEN 'digit' WHEN regexp_matches(text[1], '^[A-Za-z]$') THEN 'letter' ELSE 'other' END AS first_class, (role = 'assistant')::INT AS v FROM conversations""",
    "page": """SELECT page_id::VARCHAR AS id, regexp_extract(url, '^([a-z]+)://', 1) AS scheme, regexp_extract(url, '^[a-z]+://([^/?#.]*)', 1) AS host_prefix,
        regexp_extract(regexp_extract(url, '^[a-z]+://([^/?#]*)', 1), '([^.]*)$', 1) AS tld, regexp_extract(url, '^[a-z]+://[^/?#]*/([^/?#]*)', 1) AS lang_segment,
        contains(url, '#')::INT AS has_fragment, contains(url, '?')::INT AS v FROM pages""",
    "vec": "SELECT vec_id::VARCHAR AS id, " + ", ".join(f"(embedding[{i}] >= 0)::INT AS s{i}" for i in range(1, 7)) + ", (label < 5)::INT AS v FROM embeddings",
}

DIMS |= {"doc_toxic": DIMS["doc"], "event_purchase": DIMS["event"][1:]}
ROWS |= {"doc_toxic": ROWS["doc"].replace("quality::INT", "toxic::INT"), "event_purchase": ROWS["event"].replace("event_type, ", "").replace("(value > 50)", "(event_type = 'purchase')")}
LOGS = tuple(DIMS)


def _value(x) -> str:
    return f"'{x}'" if isinstance(x, str) else str(x)


def rows_sql(name: str) -> str:
    """Rows of a log; a name in PLANTED with the suffix _planted has the planted outcome."""
    if not name.endswith("_planted"):
        return ROWS[name]
    key = name.removesuffix("_planted")
    base = key.rstrip("3")
    z = " + ".join(f"CASE WHEN {' AND '.join(f'{c} = {_value(x)}' for c, x in rule.items())} THEN {lam} ELSE 0 END" for rule, lam in PLANTED[key])
    unit = "('0x' || substr(md5(id || ':v'), 1, 8))::BIGINT / 4294967296.0::DOUBLE"
    return f"SELECT id, {', '.join(DIMS[base])}, ({unit} < 1 / (1 + exp(-({z})::DOUBLE)))::INT AS v FROM ({ROWS[base]})"


def dims_of(name: str) -> tuple:
    return DIMS[name.removesuffix("_planted").rstrip("3")]


def with_cells(name: str) -> str:
    d = ", ".join(dims_of(name))
    return f"d AS ({rows_sql(name)}), cells AS (SELECT {d}, count(*)::BIGINT AS n, sum(v)::BIGINT AS n1 FROM d GROUP BY {d})"


def cells(name: str) -> str:
    return f"WITH {with_cells(name)} SELECT * FROM cells"


def root(name: str) -> str:
    return f"""WITH {with_cells(name)} SELECT sum(n)::BIGINT AS n, sum(n1)::BIGINT AS ones, round(sum(n1) / sum(n)::DOUBLE, 6) AS rate,
        round(-sum(n1) * ln(sum(n1) / sum(n)::DOUBLE) - (sum(n) - sum(n1)) * ln(1 - sum(n1) / sum(n)::DOUBLE), 6)::DOUBLE AS kl FROM cells"""


def text_dims(name: str) -> str:
    """Dimensions as text with * for wildcards."""
    d = dims_of(name)
    k = len(d)
    return ", ".join(f"CASE WHEN wild & {1 << (k - 1 - j)} <> 0 THEN '*' ELSE coalesce({x}::VARCHAR, 'NULL') END AS {x}" for j, x in enumerate(d))


def _cube(name: str, source: str = "cells") -> str:
    d = ", ".join(dims_of(name))
    return f"SELECT GROUPING({d})::BIGINT AS wild, {d}, sum(n)::BIGINT AS n, sum(n1)::BIGINT AS ones FROM {source} GROUP BY CUBE ({d})"


def cube(name: str) -> str:
    return f"WITH {with_cells(name)}, c AS ({_cube(name)}) SELECT wild, {text_dims(name)}, n, ones FROM c"


def cube_size(name: str) -> str:
    return f"WITH {with_cells(name)}, c AS ({_cube(name)}) SELECT count(*)::BIGINT AS patterns FROM c"


GAIN = "(CASE WHEN ones > 0 THEN ones * ln((ones / n::DOUBLE) / g) ELSE 0 END + CASE WHEN ones < n THEN (n - ones) * ln((1 - ones / n::DOUBLE) / (1 - g)) ELSE 0 END)"


def order(name: str) -> str:
    d = dims_of(name)
    k = len(d)
    values = ", ".join(f"CASE WHEN wild & {1 << (k - 1 - j)} <> 0 THEN '' ELSE coalesce({x}::VARCHAR, '') END" for j, x in enumerate(d))
    return f"round(gain, 9) DESC, n DESC, bit_count(wild) DESC, wild, {values}"


def gain_round1(name: str, top: int = 20) -> str:
    return f"""WITH {with_cells(name)}, r AS (SELECT sum(n1) / sum(n)::DOUBLE AS g FROM cells), c AS ({_cube(name)}),
        s AS (SELECT c.*, {GAIN} AS gain FROM c, r) SELECT wild, {text_dims(name)}, n, ones, round(gain, 6) AS gain FROM s ORDER BY {order(name)} LIMIT {top}"""


def with_sample(name: str, size: int, seed: int, round_: int = 0) -> str:
    d = ", ".join(dims_of(name))
    return f"{with_cells(name)}, s AS (SELECT {d}, v, id FROM d ORDER BY md5(id || ':{seed}:{round_}'), id LIMIT {size})"


def sample(name: str, size: int, seed: int) -> str:
    return f"WITH {with_sample(name, size, seed)} SELECT id, {', '.join(dims_of(name))}, v FROM s"


def with_sample_cube(name: str, size: int, seed: int) -> str:
    d = ", ".join(dims_of(name))
    return f"{with_sample(name, size, seed)}, p AS (SELECT GROUPING({d})::BIGINT AS wild, {d}, count(*)::BIGINT AS freq, sum(v)::BIGINT AS s_ones FROM s GROUP BY CUBE ({d}))"


def match(name: str, row: str, pat: str) -> str:
    d = dims_of(name)
    k = len(d)
    return " AND ".join(f"({pat}.wild & {1 << (k - 1 - j)} <> 0 OR {row}.{x} IS NOT DISTINCT FROM {pat}.{x})" for j, x in enumerate(d))


def sample_cube_local(name: str, size: int, seed: int) -> str:
    return f"""WITH {with_sample_cube(name, size, seed)}, r AS (SELECT least(greatest(avg(v), 1e-12), 1 - 1e-12) AS g FROM s),
        c AS (SELECT wild, {', '.join(dims_of(name))}, freq AS n, s_ones AS ones FROM p), q AS (SELECT c.*, {GAIN} AS gain FROM c, r)
        SELECT wild, {text_dims(name)}, n, ones, round(gain, 6) AS gain FROM q"""


def sample_cube_global(name: str, size: int, seed: int) -> str:
    d = ", ".join(f"p.{x}" for x in dims_of(name))
    return f"""WITH {with_sample_cube(name, size, seed)}, r AS (SELECT sum(n1) / sum(n)::DOUBLE AS g FROM cells),
        c AS (SELECT p.wild, {d}, sum(n)::BIGINT AS n, sum(n1)::BIGINT AS ones FROM p JOIN cells ON {match(name, 'cells', 'p')} GROUP BY p.wild, {d}),
        q AS (SELECT c.*, {GAIN} AS gain FROM c, r) SELECT wild, {text_dims(name)}, n, ones, round(gain, 6) AS gain FROM q"""


def sample_cube_global_pick(name: str, size: int, seed: int) -> str:
    return f"SELECT * FROM ({sample_cube_global(name, size, seed)}) ORDER BY {order(name)} LIMIT 1"


def meet_counts(name: str, size: int, seed: int) -> str:
    d = dims_of(name)
    k = len(d)
    wild = " + ".join(f"CASE WHEN cells.{x} IS NOT DISTINCT FROM s.{x} THEN 0 ELSE {1 << (k - 1 - j)} END" for j, x in enumerate(d))
    meet = ", ".join(f"CASE WHEN cells.{x} IS NOT DISTINCT FROM s.{x} THEN s.{x} END AS {x}" for x in d)
    return f"""WITH {with_sample(name, size, seed)}, m AS (SELECT ({wild})::BIGINT AS wild, {meet}, n, n1 FROM cells, s),
        g AS (SELECT wild, {', '.join(d)}, sum(n)::BIGINT AS n, sum(n1)::BIGINT AS ones FROM m GROUP BY ALL) SELECT wild, {text_dims(name)}, n, ones FROM g"""


def meet_expand(name: str, size: int, seed: int) -> str:
    """Widened meets before the division: the true counts times the frequency in the sample."""
    d = ", ".join(f"p.{x}" for x in dims_of(name))
    return f"""WITH {with_sample_cube(name, size, seed)}, c AS (SELECT p.wild, {d}, (sum(n) * any_value(freq))::BIGINT AS n, (sum(n1) * any_value(freq))::BIGINT AS ones, any_value(freq) AS freq
        FROM p JOIN cells ON {match(name, 'cells', 'p')} GROUP BY p.wild, {d}) SELECT wild, {text_dims(name)}, n, ones FROM c"""


def self_meets(name: str, size: int, seed: int) -> str:
    d = dims_of(name)
    k = len(d)
    wild = " + ".join(f"CASE WHEN a.{x} IS NOT DISTINCT FROM b.{x} THEN 0 ELSE {1 << (k - 1 - j)} END" for j, x in enumerate(d))
    meet = ", ".join(f"CASE WHEN a.{x} IS NOT DISTINCT FROM b.{x} THEN b.{x} END AS {x}" for x in d)
    return f"{with_sample(name, size, seed)}, m AS (SELECT DISTINCT ({wild})::BIGINT AS wild, {meet} FROM s a, s b)"


def meet_local(name: str, size: int, seed: int) -> str:
    d = ", ".join(f"m.{x}" for x in dims_of(name))
    return f"""WITH {self_meets(name, size, seed)}, r AS (SELECT least(greatest(avg(v), 1e-12), 1 - 1e-12) AS g FROM s),
        c AS (SELECT m.wild, {d}, count(*)::BIGINT AS n, sum(v)::BIGINT AS ones FROM m JOIN s ON {match(name, 's', 'm')} GROUP BY m.wild, {d}),
        q AS (SELECT c.*, {GAIN} AS gain FROM c, r) SELECT wild, {text_dims(name)}, n, ones, round(gain, 6) AS gain FROM q"""


def meet_ss_count(name: str, size: int, seed: int) -> str:
    return f"WITH {self_meets(name, size, seed)} SELECT count(*)::BIGINT AS meets FROM m"


def unique_supports(name: str, size: int, seed: int) -> str:
    d = ", ".join(dims_of(name))
    return f"""WITH {with_sample(name, size, seed)}, c AS (SELECT GROUPING({d}) AS wild, list_sort(list(id)) AS rows FROM s GROUP BY CUBE ({d}))
        SELECT count(*)::BIGINT AS supports, sum(k)::BIGINT AS patterns FROM (SELECT rows, count(*) AS k FROM c GROUP BY rows)"""


def condition(rule: dict) -> str:
    return " AND ".join(f"{c} IS NOT DISTINCT FROM {_value(x)}" for c, x in rule.items()) or "true"


def rates(name: str, rules: list[dict]) -> str:
    parts = " UNION ALL ".join(f"SELECT {i + 1} AS rank, coalesce(sum(n), 0)::BIGINT AS support, coalesce(sum(n1), 0)::BIGINT AS ones FROM cells WHERE {condition(r)}" for i, r in enumerate(rules))
    return f"WITH {with_cells(name)} SELECT rank, support, ones, round(ones / support::DOUBLE, 6) AS rate FROM ({parts})"


def fit(name: str, rules: list[dict], final: str, steps: int = 400) -> str:
    """Scaling by a recursive query over signatures: one coordinate step a row, in turn over the patterns."""
    k = len(rules)
    sig = ", ".join(f"({condition(r)})::INT AS b{j}" for j, r in enumerate(rules))
    bs = ", ".join(f"b{j}" for j in range(k))
    z = " + ".join(f"l.lam[{j + 1}] * b{j}" for j in range(k))
    hit = "CASE l.pos " + " ".join(f"WHEN {j} THEN b{j}" for j in range(k)) + " END"
    lam = ", ".join(f"CASE WHEN pos = {j} THEN lam[{j + 1}] + step ELSE lam[{j + 1}] END" for j in range(k))
    return f"""WITH RECURSIVE {with_cells(name)}, sig AS (SELECT {bs}, sum(n)::DOUBLE AS n, sum(n1)::DOUBLE AS n1 FROM (SELECT {sig}, n, n1 FROM cells) GROUP BY {bs}),
      l AS (SELECT 0 AS t, 0 AS pos, [{', '.join(['0::DOUBLE'] * k)}] AS lam
        UNION ALL
        SELECT t + 1, (pos + 1) % {k}, [{lam}] FROM (
          SELECT any_value(l.t) AS t, any_value(l.pos) AS pos, any_value(l.lam) AS lam,
            ln(sum(n1 * {hit}) / sum((n - n1) * {hit})) - ln(sum(n * {hit} / (1 + exp(-({z})))) / sum(n * {hit} * (1 - 1 / (1 + exp(-({z})))))) AS step
          FROM l, sig WHERE l.t < {steps} HAVING count(*) > 0)),
      f AS (SELECT lam FROM l ORDER BY t DESC LIMIT 1){final if final.startswith(",") else " " + final}"""


def belief(rules: list[dict]) -> str:
    z = " + ".join(f"CASE WHEN {condition(r)} THEN f.lam[{j + 1}] ELSE 0 END" for j, r in enumerate(rules))
    return f"1 / (1 + exp(-({z})))"


# --- whole searches: every round, fit and score unrolled in one statement -------------------------


def _same(name: str, a: str, b: str) -> str:
    return f"{a}.wild = {b}.wild AND " + " AND ".join(f"{a}.{x} IS NOT DISTINCT FROM {b}.{x}" for x in dims_of(name))


def _clamp(x: str) -> str:
    return f"least(greatest({x}, -30::DOUBLE), 30::DOUBLE)"


def _fitted(name: str, tag: str, base: str, picks: list[str], steps: int = 1200) -> str:
    """CTEs ending in f_tag (lam): scaling of the root and picked patterns over the rows (n, n1) of a base."""
    k = len(picks) + 1
    bits = ", ".join(["1 AS b0", *[f"(CASE WHEN {match(name, 'x', p)} THEN 1 ELSE 0 END) AS b{j + 1}" for j, p in enumerate(picks)]])
    bs = ", ".join(f"b{j}" for j in range(k))
    z = " + ".join(f"l.lam[{j + 1}] * b{j}" for j in range(k))
    hit = "CASE l.pos " + " ".join(f"WHEN {j} THEN b{j}" for j in range(k)) + " END"
    lam = ", ".join(f"CASE WHEN pos = {j} THEN {_clamp(f'lam[{j + 1}] + step')} ELSE lam[{j + 1}] END" for j in range(k))
    some = lambda x: f"ln(greatest({x}, 1e-12::DOUBLE))"
    return f"""g_{tag} AS MATERIALIZED (SELECT {bs}, sum(n)::DOUBLE AS n, sum(n1)::DOUBLE AS n1 FROM (SELECT {bits}, x.n, x.n1 FROM {', '.join([f'{base} x', *picks])}) GROUP BY {bs}),
      l_{tag} AS (SELECT 0 AS t, 0 AS pos, [{', '.join(['0::DOUBLE'] * k)}] AS lam
        UNION ALL
        SELECT t + 1, (pos + 1) % {k}, [{lam}] FROM (
          SELECT any_value(l.t) AS t, any_value(l.pos) AS pos, any_value(l.lam) AS lam, CASE WHEN sum(n * {hit}) > 0 THEN
            {some(f'sum(n1 * {hit})')} - {some(f'sum((n - n1) * {hit})')} - {some(f'sum(n * {hit} / (1 + exp(-({z}))))')} + {some(f'sum(n * {hit} * (1 - 1 / (1 + exp(-({z})))))')} ELSE 0 END AS step
          FROM l_{tag} l, g_{tag} WHERE l.t < {steps if k > 1 else 1} HAVING count(*) > 0)),
      f_{tag} AS MATERIALIZED (SELECT lam FROM l_{tag} ORDER BY t DESC LIMIT 1),
      kl_{tag} AS (SELECT sum(-n1 * ln(greatest(u, 1e-12::DOUBLE)) - (n - n1) * ln(greatest(1 - u, 1e-12::DOUBLE))) AS kl FROM (SELECT n, n1, 1 / (1 + exp(-({z.replace('l.lam', 'f.lam')}))) AS u FROM g_{tag}, f_{tag} f))"""


def _believed(name: str, tag: str, base: str, picks: list[str]) -> str:
    """Rows of a base with nu, the summed belief under f_tag."""
    z = " + ".join(["f.lam[1]", *[f"CASE WHEN {match(name, 'x', p)} THEN f.lam[{j + 2}] ELSE 0 END" for j, p in enumerate(picks)]])
    d = ", ".join(f"x.{c}" for c in dims_of(name))
    return f"SELECT {d}, x.n, x.n1, x.n / (1 + exp(-({z}))) AS nu FROM {', '.join([f'{base} x', f'f_{tag} f', *picks])}"


def _counted(name: str, space: str, base: str, sample: str) -> str:
    """Candidates (wild, dims, n, ones, nu) of a space, counted over a base with nu."""
    d = dims_of(name)
    k, cols = len(d), ", ".join(d)
    if space == "cube":  # of the base itself
        return f"SELECT GROUPING({cols})::BIGINT AS wild, {cols}, sum(n)::BIGINT AS n, sum(n1)::BIGINT AS ones, sum(nu) AS nu FROM {base} GROUP BY CUBE ({cols})"
    if space == "lattice":  # patterns of the sample's cube, by agreement masks of the rows with each sample row
        bits = " + ".join(f"CASE WHEN b.{x} IS NOT DISTINCT FROM s.{x} THEN {1 << (k - 1 - j)} ELSE 0 END" for j, x in enumerate(d))
        held = ", ".join(f"CASE WHEN m.m & {1 << (k - 1 - j)} <> 0 THEN s.{x} END AS {x}" for j, x in enumerate(d))
        return f"""SELECT wild, {cols}, any_value(n) AS n, any_value(ones) AS ones, any_value(nu) AS nu FROM (
            SELECT ({(1 << k) - 1} - m.m)::BIGINT AS wild, {held}, c.n, c.ones, c.nu FROM (
              SELECT id, m.m AS m, sum(n)::BIGINT AS n, sum(n1)::BIGINT AS ones, sum(nu) AS nu FROM
                (SELECT s.id, ({bits}) AS agree, sum(b.n) AS n, sum(b.n1) AS n1, sum(b.nu) AS nu FROM {base} b, {sample} s GROUP BY 1, 2) a, (SELECT unnest(range({1 << k})) AS m) m WHERE agree & m.m = m.m GROUP BY id, m.m) c
            JOIN {sample} s ON s.id = c.id JOIN (SELECT unnest(range({1 << k})) AS m) m ON m.m = c.m) GROUP BY wild, {cols}"""
    if space == "sample":
        pats = f"SELECT GROUPING({cols})::BIGINT AS wild, {cols} FROM {sample} GROUP BY CUBE ({cols})"
    else:  # meets of the sample with itself
        wild = " + ".join(f"CASE WHEN a.{x} IS NOT DISTINCT FROM b.{x} THEN 0 ELSE {1 << (k - 1 - j)} END" for j, x in enumerate(d))
        met = ", ".join(f"CASE WHEN a.{x} IS NOT DISTINCT FROM b.{x} THEN b.{x} END AS {x}" for x in d)
        pats = f"SELECT DISTINCT ({wild})::BIGINT AS wild, {met} FROM {sample} a, {sample} b"
    own = ", ".join(f"p.{x}" for x in d)
    return f"SELECT p.wild, {own}, sum(b.n)::BIGINT AS n, sum(b.n1)::BIGINT AS ones, sum(b.nu) AS nu FROM ({pats}) p JOIN {base} b ON {match(name, 'b', 'p')} GROUP BY p.wild, {own}"


def _summary_rows(name: str, k: int, prefix: str = "t", with_gain: bool = True, with_lam: bool = True, digits: int = 3) -> str:
    """Rows of a summary from pick1.. and the fits of its prefixes over the cells."""
    d = dims_of(name)
    full = (1 << len(d)) - 1
    out = []
    for j in range(k):
        row = f"SELECT {j + 1} AS rank, {full}::BIGINT AS wild, {', '.join(f'NULL AS {x}' for x in d)}, 0::DOUBLE AS gain" if not j else f"SELECT {j + 1} AS rank, wild, {', '.join(d)}, gain FROM pick{j}"
        out.append(f"SELECT r.*, (SELECT kl FROM kl_{prefix}{j + 1}) AS kl, (SELECT sum(n * b{j})::BIGINT FROM g_{prefix}{k}) AS support, (SELECT sum(n1 * b{j})::BIGINT FROM g_{prefix}{k}) AS ones, (SELECT lam[{j + 1}] FROM f_{prefix}{k}) AS lam FROM ({row}) r")
    more = (", round(lam, 4) AS lam" if with_lam else "") + (", round(gain, 4) AS gain" if with_gain else "")
    rows = " UNION ALL ".join(out[1:] + out[:1])
    return f"SELECT wild, {text_dims(name)}, rank::INT AS rank, support, ones, round(ones / support::DOUBLE, 6) AS rate, round(kl, {digits}) AS kl{more} FROM ({rows})"


def search(name: str, space: str, k: int, size: int = 0, seed: int = 0, local: bool = False, with_lam: bool = True, with_gain: bool = True, digits: int = 3) -> str:
    """A greedy search of k patterns.  space: cube, sample, lattice or meets; local: gains and fits over the sample of the round."""
    d = dims_of(name)
    cols, full = ", ".join(d), (1 << len(d)) - 1
    ctes = [f"d AS MATERIALIZED ({rows_sql(name)})", f"cells AS MATERIALIZED (SELECT {cols}, count(*)::BIGINT AS n, sum(v)::BIGINT AS n1 FROM d GROUP BY {cols})"]
    picks: list[str] = []
    for r in range(k):
        if not local:
            ctes.append(_fitted(name, f"t{r + 1}", "cells", picks))
        if r == k - 1:
            break
        base, tag = "cells", f"t{r + 1}"
        if size:
            ctes.append(f"s{r} AS MATERIALIZED (SELECT {cols}, v, id, 1 AS n, v AS n1 FROM d ORDER BY md5(id || ':{seed}:{r}'), id LIMIT {size})")
        if local:
            base, tag = f"s{r}", f"s{r + 1}"
            ctes.append(_fitted(name, tag, base, picks))
        ctes.append(f"u{r} AS MATERIALIZED ({_believed(name, tag, base, picks)})")
        ctes.append(f"c{r} AS MATERIALIZED ({_counted(name, space, f'u{r}', f's{r}')})")
        gone = " AND ".join([f"c.wild <> {full}", *[f"NOT EXISTS (SELECT 1 FROM {p} q WHERE {_same(name, 'c', 'q')})" for p in picks]])
        scored = f"SELECT c.*, {GAIN} AS gain FROM (SELECT c.*, least(greatest(nu / n, 1e-12::DOUBLE), 1 - 1e-12::DOUBLE) AS g FROM c{r} c) c WHERE {gone}"
        ctes.append(f"pick{r + 1} AS MATERIALIZED (SELECT * FROM ({scored}) ORDER BY {order(name)} LIMIT 1)")
        picks = [*picks, f"pick{r + 1}"]
    if local:
        ctes += [_fitted(name, f"t{j + 1}", "cells", picks[:j]) for j in range(k)]
    return f"WITH RECURSIVE {', '.join(ctes)} {_summary_rows(name, k, with_lam=with_lam, with_gain=with_gain, digits=digits)}"


def picked(name: str, select: list[str], with_lam: bool = True, extra: str = "") -> str:
    """Summary of patterns that are picked one after the other by given statements; each may read cells, cube and earlier picks."""
    d = dims_of(name)
    cols = ", ".join(d)
    ctes = [f"d AS MATERIALIZED ({rows_sql(name)})", f"cells AS MATERIALIZED (SELECT {cols}, count(*)::BIGINT AS n, sum(v)::BIGINT AS n1 FROM d GROUP BY {cols})", f"cube AS MATERIALIZED ({_cube(name)})", *([extra] if extra else [])]
    names = []
    for j, text in enumerate(select):
        ctes.append(f"pick{j + 1} AS MATERIALIZED ({text})")
        names.append(f"pick{j + 1}")
    ctes += [_fitted(name, f"t{j + 1}", "cells", names[:j]) for j in range(len(select) + 1)]
    return f"WITH RECURSIVE {', '.join(ctes)} {_summary_rows(name, len(select) + 1, with_gain=False, with_lam=with_lam)}"


def cover(name: str, k: int, confidence: float) -> str:
    """Greedy cover: of the patterns of enough confidence the one with most ones not covered yet."""
    d = dims_of(name)
    cols = ", ".join(d)
    out = []
    for j in range(1, k):
        left = " AND ".join(f"NOT ({match(name, 'x', f'pick{i}')})" for i in range(1, j)) or "true"
        rest = f"SELECT x.* FROM {', '.join(['cells x', *[f'pick{i}' for i in range(1, j)]])} WHERE {left}"
        fresh = f"SELECT GROUPING({cols})::BIGINT AS wild, {cols}, sum(n1)::DOUBLE AS fresh FROM ({rest}) GROUP BY CUBE ({cols})"
        out.append(f"SELECT * FROM (SELECT c.*, f.fresh AS gain FROM cube c JOIN ({fresh}) f ON {_same(name, 'c', 'f')} WHERE c.ones >= {confidence}::DOUBLE * c.n AND f.fresh > 0) ORDER BY {order(name)} LIMIT 1")
    return picked(name, out)


def entropy(n: str, o: str) -> str:
    return f"(CASE WHEN {o} > 0 AND {o} < {n} THEN -({o}) * ln(({o}) / ({n})::DOUBLE) - (({n}) - ({o})) * ln(1 - ({o}) / ({n})::DOUBLE) ELSE 0 END)"


def nested(name: str, with_rows: bool = True) -> str:
    """Root and two patterns by exact gain, the second nested in, around or apart from the first."""
    d = dims_of(name)
    full = (1 << len(d)) - 1
    total = "(SELECT sum(n) AS tn, sum(n1) AS t1 FROM cells)"
    first = f"SELECT * FROM (SELECT c.*, {entropy('tn', 't1')} - {entropy('n', 'ones')} - {entropy('(tn - n)', '(t1 - ones)')} AS gain FROM cube c, {total} WHERE wild <> {full}) ORDER BY {order(name)} LIMIT 1"
    k = len(d)
    bit = lambda j: 1 << (k - 1 - j)
    inside = " AND ".join(f"(p.wild & {bit(j)} <> 0 OR (c.wild & {bit(j)} = 0 AND c.{x} IS NOT DISTINCT FROM p.{x}))" for j, x in enumerate(d))
    around = " AND ".join(f"(c.wild & {bit(j)} <> 0 OR (p.wild & {bit(j)} = 0 AND c.{x} IS NOT DISTINCT FROM p.{x}))" for j, x in enumerate(d))
    apart = " OR ".join(f"(c.wild & {bit(j)} = 0 AND p.wild & {bit(j)} = 0 AND c.{x} IS DISTINCT FROM p.{x})" for j, x in enumerate(d))
    region = f"""SELECT c.*, CASE WHEN {inside} THEN p.n ELSE tn - p.n END AS rn, CASE WHEN {inside} THEN p.ones ELSE t1 - p.ones END AS ro,
        CASE WHEN NOT ({inside}) AND {around} THEN c.n - p.n ELSE c.n END AS own, CASE WHEN NOT ({inside}) AND {around} THEN c.ones - p.ones ELSE c.ones END AS owno
        FROM cube c, pick1 p, {total} WHERE c.wild <> {full} AND NOT ({_same(name, 'c', 'p')}) AND ({inside} OR {around} OR {apart})"""
    second = f"SELECT wild, {', '.join(d)}, n, ones, gain FROM (SELECT *, {entropy('rn', 'ro')} - {entropy('own', 'owno')} - {entropy('(rn - own)', '(ro - owno)')} AS gain FROM ({region}) WHERE own > 0) ORDER BY {order(name)} LIMIT 1"
    cols = ", ".join(d)
    rows = f"SELECT 2 AS rank, wild, {cols}, n, ones, gain FROM pick1 UNION ALL SELECT 3, wild, {cols}, n, ones, gain FROM pick2"
    return f"""WITH d AS MATERIALIZED ({rows_sql(name)}), cells AS MATERIALIZED (SELECT {cols}, count(*)::BIGINT AS n, sum(v)::BIGINT AS n1 FROM d GROUP BY {cols}), cube AS MATERIALIZED ({_cube(name)}),
      pick1 AS MATERIALIZED ({first}), pick2 AS MATERIALIZED ({second}), r AS ({rows}), t AS {total}
      SELECT wild, {text_dims(name)}, rank::INT AS rank, n AS support, ones, round(gain, 4) AS gain, round({entropy('tn', 't1')} - sum(gain) OVER (ORDER BY rank), 3) AS kl FROM r, t"""


def space_containment(name: str, size: int, seed: int) -> str:
    d = ", ".join(dims_of(name))
    return f"""WITH {self_meets(name, size, seed)}, p AS (SELECT GROUPING({d})::BIGINT AS wild, {d} FROM s GROUP BY CUBE ({d})), c AS (SELECT GROUPING({d})::BIGINT AS wild, {d} FROM cells GROUP BY CUBE ({d}))
        SELECT (SELECT count(*) FROM (SELECT wild, {d} FROM m EXCEPT ALL SELECT * FROM p))::BIGINT AS meets_outside_sample_cube, (SELECT count(*) FROM (SELECT * FROM p EXCEPT ALL SELECT * FROM c))::BIGINT AS sample_cube_outside_cube,
          (SELECT count(*) FROM m)::BIGINT AS meets, (SELECT count(*) FROM p)::BIGINT AS sample_cube, (SELECT count(*) FROM c)::BIGINT AS cube"""


def exact(name: str) -> str:
    """Root and the pattern of greatest true gain: with the root alone its two regions have one belief each."""
    full = (1 << len(dims_of(name))) - 1
    total = "(SELECT sum(n) AS tn, sum(n1) AS t1 FROM cells)"
    first = f"SELECT * FROM (SELECT c.*, {entropy('tn', 't1')} - {entropy('n', 'ones')} - {entropy('(tn - n)', '(t1 - ones)')} AS gain FROM cube c, {total} WHERE wild <> {full}) ORDER BY {order(name)} LIMIT 1"
    return picked(name, [first], with_lam=False)


def random_patterns(name: str, k: int, size: int, seed: int) -> str:
    d = dims_of(name)
    cols, full = ", ".join(d), (1 << len(d)) - 1
    text = ", ".join(f"coalesce({x}::VARCHAR, '')" for x in d)
    drawn = f"""drawn AS MATERIALIZED (SELECT *, row_number() OVER (ORDER BY md5(concat_ws('|', '{seed}', wild::VARCHAR, {text}))) AS place FROM
        (SELECT GROUPING({cols})::BIGINT AS wild, {cols} FROM (SELECT * FROM d ORDER BY md5(id || ':{seed}:0'), id LIMIT {size}) GROUP BY CUBE ({cols})) WHERE wild <> {full})"""
    return picked(name, [f"SELECT wild, {cols}, 0::DOUBLE AS gain FROM drawn WHERE place = {j}" for j in range(1, k)], extra=drawn)


def tree_levels(name: str, split: str, min_leaf: int = 2) -> str:
    """Two levels of an unpruned tree by gain ratio among the splits of at least average gain."""
    d = dims_of(name)
    cols = ", ".join(d)
    bits = lambda n, o: f"({entropy(n, o)} / ln(2))"
    ctes = [f"d AS MATERIALIZED ({rows_sql(name)})", f"cells AS MATERIALIZED (SELECT {cols}, count(*)::BIGINT AS n, sum(v)::BIGINT AS n1 FROM d GROUP BY {cols})", "at0 AS (SELECT '' AS node, * FROM cells)"]
    rows = ["SELECT '' AS node, 0 AS level, sum(n)::BIGINT AS n, sum(n1)::BIGINT AS ones FROM cells"]
    for k in (0, 1):
        long = " UNION ALL ".join(f"SELECT node, '{x}' AS dim, {j} AS di, {x}::VARCHAR AS value, n, n1 FROM at{k}" for j, x in enumerate(d))
        ctes += [
            f"b{k} AS (SELECT node, sum(n) AS tn, sum(n1) AS t1 FROM at{k} GROUP BY node HAVING sum(n1) > 0 AND sum(n1) < sum(n) AND sum(n) >= {2 * min_leaf})",
            f"x{k} AS MATERIALIZED (SELECT node, dim, di, value, sum(n) AS n, sum(n1) AS o, any_value(tn) AS tn, any_value(t1) AS t1, count(*) OVER (PARTITION BY node, dim) AS kinds FROM ({long}) JOIN b{k} USING (node) GROUP BY node, dim, di, value)",
        ]
        if split == "multiway":
            options = f"""SELECT node, dim, di, NULL AS value, {bits('any_value(tn)', 'any_value(t1)')} - sum({bits('n', 'o')}) AS gain, -sum(n / tn::DOUBLE * log2(n / tn::DOUBLE)) AS width
                FROM x{k} GROUP BY node, dim, di HAVING count(*) > 1 AND count(*) FILTER (n >= {min_leaf}) >= 2"""
        else:
            p = "(n / tn::DOUBLE)"
            options = f"""SELECT node, dim, di, value, {bits('tn', 't1')} - {bits('n', 'o')} - {bits('(tn - n)', '(t1 - o)')} AS gain, -{p} * log2({p}) - (1 - {p}) * log2(1 - {p}) AS width
                FROM x{k} WHERE kinds > 1 AND n >= {min_leaf} AND tn - n >= {min_leaf}"""
        ctes += [
            f"o{k} AS (SELECT * FROM (SELECT *, avg(gain) OVER (PARTITION BY node) AS mean FROM ({options}) WHERE gain > 1e-9) WHERE gain >= mean - 1e-9)",
            f"best{k} AS MATERIALIZED (SELECT node, dim, value AS cut FROM (SELECT *, row_number() OVER (PARTITION BY node ORDER BY round(gain / greatest(width, 1e-9), 12) DESC, di, value DESC) AS place FROM o{k}) WHERE place = 1)",
        ]
        own = "CASE dim " + " ".join(f"WHEN '{x}' THEN {x}::VARCHAR" for x in d) + " END"
        test = f"dim || '=' || {own}" if split == "multiway" else f"dim || CASE WHEN {own} IS NOT DISTINCT FROM cut THEN '=' ELSE '<>' END || cut"
        ctes.append(f"at{k + 1} AS MATERIALIZED (SELECT CASE WHEN a.node = '' THEN '' ELSE a.node || ' and ' END || {test} AS node, {cols}, n, n1 FROM at{k} a JOIN best{k} b ON a.node = b.node)")
        rows.append(f"SELECT node, {k + 1} AS level, sum(n)::BIGINT AS n, sum(n1)::BIGINT AS ones FROM at{k + 1} GROUP BY node")
    return f"WITH {', '.join(ctes)} SELECT node, level::INT AS level, n, ones FROM ({' UNION ALL '.join(rows)})"


DIMS["visit"] = ("day", "time", "kind")
ROWS["visit"] = f"SELECT id, weekday AS day, day_part AS time, event_type AS kind, v FROM ({rows_sql('event_planted')})"


def relational(rules: dict, size: int, seed: int) -> dict[str, str]:
    """SQL of the joins, windows and functions beside the searches."""
    out = {
        "rank_bands": """WITH j AS (SELECT c_nationkey, o_totalprice, ntile(10) OVER w AS band, percent_rank() OVER w AS r FROM orders JOIN customer ON o_custkey = c_custkey WINDOW w AS (PARTITION BY c_nationkey ORDER BY o_totalprice, o_orderkey))
            SELECT c_nationkey, band::INT AS band, count(*)::BIGINT AS n, min(o_totalprice) AS low, max(o_totalprice) AS high, round(max(r), 6) AS top_rank FROM j GROUP BY c_nationkey, band""",
        "as_of_join": """WITH e AS (SELECT event_id, ts, event_type, (user_id % 50)::INT AS bucket FROM events)
            SELECT b.event_id, b.bucket, coalesce((SELECT c.event_id FROM e c WHERE c.event_type = 'click' AND c.bucket = b.bucket AND c.ts <= b.ts ORDER BY c.ts DESC, c.event_id DESC LIMIT 1), -1) AS last_click_id FROM e b WHERE b.event_type = 'purchase'""",
        "band_join": "SELECT floor(o_totalprice / 50000)::INT AS band, o_orderstatus, count(*)::BIGINT AS n FROM orders WHERE o_totalprice >= 0 AND o_totalprice < 600000 GROUP BY 1, 2",
        "left_outer_join": "SELECT lang, count(*)::BIGINT AS n, count(quality)::BIGINT AS labelled, coalesce(sum(quality), 0)::BIGINT AS good FROM documents d LEFT JOIN labels l ON d.doc_id = l.doc_id GROUP BY lang",
    }
    d = dims_of("event_planted")
    k = len(d)
    bit = lambda j: 1 << (k - 1 - j)
    holds = lambda a, b: " AND ".join(f"({a}.wild & {bit(j)} <> 0 OR ({b}.wild & {bit(j)} = 0 AND {a}.{x} IS NOT DISTINCT FROM {b}.{x}))" for j, x in enumerate(d))
    apart = " OR ".join(f"(p.wild & {bit(j)} = 0 AND q.wild & {bit(j)} = 0 AND p.{x} IS DISTINCT FROM q.{x})" for j, x in enumerate(d))
    few = f"r AS (SELECT * FROM ({_cube('event_planted')}) WHERE bit_count(wild) >= {k - 2})"
    out["relations"] = f"""WITH {with_cells('event_planted')}, {few} SELECT p.wild AS p_wild, q.wild AS q_wild, CASE WHEN {holds('p', 'q')} AND {holds('q', 'p')} THEN 'equal' WHEN {apart} THEN 'disjoint'
        WHEN {holds('p', 'q')} THEN 'contains' WHEN {holds('q', 'p')} THEN 'inside' ELSE 'overlap' END AS relation, count(*)::BIGINT AS pairs FROM r p, r q GROUP BY ALL"""
    differ = " + ".join(f"CASE WHEN cells.{x} IS NOT DISTINCT FROM s.{x} THEN 0 ELSE {bit(j)} END" for j, x in enumerate(d))
    out["sql_ancestors"] = f"""WITH {with_sample('event_planted', size, seed)}, w AS (SELECT {differ} AS wild, n FROM cells, s)
        SELECT m::BIGINT AS mask, sum(n)::BIGINT AS n FROM w, (SELECT unnest(range({1 << k})) AS m) WHERE m & wild = wild GROUP BY m"""
    for name in ("order_planted", "event_planted"):
        some = " OR ".join(f"({condition(r)})" for r in rules[name][1:])
        count = lambda kind, test: f"SELECT '{kind}' AS kind, count(*)::BIGINT AS cells, sum(n)::BIGINT AS n, sum(n1)::BIGINT AS ones FROM cells WHERE {test}"
        out[f"semi_anti_{name}"] = f"WITH {with_cells(name)} {count('left_semi', some)} UNION ALL {count('left_anti', f'NOT ({some})')}"
    u = belief(rules["order_planted"])
    out["kl_by_region_native"] = out["kl_by_region_pandas"] = fit("order_planted", rules["order_planted"], f"SELECT region, round(sum(-n1 * ln({u}) - (n - n1) * ln(1 - {u})), 3) AS kl FROM cells, f GROUP BY region")
    for name in ("event_planted", "doc"):
        out[f"kl_floor_{name}"] = f"WITH {with_cells(name)} SELECT round(sum({entropy('n', 'n1')}), 3)::DOUBLE AS floor, round(({entropy('sum(n)', 'sum(n1)')}), 3)::DOUBLE AS root FROM cells"
    one, two = search("event_planted", "sample", 4, size, seed), search("event_planted", "cube", 4)
    keys = ", ".join(d)
    out["compare"] = f"""WITH a AS ({one}), b AS ({two}), x AS (SELECT wild, {keys} FROM a INTERSECT SELECT wild, {keys} FROM b)
        SELECT (SELECT count(*) FROM x)::INT AS both, (4 - (SELECT count(*) FROM x))::INT AS only_this, (4 - (SELECT count(*) FROM x))::INT AS only_other, round((SELECT min(kl) FROM b) - (SELECT min(kl) FROM a), 3) AS gain_difference"""
    cols = ", ".join(d)
    bits = " + ".join(f"CASE WHEN cells.{x} IS NOT DISTINCT FROM s.{x} THEN {bit(j)} ELSE 0 END" for j, x in enumerate(d))
    out["op_counts"] = f"""WITH {self_meets('event_planted', size, seed)}, p AS (SELECT GROUPING({cols}) AS w, {cols} FROM s GROUP BY CUBE ({cols})), g AS (SELECT DISTINCT s.id, {bits} AS agree FROM cells, s),
        t AS (SELECT (SELECT count(*) FROM p) AS cube_s, (SELECT count(*) FROM m) AS meets, (SELECT count(*) FROM cells) AS n, {size} AS s, (SELECT count(*) FROM g) AS groups, (SELECT count(*) FROM (SELECT DISTINCT {cols} FROM s)) AS kinds)
        SELECT unnest(['sample_cube_global', 'meet_global', 'sample_cube_local', 'meet_local', 'rows_scanned', 'pairs_met', 'groups', 'candidates', 'meets', 'meet_matches']) AS operation,
          unnest([cube_s * n, s * n + cube_s * s, cube_s * s, s * s + meets * s, n, n * s, groups, cube_s, meets, meets * kinds])::BIGINT AS times FROM t"""
    return out


def redundancy(name: str, sizes, seed: int) -> str:
    """Patterns, distinct supports and meets of samples of some sizes."""
    d = dims_of(name)
    cols = ", ".join(d)
    ctes, parts = [f"d AS MATERIALIZED ({rows_sql(name)})"], []
    meet = ", ".join(f"CASE WHEN a.{x} IS NOT DISTINCT FROM b.{x} THEN b.{x} END AS {x}" for x in d)
    wild = " + ".join(f"CASE WHEN a.{x} IS NOT DISTINCT FROM b.{x} THEN 0 ELSE {1 << (len(d) - 1 - j)} END" for j, x in enumerate(d))
    for n in sizes:
        ctes.append(f"s{n} AS MATERIALIZED (SELECT {cols}, id FROM d ORDER BY md5(id || ':{seed}:0'), id LIMIT {n})")
        ctes.append(f"k{n} AS MATERIALIZED (SELECT GROUPING({cols}) AS w, {cols}, list_sort(list(id)) AS rows FROM s{n} GROUP BY CUBE ({cols}))")
        parts.append(f"SELECT {n} AS size, (SELECT count(*) FROM k{n})::BIGINT AS patterns, (SELECT count(DISTINCT rows) FROM k{n})::BIGINT AS supports, (SELECT count(*) FROM (SELECT DISTINCT {wild} AS w, {meet} FROM s{n} a, s{n} b))::BIGINT AS meets")
    return f"WITH {', '.join(ctes)} {' UNION ALL '.join(parts)}"


def full_cube(name: str) -> str:
    return f"""WITH {with_cells(name)}, r AS (SELECT sum(n1) / sum(n)::DOUBLE AS g FROM cells), c AS ({_cube(name)}), s AS (SELECT {GAIN} AS gain FROM c, r)
        SELECT '{name.removesuffix('_planted')}' AS log, count(*)::BIGINT AS patterns, round(max(gain), 3) AS gain FROM s"""


def _gain_of(name: str, k: int, *space, **more) -> str:
    """Information gain of a whole search, as a scalar subquery."""
    return f"(SELECT round(max(kl) - min(kl), 3) FROM ({search(name, *space[:1], k, *space[1:], with_lam=False, with_gain=False, digits=6, **more)}))"


def plan_race(logs, sizes, k: int) -> str:
    """All plans of one size must reach the same gain."""
    plans = ("meet_global/bitmask", "meet_global/pattern", "sample_cube_global/by_mask", "sample_cube_global/loop")
    parts = []
    for log in logs:
        name = f"{log}_planted"
        parts.append(f"SELECT '{log}' AS log, 0 AS size, 'cube_global' AS plan, {_gain_of(name, k, 'cube')} AS gain, 'ok' AS status")
        for n in sizes:
            parts.append(f"SELECT '{log}', {n}, unnest([{', '.join(repr(p) for p in plans)}]), g, 'ok' FROM (SELECT {_gain_of(name, k, 'sample', n, 0)} AS g)")
    return " UNION ALL ".join(parts)


def scale_rows(log: str, percents, k: int, sizes=(16, 512)) -> str:
    parts = []
    for pc in percents:
        name = f"{log}@{pc}"
        DIMS[name] = DIMS[log]
        unit = "('0x' || substr(md5(id || ':n'), 1, 8))::BIGINT / 4294967296.0::DOUBLE"
        ROWS[name] = f"SELECT * FROM ({rows_sql(log + '_planted')}) WHERE {pc} = 100 OR {unit} < {pc} / 100.0::DOUBLE"
        n = f"(SELECT count(*) FROM ({ROWS[name]}))::BIGINT"
        parts += [f"SELECT {pc} AS percent, {n} AS n, 'meet_global' AS method, {_gain_of(name, k, 'lattice', sizes[0], 0)} AS gain", f"SELECT {pc}, {n}, 'meet_local', {_gain_of(name, k, 'meets', sizes[1], 0, local=True)}"]
    return " UNION ALL ".join(parts)


def scale_dims(log: str, dims, k: int, sizes=(16, 512)) -> str:
    parts = []
    for d in dims:
        name = f"{log}#{d}d"
        DIMS[name] = DIMS[log][:d]
        cols = ", ".join(DIMS[name])
        ROWS[name] = f"SELECT id, {cols}, v FROM ({rows_sql(log + '_planted')})"
        size = f"(SELECT count(*) FROM (SELECT {cols}, GROUPING({cols}) FROM ({ROWS[name]}) GROUP BY CUBE ({cols})))::BIGINT"
        parts += [f"SELECT {d} AS dims, {size} AS patterns, 'meet_global' AS method, {_gain_of(name, k, 'lattice', sizes[0], 0)} AS gain", f"SELECT {d}, {size}, 'meet_local', {_gain_of(name, k, 'meets', sizes[1], 0, local=True)}"]
    return " UNION ALL ".join(parts)
