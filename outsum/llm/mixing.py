"""Mixing sources to target weights by systematic sampling, in DataFrame functions only.

Sources take the weights 5, 2, 1, 5, 2, 1, ... in code-point order with null last, and share all
words of the corpus; no target exceeds three times its source (the excess is shared anew by weight).
Every document of a source expects ``target / source_size`` copies.  Expected copies are
prefix-summed along a fixed order of the source, one offset is drawn for each source, and a document
is emitted once for each whole number its stretch of the sum crosses, so it comes ``floor`` or
``ceil`` of its expectation times.  The order is by size class first, which keeps taken words near target.

The prefix sum never gathers a source in one task: documents are counted in blocks of
(source, size class, id hash), blocks are summed by a window over the block table (at most
``size classes * 16**HASH_DIGITS`` rows a source), and ranks are taken inside blocks.

Edge cases: null text has size 0; null sources form one source; an empty table gives no rows; a
corpus without words gives targets of 0 and no copies.  Repeated rows are rows of their own (fully
equal ones share a rank order that cannot be told apart).  Texts of any length count whole.  Other columns pass through
unchanged, but for mx_ columns of the names made here, which are replaced.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import WORD, table, without, written

#: Weights by rank of source, and the most copies of a source.
WEIGHTS = (5, 2, 1)
MAX_EPOCHS = 3
#: Hex digits of the id hash that name a block.
HASH_DIGITS = 2
SEED = 17


def _cyclic_weight(rank):
    pick = (rank - 1) % len(WEIGHTS)
    out = F.lit(WEIGHTS[-1])
    for i, w in enumerate(WEIGHTS[:-1]):
        out = F.when(pick == i, w).otherwise(out)
    return out.cast("long")


def _size_class(size: str):
    """Length in bits and the four leading bits: sixteen classes for each doubling."""
    bits = F.length(F.bin(size))
    return (bits * 16 + F.expr(f"shiftright({size}, greatest(length(bin({size})) - 4, 0))")).cast("int")


def source_targets(sizes: DataFrame) -> DataFrame:
    """(mx_source, source_size, target) of a table of (mx_source, source_size): water filling.

    Sources are met by rising cap / weight; source k keeps its cap if, with all earlier ones capped,
    an equal level for the rest would lift it to the cap or above.
    """
    by_name = Window.orderBy(F.col("mx_source").asc_nulls_last())
    s = sizes.withColumn("w", _cyclic_weight(F.row_number().over(by_name)))
    s = s.withColumn("cap", F.col("source_size") * MAX_EPOCHS)
    by_ratio = Window.orderBy((F.col("cap") / F.col("w")).asc(), F.col("mx_source").asc_nulls_last())
    up_to = by_ratio.rowsBetween(Window.unboundedPreceding, -1)
    from_here = by_ratio.rowsBetween(0, Window.unboundedFollowing)
    everyone = Window.partitionBy(F.lit(1))
    s = s.select(
        "mx_source", "source_size", "w", "cap",
        F.sum("source_size").over(everyone).alias("total"),
        F.coalesce(F.sum("cap").over(up_to), F.lit(0)).alias("spent"),
        F.sum("w").over(from_here).alias("w_left"),
    ).withColumn("capped", F.col("cap") * F.col("w_left") <= (F.col("total") - F.col("spent")) * F.col("w"))
    level = F.min(F.when(~F.col("capped"), F.struct(F.col("spent"), F.col("w_left")))).over(everyone)
    s = s.withColumn("level", level)
    open_target = (F.col("total") - F.col("level.spent")) * F.col("w") / F.col("level.w_left")
    target = F.when(F.col("capped"), F.col("cap").cast("double")).otherwise(open_target)
    return s.select("mx_source", "source_size", target.alias("target"))


def copies(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", source_col: str = "source", seed: int = SEED) -> DataFrame:
    """``docs`` with mx_size, mx_source_size, mx_target and mx_copies."""
    docs = without(docs, *("mx_" + c for c in ("source", "size", "key", "class", "cell", "row", "rank", "source_size", "target", "copies", "copy", "at_source", "at_class", "at_cell", "for_source", "before")))
    key = F.md5(F.coalesce(F.col(id_col).cast("string"), F.lit("")).cast("binary"))
    size = F.coalesce(F.regexp_count(F.col(text_col), F.lit(WORD)), F.lit(0)).cast("long")
    d = docs.withColumns({"mx_source": F.col(source_col), "mx_size": size, "mx_key": key}).withColumns(
        {"mx_class": _size_class("mx_size"), "mx_cell": F.substring("mx_key", 1, HASH_DIGITS)}
    )
    cell = ["mx_source", "mx_class", "mx_cell"]
    blocks = written(d.groupBy(*cell).agg(F.count(F.lit(1)).alias("n"), F.sum("mx_size").alias("words")), "mix-blocks")
    targets = source_targets(blocks.groupBy("mx_source").agg(F.sum("words").alias("source_size")))
    before = Window.partitionBy("mx_source").orderBy("mx_class", "mx_cell").rowsBetween(Window.unboundedPreceding, -1)
    placed = blocks.select(*[F.col(c).alias("mx_at" + c[2:]) for c in cell], F.coalesce(F.sum("n").over(before), F.lit(0)).alias("mx_before"))
    t = targets.select(F.col("mx_source").alias("mx_for_source"), F.col("source_size").alias("mx_source_size"), F.col("target").alias("mx_target"))
    placed = placed.join(t, F.col("mx_at_source").eqNullSafe(F.col("mx_for_source"))).drop("mx_for_source")
    within = Window.partitionBy(*cell).orderBy("mx_key", id_col, "mx_size", "mx_row")
    d = d.withColumn("mx_row", F.xxhash64(*[F.col(c) for c in docs.columns if not c.startswith("mx_") and dict(docs.dtypes)[c][:3] not in ("map", "var")]))
    d = d.withColumn("mx_rank", F.row_number().over(within))
    d = d.join(placed, F.col("mx_source").eqNullSafe(F.col("mx_at_source")) & (F.col("mx_class") == F.col("mx_at_class")) & (F.col("mx_cell") == F.col("mx_at_cell")))
    tag = F.concat_ws(":", F.lit(str(seed)), F.coalesce(F.concat(F.lit("s"), F.col("mx_source")), F.lit("null")))
    offset = F.conv(F.substring(F.md5(tag.cast("binary")), 1, 8), 16, 10).cast("double") / F.lit(4294967296.0)
    rate = F.when(F.col("mx_source_size") > 0, F.col("mx_target") / F.col("mx_source_size")).otherwise(F.lit(0.0))
    rank = (F.col("mx_rank") + F.col("mx_before")).cast("double")
    n = F.floor(rate * rank + offset) - F.floor(rate * (rank - 1) + offset)
    return d.withColumn("mx_copies", n.cast("long")).select(*docs.columns, "mx_size", "mx_source_size", "mx_target", "mx_copies")


def mix(docs: DataFrame, **options) -> DataFrame:
    """The mixed corpus: each row once for each of its copies, numbered by mx_copy."""
    d = copies(docs, **options).filter("mx_copies > 0")
    return d.select(*docs.columns, F.explode(F.sequence(F.lit(1).cast("long"), "mx_copies")).alias("mx_copy"))


def op9_mix(spark, sf_dir) -> DataFrame:
    d = copies(table(spark, sf_dir, "documents").select("doc_id", "text", "source"))
    return d.select(
        "doc_id", F.col("mx_size").alias("size"), F.col("mx_source_size").alias("source_size"), F.col("mx_target").alias("target"), (F.col("mx_copies") * F.col("mx_size")).alias("taken"), F.col("mx_copies").alias("copies")
    )


OP9_SQL = rf"""
WITH d AS (
  SELECT doc_id, source, coalesce(len(regexp_extract_all(text, '[^\x20\x09-\x0D]+')), 0)::BIGINT AS size,
         md5(coalesce(doc_id::VARCHAR, '')) AS k FROM documents),
c AS (SELECT *, length(bin(size)) * 16 + (size >> greatest(length(bin(size)) - 4, 0)) AS cls, substr(k, 1, {HASH_DIGITS}) AS cell FROM d),
s AS (SELECT source, sum(size)::BIGINT AS source_size FROM c GROUP BY source),
w AS (SELECT *, CASE (row_number() OVER (ORDER BY source ASC NULLS LAST) - 1) % 3 WHEN 0 THEN {WEIGHTS[0]} WHEN 1 THEN {WEIGHTS[1]} ELSE {WEIGHTS[2]} END AS w,
             {MAX_EPOCHS} * source_size AS cap FROM s),
f AS (SELECT *, (SELECT sum(source_size) FROM s)::BIGINT AS total,
        coalesce(sum(cap) OVER o, 0)::BIGINT AS spent, (sum(w) OVER (ORDER BY cap / w, source ASC NULLS LAST ROWS BETWEEN CURRENT ROW AND UNBOUNDED FOLLOWING))::BIGINT AS w_left
      FROM w WINDOW o AS (ORDER BY cap / w, source ASC NULLS LAST ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING)),
g AS (SELECT *, cap * w_left <= (total - spent) * w AS capped FROM f),
l AS (SELECT spent AS l_spent, w_left AS l_left FROM g WHERE NOT capped ORDER BY spent, w_left LIMIT 1),
t AS (SELECT source, source_size,
        CASE WHEN capped THEN cap::DOUBLE ELSE ((total - l_spent) * w)::DOUBLE / l_left::DOUBLE END AS target
      FROM g LEFT JOIN l ON true),
r AS (SELECT c.*, t.source_size, t.target, row_number() OVER (PARTITION BY c.source ORDER BY cls, cell, k, doc_id, size) AS rk,
        ('0x' || substr(md5('{SEED}:' || coalesce('s' || c.source, 'null')), 1, 8))::BIGINT / 4294967296.0::DOUBLE AS u
      FROM c JOIN t ON c.source IS NOT DISTINCT FROM t.source),
n AS (SELECT *, CASE WHEN source_size > 0 THEN target / source_size::DOUBLE ELSE 0::DOUBLE END AS rate FROM r)
SELECT doc_id, size, source_size, target,
       (floor(rate * rk::DOUBLE + u) - floor(rate * (rk - 1)::DOUBLE + u))::BIGINT * size AS taken,
       (floor(rate * rk::DOUBLE + u) - floor(rate * (rk - 1)::DOUBLE + u))::BIGINT AS copies
FROM n
"""
