"""Helpers that the text operators share: table access, scratch storage, private column names, small tables of frequent values."""

from __future__ import annotations

import os
import tempfile
import uuid
from contextlib import contextmanager

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

#: ASCII white space, the only word separator of every operator here (fixed values).
WORD = "[^\\x20\\x09-\\x0D]+"


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def scratch_dir(spark: SparkSession) -> str:
    """The shared folder of ``spark.checkpoint.dir``.

    Where that is unset (tests), ``OUTSUM_SCRATCH`` or a private folder of this machine; the latter only if
    driver and executors are one process, for other machines would not see it.
    """
    folder = spark.conf.get("spark.checkpoint.dir", None) or os.environ.get("OUTSUM_SCRATCH")
    if not folder:
        master = spark.conf.get("spark.master", "local")
        if not master.startswith("local") or master.startswith("local-cluster"):
            raise RuntimeError("set spark.checkpoint.dir to a folder that driver and executors share")
        folder = os.path.join(tempfile.gettempdir(), "outsum-scratch")
    return folder.rstrip("/")


def bounded_batches(df: DataFrame, limit: int = 4 << 20) -> DataFrame:
    """``df``, after limiting Arrow batches of its session to ``limit`` bytes (a runtime setting; a smaller one stays)."""
    key = "spark.sql.execution.arrow.maxBytesPerBatch"
    conf = df.sparkSession.conf
    try:
        now = int(str(conf.get(key)).rstrip("b"))
    except ValueError:
        now = -1
    if now <= 0 or now > limit:
        conf.set(key, str(limit))
    return df


#: Folders that written() made and nobody removed yet.
_left: list[str] = []


def written(df: DataFrame, label: str) -> DataFrame:
    """``df`` as a Parquet table in the shared folder: cuts lineage and survives lost executors."""
    spark = df.sparkSession
    path = f"{scratch_dir(spark)}/{label}-{uuid.uuid4().hex}"
    df.write.parquet(path)
    _left.append(path)
    out = spark.read.schema(df.schema).parquet(path)
    out._scratch = path
    return out


def _delete(spark: SparkSession, path: str) -> None:
    p = spark._jvm.org.apache.hadoop.fs.Path(path)
    p.getFileSystem(spark._jsparkSession.sessionState().newHadoopConf()).delete(p, True)
    if path in _left:
        _left.remove(path)


def discard(*tables: DataFrame) -> None:
    """Removes tables of written() that no later plan reads."""
    for t in tables:
        if path := getattr(t, "_scratch", None):
            _delete(t.sparkSession, path)


@contextmanager
def scratch_scope(spark: SparkSession, keep=lambda: ()):
    """Removes at its end what written() made inside, but for the paths that ``keep()`` gives.

    For callers that store an operator's result: its plan reads the scratch tables until then.
    """
    before = set(_left)
    yield
    for path in [p for p in _left if p not in before and p not in keep()]:
        _delete(spark, path)


def crc_mod(column, modulus: int):
    """crc32 of the id as text, modulo; a null id counts as the empty text."""
    return F.crc32(F.coalesce(column.cast("string"), F.lit(""))) % modulus


def row_key(id_col: str = "doc_id", text_col: str = "text"):
    """A 64-bit key of a row's id and text, so that repeated ids with different texts stay apart."""
    return F.xxhash64(F.col(id_col), F.col(text_col))


def fresh(df: DataFrame, *names: str) -> list[str]:
    """The names, lengthened until no column of ``df`` has them (in any case)."""
    taken = {c.lower() for c in df.columns}
    out = []
    for n in names:
        while n.lower() in taken:
            n = "_" + n
        taken.add(n.lower())
        out.append(n)
    return out


def without(df: DataFrame, *names: str) -> DataFrame:
    """``df`` without the columns of these names (in any case): an operator's output takes the place of its namesakes."""
    lost = {n.lower() for n in names}
    return df.select(*[F.col(f"`{c}`") for c in df.columns if c.lower() not in lost]) if any(c.lower() in lost for c in df.columns) else df


_BINS, _SLOTS = 16, 4096


def frequent(counts: DataFrame, key: str, n: str, limit: int):
    """Condition on a row of ``counts`` (key: long, n: count): true for at most ``limit`` rows, those of the highest counts.

    Counts fall into ``_BINS`` bins a doubling; the bin that no longer fits whole gives the keys of its first hash
    slots, so ties of any number stay bounded and nothing is sorted or sent but the sizes of the bins.
    """
    bin_ = F.floor(F.log2(F.col(n).cast("double")) * _BINS).cast("int")
    sizes = [(r[0], r[1]) for r in counts.groupBy(bin_.alias("b")).agg(F.count(F.lit(1)).alias("k")).collect()]
    room, floor_ = limit, None
    for b, k in sorted(sizes, reverse=True):
        if k > room:
            break
        room, floor_ = room - k, b
    whole = F.lit(False) if floor_ is None else bin_ >= floor_
    rest = [b for b, _ in sizes if floor_ is None or b < floor_]
    if not rest or not room:
        return whole
    part, slot = max(rest), F.pmod(F.xxhash64(key), F.lit(_SLOTS))
    cut = -1
    for s, k in sorted((r[0], r[1]) for r in counts.filter(bin_ == part).groupBy(slot.alias("s")).agg(F.count(F.lit(1)).alias("k")).collect()):
        if k > room:
            break
        room, cut = room - k, s
    return whole | ((bin_ == part) & (slot <= cut))
