"""The corpus pipeline: language ID, near duplicates, decontamination, personal data, mixing.

Each stage takes (spark, docs, sf_dir) and returns documents with the same columns; the last one adds
mx_copy, the number of a document's copy in the mix.  run() writes each stage's result to the shared
scratch folder and reads it again, so a lost executor costs one stage at most.

Edge cases: empty inputs give empty outputs with the same columns; null texts have no letter, so the
first stage rejects them; nulls in other columns and extra columns pass through (of columns named like an operator's own
outputs, those of the mix, mx_..., give way); of rows that are repeated in full, the second stage keeps one.  Scratch tables of a
stage are removed once its result is stored.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from outsum.llm import decontaminate, langid, mixing, pii, shinglejoin
from outsum.llm.common import discard, scratch_scope, table, written

#: Share of its letters that a document's main language must have.
MIN_LANGUAGE_SCORE = 0.4


def language_id(spark, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Keeps documents with letters and a main language."""
    model = langid.train(docs)
    out = langid.identify(docs, model)
    return out.filter((F.col("li_lang") != "und") & (F.col("li_score") >= MIN_LANGUAGE_SCORE)).select(*docs.columns)


def near_duplicates(spark, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Keeps the document of least doc_id of each group of linked ones; texts without words link with nothing."""
    return shinglejoin.one_of_each(docs)


def decontaminated(spark, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Drops documents that hold a benchmark item."""
    return decontaminate.clean(docs, table(spark, sf_dir, "benchmark"))


def private_data(spark, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Masks personal data in the texts; n_chars follows."""
    out = pii.mask(docs)
    if "n_chars" in docs.columns:
        out = out.withColumn("n_chars", F.length("text").cast(docs.schema["n_chars"].dataType))
    return out.select(*docs.columns)


def mixed(spark, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Each document as often as the mix takes it."""
    return mixing.mix(docs)


STAGES = [("language_id", language_id), ("near_duplicates", near_duplicates), ("decontaminated", decontaminated), ("private_data", private_data), ("mixed", mixed)]
ORACLE_SQL = None


def run(spark, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    for name, stage in STAGES:
        before = docs
        with scratch_scope(spark, keep=lambda: {docs._scratch}):
            docs = written(stage(spark, before, sf_dir), name)
        discard(before)
    return docs
