"""Each pipeline stage against a plain version of what it must do, on a small table of documents."""

import collections

import pytest
from pyspark.sql import functions as F

import corpus_pipeline as cp
from outsum.llm import common, decontaminate, pii

from .test_text_ops import DOCS, EDGE, join_brute, near_copies, words

SF = "/root/testdata/sf0.001"


def table_of(spark):
    bench = [r["text"] for r in spark.read.parquet(f"{SF}/benchmark.parquet").orderBy("item_id").collect()]
    texts = near_copies(6, 1, 1) + near_copies(4, 2, 20) + [" ".join(words(90, i, 3000)) for i in range(6)] + [f"{' '.join(words(40, 50, 3000))} {bench[0]} end", "write to me.you@mail.org or +1 (555) 555-0100 today"] + EDGE
    rows = [(i, t, "en", f"s{i % 3}" if i % 7 else None, len(t or "")) for i, t in enumerate(texts)]
    rows += [rows[0], (None, "no id but some text here", None, None, None), (200, texts[12], "en", "s1", 3)]
    return spark.createDataFrame(rows, DOCS).withColumn("extra", F.lit("kept")), rows


def test_stages(spark, tmp_path):
    docs, rows = table_of(spark)
    assert [n for n, _ in cp.STAGES] and len(cp.STAGES) == 5
    d = docs
    seen = []
    for i, (_, stage) in enumerate(cp.STAGES):
        out = stage(spark, d, SF)
        if i < 4:
            assert out.dtypes == docs.dtypes
        out.write.parquet(str(tmp_path / str(i)))
        d = spark.read.parquet(str(tmp_path / str(i)))
        seen.append(d)
    lang, near, clean, private, mix = (x.collect() for x in seen)
    has_letter = [r for r in rows if any(c.isalpha() for c in r[1] or "")]
    assert len(lang) == len(has_letter)
    want = join_brute([(r[0] if r[0] is not None else 10**6, r[1]) for r in has_letter])
    assert sorted(r["doc_id"] if r["doc_id"] is not None else 10**6 for r in near) == sorted({c for _, c in want.values()})
    found = {r["doc_id"] for r in decontaminate.contaminated(seen[1].withColumn("rk", F.lit(0).cast("long")), spark.read.parquet(f"{SF}/benchmark.parquet")).collect()}
    assert found == {16} and {r["doc_id"] for r in clean} == {r["doc_id"] for r in near} - found
    before = {r["doc_id"]: r["text"] for r in clean}
    for r in private:
        assert (r["text"] == before[r["doc_id"]]) == (r["doc_id"] != 17) and r["n_chars"] == len(r["text"])
    assert pii.base_spans(next(r["text"] for r in private if r["doc_id"] == 17)) == []
    copies = collections.Counter((r["doc_id"], r["text"]) for r in mix)
    assert set(k[0] for k in copies) <= {r["doc_id"] for r in private} and max(copies.values()) <= 3
    assert all(r["extra"] == "kept" for r in mix)


def test_run_leaves_only_its_result(spark):
    before = set(common._left)
    out = cp.run(spark, SF)
    assert out.count() > 100 and set(common._left) - before == {out._scratch}
    docs = spark.read.parquet(f"{SF}/documents.parquet")
    assert out.columns == [*docs.columns, "mx_copy"] and out.join(docs, "doc_id", "left_anti").count() == 0
    common.discard(out)
    assert set(common._left) == before


def test_empty_table(spark):
    docs, _ = table_of(spark)
    none = docs.filter("doc_id = -1")
    for _, stage in cp.STAGES:
        assert stage(spark, none, SF).count() == 0


@pytest.mark.parametrize("name", ["near_duplicates"])
def test_repeats_leave_once(spark, name):
    t = " ".join(words(30, 1))
    d = spark.createDataFrame([(5, t, "en", "s", 1)] * 3 + [(7, t, "en", "s", 1), (8, "", "en", "s", 0), (8, "", "en", "s", 0), (9, None, "en", "s", 0)], DOCS)
    got = sorted(r["doc_id"] for r in dict(cp.STAGES)[name](spark, d, SF).collect())
    assert got == [5, 8, 8, 9]
