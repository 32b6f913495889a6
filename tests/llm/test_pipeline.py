import collections

import pytest
from pyspark.sql import functions as F

import corpus_pipeline as cp
from bicount.llm import decontaminate, minmax_dedup, quality_fm, quality_rules
from bicount.llm.store import stash

COLUMNS = ["doc_id", "text", "lang", "source", "n_chars"]


@pytest.fixture(scope="module")
def steps(spark, sf):
    """What each stage gets and gives."""
    docs, out = spark.read.parquet(f"{sf}/documents.parquet"), []
    for name, f in cp.STAGES:
        after = stash(f(spark, docs, sf), name)
        out.append((name, docs, after))
        docs = after
    return out


def ids(df):
    return {r.doc_id for r in df.select("doc_id").collect()}


def test_stages(steps):
    assert [n for n, *_ in steps] == ["quality_classifier", "quality_rules", "near_duplicates", "decontamination", "packing"]
    assert all(after.columns == COLUMNS for _, _, after in steps[:-1])
    assert all(ids(after) <= ids(before) for _, before, after in steps)


def test_each_stage_does_what_its_operator_says(spark, sf, steps):
    lab = spark.read.parquet(f"{sf}/labels.parquet")
    (_, d, got), (_, d1, got1), (_, d2, got2), (_, d3, got3), (_, d4, got4) = steps
    assert ids(got) == ids(quality_fm.score(d, quality_fm.fit(d, lab)).where("predicted = 1"))
    assert ids(got1) == ids(quality_rules.apply_rules(d1, lab.where("quality = 1")).where("kept"))
    assert ids(got2) == ids(minmax_dedup.near_duplicates(d2, 5, 80).where("kept"))
    assert ids(got3) == ids(decontaminate.contamination(d3, spark.read.parquet(f"{sf}/benchmark.parquet")).where("not contaminated"))
    assert ids(got4) == ids(d4)


def test_run_is_the_stages(spark, sf, steps):
    key = lambda rows: collections.Counter((r.doc_id, r.start, r.length, r.ids_crc32) for r in rows)
    assert key(cp.run(spark, sf).collect()) == key(steps[-1][2].collect())


def test_odd_rows(spark, sf):
    """Null, empty and repeated rows take no other row away, and each stage treats them as stated."""
    docs = spark.read.parquet(f"{sf}/documents.parquet").where("doc_id < 60")
    text = "plain words of a clean document that nobody has seen before " * 12
    odd = spark.createDataFrame([(None, None, None, None, None), (None, "", "en", "s", 0), (90_000, None, None, None, None), (90_000, None, None, None, None), (90_001, text, None, None, 1), (90_001, text, None, None, 1), (None, text + "tail", None, "s", 1)], docs.schema)
    both = docs.unionByName(odd).withColumn("score", F.lit("clash"))
    count = lambda df: collections.Counter((r.doc_id, r.text) for r in df.collect())
    of_odd = {(r.doc_id, r.text) for r in odd.collect()}
    classified = stash(cp.quality_classifier(spark, both, sf), "odd")
    assert classified.columns == [*COLUMNS, "score"]
    assert {k: n for k, n in count(classified).items() if k not in of_odd} == count(cp.quality_classifier(spark, docs, sf))
    ruled = count(cp.quality_rules(spark, both, sf))
    assert not [k for k in ruled if not (k[1] or "").strip()]
    single = count(cp.near_duplicates(spark, both, sf))
    assert single[90_000, None] == 1 and single[None, None] == 1 and single[None, ""] == 1 and single[None, text + "tail"] == 1
    assert single[90_001, text] == 1 and sum(single.values()) <= both.count() - 2
    assert count(cp.decontamination(spark, odd, sf)) == count(odd)
    packed = collections.Counter(r.doc_id for r in cp.pack(spark, odd, sf).collect())
    assert set(packed) == {None, 90_000, 90_001}
    none = docs.where("false")
    for name, f in cp.STAGES:
        assert f(spark, none, sf).count() == 0, name
