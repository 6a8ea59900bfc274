"""Every stage of the corpus pipeline on odd rows, clashing names and empty tables, and the whole on a small table."""

import pytest
from pyspark.sql import functions as F

import corpus_pipeline as cp

SF = "/root/testdata/sf0.001"
STAGES = dict(cp.STAGES)


@pytest.fixture(scope="module")
def docs(spark):
    return spark.read.parquet(f"{SF}/documents.parquet")


@pytest.fixture(scope="module")
def odd(spark, docs):
    good = docs.where("lang = 'en' and n_chars > 400").orderBy("doc_id").limit(6)
    rows = [(9001, None, "en", "a", 0), (9002, "", None, "a", 0), (9003, " \n", "en", None, 2), (None, "one two three four five six", "en", "b", 27), (9004, "la " * 4000, "fr", "b", 12000)]
    more = spark.createDataFrame(rows, docs.schema)
    clash = {c: F.lit(k) for k, c in enumerate(("__size", "__copies", "__key", "size", "__kept", "n", "key", "bucket", "kept"))}
    return good.unionByName(good).unionByName(more).withColumns(clash)


@pytest.mark.parametrize("name", [n for n, _ in cp.STAGES[:-1]])
def test_stages_keep_columns(spark, odd, name):
    out = STAGES[name](spark, odd, SF)
    assert out.columns == odd.columns and [t for _, t in out.dtypes] == [t for _, t in odd.dtypes]
    every = {tuple(r) for r in odd.collect()}
    assert {tuple(r) for r in out.collect()} <= every
    empty = STAGES[name](spark, odd.limit(0), SF)
    assert empty.columns == odd.columns and empty.count() == 0


def test_language_and_quality_decide_row_by_row(spark, odd):
    kept = cp.language(spark, odd, SF)
    assert kept.where("doc_id in (9001, 9002, 9003)").count() == 0
    good = kept.where("doc_id < 9000")
    assert good.count() == odd.where("doc_id < 9000").count()
    assert cp.quality(spark, odd, SF).where("doc_id = 9004 or doc_id is null or text is null").count() == 0


def test_near_duplicates_leave_one_of_a_group(spark, docs):
    rows = docs.where("lang = 'en' and n_chars > 400").orderBy("doc_id").limit(40)
    alone = cp.near_duplicates(spark, rows, SF)
    near = rows.withColumns({"doc_id": F.col("doc_id") + 10_000, "text": F.concat("text", F.lit(" and no more"))})
    out = cp.near_duplicates(spark, rows.unionByName(near), SF)
    assert sorted(r["doc_id"] for r in out.collect()) == sorted(r["doc_id"] for r in alone.collect())


def test_mixture_repeats_rows_of_heavy_sources(spark):
    rows = [(k, f"{k} " * 10, "en", "ab"[k % 2], 30) for k in range(400)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, n_chars long")
    got = {r["source"]: r["count"] for r in cp.mixture(spark, docs, SF).groupBy("source").count().collect()}
    assert abs(got["a"] - 400 * 5 / 7) <= 1 and abs(got["b"] - 400 * 2 / 7) <= 1


def test_packed_places_every_copy(spark, odd):
    out = cp.packed(spark, odd, SF)
    assert out.where("piece = 0").count() == odd.count()
    assert cp.packed(spark, odd.limit(0), SF).count() == 0


def test_run_is_the_chain_of_its_stages(spark, docs):
    got = cp.run(spark, SF)
    step = docs
    for name, stage in cp.STAGES[:-1]:
        step = stage(spark, step, SF)
    ids = {r["doc_id"] for r in step.select("doc_id").collect()}
    assert {r["doc_id"] for r in got.select("doc_id").collect()} == ids
    per = got.groupBy("sequence_id").agg(F.sum("length").alias("n"), F.max(F.col("offset") + F.col("length")).alias("end")).collect()
    assert all(r["n"] == r["end"] <= 1024 for r in per)
