"""The corpus pipeline: language ID, quality rules, near-duplicates, mixing to target weights, best-fit packing.

Each stage takes ``(spark, docs, sf_dir)``; all but the last return the columns of ``docs``. Decisions join back to
whole documents by row, so documents with equal ids are judged one by one where an operator judges rows.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from bipartia.llm import langid, mixing, neardup, packing, quality_rules
from bipartia.llm.queries import tokenizer
from bipartia.session import cut


def kept_rows(docs: DataFrame, kept_ids: DataFrame) -> DataFrame:
    """Rows of ``docs`` whose id is among ``kept_ids (doc_id)``; rows with a null id stay if a null is among them."""
    kept = kept_ids.distinct().select(F.col("doc_id").alias("__kept"))
    return docs.join(kept, docs["doc_id"].eqNullSafe(kept["__kept"]), "left_semi")


def language(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents without a letter, or whose likeliest language has a posterior below a half, go."""
    model = langid.train(docs, F.lit(True), tokenizer("piece_bpe_32k.model"))
    return langid.keep_identified(docs, model)


def quality(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that fail a base rule, or whose mean log ratio is low, go."""
    return quality_rules.keep_good(docs, spark.read.parquet(f"{sf_dir}/labels.parquet"))


def near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each component of near-duplicates stays."""
    return kept_rows(docs, cut(neardup.near_duplicates(docs).where("kept").select("doc_id"), "kept"))


def mixture(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Sources reach their target weights; a document appears as often as it was drawn."""
    return mixing.mix(docs)


def packed(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Places of all pieces in sequences of 1024 tokens."""
    return packing.pack(docs, tokenizer())


STAGES = [
    ("language", language),
    ("quality", quality),
    ("near_duplicates", near_duplicates),
    ("mixture", mixture),
    ("packed", packed),
]

#: Not expressible: the language model, the hash functions and the packing have no SQL twin.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages over ``documents``; each works on a stored table of what the stage before it kept."""
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for name, stage in STAGES[:-1]:
        docs = cut(stage(spark, docs, sf_dir), name)
    return STAGES[-1][1](spark, docs, sf_dir)
