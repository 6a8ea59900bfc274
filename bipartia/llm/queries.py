"""The ten operators over their whole tables, with production parameters, and SQL where it can express one."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession


def tokenizer(name: str = "byte_bpe_50k.json") -> str:
    from bipartia import _tokenizer_assets

    return _tokenizer_assets.path(name)


def op1_segmentation_language_id(spark: SparkSession, sf_dir: str) -> DataFrame:
    from bipartia.llm.langid import language_id

    return language_id(spark.read.parquet(f"{sf_dir}/documents.parquet"), tokenizer("piece_bpe_32k.model"))


def op2_hyperminhash_near_duplicates(spark: SparkSession, sf_dir: str) -> DataFrame:
    from bipartia.llm.neardup import near_duplicates

    return near_duplicates(spark.read.parquet(f"{sf_dir}/documents.parquet"))


def op3_best_fit_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    from bipartia.llm.packing import pack

    return pack(spark.read.parquet(f"{sf_dir}/documents.parquet"), tokenizer())


def op4_schema_fingerprint_chat(spark: SparkSession, sf_dir: str) -> DataFrame:
    from bipartia.llm.chat import chat_digest

    rows = spark.read.parquet(f"{sf_dir}/conversations.parquet")
    said = "</s>[INST] ok [/INST]"
    more = spark.createDataFrame([(-1, 0, "user", said), (-1, 1, "assistant", said)], "conv_id long, turn long, role string, text string")
    return chat_digest(rows.select(more.columns).unionByName(more))


def op5_hashed_ratio_quality_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    from bipartia.llm.quality_rules import quality_rules

    return quality_rules(spark.read.parquet(f"{sf_dir}/documents.parquet"), spark.read.parquet(f"{sf_dir}/labels.parquet"))


def op6_projected_kd_tree_neighbours(spark: SparkSession, sf_dir: str) -> DataFrame:
    from bipartia.llm.ann import nearest

    rows = spark.read.parquet(f"{sf_dir}/embeddings.parquet")
    return nearest(rows, rows.where("vec_id % 50 = 0"), k=5)


def op7_systematic_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    from bipartia.llm.mixing import mixed_report

    return mixed_report(spark.read.parquet(f"{sf_dir}/documents.parquet"))


def op8_boundary_chain_warc(spark: SparkSession, sf_dir: str) -> DataFrame:
    from bipartia.llm.warc import round_trip

    return round_trip(spark.read.parquet(f"{sf_dir}/pages.parquet"))


def op9_differencing_shards(spark: SparkSession, sf_dir: str) -> DataFrame:
    from bipartia.llm.sharding import shards

    return shards(spark.read.parquet(f"{sf_dir}/documents.parquet"))


def op10_co_trained_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    from bipartia.llm.cotraining import classify

    return classify(spark.read.parquet(f"{sf_dir}/documents.parquet"), spark.read.parquet(f"{sf_dir}/labels.parquet"))


_ALL = (
    op1_segmentation_language_id,
    op2_hyperminhash_near_duplicates,
    op3_best_fit_packing,
    op4_schema_fingerprint_chat,
    op5_hashed_ratio_quality_rules,
    op6_projected_kd_tree_neighbours,
    op7_systematic_mixing,
    op8_boundary_chain_warc,
    op9_differencing_shards,
    op10_co_trained_quality,
)


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return {f.__name__: f for f in _ALL}


def oracle_sql() -> dict[str, str]:
    from bipartia.llm import chat, mixing, warc

    return {"op4_schema_fingerprint_chat": chat.ORACLE, "op7_systematic_mixing": mixing.ORACLE, "op8_boundary_chain_warc": warc.ORACLE}
