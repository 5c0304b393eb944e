"""The registered queries of this subpackage: each applies its operator, with production parameters, to whole tables."""

from __future__ import annotations

from importlib import import_module

from pyspark.sql import DataFrame, SparkSession


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def _op(module: str, function: str, name: str):
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        return getattr(import_module(f"{__package__}.{module}"), function)(spark, table(spark, sf_dir, name))

    return run


def _classifier(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .quality import quality_scores

    return quality_scores(spark, table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels"))


QUERIES = {
    "op1_cover_tree_top_k": _op("cover_tree", "nearest_embeddings", "embeddings"),
    "op2_shard_table": _op("sharding", "sharded_documents", "documents"),
    "op3_mix_sources": _op("mixing", "mixture", "documents"),
    "op4_jaccard_join": _op("jaccard_join", "jaccard_components", "documents"),
    "op5_html_main_text": _op("html_text", "main_text", "pages"),
    "op6_quality_nbsvm": _classifier,
    "op7_chat_collapse": _op("chat", "chat_documents", "conversations"),
    "op8_huffman_ids": _op("huffman", "encoded_documents", "documents"),
    "op9_nn_descent": _op("nn_descent", "near_embeddings", "embeddings"),
    "op10_pack_dp": _op("packing", "pack_documents", "documents"),
}
ORACLES: dict[str, str] = {"op2_shard_table": import_module(f"{__package__}.sharding").oracle(), "op7_chat_collapse": import_module(f"{__package__}.chat").ORACLE}
