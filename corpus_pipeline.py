"""The corpus pipeline: quality classifier, near-duplicate removal, mixing to target weights, packing.

Each stage takes (spark, docs, sf_dir) and works on all that its predecessor kept; its result is written as Parquet and read again as the
next one's docs. All stages but the last return the columns of ``documents``.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from sparsefront.llm.common import Scratch, free_name
from sparsefront.llm.jaccard_join import jaccard_components
from sparsefront.llm.mixing import mixed
from sparsefront.llm.packing import pack_documents
from sparsefront.llm.quality import THRESHOLD, score_rows, train


def keep_quality(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the classifier scores below its threshold go."""
    score = free_name(docs, "_quality")
    model = train(spark, docs, spark.read.parquet(f"{sf_dir}/labels.parquet"))
    return score_rows(spark, docs, model, score_col=score).where(F.col(score) >= THRESHOLD).drop(score)


def drop_near_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group linked by shingle similarity stays: the one of the least doc_id."""
    groups = jaccard_components(spark, docs)
    gone = groups.where("doc_id <> component_id").select("doc_id")
    return docs.join(gone.hint("shuffle_hash"), "doc_id", "left_anti")


def mix(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Four fifths of the tokens, shared out evenly down the tree of domains, languages and sources, no document twice."""
    return mixed(spark, docs, share=0.8, epochs=1).select(*docs.columns)


def pack(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return pack_documents(spark, docs, at_once=1 << 20)


STAGES = [("quality classifier", keep_quality), ("n-gram Jaccard join", drop_near_copies), ("mixing to target weights", mix), ("packing", pack)]

#: Neither a trained model nor a tokenizer can be written in SQL; tests hold the stages against brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    with Scratch(spark) as s:
        docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
        for _, stage in STAGES[:-1]:
            docs = s.save(stage(spark, docs, sf_dir))
        return s.save(STAGES[-1][1](spark, docs, sf_dir), keep=True)
