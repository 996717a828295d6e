"""A corpus from raw documents to packed sequences, in five stages.

STAGES lists (name, function); each function takes (spark, docs, sf_dir) and returns a
DataFrame, which `run` writes as Parquet to the shared folder and reads again for the next.
All but the last return the columns of documents. The mixing stage sets the order of the rows in
their files, and packing deals places to pieces of equal length in that order.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from streamsel.llm import best_fit_packing, jaccard_join, line_dedup, pfair_mix, toxicity
from streamsel.llm.common import stash, table
from streamsel.llm.entry import tokenizer_path


def toxicity_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return toxicity.drop_toxic(docs, table(spark, sf_dir, "labels"))


def line_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return line_dedup.clean(docs)


def near_copy_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return jaccard_join.keep_one(docs, words=5, per_cent=80)


def mixing_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return pfair_mix.mix(docs)


def packing_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return best_fit_packing.pack(docs, tokenizer_path(), in_order=True)


STAGES = [("toxicity", toxicity_stage), ("line dedup", line_stage), ("near copies", near_copy_stage), ("mixing", mixing_stage), ("packing", packing_stage)]

#: Tokenizing, label models and alignment are not SQL; the stages are tested against brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    for name, stage in STAGES:
        docs = stash(stage(spark, docs, sf_dir), "stage-" + name.replace(" ", "-"))
    return docs
