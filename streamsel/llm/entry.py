"""Queries of the corpus operators, each over its whole table, with production parameters."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from streamsel.llm import anisotropic_search, best_fit_packing, compact_windows, jaccard_join, line_dedup, merkle_audit, pfair_mix, robust_outliers, suffix_dedup, toxicity
from streamsel.llm.common import table
from streamsel.llm.oracles import oracle_sql  # noqa: F401


def tokenizer_path() -> str:
    from streamsel import _tokenizer_assets

    return _tokenizer_assets.path("word_bpe_49k.json")


def op1(spark: SparkSession, sf_dir: str) -> DataFrame:
    vectors = anisotropic_search.valid_vectors(table(spark, sf_dir, "embeddings"))
    return anisotropic_search.search(vectors, vectors.where(F.col("vec_id") % 50 == 0), k=5)


def op2(spark: SparkSession, sf_dir: str) -> DataFrame:
    return robust_outliers.judge(table(spark, sf_dir, "documents"))


def op3(spark: SparkSession, sf_dir: str) -> DataFrame:
    return pfair_mix.schedule(table(spark, sf_dir, "documents"))


def op4(spark: SparkSession, sf_dir: str) -> DataFrame:
    return suffix_dedup.dedup(table(spark, sf_dir, "documents"))


def op5(spark: SparkSession, sf_dir: str) -> DataFrame:
    return jaccard_join.join_documents(table(spark, sf_dir, "documents"))


def op6(spark: SparkSession, sf_dir: str) -> DataFrame:
    return best_fit_packing.pack(table(spark, sf_dir, "documents"), tokenizer_path())


def op7(spark: SparkSession, sf_dir: str) -> DataFrame:
    done = line_dedup.line_dedup(table(spark, sf_dir, "documents"))
    return done.select("doc_id", "n_lines", "n_removed", "n_blocks", F.sha2(F.coalesce("kept_text", F.lit("")), 256).alias("kept_sha256"))


def op8(spark: SparkSession, sf_dir: str) -> DataFrame:
    pages = table(spark, sf_dir, "pages")
    ours = merkle_audit.tree(pages)
    theirs = merkle_audit.tree(merkle_audit.aged_replica(pages))
    found = merkle_audit.audit(ours, theirs).select(F.col("file").alias("f"), F.col("level").alias("l"), F.col("node").alias("n"), "status")
    same = (F.col("file") == F.col("f")) & (F.col("level") == F.col("l")) & (F.col("node") == F.col("n"))
    return ours.join(found, same, "left").select("file", F.col("level").cast("long").alias("level"), "node", "page_id", "start", "end", "n_records", "digest", F.coalesce("status", F.lit("sound")).alias("status"))


def op9(spark: SparkSession, sf_dir: str) -> DataFrame:
    return compact_windows.passages(table(spark, sf_dir, "documents"))


def op10(spark: SparkSession, sf_dir: str) -> DataFrame:
    return toxicity.toxicity(table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels"))


def pipeline(spark: SparkSession, sf_dir: str) -> DataFrame:
    import corpus_pipeline

    return corpus_pipeline.run(spark, sf_dir)


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    import corpus_pipeline  # noqa: F401 - where it is gone, so are these queries

    return {
        "op1_anisotropic_search": op1, "op2_robust_outliers": op2, "op3_pfair_mix": op3, "op4_suffix_dedup": op4, "op5_jaccard_join": op5,
        "op6_best_fit_packing": op6, "op7_line_dedup": op7, "op8_merkle_audit": op8, "op9_compact_windows": op9, "op10_toxicity": op10, "pipeline": pipeline,
    }
