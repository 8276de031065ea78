"""The corpus pipeline: stages over `documents`, each written as Parquet and read again as the next one's documents.

Quality rules reject documents, line dedup shortens texts, MinHash near-dedup keeps one document of each group,
decontamination drops documents that hold benchmark passages, and the rest is encoded. Empty tables pass through; a
document whose lines all went stays with an empty text."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from cutrelease.llm.base import read_table, shared_folder
from cutrelease.llm.op4_quality_forest import stage_quality
from cutrelease.llm.op5_decontamination import stage_decontamination
from cutrelease.llm.op6_super_minhash import stage_near_duplicates
from cutrelease.llm.op7_piece_codec import stage_encode
from cutrelease.llm.op8_line_dedup import stage_line_dedup

STAGES: list[tuple[str, Callable[[SparkSession, DataFrame, str], DataFrame]]] = [
    ("quality", stage_quality),
    ("line_dedup", stage_line_dedup),
    ("near_duplicates", stage_near_duplicates),
    ("decontamination", stage_decontamination),
    ("encode", stage_encode),
]

#: The forest of the quality stage is no SQL; tests hold the stages against brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    folder = shared_folder(spark, "pipeline")
    docs = read_table(spark, sf_dir, "documents")
    for name, stage in STAGES:
        stage(spark, docs, sf_dir).write.parquet(f"{folder}/{name}")
        docs = spark.read.parquet(f"{folder}/{name}")
    return docs
