"""A training corpus from raw documents: five stages, each written as Parquet and read again by the next."""

from __future__ import annotations

from uuid import uuid4

from pyspark.sql import DataFrame, SparkSession

from structpack.llm import line_windows, quality_lines, simhash_grid, source_mix, swap_packing
from structpack.llm.common import load, shared_dir

STAGES = [
    ("quality_rules", quality_lines.stage),
    ("line_dedup", line_windows.stage),
    ("simhash_near_dedup", simhash_grid.stage),
    ("source_mix", source_mix.stage),
    ("best_fit_packing", swap_packing.stage),
]
#: The near-duplicate stage has no SQL; tests hold run() against a brute-force version.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    folder = f"{shared_dir(spark)}/pipeline-{uuid4().hex}"
    docs = load(spark, sf_dir, "documents")
    for i, (name, stage) in enumerate(STAGES):
        stage(spark, docs, sf_dir).write.parquet(path := f"{folder}/{i}-{name}")
        docs = spark.read.parquet(path)
    return docs
