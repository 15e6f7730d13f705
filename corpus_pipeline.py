"""A corpus pipeline: quality, near duplicates, repeated passages, mixture, packs; each stage written and read again."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from weavealign.llm import crf, mixture, near, packing, substrings
from weavealign.llm.common import Workspace, table

STAGES = [
    ("quality classifier", crf.stage),
    ("near duplicates", near.stage),
    ("substring dedup", substrings.stage),
    ("source mixture", mixture.stage),
    ("packing", packing.stage),
]
#: The classifier and the packer are no SQL; tests hold the stages against brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    ws = Workspace(spark, "pipeline")
    docs = table(spark, sf_dir, "documents")
    for k, (_, stage) in enumerate(STAGES):
        docs = ws.keep(stage(spark, docs, sf_dir), f"stage{k}")
        if k:
            ws.drop(f"stage{k - 1}")
    return docs
