"""The training-text pipeline: toxicity, line dedup, n-gram Jaccard join, personal data, packing.

STAGES are (name, function) pairs; each function takes (spark, docs, sf_dir) and returns a DataFrame that run() writes as Parquet in
the shared folder and reads again as the next stage's docs. All but the last return the columns of documents.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from linestate.llm import line_dedup, ngram_join, packing, pii, toxicity
from linestate.llm.common import stored

STAGES = [
    ("toxicity", toxicity.stage),
    ("line_dedup", line_dedup.stage),
    ("ngram_join", ngram_join.stage),
    ("pii", pii.stage),
    ("packing", packing.stage),
]
#: Learned scores, 64-bit set hashes, byte-pair ids: stages that SQL cannot express; tests/llm/test_pipeline.py runs them against brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for name, function in STAGES[:-1]:
        docs = stored(function(spark, docs, sf_dir), f"pipeline-{name}")
    return STAGES[-1][1](spark, docs, sf_dir)
