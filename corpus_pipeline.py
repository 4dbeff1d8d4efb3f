"""From raw documents to packed training sequences: five stages, each written and read again."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from histreach.llm import stages
from histreach.llm.common import documents, shared_path

STAGES = [
    ("quality", stages.keep_good),
    ("near_duplicates", stages.keep_one_of_each),
    ("decontamination", stages.keep_clean_of_benchmark),
    ("personal_data", stages.hide_personal_data),
    ("packing", stages.packed),
]
#: Quality verdicts, latent retrieval and the field are beyond SQL; tests hold the stages against brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = documents(spark, sf_dir)
    for name, stage in STAGES:
        path = shared_path(spark, f"stage-{name}")
        stage(spark, docs, sf_dir).write.parquet(path)
        docs = spark.read.parquet(path)
    return docs
