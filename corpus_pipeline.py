"""The training-data pipeline: quality rules, near-duplicates, personal data, packing.

Each stage takes (spark, docs, sf_dir) and returns a DataFrame, which is written as Parquet and read again as the
next stage's ``docs``; all but the last return the columns of ``documents``.
"""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession

from strfac.functions.shared import remove, shared_folder
from strfac.llm import minhash_dedup, packing, pii, quality

STAGES = [
    ("quality", quality.quality_stage),
    ("near_duplicates", minhash_dedup.dedup_stage),
    ("personal_data", pii.pii_stage),
    ("packing", packing.packing_stage),
]

#: Sub-word packing can't be said in SQL; tests hold the stages against brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages over ``documents``. What lies between them goes to the shared folder of spark.checkpoint.dir and is deleted once the next stage is written; the last one is read by the result."""
    folder = f"{shared_folder(spark)}/corpus-pipeline-{uuid.uuid4()}"
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for k, (name, stage) in enumerate(STAGES):
        docs = stage(spark, docs, sf_dir)
        if k + 1 < len(STAGES):
            docs.write.parquet(f"{folder}/{k}-{name}")
            docs = spark.read.parquet(f"{folder}/{k}-{name}")
            if k:
                remove(spark, f"{folder}/{k - 1}-{STAGES[k - 1][0]}")
    return docs
