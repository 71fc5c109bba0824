"""Documents to token ids: quality, near duplicates, personal data, mixing, byte-level BPE.

Each stage takes (spark, docs, sf_dir) and works on every row that the one before it kept. A stage's rows are written as
Parquet, in the shared folder of `spark.checkpoint.dir`, and read again as the next one's docs; so a lost executor costs
the running stage's tasks and nothing before them. All but the last return the columns of documents.
"""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession

from edgejoin.functions.session import checkpoint_dir
from edgejoin.llm import bpe, jaccard_join, mixing, pii, quality

STAGES = [
    ("quality classifier", quality.stage),
    ("n-gram Jaccard join", jaccard_join.stage),
    ("personal data", pii.stage),
    ("mixing sources", mixing.stage),
    ("byte-level BPE", bpe.stage),
]

#: The classifier, the semi-Markov model and BPE are not SQL; tests hold the stages against brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The last stage's rows for the documents of sf_dir."""
    folder = f"{checkpoint_dir(spark).rstrip('/')}/pipeline-{uuid.uuid4().hex}"
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for k, (_, stage) in enumerate(STAGES):
        stage(spark, docs, sf_dir).write.parquet(f"{folder}/{k}")
        docs = spark.read.parquet(f"{folder}/{k}")
    return docs
