"""The corpus pipeline: quality, exact copies, near copies, benchmark passages, packing. Each stage is written and read again."""

from __future__ import annotations

import uuid

from winglattice.llm import pipeline_stages as stages
from winglattice.llm.common import shared_dir

STAGES = [
    ("quality classifier", stages.quality),
    ("exact dedup", stages.exact),
    ("simhash near-dedup", stages.near),
    ("benchmark decontamination", stages.benchmark),
    ("packing", stages.pack),
]

#: Scores of a fitted discriminant and XXH64 fingerprints are beyond SQL; tests hold run() against a brute-force version.
ORACLE_SQL = None


def run(spark, sf_dir: str):
    """All stages over ``documents``; the result is the last stage's table."""
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    base = f"{shared_dir(spark).rstrip('/')}/pipeline-{uuid.uuid4().hex}"
    for k, (_, stage) in enumerate(STAGES):
        stage(spark, docs, sf_dir).write.parquet(f"{base}/{k}")
        docs = spark.read.parquet(f"{base}/{k}")
    return docs
