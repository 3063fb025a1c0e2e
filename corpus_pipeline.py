"""The corpus pipeline: quality rules, near-duplicates, repeated strings, benchmark passages, byte-level BPE.

Each stage is a function (spark, docs, sf_dir) over all that its predecessor kept; ``run`` applies them to
``documents``. Near-duplicate groups, repeated strings and BPE have no SQL form, so the whole is tested against a
brute-force version (``tests/llm``).
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from patternengine.llm import byte_bpe, quality, simhash, suffix_dedup, winnowing
from patternengine.llm.common import cut

STAGES = [
    ("quality rules", quality.stage),
    ("SimHash near-dedup", simhash.stage),
    ("suffix-array dedup", suffix_dedup.stage),
    ("benchmark decontamination", winnowing.stage),
    ("byte-level BPE", byte_bpe.stage),
]
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages; what a stage keeps is written to the checkpoint folder before the next one reads it."""
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for k, (_, stage) in enumerate(STAGES):
        docs = stage(spark, docs, sf_dir)
        docs = cut(docs) if k < len(STAGES) - 1 else docs
    return docs
