"""Corpus pipeline: quality classifier, line dedup, MinHash near-dedup, benchmark decontamination, BPE encoding.

Every stage works on all rows that its predecessor kept, and its decisions take effect: rejected documents go,
repeated lines leave the texts (documents left without a word go), one document of each near-duplicate group stays,
documents that hold a benchmark window go, and the rest is encoded. All but the last stage return the columns of
documents. Nulls, empty texts, repeated rows, empty tables and further columns are treated as each stage's module says.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from blockcascade.llm.bpe import stage_encode
from blockcascade.llm.common import materialise, table
from blockcascade.llm.contamination import stage_decontamination
from blockcascade.llm.lines import stage_lines
from blockcascade.llm.neardup import stage_neardup
from blockcascade.llm.quality import stage_quality

STAGES = [
    ("quality_classifier", stage_quality),
    ("line_dedup", stage_lines),
    ("minhash_near_dedup", stage_neardup),
    ("benchmark_decontamination", stage_decontamination),
    ("bpe_encoding", stage_encode),
]
ORACLE_SQL = None  # a trained classifier and the encoding have no SQL form; tests hold each stage against brute force


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages on documents; each one's result is written as Parquet and read again."""
    docs = table(spark, sf_dir, "documents")
    for name, stage in STAGES[:-1]:
        docs = materialise(stage(spark, docs, sf_dir), f"pipeline-{name}")
    return STAGES[-1][1](spark, docs, sf_dir)
