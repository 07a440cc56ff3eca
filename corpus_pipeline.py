"""A training corpus from documents: five stages, each written and read again before the next."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from attachagg.llm import decontaminate, jaccard, lines, packing, toxicity
from attachagg.llm.common import stored, table

STAGES = [
    ("toxicity", toxicity.stage),
    ("line_dedup", lines.stage),
    ("ngram_jaccard", jaccard.stage),
    ("decontamination", decontaminate.stage),
    ("packing", packing.stage),
]

#: Automata, learnt scores, verified similarity and tokenizers have no SQL form; tests compare with brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    for _, stage in STAGES:
        docs = stored(stage(spark, docs, sf_dir))
    return docs
