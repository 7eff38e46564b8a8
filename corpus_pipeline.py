"""A training-corpus pipeline over documents; each stage is one of the operators.

Toxic documents go, lines that many sites share leave the texts, one document of
each group of near copies stays, the rest is sampled to the target mixture, and
what is left is encoded. The last stage returns pieces, all others documents.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from fragrank.llm import common, line_dedup, mixing, near_dup, piece_dropout, toxicity

STAGES = [
    ("toxicity", toxicity.stage),
    ("line_dedup", line_dedup.stage),
    ("near_dedup", near_dup.stage),
    ("mixing", mixing.stage),
    ("encoding", piece_dropout.stage),
]

#: The regression, the hashed minima and the pieces have no SQL form.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages over the documents of a folder, each one's result written and read again."""
    scratch = common.Scratch(spark)
    docs = common.table(spark, sf_dir, "documents")
    for name, stage in STAGES[:-1]:
        docs = scratch.keep(stage(spark, docs, sf_dir), name)
    return STAGES[-1][1](spark, docs, sf_dir)
