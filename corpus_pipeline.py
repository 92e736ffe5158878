"""A training-corpus pipeline over `documents`: identify, deduplicate, decontaminate, pack.

Each stage takes (spark, docs, sf_dir), works on all that its predecessor kept
and returns a DataFrame that is written as Parquet and read again as the next
stage's docs.  All but the last return the columns of documents; the last one
returns where each token piece of each kept document goes.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from tollpath.llm.common import materialize, read_table
from tollpath.llm.decontaminate import decontamination_stage
from tollpath.llm.language import language_stage
from tollpath.llm.line_dedup import line_dedup_stage
from tollpath.llm.near_dup import near_dup_stage
from tollpath.llm.packing import packing_stage

STAGES: list[tuple[str, Callable[[SparkSession, DataFrame, str], DataFrame]]] = [
    ("language_id", language_stage),
    ("line_dedup", line_dedup_stage),
    ("near_dedup", near_dup_stage),
    ("decontaminate", decontamination_stage),
    ("pack", packing_stage),
]

#: No SQL: mixture inference, hashed bands and byte-pair encoding are not expressible; tests compare with brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = read_table(spark, sf_dir, "documents")
    for name, stage in STAGES:
        docs = materialize(stage(spark, docs, sf_dir), name)
    return docs
