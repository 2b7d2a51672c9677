"""The corpus pipeline: quality rules, exact and near deduplication, mixing and packing of ``documents``."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from ruleparley.llm import exact_dedup, packing, quality_rules, shingle_groups, source_mixing
from ruleparley.llm.common import materialize, table

STAGES = [
    ("quality_rules", quality_rules.stage),
    ("exact_dedup", exact_dedup.stage),
    ("simhash_near_dedup", shingle_groups.stage),
    ("source_mixing", source_mixing.stage),
    ("packing", packing.stage),
]

#: SimHash components and tokenizer ids are beyond SQL; tests compare run() with a brute-force version.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    for name, stage in STAGES[:-1]:
        docs = materialize(stage(spark, docs, sf_dir), name)
    return STAGES[-1][1](spark, docs, sf_dir)
