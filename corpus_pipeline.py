"""The corpus pipeline: five stages over documents, each written as Parquet before the next reads it.

Toxicity, line dedup, SimHash near-dedup, benchmark decontamination, mixing of sources. All but the last keep the columns of
documents; the last adds `copies`, `size` and `target`.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from gleaner.llm.common import staged, table
from gleaner.llm.queries import STAGES

#: A trained classifier and similarity classes are not SQL; tests hold each stage against a plain version.
ORACLE_SQL: str | None = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    for name, stage in STAGES:
        docs = staged(stage(spark, docs, sf_dir), f"stage-{name}")
    return docs
