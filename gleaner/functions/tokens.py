"""Token expressions: runs of letters and digits of the lower-cased text."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

TOKEN = r"[\p{L}\p{N}]+"


def tokens_of(text: Column | str) -> Column:
    c = F.col(text) if isinstance(text, str) else text
    return F.regexp_extract_all(F.lower(F.coalesce(c, F.lit(""))), F.lit(TOKEN), 0)


def with_tokens(docs: DataFrame, *keep: str, text: str = "text") -> DataFrame:
    """keep and `toks`. The generator keeps later lambdas from computing the tokens once for each of their elements."""
    return docs.select(*keep, tokens_of(text).alias("_t")).select(*keep, F.inline(F.array(F.struct(F.col("_t").alias("toks")))))


def terms(docs: DataFrame, key: str = "doc_id", text: str = "text") -> DataFrame:
    """(key, terms): distinct tokens of each document, the binary features of training."""
    return docs.select(key, F.array_distinct(tokens_of(text)).alias("terms"))


def register_functions(spark: SparkSession) -> None:
    """SQL functions for users of spark.sql: gleaner_tokens(text) and gleaner_terms(text)."""
    spark.sql(r"CREATE OR REPLACE TEMPORARY FUNCTION gleaner_tokens(s STRING) RETURNS ARRAY<STRING> RETURN regexp_extract_all(lower(coalesce(s, '')), '[\\p{L}\\p{N}]+', 0)")
    spark.sql(r"CREATE OR REPLACE TEMPORARY FUNCTION gleaner_terms(s STRING) RETURNS ARRAY<STRING> RETURN array_distinct(regexp_extract_all(lower(coalesce(s, '')), '[\\p{L}\\p{N}]+', 0))")
