"""Training representation: binary words, without the attribute values of extracted tuples."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.tokens import terms, tokens_of


def examples(docs: DataFrame, labelled: DataFrame) -> DataFrame:
    """(doc_id, label, terms) of labelled (doc_id, useful)."""
    return terms(docs).join(labelled.select("doc_id", F.col("useful").cast("int").alias("label")), "doc_id").select("doc_id", "label", "terms")


def attribute_terms(extracted: DataFrame) -> DataFrame:
    """(doc_id, own): words of the attribute values found in each document."""
    words = extracted.select("doc_id", F.explode(F.flatten(F.transform("attrs", tokens_of))).alias("w"))
    return words.groupBy("doc_id").agg(F.collect_set("w").alias("own"))


def strip_attributes(rows: DataFrame, extracted: DataFrame, scope: str = "own") -> DataFrame:
    """rows without attribute words: of the document's own tuples, or (scope all) of any tuple of the sample."""
    if scope == "all":
        words = extracted.select(F.explode(F.flatten(F.transform("attrs", tokens_of))).alias("term")).distinct()
        kept = rows.select("doc_id", F.explode("terms").alias("term")).join(words, "term", "left_anti").groupBy("doc_id").agg(F.collect_set("term").alias("kept"))
        # An example whose words all go stays, without words.
        return rows.join(kept, "doc_id", "left").select("doc_id", "label", F.coalesce("kept", F.array().cast("array<string>")).alias("terms"))
    own = attribute_terms(extracted)
    return rows.join(own, "doc_id", "left").select("doc_id", "label", F.array_except("terms", F.coalesce("own", F.array().cast("array<string>"))).alias("terms"))


def prune(rows: DataFrame, low: float = 0.01, high: float = 0.99) -> DataFrame:
    """rows with only the words whose share of the examples is within [low, high]."""
    n = rows.count()
    each = rows.select("doc_id", F.explode("terms").alias("term"))
    kept = each.groupBy("term").agg(F.count("*").alias("df")).where((F.col("df") >= low * n) & (F.col("df") <= high * n)).select("term")
    words = each.join(kept, "term").groupBy("doc_id").agg(F.collect_set("term").alias("terms"))
    return rows.select("doc_id", "label").join(words, "doc_id", "left").select("doc_id", "label", F.coalesce("terms", F.array().cast("array<string>")).alias("terms"))


def line_context(docs: DataFrame, rows: DataFrame, extracted: DataFrame) -> DataFrame:
    """rows whose positives keep only words of lines that hold all attribute words of one of the document's tuples."""
    lines = docs.select("doc_id", F.explode(F.split("text", "\n")).alias("line")).select("doc_id", F.array_distinct(tokens_of("line")).alias("line"))
    wanted = extracted.select("doc_id", F.array_distinct(F.flatten(F.transform("attrs", tokens_of))).alias("need")).distinct()
    held = lines.join(wanted, "doc_id").where(F.size(F.array_except("need", "line")) == 0)
    near = held.select("doc_id", F.explode("line").alias("w")).groupBy("doc_id").agg(F.collect_set("w").alias("near"))
    kept = F.when(F.col("label") == 1, F.array_intersect("terms", F.coalesce("near", F.array().cast("array<string>")))).otherwise(F.col("terms"))
    return rows.join(near, "doc_id", "left").select("doc_id", "label", kept.alias("terms"))


def bigrams(docs: DataFrame, labelled: DataFrame) -> DataFrame:
    """Examples whose features are pairs of adjacent words, to be asked as phrases."""
    toks = docs.select("doc_id", tokens_of("text").alias("t")).select("doc_id", F.inline(F.array(F.struct("t"))))
    pairs = F.transform(F.slice("t", 1, F.greatest(F.lit(0), F.size("t") - 1)), lambda w, i: F.concat(w, F.lit(" "), F.get("t", i + 1)))
    return toks.select("doc_id", F.array_distinct(pairs).alias("terms")).join(labelled.select("doc_id", F.col("useful").cast("int").alias("label")), "doc_id").select("doc_id", "label", "terms")
