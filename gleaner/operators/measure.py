"""Cost and accuracy measures: tuple recall, document precision, shares, repeats, per-query quality."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def recall(found: DataFrame, everything: DataFrame) -> float | None:
    """Percent of the distinct tuples of everything that found has."""
    total = everything.select("attrs").distinct()
    n = total.count()
    return 100.0 * total.join(found.select("attrs").distinct(), "attrs", "left_semi").count() / n if n else None


def precision(docs: DataFrame, useful: DataFrame) -> float | None:
    """Percent of docs that are useful; none for no documents."""
    n = docs.count()
    return 100.0 * docs.join(useful.select("doc_id").distinct(), "doc_id", "left_semi").count() / n if n else None


def share(docs: DataFrame, size: int) -> float | None:
    """Percent of a database of the given size that docs are."""
    return 100.0 * docs.select("doc_id").distinct().count() / size if size else None


def curve(ledger: DataFrame, extracted: DataFrame, everything: DataFrame, budgets: list[int]) -> list[dict]:
    """For each budget, what a ledger (seq, doc_id) cut there yields: docs, useful, tuples, repeated (from several of its documents), and recall and
    precision in percent against everything. One pass for all budgets, as a smaller budget's documents are the ledger's first ones."""
    led = ledger.select("seq", "doc_id")
    useful = everything.select("doc_id").distinct().withColumn("u", F.lit(1))
    counts = [f(F.when(F.col("seq") <= b, x)).alias(f"{n}{i}") for i, b in enumerate(budgets) for n, f, x in (("docs", F.count, F.lit(1)), ("useful", F.count, F.col("u")))]
    docs = led.join(useful, "doc_id", "left").agg(*counts).first()
    per = extracted.select("attrs", "doc_id").distinct().join(led, "doc_id").groupBy("attrs").agg(*(F.count(F.when(F.col("seq") <= b, 1)).alias(f"n{i}") for i, b in enumerate(budgets)))
    tuples = per.agg(*(F.count(F.when(F.col(f"n{i}") > k, 1)).alias(f"{n}{i}") for i in range(len(budgets)) for n, k in (("tuples", 0), ("repeated", 1)))).first()
    total = everything.select("attrs").distinct().count()
    out = []
    for i, b in enumerate(budgets):
        n, t = docs[f"docs{i}"], tuples[f"tuples{i}"]
        out.append({"budget": b, "docs": n, "useful": docs[f"useful{i}"], "tuples": t, "repeated": tuples[f"repeated{i}"], "recall": 100.0 * t / total if total else None, "precision": 100.0 * docs[f"useful{i}"] / n if n else None})
    return out


def pivoted(metrics: DataFrame, measure: str = "recall") -> DataFrame:
    """One row a share, one column a method."""
    return metrics.groupBy("share").pivot("method").agg(F.first(measure)).orderBy("share")


def database_stats(docs: DataFrame, extracted: DataFrame) -> DataFrame:
    """(docs, useful, useful_percent, tuples, repeated): one row."""
    per = extracted.groupBy("attrs").agg(F.countDistinct("doc_id").alias("n"))
    tuples = per.agg(F.count("*").alias("tuples"), F.coalesce(F.sum((F.col("n") > 1).cast("long")), F.lit(0)).alias("repeated"))
    useful = extracted.agg(F.countDistinct("doc_id").alias("useful"))
    all_docs = docs.agg(F.count("*").alias("docs"))
    x = all_docs.crossJoin(useful).crossJoin(tuples)
    return x.select("docs", "useful", F.round(100.0 * F.col("useful") / F.col("docs"), 6).alias("useful_percent"), "tuples", "repeated")


def repeat_counts(extracted: DataFrame) -> DataFrame:
    """(docs, tuples): how many tuples come from how many documents."""
    return extracted.groupBy("attrs").agg(F.countDistinct("doc_id").alias("docs")).groupBy("docs").agg(F.count("*").alias("tuples"))


def query_quality(matches: DataFrame, extracted: DataFrame) -> DataFrame:
    """(qid, docs, useful, precision, tuples, recall) of each query's own documents."""
    useful = extracted.select("doc_id").distinct().withColumn("u", F.lit(1))
    docs = matches.join(useful, "doc_id", "left").groupBy("qid").agg(F.count("*").alias("docs"), F.coalesce(F.sum("u"), F.lit(0)).alias("useful"))
    tuples = matches.join(extracted.select("attrs", "doc_id"), "doc_id").groupBy("qid").agg(F.countDistinct("attrs").alias("tuples"))
    total = extracted.agg(F.countDistinct("attrs").alias("all"))
    x = docs.join(tuples, "qid", "left").crossJoin(F.broadcast(total))
    return x.select("qid", "docs", "useful", F.round(100.0 * F.col("useful") / F.col("docs"), 6).alias("precision"), F.coalesce("tuples", F.lit(0)).alias("tuples"), F.round(100.0 * F.coalesce("tuples", F.lit(0)) / F.col("all"), 6).alias("recall"))


def query_counts(queries: DataFrame, matches: DataFrame, ledger: DataFrame) -> DataFrame:
    """(generated, valid, issued, productive): valid queries match something, productive ones brought a document; issued ones come up to the
    last productive rank."""
    n, valid, productive, last = queries.count(), matches.select("qid").distinct().count(), ledger.select("qid").distinct().count(), ledger.agg(F.max("query_rank")).first()[0]
    return queries.sparkSession.createDataFrame([(n, valid, last or 0, productive)], "generated long, valid long, issued long, productive long")


def random_expectation(extracted: DataFrame, shares: list[float]) -> DataFrame:
    """(share, recall): expected percent of tuples that a random share finds: a tuple in d documents is found with 1 - (1 - share)^d."""
    spark = extracted.sparkSession
    per = extracted.groupBy("attrs").agg(F.countDistinct("doc_id").alias("d"))
    rows = per.crossJoin(F.broadcast(spark.createDataFrame([(float(s),) for s in shares], "share double")))
    return rows.groupBy("share").agg(F.round(100 * F.avg(1 - F.pow(1 - F.col("share"), F.col("d"))), 6).alias("recall"))


def marginal_recall(metrics: DataFrame) -> DataFrame:
    """metrics (method, share, recall) with the points of recall gained per point of share since the share before."""
    w = Window.partitionBy("method").orderBy("share")
    gained = (F.col("recall") - F.lag("recall").over(w)) / (100 * (F.col("share") - F.lag("share").over(w)))
    return metrics.withColumn("marginal", F.round(gained, 6))


def timing_report(full_docs: int, fetched: int, seconds_per_doc: float, own_seconds: float = 0.0) -> dict[str, float]:
    """Extraction of everything against that of what was fetched, at a given cost of the extractor."""
    full, part = full_docs * seconds_per_doc, fetched * seconds_per_doc + own_seconds
    return {"full_seconds": full, "retrieved_seconds": part, "speedup": full / part if part else float("inf")}
