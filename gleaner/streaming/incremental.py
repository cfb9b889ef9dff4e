"""Documents that keep arriving: match against a learned list, extract, append; event windows."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.errors import AnalysisException
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from ..functions.shared import LITERALS, staged
from ..functions.tokens import with_tokens
from ..operators.extract import Extractor


def matching(docs: DataFrame, queries: DataFrame) -> DataFrame:
    """docs that hold all terms of some query of a learned list, whose heads of at most LITERALS queries go into the plan. Works on streams: no
    shuffle."""
    lists = [r["terms"] for r in queries.select("terms").limit(LITERALS + 1).collect() if r["terms"]]
    if len(lists) > LITERALS:
        raise ValueError(f"a stream is matched against at most {LITERALS} queries; cut the list by rank")
    held = F.exists(F.lit(None).cast("array<array<string>>") if not lists else F.array(*(F.array(*map(F.lit, t)) for t in lists)), lambda q: F.size(F.array_except(q, F.col("toks"))) == 0)
    keep = docs.columns
    return with_tokens(docs, *keep).where(F.coalesce(held, F.lit(False))).select(*keep)


def batches_of(spark: SparkSession, path: str, schema: str, below: int) -> DataFrame:
    """What earlier batches wrote under path; a replayed batch does not see itself."""
    try:
        return spark.read.schema(f"{schema}, batch long").option("basePath", path).parquet(path).where(F.col("batch") < below).drop("batch")
    except AnalysisException:
        return spark.createDataFrame([], schema)


def follow(docs: DataFrame, queries: DataFrame, extractor: Extractor, relation_path: str, checkpoint: str, ledger_path: str | None = None, budget: int | None = None):
    """Starts a stream that appends the relation and the ledger (doc_id) of the documents that went to the extractor. A document comes once however
    often it arrives, and no more than budget of them are taken, by id within a batch. A batch's rows lie in a folder of its number,
    so a replayed batch replaces itself."""
    ledger_path = ledger_path or f"{relation_path}-ledger"

    def write(batch: DataFrame, number: int) -> None:
        spark = batch.sparkSession
        done = batches_of(spark, ledger_path, "doc_id long", number)
        new = matching(batch.dropDuplicates(["doc_id"]).join(done, "doc_id", "left_anti"), queries)
        if budget is not None:
            new = new.orderBy("doc_id").limit(max(0, budget - done.count()))
        new = staged(new, "arrived")
        new.select("doc_id").write.mode("overwrite").parquet(f"{ledger_path}/batch={number}")
        extractor.extract(new).write.mode("overwrite").parquet(f"{relation_path}/batch={number}")

    return docs.writeStream.foreachBatch(write).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()


def event_counts(events: DataFrame, width: str = "1 hour", late: str = "10 minutes", slide: str | None = None) -> DataFrame:
    """(start, event_type, n) in tumbling or sliding windows, rows later than the watermark dropped."""
    w = F.window("ts", width, slide) if slide else F.window("ts", width)
    return events.withWatermark("ts", late).groupBy(w.alias("w"), "event_type").agg(F.count("*").alias("n")).select(F.col("w.start").alias("start"), "event_type", "n")


def sessions(events: DataFrame, gap: str = "30 minutes", late: str = "10 minutes") -> DataFrame:
    """(user_id, start, end, n): sessions of a user's events."""
    w = F.session_window("ts", gap)
    return events.withWatermark("ts", late).groupBy("user_id", w.alias("w")).agg(F.count("*").alias("n")).select("user_id", F.col("w.start").alias("start"), F.col("w.end").alias("end"), "n")


def first_events(events: DataFrame, late: str = "10 minutes") -> DataFrame:
    return events.withWatermark("ts", late).dropDuplicatesWithinWatermark(["event_id"])


def useful_rates(judged: DataFrame, floor: float = 0.2, least: int = 50) -> DataFrame:
    """judged, a stream of (source, useful 0/1), as (source, docs, useful, relearn): each source's counts so far, and whether at least
    `least` documents of it hold a smaller share of useful ones than floor, so that queries should be learned anew. The state of a source is two
    numbers; counts of a batch are summed as they come, never held. Null verdicts count as useless; null sources are one source."""

    def add(key: tuple, parts: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        docs, useful = state.get if state.exists else (0, 0)
        for part in parts:
            docs, useful = docs + len(part), useful + int(part["useful"].fillna(0).sum())
        state.update((docs, useful))
        yield pd.DataFrame({"source": [key[0]], "docs": [docs], "useful": [useful], "relearn": [docs >= least and useful < floor * docs]})

    rows = judged.select("source", F.col("useful").cast("int").alias("useful"))
    return rows.groupBy("source").applyInPandasWithState(add, "source string, docs long, useful long, relearn boolean", "docs long, useful long", "update", GroupStateTimeout.NoTimeout)


def read_documents(spark: SparkSession, path: str, per_trigger: int = 100) -> DataFrame:
    schema = spark.read.parquet(path).schema
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", per_trigger).parquet(path)
