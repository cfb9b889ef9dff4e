"""Budgeted retrieval: ranked queries, a cap per query, and a total budget of new documents."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions.shared import BROADCAST_ROWS, LITERALS, fitting, staged

LEDGER = "seq int, doc_id long, qid int, query_rank int"
#: Matches that the unseen reading settles on the driver at a time.
BATCH_ROWS = 200_000
#: Queries of a list that are matched at first, few enough for the search engine's short way; each later batch has GROWTH times as many.
HEAD, GROWTH = LITERALS // 4, 8


def first_of(matches: DataFrame) -> DataFrame:
    """(doc_id, query_rank, qid): each document under its first query."""
    return matches.groupBy("doc_id").agg(F.min(F.struct("query_rank", "qid")).alias("at")).select("doc_id", "at.query_rank", "at.qid")


def budget_cut(matches: DataFrame, budget: int, most: int | None = None) -> DataFrame:
    """(seq, doc_id, qid, query_rank): each document under its first query, in order of (query_rank, doc_id), up to budget. Counts per query
    are summed first, so only the query where the budget ends has its documents ranked, and no task sees them all; but matches that
    are known to be at most `most` rows, few enough to broadcast, are numbered by one task."""
    first = first_of(matches)
    if most is not None and most <= BROADCAST_ROWS:
        place = F.row_number().over(Window.orderBy("query_rank", "doc_id")).cast("int")
        return first.select(place.alias("seq"), "doc_id", "qid", "query_rank").where(F.col("seq") <= budget)
    counts = first.groupBy("query_rank").agg(F.count("*").alias("n"))
    before = F.coalesce(F.sum("n").over(Window.orderBy("query_rank").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    open_ = counts.select("query_rank", before.alias("before")).where(F.col("before") < budget)
    place = F.row_number().over(Window.partitionBy("query_rank").orderBy("doc_id"))
    rows = first.join(open_, "query_rank").withColumn("seq", (F.col("before") + place).cast("int"))
    return rows.where(F.col("seq") <= budget).select("seq", "doc_id", "qid", "query_rank")


def retrieve(engine, queries: DataFrame, per_query_cap: int, budget: int, already: DataFrame | None = None, reading: str = "engine") -> DataFrame:
    """The ledger of new documents. reading engine: the cap counts a query's results as the engine returns them; reading unseen: it counts only
    documents that no earlier query (or `already`) brought."""
    if reading == "unseen":
        return unseen(engine, queries, per_query_cap, budget, already)
    n = queries.count()
    if n > HEAD:
        return headed(engine, queries, per_query_cap, budget, already)
    return budget_cut(ranked_hits(engine, queries, n, per_query_cap, already), budget, n * per_query_cap)


def ranked_hits(engine, queries: DataFrame, n: int, per_query_cap: int, already: DataFrame | None) -> DataFrame:
    """(qid, doc_id, query_rank) of the n queries' matches that are not in `already`."""
    hits = engine.match(queries, per_query_cap).join(fitting(queries.select("qid", F.col("rank").alias("query_rank")), n), "qid")
    return hits if already is None else hits.join(already.select("doc_id"), "doc_id", "left_anti")


def headed(engine, queries: DataFrame, per_query_cap: int, budget: int, already: DataFrame | None, head: int = HEAD) -> DataFrame:
    """The engine reading of a long list, by batches of its ranks until the budget is met. The ledger goes by rank first, so queries after the one
    where the budget ends change nothing in it and need not be matched; where it is not met, all are."""
    ranks = [r[0] for r in queries.select("rank").orderBy("rank").collect()]
    first, held, at = None, 0, 0
    while at < len(ranks) and (first is None or held < budget):
        end = at + head
        while end < len(ranks) and ranks[end] == ranks[end - 1]:
            end += 1
        end = min(end, len(ranks))
        hits = ranked_hits(engine, queries.where(F.col("rank").between(ranks[at], ranks[end - 1])), end - at, per_query_cap, already).select("doc_id", "query_rank", "qid")
        first = staged(first_of(hits if first is None else first.union(hits)), "first")
        held, at, head = first.count(), end, head * GROWTH
    return budget_cut(first, budget, held)


def unseen(engine, queries: DataFrame, per_query_cap: int, budget: int, already: DataFrame | None = None, batch_rows: int = BATCH_ROWS) -> DataFrame:
    """The unseen reading, some queries by rank at a time. What earlier batches brought is left out by a join; inside a batch the i-th
    query needs only its first i * cap matches, as those before it claim at most cap each, so a batch of b queries brings at most
    b * (b + 1) / 2 * cap rows to the driver, which is kept under batch_rows."""
    spark = queries.sparkSession
    b = 1
    while (b + 1) * (b + 2) // 2 * per_query_cap <= batch_rows:
        b += 1
    ranked = staged(queries.select("qid", "rank", "terms", "phrases"), "ranked")
    ranks = [r[0] for r in ranked.select("rank").orderBy("rank").collect()]
    ledger = staged(spark.createDataFrame([], LEDGER), "ledger")
    gone = 0
    for at in range(0, len(ranks), b):
        if gone >= budget:
            break
        some = ranked.where(F.col("rank").between(ranks[at], ranks[min(at + b, len(ranks)) - 1]))
        hits = engine.match(some)
        for before in (already, ledger if gone else None):
            if before is not None:
                hits = hits.join(before.select("doc_id"), "doc_id", "left_anti")
        order = some.select("qid", F.col("rank").alias("query_rank"), F.row_number().over(Window.orderBy("rank")).alias("i"))
        place = F.row_number().over(Window.partitionBy("qid").orderBy("doc_id"))
        near = hits.withColumn("n", place).where(F.col("n") <= b * per_query_cap).join(F.broadcast(order), "qid").where(F.col("n") <= F.col("i") * per_query_cap)
        seen, out, used = set(), [], {}
        for r in sorted(near.select("query_rank", "doc_id", "qid").collect()):
            if gone + len(out) < budget and r["doc_id"] not in seen and used.get(r["qid"], 0) < per_query_cap:
                seen.add(r["doc_id"])
                used[r["qid"]] = used.get(r["qid"], 0) + 1
                out.append((gone + len(out) + 1, r["doc_id"], r["qid"], r["query_rank"]))
        gone += len(out)
        ledger = staged(ledger.union(spark.createDataFrame(out, LEDGER)), "ledger")
    return ledger


def resume(engine, queries: DataFrame, ledger: DataFrame, per_query_cap: int, budget: int, already: DataFrame | None = None) -> DataFrame:
    """The rows that a larger budget adds to a ledger of the same list."""
    return retrieve(engine, queries, per_query_cap, budget, already).join(ledger.select("doc_id"), "doc_id", "left_anti").select("seq", "doc_id", "qid", "query_rank")
