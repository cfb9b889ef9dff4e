"""Training samples: a random half, then rounds of tuple queries whose tuples come from what the extractor just found."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions.shared import Grown, fitting, numbered
from ..functions.tokens import tokens_of
from .extract import Extractor
from .retrieve import budget_cut
from .search import QUERY

EXTRACTED = "attrs array<string>, doc_id long, confidence double"


@dataclass
class Sample:
    """docs: (doc_id, seq, useful), seq in the order of drawing; extracted: what the extractor yields from them; status is full, exhausted
    (a round brought nothing new) or rounds (max_rounds were made)."""

    docs: DataFrame
    extracted: DataFrame
    rounds: int
    queries: int
    status: str


def sample_budget(fraction: float, low: int = 2000, high: int = 5000) -> int:
    """The smaller budget up to a share of 5 %, else the larger."""
    return low if fraction <= 0.05 else high


def best_tuples(extracted: DataFrame, most: int, by: str = "support", asked: DataFrame | None = None) -> DataFrame:
    """(attrs, score): the tuples of the most useful documents (or of the highest confidence, support where it is null) that have not
    been asked yet; ties by attributes."""
    stats = Extractor.tuples(extracted)
    if asked is not None:
        stats = stats.join(asked.select("attrs"), "attrs", "left_anti")
    score = F.col("support").cast("double") if by == "support" else F.coalesce("confidence", F.col("support").cast("double"))
    return stats.select("attrs", score.alias("score")).orderBy(F.desc("score"), "attrs").limit(most)


def tuple_queries(tuples: DataFrame, searchable: tuple[int, ...]) -> DataFrame:
    """Conjunctions of the searchable values, null ones left out; several words make a phrase. A tuple without values asks nothing."""
    values = F.filter(F.array(*(F.get("attrs", F.lit(i)) for i in searchable)), lambda v: v.isNotNull() & (v != ""))
    rows = tuples.select("attrs", "score", values.alias("v")).where(F.size("v") > 0)
    order = F.row_number().over(Window.orderBy(F.desc("score"), "attrs"))
    rows = rows.withColumn("rank", order.cast("int"))
    one = F.filter("v", lambda v: F.size(tokens_of(v)) == 1)
    return rows.select("attrs", F.col("rank").alias("qid"), "rank", F.array_distinct(F.transform(one, F.lower)).alias("terms"), F.filter("v", lambda v: F.size(tokens_of(v)) != 1).alias("phrases"))


def draw_sample(db, extractor: Extractor, seeds: DataFrame, budget: int, per_tuple_cap: int = 50, seed_quota: int = 1000, pick_by: str = "support", random_part: bool = True, seed: int = 42, max_rounds: int | None = None) -> Sample:
    """seeds: (attrs). With random_part, half of the budget is random documents whose tuples join the seeds; then rounds go on until the
    budget is met or a round brings no new document (or, if set, max_rounds are made)."""
    spark = seeds.sparkSession
    ids, found, asked = Grown(spark, "doc_id long, seq int", "sample"), Grown(spark, EXTRACTED, "found"), Grown(spark, f"attrs array<string>, {QUERY}", "asked")
    current, held, rounds, issued = seeds.select("attrs").distinct().withColumn("score", F.lit(1e9)), 0, 0, 0
    if random_part:
        new = ids.add(numbered(db.random(budget // 2, seed), "doc_id"))
        held = new.count()
        current = current.union(best_tuples(found.add(extractor.extract(db.fetch(new))), seed_quota, pick_by, asked=current))
    status = "full" if held >= budget else "exhausted"
    while held < budget:
        if rounds == max_rounds:
            status = "rounds"
            break
        queries = asked.add(tuple_queries(current, extractor.searchable))
        if not (n := queries.count()):
            break
        rounds, issued = rounds + 1, issued + n
        hits = db.engine.match(queries.drop("attrs"), per_tuple_cap)
        ranked = hits.join(fitting(queries.select("qid", F.col("rank").alias("query_rank")), n), "qid")
        new = ids.add(budget_cut(ranked.join(ids.all(), "doc_id", "left_anti"), budget - held, n * per_tuple_cap).withColumn("seq", F.col("seq") + held))
        added = new.count()
        if not added:
            break
        held += added
        current = best_tuples(found.add(extractor.extract(db.fetch(new))), seed_quota, pick_by, asked.all())
        status = "full" if held >= budget else "exhausted"
    return Sample(labelled(ids.all(), found.all()), found.all(), rounds, issued, status)


def labelled(ids: DataFrame, extracted: DataFrame) -> DataFrame:
    """ids with `useful`: whether a tuple came from the document."""
    return ids.join(Extractor.useful(extracted).withColumn("u", F.lit(True)), "doc_id", "left").select(*ids.columns, F.coalesce("u", F.lit(False)).alias("useful"))
