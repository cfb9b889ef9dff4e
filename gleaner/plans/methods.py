"""Retrieval methods: learned, tuple, pattern, curated and combined queries, a random share, a full scan, and filters over a scan."""

from __future__ import annotations

from dataclasses import dataclass, field, replace
from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.shared import LITERALS, numbered, staged
from ..operators import features, learn
from ..operators.extract import Extractor
from ..operators.retrieve import retrieve
from ..operators.sampling import Sample, draw_sample, sample_budget
from ..operators.search import QUERY, SearchEngine, build_postings
from ..sources.database import random_key


@dataclass(frozen=True)
class RetrievalConfig:
    """fraction of the database, or docs, an absolute number. The tuned parameters have their published values; sample_low and sample_high are the
    sample's size up to a share of 5 % and above (sample_budget sets it outright). The others are variants."""

    fraction: float | None = 0.1
    docs: int | None = None
    sample_low: int = 2000
    sample_high: int = 5000
    sample_budget: int | None = None
    per_tuple_cap: int = 50
    seed_quota: int = 1000
    pick_by: str = "support"
    strategy: str = "round_robin"
    per_query_cap: int = 1000
    cap_reading: str = "engine"
    count_sample: bool = True
    features: str = "words"
    strip_scope: str = "own"
    df_min: float = 0.01
    df_max: float = 0.99
    max_terms: int = 4
    max_rules: int = 60
    passes: int = 2
    guard: str = "absent"
    merge: str = "plain"
    top_words: int | None = None
    max_rounds: int | None = None
    seed: int = 42

    def budget(self, size: int | None) -> int:
        if self.docs is not None:
            return self.docs
        if size is None:
            raise ValueError("the database's size is unknown: give docs, an absolute budget")
        return int(self.fraction * size)

    def sample(self, size: int | None) -> int:
        """Documents of the sample, by the rule of the share; those of a database of unknown size are as for a large share."""
        budget = self.budget(size)
        share = budget / size if size else 1.0
        return min(budget, sample_budget(share, self.sample_low, self.sample_high) if self.sample_budget is None else self.sample_budget)


@dataclass
class Retrieval:
    """docs: the ledger (seq, doc_id, qid, query_rank), rank 0 for sample documents; relation: what the extractor yields from them."""

    docs: DataFrame
    relation: DataFrame
    queries: DataFrame | None = None
    rounds: int = 0
    status: str = "full"
    sample: Sample | None = field(default=None, repr=False)


def ledger_of(ids: DataFrame, *order: str) -> DataFrame:
    """ids as a ledger in the given order, rank 0."""
    return numbered(ids, *order).select("seq", "doc_id", F.lit(0).alias("qid"), F.lit(0).alias("query_rank"))


def status_of(n: int, budget: int) -> str:
    return "full" if n >= budget else "exhausted"


def run_queries(db, extractor: Extractor, queries: DataFrame, cfg: RetrievalConfig) -> Retrieval:
    budget = cfg.budget(db.size)
    queries = staged(queries.select("qid", "rank", "terms", "phrases"), "queries")
    docs = staged(retrieve(db.engine, queries, cfg.per_query_cap, budget, reading=cfg.cap_reading), "ledger")
    return Retrieval(docs, staged(extractor.extract(db.fetch(docs)), "relation"), queries, status=status_of(docs.count(), budget))


def full_scan(db, extractor: Extractor) -> Retrieval:
    ids = db.docs.select("doc_id")
    return Retrieval(ids, staged(extractor.extract(db.docs), "relation"))


def random_retriever(db, extractor: Extractor, cfg: RetrievalConfig) -> Retrieval:
    ids = db.random(cfg.budget(db.size), cfg.seed).withColumn("key", random_key(cfg.seed))
    docs = staged(ledger_of(ids, "key", "doc_id"), "ledger")
    return Retrieval(docs, staged(extractor.extract(db.fetch(docs)), "relation"))


def tuple_query_retriever(db, extractor: Extractor, seeds: DataFrame, cfg: RetrievalConfig) -> Retrieval:
    """The sampling rounds up to the whole budget, without random documents and without learning."""
    s = draw_sample(db, extractor, seeds, cfg.budget(db.size), cfg.per_tuple_cap, cfg.seed_quota, cfg.pick_by, random_part=False, seed=cfg.seed, max_rounds=cfg.max_rounds)
    return Retrieval(staged(sample_ledger(s), "ledger"), s.extracted, rounds=s.rounds, status=s.status, sample=s)


def sample_ledger(s: Sample) -> DataFrame:
    return s.docs.select("seq", "doc_id", F.lit(0).alias("qid"), F.lit(0).alias("query_rank"))


def curated(spark, queries: list[tuple[list[str], list[str]]]) -> DataFrame:
    """Hand-written (terms, phrases), in order, as a ranked list."""
    return spark.createDataFrame([(i, i, t, p) for i, (t, p) in enumerate(queries, 1)], QUERY)


def curated_query_retriever(db, extractor: Extractor, queries: list, cfg: RetrievalConfig) -> Retrieval:
    return run_queries(db, extractor, curated(db.docs.sparkSession, queries), cfg)


def pattern_queries(spark, extractor: Extractor) -> DataFrame:
    """The literal parts of exported patterns, best first; patterns without any are not valid queries."""
    found = sorted(extractor.patterns(), key=lambda p: (-p["score"], p["phrases"], p["terms"]))
    valid = [(p["terms"], [x for x in p["phrases"] if x]) for p in found]
    return curated(spark, [x for x in dict.fromkeys((tuple(t), tuple(p)) for t, p in valid) if x[0] or x[1]])


def pattern_query_retriever(db, extractor: Extractor, cfg: RetrievalConfig) -> Retrieval:
    return run_queries(db, extractor, pattern_queries(db.docs.sparkSession, extractor), cfg)


def learned_queries(db, sample: Sample, cfg: RetrievalConfig) -> tuple[DataFrame, str]:
    """The ranked list of the configured strategy, from a labelled sample."""
    docs = staged(db.fetch(sample.docs).select("doc_id", "text"), "texts")
    rows = staged(features.strip_attributes(features.examples(docs, sample.docs), sample.extracted, cfg.strip_scope), "examples")
    lists, status = [], "ok"
    if cfg.strategy in ("rule_induction", "round_robin"):
        lists.append(learn.rule_induction(rows, max_terms=cfg.max_terms, max_rules=cfg.max_rules, passes=cfg.passes))
    if cfg.strategy in ("linear_margin", "round_robin"):
        near = staged(features.line_context(docs, rows, sample.extracted), "near")
        near = staged(features.prune(near, cfg.df_min, cfg.df_max), "margin")
        found, status = learn.linear_margin(near, max_terms=cfg.max_terms, guard=cfg.guard)
        lists.append(found)
    if cfg.strategy in ("relevance_weight", "round_robin"):
        asked = rows
        if cfg.features == "bigrams":
            asked = staged(features.bigrams(docs, sample.docs), "bigrams")
        lists.append(learn.relevance_weight(asked, cfg.top_words, cfg.features == "bigrams"))
    merged = learn.round_robin(lists) if len(lists) > 1 else lists[0]
    if cfg.merge == "greedy_cover":
        merged = learn.greedy_cover(db.docs.sparkSession, rows, merged)
    return staged(merged, "queries"), status


def spend(db, extractor: Extractor, sample: Sample, queries: DataFrame, cfg: RetrievalConfig) -> Retrieval:
    """Fetches by a learned list within the budget, the sample counted in or not, and extracts from what is new."""
    budget = cfg.budget(db.size)
    held = sample.docs.count() if cfg.count_sample else 0
    new = retrieve(db.engine, queries, cfg.per_query_cap, max(0, budget - held), already=sample.docs if cfg.count_sample else None, reading=cfg.cap_reading)
    new = staged(new, "ledger")
    relation = extractor.extract(db.fetch(new))
    docs = new
    if cfg.count_sample:
        relation = relation.unionByName(sample.extracted)
        docs = sample_ledger(sample).union(new.select((F.col("seq") + held).alias("seq"), "doc_id", "qid", "query_rank"))
    docs = staged(docs, "ledger")
    return Retrieval(docs, staged(relation, "relation"), queries, sample.rounds, status_of(docs.count(), budget), sample)


def sample_of(db, extractor: Extractor, seeds: DataFrame, cfg: RetrievalConfig) -> Sample:
    return draw_sample(db, extractor, seeds, cfg.sample(db.size), cfg.per_tuple_cap, cfg.seed_quota, cfg.pick_by, seed=cfg.seed, max_rounds=cfg.max_rounds)


def learned_query_retriever(db, extractor: Extractor, seeds: DataFrame, cfg: RetrievalConfig, sample: Sample | None = None) -> Retrieval:
    sample = sample or sample_of(db, extractor, seeds, cfg)
    queries, status = learned_queries(db, sample, cfg)
    out = spend(db, extractor, sample, queries, cfg)
    return replace(out, status="degenerate" if status == "degenerate" and queries.isEmpty() else out.status)


def curated_plus_learned_retriever(db, extractor: Extractor, learned: DataFrame, sample: Sample, queries: list, cfg: RetrievalConfig) -> Retrieval:
    """Learned and curated queries by turns, a learned one first."""
    spark = db.docs.sparkSession
    hand = curated(spark, queries).withColumns({"score": F.lit(None).cast("double"), "origin": F.lit("curated")})
    return spend(db, extractor, sample, staged(learn.round_robin([learned, hand]), "queries"), cfg)


def filter_scan(db, extractor: Extractor, literals: list[str]) -> Retrieval:
    """Every document is scanned; those that hold a literal go to the extractor. Also what patterns' literals give as a filter. A few literals
    are an expression, more are broadcast and looked for one by one, without a bound on their number."""
    if len(literals) <= LITERALS // 10:
        holds = reduce(lambda a, b: a | b, [F.contains(F.lower("text"), F.lit(x.lower())) for x in literals], F.lit(False))
        docs = db.docs.where(holds)
    else:
        wanted = db.docs.sparkSession.createDataFrame([(x.lower(),) for x in literals], "literal string")
        docs = db.docs.join(F.broadcast(wanted), F.contains(F.lower("text"), F.col("literal")), "left_semi")
    return Retrieval(docs.select("doc_id"), staged(extractor.extract(docs), "relation"))


def classifier_filter(db, extractor: Extractor, rules: DataFrame) -> Retrieval:
    """Every document is scanned (its words are looked up in the rules, no index is asked); those that a learned rule accepts go to the
    extractor."""
    scan = SearchEngine(db.docs, build_postings(db.docs))
    ids = staged(scan.match(rules.select("qid", "rank", "terms", "phrases")).select("doc_id").distinct(), "accepted")
    return Retrieval(ids, staged(extractor.extract(db.fetch(ids)), "relation"))
