"""The experiments, over the given tables: statistics, sweeps of the retrieved share, query listings, ceilings, ablations, tuning.

Everything is learned and tuned on the training half (extractors, seeds, parameters) and measured on the test half. A method runs once for all shares
that its sample serves, as a smaller budget's documents are the first ones of the larger budget's ledger; every share is charged the whole time of
drawing and learning.
"""

from __future__ import annotations

import time
from concurrent.futures import ThreadPoolExecutor
from dataclasses import replace

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.shared import staged
from ..operators import measure
from ..operators.extract import ContactExtractor, CopulaExtractor, ExactContextExtractor, Extractor, LicenseExtractor, ScannedExtractor, TauntExtractor, VectorContextExtractor
from ..operators.sampling import best_tuples, tuple_queries
from ..sources.database import SearchOnlyDatabase, TextDatabase
from . import methods
from .methods import RetrievalConfig

SHARES = (0.05, 0.10, 0.15, 0.20, 0.25)
EXTRACTORS = {"copula": CopulaExtractor, "taunt": TauntExtractor, "license": LicenseExtractor, "contact": ContactExtractor}
#: Written by hand before the test half was looked at: broad words, a conjunction, a phrase and a poor query.
CURATED = [(["trash"], []), (["idiot"], []), (["stupid"], []), (["moron", "the"], []), ([], ["scum"]), (["this"], [])]
METRICS = "method string, relation string, share double, recall double, precision double, docs long, tuples long, repeated long, status string, seconds double"
#: Databases of this session by path and half, so that one index serves all queries.
_KNOWN: dict[tuple, TextDatabase] = {}


def documents(spark: SparkSession, sf_dir: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/documents.parquet")


def half(docs: DataFrame, train: bool) -> DataFrame:
    """Sources 0 to 9 train, the others test."""
    low = F.substring("source", 4, 9).cast("int") < 10
    return docs.where(low if train else ~low)


def database(spark: SparkSession, sf_dir: str, part: str = "all") -> TextDatabase:
    """The documents (part all, train or test) as a database whose index is built once a session."""
    key = (spark.sparkContext.applicationId, sf_dir, part)
    if key not in _KNOWN:
        docs = documents(spark, sf_dir)
        _KNOWN[key] = TextDatabase(docs if part == "all" else half(docs, part == "train").select("doc_id", "text"))
    return _KNOWN[key]


def scaled(n: int, fraction: float) -> RetrievalConfig:
    """The configuration for a database of n documents: sample in the published proportion to it but at most 40 % of the budget, as queries need the
    rest; caps and quotas in proportion, the cap per query as tuned on the training half."""
    low, high = max(20, int(n * 0.015)), max(20, int(n * 0.037))
    most = max(8, int(0.4 * fraction * n))
    return RetrievalConfig(fraction=fraction, sample_low=min(low, most), sample_high=min(high, most), per_tuple_cap=max(5, n // 1000), seed_quota=max(20, n // 100), per_query_cap=max(10, int(n * 0.015)))


def seeds_of(train: DataFrame, extractor: Extractor, n: int = 5) -> DataFrame:
    """The n best supported tuples of the training half."""
    return staged(best_tuples(extractor.extract(train), n).select("attrs"), "seeds")


def rows_of(method: str, relation: str, got: methods.Retrieval, everything: DataFrame, budgets: dict[float | None, int], seconds: float) -> list[tuple]:
    """A row of METRICS for each share whose budget is a cut of the ledger."""
    out = []
    for (share, budget), x in zip(budgets.items(), measure.curve(got.docs, got.relation, everything, list(budgets.values())), strict=True):
        out.append((method, relation, share, x["recall"], x["precision"], x["docs"], x["tuples"], x["repeated"], methods.status_of(x["docs"], budget), round(seconds, 2)))
    return out


def full_row(db: TextDatabase, extractor: Extractor) -> tuple[DataFrame, tuple]:
    t = time.time()
    full = methods.full_scan(db, extractor)
    stats = measure.database_stats(db.docs, full.relation).first()
    return full.relation, ("full_scan", extractor.name, 1.0, 100.0 if stats["tuples"] else None, stats["useful_percent"], stats["docs"], stats["tuples"], stats["repeated"], "full", round(time.time() - t, 2))


def sweep(spark: SparkSession, db: TextDatabase, extractor: Extractor, seeds: DataFrame, names: tuple[str, ...], shares: tuple[float, ...] = SHARES, curated: list | None = None, strategies: tuple[str, ...] = ("round_robin",)) -> DataFrame:
    """Metrics of each method at each share."""
    n = db.size
    everything, first = full_row(db, extractor)
    out = [first]
    budgets = {share: scaled(n, share).budget(n) for share in shares}
    widest = scaled(n, max(shares))
    plain = {
        "random": lambda: methods.random_retriever(db, extractor, widest),
        "tuple": lambda: methods.tuple_query_retriever(db, extractor, seeds, widest),
        "curated": lambda: methods.curated_query_retriever(db, extractor, curated, widest),
        "pattern": lambda: methods.pattern_query_retriever(db, extractor, widest),
    }
    for name in names:
        if name in plain:
            t = time.time()
            got = plain[name]()
            out += rows_of(name, extractor.name, got, everything, budgets, time.time() - t)
    learned = [x for x in names if x not in plain]
    groups: dict[int, list[float]] = {}
    for share in shares:
        groups.setdefault(scaled(n, share).sample(n), []).append(share)
    for group in groups.values() if learned else ():
        cfg = scaled(n, max(group))
        t = time.time()
        sample = methods.sample_of(db, extractor, seeds, cfg)
        drawn = time.time() - t
        for strategy in strategies:
            t = time.time()
            queries, status = methods.learned_queries(db, sample, replace(cfg, strategy=strategy))
            learning = drawn + time.time() - t
            for name in learned:
                t = time.time()
                got = methods.spend(db, extractor, sample, queries, cfg) if name == "learned" else methods.curated_plus_learned_retriever(db, extractor, queries, sample, curated, cfg)
                title = f"learned_{strategy}" if len(strategies) > 1 else name
                out += rows_of(title, extractor.name, got, everything, {s: budgets[s] for s in group}, learning + time.time() - t)
    return spark.createDataFrame(out, METRICS)


def trained(train: DataFrame, kind: type) -> Extractor:
    """A bootstrapping extractor whose patterns are frozen on the training half."""
    seeds = [tuple(r["attrs"]) for r in best_tuples(CopulaExtractor().extract(train), 40).collect()]
    return kind(seeds=seeds).train(train)


def sweep_dense(spark: SparkSession, sf_dir: str, kind: type, shares: tuple[float, ...] = SHARES) -> DataFrame:
    train = half(documents(spark, sf_dir), True)
    extractor = trained(train, kind)
    return sweep(spark, database(spark, sf_dir, "test"), extractor, seeds_of(train, extractor), ("random", "pattern", "tuple", "learned"), shares)


def sweep_dense_vector(spark: SparkSession, sf_dir: str) -> DataFrame:
    return sweep_dense(spark, sf_dir, VectorContextExtractor)


def sweep_dense_exact(spark: SparkSession, sf_dir: str) -> DataFrame:
    return sweep_dense(spark, sf_dir, ExactContextExtractor)


def sweep_of(spark: SparkSession, sf_dir: str, extractor: Extractor, names: tuple[str, ...], shares: tuple[float, ...] = SHARES, **more) -> DataFrame:
    """A sweep with an extractor that needs no training; seeds from the training half."""
    return sweep(spark, database(spark, sf_dir, "test"), extractor, seeds_of(half(documents(spark, sf_dir), True), extractor), names, shares, **more)


def sweep_sparse(spark: SparkSession, sf_dir: str) -> DataFrame:
    return sweep_of(spark, sf_dir, TauntExtractor(), ("random", "tuple", "curated", "learned", "curated_plus_learned"), curated=CURATED)


def sweep_contact(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The negative control: a relation that words do not predict."""
    return sweep_of(spark, sf_dir, ContactExtractor(), ("random", "tuple", "learned"), (0.10, 0.25))


def sweep_pivot(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Recall of the random and the curated share, one column a method."""
    return measure.pivoted(sweep_of(spark, sf_dir, TauntExtractor(), ("random", "curated"), curated=CURATED).where("method <> 'full_scan'"))


def strategy_ablation(spark: SparkSession, sf_dir: str) -> DataFrame:
    return sweep_of(spark, sf_dir, TauntExtractor(), ("learned",), (0.05, 0.10, 0.25), strategies=("round_robin", "relevance_weight", "rule_induction", "linear_margin"))


LISTING = "method string, kind string, query string, docs long, useful long, precision double, tuples long, recall double"


def listed(spark: SparkSession, db: TextDatabase, everything: DataFrame, lists: dict[str, DataFrame], most: int = 40, each: int = 3) -> DataFrame:
    """Of the head of each method's list the queries of the highest recall, of the highest and of the lowest precision, by each query's own
    documents in the whole database."""
    out = []
    for method, queries in lists.items():
        head = staged(queries.where(F.col("rank") <= most).select("qid", "rank", "terms", "phrases"), "head")
        text = F.array_join(F.concat("terms", F.transform("phrases", lambda p: F.concat(F.lit('"'), p, F.lit('"')))), " AND ")
        quality = head.select("qid", text.alias("query")).join(measure.query_quality(db.engine.match(head), everything), "qid").collect()
        for kind, key in (("high recall", lambda r: (-r["recall"], r["query"])), ("high precision", lambda r: (-r["precision"], -r["docs"], r["query"])), ("low precision", lambda r: (r["precision"], -r["docs"], r["query"]))):
            out += [(method, kind, r["query"], r["docs"], r["useful"], r["precision"], r["tuples"], r["recall"]) for r in sorted(quality, key=key)[:each]]
    return spark.createDataFrame(out, LISTING)


def query_listing(spark: SparkSession, sf_dir: str, extractor: Extractor, others: dict[str, DataFrame], share: float = 0.10) -> DataFrame:
    db = database(spark, sf_dir, "test")
    cfg = scaled(db.size, share)
    seeds = seeds_of(half(documents(spark, sf_dir), True), extractor, 40)
    learned = methods.learned_queries(db, methods.sample_of(db, extractor, seeds.limit(5), cfg), cfg)[0]
    tuples = tuple_queries(seeds.withColumn("score", F.lit(1.0)), extractor.searchable)
    return listed(spark, db, staged(extractor.extract(db.docs), "all"), {"learned": learned, "tuple": tuples, **others})


def query_listing_dense_vector(spark: SparkSession, sf_dir: str) -> DataFrame:
    extractor = trained(half(documents(spark, sf_dir), True), VectorContextExtractor)
    return query_listing(spark, sf_dir, extractor, {"pattern": methods.pattern_queries(spark, extractor)})


def query_listing_dense_exact(spark: SparkSession, sf_dir: str) -> DataFrame:
    extractor = trained(half(documents(spark, sf_dir), True), ExactContextExtractor)
    return query_listing(spark, sf_dir, extractor, {"pattern": methods.pattern_queries(spark, extractor)})


def query_listing_sparse(spark: SparkSession, sf_dir: str) -> DataFrame:
    return query_listing(spark, sf_dir, TauntExtractor(), {"curated": methods.curated(spark, CURATED)})


def ceiling_report(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Where tuple and pattern queries run dry: the share and recall they reach with a budget of everything."""
    train = half(documents(spark, sf_dir), True)
    db = database(spark, sf_dir, "test")
    out = None
    for extractor, names in ((trained(train, ExactContextExtractor), ("pattern",)), (trained(train, VectorContextExtractor), ("pattern",)), (TauntExtractor(), ("tuple",))):
        rows = sweep(spark, db, extractor, seeds_of(train, extractor), names, (1.0,))
        out = rows if out is None else out.union(rows)
    return out


def tune(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Recall and precision on the training half with each of the five tuned parameters moved by itself from the configuration in use. Configurations
    that draw or learn alike share the sample or list and are each charged its time; those of different samples run side by side. The measures
    need the full scan's relation, which is looked up for what a configuration fetches, so `seconds` has neither extraction nor index in it."""
    train = database(spark, sf_dir, "train")
    everything, _ = full_row(train, TauntExtractor())
    extractor, n = ScannedExtractor(TauntExtractor(), everything), train.size
    seeds = staged(best_tuples(everything, 5).select("attrs"), "seeds")
    base = scaled(n, 0.10)
    moved = {"base": {}, "sample_budget/2": {"sample_budget": max(8, base.sample(n) // 2)}, "per_tuple_cap*2": {"per_tuple_cap": base.per_tuple_cap * 2}, "seed_quota/4": {"seed_quota": max(5, base.seed_quota // 4)}, "strategy=relevance_weight": {"strategy": "relevance_weight"}, "per_query_cap/2": {"per_query_cap": max(5, base.per_query_cap // 2)}}
    groups: dict[tuple, list[tuple[str, RetrievalConfig]]] = {}
    for name, change in moved.items():
        cfg = replace(base, **change)
        groups.setdefault((cfg.sample(n), cfg.per_tuple_cap, cfg.seed_quota), []).append((name, cfg))

    def measured(group: list[tuple[str, RetrievalConfig]]) -> list[tuple]:
        out, learned = [], {}
        t = time.time()
        sample = methods.sample_of(train, extractor, seeds, group[0][1])
        drawing = time.time() - t
        for name, cfg in group:
            if cfg.strategy not in learned:
                t = time.time()
                learned[cfg.strategy] = methods.learned_queries(train, sample, cfg)[0], time.time() - t
            queries, learning = learned[cfg.strategy]
            t = time.time()
            got = methods.spend(train, extractor, sample, queries, cfg)
            out += rows_of(name, extractor.name, got, everything, {0.10: base.budget(n)}, drawing + learning + time.time() - t)
        return out

    # Built before the threads ask for it.
    _ = train.engine.frequencies
    with ThreadPoolExecutor(len(groups)) as pool:
        rows = {row[0]: row for out in pool.map(measured, groups.values()) for row in out}
    return spark.createDataFrame([rows[name] for name in moved], METRICS)


def hidden_database(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Pages behind a search interface of unknown size, with an absolute budget; seeds come from the documents' training half."""
    docs = TextDatabase.from_pages(spark, f"{sf_dir}/pages.parquet").docs
    db, extractor = SearchOnlyDatabase(docs), CopulaExtractor()
    everything = staged(extractor.extract(docs), "all")
    seeds = seeds_of(half(documents(spark, sf_dir), True), extractor, 20)
    n = docs.count()
    cfg = replace(scaled(n, 0.25), fraction=None, docs=n // 4)
    out = []
    for name, run in (("learned", methods.learned_query_retriever), ("tuple", methods.tuple_query_retriever)):
        t = time.time()
        out += rows_of(name, "copula", run(db, extractor, seeds, cfg), everything, {None: cfg.docs}, time.time() - t)
    return spark.createDataFrame(out, METRICS)


def flagship(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Learned queries against a random share at a quarter of the database, sparse relation."""
    return sweep_of(spark, sf_dir, TauntExtractor(), ("random", "learned"), (0.25,), strategies=("relevance_weight",))
