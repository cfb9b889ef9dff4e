"""Worked examples, formulas by hand, properties of sampling and retrieval."""

from itertools import combinations
from math import log

import pytest

from gleaner.operators import features, learn, measure
from gleaner.operators.extract import CopulaExtractor, ExactContextExtractor, Extractor, TauntExtractor, Unsupported, VectorContextExtractor
from gleaner.operators.retrieve import budget_cut, resume, retrieve
from gleaner.operators.sampling import draw_sample, sample_budget
from gleaner.plans import methods
from gleaner.plans.methods import RetrievalConfig
from gleaner.sources.database import SearchOnlyDatabase, TextDatabase
from gleaner.streaming import incremental

DOCS = "doc_id long, text string"


@pytest.fixture(scope="module")
def toy(spark):
    rows = [(1, "nothing here"), (2, "the moron stands by\nand trash lies about"), (3, None), (4, "a clown stupid clown that ran"), (5, "")]
    return spark.createDataFrame(rows, DOCS)


@pytest.fixture(scope="module")
def db(spark):
    return TextDatabase(spark.read.parquet("/root/testdata/sf0.001/documents.parquet").select("doc_id", "text"))


def ids(df, c="doc_id"):
    return sorted(r[c] for r in df.collect())


def test_only_documents_two_and_four_are_useful(toy):
    found = TauntExtractor().extract(toy)
    assert {(tuple(r["attrs"]), r["doc_id"]) for r in found.collect()} == {(("the", "stands"), 2), (("and", "lies"), 2), (("clown", "clown"), 4), (("stupid", "that"), 4)}
    assert ids(Extractor.useful(found)) == [2, 4]
    with pytest.raises(Unsupported):
        TauntExtractor().patterns()


def test_empty_table(spark):
    none = spark.createDataFrame([], DOCS)
    assert TauntExtractor().extract(none).count() == 0
    assert measure.precision(none, none) is None and measure.recall(TauntExtractor().extract(none), TauntExtractor().extract(none)) is None


def test_term_weights_by_hand(spark):
    rows = [(i, int(i < 4), ["all"] + (["w"] if i in (0, 1, 2, 7) else []) + (["neg"] if i > 7 else [])) for i in range(10)]
    got = {r["term"]: r for r in learn.term_weights(spark.createDataFrame(rows, "doc_id long, label int, terms array<string>")).collect()}
    assert got["w"]["weight"] == pytest.approx(log((3.5 / 1.5) / (1.5 / 5.5))) and got["w"]["selection"] == pytest.approx(3 * got["w"]["weight"])
    assert got["neg"]["selection"] == 0 and got["all"]["weight"] == pytest.approx(log((4.5 / 0.5) / (6.5 / 0.5)))


@pytest.mark.parametrize("bias, guard", [(-2.6, 0.0), (-2.6, -0.5), (-0.5, 0.0), (0.1, 0.0)])
def test_minimal_sets_match_brute_force(bias, guard):
    weights = {"a": 2.0, "b": 1.5, "c": 0.7, "d": 0.7, "e": 0.3}
    enough = lambda s: sum(weights[w] for w in s) + bias + guard > 0
    want = {frozenset(s) for k in range(1, 5) for s in combinations(weights, k) if enough(s) and not any(enough(set(s) - {w}) for w in s)} if bias + guard <= 0 else set()
    assert {frozenset(s) for s in learn.minimal_sets(list(weights.items()), bias, 4, 200, guard)} == want


def test_rules_cover_a_conjunction():
    rows = [(i, int(i % 6 == 0), frozenset(["x"] * (i % 2 == 0) + ["y"] * (i % 3 == 0) + [f"n{i % 7}"])) for i in range(120)]
    assert learn.induced(rows) == [["x", "y"]]


def test_round_robin_drops_repeats_and_skips_short_lists(spark):
    lists = [spark.createDataFrame([(i, i, t, [], 0.0, "o") for i, t in enumerate(x, 1)], learn.RANKED) for x in ([["a", "b"]], [["b", "a"], ["c"]], [["d"], ["e"], ["f"]])]
    got = [r["terms"] for r in learn.round_robin(lists).orderBy("rank").collect()]
    assert got == [["a", "b"], ["d"], ["c"], ["e"], ["f"]]


def test_the_two_readings_of_the_cap_differ(spark):
    docs = spark.createDataFrame([(1, "a b"), (2, "a b"), (3, "b"), (4, "b")], DOCS)
    engine = TextDatabase(docs).engine
    queries = methods.curated(spark, [(["a"], []), (["b"], [])])
    assert ids(retrieve(engine, queries, 2, 3)) == [1, 2]
    assert ids(retrieve(engine, queries, 2, 3, reading="unseen")) == [1, 2, 3]
    assert ids(retrieve(engine, queries, 9, 9)) == ids(retrieve(engine, queries, 9, 9, reading="unseen")) == [1, 2, 3, 4]
    assert [r["doc_id"] for r in resume(engine, queries, retrieve(engine, queries, 9, 2), 9, 3).collect()] == [3]


def test_budget_cut_is_an_ordered_prefix(spark):
    hits = spark.createDataFrame([(q, q, d) for q in range(1, 5) for d in range(q, 20, q)], "qid int, query_rank int, doc_id long")
    whole = [r["doc_id"] for r in budget_cut(hits, 99).orderBy("seq").collect()]
    assert whole == list(range(1, 20)) and [r["doc_id"] for r in budget_cut(hits, 7).orderBy("seq").collect()] == whole[:7]
    # A known bound of the matches changes the plan alone.
    for budget in (0, 7, 99):
        assert sorted(map(tuple, budget_cut(hits, budget, 100).collect())) == sorted(map(tuple, budget_cut(hits, budget).collect()))


def test_engine_semantics(spark, toy):
    engine = TextDatabase(toy).engine
    assert ids(engine.match(methods.curated(spark, [(["the", "trash"], [])]))) == [2]
    assert ids(engine.match(methods.curated(spark, [([], ["clown stupid"])]))) == [4]
    assert ids(engine.match(methods.curated(spark, [([], ["stupid. clown"])]))) == []
    assert ids(engine.match(methods.curated(spark, [([], [])]))) == []


def test_sampling_stalls_and_keeps_its_budget(spark, db):
    taunt = TauntExtractor()
    never = spark.createDataFrame([(["no", "such"],)], "attrs array<string>")
    got = draw_sample(db, taunt, never, 30, random_part=False)
    assert (got.status, got.docs.count(), got.rounds) == ("exhausted", 0, 1)
    full = CopulaExtractor()
    seeds = full.extract(db.docs).select("attrs").orderBy("attrs").limit(5)
    s = draw_sample(db, full, seeds, 31, 5, 20)
    assert s.docs.count() <= 31 and s.docs.select("doc_id").distinct().count() == s.docs.count()
    assert ids(s.docs.where("useful")) == ids(Extractor.useful(s.extracted))
    assert (sample_budget(0.05), sample_budget(0.1)) == (2000, 5000)


def test_methods_keep_budgets_and_stay_within_the_full_relation(spark, db):
    taunt = TauntExtractor()
    full = methods.full_scan(db, taunt)
    everything = {tuple(r["attrs"]) for r in full.relation.collect()}
    seeds = full.relation.select("attrs").orderBy("attrs").limit(5)
    cfg = RetrievalConfig(fraction=0.3, sample_budget=24, per_tuple_cap=5, seed_quota=20, per_query_cap=10, strategy="relevance_weight")
    learned = methods.learned_query_retriever(db, taunt, seeds, cfg)
    for got in (learned, methods.random_retriever(db, taunt, cfg), methods.tuple_query_retriever(db, taunt, seeds, cfg), methods.curated_query_retriever(db, taunt, [(["trash"], [])], cfg)):
        assert got.docs.count() == got.docs.select("doc_id").distinct().count() <= 60
        assert {tuple(r["attrs"]) for r in got.relation.collect()} <= everything
    assert measure.recall(learned.relation, full.relation) > measure.recall(methods.random_retriever(db, taunt, cfg).relation, full.relation)
    assert measure.recall(full.relation, full.relation) == 100
    with_none = methods.curated_plus_learned_retriever(db, taunt, learned.queries, learned.sample, [], cfg)
    assert ids(with_none.docs) == ids(learned.docs)


def test_round_robin_strategy_and_degenerate_margin(spark, db):
    rows = features.examples(db.docs, db.docs.selectExpr("doc_id", "true as useful"))
    assert learn.linear_margin(rows)[1] == "degenerate" and learn.rule_induction(rows).count() == 0
    full = CopulaExtractor().extract(db.docs)
    seeds = full.select("attrs").orderBy("attrs").limit(5)
    cfg = RetrievalConfig(fraction=0.3, sample_budget=40, per_tuple_cap=5, seed_quota=20, per_query_cap=10)
    got = methods.learned_query_retriever(db, CopulaExtractor(), seeds, cfg)
    assert got.docs.count() <= 60 and {r["origin"] for r in got.queries.select("origin").distinct().collect()} >= {"relevance_weight"}


def test_bootstrapping_extractors_export_patterns(spark, db):
    seeds = [tuple(r["attrs"]) for r in CopulaExtractor().extract(db.docs).select("attrs").distinct().orderBy("attrs").limit(40).collect()]
    exact = ExactContextExtractor(seeds=seeds).train(db.docs)
    assert " is " in {p["between"] for p in exact.learned} and exact.extract(db.docs).count() >= 40
    vector = VectorContextExtractor(seeds=seeds).train(db.docs)
    assert vector.learned and all(0 <= p["confidence"] <= 1 for p in vector.learned)
    got = methods.pattern_query_retriever(db, exact, RetrievalConfig(fraction=0.2, per_query_cap=20))
    assert 0 < got.docs.count() <= 40


def test_hidden_database_needs_an_absolute_budget(db):
    hidden = SearchOnlyDatabase(db.docs)
    with pytest.raises(ValueError):
        methods.random_retriever(hidden, TauntExtractor(), RetrievalConfig(fraction=0.1))
    assert methods.random_retriever(hidden, TauntExtractor(), RetrievalConfig(fraction=None, docs=7)).docs.count() == 7


def test_stream_appends_the_relation(spark, db, tmp_path):
    db.docs.repartition(3).write.parquet(str(tmp_path / "in"))
    queries = methods.curated(spark, [(["trash"], []), (["moron"], [])])
    stream = incremental.follow(incremental.read_documents(spark, str(tmp_path / "in"), 1), queries, TauntExtractor(), str(tmp_path / "out"), str(tmp_path / "check"))
    stream.awaitTermination(120)
    got = spark.read.parquet(str(tmp_path / "out")).drop("batch")
    want = TauntExtractor().extract(incremental.matching(db.docs, queries))
    assert sorted(map(str, got.collect())) == sorted(map(str, want.collect())) and want.count() > 0


def test_index_table_and_sql_functions(spark, db):
    from gleaner.functions.tokens import register_functions
    from gleaner.operators.search import append_postings, write_postings

    write_postings(db.docs, "gleaner_postings", 4)
    append_postings(spark.createDataFrame([(10**9, "quokka quokka")], DOCS), "gleaner_postings", 4)
    assert spark.table("gleaner_postings").where("term = 'quokka'").collect()[0]["tf"] == 2
    spark.sql("DROP TABLE gleaner_postings")
    register_functions(spark)
    assert spark.sql("SELECT gleaner_tokens('A, b-C é') AS t").first()["t"] == ["a", "b", "c", "é"]


def test_rates_of_useful_documents_carry_over_batches(spark, tmp_path):
    for i, rows in enumerate(([("a", 1), ("a", 0), ("b", 0)], [("a", None), ("a", 0), (None, 1)])):
        spark.createDataFrame(rows, "source string, useful int").coalesce(1).write.parquet(str(tmp_path / "in" / f"batch={i}"))
        source = spark.readStream.schema("source string, useful int").parquet(str(tmp_path / "in" / "batch=*"))
        seen = {}
        rates = incremental.useful_rates(source, floor=0.5, least=4)
        run = rates.writeStream.outputMode("update").foreachBatch(lambda b, n, seen=seen: seen.update({r["source"]: (r["docs"], r["useful"], r["relearn"]) for r in b.collect()}))
        run.option("checkpointLocation", str(tmp_path / "state")).trigger(availableNow=True).start().awaitTermination()
    assert seen == {"a": (4, 1, True), None: (1, 1, False)}


def test_unseen_ledger_against_a_plain_loop(spark):
    from gleaner.plans import runs, steps

    d = "/root/testdata/sf0.001"
    hits = TextDatabase(steps.documents(spark, d)).engine.match(methods.curated(spark, steps.CURATED)).collect()
    seen, want = set(), []
    for rank in range(1, len(steps.CURATED) + 1):
        new = [i for i in sorted(h["doc_id"] for h in hits if h["qid"] == rank) if i not in seen][:15]
        seen.update(new)
        want += [(i, rank) for i in new]
    got = runs.ledger_unseen(spark, d).orderBy("seq").collect()
    assert [(r["doc_id"], r["query_rank"]) for r in got] == want[:60]
