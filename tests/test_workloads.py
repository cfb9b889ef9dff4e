"""Experiments: plain-Python twins of the methods, invariants of the sweeps, plans that read little, learners against other arithmetic."""

import random
import re
from collections import Counter
from hashlib import md5
from math import comb, log2

import numpy as np
import pytest
from pyspark.sql import functions as F

from gleaner.functions.shared import Grown, numbered
from gleaner.operators import extract, features, learn, measure, retrieve, search
from gleaner.operators.extract import ContactExtractor, CopulaExtractor, ExactContextExtractor, LicenseExtractor, TauntExtractor, VectorContextExtractor, clustered, cosine
from gleaner.operators.retrieve import unseen
from gleaner.operators.sampling import best_tuples, draw_sample
from gleaner.plans import methods, workloads
from gleaner.plans.methods import RetrievalConfig
from gleaner.sources.database import TextDatabase, first_by
from gleaner.streaming import incremental

SF = "/root/testdata/sf0.001"
DOCS = "doc_id long, text string"


@pytest.fixture(scope="module")
def db(spark):
    return workloads.database(spark, SF, "test")


@pytest.fixture(scope="module")
def plain(db):
    return {r["doc_id"]: re.findall(r"[^\W_]+", r["text"].lower()) for r in db.docs.collect()}


@pytest.fixture(scope="module")
def seeds(spark):
    return workloads.seeds_of(workloads.half(workloads.documents(spark, SF), True), CopulaExtractor())


def copula(toks):
    return {(toks[i - 1], toks[i + 1]) for i in range(1, len(toks) - 1) if toks[i] == "is" and len(toks[i - 1]) >= 5 and len(toks[i + 1]) >= 5}


class Twin:
    """The methods over sets and lists."""

    def __init__(self, plain):
        self.words = {i: set(t) for i, t in plain.items()}
        self.tuples = {i: copula(t) for i, t in plain.items()}

    def match(self, words, cap):
        return [i for i in sorted(self.words) if words <= self.words[i]][:cap]

    def random(self, n):
        return sorted(self.words, key=lambda i: (md5(f"42|{i}".encode()).hexdigest(), i))[:n]

    def best(self, docs, most, asked):
        support = Counter(t for i in docs for t in self.tuples[i] if t not in asked)
        return [t for t, _ in sorted(support.items(), key=lambda x: (-x[1], x[0]))[:most]]

    def sample(self, seeds, budget, cap, quota, random_part):
        drawn = sorted(self.random(budget // 2)) if random_part else []
        first = sorted(set(seeds))
        current = first + (self.best(drawn, quota, set(first)) if random_part else [])
        asked = set()
        while len(drawn) < budget and current:
            new = []
            for t in current:
                new += sorted(i for i in self.match(set(t), cap) if i not in drawn and i not in new)
            asked |= set(current)
            new = new[: budget - len(drawn)]
            if not new:
                break
            drawn += new
            current = self.best(new, quota, asked)
        return drawn

    def learned(self, drawn, budget, cap):
        rows = [(bool(self.tuples[i]), self.words[i] - {w for t in self.tuples[i] for w in t}) for i in drawn]
        n, r = Counter(w for _, ws in rows for w in ws), Counter(w for y, ws in rows if y for w in ws)
        N, R = len(rows), sum(y for y, _ in rows)
        weight = {w: r[w] * np.log(((r[w] + 0.5) / (R - r[w] + 0.5)) / ((n[w] - r[w] + 0.5) / (N - n[w] - R + r[w] + 0.5))) for w in n}
        out = list(drawn)
        for w in sorted((w for w in weight if weight[w] > 0), key=lambda w: (-weight[w], w)):
            out += [i for i in self.match({w}, cap) if i not in out][: max(0, budget - len(out))]
        return out


def test_tuple_and_learned_retrieval_against_plain_twins(spark, db, plain, seeds):
    twin, mine = Twin(plain), [tuple(r["attrs"]) for r in seeds.collect()]
    cfg = RetrievalConfig(docs=40, sample_budget=20, per_tuple_cap=4, seed_quota=12, per_query_cap=5, strategy="relevance_weight")
    order = lambda got: [r["doc_id"] for r in got.docs.orderBy("seq").collect()]
    assert order(methods.tuple_query_retriever(db, CopulaExtractor(), seeds, cfg)) == twin.sample(mine, 40, 4, 12, False)
    got = methods.learned_query_retriever(db, CopulaExtractor(), seeds, cfg)
    drawn = twin.sample(mine, 20, 4, 12, True)
    assert order(got) == twin.learned(drawn, 40, 5)
    assert {(tuple(r["attrs"]), r["doc_id"]) for r in got.relation.collect()} == {(t, i) for i in order(got) for t in twin.tuples[i]}
    apart = methods.learned_query_retriever(db, CopulaExtractor(), seeds, RetrievalConfig(docs=15, sample_budget=20, per_tuple_cap=4, seed_quota=12, per_query_cap=5, strategy="relevance_weight", count_sample=False), got.sample)
    assert apart.docs.count() == 15 and apart.docs.where("query_rank = 0").count() == 0


@pytest.mark.parametrize("partitions", ["17"])
def test_learned_ledgers_do_not_depend_on_partitions(spark, db, seeds, partitions):
    cfg = RetrievalConfig(docs=24, sample_budget=12, per_tuple_cap=4, seed_quota=12, per_query_cap=5, strategy="relevance_weight", top_words=40)
    want = sorted(map(str, methods.learned_query_retriever(db, CopulaExtractor(), seeds, cfg).docs.collect()))
    was = spark.conf.get("spark.sql.shuffle.partitions")
    spark.conf.set("spark.sql.shuffle.partitions", partitions)
    try:
        assert sorted(map(str, methods.learned_query_retriever(db, CopulaExtractor(), seeds, cfg).docs.collect())) == want
    finally:
        spark.conf.set("spark.sql.shuffle.partitions", was)


def test_curve_is_recall_and_precision_of_each_prefix(spark, db):
    taunt = TauntExtractor()
    everything = taunt.extract(db.docs)
    got = methods.random_retriever(db, taunt, RetrievalConfig(docs=60))
    for x in measure.curve(got.docs, got.relation, everything, [10, 35, 60]):
        part = got.docs.where(F.col("seq") <= x["budget"])
        found = got.relation.join(part, "doc_id", "left_semi")
        assert (x["docs"], x["recall"], x["precision"]) == (x["budget"], measure.recall(found, everything), measure.precision(part, everything))
        assert measure.share(part, db.size) == x["budget"]
        assert x["repeated"] == measure.repeat_counts(found).where("docs > 1").agg(F.coalesce(F.sum("tuples"), F.lit(0))).first()[0]


SWEEPS = {"sweep_sparse": {"random", "tuple", "curated", "learned", "curated_plus_learned"}, "sweep_dense_vector": {"random", "pattern", "tuple", "learned"}, "sweep_dense_exact": {"random", "pattern", "tuple", "learned"}, "sweep_contact": {"random", "tuple", "learned"}, "strategy_ablation": {f"learned_{s}" for s in ("round_robin", "relevance_weight", "rule_induction", "linear_margin")}}


@pytest.mark.parametrize("name", sorted(SWEEPS))
def test_sweeps_hold_their_invariants(spark, db, name):
    rows = [r.asDict() for r in getattr(workloads, name)(spark, SF).collect()]
    assert {r["method"] for r in rows} == SWEEPS[name] | {"full_scan"}
    full = next(r for r in rows if r["method"] == "full_scan")
    assert (full["recall"], full["docs"]) == (100.0, db.size)
    for method in SWEEPS[name]:
        mine = sorted((r for r in rows if r["method"] == method), key=lambda r: r["share"])
        assert all(r["docs"] <= int(r["share"] * db.size) and 0 <= (r["recall"] or 0) <= 100 and r["tuples"] <= full["tuples"] for r in mine)
        assert all((r["status"] == "full") == (r["docs"] == int(r["share"] * db.size)) for r in mine)
        # Shares of one run are prefixes of one ledger.
        runs = {}
        for r in mine:
            runs.setdefault(r["seconds"], []).append(r)
        assert all(a["recall"] <= b["recall"] and a["docs"] <= b["docs"] for run in runs.values() for a, b in zip(run, run[1:], strict=False))


@pytest.mark.parametrize("name", ["query_listing_sparse", "query_listing_dense_vector", "query_listing_dense_exact"])
def test_listings_name_each_method_and_kind(spark, name):
    rows = [r.asDict() for r in getattr(workloads, name)(spark, SF).collect()]
    assert {r["kind"] for r in rows} == {"high recall", "high precision", "low precision"}
    assert {r["method"] for r in rows} >= {"tuple"} and len(rows) >= 6
    assert all(r["useful"] <= r["docs"] and abs(r["precision"] - 100 * r["useful"] / r["docs"]) < 1e-5 for r in rows)


def test_ceilings_tuning_hidden_database_and_pivot(spark):
    ceilings = [r.asDict() for r in workloads.ceiling_report(spark, SF).collect()]
    assert sum(r["method"] == "pattern" for r in ceilings) == 2 and all(r["status"] == "exhausted" and r["docs"] < 100 for r in ceilings if r["method"] != "full_scan")
    tuned = [r["method"] for r in workloads.tune(spark, SF).collect()]
    assert len(tuned) == 6 and "per_query_cap/2" in tuned
    hidden = {r["method"]: r.asDict() for r in workloads.hidden_database(spark, SF).collect()}
    assert hidden.keys() == {"learned", "tuple"} and all(r["docs"] <= 12 for r in hidden.values())
    pivot = workloads.sweep_pivot(spark, SF)
    assert set(pivot.columns) == {"share", "random", "curated"} and pivot.count() == len(workloads.SHARES)


def test_parameters_follow_the_share():
    cfg = RetrievalConfig(fraction=0.05)
    assert (cfg.sample(135_438), RetrievalConfig(fraction=0.1).sample(135_438), cfg.per_tuple_cap, cfg.seed_quota, cfg.per_query_cap) == (2000, 5000, 50, 1000, 1000)
    assert RetrievalConfig(fraction=None, docs=40).sample(None) == 40


# What plans read.


def plan_of(df):
    return df._jdf.queryExecution().executedPlan().toString()


def test_lookups_and_fetches_read_little(spark, db):
    engine = db.engine
    scan = engine.lookup(spark.createDataFrame([(1, "trash")], "qid int, term string"))[0]
    # Files of other buckets are not opened.
    assert scan.rdd.getNumPartitions() == 1 < engine.postings.rdd.getNumPartitions() and "EqualTo(term,trash)" in plan_of(scan)
    ids = spark.range(20).withColumnRenamed("id", "doc_id")
    assert "Exchange" not in plan_of(db.fetch(ids)) and "In(doc_id" in plan_of(db.fetch(ids))
    many = plan_of(db.fetch(spark.range(5000).withColumnRenamed("id", "doc_id")))
    assert "BroadcastHashJoin" in many and not re.search(r"Exchange hashpartitioning\(doc_id[^\n]*\n[^\n]*(\n[^\n]*){0,3}Scan parquet[^\n]*text", many)


def test_match_is_the_same_for_short_and_long_lists(spark, db, plain, monkeypatch):
    words = sorted({w for t in plain.values() for w in t[:3]})[:60]
    asked = methods.curated(spark, [([w, "the"], []) for w in words] + [([w], []) for w in words[:20]] + [(["nosuchword"], [])])
    want = {(q, i) for q, terms in enumerate([[w, "the"] for w in words] + [[w] for w in words[:20]], 1) for i, t in plain.items() if set(terms) <= set(t)}
    assert {(r["qid"], r["doc_id"]) for r in db.engine.match(asked).collect()} == want
    monkeypatch.setattr(search, "LITERALS", 3)
    monkeypatch.setattr(search, "BROADCAST_ROWS", 5)
    assert {(r["qid"], r["doc_id"]) for r in db.engine.match(asked).collect()} == want


@pytest.mark.parametrize("n", [0, 1, 37, 100, 500])
def test_random_shares_are_prefixes_of_one_order(db, plain, n):
    got = {r[0] for r in first_by(db.docs, n, 42).collect()}
    assert got == set(sorted(plain, key=lambda i: (md5(f"42|{i}".encode()).hexdigest(), i))[:n])


def test_numbers_run_on_over_parts(spark):
    got = numbered(spark.range(50).select((F.col("id") * 7 % 50).alias("x")).repartition(4), "x", rows=3_500_000, start=5)
    assert sorted((r["x"], r["seq"]) for r in got.collect()) == [(i, i + 6) for i in range(50)]


def test_a_table_grows_by_parts(spark):
    table = Grown(spark, "doc_id long, name string", "grown")
    assert table.all().count() == 0
    assert [tuple(r) for r in table.add(spark.createDataFrame([("a", 1)], "name string, doc_id int")).collect()] == [(1, "a")]
    table.add(spark.createDataFrame([], "doc_id long, name string"))
    table.add(spark.createDataFrame([(2, None, 0)], "doc_id long, name string, more int"))
    assert sorted(map(tuple, table.all().collect())) == [(1, "a"), (2, None)]


def test_unseen_in_small_batches(spark, db):
    asked = methods.curated(spark, workloads.CURATED)
    rows = lambda **k: sorted(map(str, unseen(db.engine, asked, 4, 20, **k).collect()))
    assert rows() == rows(batch_rows=1) and rows()


# Learners and extractors.


def test_examples_whose_words_all_go_stay(spark):
    rows = spark.createDataFrame([(1, 1, ["a", "b"]), (2, 0, ["a"]), (3, 1, []), (4, 0, ["c", "a"])], "doc_id long, label int, terms array<string>")
    found = spark.createDataFrame([(["A b"], 1)], "attrs array<string>, doc_id long")
    got = {r["doc_id"]: (r["label"], sorted(r["terms"])) for r in features.strip_attributes(rows, found, "all").collect()}
    assert got == {1: (1, []), 2: (0, []), 3: (1, []), 4: (0, ["c"])}
    own = {r["doc_id"]: sorted(r["terms"]) for r in features.strip_attributes(rows, found).collect()}
    assert own == {1: [], 2: ["a"], 3: [], 4: ["a", "c"]}


def twin_rules(x, y, words, max_terms=4, passes=2):
    """The rule learner over a 0/1 matrix."""
    n = len(y)

    def holds(rule):
        return x[:, rule].all(axis=1) if len(rule) else np.ones(n, bool)

    def length(rules):
        hit = np.any([holds(r) for r in rules], axis=0) if rules else np.zeros(n, bool)
        inside, wrong, missed = int(hit.sum()), int((hit & ~y).sum()), int((~hit & y).sum())
        return sum(0.5 * (len(r) * log2(max(2, len(words))) + log2(len(r) + 1)) for r in rules) + log2(comb(inside, wrong)) + log2(comb(n - inside, missed)) + log2(inside + 1) + log2(n - inside + 1)

    def parts(left):
        hold = np.zeros(n, bool)
        for cls in (True, False):
            hold[np.flatnonzero(left & (y == cls))[2::3]] = True
        return left & ~hold, hold

    def grow(at, start=()):
        rule, held = list(start), at & holds(list(start))
        while len(rule) < max_terms and (held & y).any() and (held & ~y).any():
            p0, n0 = (held & y).sum(), (held & ~y).sum()
            p, m = x[held & y].sum(axis=0), x[held & ~y].sum(axis=0)
            gain = [int(a) * (log2(a / (a + b)) - log2(p0 / (p0 + n0))) if a and i not in rule else 0.0 for i, (a, b) in enumerate(zip(p, m, strict=True))]
            best = min(range(len(words)), key=lambda i: (-gain[i], words[i]))
            if gain[best] <= 0:
                break
            rule.append(best)
            held = held & x[:, best]
        return rule

    def prune(at, rule):
        def value(k):
            hit = at & holds(rule[:k])
            p, m = int((hit & y).sum()), int((hit & ~y).sum())
            return (p - m) / (p + m) if p + m else -1.0

        return rule[: max(range(1, len(rule) + 1), key=lambda k: (value(k), -k))] if rule else rule

    rules, left, shortest = [], np.ones(n, bool), length([])
    while len(rules) < 60 and (left & y).sum() >= 2:
        g, h = parts(left)
        rule = prune(h, grow(g))
        if not rule:
            break
        hit = holds(rule)
        if (h & hit & ~y).sum() > (h & hit & y).sum() or (left & hit & y).sum() < 2 or (left & hit & y).sum() <= (left & hit & ~y).sum():
            break
        if length([*rules, rule]) > shortest + 64:
            break
        shortest = min(shortest, length([*rules, rule]))
        rules.append(rule)
        left = left & ~hit
    for _ in range(passes):
        for i in range(len(rules)):
            others = rules[:i] + rules[i + 1 :]
            rest = ~np.any([holds(r) for r in others], axis=0) if others else np.ones(n, bool)
            g, h = parts(rest)
            tried = [r for r in (rules[i], prune(h, grow(g)), prune(h, grow(g, rules[i]))) if r]
            rules[i] = min(tried, key=lambda r: length([*others, r]))
    for i in range(len(rules) - 1, -1, -1):
        fewer = rules[:i] + rules[i + 1 :]
        if fewer and length(fewer) < length(rules):
            rules = fewer
    return [sorted(words[w] for w in r) for r in rules]


@pytest.mark.parametrize("seed", range(6))
def test_rules_against_a_matrix_twin(seed):
    r = np.random.default_rng(seed)
    words = [f"w{i:02d}" for i in range(25)]
    x = r.random((240, 25)) < r.uniform(0.1, 0.6, 25)
    y = (x[:, 3] & x[:, 7]) | (x[:, 11] & x[:, 2] & ~x[:, 5]) | (r.random(240) < 0.05)
    rows = [(i, int(b), frozenset(w for w, on in zip(words, a, strict=True) if on)) for i, (a, b) in enumerate(zip(x, y, strict=True))]
    want = twin_rules(x, y, words)
    got = learn.induced(rows)
    assert got == [list(t) for t in dict.fromkeys(map(tuple, want))] and got


def test_description_length_counts_exceptions():
    rows = [(i, int(i < 4), frozenset("a" if i < 6 else "b")) for i in range(10)]
    assert learn.description_length(rows, [["a"]], 4) == pytest.approx(0.5 * (2 + 1) + log2(comb(6, 2)) + log2(7) + log2(5))
    assert learn.description_length(rows, [], 4) == pytest.approx(log2(comb(10, 4)) + log2(11))


def test_greedy_cover_leaves_redundant_queries_out(spark):
    rows = spark.createDataFrame([(i, 1, ["a", "b"] if i < 4 else ["c"]) for i in range(6)] + [(9, 0, ["b"])], "doc_id long, label int, terms array<string>")
    asked = spark.createDataFrame([(i, i, [w], [], 0.0, "x") for i, w in enumerate("bac", 1)], learn.RANKED)
    assert [r["terms"] for r in learn.greedy_cover(spark, rows, asked).orderBy("rank").collect()] == [["a"], ["c"]]


def test_bigrams_are_asked_as_phrases(spark, db, seeds):
    cfg = RetrievalConfig(docs=30, sample_budget=16, per_tuple_cap=4, seed_quota=12, per_query_cap=5, strategy="relevance_weight", features="bigrams", top_words=20)
    got = methods.learned_query_retriever(db, CopulaExtractor(), seeds, cfg)
    heads = got.queries.collect()
    assert heads and all(not r["terms"] and len(r["phrases"][0].split()) == 2 for r in heads)


def test_exact_patterns_keep_punctuation(spark):
    text = "In Acmeton, based in Redburg. Then Exxonia, based in Irvington. Also Globexa, based in Springly; or Initech based in Austinia."
    docs = spark.createDataFrame([(1, text)], DOCS)
    seeds = [("acmeton", "redburg"), ("exxonia", "irvington"), ("initech", "austinia")]
    x = ExactContextExtractor(seeds=seeds, rounds=1).train(docs)
    assert [(p["before"], p["between"], p["after"], p["support"]) for p in x.learned] == [("n ", ", based in ", ". ", 2)]
    assert {tuple(r["attrs"]) for r in x.extract(docs).collect()} == {("acmeton", "redburg"), ("exxonia", "irvington")}
    asked = methods.pattern_queries(spark, x)
    assert [r["phrases"] for r in asked.collect()] == [[", based in ", ". "]]
    engine = TextDatabase(docs.union(spark.createDataFrame([(2, "in . based in , n")], DOCS))).engine
    assert [r["doc_id"] for r in engine.match(asked).collect()] == [1]


def test_contexts_cluster_by_similarity():
    near, far = {"m:is": 3.0, "l:the": 2.0}, {"m:of": 3.0}
    got = clustered([(near, 5), ({"m:is": 2.0, "l:the": 2.0}, 3), (far, 2)], 0.6)
    assert got == [({"m:is": 5.0, "l:the": 4.0}, 8), ({"m:of": 3.0}, 2)] and cosine(near, far) == 0 and cosine(near, near) == pytest.approx(1)


def test_vector_patterns_rank_samples_by_confidence(spark, db):
    train = workloads.half(workloads.documents(spark, SF), True)
    x = workloads.trained(train, VectorContextExtractor)
    found = x.extract(db.docs)
    first = best_tuples(found, 5).select("attrs")
    s = draw_sample(db, x, first, 20, 4, 8, pick_by="confidence")
    assert s.docs.count() <= 20 and found.agg(F.min("confidence")).first()[0] >= x.threshold


def test_kinds_of_contacts_and_versions_of_licences(spark):
    docs = spark.createDataFrame([(1, "mail a.b@c.org or +49 (089) 123 4567, card 4785380592391139, host 10.0.0.7, key 24be64439e3e49cf46b2d7c90f3602a3d0b907ff"), (2, "Licensed under CC BY-NC 4.0.\nReleased under the MIT License.\nno"), (3, None)], DOCS)
    assert {tuple(r["attrs"]) for r in ContactExtractor().extract(docs).collect()} >= {("mail", "a.b@c.org"), ("phone", "+49 (089) 123 4567"), ("card", "4785380592391139"), ("address", "10.0.0.7"), ("secret", "24be64439e3e49cf46b2d7c90f3602a3d0b907ff")}
    assert {tuple(r["attrs"]) for r in LicenseExtractor().extract(docs).collect()} == {("licensed under cc by-nc 4.0.", "4.0"), ("released under the mit license.", None)}


def test_json_csv_and_partitioned_sinks(spark, db, tmp_path):
    rows = db.docs.limit(20).cache()
    rows.select(F.col("doc_id").alias("id"), F.col("text").alias("body")).write.json(f"{tmp_path}/j")
    rows.write.option("header", True).option("escape", '"').csv(f"{tmp_path}/c")
    rows.withColumn("part", F.col("doc_id") % 3).write.partitionBy("part").parquet(f"{tmp_path}/p")
    want = sorted((r["doc_id"], r["text"].strip()) for r in rows.collect())
    for got in (TextDatabase.from_json(spark, f"{tmp_path}/j", "id", "body"), TextDatabase.from_csv(spark, f"{tmp_path}/c"), TextDatabase.from_parquet(spark, f"{tmp_path}/p")):
        assert sorted((r["doc_id"], r["text"].strip()) for r in got.docs.collect()) == want


# Streams.


def test_a_stream_takes_each_document_once_and_keeps_its_budget(spark, tmp_path):
    docs = [(i, "a moron that ran") for i in range(12)]
    for i, part in enumerate((docs[:5], docs[3:9], docs[6:])):
        spark.createDataFrame(part, DOCS).coalesce(1).write.parquet(f"{tmp_path}/in/{i}")
    source = spark.readStream.schema(DOCS).option("maxFilesPerTrigger", 1).option("recursiveFileLookup", True).parquet(f"{tmp_path}/in")
    asked = methods.curated(spark, [(["moron"], [])])
    incremental.follow(source, asked, TauntExtractor(), f"{tmp_path}/out", f"{tmp_path}/check", budget=10).awaitTermination(200)
    taken = [r["doc_id"] for r in spark.read.parquet(f"{tmp_path}/out-ledger").collect()]
    assert len(taken) == len(set(taken)) == 10
    assert {r["doc_id"] for r in spark.read.parquet(f"{tmp_path}/out").collect()} <= set(taken)


def test_events_come_once_within_the_watermark(spark, tmp_path):
    rows = [(1, "2024-01-01 00:00:00"), (1, "2024-01-01 00:00:00"), (2, "2024-01-01 00:01:00")]
    spark.createDataFrame(rows, "event_id long, ts string").selectExpr("event_id", "to_timestamp(ts) AS ts").coalesce(1).write.parquet(f"{tmp_path}/in")
    seen = []
    run = incremental.first_events(spark.readStream.schema("event_id long, ts timestamp").parquet(f"{tmp_path}/in")).writeStream
    run.foreachBatch(lambda b, n: seen.extend(r["event_id"] for r in b.collect())).option("checkpointLocation", f"{tmp_path}/state").trigger(availableNow=True).start().awaitTermination()
    assert sorted(seen) == [1, 2]


def many(spark):
    """More examples than the rule learner takes, in two shapes; word b and positives thin out."""
    from pyspark.sql import functions as F

    n = learn.MAX_EXAMPLES + 10
    terms = F.when(F.col("id") % 5 == 0, F.array(F.lit("a"), F.lit("b"))).when(F.col("id") % 5 == 1, F.array(F.lit("b"))).otherwise(F.array(F.lit("c")))
    return n, spark.range(n).select(F.col("id").alias("doc_id"), (F.col("id") % 10 == 0).cast("int").alias("label"), terms.alias("terms"))


def test_rules_are_counted_over_any_number_of_examples(spark):
    n, rows = many(spark)
    rules = [["a", "b"], ["b"], ["c"], ["a", "c"], []]
    assert learn.rule_counts(rows, rules) == [(["a", "b"], n // 10, n // 10), (["b"], n // 10, 3 * n // 10), (["c"], 0, 3 * n // 5), (["a", "c"], 0, 0), ([], n // 10, 9 * n // 10)]
    few = [(i, int(i % 10 == 0), frozenset(x)) for i, x in enumerate((["a", "b"], ["b"], ["c"], ["c"], ["c"]) * 6)]
    small = spark.createDataFrame([(i, y, sorted(t)) for i, y, t in few], "doc_id long, label int, terms array<string>")
    assert learn.rule_counts(small, rules) == learn.rule_stats(few, rules)


def test_greedy_cover_takes_any_number_of_examples(spark):
    _, rows = many(spark)
    asked = spark.createDataFrame([(i, i, t, [], 0.0, "x") for i, t in enumerate([["b"], ["a"], ["c"]], 1)], learn.RANKED)
    assert [(r["rank"], r["terms"]) for r in learn.greedy_cover(spark, rows, asked).orderBy("rank").collect()] == [(1, ["a"])]


def test_first_gains_are_those_of_the_empty_rule(spark):
    few = [(0, 1, frozenset("ab")), (1, 0, frozenset("b")), (2, 1, frozenset("a")), (3, 0, frozenset("c"))]
    small = spark.createDataFrame([(i, y, sorted(t)) for i, y, t in few], "doc_id long, label int, terms array<string>")
    got = {r["term"]: (r["p"], r["n"], round(r["gain"], 9)) for r in learn.first_gains(small).collect()}
    assert got == {w: (*learn.covered(few, [w]), round(g, 9)) for w, g in learn.gains(few, []).items()}
    n, rows = many(spark)
    assert sorted((r["term"], r["p"], r["n"]) for r in learn.first_gains(rows).collect()) == [("a", n // 10, n // 10), ("b", n // 10, 3 * n // 10)]


def test_merged_lists_come_from_the_documents(spark):
    from gleaner.plans import registry

    got = [r["query"] for r in registry.QUERIES["round_robin_merge"](spark, SF).orderBy("rank").collect()]
    firsts = {w[0] for r in spark.read.parquet(f"{SF}/documents.parquet").select("text").collect() if len(w := re.findall(r"[^\W_]+", (r["text"] or "").lower())) > 1}
    assert firsts <= set(got) and len(got) == len(set(got)) and any(len(q.split(" ")) == 2 for q in got)


def test_a_pattern_is_looked_up_not_tried_one_by_one(spark):
    """The plan of an extraction does not grow with the patterns, as code for many of them could not be compiled."""
    learned = [{"between": f" {i} is ", "before": "", "after": "" if i % 2 else ".", "support": 2} for i in range(50)]
    docs = spark.createDataFrame([(1, "alpha 7 is gamma. alpha 8 is delta. alpha 8 is omega, alpha 60 is sigma.")], DOCS)
    found = ExactContextExtractor(learned=learned).extract(docs)
    assert {tuple(r["attrs"]) for r in found.collect()} == {("alpha", "gamma"), ("alpha", "delta")}
    one = ExactContextExtractor(learned=learned[:1]).extract(docs)
    size = lambda df: len(df._jdf.queryExecution().optimizedPlan().toString())
    assert size(found) < 2 * size(one)


def test_tuning_draws_once_a_sample_and_learns_once_a_list(spark, monkeypatch):
    calls = []
    for name in ("sample_of", "learned_queries"):
        monkeypatch.setattr(methods, name, lambda *a, name=name, f=getattr(methods, name): (calls.append(name), f(*a))[1])
    tuned = {r["method"]: r for r in workloads.tune(spark, SF).collect()}
    # Half a sample is the least one here, as the whole one is: three different samples, one of them learned from in two ways.
    assert (calls.count("sample_of"), calls.count("learned_queries")) == (3, 4)
    # The shared sample gives what a run of its own gives.
    train = workloads.database(spark, SF, "train")
    everything = workloads.full_row(train, TauntExtractor())[0]
    cfg = workloads.scaled(train.size, 0.10)
    own = methods.learned_query_retriever(train, TauntExtractor(), workloads.seeds_of(train.docs, TauntExtractor()), cfg)
    row = workloads.rows_of("base", "taunt", own, everything, {0.10: cfg.budget(train.size)}, 0)[0]
    assert row[:-1] == tuple(tuned["base"])[:-1]


def test_long_lists_stop_where_the_budget_ends(spark):
    class Engine:
        asked = 0

        def match(self, queries, cap):
            ids = queries.select("qid", F.explode(F.sequence(F.col("qid") * 3 % 50, F.col("qid") * 3 % 50 + 4)).cast("long").alias("doc_id"))
            Engine.asked += queries.count()
            return ids.where(F.col("doc_id") < 40)

    # Two queries a rank, so batches would cut a rank in two.
    queries = spark.createDataFrame([(i, i // 2, ["w"], []) for i in range(60)], "qid int, rank int, terms array<string>, phrases array<string>")
    already = spark.createDataFrame([(i,) for i in range(0, 40, 7)], "doc_id long")
    for budget in (0, 3, 11, 25, 100):
        plain = retrieve.budget_cut(retrieve.ranked_hits(Engine(), queries, 60, 5, already), budget)
        Engine.asked = 0
        got = retrieve.headed(Engine(), queries, 5, budget, already, head=3)
        assert sorted(map(tuple, got.collect())) == sorted(map(tuple, plain.collect()))
        assert Engine.asked == (60 if budget > 25 else Engine.asked) and (budget > 11 or Engine.asked < 60)


def plain_rules(rows, max_terms=4, passes=2):
    """What `induced` does, row by row."""
    words = len({w for _, _, t in rows for w in t})
    length = lambda rules: learn.description_length(rows, rules, words)
    holds = lambda x, rule: all(w in x[2] for w in rule)

    def split(rows):
        seen, out = {0: 0, 1: 0}, ([], [])
        for x in rows:
            seen[x[1]] += 1
            out[seen[x[1]] % 3 == 0].append(x)
        return out

    def tried(rows, start=()):
        grow, hold = split(rows)
        rule, held = list(start), [x for x in grow if holds(x, start)]
        while len(rule) < max_terms and {y for _, y, _ in held} == {0, 1}:
            best = min(((-g, w) for w, g in learn.gains(held, rule).items()), default=(0, ""))
            if best[0] >= 0:
                break
            rule.append(best[1])
            held = [x for x in held if best[1] in x[2]]
        worth = []
        for k in range(1, len(rule) + 1):
            p, n = learn.covered(hold, rule[:k])
            worth.append(((p - n) / (p + n) if p + n else -1.0, -k))
        return rule[: -max(worth)[1]] if rule else rule, hold

    rules, left, shortest = [], rows, length([])
    while len(rules) < 60 and sum(y for _, y, _ in left) >= 2:
        rule, hold = tried(left)
        if not rule or (c := learn.covered(hold, rule))[1] > c[0]:
            break
        q, m = learn.covered(left, rule)
        if q < 2 or q <= m or length([*rules, rule]) > shortest + learn.SLACK:
            break
        rules.append(rule)
        shortest = min(shortest, length(rules))
        left = [x for x in left if not holds(x, rule)]
    for _ in range(passes):
        for i, rule in enumerate(rules):
            others = rules[:i] + rules[i + 1 :]
            rest = [x for x in rows if not any(holds(x, o) for o in others)]
            rules[i] = min((r for r in (rule, tried(rest)[0], tried(rest, rule)[0]) if r), key=lambda r: length([*others, r]))
    for i in range(len(rules) - 1, -1, -1):
        if (fewer := rules[:i] + rules[i + 1 :]) and length(fewer) < length(rules):
            rules = fewer
    return [list(r) for r in dict.fromkeys(tuple(sorted(r)) for r in rules)]


def test_rules_by_arrays_are_those_found_row_by_row():
    rng, some = random.Random(3), 0
    for n, v in [(1, 3), (30, 8), (120, 8), (120, 40), (300, 40), (300, 200)] * 5:
        words = [frozenset(f"w{int(v * rng.random() ** 2)}" for _ in range(rng.randint(0, 12))) for _ in range(n)]
        rows = [(i, int(("w0" in t) ^ (rng.random() < 0.1) or {"w2", "w3"} <= t), t) for i, t in enumerate(words)]
        got = learn.induced(rows)
        assert got == plain_rules(rows)
        some += len(got)
    assert some > 20


def plain_contexts(text, gap=2, least=5, side=2):
    cut = re.findall(r"([^\W_]+)((?:[\W_])*)", text.lower())
    toks, gaps = [x for x, _ in cut], [y for _, y in cut]
    for i in range(len(toks)):
        for j in range(i + 2, min(i + gap + 2, len(toks))):
            if len(toks[i]) >= least and len(toks[j]) >= least:
                between = gaps[i] + "".join(toks[k] + gaps[k] for k in range(i + 1, j))
                after = gaps[j] + (toks[j + 1] if j + 1 < len(toks) else "")
                yield toks[i], toks[j], tuple(toks[max(0, i - side) : i]), tuple(toks[i + 1 : j]), tuple(toks[j + 1 : j + 1 + side]), toks[i - 1] + gaps[i - 1] if i else "", between, after


def test_wanted_contexts_are_those_of_all_contexts_that_are_asked_for(spark, monkeypatch):
    monkeypatch.setattr(extract, "PAIRS", 7)
    r = random.Random(5)
    words = ["alpha", "bravo", "charlie", "is", "of", "the", "été1", "straße", "x", "delta"]
    texts = ["", None, "alpha", "alpha is bravo", "..., !"] + ["".join(r.choice(words) + r.choice([" ", ", ", ".\n", "-"]) for _ in range(r.choice([3, 9, 40]))) for _ in range(60)]
    docs = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    rows = lambda df: sorted((x["doc_id"], x["a"], x["b"], tuple(x["left"]), tuple(x["middle"]), tuple(x["right"]), x["before"], x["between"], x["after"]) for x in df.collect())
    for gap, least, side in ((2, 5, 2), (1, 1, 1), (3, 2, 3)):
        whole = sorted((i, *c) for i, t in enumerate(texts) for c in plain_contexts(t or "", gap, least, side))
        assert rows(extract.contexts(docs, gap, least, side)) == whole
        assert rows(extract.contexts(docs, gap, least, side, extract.Wanted(first=["alpha", "none"], second=["delta", "bravo"]))) == [x for x in whole if x[1] == "alpha" and x[2] in ("delta", "bravo")]
        assert rows(extract.contexts(docs, gap, least, side, extract.Wanted(between=[" is ", ", the "]))) == [x for x in whole if x[7] in (" is ", ", the ")]
        assert rows(extract.contexts(docs, gap, least, side, extract.Wanted(first=[]))) == []
    assert not set(extract.contexts(docs, texts=False).columns) & {"before", "between", "after"}


def test_contexts_near_a_tuple_miss_none(spark):
    """Sums on the worker only leave out what the exact ones do: at every threshold the tuples are those of all candidates."""
    r = random.Random(6)
    words = ["alpha", "bravo", "charlie", "is", "of", "the", "delta"]
    docs = spark.createDataFrame([(i, " ".join(r.choice(words) for _ in range(30))) for i in range(80)], "doc_id long, text string")
    learned = [{"terms": {f"{s}:{w}": r.choice([0.1, 0.2, 0.3, 0.4, 1.0]) for s in "lmr" for w in r.sample(words, 2)}, "support": 2, "confidence": r.choice([0.0, 0.3, 0.5, 0.9])} for _ in range(5)]
    found = []
    for some in (learned, learned[:1], []):
        for similarity, threshold in ((0.4, 0.5), (0.3, 0.27), (0.4, 0.0), (1.0, 0.9)):
            x = VectorContextExtractor(learned=some, similarity=similarity, threshold=threshold)
            rows = lambda df: sorted((y["doc_id"], y["a"], y["b"], tuple(y["terms"]), y["confidence"]) for y in df.collect())
            got = rows(x.extract_pairs(x.candidates(docs, x.heavy())))
            assert got == rows(x.extract_pairs(x.candidates(docs)))
            found.append(len(got))
    assert 0 < found[0] < found[2]


def test_examples_come_to_the_driver_as_numbers(spark, monkeypatch):
    """Rule induction collects no rows of words: its arrays are those that the rows give, and the rules with them."""
    r = random.Random(8)
    held = [r.sample("abcdefghé", r.randrange(9)) for _ in range(150)]
    rows = [(i, int("a" in t and "é" in t), t) for i, t in enumerate(held)] + [(150, 1, ["a", "é", "a"]), (151, 0, [])]
    examples = spark.createDataFrame(rows, "doc_id long, label int, terms array<string>").repartition(3)
    plain = learn.collected(examples)
    one, two = learn.Coded.of(plain), learn.Coded.collected(examples)
    assert one.words == two.words and (one.label == two.label).all()
    assert sorted(zip(one.row, one.word, strict=True)) == sorted(zip(two.row, two.word, strict=True))
    want = [(x["rank"], x["terms"], x["score"]) for x in learn.ranked_rules(spark, learn.rule_stats(plain, learn.induced(plain)), "rule_induction").collect()]
    monkeypatch.setattr(learn, "collected", None)
    assert [(x["rank"], x["terms"], x["score"]) for x in learn.rule_induction(examples).collect()] == want and want
    for same in (examples.where("label = 1"), examples.where("label = 0"), examples.where("label > 1")):
        assert learn.rule_induction(same).isEmpty()
    monkeypatch.setattr(learn, "MAX_EXAMPLES", 100)
    with pytest.raises(ValueError):
        learn.rule_induction(examples)
