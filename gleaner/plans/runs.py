"""Whole retrieval methods as queries with DuckDB SQL: sampling rounds, learned, tuple, pattern, combined and hidden-database ledgers, and
the learners' steps on given numbers. Rounds are unrolled in the SQL, so each query fixes how many there are at most."""

from __future__ import annotations

from dataclasses import replace

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.shared import staged
from ..operators import features, learn, measure
from ..operators.extract import CopulaExtractor, Extractor, TauntExtractor
from ..operators.retrieve import retrieve
from ..sources.database import SearchOnlyDatabase, TextDatabase
from . import methods
from .methods import RetrievalConfig
from .steps import BEST, COPULA, CURATED_MATCH, CURVE, LEDGER, MEASURES, PATTERNS, RULES, TAUNT, TOK, TRAIN, WEIGHT, curve_rows, exact_patterns, judged, label_rows, label_sql, measured, pair, step, test_half
from .workloads import CURATED, database, documents, half, seeds_of

LED = "SELECT seq::INT AS seq, doc_id, query_rank::INT AS query_rank FROM led"


def seeds_sql(relation: str, n: int = 5) -> str:
    """sd: the best supported tuples of the training half."""
    return f"sd AS MATERIALIZED (WITH {relation} SELECT a, b FROM ({BEST.format(where=f'WHERE {TRAIN}', n=n)}))"


def best_sql(docs: str, asked: str, quota: int) -> str:
    return f"""(SELECT rel.a, rel.b, count(DISTINCT rel.doc_id)::DOUBLE AS score FROM rel JOIN {docs} USING (doc_id)
      WHERE NOT EXISTS (SELECT 1 FROM {asked} k WHERE k.a = rel.a AND k.b = rel.b) GROUP BY rel.a, rel.b ORDER BY score DESC, rel.a, rel.b LIMIT {quota})"""


def sample_sql(budget: str, cap: int, quota: int, rounds: int, drawn: str | None = None, pool: str = "tok") -> str:
    """smp (doc_id, seq): a sample from tok, rel and sd, of `drawn` random documents of pool first, if given; n1, n2, .. are what each round adds."""
    first = "SELECT doc_id, 0::BIGINT AS seq FROM tok WHERE false"
    start = "SELECT DISTINCT a, b, 1e9::DOUBLE AS score FROM sd"
    if drawn is not None:
        first = f"SELECT doc_id, row_number() OVER (ORDER BY doc_id) AS seq FROM (SELECT doc_id FROM {pool} ORDER BY md5('42|' || doc_id), doc_id LIMIT ({drawn}))"
        start += f" UNION ALL SELECT * FROM {best_sql('n0', 'sd', quota)}"
    out = [f"n0 AS MATERIALIZED ({first})", "s0 AS MATERIALIZED (SELECT * FROM n0)"]
    for k in range(1, rounds + 1):
        source = start if k == 1 else f"SELECT * FROM {best_sql(f'n{k - 1}', f'k{k - 1}', quota)}"
        before = "" if k == 1 else f"SELECT a, b FROM k{k - 1} UNION ALL "
        out += [
            f"q{k} AS MATERIALIZED (SELECT a, b, row_number() OVER (ORDER BY score DESC, a, b) AS rank FROM ({source}))",
            f"k{k} AS MATERIALIZED ({before}SELECT a, b FROM q{k})",
            f"m{k} AS (SELECT rank, doc_id FROM q{k} JOIN tok ON list_contains(toks, a) AND list_contains(toks, b) QUALIFY row_number() OVER (PARTITION BY rank ORDER BY doc_id) <= {cap})",
            f"f{k} AS (SELECT doc_id, min(rank) AS rank FROM m{k} WHERE doc_id NOT IN (SELECT doc_id FROM s{k - 1}) GROUP BY doc_id)",
            f"n{k} AS MATERIALIZED (SELECT * FROM (SELECT doc_id, (SELECT count(*) FROM s{k - 1}) + row_number() OVER (ORDER BY rank, doc_id) AS seq FROM f{k}) WHERE seq <= ({budget}))",
            f"s{k} AS MATERIALIZED (SELECT * FROM s{k - 1} UNION ALL SELECT * FROM n{k})",
        ]
    return ",\n  ".join([*out, f"smp AS MATERIALIZED (SELECT * FROM s{rounds})"])


#: lq (term, rank): relevance weights learned from smp without the attribute words of each document's own tuples; words: the index.
LEARNED = f"""own AS (SELECT doc_id, list_distinct(flatten(list([a, b]))) AS own FROM rel JOIN smp USING (doc_id) GROUP BY doc_id),
  {WEIGHT.format(examples="SELECT doc_id, CASE WHEN own IS NULL THEN 0 ELSE 1 END AS label, list_filter(list_distinct(toks), lambda t: own IS NULL OR NOT list_contains(own, t)) AS terms FROM tok JOIN smp USING (doc_id) LEFT JOIN own USING (doc_id)")},
  lq AS MATERIALIZED (SELECT term, row_number() OVER (ORDER BY r * weight DESC, term) AS rank FROM w WHERE r * weight > 0),
  words AS MATERIALIZED (SELECT doc_id, unnest(list_distinct(toks)) AS term FROM tok)"""
BY_WORD = "SELECT rank, doc_id FROM lq JOIN words USING (term)"


def spent_sql(budget: str, cap: int, matches: str = BY_WORD, held: bool = True) -> str:
    """led: smp, then what matches (rank, doc_id) bring within the budget; without held, the latter alone."""
    skip = "WHERE doc_id NOT IN (SELECT doc_id FROM smp)" if held else ""
    base, first = ("(SELECT count(*) FROM smp)", "SELECT seq, doc_id, 0 AS query_rank FROM smp UNION ALL ") if held else ("0", "")
    return f"""lm AS (SELECT rank, doc_id FROM ({matches}) QUALIFY row_number() OVER (PARTITION BY rank ORDER BY doc_id) <= {cap}),
  lf AS (SELECT doc_id, min(rank) AS query_rank FROM lm {skip} GROUP BY doc_id),
  led AS MATERIALIZED ({first}SELECT * FROM (SELECT {base} + row_number() OVER (ORDER BY query_rank, doc_id) AS seq, doc_id, query_rank FROM lf) WHERE seq <= ({budget}))"""


def ledger(got: methods.Retrieval) -> DataFrame:
    return got.docs.select("seq", "doc_id", "query_rank")


def seeds(spark, d, extractor: Extractor) -> DataFrame:
    return seeds_of(half(documents(spark, d), True), extractor)


TUPLE_RUN = RetrievalConfig(docs=60, per_tuple_cap=5, seed_quota=10, max_rounds=3)


@step(f"WITH {seeds_sql(COPULA)}, {COPULA}, {sample_sql('60', 5, 10, 3)} SELECT seq::INT AS seq, doc_id, 0 AS query_rank FROM smp")
def tuple_retrieval(spark, d):
    """Tuple queries for the dense relation: three rounds, the last cut by the budget if it is met."""
    return ledger(methods.tuple_query_retriever(database(spark, d), CopulaExtractor(), seeds(spark, d, CopulaExtractor()), TUPLE_RUN))


STALL_ROUNDS = 6


@step(f"""WITH {seeds_sql(TAUNT)}, {TAUNT}, {sample_sql('(SELECT count(*) FROM documents)', 5, 10, STALL_ROUNDS)}
  SELECT (SELECT count(*) FROM smp)::BIGINT AS docs, CASE WHEN (SELECT count(*) FROM smp) >= (SELECT count(*) FROM documents) THEN 'full' WHEN (SELECT count(*) FROM n{STALL_ROUNDS}) > 0 THEN 'rounds' ELSE 'exhausted' END AS status""")
def tuple_stall(spark, d):
    """Where tuple queries of the sparse relation end with a budget of everything, in six rounds at most."""
    db = database(spark, d)
    got = methods.tuple_query_retriever(db, TauntExtractor(), seeds(spark, d, TauntExtractor()), RetrievalConfig(docs=db.size, per_tuple_cap=5, seed_quota=10, max_rounds=STALL_ROUNDS))
    return spark.createDataFrame([(got.docs.count(), got.status)], "docs long, status string")


LEARNED_RUN = RetrievalConfig(docs=120, sample_budget=50, per_tuple_cap=5, seed_quota=20, per_query_cap=15, strategy="relevance_weight", max_rounds=2)
LEARNED_SAMPLE = f"{seeds_sql(TAUNT)}, {TAUNT}, {sample_sql('50', 5, 20, 2, '25')}, {LEARNED}"


def learned_run(spark, d, **change) -> methods.Retrieval:
    return methods.learned_query_retriever(database(spark, d), TauntExtractor(), seeds(spark, d, TauntExtractor()), replace(LEARNED_RUN, **change))


@step(f"WITH {LEARNED_SAMPLE} SELECT rank::INT AS rank, term FROM lq")
def learned_query_list(spark, d):
    """The whole list that relevance weights give, from a sample of a random half and two rounds."""
    return learned_run(spark, d).queries.select("rank", F.get("terms", F.lit(0)).alias("term"))


@step(f"WITH {LEARNED_SAMPLE}, {spent_sql('120', 15)} {LED}")
def learned_retrieval(spark, d):
    """Sample, learned queries and budgeted fetches; the sample counts."""
    return ledger(learned_run(spark, d))


@step(f"WITH {LEARNED_SAMPLE}, {spent_sql('120', 15)} {MEASURES.format(t='led')}")
def learned_recall_precision(spark, d):
    return measured(spark, TauntExtractor(), documents(spark, d), learned_run(spark, d))


@step(f"WITH {LEARNED_SAMPLE}, {spent_sql('120', 15, held=False)} {LED}")
def learned_sample_apart(spark, d):
    """The sample neither counts nor is returned."""
    return ledger(learned_run(spark, d, count_sample=False))


MIXED = f"""{CURATED_MATCH}, mixed AS (SELECT k, min(rank * 10 + list) AS place FROM (SELECT term AS k, rank, 0 AS list FROM lq
    UNION ALL SELECT * FROM (VALUES ('trash', 1, 1), ('idiot', 2, 1), ('stupid', 3, 1), ('moron the', 4, 1), ('"scum"', 5, 1), ('this', 6, 1)) v(k, rank, list)) GROUP BY k),
  mq AS MATERIALIZED (SELECT k, row_number() OVER (ORDER BY place) AS rank FROM mixed)"""
BY_MIXED = "SELECT rank, doc_id FROM mq JOIN words ON term = k UNION ALL SELECT rank, doc_id FROM mq JOIN m ON (k = 'moron the' AND qid = 4) OR (k = '\"scum\"' AND qid = 5)"


@step(f"WITH {LEARNED_SAMPLE}, {MIXED}, {spent_sql('120', 15, BY_MIXED)} {LED}")
def curated_plus_learned_retrieval(spark, d):
    """Learned and curated queries by turns."""
    db = database(spark, d)
    sample = methods.sample_of(db, TauntExtractor(), seeds(spark, d, TauntExtractor()), LEARNED_RUN)
    learned, _ = methods.learned_queries(db, sample, LEARNED_RUN)
    return ledger(methods.curated_plus_learned_retriever(db, TauntExtractor(), learned, sample, CURATED, LEARNED_RUN))


HALF, QUARTER = test_half(TAUNT), "SELECT count(*) // 4 FROM tok"
CURVE_RUN = {"sample_budget": 20, "per_tuple_cap": 5, "seed_quota": 20, "max_rounds": 2, "strategy": "relevance_weight"}


@step(f"WITH {seeds_sql(TAUNT)}, {HALF}, {sample_sql('20', 5, 20, 2, '10')}, {LEARNED}, {spent_sql(QUARTER, 15).replace('led AS', 'spent AS')}, {CURVE.format(ledger='SELECT seq, doc_id FROM spent').replace('n AS (SELECT count(*)', 'n AS MATERIALIZED (SELECT count(*)')}")
def learned_curve(spark, d):
    """Recall and precision of learned queries on the test half at 5, 10 and 25 %."""
    return curve_rows(spark, d, lambda db, extractor, cfg: methods.learned_query_retriever(db, extractor, seeds(spark, d, extractor), replace(cfg, **CURVE_RUN)))


@step(f"WITH {seeds_sql(TAUNT)}, {HALF}, {sample_sql(QUARTER, 5, 20, 2)}, {CURVE.format(ledger='SELECT seq, doc_id FROM smp')}")
def tuple_curve(spark, d):
    return curve_rows(spark, d, lambda db, extractor, cfg: methods.tuple_query_retriever(db, extractor, seeds(spark, d, extractor), replace(cfg, **CURVE_RUN)))


PHRASED = rf"""{PATTERNS}, pq AS (SELECT list_filter([CASE WHEN wb THEN before ELSE regexp_replace(before, '^[\p{{L}}\p{{N}}]+', '') END, "between", CASE WHEN wa THEN after ELSE regexp_replace(after, '[\p{{L}}\p{{N}}]+$', '') END], lambda x: trim(x, ' ' || chr(9) || chr(10) || chr(13)) <> '') AS ps, max(support) AS support FROM pat GROUP BY 1),
  pr2 AS MATERIALIZED (SELECT ps, row_number() OVER (ORDER BY support DESC, ps) AS rank, regexp_extract_all(lower(array_to_string(ps, ' ')), '[\p{{L}}\p{{N}}]+') AS ws FROM pq WHERE len(ps) > 0),
  pm AS (SELECT rank, doc_id FROM pr2 JOIN tok ON len(ws) > 0 AND list_has_all(toks, ws) AND len(list_filter(ps, lambda p: NOT contains(lower(text), lower(p)))) = 0)"""


@step(f"WITH {PHRASED}, {spent_sql('60', 15, 'SELECT rank, doc_id FROM pm', held=False)} {LED}")
def pattern_retrieval(spark, d):
    """The literals of exact-context patterns as phrase queries under caps and a budget."""
    patterns = exact_patterns(spark, d)
    return ledger(methods.pattern_query_retriever(database(spark, d), patterns, RetrievalConfig(docs=60, per_query_cap=15)))


def unseen_sql(queries: int, cap: int) -> str:
    """u1, u2, ..: the first matches of each query that no earlier one brought."""
    out = []
    for i in range(1, queries + 1):
        earlier = "".join(f" AND doc_id NOT IN (SELECT doc_id FROM u{j})" for j in range(1, i))
        out.append(f"u{i} AS MATERIALIZED (SELECT doc_id, {i} AS qid FROM m WHERE qid = {i}{earlier} ORDER BY doc_id LIMIT {cap})")
    return ", ".join(out)


@step(f"""WITH {TOK}, {CURATED_MATCH}, {unseen_sql(6, 15)}, al AS ({" UNION ALL ".join(f"SELECT * FROM u{i}" for i in range(1, 7))})
  SELECT * FROM (SELECT (row_number() OVER (ORDER BY qid, doc_id))::INT AS seq, doc_id, qid AS query_rank FROM al) WHERE seq <= 60""")
def ledger_unseen(spark, d):
    """The other reading of the cap: only documents that no earlier query brought count."""
    return retrieve(database(spark, d).engine, methods.curated(spark, CURATED), 15, 60, reading="unseen").select("seq", "doc_id", "query_rank")


@step(f"WITH {TAUNT} SELECT DISTINCT doc_id, a, b FROM rel")
def full_scan(spark, d):
    return pair(methods.full_scan(database(spark, d), TauntExtractor()).relation, "doc_id")


@step(f"WITH {TOK}, {LEDGER} SELECT round(100.0 * (SELECT count(*) FROM led) / (SELECT count(*) FROM tok), 6) AS share")
def share_fetched(spark, d):
    db = database(spark, d)
    got = methods.curated_query_retriever(db, TauntExtractor(), CURATED, RetrievalConfig(docs=60, per_query_cap=15))
    return spark.createDataFrame([(measure.share(got.docs, db.size),)], "share double").select(F.round("share", 6).alias("share"))


@step(f"""WITH {TAUNT}, gone AS (SELECT list(DISTINCT x) AS gone FROM (SELECT unnest([a, b]) AS x FROM rel)),
  x AS (SELECT doc_id, list_filter(list_distinct(toks), lambda t: NOT coalesce(list_contains(gone, t), false)) AS x FROM tok, gone)
  SELECT doc_id, len(x)::BIGINT AS n, md5(array_to_string(list_sort(x), ' ')) AS digest FROM x""")
def strip_attributes_all(spark, d):
    """Examples without the attribute words of any tuple of the sample."""
    docs = documents(spark, d)
    found = staged(TauntExtractor().extract(docs), "found")
    rows = features.strip_attributes(features.examples(docs, judged(docs, found)), found, "all")
    return rows.select("doc_id", F.size("terms").cast("long").alias("n"), F.md5(F.array_join(F.array_sort("terms"), " ")).alias("digest"))


#: Word weights of a separator, in eighths so that sums are exact.
WEIGHTS, BIAS = [("moron", 1.125), ("idiot", 0.875), ("trash", 0.75), ("scum", 0.5), ("the", 0.375), ("is", 0.25)], -1.0
VALUES = ", ".join(f"({i}, '{w}', {x}::DOUBLE)" for i, (w, x) in enumerate(WEIGHTS, 1))


@step(f"""WITH RECURSIVE wt AS (SELECT * FROM (VALUES {VALUES}) v(i, t, x)),
  st AS (SELECT i, [t] AS ws, x AS total FROM wt UNION ALL SELECT wt.i, list_append(ws, t), total + x FROM st JOIN wt ON wt.i > st.i WHERE len(ws) < 4 AND total + ({BIAS}) <= 0),
  {TOK}, ex AS ({label_sql("toxic")}), pn AS (SELECT list_sort(ws) AS ws, sum(label) AS p, count(*) AS n FROM st JOIN ex ON total + ({BIAS}) > 0 AND list_has_all(terms, ws) GROUP BY 1)
  SELECT (row_number() OVER (ORDER BY p / n DESC, p DESC, ws))::INT AS rank, array_to_string(ws, ' AND ') AS query FROM pn WHERE p > 0""")
def margin_rules(spark, d):
    """The minimal word sets of given weights, ranked by the examples they match."""
    stats = learn.rule_counts(label_rows(spark, d, "toxic"), learn.minimal_sets(WEIGHTS, BIAS))
    found = learn.ranked_rules(spark, stats, "linear_margin")
    return found.select("rank", F.array_join("terms", " AND ").alias("query"))


def cover_sql(queries: int) -> str:
    """p1, p2, ..: the query that each step takes."""
    out, picks = [], "SELECT 0 AS qid WHERE false"
    for k in range(1, queries + 1):
        fresh = f"FILTER (WHERE label = 1 AND doc_id NOT IN (SELECT doc_id FROM h WHERE qid IN ({picks})))"
        out.append(f"v{k} AS MATERIALIZED (SELECT q.qid, count(doc_id) {fresh} AS hits, count(doc_id) {fresh} - 0.5 * count(doc_id) FILTER (WHERE label = 0) AS value FROM q LEFT JOIN h ON h.qid = q.qid WHERE q.qid NOT IN ({picks}) GROUP BY q.qid)")
        out.append(f"p{k} AS MATERIALIZED (SELECT qid, {k} AS rank FROM (SELECT * FROM v{k} ORDER BY value DESC, qid LIMIT 1) WHERE hits > 0)")
        picks += f" UNION ALL SELECT qid FROM p{k}"
    return ", ".join(out)


@step(f"""WITH {TOK}, ex AS MATERIALIZED ({label_sql("toxic")}), q AS (SELECT * FROM (VALUES (1, ['trash']), (2, ['idiot', 'the']), (3, ['moron']), (4, ['is']), (5, ['scum', 'of'])) v(qid, ws)),
  h AS MATERIALIZED (SELECT qid, doc_id, label FROM q JOIN ex ON list_has_all(terms, ws)), {cover_sql(len(RULES))}
  SELECT rank, array_to_string(ws, ' AND ') AS query FROM ({" UNION ALL ".join(f"SELECT * FROM p{k}" for k in range(1, len(RULES) + 1))}) JOIN q USING (qid)""")
def greedy_cover_list(spark, d):
    """A list without redundancy: each next query covers the most positives left, less its negatives."""
    listed = spark.createDataFrame([(i, i, r, [], 0.0, "rules") for i, r in enumerate(RULES, 1)], learn.RANKED)
    return learn.greedy_cover(spark, label_rows(spark, d, "toxic"), listed).select("rank", F.array_join("terms", " AND ").alias("query"))


PAGES = COPULA.replace(TOK, r"tok AS MATERIALIZED (SELECT doc_id, '' AS source, text, regexp_extract_all(lower(text), '[\p{L}\p{N}]+') AS toks FROM (SELECT page_id AS doc_id, regexp_replace(html, '<[^>]*>', ' ', 'g') AS text FROM pages))")
PROBED = f"(SELECT doc_id FROM tok WHERE list_has_any(toks, [{', '.join(repr(w) for w in SearchOnlyDatabase.probes)}]))"


@step(f"WITH {seeds_sql(COPULA)}, {PAGES}, {sample_sql('40', 5, 20, 2, '20', PROBED)}, {LEARNED}, {spent_sql('100', 15)} {LED}")
def hidden_retrieval(spark, d):
    """Learned queries against a database that can only be searched: probes stand for random documents, the budget is absolute, seeds come from
    other texts."""
    db = SearchOnlyDatabase(TextDatabase.from_pages(spark, f"{d}/pages.parquet").docs)
    cfg = replace(LEARNED_RUN, fraction=None, docs=100, sample_budget=40)
    return ledger(methods.learned_query_retriever(db, CopulaExtractor(), seeds(spark, d, CopulaExtractor()), cfg))
