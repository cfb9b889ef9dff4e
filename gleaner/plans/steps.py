"""Deterministic steps of the methods as queries of their own, each with its DuckDB SQL."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.shared import numbered, staged
from ..functions.tokens import tokens_of, with_tokens
from ..operators import features, learn, measure
from ..operators.extract import CopulaExtractor, ExactContextExtractor, Extractor, TauntExtractor
from ..operators.retrieve import resume, retrieve
from ..operators.sampling import best_tuples, draw_sample, labelled, tuple_queries
from ..operators.search import QUERY, document_frequency
from ..sources.database import TextDatabase
from ..streaming import incremental
from . import methods
from .workloads import CURATED, EXTRACTORS, database, documents, half

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
ORACLES: dict[str, str] = {}

TOK = r"tok AS (SELECT doc_id, text, source, regexp_extract_all(lower(text), '[\p{L}\p{N}]+') AS toks FROM documents)"
AT = "pos AS (SELECT doc_id, source, toks, unnest(range(1, len(toks) + 1)) AS i FROM tok)"
COPULA = f"{TOK}, {AT}, rel AS (SELECT DISTINCT doc_id, source, toks[i - 1] AS a, toks[i + 1] AS b FROM pos WHERE i > 1 AND i < len(toks) AND toks[i] = 'is' AND length(toks[i - 1]) >= 5 AND length(toks[i + 1]) >= 5)"
ABUSE = "'trash','pathetic','idiot','worthless','disgusting','stupid','clown','scum','loser','moron'"
TAUNT = f"{TOK}, {AT}, rel AS (SELECT DISTINCT doc_id, source, toks[i - 1] AS a, toks[i + 1] AS b FROM pos WHERE i > 1 AND i < len(toks) AND toks[i] IN ({ABUSE}) AND length(toks[i - 1]) >= 3 AND length(toks[i + 1]) >= 3)"
RANDOM = "SELECT doc_id FROM documents ORDER BY md5('42|' || doc_id), doc_id LIMIT {n}"
#: The curated list of workloads, by query: which documents match.
CURATED_MATCH = """m AS (
  SELECT 1 AS qid, doc_id FROM tok WHERE list_contains(toks, 'trash') UNION ALL SELECT 2, doc_id FROM tok WHERE list_contains(toks, 'idiot')
  UNION ALL SELECT 3, doc_id FROM tok WHERE list_contains(toks, 'stupid') UNION ALL SELECT 4, doc_id FROM tok WHERE list_contains(toks, 'moron') AND list_contains(toks, 'the')
  UNION ALL SELECT 5, doc_id FROM tok WHERE list_contains(toks, 'scum') AND contains(lower(text), 'scum') UNION ALL SELECT 6, doc_id FROM tok WHERE list_contains(toks, 'this'))"""
LEDGER = f"""{CURATED_MATCH},
capped AS (SELECT qid, doc_id FROM m QUALIFY row_number() OVER (PARTITION BY qid ORDER BY doc_id) <= 15),
firsts AS (SELECT doc_id, min(qid) AS qid FROM capped GROUP BY doc_id),
led AS (SELECT row_number() OVER (ORDER BY qid, doc_id) AS seq, doc_id, qid FROM firsts QUALIFY seq <= 60)"""


def step(sql: str | None = None):
    def add(f):
        QUERIES[f.__name__] = f
        if sql:
            ORACLES[f.__name__] = sql
        return f

    return add


def pair(rows: DataFrame, *more: str) -> DataFrame:
    return rows.select(*more, F.get("attrs", F.lit(0)).alias("a"), F.get("attrs", F.lit(1)).alias("b"))


@step(f"WITH {TOK} SELECT doc_id, len(toks)::BIGINT AS tokens, len(list_distinct(toks))::BIGINT AS terms FROM tok")
def tokenize_stats(spark, d):
    toks = tokens_of("text")
    return documents(spark, d).select("doc_id", F.size(toks).cast("long").alias("tokens"), F.size(F.array_distinct(toks)).cast("long").alias("terms"))


@step(f"WITH {TOK}, e AS (SELECT unnest(list_distinct(toks)) AS term FROM tok) SELECT term, count(*)::BIGINT AS df FROM e GROUP BY term")
def doc_frequency(spark, d):
    return document_frequency(database(spark, d).engine.postings)


@step(f"WITH {TOK}, e AS (SELECT doc_id, unnest(toks) AS term FROM tok) SELECT term, doc_id, count(*)::BIGINT AS tf FROM e WHERE term IN ('trash', 'idiot', 'the') GROUP BY term, doc_id")
def postings_lookup(spark, d):
    return database(spark, d).engine.postings.where(F.col("term").isin("trash", "idiot", "the")).select("term", "doc_id", F.col("tf").cast("long").alias("tf"))


@step(f"WITH {TOK} SELECT 1 AS qid, doc_id FROM tok WHERE list_has_all(toks, ['moron', 'the']) UNION ALL SELECT 2, doc_id FROM tok WHERE list_has_all(toks, ['is', 'the', 'and'])")
def conjunctive_match(spark, d):
    return database(spark, d).engine.match(methods.curated(spark, [(["moron", "the"], []), (["is", "the", "and"], [])]))


@step(f"WITH {TOK} SELECT 1 AS qid, doc_id FROM tok WHERE list_has_all(toks, ['of', 'the']) AND contains(lower(text), 'of the') UNION ALL SELECT 2, doc_id FROM tok WHERE list_has_all(toks, ['is', 'the']) AND contains(lower(text), 'is. the')")
def phrase_match(spark, d):
    return database(spark, d).engine.match(methods.curated(spark, [([], ["of the"]), ([], ["is. The"])]))


@step(f"WITH {TOK} SELECT 1 AS qid, doc_id FROM tok WHERE (list_contains(toks, 'trash') OR list_contains(toks, 'idiot')) AND NOT list_contains(toks, 'the')")
def boolean_or_not(spark, d):
    engine = database(spark, d).engine
    return engine.without(engine.either(methods.curated(spark, [(["trash", "idiot"], [])])), engine.match(methods.curated(spark, [(["the"], [])])))


@step(RANDOM.format(n=100))
def random_half(spark, d):
    return database(spark, d).random(100)


@step(f"WITH {COPULA} SELECT doc_id, a, b FROM rel")
def extract_copula(spark, d):
    return pair(CopulaExtractor().extract(documents(spark, d)), "doc_id")


@step(f"WITH {TAUNT} SELECT doc_id, a, b FROM rel")
def extract_taunt(spark, d):
    return pair(TauntExtractor().extract(documents(spark, d)), "doc_id")


VERSION = r"nullif(regexp_extract(line, '([0-9]+\.[0-9]+|version [0-9]+)', 1), '')"
LICENSE = f"rel AS (SELECT DISTINCT doc_id, line AS a, {VERSION} AS b FROM (SELECT doc_id, lower(trim(unnest(string_split(text, chr(10))))) AS line FROM documents) WHERE contains(line, 'license') OR contains(line, 'copyright'))"
CONTACT = r"""rel AS (SELECT DISTINCT doc_id, kind || '|' || value AS a FROM (
  SELECT doc_id, 'mail' AS kind, unnest(regexp_extract_all(text, '[A-Za-z0-9._%+-]+@[A-Za-z0-9.-]+\.[A-Za-z]{2,}')) AS value FROM documents
  UNION ALL SELECT doc_id, 'address', unnest(regexp_extract_all(text, '[0-9]{1,3}(?:\.[0-9]{1,3}){3}')) FROM documents
  UNION ALL SELECT doc_id, 'phone', unnest(regexp_extract_all(text, '\+?[0-9]{1,3}[ -][(]?[0-9]{2,4}[)]?[ -][0-9]{3,4}[ -][0-9]{3,4}')) FROM documents
  UNION ALL SELECT doc_id, 'card', unnest(regexp_extract_all(text, '[0-9]{16}')) FROM documents
  UNION ALL SELECT doc_id, 'secret', unnest(regexp_extract_all(text, '[0-9a-f]{40}|AKIA[0-9A-Z]{16}')) FROM documents))"""


@step(f"WITH {LICENSE} SELECT doc_id, a AS value, b AS version FROM rel")
def extract_license(spark, d):
    return EXTRACTORS["license"]().extract(documents(spark, d)).select("doc_id", F.get("attrs", F.lit(0)).alias("value"), F.get("attrs", F.lit(1)).alias("version"))


@step(f"WITH {CONTACT} SELECT doc_id, a AS value FROM rel")
def extract_contact(spark, d):
    return EXTRACTORS["contact"]().extract(documents(spark, d)).select("doc_id", F.array_join("attrs", "|").alias("value"))


@step(f"WITH {COPULA} SELECT DISTINCT doc_id FROM rel")
def useful_docs(spark, d):
    return Extractor.useful(CopulaExtractor().extract(documents(spark, d)))


@step(f"WITH {COPULA} SELECT a, b, count(DISTINCT doc_id)::BIGINT AS support FROM rel GROUP BY a, b")
def tuple_support(spark, d):
    return pair(Extractor.tuples(CopulaExtractor().extract(documents(spark, d))), "support")


BEST = "SELECT a, b, count(DISTINCT doc_id)::DOUBLE AS score FROM rel {where} GROUP BY a, b ORDER BY score DESC, a, b LIMIT {n}"


@step(f"WITH {COPULA} {BEST.format(where='', n=50)}")
def pick_best_support(spark, d):
    return pair(best_tuples(CopulaExtractor().extract(documents(spark, d)), 50), "score")


@step(f"WITH {COPULA} SELECT a, b, max(round(length(a)::DOUBLE / (length(a) + length(b)), 6)) AS score FROM rel GROUP BY a, b ORDER BY score DESC, a, b LIMIT 50")
def pick_best_confidence(spark, d):
    a, b = F.length(F.get("attrs", F.lit(0))), F.length(F.get("attrs", F.lit(1)))
    rows = CopulaExtractor().extract(documents(spark, d)).withColumn("confidence", F.round(a / (a + b), 6))
    return pair(best_tuples(rows, 50, "confidence"), "score")


@step(f"WITH {COPULA}, best AS ({BEST.format(where='', n=20)}) SELECT row_number() OVER (ORDER BY score DESC, a, b)::INT AS rank, CASE WHEN a = b THEN a ELSE a || ' AND ' || b END AS query FROM best")
def tuple_query_list(spark, d):
    found = tuple_queries(best_tuples(CopulaExtractor().extract(documents(spark, d)), 20), (0, 1))
    return found.select("rank", F.array_join("terms", " AND ").alias("query"))


TRAIN = "CAST(substr(source, 4, 9) AS INT) < 10"


@step(f"""WITH {COPULA}, best AS ({BEST.format(where=f"WHERE {TRAIN}", n=10)}), q AS (SELECT row_number() OVER (ORDER BY a, b) AS qid, a, b FROM best),
  r AS (SELECT doc_id, row_number() OVER (ORDER BY doc_id) AS seq FROM ({RANDOM.format(n=17)})),
  m AS (SELECT qid, doc_id FROM q JOIN tok ON list_contains(toks, a) AND list_contains(toks, b)),
  capped AS (SELECT * FROM m QUALIFY row_number() OVER (PARTITION BY qid ORDER BY doc_id) <= 5),
  firsts AS (SELECT doc_id, min(qid) AS qid FROM capped WHERE doc_id NOT IN (SELECT doc_id FROM r) GROUP BY doc_id),
  s AS (SELECT doc_id, seq FROM r UNION ALL SELECT doc_id, (SELECT count(*) FROM r) + row_number() OVER (ORDER BY qid, doc_id) FROM firsts)
  SELECT doc_id, seq::INT AS seq, doc_id IN (SELECT doc_id FROM rel) AS useful FROM s WHERE seq <= 35""")
def sample_round_one(spark, d):
    """A random half and one round of tuple queries from seeds of the training half, up to a budget inside the round."""
    seeds = staged(best_tuples(CopulaExtractor().extract(half(documents(spark, d), True)), 10).select("attrs"), "seeds")
    return draw_sample(database(spark, d), CopulaExtractor(), seeds, 35, 5, 0, max_rounds=1).docs


@step(f"WITH {COPULA}, s AS ({RANDOM.format(n=200)}) SELECT doc_id, doc_id IN (SELECT doc_id FROM rel) AS useful FROM s")
def label_examples(spark, d):
    """The random half alone: without seeds there is no round."""
    return draw_sample(database(spark, d), CopulaExtractor(), spark.createDataFrame([], "attrs array<string>"), 400, seed_quota=0).docs.select("doc_id", "useful")


def judged(docs: DataFrame, extracted: DataFrame) -> DataFrame:
    return labelled(docs.select("doc_id"), extracted)


@step(f"""WITH {TAUNT}, own AS (SELECT doc_id, list_distinct(flatten(list([a, b]))) AS own FROM rel GROUP BY doc_id)
  SELECT doc_id, CASE WHEN own IS NULL THEN 0 ELSE 1 END AS label, len(x)::BIGINT AS n, md5(array_to_string(list_sort(x), ' ')) AS digest
  FROM (SELECT doc_id, own, list_filter(list_distinct(toks), lambda t: own IS NULL OR NOT list_contains(own, t)) AS x FROM tok LEFT JOIN own USING (doc_id))""")
def strip_attributes(spark, d):
    docs = documents(spark, d)
    found = staged(TauntExtractor().extract(docs), "found")
    rows = features.strip_attributes(features.examples(docs, judged(docs, found)), found)
    return rows.select("doc_id", "label", F.size("terms").cast("long").alias("n"), F.md5(F.array_join(F.array_sort("terms"), " ")).alias("digest"))


@step(f"WITH {TOK}, e AS (SELECT unnest(list_distinct(toks)) AS term FROM tok), n AS (SELECT count(*) AS n FROM tok) SELECT term, count(*)::BIGINT AS df FROM e, n GROUP BY term, n.n HAVING count(*) >= 0.01 * n.n AND count(*) <= 0.99 * n.n")
def df_band_prune(spark, d):
    docs = documents(spark, d)
    rows = features.prune(docs.select("doc_id", F.lit(0).alias("label"), F.array_distinct(tokens_of("text")).alias("terms")))
    return rows.select(F.explode("terms").alias("term")).groupBy("term").agg(F.count("*").alias("df"))


@step(rf"""WITH {TAUNT}, l AS (SELECT doc_id, list_distinct(regexp_extract_all(lower(line), '[\p{{L}}\p{{N}}]+')) AS ws FROM (SELECT doc_id, unnest(string_split(text, chr(10))) AS line FROM documents)),
  near AS (SELECT DISTINCT doc_id, unnest(ws) AS w FROM (SELECT l.doc_id, ws FROM l JOIN rel ON l.doc_id = rel.doc_id AND list_contains(ws, a) AND list_contains(ws, b)))
  SELECT doc_id, count(*)::BIGINT AS n FROM near GROUP BY doc_id""")
def line_context(spark, d):
    docs = documents(spark, d)
    found = staged(TauntExtractor().extract(docs), "found")
    rows = features.line_context(docs, features.examples(docs, judged(docs, found)), found)
    return rows.where("label = 1 and size(terms) > 0").select("doc_id", F.size("terms").cast("long").alias("n"))


WEIGHT = """ex AS ({examples}), tot AS (SELECT count(*) AS n_docs, sum(label) AS n_useful FROM ex),
st AS (SELECT term, count(*) AS n, sum(label) AS r FROM (SELECT label, unnest(terms) AS term FROM ex) GROUP BY term),
w AS (SELECT term, n, r, ln(((r + 0.5) / (n_useful - r + 0.5)) / ((n - r + 0.5) / (n_docs - n - n_useful + r + 0.5))) AS weight FROM st, tot)"""
TAUNT_EXAMPLES = "SELECT doc_id, CASE WHEN doc_id IN (SELECT doc_id FROM rel) THEN 1 ELSE 0 END AS label, list_distinct(toks) AS terms FROM tok"


def taunt_examples(spark, d):
    docs = documents(spark, d)
    return features.examples(docs, judged(docs, TauntExtractor().extract(docs)))


@step(f"WITH {TAUNT}, {WEIGHT.format(examples=TAUNT_EXAMPLES)} SELECT term, n::BIGINT AS n, r::BIGINT AS r, round(weight, 6) AS weight FROM w")
def term_weight(spark, d):
    return learn.term_weights(taunt_examples(spark, d)).select("term", "n", "r", F.round("weight", 6).alias("weight"))


@step(f"WITH {TAUNT}, {WEIGHT.format(examples=TAUNT_EXAMPLES)} SELECT term, round(r * weight, 6) AS selection FROM w WHERE r * weight > 0")
def selection_weight(spark, d):
    return learn.term_weights(taunt_examples(spark, d)).where("selection > 0").select("term", F.round("selection", 6).alias("selection"))


@step(f"WITH {TAUNT}, {WEIGHT.format(examples=TAUNT_EXAMPLES)} SELECT row_number() OVER (ORDER BY r * weight DESC, term)::INT AS rank, term FROM w WHERE r * weight > 0 ORDER BY r * weight DESC, term LIMIT 50")
def top_one_word_queries(spark, d):
    return learn.relevance_weight(taunt_examples(spark, d), 50).select("rank", F.get("terms", F.lit(0)).alias("term"))


def label_sql(column: str) -> str:
    return f"SELECT tok.doc_id, y.{column} AS label, list_distinct(toks) AS terms FROM tok JOIN labels y ON y.doc_id = tok.doc_id WHERE y.{column} IS NOT NULL"


def label_rows(spark, d, column: str) -> DataFrame:
    """Examples whose class is a given label instead of an extractor's verdict."""
    labels = spark.read.parquet(f"{d}/labels.parquet").where(F.col(column).isNotNull()).select("doc_id", F.col(column).alias("useful"))
    return features.examples(documents(spark, d), labels)


def label_weights(column: str):
    def f(spark, d):
        return learn.term_weights(label_rows(spark, d, column)).select("term", "n", "r", F.round("selection", 6).alias("selection"))

    return f


for _c in ("toxic", "quality"):
    QUERIES[f"weights_{_c}"] = label_weights(_c)
    ORACLES[f"weights_{_c}"] = f"WITH {TOK}, {WEIGHT.format(examples=label_sql(_c))} SELECT term, n::BIGINT AS n, r::BIGINT AS r, round(r * weight, 6) + 0.0 AS selection FROM w"


@step(f"WITH {TOK}, ex AS ({label_sql('toxic')}), tot AS (SELECT sum(label) AS p0, count(*) - sum(label) AS n0 FROM ex), st AS (SELECT term, sum(label) AS p, count(*) - sum(label) AS n FROM (SELECT label, unnest(terms) AS term FROM ex) GROUP BY term) SELECT term, p::BIGINT AS p, n::BIGINT AS n, round(p * (log2(p / (p + n)) - log2(p0 / (p0 + n0))), 6) AS gain FROM st, tot WHERE p > 0")
def rule_first_gain(spark, d):
    return learn.first_gains(label_rows(spark, d, "toxic")).withColumn("gain", F.round("gain", 6))


RULES = [["trash"], ["idiot", "the"], ["moron"], ["is"], ["scum", "of"]]


@step(f"WITH {TOK}, ex AS ({label_sql('toxic')}), q AS (SELECT * FROM (VALUES (1, ['trash']), (2, ['idiot', 'the']), (3, ['moron']), (4, ['is']), (5, ['scum', 'of'])) v(qid, ws)) SELECT qid, sum(label)::BIGINT AS p, (count(*) - sum(label))::BIGINT AS n, round(sum(label) / count(*), 6) AS precision FROM q JOIN ex ON list_has_all(terms, ws) GROUP BY qid")
def rule_precision(spark, d):
    stats = learn.rule_counts(label_rows(spark, d, "toxic"), RULES)
    found = [(i, p, n, p / (p + n)) for i, (_, p, n) in enumerate(stats, 1) if p + n]
    return spark.createDataFrame(found, "qid int, p long, n long, precision double").withColumn("precision", F.round("precision", 6))


@step(f"""WITH {TOK}, e AS (SELECT 0 AS list, [toks[1], toks[2]] AS ts FROM tok WHERE len(toks) > 1 UNION ALL SELECT 1, [toks[len(toks)], toks[len(toks) - 1]] FROM tok WHERE len(toks) > 1 UNION ALL SELECT 2, [toks[1]] FROM tok WHERE len(toks) > 1),
  l AS (SELECT list, array_to_string(list_sort(ts), ' ') AS k, row_number() OVER (PARTITION BY list ORDER BY count(*) DESC, ts) AS rank FROM e GROUP BY list, ts),
  f AS (SELECT k, min(rank * 10 + list) AS place FROM l GROUP BY k) SELECT row_number() OVER (ORDER BY place)::INT AS rank, k AS query FROM f""")
def round_robin_merge(spark, d):
    """By turns: pairs of words that texts begin with, pairs that they end with, from the end, and words that they begin with, each list by
    the number of its texts. Pairs in either order are one query."""
    n, at = F.size("toks"), lambda i: F.get("toks", i)
    pairs = [F.array(at(F.lit(0)), at(F.lit(1))), F.array(at(n - 1), at(n - 2)), F.array(at(F.lit(0)))]
    asked = with_tokens(documents(spark, d), "doc_id").where(n > 1).select(F.posexplode(F.array(*pairs)).alias("list", "terms"))
    each = staged(asked.groupBy("list", "terms").agg((-F.count("*")).alias("less")), "asked")
    none, lists = F.array().cast("array<string>"), []
    for i in range(len(pairs)):
        ranked = numbered(each.where(F.col("list") == i), "less", "terms")
        lists.append(ranked.select(F.col("seq").alias("qid"), F.col("seq").alias("rank"), "terms", none.alias("phrases"), F.lit(0.0).alias("score"), F.lit("x").alias("origin")))
    return learn.round_robin(lists).select("rank", F.array_join(F.array_sort("terms"), " ").alias("query"))


CURATED_RUN = methods.RetrievalConfig(docs=60, per_query_cap=15)


def curated_run(spark, d) -> methods.Retrieval:
    return methods.curated_query_retriever(database(spark, d), TauntExtractor(), CURATED, CURATED_RUN)


@step(f"WITH {TOK}, {LEDGER} SELECT qid, doc_id FROM capped")
def retrieve_engine_cap(spark, d):
    return database(spark, d).engine.match(methods.curated(spark, CURATED), 15)


@step(f"WITH {TOK}, {LEDGER} SELECT seq::INT AS seq, doc_id, qid AS query_rank FROM led")
def ledger_budget(spark, d):
    return curated_run(spark, d).docs.select("seq", "doc_id", "query_rank")


@step(f"WITH {TAUNT}, {LEDGER} SELECT DISTINCT a, b FROM rel JOIN led USING (doc_id)")
def curated_retrieval(spark, d):
    return pair(curated_run(spark, d).relation).distinct()


MEASURES = """SELECT round(100.0 * (SELECT count(*) FROM (SELECT DISTINCT a, b FROM rel JOIN {t} USING (doc_id))) / (SELECT count(*) FROM (SELECT DISTINCT a, b FROM rel)), 6) AS recall,
  round(100.0 * (SELECT count(DISTINCT doc_id) FROM rel JOIN {t} USING (doc_id)) / (SELECT count(*) FROM {t}), 6) AS precision, (SELECT count(*) FROM {t})::BIGINT AS docs"""


def measured(spark, extractor: Extractor, docs: DataFrame, got: methods.Retrieval) -> DataFrame:
    everything = staged(extractor.extract(docs), "all")
    row = (measure.recall(got.relation, everything), measure.precision(got.docs, everything), got.docs.count())
    return spark.createDataFrame([row], "recall double, precision double, docs long").select(F.round("recall", 6).alias("recall"), F.round("precision", 6).alias("precision"), "docs")


@step(f"WITH {TAUNT}, {LEDGER} {MEASURES.format(t='led')}")
def recall_precision_fixed_queries(spark, d):
    return measured(spark, TauntExtractor(), documents(spark, d), curated_run(spark, d))


@step(f"WITH {COPULA}, pick AS (SELECT doc_id FROM documents ORDER BY md5('42|' || doc_id), doc_id LIMIT (SELECT count(*) // 10 FROM documents)) {MEASURES.format(t='pick')}")
def random_baseline(spark, d):
    db = database(spark, d)
    return measured(spark, CopulaExtractor(), db.docs, methods.random_retriever(db, CopulaExtractor(), methods.RetrievalConfig(docs=db.size // 10)))


START = "substr({x}, 1, list_max(list_filter(range(0, least(length({x}), length({y})) + 1), lambda k: substr({x}, 1, k) = substr({y}, 1, k)))::BIGINT)"
PATTERNS = rf"""{COPULA}, best AS ({BEST.format(where=f"WHERE {TRAIN}", n=40)}),
  cut AS (SELECT regexp_extract_all(lower(text), '([\p{{L}}\p{{N}}]+)([^\p{{L}}\p{{N}}]*)', 1) AS t, regexp_extract_all(lower(text), '([\p{{L}}\p{{N}}]+)([^\p{{L}}\p{{N}}]*)', 2) AS g FROM documents WHERE {TRAIN}),
  spots AS (SELECT t, g, unnest(range(1, len(t) + 1)) AS i FROM cut),
  pr AS (SELECT t[i] AS a, t[i + k] AS b, CASE WHEN i > 1 THEN t[i - 1] || g[i - 1] ELSE '' END AS before,
    g[i] || t[i + 1] || g[i + 1] || CASE WHEN k = 3 THEN t[i + 2] || g[i + 2] ELSE '' END AS mid, g[i + k] || coalesce(t[i + k + 1], '') AS after
    FROM spots, (VALUES (2), (3)) v(k) WHERE i + k <= len(t) AND length(t[i]) >= 5 AND length(t[i + k]) >= 5),
  met AS (SELECT mid, count(DISTINCT a || ' ' || b) AS support, min(reverse(before)) AS s1, max(reverse(before)) AS s2, min(after) AS e1, max(after) AS e2 FROM pr JOIN best USING (a, b) GROUP BY mid HAVING support >= 2),
  pat AS (SELECT reverse({START.format(x="s1", y="s2")}) AS before, mid AS "between", {START.format(x="e1", y="e2")} AS after, support, s1 = s2 AS wb, e1 = e2 AS wa FROM met ORDER BY support DESC, mid LIMIT 50)"""


def exact_patterns(spark, d) -> ExactContextExtractor:
    train = half(documents(spark, d), True)
    seeds = [tuple(r["attrs"]) for r in best_tuples(CopulaExtractor().extract(train), 40).collect()]
    return ExactContextExtractor(seeds=seeds, rounds=1).train(train)


@step(f'WITH {PATTERNS} SELECT before, "between", after, support::BIGINT AS support FROM pat')
def pattern_to_query(spark, d):
    """Literal parts of the exact-context patterns, punctuation and blanks kept."""
    return spark.createDataFrame([(p["before"], p["between"], p["after"], p["support"]) for p in exact_patterns(spark, d).learned], "before string, between string, after string, support long")


@step(rf"""WITH {PATTERNS}, q AS (SELECT list_filter([CASE WHEN wb THEN before ELSE regexp_replace(before, '^[\p{{L}}\p{{N}}]+', '') END, "between", CASE WHEN wa THEN after ELSE regexp_replace(after, '[\p{{L}}\p{{N}}]+$', '') END], lambda x: trim(x, ' ' || chr(9) || chr(10) || chr(13)) <> '') AS ps, max(support) AS support FROM pat GROUP BY 1)
  SELECT array_to_string(ps, '|') AS query FROM q WHERE len(ps) > 0""")
def pattern_query_list(spark, d):
    """The pattern queries: conjunctions of literal phrases."""
    return methods.pattern_queries(spark, exact_patterns(spark, d)).select(F.array_join("phrases", "|").alias("query"))


@step(f"WITH {COPULA}, per AS (SELECT a, b, count(DISTINCT doc_id) AS docs FROM rel GROUP BY a, b) SELECT docs::BIGINT AS docs, count(*)::BIGINT AS tuples FROM per GROUP BY docs")
def repeat_tuples(spark, d):
    return measure.repeat_counts(CopulaExtractor().extract(documents(spark, d)))


@step(f"""WITH {TAUNT}, {CURATED_MATCH} SELECT m.qid, count(DISTINCT m.doc_id)::BIGINT AS docs, count(DISTINCT rel.doc_id)::BIGINT AS useful, round(100.0 * count(DISTINCT rel.doc_id) / count(DISTINCT m.doc_id), 6) AS precision,
  count(DISTINCT a || ' ' || b)::BIGINT AS tuples, round(100.0 * count(DISTINCT a || ' ' || b) / (SELECT count(DISTINCT a || ' ' || b) FROM rel), 6) AS recall FROM m LEFT JOIN rel USING (doc_id) GROUP BY m.qid""")
def per_query_quality(spark, d):
    docs = documents(spark, d)
    return measure.query_quality(database(spark, d).engine.match(methods.curated(spark, CURATED)), TauntExtractor().extract(docs))


@step(f"WITH {COPULA}, per AS (SELECT a, b, count(DISTINCT doc_id) AS n FROM rel GROUP BY a, b) SELECT share, round(100 * avg(1 - pow(1 - share, n)), 6) AS recall FROM per, (VALUES (0.05::DOUBLE), (0.1::DOUBLE), (0.25::DOUBLE)) v(share) GROUP BY share")
def random_expectation(spark, d):
    return measure.random_expectation(CopulaExtractor().extract(documents(spark, d)), [0.05, 0.1, 0.25])


@step(f"""WITH {TAUNT}, pick AS (SELECT doc_id, row_number() OVER (ORDER BY md5('42|' || doc_id), doc_id) AS n FROM documents), s AS (SELECT * FROM (VALUES (0.1::DOUBLE, 10), (0.2::DOUBLE, 5), (0.5::DOUBLE, 2)) v(share, part)),
  r AS (SELECT share, round(100.0 * count(DISTINCT a || ' ' || b) / (SELECT count(DISTINCT a || ' ' || b) FROM rel), 6) AS recall FROM s LEFT JOIN pick ON n <= (SELECT count(*) FROM documents) // part LEFT JOIN rel USING (doc_id) GROUP BY share)
  SELECT 'random' AS method, share, recall, round((recall - lag(recall) OVER (ORDER BY share)) / (100 * (share - lag(share) OVER (ORDER BY share))), 6) AS marginal FROM r""")
def marginal_recall(spark, d):
    db = database(spark, d)
    everything = staged(TauntExtractor().extract(db.docs), "all")
    rows = [("random", s, measure.recall(everything.join(db.random(db.size // k), "doc_id", "left_semi"), everything)) for s, k in ((0.1, 10), (0.2, 5), (0.5, 2))]
    return measure.marginal_recall(spark.createDataFrame(rows, "method string, share double, recall double").withColumn("recall", F.round("recall", 6)))


def stats_query(name: str):
    def f(spark, d):
        docs = documents(spark, d)
        return measure.database_stats(docs, EXTRACTORS[name]().extract(docs))

    return f


for _n, _cte, _k in (("copula", COPULA, "a || ' ' || b"), ("taunt", TAUNT, "a || ' ' || b"), ("license", LICENSE, "a"), ("contact", CONTACT, "a")):
    QUERIES[f"db_stats_{_n}"] = stats_query(_n)
    ORACLES[f"db_stats_{_n}"] = f"""WITH {_cte}, per AS (SELECT {_k} AS k, count(DISTINCT doc_id) AS n FROM rel GROUP BY 1) SELECT (SELECT count(*) FROM documents)::BIGINT AS docs, (SELECT count(DISTINCT doc_id) FROM rel)::BIGINT AS useful,
  round(100.0 * (SELECT count(DISTINCT doc_id) FROM rel) / (SELECT count(*) FROM documents), 6) AS useful_percent, (SELECT count(*) FROM per)::BIGINT AS tuples, (SELECT count(*) FROM per WHERE n > 1)::BIGINT AS repeated"""


@step(f"WITH {TAUNT} SELECT d.lang, y.toxic, count(*)::BIGINT AS tuples, count(DISTINCT rel.doc_id)::BIGINT AS docs FROM rel JOIN documents d ON d.doc_id = rel.doc_id JOIN labels y ON y.doc_id = rel.doc_id GROUP BY CUBE (d.lang, y.toxic)")
def relation_join_labels(spark, d):
    docs = documents(spark, d)
    labels = spark.read.parquet(f"{d}/labels.parquet").select("doc_id", "toxic")
    rows = TauntExtractor().extract(docs).join(docs.select("doc_id", "lang"), "doc_id").join(labels, "doc_id")
    return rows.cube("lang", "toxic").agg(F.count("*").alias("tuples"), F.countDistinct("doc_id").alias("docs"))


@step(f"WITH {TAUNT} SELECT DISTINCT doc_id, a, b FROM rel JOIN documents d USING (doc_id) WHERE contains(lower(d.text), 'trash') OR contains(lower(d.text), 'moron')")
def filter_scan(spark, d):
    return pair(methods.filter_scan(database(spark, d), TauntExtractor(), ["trash", "Moron"]).relation, "doc_id")


@step("SELECT time_bucket(INTERVAL '1 hour', ts) AS start, event_type, count(*)::BIGINT AS n FROM events GROUP BY 1, 2")
def event_windows(spark, d):
    return incremental.event_counts(spark.read.parquet(f"{d}/events.parquet"))


@step(r"WITH p AS (SELECT page_id AS doc_id, regexp_extract_all(lower(regexp_replace(html, '<[^>]*>', ' ', 'g')), '[\p{L}\p{N}]+') AS toks FROM pages) SELECT doc_id, len(toks)::BIGINT AS tokens FROM p")
def pages_database(spark, d):
    return TextDatabase.from_pages(spark, f"{d}/pages.parquet").docs.select("doc_id", F.size(tokens_of("text")).cast("long").alias("tokens"))


@step(r"SELECT conv_id * 1000000 + turn AS doc_id, len(regexp_extract_all(lower(text), '[\p{L}\p{N}]+'))::BIGINT AS tokens FROM conversations")
def conversations_database(spark, d):
    return TextDatabase.from_conversations(spark, f"{d}/conversations.parquet").docs.select("doc_id", F.size(tokens_of("text")).cast("long").alias("tokens"))


KEYWORDS = ["trash", "idiot", "scum", "loser"]


@step(f"""WITH {TAUNT}, q AS (SELECT * FROM (VALUES (1, 'trash'), (2, 'idiot'), (3, 'scum'), (4, 'loser')) v(qid, w)), m AS (SELECT qid, doc_id FROM q JOIN tok ON list_contains(toks, w)),
  capped AS (SELECT qid, doc_id FROM m QUALIFY row_number() OVER (PARTITION BY qid ORDER BY doc_id) <= 15), firsts AS (SELECT doc_id, min(qid) AS qid FROM capped GROUP BY doc_id),
  led AS (SELECT doc_id FROM firsts QUALIFY row_number() OVER (ORDER BY qid, doc_id) <= 40) SELECT DISTINCT a, b FROM rel JOIN led USING (doc_id)""")
def keyword_list(spark, d):
    """A fixed list of single words sent to the search engine."""
    db = database(spark, d)
    cfg = methods.RetrievalConfig(docs=40, per_query_cap=15)
    return pair(methods.curated_query_retriever(db, TauntExtractor(), [([w], []) for w in KEYWORDS], cfg).relation).distinct()


@step(f'WITH {PATTERNS} SELECT DISTINCT rel.doc_id, a, b FROM rel JOIN documents d USING (doc_id) WHERE EXISTS (SELECT 1 FROM pat WHERE contains(lower(d.text), "between"))')
def pattern_filter(spark, d):
    """The literals of learned patterns as a filter over a scan, no caps."""
    literals = [p["between"] for p in exact_patterns(spark, d).learned]
    return pair(methods.filter_scan(database(spark, d), CopulaExtractor(), literals).relation, "doc_id")


@step(f"WITH {TAUNT}, q AS (SELECT * FROM (VALUES (['trash']), (['idiot', 'the']), (['moron']), (['is']), (['scum', 'of'])) v(ws)) SELECT DISTINCT rel.doc_id, a, b FROM rel JOIN tok USING (doc_id) WHERE EXISTS (SELECT 1 FROM q WHERE list_has_all(tok.toks, ws))")
def classifier_filter(spark, d):
    """Rules as a classifier of every document; what they accept is extracted from."""
    rules = spark.createDataFrame([(i, i, r, []) for i, r in enumerate(RULES, 1)], QUERY)
    return pair(methods.classifier_filter(database(spark, d), TauntExtractor(), rules).relation, "doc_id")


@step(f"WITH {TOK}, {LEDGER} SELECT 6::BIGINT AS generated, (SELECT count(DISTINCT qid) FROM m)::BIGINT AS valid, (SELECT coalesce(max(qid), 0) FROM led)::BIGINT AS issued, (SELECT count(DISTINCT qid) FROM led)::BIGINT AS productive")
def query_counts(spark, d):
    asked = methods.curated(spark, CURATED)
    engine = database(spark, d).engine
    return measure.query_counts(asked, engine.match(asked), staged(retrieve(engine, asked, 15, 60), "ledger"))


@step(f"WITH {TOK}, {LEDGER} SELECT seq::INT AS seq, doc_id, qid AS query_rank FROM led WHERE seq > 30")
def ledger_resumed(spark, d):
    """What a budget of 60 adds to a ledger of 30."""
    engine, asked = database(spark, d).engine, methods.curated(spark, CURATED)
    first = staged(retrieve(engine, asked, 15, 30), "ledger")
    return resume(engine, asked, first, 15, 60).select("seq", "doc_id", "query_rank")


@step(f"WITH {TOK}, {LEDGER}, c AS (SELECT (SELECT count(*) FROM documents) AS n, (SELECT count(*) FROM led) AS k) SELECT round(n * 9.6::DOUBLE, 4) AS full_seconds, round(k * 9.6::DOUBLE, 4) AS retrieved_seconds, round(n / k, 6) AS speedup FROM c WHERE k > 0")
def timing_curated(spark, d):
    """Extraction of everything against that of a ledger, at 9.6 seconds a document; own seconds are left to the benchmark."""
    got = measure.timing_report(documents(spark, d).count(), curated_run(spark, d).docs.count(), 9.6)
    rows = [tuple(got.values())] if got["retrieved_seconds"] else []
    return spark.createDataFrame(rows, "full_seconds double, retrieved_seconds double, speedup double").select(F.round("full_seconds", 4).alias("full_seconds"), F.round("retrieved_seconds", 4).alias("retrieved_seconds"), F.round("speedup", 6).alias("speedup"))


@step("""WITH e AS (SELECT user_id, ts, ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts) AS gap FROM events), s AS (SELECT user_id, ts, count(CASE WHEN gap > INTERVAL '30 minutes' THEN 1 END) OVER (PARTITION BY user_id ORDER BY ts) AS k FROM e)
  SELECT user_id, min(ts) AS start, max(ts) + INTERVAL '30 minutes' AS "end", count(*)::BIGINT AS n FROM s GROUP BY user_id, k""")
def event_sessions(spark, d):
    return incremental.sessions(spark.read.parquet(f"{d}/events.parquet"))


def test_half(sql: str) -> str:
    """A relation's SQL over the test half."""
    return sql.replace("FROM documents)", f"FROM documents WHERE NOT ({TRAIN}))")


CURVE = """n AS (SELECT count(*) AS n FROM tok), b AS (SELECT unnest([n // 20, n // 10, n // 4]) AS budget FROM n), led AS ({ledger}), u AS (SELECT DISTINCT doc_id FROM rel),
  cut AS (SELECT budget, seq, doc_id FROM b JOIN led ON seq <= budget), per AS (SELECT budget, a, b, count(DISTINCT doc_id) AS k FROM cut JOIN rel USING (doc_id) GROUP BY ALL),
  ts AS (SELECT budget, count(*) AS tuples, count(*) FILTER (WHERE k > 1) AS repeated FROM per GROUP BY 1), ds AS (SELECT budget, count(*) AS docs, count(u.doc_id) AS useful FROM cut LEFT JOIN u USING (doc_id) GROUP BY 1)
  SELECT b.budget::BIGINT AS budget, coalesce(docs, 0)::BIGINT AS docs, coalesce(useful, 0)::BIGINT AS useful, coalesce(tuples, 0)::BIGINT AS tuples, coalesce(repeated, 0)::BIGINT AS repeated,
  round(100.0 * coalesce(tuples, 0) / (SELECT count(*) FROM (SELECT DISTINCT a, b FROM rel)), 6) AS recall, round(100.0 * useful / docs, 6) AS precision FROM b LEFT JOIN ts USING (budget) LEFT JOIN ds USING (budget)"""


def curve_rows(spark, d, run) -> DataFrame:
    """recall and precision of a method on the test half at 5, 10 and 25 %."""
    db, extractor = database(spark, d, "test"), TauntExtractor()
    n = db.size
    got = run(db, extractor, methods.RetrievalConfig(docs=n // 4, per_query_cap=15))
    rows = [tuple(x.values()) for x in measure.curve(got.docs, got.relation, staged(extractor.extract(db.docs), "all"), [n // 20, n // 10, n // 4])]
    found = spark.createDataFrame(rows, "budget long, docs long, useful long, tuples long, repeated long, recall double, precision double")
    return found.withColumns({"recall": F.round("recall", 6), "precision": F.round("precision", 6)})


@step(f"WITH {test_half(TAUNT)}, {CURVE.format(ledger="SELECT row_number() OVER (ORDER BY md5('42|' || doc_id), doc_id) AS seq, doc_id FROM tok")}")
def random_curve(spark, d):
    return curve_rows(spark, d, methods.random_retriever)


@step(f"WITH {test_half(TAUNT)}, {LEDGER.split('led AS')[0].rstrip().rstrip(',')}, {CURVE.format(ledger='SELECT row_number() OVER (ORDER BY qid, doc_id) AS seq, doc_id FROM firsts')}")
def curated_curve(spark, d):
    return curve_rows(spark, d, lambda db, extractor, cfg: methods.curated_query_retriever(db, extractor, CURATED, cfg))


@step(f"WITH {TOK}, {WEIGHT.format(examples=label_sql('toxic').replace('list_distinct(toks)', "list_distinct(list_transform(range(1, len(toks)), lambda i: toks[i] || ' ' || toks[i + 1]))"))} SELECT term, n::BIGINT AS n, r::BIGINT AS r, round(r * weight, 6) + 0.0 AS selection FROM w")
def weights_bigrams(spark, d):
    """The weights of pairs of adjacent words instead of words."""
    labels = spark.read.parquet(f"{d}/labels.parquet").where("toxic is not null").select("doc_id", F.col("toxic").alias("useful"))
    return learn.term_weights(features.bigrams(documents(spark, d), labels)).select("term", "n", "r", F.round("selection", 6).alias("selection"))


@step(r"SELECT item_id AS doc_id, len(regexp_extract_all(lower(text), '[\p{L}\p{N}]+'))::BIGINT AS tokens FROM benchmark")
def items_database(spark, d):
    return TextDatabase.from_items(spark, f"{d}/benchmark.parquet").docs.select("doc_id", F.size(tokens_of("text")).cast("long").alias("tokens"))
