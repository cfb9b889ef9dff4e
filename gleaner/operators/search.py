"""A Boolean search engine kept as tables: postings by term, conjunctions, phrases, OR and NOT, result caps, no ranking.

Postings lie bucketed by term and sorted, so a lookup of a few words reads their buckets alone. A conjunction starts from its rarest
word: that word's documents are the candidates which the others are looked up for. Phrases are verified on the texts of the
candidates, which are not dealt while the candidates fit a broadcast.
"""

from __future__ import annotations

from dataclasses import dataclass
from functools import cached_property

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..functions.shared import BROADCAST_ROWS, LITERALS, bucketed, fitting, staged
from ..functions.tokens import tokens_of, with_tokens

QUERY = "qid int, rank int, terms array<string>, phrases array<string>"
#: Documents to a segment of the index, and distinct words to a bucket, about.
SEGMENT_DOCS, BUCKET_DOCS = 5_000_000, 20_000


def build_postings(docs: DataFrame) -> DataFrame:
    """(term, doc_id, tf). Counts are made before the shuffle, so a posting travels once."""
    each = with_tokens(docs, "doc_id").select("doc_id", F.explode("toks").alias("term"))
    return each.groupBy("term", "doc_id").agg(F.count("*").alias("tf"))


def index_buckets(n: int) -> int:
    return min(4096, n // BUCKET_DOCS + 8)


def stored_postings(docs: DataFrame) -> DataFrame:
    """The postings as a bucketed, sorted table in the shared folder, cut into segments of documents."""
    n = docs.count()
    segments = n // SEGMENT_DOCS + 1
    return bucketed(build_postings(docs), "postings", "term", ["term", "doc_id"], index_buckets(n), F.pmod(F.xxhash64("doc_id"), F.lit(segments)).cast("int"))


def write_postings(docs: DataFrame, name: str, buckets: int = 64) -> None:
    """The index as a named table bucketed and sorted by term: a lookup reads only the buckets of its words."""
    build_postings(docs).write.bucketBy(buckets, "term").sortBy("term", "doc_id").mode("overwrite").saveAsTable(name)


def append_postings(docs: DataFrame, name: str, buckets: int = 64) -> None:
    """Postings of new documents as further segments of the table."""
    build_postings(docs).write.bucketBy(buckets, "term").sortBy("term", "doc_id").mode("append").saveAsTable(name)


def document_frequency(postings: DataFrame) -> DataFrame:
    return postings.groupBy("term").agg(F.count("*").alias("df"))


def capped(matches: DataFrame, most: int | None) -> DataFrame:
    """The first `most` matches of each query, by document id; Spark cuts each group before its shuffle."""
    if most is None:
        return matches
    place = F.row_number().over(Window.partitionBy("qid").orderBy("doc_id"))
    return matches.withColumn("_n", place).where(F.col("_n") <= most).drop("_n")


def holds_all(text: str | Column, phrases: str) -> Column:
    return F.forall(phrases, lambda p: F.contains(text, F.lower(p)))


@dataclass
class SearchEngine:
    docs: DataFrame
    postings: DataFrame
    max_results: int | None = None

    @cached_property
    def frequencies(self) -> DataFrame:
        """(term, df) of the whole index, bucketed by term as the postings are."""
        return bucketed(document_frequency(self.postings), "frequencies", "term", ["term"], index_buckets(self.docs.count()))

    def lookup(self, each: DataFrame) -> tuple[DataFrame, DataFrame]:
        """(postings, each): postings cut to the words of each (.., term) where these are few enough to be literals, else whole; and each with a
        broadcast hint where its rows fit."""
        rows = each.limit(BROADCAST_ROWS + 1).count()
        if rows <= BROADCAST_ROWS:
            words = [r[0] for r in each.select("term").distinct().limit(LITERALS + 1).collect()]
            if len(words) <= LITERALS:
                return self.postings.where(F.col("term").isin(words)), F.broadcast(each)
            return self.postings, F.broadcast(each)
        return self.postings, each

    def short(self, asked: DataFrame) -> tuple[DataFrame, DataFrame, int, bool] | None:
        """What `long` gives, settled on the driver for a list of at most LITERALS queries and words; None for a longer one."""
        rows = asked.limit(LITERALS + 1).collect()
        words = sorted({w for r in rows for w in r["words"]})
        if len(rows) > LITERALS or len(words) > LITERALS:
            return None
        most, df = max((len(r["words"]) for r in rows), default=0), {}
        if most > 1:
            df = dict(self.frequencies.where(F.col("term").isin(words)).collect())
        each = [(r["qid"], len(r["words"]), w, i) for r in rows for i, w in enumerate(sorted(r["words"], key=lambda w: (df.get(w, 0), w)), 1)]
        spark = asked.sparkSession
        return self.postings.where(F.col("term").isin(words)), F.broadcast(spark.createDataFrame(each, "qid int, n int, term string, place int")), most, any(r["phrases"] for r in rows)

    def long(self, asked: DataFrame) -> tuple[DataFrame, DataFrame, int, bool]:
        """(postings, each, most, phrased): each (qid, n, term, place) word of a query of n words, the rarest of them at place 1; the most words that a
        query has; and whether one has phrases."""
        each = asked.select("qid", F.size("words").alias("n"), F.explode("words").alias("term"))
        postings, each = self.lookup(each)
        most, phrased = asked.agg(F.max(F.size("words")), F.max(F.size("phrases"))).first()
        if (most or 0) > 1:
            by = Window.partitionBy("qid").orderBy(F.coalesce("df", F.lit(0)), "term")
            each = each.join(self.frequencies, "term", "left").withColumn("place", F.row_number().over(by))
            each = fitting(staged(each.select("qid", "n", "term", "place"), "ordered"))
        return postings, each, most or 0, bool(phrased)

    def match(self, queries: DataFrame, cap: int | None = None) -> DataFrame:
        """(qid, doc_id) of documents that hold all terms and phrases. A query with neither matches nothing, nor does one whose phrases
        have no word."""
        none = F.array().cast("array<string>")
        words = F.array_distinct(F.concat(F.coalesce("terms", none), F.flatten(F.transform(F.coalesce("phrases", none), tokens_of))))
        asked = queries.select("qid", words.alias("words"), F.coalesce("phrases", none).alias("phrases"))
        settled = self.short(asked)
        if whole := settled is None:
            asked = staged(asked, "asked")
            settled = self.long(asked)
        postings, each, most, phrased = settled
        if most > 1:
            lead = postings.join(each.where("place = 1"), "term").select("qid", "n", "doc_id")
            # The other words of a candidate, looked up for it alone.
            others = each.where("place > 1").select("qid", "term")
            more = lead.where("n > 1").join(others, "qid")
            near = postings.select("term", "doc_id")
            if whole:
                # Postings of other words are not dealt.
                near = near.join(fitting(others.select("term").distinct()), "term", "left_semi")
            met = more.join(near, ["term", "doc_id"]).groupBy("qid", "doc_id").agg(F.count("*").alias("held"), F.first("n").alias("n"))
            found = lead.where("n = 1").select("qid", "doc_id").union(met.where("held = n - 1").select("qid", "doc_id"))
        else:
            found = postings.join(each, "term").select("qid", "doc_id")
        if phrased:
            found = staged(found, "candidates")
            wanted = asked.select("qid", "phrases")
            pairs = found.join(F.broadcast(wanted) if wanted.count() <= BROADCAST_ROWS else wanted, "qid")
            plain = pairs.where(F.size("phrases") == 0).select("qid", "doc_id")
            texts = self.docs.select("doc_id", F.lower("text").alias("text"))
            held = texts.join(fitting(pairs.where(F.size("phrases") > 0), found.count()), "doc_id")
            found = held.where(holds_all(F.col("text"), "phrases")).select("qid", "doc_id").union(plain)
        return capped(found, min((x for x in (cap, self.max_results) if x is not None), default=None))

    def either(self, queries: DataFrame) -> DataFrame:
        """(qid, doc_id) of documents with any of the query's terms."""
        postings, each = self.lookup(queries.select("qid", F.explode("terms").alias("term")).distinct())
        return postings.select("term", "doc_id").join(each, "term").select("qid", "doc_id").distinct()

    def without(self, matches: DataFrame, excluded: DataFrame) -> DataFrame:
        """matches but for those in excluded, query by query."""
        return matches.join(excluded, ["qid", "doc_id"], "left_anti")
