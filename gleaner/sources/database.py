"""Text databases: a documents table, or one that only answers queries."""

from __future__ import annotations

from dataclasses import dataclass
from functools import cached_property

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.shared import LITERALS, fitting
from ..operators.search import SearchEngine, stored_postings

#: Cells of the histogram that finds the bound of a random share.
CELLS = 1 << 16


def random_key(seed: int) -> Column:
    """What random order goes by: the MD5 of seed and id."""
    return F.md5(F.concat(F.lit(f"{seed}|"), F.col("doc_id").cast("string")))


def first_by(ids: DataFrame, n: int, seed: int) -> DataFrame:
    """The n first ids (doc_id) in random order. A histogram of the key's leading digits finds the cell where the count runs out; cells before
    it are taken whole and only that cell is ordered, so no task holds the share."""
    if n <= 0:
        return ids.select("doc_id").limit(0)
    keyed = ids.select("doc_id", random_key(seed).alias("_key"))
    keyed = keyed.withColumn("_cell", F.conv(F.substring("_key", 1, 4), 16, 10).cast("int"))
    counts = sorted(tuple(r) for r in keyed.groupBy("_cell").agg(F.count("*")).collect())
    bound, room = CELLS, 0
    for cell, count in counts:
        if count > n:
            bound, room = cell, n
            break
        n -= count
    edge = keyed.where(F.col("_cell") == bound).orderBy("_key", "doc_id").limit(room)
    return keyed.where(F.col("_cell") < bound).select("doc_id").union(edge.select("doc_id"))


@dataclass
class TextDatabase:
    """docs: (doc_id long, text string, ...). The index is written once to the shared folder and serves every relation."""

    docs: DataFrame
    max_results: int | None = None

    @staticmethod
    def from_parquet(spark: SparkSession, path: str, key: str = "doc_id", text: str = "text") -> TextDatabase:
        return TextDatabase(spark.read.parquet(path).withColumnsRenamed({key: "doc_id", text: "text"}))

    @staticmethod
    def from_json(spark: SparkSession, path: str, key: str = "doc_id", text: str = "text") -> TextDatabase:
        return TextDatabase(spark.read.json(path).withColumnsRenamed({key: "doc_id", text: "text"}))

    @staticmethod
    def from_csv(spark: SparkSession, path: str, key: str = "doc_id", text: str = "text") -> TextDatabase:
        read = spark.read.option("header", True).option("multiLine", True).option("escape", '"').csv(path)
        return TextDatabase(read.withColumnsRenamed({key: "doc_id", text: "text"}).withColumn("doc_id", F.col("doc_id").cast("long")))

    @staticmethod
    def from_pages(spark: SparkSession, path: str) -> TextDatabase:
        """Pages as documents: tags become blanks."""
        return TextDatabase(spark.read.parquet(path).select(F.col("page_id").alias("doc_id"), F.regexp_replace("html", "<[^>]*>", " ").alias("text")))

    @staticmethod
    def from_conversations(spark: SparkSession, path: str) -> TextDatabase:
        """Turns as documents; the id packs conversation and turn."""
        return TextDatabase(spark.read.parquet(path).select((F.col("conv_id") * 1_000_000 + F.col("turn")).alias("doc_id"), "text"))

    @staticmethod
    def from_items(spark: SparkSession, path: str) -> TextDatabase:
        """Benchmark items as documents."""
        return TextDatabase(spark.read.parquet(path).select(F.col("item_id").alias("doc_id"), "text"))

    @cached_property
    def engine(self) -> SearchEngine:
        return SearchEngine(self.docs, stored_postings(self.docs), self.max_results)

    @cached_property
    def size(self) -> int | None:
        return self.docs.count()

    def random(self, n: int, seed: int = 42) -> DataFrame:
        """n document ids, the first in the order of the MD5 of seed and id."""
        return first_by(self.docs, n, seed)

    def fetch(self, ids: DataFrame) -> DataFrame:
        """Documents of the given ids: few as literals that the scan prunes by, more as a broadcast, most by shuffle."""
        ids = ids.select("doc_id").distinct()
        few = [r[0] for r in ids.limit(LITERALS + 1).collect()]
        if len(few) <= LITERALS:
            return self.docs.where(F.col("doc_id").isin([i for i in few if i is not None]))
        return self.docs.join(fitting(ids), "doc_id", "left_semi")


class SearchOnlyDatabase(TextDatabase):
    """A hidden database: queries and fetches by id only; its size is unknown, so budgets are absolute, and random documents
    are what broad probe words return, in MD5 order."""

    probes: tuple[str, ...] = ("the", "of", "and", "de", "la", "der", "die", "que", "in", "is")

    @property
    def size(self) -> int | None:
        return None

    def random(self, n: int, seed: int = 42) -> DataFrame:
        spark = self.docs.sparkSession
        asked = spark.createDataFrame([(i, i, [w], []) for i, w in enumerate(self.probes)], "qid int, rank int, terms array<string>, phrases array<string>")
        return first_by(self.engine.match(asked).select("doc_id").distinct(), n, seed)
