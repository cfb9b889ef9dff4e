"""Line deduplication over levelled sorted runs of line hashes, by DataFrame functions alone.

A `LineRuns` store holds runs of (h1, h2, n_docs, last_doc), each a table bucketed and sorted by the line's hashes; no two runs hold the
same line. A batch is written as a sorted run of its own and then met with the store: a merge anti-join with every run leaves its unseen
lines, which become a new run at level 0; the lines that a merge semi-join finds known are kept beside the runs with their counts. Where a
level holds `fanout` runs, two at a time are merged by a full outer merge join into one of the next level, so an entry is rewritten
a logarithmic number of times. As all runs share their buckets, no join or merge deals a run again.

The key of a line is the line without white space at both ends, A-Z lowered; two independent 64-bit hashes stand for it.
Lines whose key has fewer than `least` code points never go. Keys found in `documents` or more documents lose all lines but those
in the largest id that holds them. Null or empty text is one empty line. Rows with one id are one document, and rows with null
ids one document that comes before all others. A very common line meets the others only as one pre-aggregated row a task or as narrow
(line, place) rows whose join can be split; texts are dealt by row, never by line.
"""

from __future__ import annotations

import uuid

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import BLANKS, ROW, ascii_lower, fresh_path, rowed, staged, text_or_empty

LINE = ["h1", "h2"]
RUN = "h1 long, h2 long, n_docs long, last_doc long"
#: Null ids count as this one, which is below all others.
NO_ID = -(1 << 63)
#: Lines of a batch to a bucket, about.
BUCKET_LINES = 2_000_000


def lines_of(text: Column) -> Column:
    return F.split(text_or_empty(text), "\n")


def key_of(line: Column) -> Column:
    return ascii_lower(F.btrim(line, F.lit(BLANKS)))


def hashes_of(line: Column, least: int) -> Column:
    """Both hashes of the line's key, null if it is too short."""
    key = key_of(line)
    return F.when(F.length(F.btrim(line, F.lit(BLANKS))) >= least, F.struct(F.xxhash64(key).alias("h1"), F.xxhash64(F.lit(7), key).alias("h2")))


def places(rows: DataFrame, least: int = 20, key: str = "doc_id", text: str = "text") -> DataFrame:
    """(h1, h2, doc, ROW, pos) of every line that may be dropped, pos from 0."""
    found = F.filter(F.transform(lines_of(F.col(text)), lambda x, i: F.struct(hashes_of(x, least).alias("h"), i.alias("pos"))), lambda x: x["h"].isNotNull())
    each = rows.select(F.coalesce(F.col(key).cast("long"), F.lit(NO_ID)).alias("doc"), *ROW, F.inline(found))
    return each.select("h.h1", "h.h2", "doc", *ROW, "pos")


class LineRuns:
    """The store: `levels[i]` names the tables of level i's runs, `again` those of known lines. The driver holds names only."""

    def __init__(self, spark: SparkSession, buckets: int = 1, fanout: int = 2) -> None:
        self.spark, self.buckets, self.fanout = spark, buckets, fanout
        self.directory, self.name = fresh_path(spark, "line-runs"), f"line_runs_{uuid.uuid4().hex}"
        self.levels: list[list[str]] = []
        self.again: list[str] = []
        self.count = 0

    def write(self, rows: DataFrame) -> str:
        self.count += 1
        name = f"{self.name}_{self.count}"
        out = rows.write.format("parquet").option("compression", "zstd").option("path", f"{self.directory}/{self.count}")
        out.bucketBy(self.buckets, *LINE).sortBy(*LINE).saveAsTable(name)
        return name

    def read(self, name: str) -> DataFrame:
        return self.spark.table(name).hint("merge")

    def runs(self) -> list[DataFrame]:
        return [self.read(name) for level in self.levels for name in level]

    def unseen(self, rows: DataFrame) -> DataFrame:
        """rows (h1, h2, ...) whose line is in no run."""
        for run in self.runs():
            rows = rows.join(run.select(*LINE), LINE, "left_anti")
        return rows

    def known(self, rows: DataFrame) -> DataFrame | None:
        """rows (h1, h2, ...) whose line is in a run."""
        out = None
        for run in self.runs():
            met = rows.join(run.select(*LINE), LINE, "left_semi")
            out = met if out is None else out.union(met)
        return out

    def add(self, rows: DataFrame) -> None:
        """A batch of (h1, h2, doc), repeats included; no document of it may be in an earlier batch."""
        batch = rows.groupBy(*LINE).agg(F.countDistinct("doc").alias("n_docs"), F.max("doc").alias("last_doc"))
        fresh = self.write(batch.repartition(self.buckets, *LINE))
        incoming = self.read(fresh)
        if (known := self.known(incoming)) is not None:
            self.again.append(self.write(known))
            fresh = self.write(self.unseen(incoming))
        self.levels = self.levels or [[]]
        self.levels[0].append(fresh)
        self.compact()

    def compact(self) -> None:
        level = 0
        while level < len(self.levels):
            if len(self.levels[level]) >= self.fanout:
                names, self.levels[level] = self.levels[level], []
                while len(names) > 1:
                    names = [*names[2:], self.write(self.merged(self.read(names[0]), self.read(names[1])))]
                if len(self.levels) == level + 1:
                    self.levels.append([])
                self.levels[level + 1] += names
            level += 1

    @staticmethod
    def merged(a: DataFrame, b: DataFrame) -> DataFrame:
        """One run of two that share no line."""
        b = b.select(*LINE, F.col("n_docs").alias("n"), F.col("last_doc").alias("last"))
        return a.join(b, LINE, "full_outer").select(*LINE, F.coalesce("n_docs", "n").alias("n_docs"), F.coalesce("last_doc", "last").alias("last_doc"))

    def repeated(self, documents: int = 3) -> DataFrame:
        """(h1, h2, last_doc) of lines in at least so many documents."""
        again = self.spark.createDataFrame([], RUN)
        for name in self.again:
            again = again.union(self.spark.table(name))
        again = again.groupBy(*LINE).agg(F.sum("n_docs").alias("more"), F.max("last_doc").alias("later"))
        out = None
        for run in self.runs():
            met = run.join(again, LINE, "left").where(F.col("n_docs") + F.coalesce("more", F.lit(0)) >= documents).select(*LINE, F.greatest("last_doc", "later").alias("last_doc"))
            out = met if out is None else out.union(met)
        return self.spark.createDataFrame([], "h1 long, h2 long, last_doc long") if out is None else out

    def close(self) -> None:
        """Forgets the tables' names; their files stay in the shared folder."""
        for i in range(1, self.count + 1):
            self.spark.sql(f"DROP TABLE IF EXISTS {self.name}_{i}")


def dropped(rows: DataFrame, least: int = 20, documents: int = 3, batches: int = 4, key: str = "doc_id", text: str = "text") -> DataFrame:
    """(ROW, gone): per row, the places of the lines that it loses, ascending. The table comes in batches, by hash of the id."""
    found = staged(places(rows, least, key, text), "places")
    store = LineRuns(rows.sparkSession, buckets=found.count() // batches // BUCKET_LINES + 1)
    for i in range(batches):
        store.add(found.where(F.pmod(F.xxhash64("doc"), F.lit(batches)) == i).select(*LINE, "doc"))
    # Staged, so that both sides of the join are dealt for it alone and a hot line's side can be split.
    repeated = staged(store.repeated(documents), "repeated")
    store.close()
    gone = found.join(repeated, LINE).where("doc < last_doc")
    return gone.groupBy(*ROW).agg(F.sort_array(F.collect_list("pos")).alias("gone"))


def without(lines: str, gone: str) -> Column:
    """The array without the elements at the ascending places of gone: the stretches between them, joined."""
    starts, ends = F.concat(F.array(F.lit(-1)), F.col(gone)), F.concat(F.col(gone), F.array(F.size(lines)))
    return F.flatten(F.zip_with(starts, ends, lambda a, b: F.slice(lines, a + 2, b - a - 1)))


def split_lines(docs: DataFrame, least: int = 20, documents: int = 3, batches: int = 4, key: str = "doc_id", text: str = "text") -> DataFrame:
    """docs plus `_lines` and `_kept`, arrays of the lines before and after."""
    rows = rowed(docs)
    gone = dropped(rows, least, documents, batches, key, text)
    met = rows.join(gone.withColumnRenamed("gone", "__gone"), ROW, "left")
    # A generator keeps the lines from being split again for each stretch.
    met = met.select("*", F.inline(F.array(F.struct(lines_of(F.col(text)).alias("_lines")))))
    return met.withColumn("_kept", F.when(F.col("__gone").isNull(), F.col("_lines")).otherwise(without("_lines", "__gone"))).drop("__gone", *ROW)


def without_repeats(docs: DataFrame, least: int = 20, documents: int = 3, batches: int = 4, key: str = "doc_id", text: str = "text") -> DataFrame:
    """docs with the texts that remain; n_chars follows where it is a column. Documents stay even if nothing of them does."""
    rows = split_lines(docs, least, documents, batches, key, text)
    same = F.size("_kept") == F.size("_lines")
    rows = rows.withColumn(text, F.when(same, F.col(text)).otherwise(F.array_join("_kept", "\n")))
    if "n_chars" in docs.columns:
        rows = rows.withColumn("n_chars", F.when(same, F.col("n_chars")).otherwise(F.length(text).cast(docs.schema["n_chars"].dataType)))
    return rows.select(*docs.columns)
