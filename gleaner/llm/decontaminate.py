"""Benchmark decontamination: windows of test words, found in training texts by DataFrame functions alone.

Words are runs of ASCII letters and digits and of non-ASCII characters after A-Z is lowered. A window is `size` consecutive item
words; an item of fewer words is one window. Three steps, each exact:

1. Any occurrence of a window of L words holds one of the document's words k*c to (k+1)*c whole, where c = (L + 1) // 2. The hashes
   of all c-word runs of the windows are the hash set; a document's disjoint runs of c words, 1/c of its token windows, look
   themselves up in it. A row's lookups are summed up before they are dealt.
2. Only rows with a hit explode their token windows, which join the windows by their words, so that a hit is verified.
3. Word positions inside any occurrence are merged into spans: counts, removal of spans, or removal of the document.

Hash set, windows and hit rows are broadcast where their counted bytes fit `common.BROADCAST_BYTES`; beyond that the same joins go by shuffle.

Null text has no words; null items have no windows; items of equal text are each reported. Rows are told apart by their place
in the table (`common.rowed`), so repeated, equal and null ids do no harm. Extra columns pass through.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from . import common
from .common import ROW, ascii_lower, fitting, rowed, staged, text_or_empty

BREAK = r"[\x00-\x2F\x3A-\x60\x7B-\x7F]+"
SPAN = "array<struct<start:int,end:int>>"


def words_of(text: Column) -> Column:
    """The words, by splitting at everything else; the empty piece at either end goes."""
    return F.array_remove(F.split(ascii_lower(text_or_empty(text)), BREAK), "")


def with_words(rows: DataFrame, text: str, *keep: str) -> DataFrame:
    """keep and `words`. The generator keeps the words from being computed again inside every lambda that uses them."""
    return rows.select(*keep, words_of(F.col(text)).alias("_w")).select(*keep, F.inline(F.array(F.struct(F.col("_w").alias("words")))))


def windows_of(benchmark: DataFrame, size: int = 10, item: str = "item_id", text: str = "text") -> DataFrame:
    """(item, n, window): distinct windows of each item, n words each, space-joined."""
    words = benchmark.select(F.col(item).alias("item"), words_of(F.col(text)).alias("words")).where(F.size("words") > 0)
    starts = F.sequence(F.lit(0), F.greatest(F.lit(0), F.size("words") - size))
    at = words.select("item", "words", F.explode(starts).alias("i"))
    return at.select("item", F.least(F.size("words"), F.lit(size)).alias("n"), F.array_join(F.slice("words", F.col("i") + 1, size), " ").alias("window")).distinct()


def run_hash(words: Column, start: Column, n: Column | int) -> Column:
    n = F.lit(n) if isinstance(n, int) else n
    return F.xxhash64(n, F.slice(words, start, n))


def disjoint_runs(c: int) -> Column:
    """Hashes of the runs of c words that begin at every c-th word."""
    starts = F.filter(F.sequence(F.lit(1), F.greatest(F.lit(1), F.size("words")), F.lit(c)), lambda i: i + (c - 1) <= F.size("words"))
    return F.transform(starts, lambda i: run_hash(F.col("words"), i, c))


def hash_set(windows: DataFrame) -> DataFrame:
    """(h): hashes of all runs of (n + 1) // 2 words of the windows (n, window)."""
    cut = windows.select(F.split("window", " ").alias("words"), F.floor((F.col("n") + 1) / 2).cast("int").alias("c"))
    at = cut.select("words", "c", F.explode(F.sequence(F.lit(1), F.size("words") - F.col("c") + 1)).alias("i"))
    return at.select(run_hash(F.col("words"), F.col("i"), F.col("c")).alias("h")).distinct()


def found_in(rows: DataFrame, benchmark: DataFrame, size: int, text: str, item: str, item_text: str) -> tuple[DataFrame, DataFrame]:
    """(ROW, n_words) of every row, and (ROW, spans, items) of the rows that hold a window. rows: with ROW."""
    windows = windows_of(benchmark, size, item, item_text).groupBy("n", "window").agg(F.collect_set("item").alias("held"))
    windows = staged(windows, "windows")
    measured = windows.groupBy("n").agg(F.sum(F.octet_length("window") + 24 * F.size("held") + 64).alias("bytes")).collect()
    lengths = sorted(r["n"] for r in measured)
    words = with_words(rows, text, *ROW)
    if not lengths:
        empty = rows.sparkSession.createDataFrame([], f"{ROW[0]} long, {ROW[1]} long, spans {SPAN}, items array<string>")
        return words.select(*ROW, F.size("words").alias("n_words")), empty
    runs = staged(hash_set(windows), "hash-set")
    # A first entry that is in no hash set keeps rows without runs.
    tries = F.concat(F.array(F.lit(None).cast("long")), *(disjoint_runs(c) for c in sorted({(n + 1) // 2 for n in lengths})))
    each = words.select(*ROW, F.size("words").alias("n_words"), F.explode(tries).alias("h"))
    tried = each.join(fitting(runs.select("h", F.lit(True).alias("hit"))), "h", "left")
    tried = staged(tried.groupBy(*ROW).agg(F.first("n_words").alias("n_words"), F.max("hit").alias("hit")), "tried")
    near = with_words(rows.join(fitting(tried.where("hit").select(*ROW)), ROW, "left_semi"), text, *ROW)
    starts = F.sequence(F.lit(0), F.greatest(F.lit(0), F.size("words") - 1))
    at = near.select(*ROW, F.inline(F.concat(*(token_windows(starts, n) for n in lengths))))
    fits = sum(r["bytes"] for r in measured) <= common.BROADCAST_BYTES
    hits = at.join(F.broadcast(windows) if fits else windows, ["n", "window"])
    per = hits.groupBy(*ROW).agg(F.collect_set(F.struct(F.col("i").alias("start"), (F.col("i") + F.col("n")).alias("end"))).alias("places"), F.collect_set("held").alias("held"))
    return tried.select(*ROW, "n_words"), per.select(*ROW, merged("places").alias("spans"), F.array_sort(F.array_distinct(F.transform(F.flatten("held"), lambda x: x.cast("string")))).alias("items"))


def marked(docs: DataFrame, benchmark: DataFrame, size: int = 10, key: str = "doc_id", text: str = "text", item: str = "item_id", item_text: str = "text") -> DataFrame:
    """(key, n_words, spans, items), one row a row of docs: merged spans (start, end) of hit words, and the items found, sorted
    as strings."""
    rows = rowed(docs.select(F.col(key).alias("_key"), F.col(text).alias("_text")))
    sizes, hits = found_in(rows, benchmark, size, "_text", item, item_text)
    out = rows.select(*ROW, "_key").join(sizes, ROW).join(hits, ROW, "left")
    return out.select(F.col("_key").alias(key), "n_words", F.coalesce("spans", F.array().cast(SPAN)).alias("spans"), F.coalesce("items", F.array().cast("array<string>")).alias("items"))


def token_windows(starts: Column, n: int) -> Column:
    """(i, n, window) of every n consecutive words, i zero-based."""
    fits = F.filter(starts, lambda i: i + n <= F.size("words"))
    return F.transform(fits, lambda i: F.struct(i.alias("i"), F.lit(n).alias("n"), F.array_join(F.slice("words", i + 1, n), " ").alias("window")))


def merged(places: str) -> Column:
    """Overlapping or adjoining spans as one, in order."""
    empty = F.array().cast(SPAN)

    def add(done: Column, x: Column) -> Column:
        last = F.get(done, F.size(done) - 1)
        joins = F.coalesce(x["start"] <= last["end"], F.lit(False))
        wider = F.struct(last["start"].alias("start"), F.greatest(last["end"], x["end"]).alias("end"))
        return F.when(joins, F.concat(F.slice(done, 1, F.greatest(F.lit(0), F.size(done) - 1)), F.array(wider))).otherwise(F.concat(done, F.array(x)))

    return F.aggregate(F.array_sort(places), empty, add)


def n_hit(spans: str = "spans") -> Column:
    return F.aggregate(spans, F.lit(0).cast("long"), lambda n, s: n + s["end"] - s["start"])


def clean_documents(docs: DataFrame, benchmark: DataFrame, size: int = 10, text: str = "text", item: str = "item_id", item_text: str = "text") -> DataFrame:
    """docs without the rows whose text holds a window; rows that only share an id with one of them stay."""
    rows = rowed(docs)
    _, hits = found_in(rows, benchmark, size, text, item, item_text)
    bad = fitting(staged(hits.select(*ROW), "hits"))
    return rows.join(bad, ROW, "left_anti").select(*docs.columns)


def without_spans(docs: DataFrame, benchmark: DataFrame, size: int = 10, text: str = "text", item: str = "item_id", item_text: str = "text") -> DataFrame:
    """docs with the hit spans cut out of the texts: pieces are the words and what follows each, so the rest stays as it is."""
    rows = rowed(docs)
    _, hits = found_in(rows, benchmark, size, text, item, item_text)
    piece = r"([^\x00-\x2F\x3A-\x40\x5B-\x60\x7B-\x7F]+[\x00-\x2F\x3A-\x40\x5B-\x60\x7B-\x7F]*)"
    pieces = F.regexp_extract_all(text, F.lit(piece), 1)
    lead = F.regexp_extract(text, r"^[\x00-\x2F\x3A-\x40\x5B-\x60\x7B-\x7F]*", 0)
    kept = F.filter(pieces, lambda p, i: ~F.exists("__spans", lambda s: (s["start"] <= i) & (i < s["end"])))
    cut = F.when(F.col("__spans").isNull(), F.col(text)).otherwise(F.concat(lead, F.array_join(kept, "")))
    joined = rows.join(hits.select(*ROW, F.col("spans").alias("__spans")), ROW, "left")
    return joined.withColumn(text, cut).select(*docs.columns)
