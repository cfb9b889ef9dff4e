"""Stupid-backoff language-model scores: counted, joined and summed as relations whose rows are packed.

Tokens are words between ASCII white space, A-Z lowered. The count of an n-gram is taken over all documents; orders above one
count only from `cutoff` occurrences (1: all count). A token scores log(count(gram) / count(context)) at the highest order that counts, times
`alpha` for each order passed over; no gram reaches over a document's start.

1. `encoded`: texts become token arrays, some BATCH_TOKENS tokens to a row, dealt once by batch; steps 2 and 4 read that one shuffle.
2. Exploded n-grams: each row sends its distinct n-gram hashes, with their numbers, to hash buckets (one packed row a bucket), so
   even the commonest n-gram is one entry a batch, and no bucket is hot.
3. A bucket holds its part of the count table, joins it to what each batch asked, and answers in the order asked.
4. Answers join their batch, tokens take their counts, and documents their sums.

Hashes stand for n-grams; their bits follow the number of n-grams, so that an n-gram meets another of the same hash with a chance of
2^-SPARE at every size (to 64 bits, which 7 * 10^10 n-grams reach; beyond, the chance grows with them). The number of buckets follows the number of tokens, about BUCKET_GRAMS n-grams to one. Null and empty
texts have no tokens and a null mean. Documents are read by scan, or from a staged table if their order could change when a lost task
runs again; a batch whose answers are for other rows is refused. A batch never splits a document. Rows with equal ids are scored apart. Extra columns are not
read.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
import xxhash
import zstandard
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import WORD, text_or_empty

BATCH_TOKENS, BUCKET_GRAMS, SPARE = 2_000_000, 3_000_000, 28
U = np.uint64
ENCODED = "batch long, n_tokens long, ids binary, known binary, sizes binary, tokens binary, words binary"


def planes(x: np.ndarray) -> bytes:
    """The bytes of x, all first bytes, then all second bytes, and so on: runs of equal bytes compress well."""
    return np.ascontiguousarray(x.view(np.uint8).reshape(len(x), x.itemsize).T).tobytes()


def unplaned(b: bytes, kind) -> np.ndarray:
    size = np.dtype(kind).itemsize
    return np.ascontiguousarray(np.frombuffer(b, np.uint8).reshape(size, -1).T).view(kind).ravel()


def packed(x: np.ndarray) -> bytes:
    return zstandard.compress(planes(x), 1)


def unpacked(b: bytes, kind) -> np.ndarray:
    return unplaned(zstandard.decompress(b), kind)


def encode(ids: list, texts: list, batch: int) -> dict:
    words = [(t or "").encode("utf-8", "replace").lower().split() for t in texts]
    flat = [w for ws in words for w in ws]
    codes, vocabulary = pd.factorize(np.array(flat, dtype=object)) if flat else (np.empty(0, np.int64), [])
    digest = xxhash.xxh64_intdigest
    return {
        "batch": batch,
        "n_tokens": len(flat),
        "ids": np.array([0 if i is None else int(i) for i in ids], np.int64).tobytes(),
        "known": np.array([i is not None for i in ids], np.uint8).tobytes(),
        "sizes": np.array([len(w) for w in words], np.int32).tobytes(),
        "tokens": zstandard.compress(planes(codes.astype(np.int32)), 3),
        "words": np.array([digest(w) for w in vocabulary], U).tobytes(),
    }


def encoded(docs: DataFrame, key: str = "doc_id", text: str = "text", most: int = BATCH_TOKENS) -> DataFrame:
    def run(parts: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        base, n = TaskContext.get().partitionId() << 32, 0
        ids, texts, held = [], [], 0
        for part in parts:
            # Null ids are told by a column of their own: pandas would make a column with nulls one of floats.
            for i, known, t in zip(part["k"], part["known"], part["t"], strict=True):
                ids.append(i if known else None)
                texts.append(t)
                held += len(t or "") // 5 + 1
                if held >= most:
                    yield pd.DataFrame([encode(ids, texts, base + n)])
                    ids, texts, held, n = [], [], 0, n + 1
        if ids:
            yield pd.DataFrame([encode(ids, texts, base + n)])

    k = F.col(key).cast("long")
    return docs.select(F.coalesce(k, F.lit(0)).alias("k"), k.isNotNull().alias("known"), F.col(text).alias("t")).mapInPandas(run, ENCODED)


def grams_of(row: dict, order: int) -> tuple[list[np.ndarray], np.ndarray, np.ndarray]:
    """(hash of the n-gram that ends at each token, by order; place of each token in its document; sizes)."""
    sizes = np.frombuffer(row["sizes"], np.int32)
    words, tokens = np.frombuffer(row["words"], U), unplaned(zstandard.decompress(row["tokens"]), np.int32)
    h = words[tokens] if len(tokens) else np.empty(0, U)
    place = np.arange(len(tokens)) - np.repeat(np.cumsum(sizes) - sizes, sizes)
    out = [h]
    for n in range(2, order + 1):
        longer = np.zeros(len(h), U)
        longer[1:] = (out[-1][:-1] ^ U(n)) * U(0x9E3779B97F4A7C15) + h[1:]
        longer ^= longer >> U(29)
        longer *= U(0xBF58476D1CE4E5B9)
        out.append(longer ^ (longer >> U(32)))
    return out, place, sizes


def asked_of(grams: list[np.ndarray], place: np.ndarray, width: int) -> np.ndarray:
    """The leading bits, width of them, of the n-grams that lie within a document."""
    return np.concatenate([g[place >= n] for n, g in enumerate(grams)]) >> U(64 - width)


def seal(row: dict) -> int:
    """Tells a batch from another of its number, as a task that runs again over rows in another order would make."""
    return int(np.array(xxhash.xxh64_intdigest(row["sizes"] + row["tokens"] + row["words"]), U).view(np.int64))


def requests(rows: DataFrame, order: int, bits: int, width: int) -> DataFrame:
    """(bucket, batch, seal, grams, counts): the distinct n-grams of a batch whose hash begins with the bucket's bits, ascending. All
    columns of rows go in, so that the plan's shuffle is the one that `score` joins to."""

    def run(parts: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for part in parts:
            for row in part.to_dict("records"):
                grams, place, _ = grams_of(row, order)
                each, counts = np.unique(asked_of(grams, place, width), return_counts=True)
                cuts = np.searchsorted(each, np.arange(1 << bits, dtype=U) << U(width - bits)) if bits else np.zeros(1, np.int64)
                ends = np.append(cuts[1:], len(each))
                mark = seal(row)
                out = [(b, row["batch"], mark, packed(np.diff(each[s:e], prepend=U(0))), packed(counts[s:e].astype(np.int32))) for b, (s, e) in enumerate(zip(cuts, ends, strict=True)) if e > s]
                yield pd.DataFrame(out, columns=["bucket", "batch", "seal", "grams", "counts"])

    return rows.mapInPandas(run, "bucket int, batch long, seal long, grams binary, counts binary")


def answers(asked: DataFrame) -> DataFrame:
    """(batch, bucket, seal, totals): the count table's entries for what each batch asked of a bucket, in its order."""

    def run(part: pd.DataFrame) -> pd.DataFrame:
        grams = [np.cumsum(unpacked(b, U), dtype=U) for b in part["grams"]]
        counts = np.concatenate([unpacked(b, np.int32) for b in part["counts"]])
        _, at = np.unique(np.concatenate(grams), return_inverse=True)
        totals = np.bincount(at, weights=counts).astype(np.int64)[at]
        ends = np.cumsum([len(g) for g in grams])
        wide = np.int64 if totals.max(initial=0) >= 1 << 31 else np.int32
        return pd.DataFrame({"batch": part["batch"], "bucket": part["bucket"], "seal": part["seal"], "wide": wide == np.int64, "totals": [packed(totals[e - len(g) : e].astype(wide)) for g, e in zip(grams, ends, strict=True)]})

    return asked.groupBy("bucket").applyInPandas(run, "batch long, bucket int, seal long, wide boolean, totals binary")


def count_table(docs: DataFrame, order: int = 3, key: str = "doc_id", text: str = "text", bucket_grams: int = BUCKET_GRAMS, batch_tokens: int = BATCH_TOKENS) -> DataFrame:
    """(bucket, gram, n): the count table that `score` joins, spelt out: each n-gram's leading hash bits and its number in all documents. An
    n-gram of every order is hashed with its order, so one table holds them all."""
    _, bits, width = sizes_of(docs, order, text, bucket_grams)

    def run(part: pd.DataFrame) -> pd.DataFrame:
        grams = np.concatenate([np.cumsum(unpacked(b, U), dtype=U) for b in part["grams"]])
        each, at = np.unique(grams, return_inverse=True)
        n = np.bincount(at, weights=np.concatenate([unpacked(b, np.int32) for b in part["counts"]])).astype(np.int64)
        return pd.DataFrame({"bucket": part["bucket"].iloc[0], "gram": each.view(np.int64), "n": n})

    return requests(encoded(docs, key, text, batch_tokens), order, bits, width).groupBy("bucket").applyInPandas(run, "bucket int, gram long, n long")


def sizes_of(docs: DataFrame, order: int, text: str, bucket_grams: int) -> tuple[int, int, int]:
    """(tokens, bits of a bucket's number, bits of a hash)."""
    total = int(docs.agg(F.sum(F.regexp_count(text_or_empty(text), F.lit(WORD)))).first()[0] or 0)
    return total, max(0, (total * order // bucket_grams).bit_length()), min(64, (total * order).bit_length() + SPARE)


def scored(row: dict, order: int, alpha: float, cutoff: int, total: int, width: int) -> tuple[np.ndarray, np.ndarray]:
    """(sizes, sums of log scores) of a batch's documents."""
    grams, place, sizes = grams_of(row, order)
    asked, at = np.unique(asked_of(grams, place, width), return_inverse=True)
    pieces, mark = sorted(row["answers"], key=lambda x: x["bucket"]), seal(row)
    totals = np.concatenate([unpacked(x["totals"], np.int64 if x["wide"] else np.int32).astype(np.int64) for x in pieces]) if pieces else np.empty(0, np.int64)
    if len(totals) != len(asked) or any(x["seal"] != mark for x in pieces):
        raise ValueError("the answers are not for this batch: stage documents whose order can change")
    counts, told, start = [], totals[at], 0
    for n, g in enumerate(grams):
        c = np.zeros(len(g), np.int64)
        ok = place >= n
        c[ok] = told[start : start + ok.sum()]
        start += ok.sum()
        counts.append(c)
    score = np.full(len(place), np.nan)
    tried = np.minimum(place, order - 1)
    for n in range(order - 1, -1, -1):
        context = np.full(len(place), total, np.int64)
        if n:
            context[1:] = counts[n - 1][:-1]
        use = np.isnan(score) & (place >= n) & (counts[n] >= (cutoff if n else 1))
        score[use] = np.log(counts[n][use] / context[use]) + (tried[use] - n) * np.log(alpha)
    return sizes, np.array([score[e - s : e].sum() for s, e in zip(sizes, np.cumsum(sizes), strict=True)])


def score(docs: DataFrame, order: int = 3, alpha: float = 0.4, cutoff: int = 1, key: str = "doc_id", text: str = "text", bucket_grams: int = BUCKET_GRAMS, batch_tokens: int = BATCH_TOKENS) -> DataFrame:
    """(key, n_tokens, log_score, mean_log_score), one row a row of docs."""
    total, bits, width = sizes_of(docs, order, text, bucket_grams)
    rows = encoded(docs, key, text, batch_tokens).repartition("batch")
    told = answers(requests(rows, order, bits, width)).groupBy("batch").agg(F.collect_list(F.struct("bucket", "seal", "wide", "totals")).alias("answers"))
    joined = rows.join(told.hint("merge"), "batch", "left")

    def run(parts: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for part in parts:
            for row in part.to_dict("records"):
                row["answers"] = row["answers"] if row["answers"] is not None else []
                sizes, sums = scored(row, order, alpha, cutoff, total, width)
                known = np.frombuffer(row["known"], np.uint8).astype(bool)
                ids = pd.array(np.frombuffer(row["ids"], np.int64).copy(), dtype="Int64")
                ids[~known] = pd.NA
                yield pd.DataFrame({"k": ids, "n": sizes.astype(np.int64), "s": np.where(sizes > 0, sums, 0.0)})

    out = joined.mapInPandas(run, "k long, n long, s double")
    return out.select(F.col("k").alias(key), F.col("n").alias("n_tokens"), F.col("s").alias("log_score"), F.when(F.col("n") > 0, F.col("s") / F.col("n")).alias("mean_log_score"))
