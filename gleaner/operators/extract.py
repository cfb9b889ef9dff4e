"""Extractors behind one interface: documents in, (attrs, doc_id, confidence) out, each tuple from a single document."""

from __future__ import annotations

import re
from collections.abc import Callable, Iterator
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..functions.shared import BROADCAST_ROWS, fitting, staged
from ..functions.tokens import with_tokens

#: The abuse words that trigger the sparse relation.
ABUSE = ("trash", "pathetic", "idiot", "worthless", "disgusting", "stupid", "clown", "scum", "loser", "moron")
#: Words too common to make a query of.
STOPWORDS = frozenset("a an and are as at be by for from has have in is it its of on or that the this to was were will with de la le les der die das und el los las que en un une".split())


class Unsupported(Exception):
    """The extractor does not export patterns."""


class Extractor:
    """extract: one row a tuple and document; a tuple found several times in a document counts once."""

    name = "extractor"
    searchable: tuple[int, ...] = (0, 1)

    def extract(self, docs: DataFrame) -> DataFrame:
        raise NotImplementedError

    def patterns(self) -> list[dict]:
        raise Unsupported(self.name)

    @staticmethod
    def useful(extracted: DataFrame) -> DataFrame:
        return extracted.select("doc_id").distinct()

    @staticmethod
    def tuples(extracted: DataFrame) -> DataFrame:
        """(attrs, support, confidence): distinct tuples with the number of useful documents."""
        return extracted.groupBy("attrs").agg(F.countDistinct("doc_id").alias("support"), F.max("confidence").alias("confidence"))


def tagged(docs: DataFrame) -> DataFrame:
    """(doc_id, toks): documents as tokens, the stage that an extractor's tagger is."""
    return with_tokens(docs, "doc_id")


def fragments(tags: DataFrame, triggers: list[str], side: int = 1) -> DataFrame:
    """(doc_id, before, trigger, after) of each trigger token, before and after the side tokens next to it, nearest last and first."""
    at = F.filter(F.sequence(F.lit(0), F.size("toks") - 1), lambda i: F.get("toks", i).isin(triggers))
    each = tags.where(F.size("toks") > 0).select("doc_id", "toks", F.explode(at).alias("i"))
    i = F.col("i")
    return each.select("doc_id", F.slice("toks", F.greatest(F.lit(1), i + 1 - side), F.least(F.lit(side), i)).alias("before"), F.get("toks", i).alias("trigger"), F.slice("toks", i + 2, side).alias("after"))


def neighbours(docs: DataFrame, triggers: list[str], least: int) -> DataFrame:
    """(doc_id, before, trigger, after): tagged, cut to fragments and matched: both neighbours of at least `least` letters. No shuffle."""
    near = fragments(tagged(docs), triggers).select("doc_id", F.get("before", F.size("before") - 1).alias("before"), "trigger", F.get("after", F.lit(0)).alias("after"))
    return near.where((F.length("before") >= least) & (F.length("after") >= least))


def shaped(rows: DataFrame, *attrs: Column) -> DataFrame:
    return rows.select(F.array(*attrs).alias("attrs"), "doc_id").distinct().withColumn("confidence", F.lit(None).cast("double"))


@dataclass
class CopulaExtractor(Extractor):
    """Dense relation (subject, complement): words of five letters or more on both sides of "is"."""

    name: str = "copula"

    def extract(self, docs: DataFrame) -> DataFrame:
        return shaped(neighbours(docs, ["is"], 5), F.col("before"), F.col("after"))


@dataclass
class TauntExtractor(Extractor):
    """Sparse relation (before, after): neighbours, of three letters or more, of an abuse word."""

    name: str = "taunt"

    def extract(self, docs: DataFrame) -> DataFrame:
        return shaped(neighbours(docs, list(ABUSE), 3), F.col("before"), F.col("after"))


@dataclass
class ScannedExtractor(Extractor):
    """What an extractor gave in a full scan, looked up by document: as each tuple is from a single document, this is what it gives for any of the
    scanned ones, without their texts."""

    inner: Extractor
    relation: DataFrame

    def __post_init__(self) -> None:
        self.name, self.searchable = self.inner.name, self.inner.searchable

    def extract(self, docs: DataFrame) -> DataFrame:
        return self.relation.join(docs.select("doc_id"), "doc_id", "left_semi").select("attrs", "doc_id", "confidence")

    def patterns(self) -> list[dict]:
        return self.inner.patterns()


@dataclass
class LicenseExtractor(Extractor):
    """Sparse relation (line, version) of few tuples: lines that grant or name a licence, and the version they name, null if none."""

    name: str = "license"
    searchable: tuple[int, ...] = (0,)

    def extract(self, docs: DataFrame) -> DataFrame:
        lines = docs.select("doc_id", F.explode(F.split("text", "\n")).alias("line")).select("doc_id", F.lower(F.trim("line")).alias("line"))
        version = F.nullif(F.regexp_extract("line", VERSION, 1), F.lit(""))
        return shaped(lines.where(F.contains("line", F.lit("license")) | F.contains("line", F.lit("copyright"))), F.col("line"), version)


#: A version of a licence; the kinds of contacts and secrets.
VERSION = r"([0-9]+\.[0-9]+|version [0-9]+)"
KINDS = (
    ("mail", r"[A-Za-z0-9._%+-]+@[A-Za-z0-9.-]+\.[A-Za-z]{2,}"),
    ("address", r"[0-9]{1,3}(?:\.[0-9]{1,3}){3}"),
    ("phone", r"\+?[0-9]{1,3}[ -][(]?[0-9]{2,4}[)]?[ -][0-9]{3,4}[ -][0-9]{3,4}"),
    ("card", r"[0-9]{16}"),
    ("secret", r"[0-9a-f]{40}|AKIA[0-9A-Z]{16}"),
)


def found_of(kind: str, pattern: str) -> Column:
    return F.transform(F.regexp_extract_all("text", F.lit(pattern), 0), lambda v: F.struct(F.lit(kind).alias("kind"), v.alias("value")))


@dataclass
class ContactExtractor(Extractor):
    """Sparse relation that words do not predict: (kind, value) of mail and network addresses, phone and card numbers and secrets."""

    name: str = "contact"
    searchable: tuple[int, ...] = (1,)

    def extract(self, docs: DataFrame) -> DataFrame:
        # All kinds in one pass over the texts.
        values = F.flatten(F.array(*(found_of(kind, pattern) for kind, pattern in KINDS)))
        rows = docs.select("doc_id", F.inline(values))
        return shaped(rows, F.col("kind"), F.col("value"))


def pieces(docs: DataFrame) -> DataFrame:
    """(doc_id, toks, gaps): tokens of the lower-cased text, and after each token what stands between it and the next."""
    text = F.lower(F.coalesce("text", F.lit("")))
    both = r"([\p{L}\p{N}]+)([^\p{L}\p{N}]*)"
    rows = docs.select("doc_id", F.regexp_extract_all(text, F.lit(both), 1).alias("t"), F.regexp_extract_all(text, F.lit(both), 2).alias("g"))
    return rows.select("doc_id", F.inline(F.array(F.struct(F.col("t").alias("toks"), F.col("g").alias("gaps")))))


@dataclass
class Wanted:
    """What contexts must have to be made at all; a part that is None asks nothing. first, second, between: sets of values. heavy: rows
    (side and term, weights, one a pattern), with each pattern's confidence, the least similarity that counts and the least
    confidence of a tuple; those that come near them pass, for exact expressions to settle."""

    first: list[str] | None = None
    second: list[str] | None = None
    between: list[str] | None = None
    heavy: tuple[list[tuple[str, list[float]]], list[float], float, float] | None = None


#: Pairs that a worker handles at a time; what its sums may differ from the exact ones by.
PAIRS, ROUNDING = 1 << 16, 1e-9


def paired(batch: pa.RecordBatch, gap: int, least: int, side: int, wanted: Wanted) -> Iterator[pa.RecordBatch]:
    """The contexts of a batch (doc_id, toks) or (doc_id, toks, gaps); all tokens are one array, pairs are places in it."""
    toks, sizes = batch.column(1).flatten(), batch.column(1).value_lengths().to_numpy()
    gaps = batch.column(2).flatten() if batch.num_columns > 2 else None
    ends = np.cumsum(sizes, dtype=np.int64)
    doc = np.repeat(np.arange(len(sizes)), sizes)
    start, end = np.repeat(ends - sizes, sizes), np.repeat(ends, sizes)
    long = pc.utf8_length(toks).to_numpy() >= least
    inside = lambda values: pc.is_in(toks, value_set=pa.array(values, pa.string())).to_numpy(zero_copy_only=False)
    one = long if wanted.first is None else long & inside(wanted.first)
    two = long if wanted.second is None else long & inside(wanted.second)
    i = np.repeat(np.flatnonzero(one), gap)
    j = i + np.tile(np.arange(2, gap + 2), len(i) // gap)
    ok = j < end[i]
    i, j = i[ok], j[ok]
    ok = two[j]
    i, j = i[ok], j[ok]
    weigh = weighed(toks, wanted) if wanted.heavy is not None else None
    for at in range(0, len(i), PAIRS):
        x, y = i[at : at + PAIRS], j[at : at + PAIRS]
        if weigh is not None:
            near = weigh(x, y, start[x], end[x], gap, side)
            x, y = x[near], y[near]
        if gaps is not None:
            # The string between: a gap, then a token and its gap for each place before y.
            parts = [gaps.take(x)]
            for d in range(1, gap + 1):
                some, place = x + d < y, np.where(x + d < y, x + d, x)
                parts += [pc.if_else(pa.array(some), z.take(place), "") for z in (toks, gaps)]
            between = pc.binary_join_element_wise(*parts, "")
            if wanted.between is not None:
                near = pc.is_in(between, value_set=pa.array(wanted.between, pa.string())).to_numpy(zero_copy_only=False)
                x, y, between = x[near], y[near], between.filter(pa.array(near))
        if not len(x):
            continue
        out = {"doc_id": batch.column(0).take(doc[x]), "a": toks.take(x), "b": toks.take(y)}
        for name, low, high in (("left", np.maximum(start[x], x - side), x), ("middle", x + 1, y), ("right", y + 1, np.minimum(end[x], y + 1 + side))):
            n = high - low
            to = np.r_[0, np.cumsum(n)]
            places = np.repeat(low - to[:-1], n) + np.arange(to[-1])
            out[name] = pa.ListArray.from_arrays(pa.array(to, pa.int32()), toks.take(places))
        if gaps is not None:
            some = pa.array(x > start[x])
            before, after = np.maximum(x - 1, 0), np.minimum(y + 1, len(toks) - 1)
            out["before"] = pc.if_else(some, pc.binary_join_element_wise(toks.take(before), gaps.take(before), ""), "")
            out["between"] = between
            out["after"] = pc.binary_join_element_wise(gaps.take(y), pc.if_else(pa.array(y + 1 < end[x]), toks.take(after), ""), "")
        yield pa.RecordBatch.from_pydict(out)


def weighed(toks: pa.Array, wanted: Wanted) -> Callable[..., np.ndarray]:
    """Which pairs may be a tuple by wanted.heavy: a pattern's weights are summed over the distinct terms of each side."""
    rows, confidence, similarity, threshold = wanted.heavy
    words = sorted({term[2:] for term, _ in rows})
    table = {k: np.zeros((len(words) + 1, len(confidence))) for k in "lmr"}
    for term, weights in rows:
        table[term[0]][words.index(term[2:])] = weights
    most = {k: t.max(axis=1, initial=0.0) for k, t in table.items()}
    none = len(words)
    codes = pc.fill_null(pc.index_in(toks, value_set=pa.array(words, pa.string())), none).to_numpy()

    def weigh(x: np.ndarray, y: np.ndarray, start: np.ndarray, end: np.ndarray, gap: int, side: int) -> np.ndarray:
        held = []
        for k, places in (("l", [(x - d, x - d >= start) for d in range(1, side + 1)]), ("m", [(x + d, x + d < y) for d in range(1, gap + 1)]), ("r", [(y + d, y + d < end) for d in range(1, side + 1)])):
            before = []
            for place, inside in places:
                code = np.where(inside, codes[np.where(inside, place, 0)], none)
                for c in before:
                    code = np.where(code == c, none, code)
                before.append(code)
            held += [(k, c) for c in before]
        near = np.flatnonzero(sum(most[k][c] for k, c in held) >= similarity - ROUNDING)
        like = np.minimum(1.0, sum(table[k][c[near]] for k, c in held))
        miss = np.where(like >= similarity - ROUNDING, 1 - np.array(confidence) * like, 1.0).prod(axis=1)
        return near[1 - miss >= threshold - ROUNDING]

    return weigh


def contexts(docs: DataFrame, gap: int = 2, least: int = 5, side: int = 2, wanted: Wanted | None = None, texts: bool = True) -> DataFrame:
    """(doc_id, a, b, left, middle, right, before, between, after): pairs of words of `least` letters or more with 1 to gap tokens between
    them. left, middle and right are tokens; before, between and after, made only with `texts`, the text itself, punctuation and blanks
    included, before and after from one token further on each side. wanted: which contexts are made."""
    rows, ask = pieces(docs) if texts else with_tokens(docs, "doc_id"), wanted or Wanted()
    kind = docs.schema["doc_id"].dataType.simpleString()
    made = f"doc_id {kind}, a string, b string, left array<string>, middle array<string>, right array<string>"

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            yield from paired(batch, gap, least, side, ask)

    return rows.mapInArrow(run, made + ", before string, between string, after string" * texts)


def few(rows: DataFrame, column: str) -> list[str] | None:
    """The column's distinct values where they fit a broadcast, for a Wanted; None for more."""
    found = [r[0] for r in rows.select(column).distinct().limit(BROADCAST_ROWS + 1).collect()]
    return found if len(found) <= BROADCAST_ROWS else None


def shared_start(one: Column, other: Column) -> Column:
    """The longest start that two strings share. Of the least and the greatest of many strings, it is that of all."""
    n = F.size(F.filter(F.sequence(F.lit(1), F.greatest(F.lit(1), F.least(F.length(one), F.length(other)))), lambda k: (F.substr(one, F.lit(1), k) == F.substr(other, F.lit(1), k)) & (k <= F.length(one)) & (k <= F.length(other))))
    return F.substr(one, F.lit(1), n)


@dataclass
class ExactContextExtractor(Extractor):
    """Bootstrapping with exact strings: known tuples give occurrences; those with the same string between the attributes, from at least
    `support` tuples, become a pattern (before, between, after), whose outer strings are what all of them share next to the
    attributes; patterns give tuples. `train` fixes the patterns; `extract` only applies them. Known tuples stay a table between rounds."""

    seeds: list[tuple[str, str]] = field(default_factory=list)
    support: int = 2
    rounds: int = 2
    most: int = 50
    name: str = "exact_context"
    learned: list[dict] = field(default_factory=list)

    def train(self, docs: DataFrame) -> ExactContextExtractor:
        spark = docs.sparkSession
        known = spark.createDataFrame(self.seeds, "a string, b string").distinct()
        for i in range(self.rounds):
            pairs = contexts(docs, wanted=Wanted(few(known, "a"), few(known, "b"))).select("a", "b", "before", "between", "after")
            held = pairs.join(fitting(known), ["a", "b"])
            ends = [f(c).alias(f"{n}_{c}") for c in ("start", "after") for n, f in (("least", F.min), ("most", F.max))]
            met = held.withColumn("start", F.reverse("before")).groupBy("between").agg(F.countDistinct("a", "b").alias("support"), *ends)
            sides = met.select(
                "between",
                "support",
                F.reverse(shared_start(F.col("least_start"), F.col("most_start"))).alias("before"),
                shared_start(F.col("least_after"), F.col("most_after")).alias("after"),
                (F.col("least_start") == F.col("most_start")).alias("whole_before"),
                (F.col("least_after") == F.col("most_after")).alias("whole_after"),
            )
            best = sides.where(F.col("support") >= self.support).orderBy(F.desc("support"), "between").limit(self.most).collect()
            self.learned = [r.asDict() for r in best]
            # What the last patterns match would serve a further round alone.
            if not self.learned or i + 1 == self.rounds:
                break
            known = staged(self.fitted(self.between(docs)).select("a", "b").distinct(), "known")
        return self

    def between(self, docs: DataFrame) -> DataFrame:
        """The contexts whose text between is a pattern's."""
        return contexts(docs, wanted=Wanted(between=sorted({p["between"] for p in self.learned})))

    def fitted(self, pairs: DataFrame) -> DataFrame:
        """The contexts that are of a pattern, looked up by the text between."""
        rows = [(p["between"], p["before"], p["after"]) for p in self.learned]
        asked = F.broadcast(pairs.sparkSession.createDataFrame(rows, "_between string, _before string, _after string"))
        same = (F.col("between") == F.col("_between")) & F.endswith(F.col("before"), F.col("_before")) & F.startswith(F.col("after"), F.col("_after"))
        return pairs.join(asked, same, "left_semi")

    def extract(self, docs: DataFrame) -> DataFrame:
        return shaped(self.fitted(self.between(docs)), F.col("a"), F.col("b"))

    def patterns(self) -> list[dict]:
        """Literal parts in order, punctuation kept, but for words of which occurrences share a part only, as an index holds whole words; those that
        are empty or all blanks say nothing."""
        out = []
        for p in self.learned:
            before = p["before"] if p["whole_before"] else re.sub(r"^[^\W_]+", "", p["before"])
            after = p["after"] if p["whole_after"] else re.sub(r"[^\W_]+$", "", p["after"])
            out.append({"phrases": [x for x in (before, p["between"], after) if x.strip()], "terms": [], "score": float(p["support"])})
        return out


def cosine(x: dict[str, float], y: dict[str, float]) -> float:
    dot = sum(w * y.get(t, 0.0) for t, w in x.items())
    size = (sum(w * w for w in x.values()) * sum(w * w for w in y.values())) ** 0.5
    return dot / size if size else 0.0


def clustered(vectors: list[tuple[dict[str, float], int]], least: float) -> list[tuple[dict[str, float], int]]:
    """Vectors (terms, support), best supported first, each added to the most similar cluster if that is at least so similar, else one of its own;
    a cluster's terms are the sums of its members'."""
    out: list[tuple[dict[str, float], int]] = []
    for terms, support in vectors:
        like, at = max(((cosine(terms, c), -i) for i, (c, _) in enumerate(out)), default=(0.0, 0))
        if out and like >= least:
            kept, n = out[-at]
            out[-at] = ({t: kept.get(t, 0.0) + terms.get(t, 0.0) for t in kept | terms}, n + support)
        else:
            out.append((dict(terms), support))
    return out


@dataclass
class VectorContextExtractor(Extractor):
    """Bootstrapping with term vectors: contexts of known tuples, summed by middle term, are clustered by cosine; a cluster's heaviest
    terms are a pattern, unordered. Its confidence is the share of its matches that agree with known tuples; a tuple's is
    1 - prod(1 - confidence * similarity)."""

    seeds: list[tuple[str, str]] = field(default_factory=list)
    rounds: int = 1
    most: int = 50
    top_terms: int = 8
    likeness_of_clusters: float = 0.6
    similarity: float = 0.4
    threshold: float = 0.5
    name: str = "vector_context"
    learned: list[dict] = field(default_factory=list)

    def candidates(self, docs: DataFrame, wanted: Wanted | None = None) -> DataFrame:
        rows = contexts(docs, wanted=wanted, texts=False)
        sides = F.array_distinct(F.concat(F.transform("left", lambda t: F.concat(F.lit("l:"), t)), F.transform("middle", lambda t: F.concat(F.lit("m:"), t)), F.transform("right", lambda t: F.concat(F.lit("r:"), t))))
        # The generator keeps filters above from computing the terms once for each of their uses.
        return rows.select(F.inline(F.array(F.struct("doc_id", "a", "b", sides.alias("terms")))))

    @staticmethod
    def likeness(terms: str, weights: dict[str, float]) -> Column:
        """Sum of the pattern's weights that the context holds, 1 at most; a pattern's heaviest term weighs 1."""
        return F.least(F.lit(1.0), sum((F.when(F.array_contains(terms, t), F.lit(w)).otherwise(0.0) for t, w in weights.items()), F.lit(0.0)))

    def train(self, docs: DataFrame) -> VectorContextExtractor:
        spark = docs.sparkSession
        known = spark.createDataFrame(self.seeds, "a string, b string")
        for i in range(self.rounds):
            # Every use of a round, known tuples and those of which only the first attribute is, is of known first attributes.
            pairs = self.candidates(docs, Wanted(first=few(known, "a")))
            near = staged(pairs.join(fitting(known.select("a").distinct()), "a", "left_semi"), "vectors")
            held = staged(near.join(known.distinct(), ["a", "b"]).select("a", "b", "terms"), "known")
            keyed = held.select("a", "b", "terms", F.explode(F.filter("terms", lambda t: t.startswith("m:"))).alias("key"))
            heads = keyed.groupBy("key").agg(F.countDistinct("a", "b").alias("n")).where("n >= 2").orderBy(F.desc("n"), "key").limit(self.most).collect()
            counts = keyed.where(F.col("key").isin([h["key"] for h in heads])).select("key", F.explode("terms").alias("term")).groupBy("key", "term").agg(F.count("*").alias("c")).where("c >= 2")
            # The heaviest terms of each key are cut in Spark, so what comes to the driver is bounded by most and top_terms.
            place = F.row_number().over(Window.partitionBy("key").orderBy(F.desc("c"), "term"))
            found: dict[str, dict[str, float]] = {}
            for r in counts.withColumn("n", place).where(F.col("n") <= self.top_terms).orderBy("key", "n").collect():
                found.setdefault(r["key"], {})[r["term"]] = float(r["c"])
            groups = clustered([(found[h["key"]], h["n"]) for h in heads if h["key"] in found], self.likeness_of_clusters)
            fresh = []
            for terms, support in groups:
                top = sorted(terms.items(), key=lambda x: (-x[1], x[0]))[: self.top_terms]
                fresh.append({"terms": {t: c / top[0][1] for t, c in top}, "support": support, "confidence": 1.0})
            if not fresh:
                break
            self.learned = fresh
            # A match agrees if it is known, and disagrees if only its first attribute is.
            judged = near.join(known.distinct().withColumn("yes", F.lit(1)), ["a", "b"], "left")
            counts = [F.sum(F.when(self.likeness("terms", p["terms"]) >= self.similarity, F.coalesce("yes", F.lit(0)))).alias(f"p{i}") for i, p in enumerate(self.learned)]
            alls = [F.sum((self.likeness("terms", p["terms"]) >= self.similarity).cast("int")).alias(f"n{i}") for i, p in enumerate(self.learned)]
            row = judged.agg(*counts, *alls).first()
            for j, p in enumerate(self.learned):
                p["confidence"] = (row[f"p{j}"] or 0) / row[f"n{j}"] if row[f"n{j}"] else 0.0
            if i + 1 < self.rounds:
                known = staged(self.extract_pairs(self.candidates(docs, self.heavy())).select("a", "b").distinct(), "known")
        return self

    def heavy(self) -> Wanted:
        """The contexts that come near a tuple's least confidence; all, where none is asked."""
        if min(self.similarity, self.threshold) <= ROUNDING:
            return Wanted()
        terms = sorted({t for p in self.learned for t in p["terms"]})
        weights = [(t, [p["terms"].get(t, 0.0) for p in self.learned]) for t in terms]
        return Wanted(heavy=(weights, [p["confidence"] for p in self.learned], self.similarity, self.threshold))

    def extract_pairs(self, pairs: DataFrame) -> DataFrame:
        miss = F.lit(1.0)
        for p in self.learned:
            like = self.likeness("terms", p["terms"])
            miss = miss * F.when(like >= self.similarity, 1 - F.lit(p["confidence"]) * like).otherwise(1.0)
        return pairs.select(F.inline(F.array(F.struct(*pairs.columns, (1 - miss).alias("confidence"))))).where(F.col("confidence") >= self.threshold)

    def extract(self, docs: DataFrame) -> DataFrame:
        rows = self.extract_pairs(self.candidates(docs, self.heavy()))
        return rows.groupBy(F.array("a", "b").alias("attrs"), "doc_id").agg(F.max("confidence").alias("confidence"))

    def patterns(self) -> list[dict]:
        return [{"phrases": [], "terms": sorted({t[2:] for t in p["terms"] if t[2:] not in STOPWORDS}), "score": p["confidence"]} for p in self.learned]
