"""Query learners: relevance weights, induced rules, linear-margin rules and their round-robin merge.

Each returns (qid, rank, terms, phrases, score, origin). Term statistics, first gains and what given rules cover are aggregations over the
examples, of any number; only the rule learner works on the sample's terms on the driver, at most MAX_EXAMPLES documents, a bound that
the sample budget keeps.
"""

from __future__ import annotations

import hashlib
from collections import Counter
from concurrent.futures import ThreadPoolExecutor
from math import lgamma, log, log2

import numpy as np
import pyarrow.compute as pc
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions.shared import fitting, staged

MAX_EXAMPLES, MAX_WORDS = 50_000, 1 << 18
TOO_MANY = f"rules are learned from at most {MAX_EXAMPLES} examples; lower the sample budget"
#: Samples that are learned from side by side have their examples on the driver one at a time, in one thread, whose memory the next one takes.
ON_DRIVER = ThreadPoolExecutor(1)
RANKED = "qid int, rank int, terms array<string>, phrases array<string>, score double, origin string"


def term_stats(examples: DataFrame) -> DataFrame:
    """(term, n, r, n_docs, n_useful)."""
    totals = examples.agg(F.count("*").alias("n_docs"), F.coalesce(F.sum("label"), F.lit(0)).alias("n_useful"))
    each = examples.select("label", F.explode("terms").alias("term")).groupBy("term").agg(F.count("*").alias("n"), F.sum("label").alias("r"))
    return each.crossJoin(F.broadcast(totals))


def term_weights(examples: DataFrame) -> DataFrame:
    """(term, n, r, weight, selection): smoothed log odds ratio of a term among useful documents, and r times it."""
    x = term_stats(examples)
    r, n, N, R = F.col("r"), F.col("n"), F.col("n_docs"), F.col("n_useful")
    useful = (r + 0.5) / (R - r + 0.5)
    others = (n - r + 0.5) / (N - n - R + r + 0.5)
    return x.withColumn("weight", F.log(useful / others)).withColumn("selection", r * F.col("weight")).select("term", "n", "r", "weight", "selection")


def relevance_weight(examples: DataFrame, k: int | None = None, phrases: bool = False) -> DataFrame:
    """One-word queries by positive selection weight, ties by term. k bounds the list and the sort; without it the budget decides. phrases: the
    features are phrases (as `features.bigrams` makes them) and are asked as such."""
    best = term_weights(examples).where("selection > 0")
    best = best.orderBy(F.desc("selection"), "term").limit(k) if k else best
    rank = F.row_number().over(Window.orderBy(F.desc("selection"), "term")).cast("int")
    none = F.array().cast("array<string>")
    return best.select(rank.alias("qid"), rank.alias("rank"), (none if phrases else F.array("term")).alias("terms"), (F.array("term") if phrases else none).alias("phrases"), F.col("selection").alias("score"), F.lit("relevance_weight").alias("origin"))


def collected(examples: DataFrame) -> list[tuple[int, int, frozenset]]:
    rows = examples.select("doc_id", "label", "terms").limit(MAX_EXAMPLES + 1).collect()
    if len(rows) > MAX_EXAMPLES:
        raise ValueError(TOO_MANY)
    order = sorted(rows, key=lambda r: hashlib.md5(f"rules|{r['doc_id']}".encode()).hexdigest())
    return [(r["doc_id"], r["label"], frozenset(r["terms"])) for r in order]


def gain(p1: int, n1: int, p0: int, n0: int) -> float:
    return p1 * (log2(p1 / (p1 + n1)) - log2(p0 / (p0 + n0))) if p1 else 0.0


def gains(held: list, rule: list[str]) -> dict[str, float]:
    """The information gain of adding each word, of the positives among held, to the rule that covers held."""
    p0 = sum(y for _, y, _ in held)
    n0 = len(held) - p0
    pos, neg = Counter(), Counter()
    for _, y, t in held:
        (pos if y else neg).update(t)
    return {w: gain(p, neg[w], p0, n0) for w, p in pos.items() if w not in rule}


def first_gains(examples: DataFrame) -> DataFrame:
    """(term, p, n, gain): what `gains` gives for the empty rule, with the positives and negatives that hold the word, over any number of examples."""
    x = term_stats(examples).where("r > 0")
    share, all_ = F.col("r") / F.col("n"), F.col("n_useful") / F.col("n_docs")
    return x.select("term", F.col("r").alias("p"), (F.col("n") - F.col("r")).alias("n"), (F.col("r") * (F.log2(share) - F.log2(all_))).alias("gain"))


def covered(rows: list, rule: list[str]) -> tuple[int, int]:
    """(positives, negatives) that hold all words of the rule."""
    hit = [y for _, y, t in rows if all(w in t for w in rule)]
    return sum(hit), len(hit) - sum(hit)


class Coded:
    """Examples with their words as numbers, so that counts are array sums; what a rule covers is a mask over the rows, kept once found."""

    def __init__(self, label: np.ndarray, words: list[str], row: np.ndarray, word: np.ndarray) -> None:
        """label: a bool a row; words in order; row and word: which row holds which word, each pair once."""
        self.size, self.label, self.words, self.row, self.word = len(label), label, words, row, word
        by = np.argsort(self.word, kind="stable")
        ends = np.cumsum(np.bincount(self.word, minlength=len(self.words)))
        self.at, self.by, self.ends, self.masks = {w: i for i, w in enumerate(words)}, self.row[by], ends, {}

    @staticmethod
    def of(rows: list) -> Coded:
        words = sorted({w for _, _, t in rows for w in t})
        at = {w: i for i, w in enumerate(words)}
        row = np.repeat(np.arange(len(rows), dtype=np.int32), [len(t) for _, _, t in rows])
        word = np.fromiter((at[w] for _, _, t in rows for w in t), dtype=np.int32, count=len(row))
        return Coded(np.array([bool(y) for _, y, _ in rows], dtype=bool), words, row, word)

    @staticmethod
    def collected(examples: DataFrame) -> Coded:
        """What `of` gives for `collected`; on the driver words are texts of an array and then numbers, never objects one an occurrence."""
        table = examples.select("doc_id", "label", "terms").limit(MAX_EXAMPLES + 1).toArrow().combine_chunks()
        if table.num_rows > MAX_EXAMPLES:
            raise ValueError(TOO_MANY)
        lists = table["terms"].combine_chunks()
        terms = pc.dictionary_encode(lists.flatten())
        sizes = lists.value_lengths().to_numpy()
        label = table["label"].to_numpy().astype(bool)
        ids = table["doc_id"].to_pylist()
        del table, lists
        order = sorted(range(len(ids)), key=lambda i: hashlib.md5(f"rules|{ids[i]}".encode()).hexdigest())
        # The place of each row in MD5 order, of each word in the sorted words.
        place = np.empty(len(ids), np.int64)
        place[order] = np.arange(len(ids))
        found = terms.dictionary.to_pylist()
        words = sorted(found)
        at = {w: i for i, w in enumerate(words)}
        code = np.array([at[w] for w in found], np.int64)
        pairs = np.unique(np.repeat(place, sizes) * max(1, len(words)) + code[terms.indices.to_numpy()])
        row, word = np.divmod(pairs, max(1, len(words)))
        return Coded(label[order], words, row.astype(np.int32), word.astype(np.int32))

    def mask(self, rule: list[str]) -> np.ndarray:
        """The rows that hold all words of the rule."""
        key = tuple(rule)
        if key not in self.masks:
            out = np.ones(self.size, dtype=bool)
            for w in rule:
                one, i = np.zeros(self.size, dtype=bool), self.at[w]
                one[self.by[self.ends[i - 1] if i else 0 : self.ends[i]]] = True
                out &= one
            self.masks[key] = out
        return self.masks[key]

    def any(self, rules: list[list[str]]) -> np.ndarray:
        out = np.zeros(self.size, dtype=bool)
        for rule in rules:
            out |= self.mask(rule)
        return out

    def covered(self, held: np.ndarray, rule: list[str]) -> tuple[int, int]:
        """What `covered` gives for the rows held."""
        hit = held & self.mask(rule)
        p = int((hit & self.label).sum())
        return p, int(hit.sum()) - p

    def best(self, held: np.ndarray, rule: list[str]) -> tuple[float, str] | None:
        """(-gain, word) of the word with the largest gain by `gains`, ties by word: sums find the words at the top, `gain` settles them."""
        near = held[self.row]
        word, useful = self.word[near], self.label[self.row[near]]
        pos = np.bincount(word[useful], minlength=len(self.words))
        neg = np.bincount(word[~useful], minlength=len(self.words))
        some = pos > 0
        some[[self.at[w] for w in rule]] = False
        some = np.flatnonzero(some)
        if not len(some):
            return None
        p0 = int((held & self.label).sum())
        n0 = int(held.sum()) - p0
        p, n = pos[some], neg[some]
        about = p * (np.log2(p / (p + n)) - log2(p0 / (p0 + n0)))
        return min((-gain(int(pos[i]), int(neg[i]), p0, n0), self.words[i]) for i in some[about >= about.max() - 1e-6].tolist())

    def description_length(self, rules: list[list[str]]) -> float:
        hit = self.any(rules)
        return described(self.size, rules, len(self.words), int(hit.sum()), int((hit & ~self.label).sum()), int((~hit & self.label).sum()))


def grown(rows: Coded, held: np.ndarray, max_terms: int, start: list[str] | None = None) -> list[str]:
    """Adds the word of the largest information gain until no negative is covered, none gains, or the rule is full."""
    rule = list(start or [])
    held = held & rows.mask(rule)
    while len(rule) < max_terms and (held & ~rows.label).any() and (held & rows.label).any():
        best = rows.best(held, rule)
        if best is None or best[0] >= 0:
            break
        rule.append(best[1])
        held = held & rows.mask(best[1:])
    return rule


def pruned(rows: Coded, held: np.ndarray, rule: list[str]) -> list[str]:
    """The shortest prefix of the rule with the best (p - n) / (p + n) on held-back rows."""
    value = lambda k: (p - n) / (p + n) if (p := (c := rows.covered(held, rule[:k]))[0]) + (n := c[1]) else -1.0
    return rule[: max(range(1, len(rule) + 1), key=lambda k: (value(k), -k))] if rule else rule


def split(rows: Coded, held: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Masks of the rows held: two of three to grow on, the third to prune on, class by class, in MD5 order."""
    hold = np.zeros(rows.size, dtype=bool)
    for kind in (rows.label, ~rows.label):
        hold[np.flatnonzero(held & kind)[2::3]] = True
    return held & ~hold, hold


def log2_choose(n: int, k: int) -> float:
    return (lgamma(n + 1) - lgamma(k + 1) - lgamma(n - k + 1)) / log(2) if 0 <= k <= n else 0.0


def description_length(rows: list, rules: list[list[str]], words: int) -> float:
    """Bits that tell the rules (each word among `words`, half of that as their order in a rule is free) and the examples that they get
    wrong: which of the covered are negative, which of the others positive."""
    hit = [any(all(w in t for w in r) for r in rules) for _, _, t in rows]
    inside = sum(hit)
    wrong = sum(1 for (_, y, _), h in zip(rows, hit, strict=True) if h and not y)
    missed = sum(1 for (_, y, _), h in zip(rows, hit, strict=True) if not h and y)
    return described(len(rows), rules, words, inside, wrong, missed)


def described(size: int, rules: list[list[str]], words: int, inside: int, wrong: int, missed: int) -> float:
    """The bits, from the numbers of examples, of those covered and of those wrong inside and missed outside."""
    theory = sum(0.5 * (len(r) * log2(max(2, words)) + log2(len(r) + 1)) for r in rules)
    return theory + log2_choose(inside, wrong) + log2_choose(size - inside, missed) + log2(inside + 1) + log2(size - inside + 1)


#: Rules are added until the description is so many bits longer than the shortest one met.
SLACK = 64.0


def induced(rows: list | Coded, max_terms: int = 4, max_rules: int = 60, min_cover: int = 2, passes: int = 2) -> list[list[str]]:
    """Separate and conquer: rules grown and pruned on what earlier rules leave, until one errs on over half of the held-back rows or the
    description grows SLACK bits over the shortest; then passes that try for each rule a fresh and a revised one; then rules whose
    loss shortens the description go."""
    coded = rows if isinstance(rows, Coded) else Coded.of(rows)
    rules, left = [], np.ones(coded.size, dtype=bool)
    shortest = coded.description_length([])
    while len(rules) < max_rules and (left & coded.label).sum() >= min_cover:
        grow, hold = split(coded, left)
        rule = pruned(coded, hold, grown(coded, grow, max_terms))
        if not rule:
            break
        p, n = coded.covered(hold, rule)
        if n > p:
            break
        q, m = coded.covered(left, rule)
        if q < min_cover or q <= m:
            break
        length = coded.description_length([*rules, rule])
        if length > shortest + SLACK:
            break
        shortest = min(shortest, length)
        rules.append(rule)
        left = left & ~coded.mask(rule)
    for _ in range(passes):
        for i, rule in enumerate(rules):
            others = rules[:i] + rules[i + 1 :]
            grow, hold = split(coded, ~coded.any(others))
            # A fresh rule from nothing, and the rule itself grown on.
            tried = [rule, pruned(coded, hold, grown(coded, grow, max_terms)), pruned(coded, hold, grown(coded, grow, max_terms, rule))]
            rules[i] = min((r for r in tried if r), key=lambda r: coded.description_length([*others, r]))
    for i in range(len(rules) - 1, -1, -1):
        fewer = rules[:i] + rules[i + 1 :]
        if fewer and coded.description_length(fewer) < coded.description_length(rules):
            rules = fewer
    return [list(r) for r in dict.fromkeys(tuple(sorted(r)) for r in rules)]


def rule_stats(rows: list, rules: list[list[str]]) -> list[tuple[list[str], int, int]]:
    """(rule, positives, negatives) that each rule covers."""
    return [(r, *covered(rows, r)) for r in rules]


def rule_hits(examples: DataFrame, rules: list[list[str]]) -> DataFrame:
    """(row, label, place) of each example that holds all words of the rule at that place; a rule without words covers all."""
    words = [(w, i, max(1, len(set(r)))) for i, r in enumerate(rules) for w in set(r) or {""}]
    wanted = examples.sparkSession.createDataFrame(words, "term string, place int, size int")
    # No token is empty, so this one stands for the example itself. The rows' numbers are settled by writing them.
    each = examples.withColumn("row", F.monotonically_increasing_id()).select("row", "label", F.explode(F.concat(F.array(F.lit("")), "terms")).alias("term"))
    met = staged(each.join(fitting(wanted, len(words)), "term").select("row", "label", "place", "size"), "met")
    return met.groupBy("row", "label", "place").agg(F.count("*").alias("held"), F.first("size").alias("size")).where("held = size").select("row", "label", "place")


def rule_counts(examples: DataFrame, rules: list[list[str]]) -> list[tuple[list[str], int, int]]:
    """What `rule_stats` gives, over any number of examples."""
    found = rule_hits(examples, rules).groupBy("place").agg(F.sum("label").alias("p"), F.count("*").alias("all")).collect()
    by = {r["place"]: (r["p"], r["all"] - r["p"]) for r in found}
    return [(r, *by.get(i, (0, 0))) for i, r in enumerate(rules)]


def ranked_rules(spark, stats: list[tuple[list[str], int, int]], origin: str) -> DataFrame:
    """Rules (rule, positives, negatives) by the share of positives among the examples they match, then positives, then text."""
    scored = [(-(p / (p + n)), -p, sorted(rule)) for rule, p, n in stats if p]
    out = [(i, i, r, [], -s, origin) for i, (s, _, r) in enumerate(sorted(scored), 1)]
    return spark.createDataFrame(out, RANKED)


def induced_stats(examples: DataFrame, knobs: dict) -> list[tuple[list[str], int, int]]:
    """(rule, positives, negatives) of the rules of examples; none where all are of one kind."""
    rows = Coded.collected(examples)
    if not rows.label.any() or rows.label.all():
        return []
    every = np.ones(rows.size, dtype=bool)
    return [(r, *rows.covered(every, r)) for r in induced(rows, **knobs)]


def rule_induction(examples: DataFrame, **knobs) -> DataFrame:
    return ranked_rules(examples.sparkSession, ON_DRIVER.submit(induced_stats, examples, knobs).result(), "rule_induction")


def minimal_sets(weights: list[tuple[str, float]], bias: float, max_terms: int = 4, most: int = 200, guard: float = 0.0) -> list[list[str]]:
    """Minimal word sets whose weights alone lift the decision over zero. guard is added to the bias."""
    ws = sorted(weights, key=lambda x: (-x[1], x[0]))
    base, out = bias + guard, []
    if base > 0:
        return []

    def walk(start: int, held: list[int], total: float) -> None:
        for i in range(start, len(ws)):
            if len(out) >= most or total + ws[i][1] * (max_terms - len(held)) <= 0:
                return
            s = total + ws[i][1]
            if s > 0:
                # The last weight is the smallest, so without it the sum is not enough: the set is minimal.
                out.append([ws[j][0] for j in [*held, i]])
            elif len(held) + 1 < max_terms:
                walk(i + 1, [*held, i], s)

    walk(0, [], base)
    return out


def linear_margin(examples: DataFrame, max_terms: int = 4, max_rules: int = 200, max_candidates: int = 50, guard: str = "absent", iterations: int = 60, ridge: float = 0.01) -> tuple[DataFrame, str]:
    """(queries, status) from a linear separator over binary words. Give it pruned, line-context examples."""
    from pyspark.ml.classification import LinearSVC
    from pyspark.ml.feature import CountVectorizer

    spark = examples.sparkSession
    nothing = spark.createDataFrame([], RANKED)
    kinds = {r[0] for r in examples.select("label").distinct().collect()}
    if kinds != {0, 1} or examples.where(F.size("terms") > 0).isEmpty():
        return nothing, "degenerate"
    data = examples.select(F.col("label").cast("double").alias("label"), F.array_sort("terms").alias("terms"))
    vocabulary = examples.select(F.explode("terms").alias("t")).distinct().limit(MAX_WORDS + 1).count()
    if vocabulary > MAX_WORDS:
        raise ValueError(f"the separator takes at most {MAX_WORDS} words; prune the examples first")
    words = CountVectorizer(inputCol="terms", outputCol="features", binary=True, vocabSize=MAX_WORDS).fit(data)
    model = LinearSVC(maxIter=iterations, regParam=ridge, standardization=False).fit(words.transform(data))
    named = list(zip(words.vocabulary, model.coefficients.toArray().tolist(), strict=True))
    positive = sorted(((w, x) for w, x in named if x > 0), key=lambda p: (-p[1], p[0]))[:max_candidates]
    worst = sum(x for _, x in named if x < 0) if guard == "worst" else 0.0
    if model.intercept + worst > 0:
        return nothing, "degenerate"
    sets = minimal_sets(positive, model.intercept, max_terms, max_rules, worst)
    return ranked_rules(spark, rule_counts(examples, sets), "linear_margin"), "ok"


def round_robin(lists: list[DataFrame]) -> DataFrame:
    """First queries of each list in turn, then second ones; a word set that came already is left out."""
    tagged = None
    for i, queries in enumerate(lists):
        rows = queries.select(F.lit(i).alias("list"), "rank", "terms", "phrases", "score", "origin")
        tagged = rows if tagged is None else tagged.union(rows)
    same = [F.array_sort("terms").alias("k"), F.array_sort("phrases").alias("p")]
    first = tagged.select("*", *same).groupBy("k", "p").agg(F.min(F.struct("rank", "list", "terms", "phrases", "score", "origin")).alias("x")).select("x.*")
    rank = F.row_number().over(Window.orderBy("rank", "list")).cast("int")
    return first.select(rank.alias("qid"), rank.alias("r"), "terms", "phrases", "score", "origin").withColumnRenamed("r", "rank")


def greedy_cover(spark, examples: DataFrame, queries: DataFrame) -> DataFrame:
    """The merged list without redundancy: each next query covers the most training positives not yet covered, less its negatives. Examples that the
    same queries cover count as one row, and only counts a query come to the driver."""
    pool = queries.orderBy("rank").collect()
    alike = rule_hits(examples, [q["terms"] for q in pool]).groupBy("row", "label").agg(F.array_sort(F.collect_list("place")).alias("places"))
    alike = staged(alike.groupBy("places").agg(F.sum("label").alias("p"), F.count("*").alias("all")), "alike")
    each = alike.select("p", "all", F.explode("places").alias("place")).groupBy("place").agg(F.sum("p").alias("p"), F.sum("all").alias("all")).collect()
    wrong, fresh = {r["place"]: r["all"] - r["p"] for r in each}, {r["place"]: r["p"] for r in each}
    out, taken = [], []
    while len(taken) < len(pool):
        best = max((i for i in range(len(pool)) if i not in taken), key=lambda i: (fresh.get(i, 0) - 0.5 * wrong.get(i, 0), -pool[i]["rank"]))
        if not fresh.get(best):
            break
        taken.append(best)
        q = pool[best]
        out.append((len(out) + 1, len(out) + 1, q["terms"], q["phrases"], q["score"], q["origin"]))
        left = alike.where((F.col("p") > 0) & ~F.arrays_overlap("places", F.array(*map(F.lit, taken))))
        fresh = dict(left.select("p", F.explode("places").alias("place")).groupBy("place").agg(F.sum("p")).collect())
    return spark.createDataFrame(out, RANKED)
