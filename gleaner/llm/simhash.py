"""SimHash near-duplicates with a Gray-order hierarchical index.

A signature is one or more 64-bit words; bit j of word 0 is the majority of bit j over the XXH64 (seed 42) of the word shingles,
further words take the majority over a mixed copy of the same hashes.

`GrayIndex` finds all pairs of codes within a radius: codes sorted by Gray rank, runs of FAN codes become a node that holds the bits all of
them share, runs of nodes become upper nodes. Two nodes are walked together from the top; the differences among the bits that
both have fixed so far bound those of every pair below, and over the radius the whole pair of groups is dropped, as it is where
both already lie in one class. A bucket returns the edges of a spanning forest, never its pairs.

Two ways to deal signatures to buckets:

- `links` (Plan CLOSE: 64 bits, 2 may differ) is exact: the code is cut into radius + 1 blocks, of which a pair must share one.
- `likely_links` (Sketch, for a similarity) draws sets of bits; a pair meets in every table where it agrees on the set's bits, and is linked where its
  two check words differ in few bits. As many bits as bring a bucket to PER_BUCKET signatures, as many tables as miss a pair at the wanted
  similarity with a chance of `miss` at any size of the input.

Only distinct signatures are dealt, each with the smallest id of its group, so a group of copies costs one row. A bucket over
HOT signatures is cut into parts, and each two parts meet in a task, without loss.

Null text is empty; without words the signature is all zeros and links like any other. Rows with equal ids share
their class only through equal signatures; a null id never is a class's name unless the group has no other.

`one_each` is exact. Its candidates are the links of signatures (`signed_links`) and, as those miss a pair now and then, sets of shingles that meet
by their rarest members (`alike_links`), which misses none; both give loose classes. Inside one, the sets themselves decide, again by a
join on the rarest shingles (`similar_edges`) that misses no pair of the class and never lists the pairs of one group. A shingle is
its 64-bit hash.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass
from itertools import accumulate
from math import acos, ceil, log, log2, pi
from random import Random

import numpy as np
import pandas as pd
import xxhash
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .common import fitting, staged, text_or_empty

FAN, HOT, SEED = 16, 60_000, 42
#: Signatures to a bucket of a drawn set of bits, and to one call of the worker.
PER_BUCKET, PACK = 512, 50_000
#: Characters of text whose sets of shingles are compared in one task.
ROOM = 3_000_000
#: Characters of text whose shingles meet in one part, some 1.6 million of them; shingles that a worker packs at a time.
PART, FLUSH = 12_000_000, 2_000_000
U = np.uint64


@dataclass(frozen=True)
class Plan:
    """shingle: words in a shingle; radius: bits of 64 that may differ."""

    shingle: int = 3
    radius: int = 2
    words: int = 1
    distinct: bool = False

    @property
    def blocks(self) -> list[tuple[int, int]]:
        """(shift, width) of the blocks that the code is cut into."""
        cuts = [round(i * 64 / (self.radius + 1)) for i in range(self.radius + 2)]
        return [(a, b - a) for a, b in zip(cuts, cuts[1:], strict=False)]


#: Links at 2 or fewer differing bits of 64, 3-word shingles.
CLOSE = Plan()


@dataclass(frozen=True)
class Sketch:
    """shingle: words in a shingle, each distinct one counted once; words: 64-bit words of a signature, of which the first two are checked: one may
    differ in `radius` bits, both in `limit`; alike: the similarity wanted, as numerator and denominator so that the exact test is exact;
    miss: chance to miss a pair of that similarity; seed: of the drawn bits.

    Bits of sets with Jaccard similarity J differ with a chance of acos(2J / (1 + J)) / pi, 0.1515 at 0.8: 9.7 of a check word and 19.4 of both, with
    deviations of 2.9 and 4.1; radius and limit leave over four deviations. Of unrelated signatures 5 in 10 million are within the limit."""

    shingle: int = 5
    words: int = 4
    radius: int = 23
    limit: int = 36
    alike: tuple[int, int] = (4, 5)
    miss: float = 0.003
    seed: int = 11
    distinct: bool = True

    def tables(self, n: int) -> list[list[int]]:
        """The drawn sets of bits, each as one mask a word, for n signatures."""
        j = self.alike[0] / self.alike[1]
        agree = 1 - acos(2 * j / (1 + j)) / pi
        bits = max(1, round(log2(max(2.0, n / PER_BUCKET))))
        r, out = Random(self.seed), []
        for _ in range(ceil(log(self.miss) / log(1 - agree**bits))):
            masks = [0] * self.words
            for b in r.sample(range(64 * self.words), bits):
                masks[b // 64] |= 1 << b % 64
            out.append([m - (1 << 64) if m >> 63 else m for m in masks])
        return out


#: Five-word shingles, a similarity of 0.8 or more.
SIMILAR = Sketch()


def shingle_hashes(text: str | None, k: int) -> np.ndarray:
    words = (text or "").encode("utf-8", "replace").lower().split()
    if not words:
        return np.empty(0, U)
    joined, digest = b" ".join(words), xxhash.xxh64_intdigest
    if len(words) <= k:
        return np.array([digest(joined, SEED)], U)
    ends = list(accumulate(len(w) + 1 for w in words))
    starts = [0, *ends[: len(ends) - k]]
    return np.array([digest(joined[a : b - 1], SEED) for a, b in zip(starts, ends[k - 1 :], strict=True)], U)


def mixed(h: np.ndarray, i: int) -> np.ndarray:
    """The i-th derived 64-bit hash; the 0-th is h itself."""
    if not i:
        return h
    z = h + U((i * 0x9E3779B97F4A7C15) & 0xFFFFFFFFFFFFFFFF)
    z = (z ^ (z >> U(30))) * U(0xBF58476D1CE4E5B9)
    z = (z ^ (z >> U(27))) * U(0x94D049BB133111EB)
    return z ^ (z >> U(31))


def signature(text: str | None, plan: Plan | Sketch) -> np.ndarray:
    h = shingle_hashes(text, plan.shingle)
    h = np.unique(h) if plan.distinct else h
    out = np.zeros(plan.words, U)
    for i in range(plan.words if len(h) else 0):
        ones = np.zeros(64, np.int64)
        # Sums of up to 255 bits fit a byte.
        for a in range(0, len(h), 255 * 128):
            bits = np.unpackbits(mixed(h[a : a + 255 * 128], i).astype("<u8", copy=False).view(np.uint8).reshape(-1, 8), axis=1, bitorder="little")
            whole = len(bits) // 255 * 255
            ones += bits[:whole].reshape(-1, 255, 64).sum(axis=1, dtype=np.uint8).sum(axis=0, dtype=np.int64) + bits[whole:].sum(axis=0, dtype=np.uint8)
        out[i] = np.packbits(2 * ones > len(h), bitorder="little").view("<u8")[0]
    return out


def fingerprints(docs: DataFrame, plan: Plan | Sketch = CLOSE, key: str = "doc_id", text: str = "text", own: bool = False) -> DataFrame:
    """(k, w0, w1, ...): key and the words of the signature, as signed longs; with own also h, the hash of the text, before them. Only texts go
    to the workers."""
    names = [f"w{i}" for i in range(plan.words)]

    @F.pandas_udf(", ".join(f"{n} long" for n in names))
    def signed(texts: pd.Series) -> pd.DataFrame:
        return pd.DataFrame(np.array([signature(t, plan) for t in texts], U).reshape(-1, plan.words).view(np.int64), columns=names)

    kept = [F.col(key).cast("long").alias("k"), *([text_hash(text).alias("h")] if own else [])]
    return docs.select(*kept, signed(F.col(text)).alias("s")).select("k", *(["h"] if own else []), "s.*")


def text_hash(text: str) -> Column:
    return F.xxhash64(text_or_empty(text))


def gray_rank(codes: np.ndarray) -> np.ndarray:
    """The place of each code in reflected Gray order."""
    x = codes.copy()
    for s in (1, 2, 4, 8, 16, 32):
        x ^= x >> U(s)
    return x


class GrayIndex:
    """Codes in Gray order under levels of nodes; level 0 are the codes, a node has the bits that its run of FAN children share."""

    def __init__(self, codes: np.ndarray, width: int) -> None:
        self.order = np.argsort(gray_rank(codes), kind="stable")
        pattern = codes[self.order]
        self.n = len(codes)
        #: The codes by run of FAN, the last run filled up with its last code.
        self.runs = np.pad(pattern, (0, -len(pattern) % FAN), mode="edge").reshape(-1, FAN) if len(pattern) else pattern.reshape(0, FAN)
        mask = np.full(len(codes), (1 << width) - 1, U)
        self.levels = [(pattern, mask)]
        while len(pattern) > FAN:
            starts = np.arange(0, len(pattern), FAN)
            first = np.repeat(pattern[starts], FAN)[: len(pattern)]
            mask = np.bitwise_and.reduceat(mask, starts) & ~np.bitwise_or.reduceat(pattern ^ first, starts)
            pattern = pattern[starts] & mask
            self.levels.append((pattern, mask))

    def pairs(self, radius: int, joined=None, most: int = 1 << 19) -> Iterator[tuple[np.ndarray, np.ndarray]]:
        """Positions (a < b, in Gray order) of codes within radius, in chunks. joined(a, b, span): which pairs of nodes, of span codes
        each, need no look."""
        top = max(1, len(self.levels) - 1)
        n = len(self.levels[top][0]) if top < len(self.levels) else len(self.runs)
        work = [(top, *np.triu_indices(n))]
        while work:
            level, a, b = work.pop()
            if level < len(self.levels):
                pattern, mask = self.levels[level]
                near = np.bitwise_count((pattern[a] ^ pattern[b]) & mask[a] & mask[b]) <= radius
                a, b = a[near], b[near]
            if joined is not None and len(a):
                open_ = ~joined(a, b, FAN**level)
                a, b = a[open_], b[open_]
            for i in range(0, len(a), max(1, most // FAN**2)):
                x, y = a[i : i + most // FAN**2], b[i : i + most // FAN**2]
                if level == 1:
                    # The last level: each code of one run against each of the other.
                    which, p, q = np.nonzero(np.bitwise_count(self.runs[x][:, :, None] ^ self.runs[y][:, None, :]) <= radius)
                    p, q = x[which] * FAN + p, y[which] * FAN + q
                    ok = (p < q) & (q < self.n)
                    if ok.any():
                        yield p[ok], q[ok]
                    continue
                below, step = len(self.levels[level - 1][0]), np.arange(FAN)
                p = np.repeat(x[:, None] * FAN + step, FAN, axis=1).ravel()
                q = np.tile(y[:, None] * FAN + step, FAN).ravel()
                ok = (p < below) & (q < below) & (p <= q)
                work.append((level - 1, p[ok], q[ok]))


class Classes:
    """Union-find over positions, vectorised: the root of a class is its smallest position."""

    def __init__(self, n: int) -> None:
        self.root = np.arange(n)

    def unite(self, a: np.ndarray, b: np.ndarray) -> None:
        while True:
            x, y = self.root[a], self.root[b]
            apart = x != y
            if not apart.any():
                return
            a, b, x, y = a[apart], b[apart], x[apart], y[apart]
            np.minimum.at(self.root, np.maximum(x, y), np.minimum(x, y))
            while not np.array_equal(up := self.root[self.root], self.root):
                self.root = up

    def joined(self, a: np.ndarray, b: np.ndarray, span: int) -> np.ndarray:
        starts = np.arange(0, len(self.root), span)
        low, high = np.minimum.reduceat(self.root, starts), np.maximum.reduceat(self.root, starts)
        return (low[a] == high[a]) & (low[b] == high[b]) & (low[a] == low[b])


def spanning(ids: np.ndarray, codes: np.ndarray, radius: int, words: np.ndarray | None = None, limit: int = 0) -> tuple[np.ndarray, np.ndarray]:
    """Edges (id, id of its class's root) that span the classes of codes within radius and, if given, words (a row an id) within limit."""
    index = GrayIndex(codes, 64)
    ids = ids[index.order]
    words = words[index.order] if words is not None else None
    classes = Classes(len(ids))
    for a, b in index.pairs(radius, classes.joined):
        if words is not None:
            near = sum(np.bitwise_count(words[a, w] ^ words[b, w]).astype(np.int64) for w in range(words.shape[1])) <= limit
            a, b = a[near], b[near]
        classes.unite(a, b)
    i = np.flatnonzero(classes.root != np.arange(len(ids)))
    return ids[i], ids[classes.root[i]]


def turned(codes: np.ndarray, block: tuple[int, int]) -> np.ndarray:
    """codes with the block's bits at the top, where Gray order sorts by them first."""
    low, wide = block
    rest = (codes & U((1 << low) - 1)) | ((codes >> U(low + wide) << U(low)) if low + wide < 64 else U(0))
    return (((codes >> U(low)) & U((1 << wide) - 1)) << U(64 - wide)) | rest


def dealt(rows: DataFrame, bucket: list[str], most: int) -> DataFrame:
    """rows (id, ..., bucket) plus (i, j): buckets over HOT rows are cut into parts, and each two parts i <= j meet. most: rows that a bucket may
    have, at most."""
    alone = rows.withColumns({"i": F.lit(0), "j": F.lit(0), "parts": F.lit(1)})
    if most <= HOT:
        return alone
    hot = rows.groupBy(*bucket).agg(F.count("*").alias("n")).where(F.col("n") > HOT).select(*bucket, F.ceil(F.col("n") / max(1, HOT // 2)).cast("int").alias("parts"))
    hot = staged(hot, "hot")
    if hot.isEmpty():
        return alone
    met = rows.join(fitting(hot, 64), bucket, "left").withColumn("parts", F.coalesce("parts", F.lit(1)))
    met = met.withColumn("p", F.pmod(F.xxhash64("id"), F.col("parts")).cast("int")).withColumn("q", F.explode(F.sequence(F.lit(0), F.col("parts") - 1)))
    return met.withColumns({"i": F.least("p", "q"), "j": F.greatest("p", "q")}).drop("p", "q")


def links(groups: DataFrame, plan: Plan, per_bucket: int = 3000) -> DataFrame:
    """Edges (a, b) between the ids of groups (id, w0) that span the classes of every bucket. A bucket key takes the
    leading bits of a block, as many as bring a bucket to about per_bucket rows, so that tasks have whole subtrees to prune."""
    n = groups.count()
    want = max(0, (n // per_bucket).bit_length())
    keys = []
    for j, (low, wide) in enumerate(plan.blocks):
        block = F.shiftrightunsigned("w0", low).bitwiseAND((1 << wide) - 1)
        keys.append(F.struct(F.lit(j).alias("block"), F.shiftrightunsigned(block, max(0, wide - want)).alias("value")))
    spread = dealt(groups.select("id", "w0", F.explode(F.array(*keys)).alias("at")).select("id", "w0", "at.*"), ["block", "value"], n)

    def run(part: pd.DataFrame) -> pd.DataFrame:
        codes = part["w0"].to_numpy(dtype=np.int64).view(U)
        a, b = spanning(part["id"].to_numpy(dtype=np.int64), turned(codes, plan.blocks[int(part["block"].iloc[0])]), plan.radius)
        return pd.DataFrame({"a": a, "b": b})

    return spread.groupBy("block", "value", "i", "j").applyInPandas(run, "a long, b long").distinct()


def likely_links(groups: DataFrame, plan: Sketch) -> DataFrame:
    """Edges (a, b) between the ids of groups (id, w0, ...) that are probably similar. Buckets are packed some PACK rows to a call."""
    n = groups.count()
    tables = plan.tables(n)
    keys = [F.xxhash64(F.lit(t), *(F.col(f"w{w}").bitwiseAND(F.lit(m).cast("long")) for w, m in enumerate(masks) if m)) for t, masks in enumerate(tables)]
    spread = dealt(groups.select("id", "w0", "w1", F.explode(F.array(*keys)).alias("bucket")), ["bucket"], n)
    packs = n * len(tables) // PACK + 1
    pack = F.when(F.col("parts") > 1, F.col("bucket")).otherwise(F.pmod("bucket", F.lit(packs)))
    spread = spread.select("id", "w0", "w1", "bucket", (F.col("parts") > 1).alias("cut"), pack.alias("pack"), "i", "j")

    def run(part: pd.DataFrame) -> pd.DataFrame:
        part = part.sort_values("bucket", kind="stable")
        ids, words = part["id"].to_numpy(dtype=np.int64), np.ascontiguousarray(part[["w0", "w1"]].to_numpy(dtype=np.int64)).view(U)
        bucket = part["bucket"].to_numpy()
        starts = np.flatnonzero(np.r_[True, bucket[1:] != bucket[:-1]])
        out = []
        for s, e in zip(starts, np.r_[starts[1:], len(bucket)], strict=True):
            if e - s > 1:
                out.append(spanning(ids[s:e], words[s:e, 0], plan.radius, words[s:e], plan.limit))
        a, b = (np.concatenate(x) for x in zip(*out, strict=True)) if out else (ids[:0], ids[:0])
        return pd.DataFrame({"a": a, "b": b}).drop_duplicates()

    return spread.groupBy("cut", "pack", "i", "j").applyInPandas(run, "a long, b long").distinct()


def signed_links(prints: DataFrame, plan: Sketch) -> DataFrame:
    """Edges (a, b) between the ids of prints (id, w0, ...): equal signatures link to the smallest id of their group, and the groups by `likely_links`."""
    names = [f"w{i}" for i in range(plan.words)]
    groups = staged(prints.groupBy(*names).agg(F.min("id").alias("b")), "signed")
    equal = prints.join(groups, names).where("id <> b").select(F.col("id").alias("a"), "b")
    return likely_links(groups.withColumnRenamed("b", "id"), plan).union(equal)


def components(edges: DataFrame) -> DataFrame:
    """(node, component) of every node with an edge; the component is its smallest node. Alternates large-star and small-star
    steps, each written to the shared folder; hubs are dealt by a join on the neighbour minimum, which can be split."""
    edges = staged(edges.where("a <> b").select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b")).distinct(), "edges")

    def state(df: DataFrame) -> tuple:
        return tuple(df.agg(F.count("*"), F.sum(F.xxhash64("a", "b").cast("decimal(38,0)"))).first())

    was = state(edges)
    while was[0]:
        both = edges.union(edges.select("b", "a"))
        low = both.groupBy("a").agg(F.least(F.min("b"), F.col("a")).alias("m"))
        large = both.where("b > a").join(low, "a").select(F.col("b").alias("a"), F.col("m").alias("b")).where("a <> b").distinct()
        low = large.groupBy("a").agg(F.min("b").alias("m"))
        small = large.join(low, "a").select(F.col("b").alias("a"), F.col("m").alias("b")).union(low.select("a", F.col("m").alias("b"))).where("a <> b").distinct()
        edges = staged(small, "edges")
        if (now := state(edges)) == was:
            break
        was = now
    return edges.groupBy("a").agg(F.min("b").alias("component")).withColumnRenamed("a", "node")


def classes(docs: DataFrame, plan: Plan = CLOSE, key: str = "doc_id", text: str = "text") -> DataFrame:
    """(key, w0, component_id), one row a row of docs."""
    names = ["w0"]
    prints = staged(fingerprints(docs, plan, key, text), "prints")
    groups = staged(prints.groupBy(*names).agg(F.min("k").alias("id")), "groups")
    parts = components(links(groups.where("id is not null"), plan))
    named = groups.join(parts, groups["id"] == parts["node"], "left").select(*names, F.coalesce("component", "id").alias("component_id"))
    return prints.join(named, names).select(F.col("k").alias(key), *names, "component_id")


def similar_edges(sets: list[np.ndarray], alike: tuple[int, int] = SIMILAR.alike) -> list[tuple[int, int]]:
    """Edges between positions of sets (each of distinct values) that span the classes of the relation `similarity of alike or more`.

    Two such sets share one of the rarest values of each, as many as one may lack and one more. Every set looks up its rarest values among
    those of the sets before it and is compared with the sets found that are not of its class yet."""
    up, down = alike
    sizes = np.array([len(x) for x in sets], np.int64)
    if len(sets) < 2 or not sizes.any():
        return [(0, i) for i in range(1, len(sets))]
    values, codes = np.unique(np.concatenate(sets), return_inverse=True)
    times = np.bincount(codes, minlength=len(values))
    rank = np.empty(len(values), np.int64)
    rank[np.lexsort((np.arange(len(values)), times))] = np.arange(len(values))
    ends = np.cumsum(sizes)
    coded = [np.sort(rank[codes[e - n : e]]) for e, n in zip(ends, sizes, strict=True)]
    root, edges = np.arange(len(sets)), []
    empty = np.flatnonzero(sizes == 0)
    edges += [(int(empty[0]), int(i)) for i in empty[1:]]
    # Sets by each of their rarest values, in order of the value.
    first = [c[: n - -(-up * n // down) + 1] for c, n in zip(coded, sizes.tolist(), strict=True)]
    value, holder = np.concatenate(first), np.repeat(np.arange(len(sets)), [len(f) for f in first])
    order = np.argsort(value, kind="stable")
    holder, starts = holder[order], np.searchsorted(value[order], np.arange(len(values) + 1))
    inside, hit = np.zeros(len(values), bool), np.zeros(len(sets), bool)
    for x in np.flatnonzero(sizes).tolist():
        n = int(sizes[x])
        hit[:] = False
        for v in first[x].tolist():
            hit[holder[starts[v] : starts[v + 1]]] = True
        near = np.flatnonzero(hit[:x])
        near = near[(down * sizes[near] >= up * n) & (down * n >= up * sizes[near])]
        inside[coded[x]] = True
        while len(near := near[root[near] != root[x]]):
            # Few at a time: one that is similar spares the rest of its class.
            some, near = near[:16], near[16:]
            both = np.array([np.count_nonzero(inside[coded[y]]) for y in some])
            for y in some[down * both >= up * (n + sizes[some] - both)].tolist():
                if root[y] != root[x]:
                    edges.append((y, x))
                    root[root == root[x]] = root[y]
        inside[coded[x]] = False
    return edges


def similar(rows: DataFrame, loose: DataFrame, plan: Sketch) -> DataFrame:
    """Edges (a, b) that span the classes of similar texts of rows (g, t), as far as they share a class of loose (node, component).
    Small classes are packed; one over ROOM is cut into parts, and each two parts meet in a task."""
    rows = staged(rows.join(loose, rows["g"] == loose["node"]).select("g", F.col("component").alias("c"), "t", (F.length("t") + 1).alias("n")), "texts")
    sizes = rows.groupBy("c").agg(F.sum("n").alias("all"))
    packs = max(1, (rows.agg(F.sum("n")).first()[0] or 0) // ROOM + 1)
    # Half of ROOM a part, as two meet.
    parts = F.when(F.col("all") > ROOM, F.ceil(F.col("all") / (ROOM // 2))).otherwise(1).cast("int")
    dealt = rows.join(sizes.select("c", parts.alias("parts")), "c").withColumn("p", F.pmod(F.xxhash64("g"), F.col("parts")).cast("int"))
    dealt = dealt.withColumn("q", F.explode(F.sequence(F.lit(0), F.col("parts") - 1)))
    pack = F.when(F.col("parts") > 1, F.col("c")).otherwise(F.pmod(F.xxhash64("c"), F.lit(packs)))
    dealt = dealt.select((F.col("parts") > 1).alias("cut"), pack.alias("pack"), F.least("p", "q").alias("i"), F.greatest("p", "q").alias("j"), "c", "g", "t")

    def run(part: pd.DataFrame) -> pd.DataFrame:
        out = []
        for _, one in part.groupby("c", sort=False):
            ids = one["g"].to_numpy(dtype=np.int64)
            out += [(ids[a], ids[b]) for a, b in similar_edges([np.unique(shingle_hashes(t, plan.shingle)) for t in one["t"]], plan.alike)]
        return pd.DataFrame(out, columns=["a", "b"]).astype("int64")

    return dealt.groupBy("cut", "pack", "i", "j").applyInPandas(run, "a long, b long")


def dealt_shingles(texts: DataFrame, plan: Sketch, parts: int) -> DataFrame:
    """The sets of shingles of texts (id, k, h, t), dealt over parts by hash and met there. A row with a key is a shingle that several texts hold,
    under each of its texts (id), with df, their number; a row without one is a text's: n, the size of its set, and s0, s1, a hash of the set.
    A shingle travels as 6 bytes: 32 bits of its hash (its part and those are the key; where two shingles share a key, df is that
    of both) and the place of its text in the flush."""

    def deal(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for batch in batches:
            sets, at, held = [], 0, 0
            for i, t in enumerate(batch["t"]):
                sets.append(np.unique(shingle_hashes(t, plan.shingle)))
                held += len(sets[-1])
                if held >= FLUSH or len(sets) == 1 << 16 or i + 1 == len(batch):
                    yield packed(batch.iloc[at : i + 1], sets)
                    sets, at, held = [], i + 1, 0

    def packed(rows: pd.DataFrame, sets: list[np.ndarray]) -> pd.DataFrame:
        ids = np.ascontiguousarray(rows["id"].to_numpy(dtype=np.int64))
        sizes = np.array([len(x) for x in sets], np.int64)
        names = [[xxhash.xxh64_intdigest(x.tobytes(), seed) for x in sets] for seed in (0, 1)]
        told = np.stack([sizes, *(np.array(x, U).view(np.int64) for x in names), rows["k"].to_numpy(dtype=np.int64), rows["h"].to_numpy(dtype=np.int64)], axis=1)
        out = [(int(ids[0]) % parts, ids.tobytes(), told.tobytes(), None)]
        hashes, place = np.concatenate(sets), np.repeat(np.arange(len(sets)).astype("<u2"), sizes)
        part = ((hashes >> U(32)) % U(parts)).astype(np.int64)
        order = np.argsort(part, kind="stable")
        low, place = (hashes & U(0xFFFFFFFF)).astype("<u4")[order], place[order]
        ends = np.cumsum(np.bincount(part, minlength=parts))
        for p in np.flatnonzero(np.diff(ends, prepend=0)).tolist():
            one = slice(ends[p - 1] if p else 0, ends[p])
            # Only the ids of texts that have a shingle here.
            who, near = np.unique(place[one], return_inverse=True)
            out.append((p, ids[who].tobytes(), low[one].tobytes(), near.astype("<u2").tobytes()))
        return pd.DataFrame(out, columns=["p", "ids", "a", "b"])

    def meet(part: pd.DataFrame) -> pd.DataFrame:
        facts = part[part["b"].isna()]
        told = np.frombuffer(b"".join(facts["a"]), np.int64).reshape(-1, 5)
        texts = pd.DataFrame(dict(zip(("n", "s0", "s1", "k", "h"), told.T, strict=True)))
        texts.insert(0, "id", np.frombuffer(b"".join(facts["ids"]), np.int64))
        held = part[part["b"].notna()]
        low = np.frombuffer(b"".join(held["a"]), "<u4")
        ids = np.concatenate([np.frombuffer(i, np.int64)[np.frombuffer(b, "<u2")] for i, b in zip(held["ids"], held["b"], strict=True)]) if len(held) else np.empty(0, np.int64)
        order = np.argsort(low, kind="stable")
        low = low[order]
        starts = np.flatnonzero(np.r_[True, low[1:] != low[:-1]]) if len(low) else np.empty(0, np.int64)
        df = np.diff(np.r_[starts, len(low)])
        df = np.repeat(df, df)
        again = df > 1
        keys = (int(part["p"].iloc[0]) << 32) | low[again].astype(np.int64)
        met = pd.DataFrame({"id": ids[order][again], "key": keys, "df": df[again]})
        return pd.concat([met.astype({"key": "Int64", "df": "Int64"}), texts.astype({c: "Int64" for c in ("n", "s0", "s1", "k", "h")})])[["id", "key", "df", "n", "s0", "s1", "k", "h"]]

    rows = texts.mapInPandas(deal, "p int, ids binary, a binary, b binary")
    return rows.groupBy("p").applyInPandas(meet, "id long, key long, df long, n long, s0 long, s1 long, k long, h long")


def alike_links(shared: DataFrame, groups: DataFrame, alike: tuple[int, int]) -> DataFrame:
    """Edges (a, b) whose classes hold every pair of sets, among groups (id, n), with a similarity of alike or more. shared: (id, key, df), the
    shingles that several texts hold.

    In any fixed order of all shingles, two such sets share one among the first n - alike * n + 1 of each (n its size). The order is by df, so a
    set's own shingles come first, and most sets have enough of them to be alike to none. Sets that share a key and whose sizes allow it are
    linked to the smallest of them."""
    up, down = alike
    least = F.expr(f"(n * {up} + {down - 1}) div {down}")
    held = shared.groupBy("id").agg(F.count("*").alias("r"))
    live = staged(groups.join(held, "id").where(F.col("r") >= least).select("id", "n", (F.col("r") - least + 1).alias("first")), "live")
    place = F.row_number().over(Window.partitionBy("id").orderBy("df", "key"))
    met = shared.join(fitting(live), "id").withColumn("at", place).where("at <= first")
    # Sizes of alike sets are in one band or in two next to each other; the bands are a little wide, so that rounding parts none.
    band = F.floor(F.log("n") / log(1.01 * down / up)).cast("int")
    met = staged(met.select("key", "id", F.explode(F.array(band, band + 1)).alias("band")), "first")
    low = met.groupBy("key", "band").agg(F.min("id").alias("b"), F.count("*").alias("c")).where("c > 1")
    return met.join(low, ["key", "band"]).where("id <> b").select(F.col("id").alias("a"), "b").distinct()


def one_each(docs: DataFrame, plan: Sketch = SIMILAR, key: str = "doc_id", text: str = "text") -> DataFrame:
    """docs without the rows whose class of similar texts has a smaller id; rows with a null id stay. A row is told by its id and text."""
    rows = docs.select(F.col(key).cast("long").alias("k"), text_hash(text).alias("h"), text_or_empty(text).alias("t")).where("k is not null")
    texts = staged(rows.groupBy("h").agg(F.min("k").alias("k"), F.max(F.length("t")).alias("chars")), "hashes")
    parts = (texts.agg(F.sum("chars")).first()[0] or 0) // PART + 1
    # Texts that are equal are dealt once.
    once = rows.join(fitting(texts.select("k", "h")), ["k", "h"]).withColumn("id", F.monotonically_increasing_id())
    met = staged(dealt_shingles(once.select("id", "k", "h", "t"), plan, parts), "shingles")
    told, names = met.where("key is null").select("id", "n", "s0", "s1", "k", "h"), ["n", "s0", "s1"]
    groups = staged(told.groupBy(*names).agg(F.min(F.struct("id", "k", "h")).alias("one")).select(*names, "one.*"), "groups")
    prints = fingerprints(rows, plan, "k", "t", own=True).dropDuplicates(["k", "h"])
    prints = staged(groups.select("id", "k", "h").join(prints, ["k", "h"]).drop("k", "h"), "prints")
    shared = alike_links(met.where("key is not null").select("id", "key", "df"), groups.select("id", "n"), plan.alike)
    loose = components(signed_links(prints, plan).union(shared))
    # A class's name is a member too.
    loose = staged(loose.union(loose.select("component", "component")).distinct(), "loose")
    chosen = groups.join(loose, groups["id"] == loose["node"], "left_semi").select("k", "h", F.col("id").alias("g"))
    # Rows of one id and one text count once.
    same = components(similar(rows.join(fitting(chosen, 24), ["k", "h"]).select("g", "t").dropDuplicates(["g"]), loose, plan))
    named = groups.join(same, groups["id"] == same["node"], "left").select(*names, F.coalesce("component", "id").alias("c"))
    named = told.join(named, names).select("k", "h", "c")
    least = named.groupBy("c").agg(F.min("k").alias("least"))
    bounds = named.join(least, "c").groupBy("h").agg(F.min("least").alias("least"))
    gone = rows.select("k", "h").join(bounds, "h").where("k > least").select(F.col("k").alias("_k"), F.col("h").alias("_h")).distinct()
    return docs.join(gone, (docs[key].cast("long") == F.col("_k")) & (text_hash(text) == F.col("_h")), "left_anti")
