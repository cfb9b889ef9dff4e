"""Mixing sources to target weights by subset-sum budget fitting.

Every source has a budget of words. Whole copies of a source go in as often as they fit; for the rest, documents are counted by
exact length, a share of each length's count is taken, and a bounded knapsack over the lengths that are left fits what
still lacks, mostly exactly. Where it does not fit, all documents are weighed anew (`nearest`), so that the sum comes as near as the
lengths at hand allow wherever the knapsack's rows fit WORK, and near it beyond. Which documents of a length are taken is
settled by a seeded hash. The plan is made from histograms (source, length, count), never from documents.

Groups of one source and length may be large: `chosen` deals documents of a group to bins by their hash, about BIN each, takes whole bins,
and goes on inside the one bin where the count runs out: by document, then (rows that repeat) by file, then by place in the file. No step ranks more
than a bin, or one document's rows of one file, in a task.

Null text has size 0, and a null source is a source that comes last. Documents of size 0 are never taken. Rows with equal
ids are documents of their own, and rows that repeat are taken as often as the plan says, some once more than others. The number of sources must
be at most MAX_SOURCES: their totals are held on the driver.
"""

from __future__ import annotations

import pandas as pd
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .common import ROW, WORD, rowed, staged, text_or_empty

WEIGHTS, MOST, BIN, MAX_SOURCES = (5.0, 2.0, 1.0), 3, 256, 100_000
#: Words that the first knapsack may have to fit, and bits that the rows of any other may take.
REACH, WORK = 1 << 16, 1 << 30


def size_of(text: Column | str) -> Column:
    return F.regexp_count(text_or_empty(text), F.lit(WORD)).cast("long")


def targets_of(sizes: list[int], weights: list[float], budget: float, most: float = MOST) -> list[float]:
    """budget, shared by weight, with no share over most times its source's size: the excess goes by weight to the others until
    none is above or all are full."""
    out = [0.0] * len(sizes)
    free = [i for i, s in enumerate(sizes) if s > 0]
    left = float(budget)
    while free:
        total = sum(weights[i] for i in free)
        full = [i for i in free if left * weights[i] / total > most * sizes[i]]
        if not full:
            for i in free:
                out[i] = left * weights[i] / total
            break
        for i in full:
            out[i] = float(most * sizes[i])
        left -= sum(out[i] for i in full)
        free = [i for i in free if i not in set(full)]
    return out


def knapsack(lengths: list[tuple[int, int]], want: int) -> dict[int, int]:
    """Counts by length, within those given, whose sum is as near to want as any, the smaller of equals. Bounded: counts are cut into
    powers of two, each one item of a row of reachable sums (a bit row); rows are kept for the way back and work ends at an exact fit."""
    if want <= 0:
        return {}
    top = want + min((k for k, _ in lengths if k > 0), default=0) + want
    full, rows, items = (1 << (top + 1)) - 1, [1], []
    for length, count in lengths:
        left, piece = min(count, top // length) if length > 0 else 0, 1
        while left > 0 and not rows[-1] >> want & 1:
            n = min(piece, left)
            items.append((length, n))
            rows.append((rows[-1] | (rows[-1] << (length * n))) & full)
            left, piece = left - n, piece * 2
    below = (rows[-1] & ((1 << (want + 1)) - 1)).bit_length() - 1
    above = rows[-1] >> want
    over = want + (above & -above).bit_length() - 1 if above else None
    at, out = over if over is not None and over - want < want - below else below, {}
    for i in range(len(items), 0, -1):
        if not rows[i - 1] >> at & 1:
            length, n = items[i - 1]
            out[length] = out.get(length, 0) + n
            at -= length * n
    return out


def bits_of(lengths: list[tuple[int, int]], want: int) -> int:
    """Bits of all rows of a knapsack, at most."""
    top = 2 * want + min((k for k, _ in lengths if k > 0), default=0)
    return (top + 1) * sum(min(n, top // k).bit_length() for k, n in lengths if k > 0)


def nearest(counts: dict[int, int], want: int) -> dict[int, int]:
    """Counts by length whose sum is as near to want as any where the rows fit WORK; else lengths are fitted in coarser units first, and
    what the rounding left is added or taken away by length."""
    lengths = [(k, n) for k, n in sorted(counts.items(), reverse=True) if k > 0 and n > 0]
    if bits_of(lengths, want) <= WORK:
        return knapsack(lengths, want)
    unit, coarse = 1, {}
    while True:
        unit *= 2
        coarse = {}
        for k, n in lengths:
            coarse[(k + unit // 2) // unit] = coarse.get((k + unit // 2) // unit, 0) + n
        if want // unit <= 1 or bits_of(list(coarse.items()), want // unit) <= WORK:
            break
    picked = knapsack(sorted(coarse.items(), reverse=True), want // unit)
    taken = {}
    for k, n in lengths:
        at = (k + unit // 2) // unit
        taken[k] = min(n, picked.get(at, 0))
        picked[at] = picked.get(at, 0) - taken[k]
    lack = want - sum(k * n for k, n in taken.items())
    sign = 1 if lack > 0 else -1
    free = {k: n - taken[k] if sign > 0 else taken[k] for k, n in lengths}
    left = abs(lack)
    for k, _ in lengths:
        if left > REACH and k <= left:
            more = min(free[k], (left - REACH) // k + 1, left // k)
            taken[k] += sign * more
            free[k] -= more
            left -= k * more
    rest = [(k, n) for k, n in free.items() if n > 0]
    if left <= REACH or bits_of(rest, left) <= WORK:
        for k, n in knapsack(rest, left).items():
            taken[k] += sign * n
    return taken


def fitted(counts: dict[int, int], target: float) -> tuple[int, dict[int, int]]:
    """(whole copies, further copies by length) of a source with counts documents of each length."""
    total = sum(k * n for k, n in counts.items())
    if total <= 0 or target <= 0:
        return 0, {}
    want = round(target)
    copies, rest = divmod(want, total)
    if not rest:
        return copies, {}

    def filled(taken: dict[int, int], lack: int) -> tuple[int, dict[int, int]]:
        """(what lacks in the end, counts) after the knapsack over the documents not yet taken."""
        taken = dict(taken)
        for k, n in knapsack([(k, counts[k] - taken.get(k, 0)) for k in sorted(counts, reverse=True) if k > 0 and counts[k] > taken.get(k, 0)], lack).items():
            taken[k] = taken.get(k, 0) + n
            lack -= k * n
        return abs(lack), taken

    taken = {k: n * rest // total for k, n in counts.items() if k > 0}
    lack = rest - sum(k * n for k, n in taken.items())
    # Long documents first, until what lacks is within the knapsack's reach.
    for k in sorted(taken, reverse=True):
        if lack > REACH and k <= lack:
            more = min(counts[k] - taken[k], (lack - REACH) // k + 1, lack // k)
            taken[k] += more
            lack -= k * more
    miss, taken = filled(taken, lack) if lack <= REACH else (lack, taken)
    if miss:
        # Those taken in proportion may stand in the way of a fit, or all that are left are longer than what lacks.
        other = nearest(counts, rest)
        taken = other if abs(rest - sum(k * n for k, n in other.items())) < miss else taken
    return copies, {k: n for k, n in taken.items() if n}


def narrowed(rows: DataFrame, group: list[str], rung: list[str]) -> DataFrame:
    """rows (group, rung, room, ...): each group has room for some of its rows, taken in order of the rungs. Returns them with the room inside
    their own rung, and `n`, how many rows it has."""
    counts = rows.groupBy(*group, *rung).agg(F.count("*").alias("n"), F.first("room").alias("_room"))
    before = F.coalesce(F.sum("n").over(Window.partitionBy(*group).orderBy(*rung).rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    inside = F.greatest(F.lit(0), F.least(F.col("n"), F.col("_room") - before)).cast("long")
    # Keys may be null, so they meet as one struct.
    key = F.struct(*group, *rung)
    counts = counts.select(key.alias("_key"), "n", inside.alias("_inside"))
    met = rows.drop("n").withColumn("_at", key).join(counts, F.col("_at").eqNullSafe(F.col("_key")))
    return met.withColumn("room", F.col("_inside")).drop("_key", "_at", "_inside")


def chosen(rows: DataFrame, plan: DataFrame) -> DataFrame:
    """rows (ROW, doc_id, sid, size, rank_hash) with `times`, by plan (p_sid, p_size, n, copies, extra)."""
    kept = [*rows.columns, "copies", "further"]
    rows = rows.join(plan, (rows["sid"] == plan["p_sid"]) & (rows["size"] == plan["p_size"])).drop("p_sid", "p_size")
    whole = (F.col("extra") <= 0) | (F.col("extra") >= F.col("n"))
    done = [rows.where(whole).withColumn("further", (F.col("extra") > 0).cast("long")).select(*kept)]
    bins = F.greatest(F.lit(1).cast("long"), F.ceil(F.col("n") / BIN))
    open_ = rows.where(~whole).withColumn("bin", F.pmod(F.shiftrightunsigned("rank_hash", 8), bins)).withColumn("room", F.col("extra"))
    group = ["sid", "size"]
    for rung in (["bin"], ["rank_hash", "doc_id"], [ROW[0]], [ROW[1]]):
        # Staged, as both what is settled and what is not come from it.
        met = staged(narrowed(open_, group, rung), "rungs")
        settled = (F.col("room") <= 0) | (F.col("room") >= F.col("n"))
        done.append(met.where(settled).withColumn("further", (F.col("room") > 0).cast("long")).select(*kept))
        open_, group = met.where(~settled), group + rung
        if open_.isEmpty():
            break
    out = done[0]
    for more in done[1:]:
        out = out.union(more)
    return out.withColumn("times", F.col("copies") + F.col("further")).drop("copies", "further")


def mix(docs: DataFrame, weights: tuple[float, ...] = WEIGHTS, share: float = 1.0, most: int = MOST, seed: int = 17, key: str = "doc_id", text: str = "text", source: str = "source") -> DataFrame:
    """(ROW, doc_id, source, size, source_size, target, times), one row a row of docs."""
    spark = docs.sparkSession
    rank = F.xxhash64(F.lit(seed), F.col(key), F.crc32(F.encode(text_or_empty(text), "UTF-8")))
    rows = staged(rowed(docs).select(*ROW, F.col(key).alias("doc_id"), F.col(source).cast("string").alias("source"), size_of(text).alias("size"), rank.alias("rank_hash")), "sizes")
    histogram = rows.groupBy("source", "size").agg(F.count("*").alias("n"))
    totals = [tuple(r) for r in histogram.groupBy("source").agg(F.sum(F.col("size") * F.col("n"))).limit(MAX_SOURCES + 1).collect()]
    if len(totals) > MAX_SOURCES:
        raise ValueError("too many sources to share a budget among")
    totals.sort(key=lambda x: (x[0] is None, x[0] or ""))
    shares = targets_of([int(s) for _, s in totals], [weights[i % len(weights)] for i in range(len(totals))], share * sum(int(s) for _, s in totals), most)
    target = spark.createDataFrame([(i, n, int(s), float(t)) for i, ((n, s), t) in enumerate(zip(totals, shares, strict=True))], "sid int, t_source string, source_size long, target double")
    target = F.broadcast(target)

    def plan(part: pd.DataFrame) -> pd.DataFrame:
        counts = dict(zip(part["size"].tolist(), part["n"].tolist(), strict=True))
        copies, extra = fitted(counts, float(part["target"].iloc[0]))
        out = part[["sid", "size", "n"]].copy()
        out["copies"] = copies
        out["extra"] = [extra.get(k, 0) if k else 0 for k in out["size"]]
        return out

    numbered = histogram.join(target, histogram["source"].eqNullSafe(target["t_source"])).select("sid", "size", "n", "target")
    planned = numbered.groupBy("sid").applyInPandas(plan, "sid int, size long, n long, copies long, extra long")
    planned = staged(planned.withColumnsRenamed({"sid": "p_sid", "size": "p_size"}), "plan")
    rows = rows.join(target.select("sid", "t_source"), rows["source"].eqNullSafe(target["t_source"])).drop("t_source")
    out = chosen(rows, planned).join(target.drop("t_source"), "sid")
    return out.select(*ROW, "doc_id", "source", "size", "source_size", "target", F.when(F.col("size") > 0, F.col("times")).otherwise(0).alias("times"))
