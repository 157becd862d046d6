"""Mixing sources to target weights by subset-sum budget fitting.

Every source gets a word budget: a share of all words by its weight, capped at `cap` times its
own size, the excess going to the others by weight until none is above. The budget is met with
whole documents: all of them `floor(target / size)` times, and for the remaining budget a subset
chosen by length alone. Documents are counted by exact length; all lengths first give the same
fraction, rounded so that running totals keep to it, up to one longest document short of the budget;
then a bounded-knapsack dynamic program over the spare counts fills what is left. Only where that
misses the budget is a half, then all of the first step given back to the program, which decides as
much as it has room for. The rule is the same at every size. Which documents of a length are taken
follows a seeded hash, so reruns agree.

Defined results: a null text has size 0, and a document of size 0 is never taken; a null source is
a source of its own, sorted last; rows that agree in every used column are told apart by a counter;
an empty table gives an empty result; other columns are ignored.
"""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from ..scratch import Scratch
from .common import WORD, small

#: Hash buckets into which documents of one source and length are dealt, so that a hot class is ranked in many tasks.
BUCKETS = 1024
#: Largest remaining budget that the dynamic program fits; where a longest document is above it, longest spare ones bring the rest below it.
DP_WORDS = 1 << 18


def word_count(text: Column) -> Column:
    return F.coalesce(F.regexp_count(text, F.lit(WORD)), F.lit(0)).cast("long")


def source_targets(sizes: DataFrame, weights=(3.0, 1.0, 2.0), share: float = 1.5, cap: float = 2.0) -> DataFrame:
    """(k, source, source_size) to the same and target; weights repeat over sources by code point, null last.

    The fixed point of capping and resharing is min(cap * size, level * weight) for one level, found
    in one pass over sources in the order of cap * size / weight.
    """
    everything = Window.orderBy(F.col("source").asc_nulls_last())  # one row per source
    s = sizes.withColumn("_k", F.row_number().over(everything) - 1)
    s = s.withColumn("_w", F.element_at(F.array(*map(F.lit, weights)), (F.col("_k") % len(weights) + 1).cast("int")))
    s = s.withColumn("_limit", F.col("source_size") * F.lit(float(cap)))
    order = Window.orderBy(F.col("_limit") / F.col("_w"), "_k")
    before, after = order.rowsBetween(Window.unboundedPreceding, -1), order.rowsBetween(0, Window.unboundedFollowing)
    total = F.sum("source_size").over(order.rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)) * F.lit(float(share))
    level = (total - F.coalesce(F.sum("_limit").over(before), F.lit(0.0))) / F.sum("_w").over(after)
    s = s.withColumn("_level", level)
    fits = F.when(F.col("_level") * F.col("_w") <= F.col("_limit"), F.col("_level"))
    s = s.withColumn("_level", F.first(fits, ignorenulls=True).over(order.rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)))
    target = F.least(F.col("_limit"), F.coalesce(F.col("_level") * F.col("_w"), F.col("_limit")))
    return s.select("k", "source", "source_size", target.alias("target"))


def fit_budget(lengths: np.ndarray, counts: np.ndarray, budget: int) -> np.ndarray:
    """How many documents of each length to take so that their words come as near to `budget` as the fit finds."""
    lengths, counts = lengths.astype(np.int64), counts.astype(np.int64)
    whole = int((lengths * counts).sum())
    if budget <= 0 or whole == 0:
        return np.zeros(len(lengths), np.int64)
    if budget >= whole:
        return counts.copy()
    at, best, gap = np.argsort(lengths, kind="stable"), np.zeros(len(lengths), np.int64), budget
    longest = int(lengths[counts > 0].max())
    for aim in (max(0, budget - longest), budget // 2, 0):
        taken = _evenly(lengths, counts, at, aim, whole)
        left = budget - int((taken * lengths).sum())
        if left < 0:
            continue
        for i in at[::-1] if left > DP_WORDS else ():
            k = min(int(counts[i] - taken[i]), max(0, left - DP_WORDS // 2) // max(1, int(lengths[i])))
            taken[i] += k
            left -= k * int(lengths[i])
        if left <= DP_WORDS:
            taken = taken + knapsack(lengths, counts - taken, left)
        left = budget - int((taken * lengths).sum())
        if left < gap:
            best, gap = taken, left
        if not gap:
            break
    return best


def _evenly(lengths: np.ndarray, counts: np.ndarray, at: np.ndarray, aim: int, whole: int) -> np.ndarray:
    """Documents of each length so that, going through lengths in the order `at`, the number taken so far keeps to the fraction aim / whole."""
    taken, seen, before = np.zeros(len(lengths), np.int64), 0, 0
    for i in at:  # in whole numbers, which fit Python's integers at any size
        seen += int(counts[i])
        so_far = (2 * seen * aim + whole) // (2 * whole)
        taken[i], before = so_far - before, so_far
    return taken


def knapsack(lengths: np.ndarray, spare: np.ndarray, budget: int) -> np.ndarray:
    """Bounded subset sum: counts per length whose sum is the largest one not above `budget`."""
    first = np.full(budget + 1, -1, np.int32)  # the item with which a sum was first reached
    reached = np.zeros(budget + 1, bool)
    reached[0] = True
    items: list[tuple[int, int]] = []
    for i in np.argsort(-lengths, kind="stable"):  # long ones first, so that few documents make up the rest
        size, n, copies = int(lengths[i]), int(spare[i]), 1
        if size > budget or size == 0:
            continue
        n = min(n, budget // size)
        while n > 0 and not reached[budget]:  # binary splitting of the count
            k = min(copies, n)
            step = k * size
            if step <= budget:
                new = np.zeros_like(reached)
                new[step:] = reached[:-step]
                new &= ~reached
                first[new] = len(items)
                reached |= new
                items.append((int(i), k))
            n -= k
            copies *= 2
        if reached[budget]:
            break
    out, at = np.zeros(len(lengths), np.int64), int(np.flatnonzero(reached)[-1])
    while at > 0:
        i, k = items[first[at]]
        out[i] += k
        at -= k * int(lengths[i])
    return out


def _fit(pdf: pd.DataFrame) -> pd.DataFrame:
    """One source's histogram, a row for each length: bounded by the number of distinct lengths, not of documents."""
    pdf = pdf.sort_values("size")
    size, target = int(pdf["source_size"].iloc[0]), float(pdf["target"].iloc[0])
    times = int(target // size) if size else 0
    extra = fit_budget(pdf["size"].to_numpy(), pdf["n"].to_numpy(), round(target - times * size)) if size else np.zeros(len(pdf), np.int64)
    return pd.DataFrame({"k": pdf["k"], "size": pdf["size"], "n": pdf["n"], "times": times, "extra": extra})


def mix(docs: DataFrame, weights=(3.0, 1.0, 2.0), share: float = 1.5, cap: float = 2.0, seed: int = 17, row: str | None = None) -> DataFrame:
    """The column named `row` if any, which tells equal doc_ids apart, doc_id, source, size, source_size, target, copies (times the document is taken whole), taken (in words)."""
    scratch = Scratch(docs.sparkSession)
    source = F.col("source").cast("string")
    # A key that is never null joins and groups like any other.
    own = [row] if row else []
    d = docs.select("doc_id", *own, source.alias("source"), F.coalesce(F.concat(F.lit("="), source), F.lit("")).alias("k"), word_count(F.col("text")).alias("size"))
    d = scratch.save(d, "sizes")
    histogram = scratch.save(d.groupBy("k", "source", "size").agg(F.count(F.lit(1)).alias("n")), "histogram")
    sizes = histogram.groupBy("k", "source").agg(F.sum(F.col("size") * F.col("n")).cast("long").alias("source_size"))
    targets = small(scratch.save(source_targets(sizes, weights, share, cap), "targets"))
    h = histogram.join(targets.select("k", "source_size", "target"), "k")
    fitted = h.groupBy("k").applyInPandas(_fit, "k string, size long, n long, times long, extra long")
    fitted = scratch.save(fitted.join(targets.select("k", "source_size", "target"), "k"), "fitted")

    d = d.join(small(fitted), ["k", "size"])
    plain = d.where("extra = 0 or extra = n").withColumn("copies", F.col("times") + (F.col("extra") > 0).cast("long"))
    # Only lengths of which some but not all documents are taken once more need an order.
    part = d.where("extra > 0 and extra < n").withColumn("h", F.xxhash64(F.lit(seed), F.col("doc_id")))
    part = part.withColumn("b", F.pmod(F.shiftright("h", 20), F.lit(BUCKETS)).cast("int"))
    part = part.withColumn("r", F.row_number().over(Window.partitionBy("k", "size", "b").orderBy("h", "doc_id", *own)))
    # Counts by bucket give where each bucket's ranks begin among all documents of its source and length.
    c = part.groupBy("k", "size", "b").agg(F.max("r").alias("m"))
    so_far = Window.partitionBy("k", "size").orderBy("b").rowsBetween(Window.unboundedPreceding, -1)
    c = c.withColumn("start", F.coalesce(F.sum("m").over(so_far), F.lit(0))).drop("m")
    part = part.join(c, ["k", "size", "b"]).withColumn("copies", F.col("times") + (F.col("r") + F.col("start") <= F.col("extra")).cast("long"))
    out = plain.select(*own, *_OUT).unionByName(part.select(*own, *_OUT))
    copies = F.when(F.col("size") > 0, F.col("copies")).otherwise(F.lit(0)).cast("long")
    return out.withColumn("copies", copies).withColumn("taken", F.col("copies") * F.col("size"))


_OUT = ("doc_id", "source", "size", "source_size", "target", "copies")
