"""SpotSigs fingerprints: chains of content words that follow common-word anchors.

Every occurrence of an anchor (a function word) gives one signature: the anchor and the next
`CHAIN` content words, hashed to 32 bits. A text's fingerprint is the set of its signatures; two
texts are compared by Jaccard similarity. Near-duplicate search deals fingerprints to partitions
of set length, so that a text meets only those whose length lets them be similar enough, and only
those that share one of its first signatures. All of it is DataFrame code.

Defined results: null counts as the empty text; a text without any signature has one made from all
its words, so that different texts of that kind differ; the empty text has that of no words. The
next document is the next lower doc_id, ties in the order of their texts' hash; after the last
comes the first; a null doc_id comes last. A table of one row is its own next document. Repeated
rows give repeated results; an empty table gives an empty result.
"""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from .common import positions, small

# Anchors, the commonest function words of four languages.
ANCHORS = (
    "the of and to in is that it for on was with as this by are from be at an a or not have has "
    "der die das und den von zu mit sich des auf für ist im dem nicht ein eine "
    "le la les un une que qui dans pour du sur par est pas et "
    "el los las en con del se es para como al su lo y"
).split()
CHAIN = 2
#: Documents in a run that is ordered as one group.
RUN_ROWS = 2000


def signature_words(text: Column) -> Column:
    """Lower-cased words without ASCII punctuation."""
    return F.array_remove(F.split(F.lower(text), "[\\x00-\\x2F\\x3A-\\x60\\x7B-\\x7F]+"), "")


def with_signatures(df: DataFrame, text: str, out: str) -> DataFrame:
    """Adds `out`, the text's set of signatures as a sorted array<int>."""
    w, c, p = f"_{out}_w", f"_{out}_c", f"_{out}_p"
    anchor = lambda x: x.isin(ANCHORS)
    df = df.withColumn(w, signature_words(F.coalesce(F.col(text), F.lit(""))))
    df = df.withColumn(c, F.filter(w, lambda x: ~anchor(x)))
    df = df.withColumn(p, F.filter(positions(F.size(w)), lambda i: anchor(F.col(w)[i])))
    # The k-th anchor, at word p, has p - k content words before it: its chain starts there.
    full = lambda i, k: i - k <= F.size(c) - CHAIN
    chain = lambda i, k: F.when(full(i, k), F.hash(F.col(w)[i], *(F.col(c)[i - k + j] for j in range(CHAIN))))
    sigs = F.array_compact(F.transform(p, chain))
    df = df.withColumn(out, F.array_sort(F.array_distinct(sigs)))
    return df.withColumn(out, F.when(F.size(out) == 0, F.array(F.hash(F.concat_ws(" ", w)))).otherwise(F.col(out))).drop(w, c, p)


def jaccard(a: str, b: str) -> Column:
    """Of two sets that aren't empty."""
    both = F.size(F.array_intersect(a, b))
    return both / (F.size(a) + F.size(b) - both)


def fingerprint(sigs: str) -> Column:
    """Set size and a 128-bit digest of the set, as text; equal sets have equal fingerprints."""
    return F.concat_ws("-", F.size(sigs).cast("string"), F.lower(F.concat(*(F.lpad(F.hex(F.xxhash64(F.lit(k), F.col(sigs))), 16, "0") for k in (1, 2)))))


def with_next(docs: DataFrame, value: Column, out: str) -> DataFrame:
    """Adds `out`, `value` of the next document by descending doc_id.

    Ids are cut into runs of even width; within a run a window orders them, so one shuffle deals
    the texts. A run's last row takes the first row of the next run that holds any, from a table
    of one row a run.
    """
    lo, hi, n = docs.agg(F.min("doc_id"), F.max("doc_id"), F.count(F.lit(1))).first()
    lo, hi = lo or 0, hi or 0
    width = (hi - lo) // max(1, n // RUN_ROWS) + 1
    d = docs.withColumn("_run", F.coalesce(F.floor((F.lit(hi) - F.col("doc_id")) / F.lit(width)), F.lit(1 << 62)).cast("long"))
    d = d.withColumn("_v", F.struct(value.alias("v"))).withColumn("_tie", F.struct(F.xxhash64("text").alias("h"), F.col("text").alias("t")))
    by = Window.partitionBy("_run").orderBy(F.col("doc_id").desc_nulls_last(), "_tie")

    heads = d.groupBy("_run").agg(F.max("doc_id").alias("_head"))  # reads ids alone
    heads = small(heads.select(F.col("_run").alias("_r"), "_head"))
    heads = d.join(heads, (F.col("_run") == F.col("_r")) & F.col("doc_id").eqNullSafe(F.col("_head")))
    heads = heads.groupBy("_run").agg(F.min_by("_v", "_tie").alias("_head_v"))
    runs = d.groupBy("_run").agg(F.lit(1).alias("_one")).drop("_one")
    order = Window.orderBy("_run")  # one row a run
    first = F.first("_run").over(order.rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing))
    runs = runs.select("_run", F.coalesce(F.lead("_run").over(order), first).alias("_of"))
    heads = runs.join(heads.withColumnRenamed("_run", "_of"), "_of").select(F.col("_run").alias("_r"), "_head_v")

    d = d.withColumn("_next", F.lead("_v").over(by))
    d = d.join(heads, F.col("_run") == F.col("_r"), "left")
    return d.withColumn(out, F.coalesce("_next", "_head_v")["v"]).drop("_run", "_r", "_tie", "_v", "_next", "_head_v")


def edited(docs: DataFrame) -> DataFrame:
    """doc_id, n_chars, sigs, edited (text), edited_sigs, next_sigs: a document, its edited text and its next document.

    The edited text ends in the beginning of the next document instead of its own last third.
    """
    d = docs.select("doc_id", F.coalesce(F.col("text"), F.lit("")).alias("text"))
    d = with_signatures(d, "text", "sigs")
    d = with_next(d, F.struct("text", "sigs"), "next")
    d = d.withColumn("n_chars", F.length("text").cast("long"))
    tail = F.floor(F.col("n_chars") / 3).cast("int")
    kept = F.substring("text", F.lit(1), (F.col("n_chars") - tail).cast("int"))
    d = d.withColumn("edited", F.concat(kept, F.substring(F.col("next.text"), F.lit(1), tail)))
    d = d.select("doc_id", "n_chars", "sigs", F.col("next.sigs").alias("next_sigs"), "edited")
    return with_signatures(d, "edited", "edited_sigs")


def near_duplicates(docs: DataFrame, threshold: float = 0.8) -> DataFrame:
    """Pairs (a, b, jaccard) of classes of equal fingerprints, plus nothing else: join with `classes` for their members.

    A class is represented by its smallest doc_id. Classes are dealt by set length: two sets are
    similar enough only if the smaller has at least threshold times the larger's length, so a set
    meets those of its own length range and the one above. Within that, both must share one of
    their first signatures in hash order, the prefix that a pair above the threshold cannot miss.
    """
    c = classes(docs).groupBy("class_id").agg(F.first("sigs").alias("sigs"))
    c = c.withColumn("n", F.size("sigs")).withColumn("part", F.floor(F.log(F.col("n").cast("double")) / F.lit(_log_inverse(threshold))).cast("int"))
    prefix = F.slice("sigs", F.lit(1), (F.col("n") - F.ceil(F.col("n") * threshold - 1e-9) + 1).cast("int"))
    left = c.select("class_id", "n", "part", F.explode(prefix).alias("sig"))
    right = left.withColumn("part", F.explode(F.array(F.col("part"), F.col("part") + 1)))
    a, b = right.alias("a"), left.alias("b")
    shorter = (F.col("a.n") < F.col("b.n")) | ((F.col("a.n") == F.col("b.n")) & (F.col("a.class_id") < F.col("b.class_id")))
    on = (F.col("a.sig") == F.col("b.sig")) & (F.col("a.part") == F.col("b.part")) & shorter & (F.col("a.n") >= F.col("b.n") * threshold - 1e-9)
    pairs = a.join(b, on).select(F.col("a.class_id").alias("x"), F.col("b.class_id").alias("y")).distinct()
    pairs = pairs.join(c.select(F.col("class_id").alias("x"), F.col("sigs").alias("sx")), "x").join(c.select(F.col("class_id").alias("y"), F.col("sigs").alias("sy")), "y")
    pairs = pairs.withColumn("jaccard", jaccard("sx", "sy")).where(F.col("jaccard") >= threshold)
    return pairs.select(F.least("x", "y").alias("a"), F.greatest("x", "y").alias("b"), "jaccard")


def classes(docs: DataFrame) -> DataFrame:
    """doc_id, class_id (the smallest doc_id of equal fingerprints) and sigs."""
    d = with_signatures(docs.select("doc_id", "text"), "text", "sigs").select("doc_id", "sigs", fingerprint("sigs").alias("f"))
    least = d.groupBy("f").agg(F.min("doc_id").alias("class_id"))
    return d.join(least, "f").select("doc_id", "class_id", "sigs")


def _log_inverse(threshold: float) -> float:
    return -math.log(threshold)
