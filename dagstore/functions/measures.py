"""Cost and accuracy measures: one pass over the upload log and one shuffle by instance.

log: one row an upload, see operators.protocol.upload_log. Summary rows have a null instance and
are told apart by scope: avg is the mean of instance means, all the mean over every upload, med the
median of instance means.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

KEYS = ["instance", "version"]
# Corruption model of the transport.
PACKET_BYTES, ERROR_RATE, CHECKSUM_BITS = 1500, 0.01, 16


def ratio(a: Column, b: Column) -> Column:
    return F.when(b != 0, a / b)


def scopes(df: DataFrame, *cols: str) -> DataFrame:
    """Rows by instance, and the rows avg, all and med over them, of the means of the given columns."""
    per = df.groupBy("instance").agg(*(F.avg(c).alias(c) for c in cols)).withColumn("scope", F.lit("instance"))
    none = F.lit(None).cast("int").alias("instance")
    avg = per.agg(*(F.avg(c).alias(c) for c in cols)).select(none, *cols, F.lit("avg").alias("scope"))
    med = per.agg(*(F.percentile(c, 0.5).alias(c) for c in cols)).select(none, *cols, F.lit("med").alias("scope"))
    every = df.agg(*(F.avg(c).alias(c) for c in cols)).select(none, *cols, F.lit("all").alias("scope"))
    return per.select("instance", *cols, "scope").unionByName(avg).unionByName(med).unionByName(every)


def ratios(log: DataFrame, held: DataFrame, sent: DataFrame) -> DataFrame:
    """By upload: upload, within, across and both ratios, with metadata and for chunk payload alone."""
    own = held.groupBy(*KEYS).agg(F.sum("n_bytes").alias("own"), F.sum(F.when(F.col("kind") == "chunk", F.col("n_bytes"))).alias("own_data"))
    new = sent.groupBy(*KEYS).agg(F.sum("n_bytes").alias("new"), F.sum(F.when(F.col("kind") == "chunk", F.col("n_bytes"))).alias("new_data"))
    d = log.join(own, KEYS).join(new, KEYS, "left").na.fill(0)
    r = {"upload": ("new", "snapshot_bytes"), "within": ("own", "snapshot_bytes"), "across": ("new", "own"), "both": ("new", "snapshot_bytes"), "upload_data": ("new_data", "snapshot_bytes"), "within_data": ("own_data", "snapshot_bytes"), "across_data": ("new_data", "own_data")}
    return d.select(*KEYS, "is_full", "snapshot_bytes", "own", "new", *(ratio(F.col(a), F.col(b)).alias(k) for k, (a, b) in r.items()))


def eligible(attempts: DataFrame, order: list[str]) -> DataFrame:
    """Uploads that succeeded without a restart and directly follow a success of their instance."""
    by = Window.partitionBy("instance").orderBy(*order)
    ok = (F.col("outcome") == "ok") & (F.col("restarts") == 0) & (F.lag("outcome").over(by) == "ok")
    return attempts.withColumn("eligible", F.coalesce(ok, F.lit(False)))


def outcomes(attempts: DataFrame, order: list[str]) -> DataFrame:
    """Shares of outcomes, restarts, and success if an abort that a later success supersedes counts as one."""
    by = Window.partitionBy("instance").orderBy(*order)
    a = attempts.withColumn("_next", F.lead("outcome").over(by))
    ok = F.col("outcome") == "ok"
    redeemed = ok | ((F.col("outcome") == "abort") & (F.col("_next") == "ok"))
    return a.groupBy("instance").agg(
        F.count(F.lit(1)).alias("n"), F.sum(ok.cast("long")).alias("n_ok"), F.sum((F.col("outcome") == "abort").cast("long")).alias("n_abort"),
        F.sum("restarts").cast("long").alias("n_restarts"), F.avg(ok.cast("double")).alias("ok_share"), F.avg(F.coalesce(redeemed, F.lit(False)).cast("double")).alias("ok_superseded"),
    )


def bandwidth(log: DataFrame, keys: list[str], sigmas: float = 3.0) -> DataFrame:
    """Regression of seconds on bits: overhead, Kbit/s and R2 by key, after points beyond so many deviations are dropped once."""
    def line(df: DataFrame) -> DataFrame:
        return df.groupBy(*keys).agg(F.regr_slope("upload_s", "kbits").alias("slope"), F.regr_intercept("upload_s", "kbits").alias("overhead_s"), F.regr_r2("upload_s", "kbits").alias("r2"), F.count(F.lit(1)).alias("n"))

    first = line(log).select(*keys, "slope", "overhead_s")
    r = log.join(first, keys).withColumn("_r", F.col("upload_s") - F.col("overhead_s") - F.col("slope") * F.col("kbits"))
    sd = F.stddev_pop("_r").over(Window.partitionBy(*keys))
    r = r.withColumn("_sd", sd).where(F.abs("_r") <= sigmas * F.col("_sd") + 1e-9)
    out = line(r.select(*log.columns))
    return out.select(*keys, (1 / F.col("slope")).alias("kbit_s"), "overhead_s", "r2", "n")


def boxplot(df: DataFrame, value: str, keys: list[str]) -> DataFrame:
    q = lambda p: F.percentile(value, p)
    return df.groupBy(*keys).agg(F.min(value).alias("least"), q(0.25).alias("q1"), q(0.5).alias("median"), q(0.75).alias("q3"), F.max(value).alias("most"))


def tail(df: DataFrame, value: str) -> DataFrame:
    """Slope of the logarithm of the share that is longer against the logarithm of length; -1 is a tail like 1/t."""
    by = Window.orderBy(F.desc(value))
    per = df.groupBy(value).agg(F.count(F.lit(1)).alias("k"))
    s = per.withColumn("more", F.sum("k").over(by)).where(F.col(value) > 0)
    return s.agg(F.regr_slope(F.log(F.col("more").cast("double")), F.log(F.col(value).cast("double"))).alias("slope"), F.sum("k").alias("n"))


def corruption_interval() -> float:
    """Bytes between errors that the transport's checksum misses."""
    return PACKET_BYTES / (ERROR_RATE * 2.0**-CHECKSUM_BITS)


def chunk_stats(chunks: DataFrame, keys: list[str]) -> DataFrame:
    """Mean and variance of chunk length, and the expected size of the chunk that a random edit hits."""
    g = chunks.groupBy(*keys).agg(F.count(F.lit(1)).alias("n"), F.avg("length").alias("mean"), F.var_pop("length").alias("variance"))
    return g.withColumn("expected_change", F.col("mean") + F.col("variance") / F.col("mean"))


def change_overhead(files: DataFrame, mean: int = 4000, pointer: int = 17, k: int = 241) -> DataFrame:
    """files(file_bytes): chunks, list bytes of a flat list, and bytes resent for a small change with a flat list and with levels."""
    n = F.ceil(F.col("file_bytes") / mean)
    l1 = F.when(n >= 2, F.ceil(n / k)).otherwise(0)
    l2 = F.when(l1 >= 2, F.ceil(l1 / k)).otherwise(0)
    d = files.select("file_bytes", n.cast("long").alias("n_chunks"), (n * pointer).cast("long").alias("flat_list"), l1.cast("long").alias("level1"), l2.cast("long").alias("level2"))
    flat = F.lit(mean) + F.col("flat_list")
    tree = F.lit(mean) + F.when(F.col("level1") > 0, F.least(F.col("n_chunks"), F.lit(k)) * pointer).otherwise(0) + F.when(F.col("level2") > 0, F.least(F.col("level1"), F.lit(k)) * pointer).otherwise(0)
    return d.withColumn("flat_change", flat.cast("long")).withColumn("tree_change", tree.cast("long"))


def cumulative(log: DataFrame, sent: DataFrame) -> DataFrame:
    """By upload: all bytes stored so far against the bytes of the snapshots so far."""
    s = sent.groupBy(*KEYS).agg(F.sum("n_bytes").alias("new"))
    by = Window.partitionBy("instance").orderBy("version").rowsBetween(Window.unboundedPreceding, 0)
    d = log.join(s, KEYS, "left").na.fill(0)
    d = d.withColumn("stored", F.sum("new").over(by).cast("long")).withColumn("snapshots", F.sum("snapshot_bytes").over(by).cast("long"))
    return d.select(*KEYS, "stored", "snapshots", (F.col("stored") / F.col("snapshots")).alias("ratio"))


def attribution(occurrences: DataFrame) -> DataFrame:
    """Chunk bytes by where they were found: new, under the same path before, under another path before, or elsewhere in the version.

    occurrences: instance, version, path, hash, n_bytes (of chunks).
    """
    o = occurrences.groupBy(*KEYS, "path", "hash").agg(F.first("n_bytes").alias("n_bytes"), F.count(F.lit(1)).alias("copies"))
    same = Window.partitionBy("instance", "path", "hash").orderBy("version")
    every = Window.partitionBy("instance", "hash")
    o = o.withColumn("_before", F.lag("version").over(same)).withColumn("_first", F.min("version").over(every))
    o = o.withColumn("_lead", F.min("path").over(Window.partitionBy(*KEYS, "hash")))
    where = (
        F.when(F.col("_before").isNotNull(), "same path").when(F.col("_first") < F.col("version"), "other path, earlier")
        .when(F.col("path") != F.col("_lead"), "other path, same version").otherwise("new")
    )
    first = o.groupBy("instance", "version", where.alias("found")).agg(F.sum("n_bytes").alias("bytes"))
    return first.groupBy("found").agg(F.sum("bytes").cast("long").alias("bytes"))
