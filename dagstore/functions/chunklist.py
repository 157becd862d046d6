"""Lists of chunk hashes above a file's chunks: flat, cut every n entries, or cut at landmarks, level upon level."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from ..scratch import Scratch
from .serde import node_hash


@dataclass(frozen=True)
class Flat:
    """All chunks directly under the file."""


@dataclass(frozen=True)
class EveryN:
    n: int = 241

    def __post_init__(self):
        if self.n < 2:
            raise ValueError("groups of one entry never shorten a list")


@dataclass(frozen=True)
class Landmark:
    """A hash whose value is -1 modulo k closes a group; repeated until a list has fewer than `threshold` entries."""

    k: int = 241
    threshold: int = 2

    def __post_init__(self):
        if self.threshold < 2:
            raise ValueError("a list of one entry is as short as lists get")


def landmark_value(h: str | Column) -> Column:
    """The low 60 bits of a hash."""
    return F.conv(F.substring(F.hex(h), -15, 15), 16, 10).cast("long")


def _group(level: DataFrame, how) -> DataFrame:
    """(file_id, ordinal, hash) with the group that each entry falls in."""
    if isinstance(how, EveryN):
        return level.withColumn("g", F.floor(F.col("ordinal") / how.n).cast("int"))
    by = Window.partitionBy("file_id").orderBy("ordinal")
    closing = (F.pmod(landmark_value("hash"), F.lit(how.k)) == how.k - 1).cast("int")
    level = level.withColumn("_c", closing)
    level = level.withColumn("g", F.coalesce(F.sum("_c").over(by.rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)).cast("int")).drop("_c")
    # A level that would not shrink is merged in pairs instead, so that every list comes to an end.
    n, groups = F.count(F.lit(1)).over(Window.partitionBy("file_id")), F.max("g").over(Window.partitionBy("file_id")) + 1
    return level.withColumn("g", F.when(groups < n, F.col("g")).otherwise(F.floor(F.col("ordinal") / 2).cast("int")))


def one_level(level: DataFrame, how) -> DataFrame:
    """(file_id, ordinal, hash) of a level to (file_id, ordinal, hash, children) of the one above."""
    g = _group(level, how).groupBy("file_id", F.col("g").alias("ordinal")).agg(F.transform(F.array_sort(F.collect_list(F.struct("ordinal", "hash"))), lambda x: x["hash"]).alias("children"))
    return g.withColumn("hash", node_hash("list", F.col("children"), None))


def build_lists(chunks: DataFrame, how, scratch: Scratch) -> tuple[DataFrame, DataFrame]:
    """chunks(file_id, ordinal, hash) to list nodes (file_id, level, ordinal, hash, children) and tops (file_id, children).

    tops has what a file's metadata node points to: the last list node, the only chunk, or with Flat
    all chunks. Files of fewer than two chunks get no list. Only files that are still long go on to
    the next level, so later rounds are small; every level shortens each list that is left, so the
    loop ends, and no file leaves it without a top.
    """
    spark = chunks.sparkSession
    kind = chunks.schema["file_id"].dataType.simpleString()
    empty = spark.createDataFrame([], f"file_id {kind}, level int, ordinal int, hash binary, children array<binary>")
    ordered = F.transform(F.array_sort(F.collect_list(F.struct("ordinal", "hash"))), lambda x: x["hash"]).alias("children")
    if isinstance(how, Flat):
        return empty, chunks.groupBy("file_id").agg(ordered)
    at, lists, tops, level = chunks.select("file_id", F.col("ordinal").cast("int").alias("ordinal"), "hash"), empty, None, 0
    threshold = getattr(how, "threshold", 2)
    while True:
        sized = at.withColumn("n", F.count(F.lit(1)).over(Window.partitionBy("file_id")))
        done = sized.where(F.col("n") < threshold).groupBy("file_id").agg(ordered)
        tops = done if tops is None else tops.unionByName(done)
        rest = sized.where(F.col("n") >= threshold).drop("n")
        if level and not at.head(1):
            return lists, tops
        level += 1
        made = scratch.save(one_level(rest, how), f"level{level}")
        lists = lists.unionByName(made.select("file_id", F.lit(level).alias("level"), "ordinal", "hash", "children"))
        at = made.select("file_id", "ordinal", "hash")
