"""Workloads: version sequences encoded once and shared by the queries of a session."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.chunking import PROFILES, FixedBlocks, Lines
from ..functions.chunklist import Flat, Landmark
from ..operators.encode import Graph, encode
from ..scratch import Scratch
from ..sources import snapshots

CHUNKERS = {"fixed": (FixedBlocks(1024), Flat()), "lines": (Lines(), Flat()), **{p: (PROFILES[p], Landmark(k)) for p, k in (("lab", 8), ("mid", 64), ("paper", 241))}}
_made: dict[tuple, object] = {}


def remembered(spark: SparkSession, key: tuple, make):
    """A table that several queries read, materialised once for each application."""
    key = (spark.sparkContext.applicationId, *key)
    if key not in _made:
        _made[key] = make()
    return _made[key]


def files(spark: SparkSession, sf_dir: str, name: str = "w1") -> DataFrame:
    """instance, version, path, doc_id, mtime, content of a workload."""
    make = {
        "w1": lambda: snapshots.evolving(spark, sf_dir),
        "w9": lambda: snapshots.evolving(spark, sf_dir, keep_revisions=True),
        "w10": lambda: snapshots.corpus(spark, sf_dir).select(
            F.lit(1).alias("instance"), F.lit(1).alias("version"), F.concat(F.lit("/"), "lang", F.lit("/"), "source", F.lit("/"), F.col("doc_id").cast("string"), F.lit(".txt")).alias("path"),
            "doc_id", snapshots.day(F.lit(1)).alias("mtime"), F.col("text").alias("content"),
        ),
        "w12": lambda: snapshots.evolving(spark, sf_dir, always=True).where("version <= 2"),
        "w15": lambda: snapshots.from_pages(spark, sf_dir),
        "w16": lambda: snapshots.from_conversations(spark, sf_dir),
        "w17": lambda: assets(spark, sf_dir),
        "w18": lambda: vectors(spark, sf_dir),
    }[name]
    return remembered(spark, (sf_dir, "files", name), lambda: Scratch(spark).save(make(), name))


def assets(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Small tables as files, orders by month; version 2 changes nothing, version 3 adds the last month."""
    parts = None
    for t in ("region", "nation", "customer", "supplier", "part"):
        f = snapshots.from_dump(snapshots.table(spark, sf_dir, t), F.lit(t)).withColumn("since", F.lit(1))
        parts = f if parts is None else parts.unionByName(f)
    o = snapshots.table(spark, sf_dir, "orders")
    month = F.date_format("o_orderdate", "yyyy-MM")
    last = o.agg(F.max(month)).first()[0]
    o = snapshots.from_dump(o, F.concat(F.lit("orders-"), month)).withColumn("since", F.when(F.col("path") == f"/orders-{last}.txt", 3).otherwise(1))
    f = parts.unionByName(o).withColumn("version", F.explode(F.sequence("since", F.lit(3))))
    return f.select(F.lit(1).alias("instance"), "version", "path", F.lit(0).cast("long").alias("doc_id"), snapshots.day(F.col("since")).alias("mtime"), "content")


def float_hex(x):
    """The eight hex digits of a 32-bit float, least significant byte first, by arithmetic that is exact for normal numbers."""
    d = x.cast("double")
    a = F.abs(d)
    e = F.floor(F.log2(a))
    e = F.when(F.pow(F.lit(2.0), e) > a, e - 1).when(F.pow(F.lit(2.0), e + 1) <= a, e + 1).otherwise(e)  # where the logarithm was rounded
    normal = (e + 127) * (1 << 23) + ((a / F.pow(F.lit(2.0), e) - 1) * (1 << 23)).cast("long")
    bits = F.when(a == 0, F.lit(0)).when(e < -126, (a * 2.0**126 * 2.0**23).cast("long")).otherwise(normal)
    bits = bits + F.when(d < 0, F.lit(1 << 31)).otherwise(F.lit(0))
    h = F.lpad(F.hex(bits.cast("long")), 8, "0")
    return F.concat(*(F.substring(h, k, 2) for k in (7, 5, 3, 1)))


def vectors(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Embeddings as binary files by label: 32-bit floats in the order of vec_id, least significant byte first."""
    e = snapshots.table(spark, sf_dir, "embeddings").where("embedding is not null")
    e = e.select("label", "vec_id", F.array_join(F.transform("embedding", float_hex), "").alias("h"))
    e = e.groupBy("label").agg(F.array_join(F.transform(F.array_sort(F.collect_list(F.struct("vec_id", "h"))), lambda s: s["h"]), "").alias("h"))
    return e.select(F.lit(1).alias("instance"), F.lit(1).alias("version"), F.concat(F.lit("/vec/"), F.col("label").cast("string"), F.lit(".bin")).alias("path"), F.lit(0).cast("long").alias("doc_id"), snapshots.day(F.lit(1)).alias("mtime"), F.unhex("h").alias("content"))


def register_views(spark: SparkSession, sf_dir: str, name: str = "w1", chunker: str = "fixed") -> None:
    """Views for SQL: dag_node, dag_edge, dag_version_root and dag_held of an encoded workload."""
    g = graph(spark, sf_dir, name, chunker)
    g.body.createOrReplaceTempView("dag_node")
    g.body.select(F.col("hash").alias("parent"), F.posexplode("children").alias("ordinal", "child")).createOrReplaceTempView("dag_edge")
    g.root.createOrReplaceTempView("dag_version_root")
    g.node.createOrReplaceTempView("dag_held")


def graph(spark: SparkSession, sf_dir: str, name: str = "w1", chunker: str = "fixed") -> Graph:
    cut, lists = CHUNKERS[chunker]

    def make() -> Graph:
        scratch = Scratch(spark)
        g = encode(files(spark, sf_dir, name), scratch, cut, lists)
        return Graph(g.node, scratch.save(g.body, "body"), scratch.save(g.root, "root"), scratch.save(g.file_root, "file_root"), g.below)

    return remembered(spark, (sf_dir, "graph", name, chunker), make)
