"""Snapshots to hash graphs: files and directories to nodes and edges."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.chunking import FixedBlocks, chunk
from ..functions.chunklist import Flat, build_lists
from ..functions.serde import n_bytes, node_hash
from ..scratch import Scratch
from ..sources.snapshots import with_dirs

KEYS = ["instance", "version"]


@dataclass
class Graph:
    """Nodes of many versions, each once a version that holds it; edges can be rebuilt from children."""

    node: DataFrame  # instance, version, hash, kind, level, n_children, data_bytes, n_bytes
    body: DataFrame  # hash, kind, children, data: each node once
    root: DataFrame  # instance, version, root_hash, snapshot_bytes, n_files
    file_root: DataFrame  # instance, version, path, mtime, size, hash, cid
    below: DataFrame  # cid, hash: nodes under the files of a content


def metadata(name: Column, kind: str, mtime: Column | None, size: Column | None) -> Column:
    stamp = F.lit("0") if mtime is None else F.unix_seconds(mtime).cast("string")
    return F.concat_ws("|", name, F.lit(kind), stamp, F.lit("0") if size is None else size.cast("string")).cast("binary")


def encode(files: DataFrame, scratch: Scratch, chunker=FixedBlocks(1024), lists=Flat()) -> Graph:
    """files(instance, version, path, mtime, content string or binary), all versions at once.

    A content is cut once, whatever number of files and versions hold it. Directories are made
    bottom-up, one aggregate for each depth.
    """
    f = files.withColumn("content", F.col("content").cast("binary"))
    f = f.withColumn("cid", F.md5("content")).withColumn("size", F.octet_length("content").cast("long"))
    contents = f.select("cid", "content").dropDuplicates(["cid"]).withColumnRenamed("cid", "file_id")
    names = scratch.save(f.select(*KEYS, "path", "mtime", "size", "cid"), "files")
    chunks = chunk(contents, chunker).select("file_id", "ordinal", "data", node_hash("chunk", None, F.col("data")).alias("hash"), F.octet_length("data").alias("data_bytes"))
    chunks = scratch.save(chunks, "chunks")
    list_nodes, tops = build_lists(chunks.select("file_id", "ordinal", "hash"), lists, scratch)
    tops = scratch.save(tops, "tops")

    name = F.substring_index("path", "/", -1)
    files2 = names.join(tops.withColumnRenamed("file_id", "cid"), "cid", "left")
    files2 = files2.withColumn("children", F.coalesce("children", F.array().cast("array<binary>"))).withColumn("data", metadata(name, "file", F.col("mtime"), F.col("size")))
    files2 = files2.withColumn("hash", node_hash("file", F.col("children"), F.col("data"))).withColumn("name", name)
    parent = F.substring(F.col("path"), F.lit(1), F.length("path") - F.length("name") - 1)
    files2 = scratch.save(files2.withColumn("parent", parent), "file_nodes")

    dirs = scratch.save(with_dirs(names, KEYS), "dirs")
    deepest = dirs.agg(F.max("depth")).first()[0]
    member = files2.select(*KEYS, "parent", "name", "hash")
    made = None
    for depth in range(deepest if deepest is not None else -1, -1, -1):
        here = dirs.where(F.col("depth") == depth).select(*KEYS, F.col("path").alias("parent"), F.col("parent").alias("above"), F.col("name").alias("own"))
        kids = member.groupBy(*KEYS, "parent").agg(F.transform(F.array_sort(F.collect_list(F.struct("name", "hash"))), lambda x: x["hash"]).alias("children"))
        level = here.join(kids, [*KEYS, "parent"]).withColumn("data", metadata(F.col("own"), "dir", None, None))
        level = scratch.save(level.withColumn("hash", node_hash("dir", F.col("children"), F.col("data"))), f"dirs{depth}")
        made = level if made is None else made.unionByName(level)
        up = level.select(*KEYS, F.col("above").alias("parent"), F.col("own").alias("name"), "hash")
        member = files2.select(*KEYS, "parent", "name", "hash").where(F.size(F.split("parent", "/")) - 1 == depth - 1).unionByName(up)

    none = F.array().cast("array<binary>")
    chunk_body = chunks.select("hash", F.lit("chunk").alias("kind"), none.alias("children"), "data")
    list_body = list_nodes.select("hash", F.lit("list").alias("kind"), "children", F.lit(b"").alias("data"))
    file_body = files2.select("hash", F.lit("file").alias("kind"), "children", "data")
    body = chunk_body.unionByName(list_body).unionByName(file_body)
    if made is not None:
        body = body.unionByName(made.select("hash", F.lit("dir").alias("kind"), "children", "data"))
    body = body.dropDuplicates(["hash"])

    # Which version holds which node: hashes and sizes alone, no payload.
    own = chunks.select("file_id", "hash", F.lit("chunk").alias("kind"), F.lit(0).alias("n_children"), "data_bytes")
    own = own.unionByName(list_nodes.select("file_id", "hash", F.lit("list").alias("kind"), F.size("children").alias("n_children"), F.lit(0).alias("data_bytes")))
    own = scratch.save(own.distinct(), "own")
    held = names.select(*KEYS, F.col("cid").alias("file_id")).distinct().join(own, "file_id").drop("file_id")
    slim = lambda df, kind: df.select(*KEYS, "hash", F.lit(kind).alias("kind"), F.size("children").alias("n_children"), F.octet_length("data").alias("data_bytes"))
    held = held.unionByName(slim(files2, "file"))
    if made is not None:
        held = held.unionByName(slim(made, "dir"))
    held = held.distinct().withColumn("n_bytes", (F.lit(5) + F.col("n_children") * 17 + F.col("data_bytes")).cast("long"))
    totals = names.groupBy(*KEYS).agg(F.sum("size").cast("long").alias("snapshot_bytes"), F.count(F.lit(1)).alias("n_files"))
    if made is not None:
        roots = made.where(F.col("parent") == "").select(*KEYS, F.col("hash").alias("root_hash"))
        totals = totals.join(roots, KEYS)
    return Graph(scratch.save(held, "held"), body, totals, files2.select(*KEYS, "path", "mtime", "size", "hash", "cid"), own.select(F.col("file_id").alias("cid"), "hash"))


def edges(body: DataFrame) -> DataFrame:
    """(parent, ordinal, child) of nodes with their children."""
    return body.select(F.col("hash").alias("parent"), F.posexplode("children").alias("ordinal", "child"))


__all__ = ["Graph", "edges", "encode", "metadata", "n_bytes"]
