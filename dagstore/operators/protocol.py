"""Incremental upload: which nodes are asked for, which are sent, and what that costs on the wire.

held: instance, version, hash, kind, n_bytes (which version holds which node). Uploads of an instance
run in version order against the store that earlier ones left. Since nothing is deleted, a node is
sent in the first version that holds it, so all uploads of all instances are one aggregate.
"""

from __future__ import annotations

import zlib

import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from ..scratch import Scratch
from .loops import MOST_ROUNDS

KEYS = ["instance", "version"]
# The byte accounting of messages.
QUERY_BYTES, REPLY_BYTES, ACK_BYTES, BATCH_HEADER = 17, 1, 17, 32
BATCH_NODES = 50


def absent(source: DataFrame, index: DataFrame) -> DataFrame:
    """Nodes of a source that a store's index (hash) lacks, each once: one anti-join on hashes alone."""
    return source.dropDuplicates(["hash"]).join(index.select("hash"), "hash", "left_anti")


def sent_by_hash(held: DataFrame) -> DataFrame:
    """(instance, version, hash, kind, n_bytes) of what each upload sends when every node is asked for."""
    first = held.groupBy("instance", "hash", "kind", "n_bytes").agg(F.min("version").alias("version"))
    return first.select("instance", "version", "hash", "kind", "n_bytes")


def sent_after_deletions(held: DataFrame, keep: int) -> DataFrame:
    """What uploads send if only the last `keep` versions survive before each: nodes not held by any of these."""
    by = Window.partitionBy("instance", "hash").orderBy("version")
    h = held.select(*KEYS, "hash", "kind", "n_bytes").distinct().withColumn("_p", F.lag("version").over(by))
    return h.where(F.col("_p").isNull() | (F.col("_p") < F.col("version") - keep)).drop("_p")


def sent_whole(files: DataFrame) -> DataFrame:
    """No compression: (instance, version, sent) counts every byte of every file."""
    return files.groupBy(*KEYS).agg(F.sum("size").cast("long").alias("sent"))


def absent_by_root(edge: DataFrame, root: DataFrame, index: DataFrame, scratch: Scratch, three_way: bool = False, label: list[str] | None = None) -> tuple[DataFrame, DataFrame]:
    """Compare by root: ask at the root, descend only where the store lacks the node or part of its graph.

    root: hash; index: hash, complete; both with the columns of label, which tell uploads apart.
    Returns asked(label, hash, level) and sent(label, hash). With a three-way reply a node that is
    present but incomplete is descended into without being sent again. The store is judged as it was
    at the start, and a node is asked once an upload.
    """
    keys = [*(label or []), "hash"]
    front = scratch.save(root.select(*keys).distinct(), "front")
    asked, sent = front.withColumn("level", F.lit(0)), None
    known = index.select(*keys, "complete").withColumn("have", F.lit(True))
    edge = edge.select(F.col("parent").alias("hash"), "child").distinct()
    for level in range(1, MOST_ROUNDS):
        reply = scratch.save(front.join(known, keys, "left").na.fill(False, ["have", "complete"]), "reply")
        negative = reply.where("not complete")
        out = negative.where("not have").select(*keys) if three_way else negative.select(*keys)
        sent = out if sent is None else sent.unionByName(out)
        step = edge.join(negative.select(*keys), "hash").select(*(label or []), F.col("child").alias("hash")).distinct()
        front = scratch.save(step.join(asked.select(*keys), keys, "left_anti"), "front")
        if not front.head(1):
            return asked, sent
        asked = asked.unionByName(front.withColumn("level", F.lit(level)))
    raise RuntimeError("the graph is deeper than MOST_ROUNDS")


def path_cache(file_root: DataFrame) -> DataFrame:
    """What a client remembers after an upload: instance, version, path, mtime and the file's root."""
    return file_root.select(*KEYS, "path", "mtime", F.col("hash").alias("cached"))


def with_cache(file_root: DataFrame, cache: DataFrame) -> DataFrame:
    """Files with the root that the cache of the version before knows for the same path and mtime, else null."""
    c = cache.select("instance", (F.col("version") + 1).alias("version"), "path", "mtime", "cached")
    return file_root.join(c, [*KEYS, "path", "mtime"], "left")


def hybrid(held: DataFrame, file_root: DataFrame, below: DataFrame, stored: DataFrame | None = None) -> DataFrame:
    """The deployed strategy, by upload: a file whose root the cache knows costs one root query, every other node a query of its own.

    below: cid, hash of the nodes under the files of a content. stored: instance, version, hash of the file roots
    that the store holds before each upload; without it every cached root is there, as nothing was deleted. A root
    that the store lacks by now is a negative reply: the file is generated anew and its nodes are asked for.
    """
    f = with_cache(file_root, path_cache(file_root)).withColumn("_asked", F.col("cached").isNotNull())
    if stored is None:
        f = f.withColumn("_hit", F.col("_asked"))
    else:
        s = stored.select(*KEYS, F.col("hash").alias("cached")).distinct().withColumn("_hit", F.lit(True))
        f = f.join(s, [*KEYS, "cached"], "left").na.fill(False, ["_hit"])
    root_q = f.groupBy(*KEYS).agg(F.sum(F.col("_asked").cast("long")).alias("root_queries"), F.sum(F.when(F.col("_hit"), 0).otherwise(F.col("size"))).cast("long").alias("bytes_scanned"))
    misses = f.where(~F.col("_hit"))
    nodes = misses.where(~F.col("_asked")).select(*KEYS, "hash").unionByName(misses.select(*KEYS, "cid").distinct().join(below, "cid").select(*KEYS, "hash"))
    dirs = held.where(F.col("kind") == "dir").select(*KEYS, "hash")
    node_q = nodes.unionByName(dirs).distinct().groupBy(*KEYS).agg(F.count(F.lit(1)).alias("node_queries"))
    return root_q.join(node_q, KEYS, "left").na.fill(0, ["node_queries"])


def batches(sent: DataFrame, order: list[Column], size: int = BATCH_NODES, keys: list[str] | None = None) -> DataFrame:
    """Adds `batch`: consecutive nodes in send order, `size` to a message, numbered within each upload."""
    by = Window.partitionBy(*(keys or KEYS)).orderBy(*order)
    return sent.withColumn("batch", F.floor((F.row_number().over(by) - 1) / size).cast("int"))


def zipped(batched: DataFrame, keys: list[str] | None = None, level: int = 6) -> DataFrame:
    """(keys, batch, raw, zipped): bytes of each message before and after compression as one stream; data holds each node's bytes."""
    keys = keys or KEYS

    def squeeze(pdf: pd.DataFrame) -> pd.DataFrame:
        whole = b"".join(bytes(x) for x in pdf.sort_values("seq")["data"])
        row = {k: [pdf[k].iloc[0]] for k in [*keys, "batch"]}
        return pd.DataFrame(row | {"raw": [len(whole)], "zipped": [len(zlib.compress(whole, level))]})

    schema = ", ".join(f"{k} {batched.schema[k].dataType.simpleString()}" for k in [*keys, "batch"]) + ", raw long, zipped long"
    return batched.groupBy(*keys, "batch").applyInPandas(squeeze, schema)


def wire_bytes(n_queries: Column, n_sent: Column, sent_bytes: Column) -> Column:
    """Unique bytes both ways: queries and replies, nodes and acknowledgements, and a header for each batch."""
    head = (F.ceil(n_queries / BATCH_NODES) + F.ceil(n_sent / BATCH_NODES)) * BATCH_HEADER
    return (n_queries * (QUERY_BYTES + REPLY_BYTES) + n_sent * ACK_BYTES + sent_bytes + head).cast("long")


def upload_log(held: DataFrame, root: DataFrame, sent: DataFrame, asked: DataFrame) -> DataFrame:
    """One row for each upload: sizes, what was sent by kind, queries and wire bytes; asked has root_queries and node_queries of each, as `hybrid` gives them."""
    per = held.groupBy(*KEYS).agg(F.count(F.lit(1)).alias("n_nodes"), F.sum("n_bytes").cast("long").alias("graph_bytes"))
    kind = lambda c, a: F.coalesce(F.sum(F.when(c, F.col("n_bytes"))), F.lit(0)).cast("long").alias(a)
    s = sent.groupBy(*KEYS).agg(kind(F.col("kind") == "chunk", "sent_data_bytes"), kind(F.col("kind") != "chunk", "sent_meta_bytes"), F.count(F.lit(1)).alias("n_sent"))
    q = asked.select(*KEYS, (F.col("root_queries") + F.col("node_queries")).cast("long").alias("n_queries"))
    log = root.select(*KEYS, "snapshot_bytes", "n_files").join(per, KEYS).join(s, KEYS, "left").join(q, KEYS, "left").na.fill(0)
    log = log.withColumn("wire_bytes", wire_bytes(F.col("n_queries"), F.col("n_sent"), F.col("sent_data_bytes") + F.col("sent_meta_bytes")))
    return log.withColumn("is_full", F.col("version") == F.min("version").over(Window.partitionBy("instance")))


def retransmit(sent: DataFrame, received: DataFrame, keys: list[str] | None = None) -> DataFrame:
    """Nodes to send again: those whose hash the receiver did not return."""
    on = [*(keys or []), "hash"]
    return sent.join(received.select(*on), on, "left_anti")


def restart(sent: DataFrame, order: list[Column], fraction: float) -> DataFrame:
    """(instance, version, part, n, bytes): what goes before and after a crash when `fraction` of the nodes are through."""
    by = Window.partitionBy(*KEYS).orderBy(*order)
    n = F.count(F.lit(1)).over(Window.partitionBy(*KEYS))
    part = F.when(F.row_number().over(by) <= F.floor(F.round(n * fraction, 6)), "before").otherwise("after")
    return sent.withColumn("part", part).groupBy(*KEYS, "part").agg(F.count(F.lit(1)).alias("n"), F.sum("n_bytes").cast("long").alias("bytes"))


# Ranks of kinds for sending parents before children.
RANK = {"dir": 0, "file": 1, "list": 2, "chunk": 3}


def send_order(name: str) -> list[Column]:
    """Orders in which an upload may send its nodes: parents first, children first, or as the hashes fall."""
    rank = F.element_at(F.create_map(*(F.lit(x) for p in RANK.items() for x in p)), F.col("kind"))
    return {"parents first": [rank, F.col("hash")], "children first": [-rank, F.col("hash")], "by hash": [F.col("hash")]}[name]


def unsupported(sent: DataFrame, edge: DataFrame, order: list[Column], fraction: float, kind: str = "file") -> DataFrame:
    """(instance, version, n_sent, n_unsupported): nodes of a kind that are through when an upload breaks off at a fraction, and those of them with a child that is not."""
    by = Window.partitionBy(*KEYS)
    done = F.row_number().over(by.orderBy(*order)) <= F.floor(F.round(F.count(F.lit(1)).over(by) * fraction, 6))
    s = sent.withColumn("done", done)
    after = s.where(~F.col("done")).select(*KEYS, F.col("hash").alias("child"))
    through = s.where(F.col("done") & (F.col("kind") == kind)).select(*KEYS, F.col("hash").alias("parent"))
    bad = through.join(edge.select("parent", "child").distinct(), "parent").join(after, [*KEYS, "child"]).select(*KEYS, "parent").distinct()
    bad = bad.groupBy(*KEYS).agg(F.count(F.lit(1)).alias("n_unsupported"))
    return through.groupBy(*KEYS).agg(F.count(F.lit(1)).alias("n_sent")).join(bad, KEYS, "left").na.fill(0, ["n_unsupported"])


def duplicate_sends(occurrences: DataFrame, order: list[Column], window: int) -> DataFrame:
    """The in-flight bug: a node that occurs again within `window` places of its first send goes out again.

    occurrences: instance, version, hash, n_bytes in traversal order. Returns n and bytes sent with the bug and fixed.
    """
    o = occurrences.withColumn("_i", F.row_number().over(Window.partitionBy(*KEYS).orderBy(*order)))
    o = o.withColumn("_f", F.min("_i").over(Window.partitionBy(*KEYS, "hash")))
    first = F.col("_i") == F.col("_f")
    again = first | (F.col("_i") < F.col("_f") + window)
    return o.groupBy(*KEYS).agg(
        F.sum(again.cast("long")).alias("n_bug"), F.sum(F.when(again, F.col("n_bytes"))).cast("long").alias("bytes_bug"),
        F.sum(first.cast("long")).alias("n_fixed"), F.sum(F.when(first, F.col("n_bytes"))).cast("long").alias("bytes_fixed"),
    )
