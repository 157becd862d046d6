"""Questions about hash graphs: roots, completeness, cycles, differences, reach and sharing.

body: hash, kind, children, data, each node once. edge: parent, ordinal, child. A hash that occurs
twice in body is two copies of one node. Null hashes are ignored by joins.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.serde import digest, node_hash, serialize, unpack
from ..scratch import Scratch
from .loops import MOST_ROUNDS, walk


def roots(body: DataFrame, edge: DataFrame) -> DataFrame:
    """Nodes that no node points to."""
    return body.select("hash").distinct().join(edge.select(F.col("child").alias("hash")), "hash", "left_anti")


def is_rooted(body: DataFrame, edge: DataFrame, scratch: Scratch) -> bool:
    """One node without parents, from which every other one is reached."""
    top = scratch.save(roots(body, edge), "roots")
    if top.limit(2).count() != 1:
        return False
    return not body.select("hash").join(walk(edge, top, scratch), "hash", "left_anti").head(1)


def missing(body: DataFrame, edge: DataFrame) -> DataFrame:
    """Hashes that are pointed to but held by no node: an incomplete graph has some."""
    return edge.select(F.col("child").alias("hash")).join(body.select("hash"), "hash", "left_anti").distinct()


def is_acyclic(edge: DataFrame, scratch: Scratch) -> bool:
    """Takes away nodes without children until none is left, or none can be taken."""
    e = scratch.save(edge.select("parent", "child").distinct(), "edges")
    for _ in range(MOST_ROUNDS):
        if not e.head(1):
            return True
        inner = e.select(F.col("parent").alias("child")).distinct()
        rest = scratch.save(e.join(inner, "child", "left_semi").select("parent", "child"), "edges")
        if rest.count() == e.count():
            return False
        e = rest
    return False


def assemble(serialized: DataFrame, width: int = 17) -> DataFrame:
    """Edges (parent, ordinal, child) from a bag of serialized nodes in any order: identity is recomputed, nothing else is told."""
    n = unpack(F.col("bytes"), width)
    s = serialized.select(F.when(n["kind"].isNotNull(), digest(F.col("bytes"))).alias("parent"), n["children"].alias("children"))
    known = s.select(F.col("parent").alias("child")).distinct()
    e = s.dropDuplicates(["parent"]).select("parent", F.posexplode("children").alias("ordinal", "child"))
    return e.join(known, "child", "left_semi").select("parent", "ordinal", "child")


def serialized(body: DataFrame) -> DataFrame:
    return body.select("hash", serialize(F.col("kind"), F.col("children"), F.col("data")).alias("bytes"))


def diff(old: DataFrame, new: DataFrame, keys: list[str] | None = None) -> DataFrame:
    """(keys, kind, status, n, bytes): nodes that both hold, only the old and only the new; keys tell graphs apart."""
    keys = keys or []
    side = lambda df, n: df.select(*keys, "hash", "kind", "n_bytes").distinct().withColumn(n, F.lit(1))
    both = side(old, "_o").join(side(new, "_n"), [*keys, "hash", "kind", "n_bytes"], "full_outer")
    status = F.when(F.col("_o").isNull(), "new").when(F.col("_n").isNull(), "old").otherwise("shared")
    return both.groupBy(*keys, "kind", status.alias("status")).agg(F.count(F.lit(1)).alias("n"), F.sum("n_bytes").cast("long").alias("bytes"))


def reach(edge: DataFrame, start: DataFrame, scratch: Scratch) -> DataFrame:
    """(root, hash) for start(root): the subgraph under each root."""
    return walk(edge, start.select("root", F.col("root").alias("hash")), scratch, label=["root"])


def ancestors(edge: DataFrame, hashes: DataFrame, scratch: Scratch) -> DataFrame:
    """All nodes from which one of the given ones is reached, these included."""
    return walk(edge, hashes, scratch, "child", "parent")


def size_of(edge: DataFrame, body: DataFrame, start: DataFrame, scratch: Scratch) -> DataFrame:
    """(root, n_nodes, n_bytes) of the distinct nodes under each root."""
    from ..functions.serde import n_bytes

    sized = body.select("hash", n_bytes(F.col("children"), F.col("data")).alias("b"))
    return reach(edge, start, scratch).join(sized, "hash").groupBy("root").agg(F.count(F.lit(1)).alias("n_nodes"), F.sum("b").cast("long").alias("n_bytes"))


def sanitize(body: DataFrame, root: DataFrame, scratch: Scratch) -> DataFrame:
    """Nodes whose bytes hash to their name and which the root (hash) reaches; strays and corrupt ones go."""
    good = scratch.save(body.where(node_hash(F.col("kind"), F.col("children"), F.col("data")) == F.col("hash")), "good")
    e = good.select(F.col("hash").alias("parent"), F.explode("children").alias("child"))
    return good.join(walk(e, root, scratch), "hash", "left_semi")


def fan_in(edge: DataFrame) -> DataFrame:
    """(n_parents, n_nodes): how many nodes have so many distinct parents."""
    per = edge.groupBy("child").agg(F.count_distinct("parent").alias("n_parents"))
    return per.groupBy("n_parents").agg(F.count(F.lit(1)).alias("n_nodes"))


def shared_contents(body: DataFrame) -> DataFrame:
    """Content nodes that files of different metadata share: (child, n_parents)."""
    f = body.where(F.col("kind") == "file").select(F.col("hash").alias("parent"), F.explode("children").alias("child"))
    return f.groupBy("child").agg(F.count_distinct("parent").alias("n_parents")).where("n_parents > 1")


def same(a: DataFrame, b: DataFrame) -> DataFrame:
    """Versions (of a and of b) with equal roots are equal graphs: (version_a, version_b, same)."""
    x = a.select("instance", F.col("version").alias("version_a"), F.col("root_hash").alias("ra"))
    y = b.select("instance", F.col("version").alias("version_b"), F.col("root_hash").alias("rb"))
    return x.join(y, "instance").select("instance", "version_a", "version_b", (F.col("ra") == F.col("rb")).alias("same"))
