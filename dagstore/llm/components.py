"""Connected components by alternating star operations; every round is joins and aggregates on edges."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..scratch import Scratch


def connected_components(edges: DataFrame, scratch: Scratch, most_rounds: int = 50) -> DataFrame:
    """Edges (a, b) of longs to (key, comp): the smallest key that each linked key can reach."""
    e = scratch.save(edges.where("a <> b").select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b")).distinct(), "edges")
    before = None
    for _ in range(most_rounds):
        # Large star: every larger neighbour of u points to the least of u and its neighbours.
        both = e.unionByName(e.select(F.col("b").alias("a"), F.col("a").alias("b")))
        least = both.groupBy(F.col("a").alias("u")).agg(F.least(F.min("b"), F.first("a")).alias("m"))
        large = both.join(least, F.col("a") == F.col("u")).where(F.col("b") > F.col("a")).select(F.col("m").alias("a"), "b").distinct()
        # Small star: u and its smaller neighbours point to the least of them.
        least = large.groupBy(F.col("b").alias("u")).agg(F.min("a").alias("m"))
        small_star = large.join(least, F.col("b") == F.col("u")).where(F.col("a") != F.col("m")).select(F.col("m").alias("x"), F.col("a").alias("y"))
        e2 = small_star.unionByName(least.select(F.col("m").alias("x"), F.col("u").alias("y")))
        e2 = scratch.save(e2.select(F.least("x", "y").alias("a"), F.greatest("x", "y").alias("b")).distinct(), "stars")
        now = e2.agg(F.count(F.lit(1)), F.sum(F.xxhash64("a", "b").cast("decimal(20,0)"))).first()
        e = e2
        if tuple(now) == before:
            break
        before = tuple(now)
    else:
        raise RuntimeError("components did not settle")
    members = e.select(F.col("b").alias("key"), F.col("a").alias("comp"))
    return scratch.save(members.unionByName(e.select(F.col("a").alias("key"), F.col("a").alias("comp")).distinct()).distinct(), "components")
