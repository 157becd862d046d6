"""Level-by-level walks over edges, each round one join; rounds are bounded by the graph's depth."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..scratch import Scratch

MOST_ROUNDS = 64
#: Rows up to which a frontier is broadcast to the edges; beyond, the join shuffles.
FRONTIER_ROWS = 500_000


def walk(edge: DataFrame, start: DataFrame, scratch: Scratch, source: str = "parent", target: str = "child", label: list[str] | None = None) -> DataFrame:
    """(label..., hash) of all nodes that the start nodes (label..., hash) reach along edges, themselves included.

    A node reached along several paths is visited once for each label.
    """
    keys = [*(label or []), "hash"]
    seen = front = scratch.save(start.select(*keys).distinct(), "front")
    edge = edge.select(F.col(source).alias("_s"), F.col(target).alias("_t")).distinct()
    for _ in range(MOST_ROUNDS):
        n = front.limit(FRONTIER_ROWS + 1).count()
        if not n:
            return seen
        small = F.broadcast(front) if n <= FRONTIER_ROWS else front
        step = edge.join(small, F.col("_s") == F.col("hash")).select(*(label or []), F.col("_t").alias("hash")).distinct()
        front = scratch.save(step.join(seen, keys, "left_anti"), "front")
        seen = seen.unionByName(front)
    raise RuntimeError("the graph is deeper than MOST_ROUNDS, or has a cycle")
