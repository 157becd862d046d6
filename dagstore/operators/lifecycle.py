"""Version lifecycle, cache of expanded versions, quotas and concurrency."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

# Legal steps of a version, by the state before.
STEPS = {"created": "transferred", "transferred": "archived", "archived": "restored", "restored": "dropped", "dropped": "removed"}


def state(events: DataFrame, keys: list[str], order: list[str]) -> DataFrame:
    """Last event of each key, and the number of events that did not follow their predecessor legally."""
    by = Window.partitionBy(*keys).orderBy(*order)
    nxt = F.create_map(*(F.lit(x) for p in STEPS.items() for x in p))
    legal = F.coalesce(F.element_at(nxt, F.lag("event").over(by)) == F.col("event"), F.col("event") == "created")
    e = events.withColumn("_legal", legal)
    return e.groupBy(*keys).agg(F.max_by("event", F.struct(*order)).alias("state"), F.sum((~F.col("_legal")).cast("long")).alias("n_illegal"), F.count(F.lit(1)).alias("n_events"))


def cache_plan(uses: DataFrame, quota: Column) -> DataFrame:
    """uses(instance, version, last_used, bytes): the most recently used versions that fit the quota stay."""
    by = Window.partitionBy("instance").orderBy(F.desc("last_used"), F.desc("version"))
    total = F.sum("bytes").over(by.rowsBetween(Window.unboundedPreceding, 0))
    return uses.withColumn("running", total).withColumn("keep", F.col("running") <= quota)


def over_quota(usage: DataFrame, quota: Column) -> DataFrame:
    """(instance, used, over): bytes used and by how much a quota is passed."""
    u = usage.groupBy("instance").agg(F.sum("bytes").cast("long").alias("used"))
    return u.withColumn("over", F.greatest(F.col("used") - quota, F.lit(0)).cast("long"))


def max_concurrent(jobs: DataFrame, keys: list[str]) -> DataFrame:
    """jobs(keys, started, ended): the most jobs that ran at one time; an end at the same moment counts before a start."""
    up = jobs.select(*keys, F.col("started").alias("t"), F.lit(1).alias("d"))
    down = jobs.select(*keys, F.col("ended").alias("t"), F.lit(-1).alias("d"))
    steps = up.unionByName(down).groupBy(*keys, "t", "d").agg(F.sum("d").alias("s"))
    by = Window.partitionBy(*keys).orderBy("t", "d").rowsBetween(Window.unboundedPreceding, 0)
    return steps.withColumn("n", F.sum("s").over(by)).groupBy(*keys).agg(F.max("n").cast("long").alias("most"))
