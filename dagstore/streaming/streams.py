"""Structured Streaming forms: trickle upload, windows, state and joins over a change feed.

Streams here read files and stop when all are read; the same plans run against any source.
"""

from __future__ import annotations

import uuid
from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.serde import node_hash
from ..operators.store import GraphStore
from ..scratch import Scratch

LATE = "2 days"


def events(spark: SparkSession, sf_dir: str, files_a_batch: int = 100) -> DataFrame:
    """events as a feed, by event time."""
    schema = spark.read.parquet(f"{sf_dir}/events.parquet").schema
    raw = spark.readStream.schema(schema).option("pathGlobFilter", "*.parquet").option("maxFilesPerTrigger", files_a_batch).parquet(_folder(spark, sf_dir))
    return raw.withColumn("ts", F.col("ts").cast("timestamp")).withWatermark("ts", LATE)


def _folder(spark: SparkSession, sf_dir: str) -> str:
    """The feed as a folder: a stream reads folders, the table may be one file."""
    path = f"{Scratch(spark).root}/feed"
    spark.read.parquet(f"{sf_dir}/events.parquet").repartitionByRange(4, "ts").write.parquet(path)
    return path


def windowed(feed: DataFrame, size: str, slide: str | None = None) -> DataFrame:
    w = F.window("ts", size, slide) if slide else F.window("ts", size)
    return feed.groupBy(w, "event_type").agg(F.count(F.lit(1)).alias("n"))


def sessions(feed: DataFrame, gap: str) -> DataFrame:
    return feed.groupBy(F.session_window("ts", gap).alias("session"), "user_id").agg(F.count(F.lit(1)).alias("n"))


def deduplicated(feed: DataFrame) -> DataFrame:
    """Nodes of the feed's rows, each hash once within the watermark."""
    data = F.concat_ws("|", F.col("user_id").cast("string"), "event_type").cast("binary")
    h = feed.select("ts", F.lower(F.hex(node_hash("chunk", None, data))).alias("hash"))
    return h.dropDuplicatesWithinWatermark(["hash"])


def matched(starts: DataFrame, ends: DataFrame) -> DataFrame:
    """Clicks as starts and purchases as ends of the same user within an hour."""
    a = starts.where("event_type = 'click'").select("user_id", F.col("ts").alias("started"), F.col("event_id").alias("start_id"))
    b = ends.where("event_type = 'purchase'").select(F.col("user_id").alias("_u"), F.col("ts").alias("ended"), F.col("event_id").alias("end_id"))
    on = (F.col("user_id") == F.col("_u")) & (F.col("ended") >= F.col("started")) & (F.col("ended") <= F.col("started") + F.expr("INTERVAL 1 HOUR"))
    return a.join(b, on).select("user_id", "start_id", "end_id")


def with_index(feed: DataFrame, index: DataFrame) -> DataFrame:
    """The feed's rows with whether the store holds their node already: a join of the stream with the store's index as it is when each batch begins."""
    data = F.concat_ws("|", F.col("user_id").cast("string"), "event_type").cast("binary")
    f = feed.select("event_id", node_hash("chunk", None, data).alias("hash"))
    return f.join(index.select("hash", F.lit(True).alias("held")), "hash", "left").select("event_id", F.coalesce("held", F.lit(False)).alias("held"))


def arriving(spark: SparkSession, sf_dir: str, scratch: Scratch, batch) -> DataFrame:
    """events as a feed of four batches, by the column `batch` (0 to 3)."""
    e = spark.read.parquet(f"{sf_dir}/events.parquet").withColumn("ts", F.col("ts").cast("timestamp"))
    for k in range(4):  # the feed takes files in the order of their times
        e.where(batch == k).coalesce(1).write.mode("append").parquet(f"{scratch.root}/arriving")
    return spark.readStream.schema(e.schema).option("maxFilesPerTrigger", 1).parquet(f"{scratch.root}/arriving")


def daily_versions(feed: DataFrame, scratch: Scratch, late_days: int = 2) -> DataFrame:
    """(version, n, n_late): a version a day, which is closed when later batches come `late_days` after it; edits that arrive for a closed version go to the next one that is open."""
    spark, out = feed.sparkSession, f"{scratch.root}/versions"
    reached = f"{scratch.root}/reached"

    def assign(df: DataFrame, batch: int) -> None:
        day = F.unix_date(F.to_date("ts"))
        seen = spark.read.parquet(reached).where(F.col("batch") < batch).agg(F.max("last")).first()[0] if batch else None
        late = F.lit(False) if seen is None else day < F.lit(seen - late_days)
        d = df.select(F.when(late, F.lit(seen).cast("int")).otherwise(day).alias("version"), late.alias("late"))
        d.groupBy("version").agg(F.count(F.lit(1)).alias("n"), F.sum(F.col("late").cast("long")).alias("n_late")).withColumn("batch", F.lit(batch)).write.mode("overwrite").parquet(f"{out}/b={batch}")
        df.agg(F.max(day).alias("last")).withColumn("batch", F.lit(batch)).write.mode("append").parquet(reached)

    q = feed.writeStream.foreachBatch(assign).option("checkpointLocation", f"{scratch.root}/daily").trigger(availableNow=True).start()
    q.awaitTermination()
    return spark.read.parquet(out).groupBy("version").agg(F.sum("n").alias("n"), F.sum("n_late").alias("n_late"))


def _count(key, batches: Iterator[pd.DataFrame], state) -> Iterator[pd.DataFrame]:
    restarts, running = state.get if state.exists else (0, False)
    for pdf in batches:
        rows = []
        for r in pdf.sort_values(["ts", "event_id"]).itertuples():
            if r.event_type == "error":
                restarts, running = restarts + 1, False
            elif r.event_type == "click":
                rows.append((r.event_id, key[0], restarts, running))
                running = True
            elif r.event_type == "purchase":
                running = False
        state.update((restarts, running))
        yield pd.DataFrame(rows, columns=["event_id", "user_id", "restarts", "refused"])


def lifecycle(feed: DataFrame) -> DataFrame:
    """For every upload that a user starts: restarts so far, and whether one was running already."""
    return feed.groupBy("user_id").applyInPandasWithState(_count, "event_id long, user_id long, restarts int, refused boolean", "restarts int, running boolean", "append", "NoTimeout")


def run_to_end(spark: SparkSession, stream: DataFrame, scratch: Scratch, mode: str = "complete") -> DataFrame:
    """All that the stream gives for what has arrived."""
    path, name = f"{scratch.root}/stream", f"dag_{uuid.uuid4().hex}"
    if mode == "append":
        writer = stream.writeStream.outputMode("append").format("parquet").option("path", path)
    else:
        def keep(df: DataFrame, batch: int) -> None:
            df.write.mode("overwrite").parquet(path)  # complete mode: the last batch holds everything

        writer = stream.writeStream.outputMode(mode).foreachBatch(keep)
    q = writer.option("checkpointLocation", f"{scratch.root}/{name}").trigger(availableNow=True).start()
    q.awaitTermination()
    return spark.read.schema(stream.schema).parquet(path)


def trickle(spark: SparkSession, sf_dir: str, scratch: Scratch) -> DataFrame:
    """Files are users' logs by day; every one of four micro-batches puts its new chunks. Replaying a batch adds nothing."""
    st = GraphStore(spark, f"{scratch.root}/store")
    log = f"{scratch.root}/log"

    def upload(df: DataFrame, batch: int) -> None:
        text = F.concat_ws("|", F.col("event_id").cast("string"), F.date_format("ts", "yyyy-MM-dd HH:mm:ss"), "event_type")
        by_day = df.groupBy("user_id", F.to_date("ts").alias("d")).agg(F.array_join(F.array_sort(F.collect_list(text)), "\n").cast("binary").alias("data"))
        nodes = by_day.select(node_hash("chunk", None, F.col("data")).alias("hash"), F.lit("chunk").alias("kind"), F.array().cast("array<binary>").alias("children"), "data")
        added, again = st.put(nodes), st.put(nodes)
        spark.createDataFrame([(batch, added, again)], "batch long, added long, again long").write.mode("append").parquet(log)

    feed = arriving(spark, sf_dir, scratch, F.col("event_id") % 4)
    q = feed.writeStream.foreachBatch(upload).option("checkpointLocation", f"{scratch.root}/trickle").trigger(availableNow=True).start()
    q.awaitTermination()
    return spark.read.parquet(log)
