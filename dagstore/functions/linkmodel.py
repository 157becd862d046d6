"""Times over a link: overhead and effective bandwidth by instance. Modelled, not measured."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

# Instance, Kbit/s, overhead in seconds, R2 of the field trial's links.
LINKS = (
    (1, 187.0, 25.0, 0.998), (2, 155.0, 18.0, 0.989), (3, 198.0, 81.0, 0.989), (4, 706.0, 29.0, 0.981), (5, 638.0, 59.0, 0.307),
    (6, 200.0, 166.0, 0.983), (7, 184.0, 66.0, 0.601), (8, 165.0, 103.0, 0.954), (9, 101.0, 129.0, 0.999), (10, 192.0, 176.0, 0.929),
)


def links(spark: SparkSession) -> DataFrame:
    return spark.createDataFrame(LINKS, "instance int, kbit_s double, overhead_s double, link_r2 double")


def predict(n_bytes: Column) -> Column:
    """Seconds for so many bytes over the columns kbit_s and overhead_s; Kbit are of 1024 bits."""
    return F.col("overhead_s") + n_bytes * 8 / 1024 / F.col("kbit_s")


def with_times(log: DataFrame, n_bytes: str) -> DataFrame:
    return log.join(F.broadcast(links(log.sparkSession)), "instance").withColumn("upload_s", predict(F.col(n_bytes)))


def overlapped(build_s: Column, send_s: Column, n_batches: Column) -> Column:
    """Seconds when batches are sent while later ones are still built: the slower of the two, and the first batch's build and the last one's sending."""
    n = F.greatest(n_batches, F.lit(1))
    return build_s / n + F.greatest(build_s, send_s) * (n - 1) / n + send_s / n
