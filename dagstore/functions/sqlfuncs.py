"""Functions for SQL users: content-defined cuts, compressed size and delta size."""

from __future__ import annotations

import zlib

import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql.functions import pandas_udf, udtf

from ..operators.baselines import COPY_BYTES, delta
from .chunking import PROFILES, cut


def cut_points(content: pd.Series, profile: pd.Series) -> pd.Series:
    return pd.Series([None if c is None else cut(bytes(c), PROFILES[p]) for c, p in zip(content, profile)])


def gzip_size(content: pd.Series) -> pd.Series:
    return pd.Series([None if c is None else len(zlib.compress(bytes(c), 6)) for c in content], dtype="Int64")


def delta_size(old: pd.Series, new: pd.Series, block: pd.Series) -> pd.Series:
    """Bytes of literals and copy instructions that turn old into new."""
    def one(a, b, k) -> int:
        return sum(COPY_BYTES if isinstance(p, tuple) else len(p) for p in delta(bytes(a), bytes(b), int(k)))

    return pd.Series([None if a is None or b is None else one(a, b, k) for a, b, k in zip(old, new, block)], dtype="Int64")


class ChunkBytes:
    def eval(self, content: bytes, profile: str):
        start = 0
        for k, end in enumerate(cut(bytes(content or b""), PROFILES[profile])):
            yield k, start, end - start
            start = end


def register(spark: SparkSession) -> None:
    """chunk_bytes(content, profile) as table function; cut_points, gzip_size and delta_size as functions."""
    spark.udtf.register("chunk_bytes", udtf(ChunkBytes, returnType="ordinal int, offset long, length int"))
    spark.udf.register("cut_points", pandas_udf(cut_points, "array<int>"))
    spark.udf.register("gzip_size", pandas_udf(gzip_size, "long"))
    spark.udf.register("delta_size", pandas_udf(delta_size, "long"))
