"""Cutting file contents into chunks.

All cutters take (file_id, content binary) and give (file_id, ordinal, offset, length, data). Fixed
blocks and lines are Column expressions. Content-defined cuts need code: a polynomial fingerprint of
the last `window` bytes marks candidate ends of chunks, and a binary search over the candidates picks
them. Fingerprints depend only on the bytes in the window, so they are made in segments that overlap,
and memory is bounded by a segment and the candidates.

A null content counts as empty; an empty content has no chunk.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.pandas.types import to_arrow_type

# Modulus and base of the fingerprint; all products stay below 2^62.
MODULUS, BASE = 2147483629, 263
SEGMENT = 1 << 20


@dataclass(frozen=True)
class WholeFile:
    """The first representation: one content node, however large."""


@dataclass(frozen=True)
class FixedBlocks:
    size: int = 1024


@dataclass(frozen=True)
class Lines:
    """A chunk for each line, with its newline; offsets are left null."""


@dataclass(frozen=True)
class ContentDefined:
    """Two thresholds and two divisors; backup None or divisor-only settings give the simpler variants."""

    window: int
    least: int
    most: int | None
    divisor: int
    backup: int | None


def sliding_window(window: int, divisor: int) -> ContentDefined:
    """Landmarks of one divisor, no thresholds."""
    return ContentDefined(window, 1, None, divisor, None)


def window_minmax(window: int, least: int, most: int, divisor: int) -> ContentDefined:
    """One divisor with both thresholds but no second divisor: an ablation."""
    return ContentDefined(window, least, most, divisor, None)


# Published constants for a mean near 1 KB, and their quarter and fourfold.
PROFILES = {
    "lab": ContentDefined(16, 115, 700, 135, 67),
    "mid": ContentDefined(32, 460, 2800, 540, 270),
    "paper": ContentDefined(48, 1840, 11200, 2160, 1080),
}
#: One divisor with a similar mean, for comparison.
ONE_DIVISOR = {"lab": sliding_window(16, 256), "mid": sliding_window(32, 1024), "paper": sliding_window(48, 4096)}
#: Group sizes of chunk lists that go with each profile.
LIST_K = {"lab": 8, "mid": 64, "paper": 241}


def fingerprints(data: np.ndarray, window: int) -> np.ndarray:
    """Value for every position: sum of the last `window` bytes, each times BASE to its distance from the end."""
    b = data.astype(np.int64)
    out, power = b.copy(), 1
    for k in range(1, min(window, len(b))):
        power = power * BASE % MODULUS
        out[k:] += b[:-k] * power
    return out % MODULUS


def candidates(content: bytes, c: ContentDefined) -> tuple[np.ndarray, np.ndarray]:
    """End offsets that the main and the backup divisor allow, ascending."""
    raw, main, back = np.frombuffer(content, np.uint8), [], []
    for lo in range(0, len(raw), SEGMENT):
        start = max(0, lo - (c.window - 1))
        f = fingerprints(raw[start : lo + SEGMENT], c.window)[lo - start :]
        main.append(np.flatnonzero(f % c.divisor == c.divisor - 1) + lo + 1)
        if c.backup:
            back.append(np.flatnonzero(f % c.backup == c.backup - 1) + lo + 1)
    none = np.zeros(0, np.int64)
    return np.concatenate(main) if main else none, np.concatenate(back) if back else none


def cut(content: bytes, c: ContentDefined) -> list[int]:
    """End offsets of the chunks of a content."""
    n, start, ends = len(content), 0, []
    main, back = candidates(content, c)
    while start < n:
        furthest = n if c.most is None else start + c.most
        i = int(np.searchsorted(main, start + c.least))
        if i < len(main) and main[i] <= min(furthest, n):
            end = int(main[i])
        elif n <= furthest:
            end = n
        else:
            j = int(np.searchsorted(back, furthest, "right")) - 1
            end = int(back[j]) if j >= 0 and back[j] >= start + c.least else furthest
        ends.append(end)
        start = end
    return ends


_SCHEMA = "ordinal int, offset long, length int, data binary"


def _cutter(c: ContentDefined, id_type: pa.DataType):
    schema = pa.schema([("file_id", id_type), ("ordinal", pa.int32()), ("offset", pa.int64()), ("length", pa.int32()), ("data", pa.binary())])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            ids, rows, size = batch.column("file_id").to_pylist(), [], 0
            for file_id, content in zip(ids, batch.column("content").to_pylist()):
                start = 0
                for k, end in enumerate(cut(content or b"", c)):
                    rows.append((file_id, k, start, end - start, content[start:end]))
                    size, start = size + end - start, end
                    if size > 8_000_000:  # a file of any size leaves in pieces
                        yield pa.RecordBatch.from_arrays([pa.array(x, f.type) for x, f in zip(zip(*rows), schema)], schema=schema)
                        rows, size = [], 0
            if rows:
                yield pa.RecordBatch.from_arrays([pa.array(x, f.type) for x, f in zip(zip(*rows), schema)], schema=schema)

    return run


def chunk(files: DataFrame, how) -> DataFrame:
    """files(file_id, content) cut by `how`, in one narrow step."""
    f = files.select("file_id", F.coalesce("content", F.lit(b"")).alias("content"))
    if isinstance(how, WholeFile):
        f = f.where(F.octet_length("content") > 0)
        return f.select("file_id", F.lit(0).alias("ordinal"), F.lit(0).cast("long").alias("offset"), F.octet_length("content").alias("length"), F.col("content").alias("data"))
    if isinstance(how, FixedBlocks):
        n = F.ceil(F.octet_length("content") / how.size).cast("int")
        at = F.when(n > 0, F.sequence(F.lit(0), n - 1)).otherwise(F.array().cast("array<int>"))
        f = f.select("file_id", F.posexplode(F.transform(at, lambda i: F.substring(F.col("content"), i * how.size + 1, F.lit(how.size)))).alias("ordinal", "data"))
        return f.select("file_id", "ordinal", (F.col("ordinal").cast("long") * how.size).alias("offset"), F.octet_length("data").alias("length"), "data")
    if isinstance(how, Lines):
        text = F.col("content").cast("string")
        lines = F.split(text, "(?<=\n)")
        lines = F.filter(lines, lambda x: x != "")
        f = f.select("file_id", F.posexplode(lines).alias("ordinal", "line")).select("file_id", "ordinal", F.col("line").cast("binary").alias("data"))
        return f.select("file_id", "ordinal", F.lit(None).cast("long").alias("offset"), F.octet_length("data").alias("length"), "data")
    field = files.schema["file_id"]
    return f.mapInArrow(_cutter(how, to_arrow_type(field.dataType)), f"file_id {field.dataType.simpleString()}, " + _SCHEMA)
