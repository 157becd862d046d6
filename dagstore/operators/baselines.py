"""What incremental graph uploads are compared with."""

from __future__ import annotations

import zlib

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

KEYS = ["instance", "version"]
# Wire cost of a block signature and of a copy instruction, in bytes.
SIGNATURE_BYTES, COPY_BYTES = 20, 8


def previous(files: DataFrame) -> DataFrame:
    """Files with content of the same path in the version before, as `before` (null if none)."""
    p = files.select("instance", (F.col("version") + 1).alias("version"), "path", F.col("content").alias("before"), F.col("mtime").alias("mtime_before"))
    return files.join(p, [*KEYS, "path"], "left")


ADLER = 65521
#: Windows whose checksums are made at once.
WINDOWS = 1 << 20


def checksums(data: np.ndarray, block: int, step: int = 1) -> np.ndarray:
    """Adler checksums of the windows of `block` bytes that begin at every step-th place, by differences of running sums."""
    at = np.arange(0, len(data) - block + 1, step)
    total = np.concatenate([[0], np.cumsum(data, dtype=np.int64)])
    placed = np.concatenate([[0], np.cumsum(data * np.arange(len(data), dtype=np.int64))])
    own = total[at + block] - total[at]
    a = (1 + own) % ADLER
    b = (block + (block + at) * own - (placed[at + block] - placed[at])) % ADLER
    return b << 16 | a


def delta(old: bytes, new: bytes, block: int) -> list[tuple[int, int] | bytes]:
    """Copies (offset, length) of old blocks and literal bytes that rebuild new: any offset of new may match a block.

    Blocks are found by a rolling checksum, made for many windows at once, and confirmed by their bytes;
    repeated matches in sequence merge.
    """
    where: dict[int, list[int]] = {}
    raw, n = np.frombuffer(old, np.uint8), len(new)
    for lo in range(0, len(old) - block + 1, WINDOWS // block * block or block):
        part = raw[lo : lo + (WINDOWS // block * block or block)]
        for k, c in enumerate(checksums(part, block, block).tolist()):
            where.setdefault(c, []).append(lo + k * block)
    known = np.array(sorted(where), np.int64)
    out: list = []
    done = i = 0  # bytes of new that are told, and the next place to look at
    raw = np.frombuffer(new, np.uint8)
    for lo in range(0, n - block + 1, WINDOWS) if where else ():
        sums = checksums(raw[lo : lo + WINDOWS + block - 1], block)
        for k in np.flatnonzero(np.isin(sums, known)).tolist():
            at = lo + k
            if at < i:
                continue
            hit = next((x for x in where[int(sums[k])] if old[x : x + block] == new[at : at + block]), None)
            if hit is None:
                continue
            if at > done:
                out.append(new[done:at])
            if out and isinstance(out[-1], tuple) and sum(out[-1]) == hit:
                out[-1] = (out[-1][0], out[-1][1] + block)
            else:
                out.append((hit, block))
            done = i = at + block
    if n > done:
        out.append(new[done:])
    return out


def rebuild(old: bytes, parts: list) -> bytes:
    return b"".join(old[p[0] : p[0] + p[1]] if isinstance(p, tuple) else p for p in parts)


def pathwise_delta(files: DataFrame, block: int = 700, compress: bool = True) -> DataFrame:
    """(instance, version, path, wire): against the same path of the version before only.

    An unchanged path with the same time and size is skipped, a new path goes whole, any other costs
    its signatures, copies and literals; with compress, what is sent goes through gzip's algorithm.
    """
    f = previous(files)
    same = (F.col("mtime") == F.col("mtime_before")) & (F.octet_length("content") == F.octet_length("before"))
    f = f.where(~F.coalesce(same, F.lit(False)))

    def run(batches):
        for pdf in batches:
            wire = []
            for old, new in zip(pdf["before"], pdf["content"]):
                new = bytes(new)
                parts = [new] if old is None else delta(bytes(old), new, block)
                lits = b"".join(p for p in parts if not isinstance(p, tuple))
                size = len(zlib.compress(lits, 6)) if compress and lits else len(lits)
                signs = 0 if old is None else SIGNATURE_BYTES * (-(-len(old) // block))
                wire.append(size + COPY_BYTES * sum(isinstance(p, tuple) for p in parts) + signs)
            yield pd.DataFrame({"instance": pdf["instance"], "version": pdf["version"], "path": pdf["path"], "wire": wire})

    return f.select(*KEYS, "path", "before", "content").mapInPandas(run, "instance int, version int, path string, wire long")


def pathwise_blocks(files: DataFrame, block: int = 700) -> DataFrame:
    """(instance, version, sent): blocks that differ from the block at the same place of the same path before."""
    cut = lambda c: F.transform(F.when(F.octet_length(c) > 0, F.sequence(F.lit(0), F.floor((F.octet_length(c) - 1) / block).cast("int"))).otherwise(F.array().cast("array<int>")), lambda i: F.substring(F.col(c), i * block + 1, F.lit(block)))
    f = previous(files).select(*KEYS, cut("content").alias("now"), F.coalesce(cut("before"), F.array().cast("array<binary>")).alias("then"))
    f = f.select(*KEYS, F.posexplode("now").alias("i", "b"), "then")
    new = F.coalesce(F.get("then", F.col("i")) != F.col("b"), F.lit(True))
    return f.groupBy(*KEYS).agg(F.coalesce(F.sum(F.when(new, F.octet_length("b"))), F.lit(0)).cast("long").alias("sent"))


def hard_links(files: DataFrame) -> DataFrame:
    """(instance, version, sent): a file whose path and content did not change costs nothing, any other its whole size."""
    f = files.select(*KEYS, "path", "cid", "size")
    p = f.select("instance", (F.col("version") + 1).alias("version"), "path", "cid").withColumn("_same", F.lit(True))
    f = f.join(p, [*KEYS, "path", "cid"], "left")
    return f.groupBy(*KEYS).agg(F.coalesce(F.sum(F.when(F.col("_same").isNull(), F.col("size"))), F.lit(0)).cast("long").alias("sent"))


def file_dedup(files: DataFrame) -> DataFrame:
    """(instance, version, sent): contents that no earlier file of the instance had, under any name."""
    first = files.groupBy("instance", "cid").agg(F.min("version").alias("version"), F.first("size").alias("size"))
    sent = first.groupBy(*KEYS).agg(F.sum("size").cast("long").alias("sent"))
    return files.select(*KEYS).distinct().join(sent, KEYS, "left").na.fill(0, ["sent"])


def restart_cost(log: DataFrame, fraction: float, resumable: bool) -> DataFrame:
    """(instance, version, bytes) of an upload that breaks at a fraction: all of it again, or only the rest and its queries."""
    done = F.floor(F.col("wire_bytes") * fraction)
    again = F.col("wire_bytes") - done + F.col("n_queries") * 18 if resumable else F.col("wire_bytes")
    return log.select(*KEYS, (done + again).cast("long").alias("bytes"))
