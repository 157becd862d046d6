"""Nodes as bytes: kind, child count, child hashes, payload. A node's identity is the hash of these.

Everything is a Column expression, so hashing stays inside generated code. Null children count as
none and a null payload as empty.
"""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

# One byte for each kind of node and each hash algorithm.
KINDS = {"chunk": 1, "list": 2, "file": 3, "dir": 4}
TAGS = {"md5": 1, "sha1": 2, "sha256": 3}
WIDTH = {"md5": 17, "sha1": 21, "sha256": 33}


def byte(n: int) -> Column:
    return F.unhex(F.lit(f"{n:02x}"))


def serialize(kind: str | Column, children: Column | None, data: Column | None) -> Column:
    code = byte(KINDS[kind]) if isinstance(kind, str) else F.unhex(F.lpad(F.hex(F.element_at(F.create_map(*(F.lit(x) for p in KINDS.items() for x in p)), kind)), 2, "0"))
    kids = F.array().cast("array<binary>") if children is None else F.coalesce(children, F.array().cast("array<binary>"))
    body = F.unhex(F.array_join(F.transform(kids, F.hex), ""))
    count = F.unhex(F.lpad(F.hex(F.size(kids)), 8, "0"))
    payload = F.lit(b"") if data is None else F.coalesce(data, F.lit(b""))
    return F.concat(code, count, body, payload)


def digest(serialized: Column, algo: str = "md5") -> Column:
    made = {"md5": F.md5, "sha1": F.sha1, "sha256": lambda c: F.sha2(c, 256)}[algo](serialized)
    return F.concat(byte(TAGS[algo]), F.unhex(made))


def node_hash(kind: str | Column, children: Column | None, data: Column | None, algo: str = "md5") -> Column:
    return digest(serialize(kind, children, data), algo)


def n_bytes(children: Column | None, data: Column | None, algo: str = "md5") -> Column:
    """Length of the serialized form."""
    kids = F.lit(0) if children is None else F.coalesce(F.size(children), F.lit(0))
    return (F.lit(5) + kids * WIDTH[algo] + (F.lit(0) if data is None else F.coalesce(F.octet_length(data), F.lit(0)))).cast("long")


def unpack(serialized: Column, width: int = 17) -> Column:
    """struct(kind, children, data) of a serialized node."""
    s = serialized
    n = F.conv(F.hex(F.substring(s, 2, 4)), 16, 10).cast("int")
    names = F.create_map(*(F.lit(x) for k, v in KINDS.items() for x in (v, k)))
    kind = F.element_at(names, F.conv(F.hex(F.substring(s, 1, 1)), 16, 10).cast("int"))
    at = F.when(n > 0, F.sequence(F.lit(0), n - 1)).otherwise(F.array().cast("array<int>"))
    # The bytes are bound once, as an element: naming the column inside would copy the whole node for each child.
    kids = F.transform(F.array(s), lambda b: F.transform(at, lambda i: F.substring(b, F.lit(6) + i * width, F.lit(width))))[0]
    return F.struct(kind.alias("kind"), kids.alias("children"), F.substring(s, F.lit(6) + n * width, F.octet_length(s)).alias("data"))


def hex_of(c: str | Column) -> Column:
    """Lower-case hex, the form of hashes in results."""
    return F.lower(F.hex(c))
