"""Order keys: a node's key is its parent's key followed by one component, so keys sort in document order.

A component is a kind byte, then seven bytes of the first business key and eight of each further one, big-endian. All
siblings under one parent path share a width, so codes are prefix-free and an ancestor is a constant-length prefix.
The kind byte stays under 0xFF: key || FF lies above every descendant and below the next sibling.
"""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

TOP = b"\xff"


def component(kind: int | Column, *keys: Column) -> Column:
    """One component as binary."""
    k = F.lit(kind) if isinstance(kind, int) else kind
    head = F.lpad(F.hex(k.cast("bigint")), 2, "0")
    parts = [head, F.lpad(F.hex(keys[0].cast("bigint")), 14, "0") if keys else F.lit("0" * 14)]
    parts += [F.lpad(F.hex(x.cast("bigint")), 16, "0") for x in keys[1:]]
    return F.unhex(F.concat(*parts))


def width(n_keys: int = 1) -> int:
    return 8 * max(1, n_keys)


def child(parent: Column, kind: int | Column, *keys: Column) -> Column:
    return F.concat(parent, component(kind, *keys))


def upper(key: Column) -> Column:
    """The least bound above all descendants of a key."""
    return F.concat(key, F.lit(TOP))


def trunc(key: Column, length: int | Column) -> Column:
    """The ancestor's key of a given length."""
    return F.substring(key, F.lit(1), F.lit(length) if isinstance(length, int) else length)


def depth(key: Column) -> Column:
    return (F.octet_length(key) / 8).cast("int")


def dotted(key: Column) -> Column:
    """Readable form: the eight-byte words in hex, joined by dots."""
    return F.regexp_replace(F.regexp_replace(F.hex(key), "(.{16})(?=.)", "$1."), "(^|\\.)0+(?=[0-9A-F])", "$1")


def encode(vector: list[tuple[int, ...]]) -> bytes:
    """The key of a list of components (kind, key, ...), in Python: for tests and point lookups."""
    out = b""
    for kind, *keys in vector:
        first, rest = (keys or [0])[0], keys[1:]
        out += bytes([kind]) + int(first).to_bytes(7, "big") + b"".join(int(k).to_bytes(8, "big") for k in rest)
    return out
