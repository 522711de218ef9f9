"""Portable stable hashes and the consistent-hash ring."""

from __future__ import annotations

import hashlib

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F


def stable_hash(salt: str | None, *cols: Column | str) -> Column:
    """First 15 hexadecimal digits of an MD5 as BIGINT; equal in every SQL engine."""
    parts = [F.col(c) if isinstance(c, str) else c for c in cols]
    text = F.concat_ws(":", *([F.lit(salt)] if salt is not None else []), *[p.cast("string") for p in parts])
    return F.conv(F.substring(F.md5(text.cast("binary")), 1, 15), 16, 10).cast("bigint")


def stable_hash_value(salt: str | None, *values: object) -> int:
    """The same hash of Python values."""
    text = ":".join([*([salt] if salt is not None else []), *map(str, values)])
    return int(hashlib.md5(text.encode()).hexdigest()[:15], 16)  # noqa: S324


def ring(nodes: list[str], vnodes: int = 16) -> list[tuple[int, str]]:
    """Sorted ring points ``(position, node)``: ``vnodes`` for each node. Nodes are few by nature."""
    return sorted((stable_hash_value("ring", n, v), n) for n in nodes for v in range(vnodes))


def assign(hashed: Column, points: list[tuple[int, str]]) -> Column:
    """Node of the first ring point at or after the hash, wrapping round.

    A balanced tree of comparisons over the sorted points, on the hash computed once.
    """

    def search(h: Column, low: int, high: int) -> Column:
        if low == high:
            return F.lit(points[low % len(points)][1])
        middle = (low + high) // 2
        return F.when(h <= points[middle][0], search(h, low, middle)).otherwise(search(h, middle + 1, high))

    return F.get(F.transform(F.array(hashed), lambda h: search(h, 0, len(points))), F.lit(0))


def ring_frame(spark: SparkSession, points: list[tuple[int, str]]) -> DataFrame:
    return spark.createDataFrame(points, "position long, node string")
