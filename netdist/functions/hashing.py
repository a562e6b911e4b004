"""A portable pseudo-random integer: equal in Spark, DuckDB and Python."""

from __future__ import annotations

import hashlib

from pyspark.sql import Column, functions as F


def h32(seed: str | Column, node: Column) -> Column:
    """First eight hex digits of md5(seed:node) as LONG."""
    seed = F.lit(seed) if isinstance(seed, str) else seed
    return F.conv(F.substring(F.md5(F.concat_ws(":", seed, node.cast("string"))), 1, 8), 16, 10).cast("long")


def h32_py(seed: str, node: int) -> int:
    return int(hashlib.md5(f"{seed}:{node}".encode()).hexdigest()[:8], 16)


def md5_order(prefix: str, node: Column) -> Column:
    return F.md5(F.concat(F.lit(prefix + ":"), node.cast("string")))
