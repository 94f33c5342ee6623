"""Uniform draws from a key and a row's identity: the same on every engine, partitioning and retry."""

from __future__ import annotations

import zlib

from pyspark.sql import Column
from pyspark.sql import functions as F

_SPAN = 4294967296.0


def uniform(key: str, salt: str, row_key: Column, rng: str = "md5") -> Column:
    """A number in [0, 1). ``md5`` agrees with other engines, ``xxhash`` is the fast one; ``rand`` ignores the row and
    depends on the partitioning, so it is for single-use samples alone."""
    if rng == "md5":
        digest = F.md5(F.concat_ws("|", F.lit(key), F.lit(salt), row_key).cast("binary"))
        return F.conv(F.substring(digest, 1, 8), 16, 10).cast("double") / F.lit(_SPAN)
    if rng == "xxhash":
        return F.shiftrightunsigned(F.xxhash64(F.lit(key), F.lit(salt), row_key), 11).cast("double") / F.lit(float(1 << 53))
    if rng == "rand":
        return F.rand(seed=zlib.crc32(f"{key}|{salt}".encode()) >> 1)
    raise ValueError(f"unknown generator {rng}")


def uniform_sql(key: str, salt: str, row_key: str) -> str:
    """:func:`uniform` with ``md5`` as DuckDB text."""
    return f"((('0x' || substr(md5('{key}|{salt}|' || ({row_key})), 1, 8))::BIGINT)::DOUBLE / 4294967296.0::DOUBLE)"


def bucket(key: str, row_key: Column, n: int) -> Column:
    """A bucket number below ``n``, by the fast hash."""
    return F.pmod(F.xxhash64(F.lit(key), row_key), F.lit(n)).cast("int")
