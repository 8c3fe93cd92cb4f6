"""Deterministic uniforms from row keys, the same in Spark and DuckDB."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F


def md5_u32(key: Column, salt) -> Column:
    """First 32 bits of the MD5 of ``key:salt`` as a number."""
    salt = salt.cast("string") if isinstance(salt, Column) else F.lit(str(salt))
    return F.conv(F.substring(F.md5(F.concat(key.cast("string"), F.lit(":"), salt)), 1, 8), 16, 10).cast("long")


def uniform(key: Column, salt) -> Column:
    """A number in [0, 1)."""
    return md5_u32(key, salt) / F.lit(4294967296.0)


def uniform_sql(key: str, salt: str) -> str:
    """The same for DuckDB."""
    return f"(CAST('0x' || substr(md5(CAST({key} AS VARCHAR) || ':{salt}'), 1, 8) AS BIGINT) / 4294967296.0::DOUBLE)"
