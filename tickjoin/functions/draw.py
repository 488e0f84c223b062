"""Deterministic draws: the first 32 bits of an md5, the same in Spark and in SQL elsewhere."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F


def h(salt: str, key: str | Column = "id") -> Column:
    """Integer in [0, 2^32) for a salt and a key."""
    key = F.col(key) if isinstance(key, str) else key
    return F.conv(F.substring(F.md5(F.concat(F.lit(salt + ":"), key.cast("string"))), 1, 8), 16, 10).cast("long")


def sql(salt: str, key: str = "id") -> str:
    """The same draw for DuckDB."""
    return f"('0x' || substr(md5('{salt}:' || ({key})::VARCHAR), 1, 8))::BIGINT"


def chosen(salt: str, rate: float, key: str | Column = "id") -> Column:
    """Whether a key is among a share `rate`; rates below 0.001 use a finer modulus."""
    mod = 10_000 if rate >= 1e-3 else 1_000_000
    return h(salt, key) % mod < round(rate * mod)


def chosen_sql(salt: str, rate: float, key: str = "id") -> str:
    mod = 10_000 if rate >= 1e-3 else 1_000_000
    return f"({sql(salt, key)} % {mod} < {round(rate * mod)})"
