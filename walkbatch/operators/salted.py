"""Sums over skewed keys in two phases."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def salted_sum(rows: DataFrame, key: str, value: str, salts: int = 16) -> DataFrame:
    """Sum by key and a salt of the value, then by key: a hot key is `salts` groups in the first phase, rows in the second."""
    salt = F.pmod(F.xxhash64(value), F.lit(salts)).alias("salt")
    part = rows.groupBy(key, salt).agg(F.sum(value).alias(value))
    return part.groupBy(key).agg(F.sum(value).alias(value))
