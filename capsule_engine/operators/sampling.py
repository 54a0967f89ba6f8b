"""Reproducible samples and audits of views."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def unit_hash(key: Column, seed: int) -> Column:
    return F.conv(F.substring(F.md5(F.concat(F.lit(f"{seed}:"), key.cast("string"))), 1, 8), 16, 10).cast("double") / 4294967296.0


def hash_sample(df: DataFrame, key: str, share: float, seed: int) -> DataFrame:
    """The same rows whatever the layout, unlike df.sample."""
    return df.where(unit_hash(F.col(key), seed) < share)


def stratified(df: DataFrame, key: str, by: str, shares: dict[str, float], default: float, seed: int) -> DataFrame:
    limit = F.lit(default)
    for value, share in shares.items():
        limit = F.when(F.col(by) == value, share).otherwise(limit)
    return df.where(unit_hash(F.col(key), seed) < limit)


def duplicate_audit(df: DataFrame, column: str) -> DataFrame:
    """texts, copies: values that occur more than once, and the rows beyond their first. Shuffles hashes, not values."""
    return df.groupBy(F.md5(F.col(column)).alias("_h")).agg(F.count(F.lit(1)).alias("n")).where("n > 1").agg(F.count(F.lit(1)).alias("texts"), F.sum(F.col("n") - 1).alias("copies"))


def null_audit(df: DataFrame, columns: list[str]) -> DataFrame:
    return df.agg(F.count(F.lit(1)).alias("n"), *[F.count_if(F.col(c).isNull()).alias(f"null_{c}") for c in columns])
