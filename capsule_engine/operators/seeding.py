"""Drawing seeds: uniform, without replacement, and the same whatever the layout of the table."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def seed_rank(oid: Column, seed: int) -> Column:
    return F.md5(F.concat(F.lit(f"{seed}:"), oid.cast("string")))


def draw_seeds(view: DataFrame, s: int, seed: int = 7, rows: int | None = None) -> DataFrame:
    """The s objects whose hashed id is least, ties by oid.

    rows: the table's row count where it is known (from file footers). Then only ids whose hash lies below a threshold
    are ranked at all, with slack, so that a million tasks don't each send s rows to the driver; should too few pass,
    everything is ranked.
    """
    rank = seed_rank(F.col("oid"), seed)
    if rows and rows > 50 * s:
        share = min(1.0, (s + 6 * s**0.5 + 20) / rows * 1.2)
        limit = f"{int(share * 0xFFFFFFFF):08x}"
        near = view.where(F.substring(rank, 1, 8) <= limit)
        if near.count() >= s:
            view = near
    return view.orderBy(rank, "oid").limit(s)

