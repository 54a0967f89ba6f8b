"""Connected components of an edge table by alternating large-star and small-star steps."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ._common import discard, stored


def _star(edges: DataFrame, large: bool) -> DataFrame:
    """Every node's neighbours (large: the larger ones, small: the smaller ones and itself) are hung on the least of them."""
    both = edges.select(F.col("a").alias("u"), F.col("b").alias("v"))
    if large:
        both = both.union(both.select(F.col("v").alias("u"), F.col("u").alias("v")))
    else:
        both = both.select(F.greatest("u", "v").alias("u"), F.least("u", "v").alias("v"))
    least = both.groupBy("u").agg(F.min("v").alias("m")).select(F.col("u").alias("k"), F.least("u", "m").alias("m"))
    hung = both.join(least, both["u"] == least["k"])
    if large:
        out = hung.where("v > u").select(F.col("m").alias("a"), F.col("v").alias("b"))
    else:
        out = hung.select(F.col("m").alias("a"), F.col("v").alias("b")).union(least.select(F.col("m").alias("a"), F.col("k").alias("b")))
    return out.where("a <> b").distinct()


def components(edges: DataFrame, tag: str = "components", rounds: int = 60) -> DataFrame:
    """edges (a, b) of longs -> (node, component), component being the least node that can be reached.

    Nodes without an edge don't occur. Each round is written to the shared folder; the number of rounds grows with the
    logarithm of the longest chain. A node with very many edges is spread by Spark's handling of skewed joins.
    """
    now = stored(edges.where("a <> b").select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b")).distinct(), tag)
    seen = None
    for _ in range(rounds):
        mark = now.agg(F.count(F.lit(1)), F.sum(F.col("a") % 1000003), F.bit_xor(F.xxhash64("a", "b"))).first()
        if mark == seen or mark[0] == 0:
            break
        seen = mark
        then = stored(_star(_star(now, True), False), tag)
        discard(now)
        now = then
    else:
        raise RuntimeError(f"components didn't settle in {rounds} rounds")
    # now every edge joins the least node of a component to another of its nodes
    return now.select(F.col("b").alias("node"), F.col("a").alias("component")).union(now.select(F.col("a").alias("node"), F.col("a").alias("component")).distinct())
