"""Joins that Spark has no operator for."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def within_eps(points: DataFrame, eps: float) -> DataFrame:
    """a, b, d: pairs of points of the plane at distance eps or less (a < b), by an equi-join on a grid.

    Every point is put in the cell that holds it; one side also in the eight around it. Cells are as wide as eps, so
    partners lie in the same or a neighbouring cell. Work follows the number of points near each other.
    """
    cell = lambda c, s=0: (F.floor(F.col(c) / eps) + s).cast("bigint")
    left = points.select(F.col("oid").alias("a"), F.col("x").alias("ax"), F.col("y").alias("ay"), cell("x").alias("cx"), cell("y").alias("cy"))
    around = F.explode(F.array(*[F.struct(cell("x", i).alias("dx"), cell("y", j).alias("dy")) for i in (-1, 0, 1) for j in (-1, 0, 1)]))
    right = points.select(F.col("oid").alias("b"), F.col("x").alias("bx"), F.col("y").alias("by"), around.alias("c")).select("b", "bx", "by", "c.dx", "c.dy")
    ex, ey = F.col("ax") - F.col("bx"), F.col("ay") - F.col("by")
    d = F.sqrt(ex * ex + ey * ey)
    return left.join(right, (F.col("cx") == F.col("dx")) & (F.col("cy") == F.col("dy")) & (F.col("a") < F.col("b")) & (d <= eps)).select("a", "b", d.alias("d"))


def asof(left: DataFrame, right: DataFrame, left_key: str, right_key: str, left_time: str, right_time: str, take: list[str]) -> DataFrame:
    """Each left row with the latest right row of its key at or before its time; left rows without one are dropped.

    Both sides are laid into one stream per key and the last right row is carried on: one shuffle, no pairs.
    """
    packed = F.struct(*[F.col(c) for c in take])
    l = left.select(F.col(left_key).alias("_k"), F.col(left_time).alias("_t"), F.lit(1).alias("_side"), F.struct(*left.columns).alias("_l"))
    r = right.select(F.col(right_key).alias("_k"), F.col(right_time).alias("_t"), F.lit(0).alias("_side"), packed.alias("_r"))
    both = l.unionByName(r, allowMissingColumns=True)
    w = Window.partitionBy("_k").orderBy("_t", "_side").rowsBetween(Window.unboundedPreceding, 0)
    held = both.withColumn("_got", F.last("_r", ignorenulls=True).over(w)).where((F.col("_side") == 1) & F.col("_got").isNotNull())
    return held.select("_l.*", "_got.*")


def small_components(nodes: DataFrame, edges: DataFrame) -> DataFrame:
    """cap, comp of a graph over capsules (one task: there are s of them)."""
    import pandas as pd

    def run(frame: pd.DataFrame) -> pd.DataFrame:
        root = {int(c): int(c) for c in frame["cap"]}

        def find(x):
            while root[x] != x:
                x = root[x]
            return x

        for a, b in frame[["cap", "other"]].itertuples(index=False):
            a, b = sorted((find(int(a)), find(int(b))))
            root[b] = a
        return pd.DataFrame({"cap": list(root), "comp": [find(c) for c in root]})

    listed = edges.select("cap", "other").union(nodes.select("cap", "cap"))
    return listed.groupBy(F.lit(0).alias("_run")).applyInPandas(run, "cap long, comp long")
